"""What several operators share: tables in the shared folder, connected components."""

from __future__ import annotations

import ctypes
import re
import uuid

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space and words of the contracts, as patterns: the six ASCII blanks and what lies between them.
BLANKS = r"[\x20\x09-\x0D]+"
WORD = r"[^\x20\x09-\x0D]+"


def shared_folder(spark: SparkSession) -> str:
    """The folder named in spark.checkpoint.dir. Only a local session, whose executors are the driver, may lack it."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if spark.sparkContext.master.startswith("local[") or spark.sparkContext.master == "local":
        return "file:///tmp/checkpoints"
    raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/viewmend-{name}-{uuid.uuid4().hex}"


BATCH_BYTES = 8 << 20  #: of the batches that a task exchanges with its Python worker: both hold them
_UNITS = {"": 1, "b": 1, "k": 1 << 10, "m": 1 << 20, "g": 1 << 30}


def bound_batches(spark: SparkSession) -> None:
    """Lower the session's bound on batches for Python workers to BATCH_BYTES, for plans that start from now on.

    A setting that sessions may change at any time; rows longer than the bound are batches of their own.
    """
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = re.fullmatch(r"(\d+)([bkmg]?)b?", (spark.conf.get(name, None) or "").lower())
    if now is None or int(now[1]) * _UNITS[now[2]] > BATCH_BYTES:
        spark.conf.set(name, f"{BATCH_BYTES}b")


_kept: dict[str, dict] = {}


def kept(operator: str) -> dict:
    """What this Python process keeps from task to task of an operator, as it left it."""
    return _kept.setdefault(operator, {})


def take_over(operator: str) -> None:
    """Drop what other operators keep in this process."""
    for other in [o for o in _kept if o != operator]:
        del _kept[other]


def give_back() -> None:
    """Return memory that is free, but still this process's, to the system."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # where the C library has it
    if trim is not None:
        trim(0)


def tidy(operator: str, run):
    """The function of a task, for Python workers that serve one operator after the other, and outlive their tasks.

    What other operators keep goes first; what the task no longer needs goes back to the system when it ends.
    """

    def tidied(batches):  # sent by value, so it must not refer to _kept itself
        take_over(operator)
        try:
            yield from run(batches)
        finally:
            give_back()

    return tidied


def materialise(df: DataFrame, name: str = "step", compression: str = "snappy") -> DataFrame:
    """Cut the lineage: write the rows as a table in the shared folder and read them from there."""
    path = new_path(df.sparkSession, name)
    bound_batches(df.sparkSession)
    df.write.option("compression", compression).parquet(path)
    again = df.sparkSession.read.schema(df.schema).parquet(path)
    again._viewmend_path = path
    return again


def discard(df: DataFrame) -> None:
    """Delete a table that materialise() wrote, once nothing reads it any more."""
    path = getattr(df, "_viewmend_path", None)
    if path:
        jvm = df.sparkSession.sparkContext._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(df.sparkSession.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def utf8(text: Column) -> Column:
    return F.coalesce(text, F.lit("")).cast("binary")


def slices(texts: pa.Array, size: int):
    """(begin, number) of a column's slices of about size bytes, one text at least, so that few are Python objects at a time."""
    lengths = pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False)
    begin = 0
    for end in [*(np.flatnonzero(np.diff(np.cumsum(lengths) // size)) + 1).tolist(), len(texts)]:
        if end > begin:
            yield begin, end - begin
        begin = end


FILTER_BITS = 27  #: classes of class_filter(): 16 MB, at any size of input


def arrow_schema(ddl: str) -> pa.Schema:
    from pyspark.sql.pandas.types import to_arrow_schema
    from pyspark.sql.types import StructType

    return to_arrow_schema(StructType.fromDDL(ddl))


def class_filter(values: DataFrame, column: str = "node") -> np.ndarray:
    """A bit for each class (value modulo 2**FILTER_BITS) that occurs, as packed bytes to broadcast.

    It lets through every value that occurs and a few others, so its users check again. The bits are set where
    the rows are; the driver gets the filter in blocks of 8 kB, 2048 of them at most.
    """
    bits, block, out = 1 << FILTER_BITS, 1 << 16, "block int, bits binary"
    cells = values.select(F.pmod(column, F.lit(bits)).alias("cell"))
    cells = cells.select(F.floor(F.col("cell") / block).cast("int").alias("block"), (F.col("cell") % block).cast("int").alias("at")).distinct()
    schema = arrow_schema(out)

    def gather(key, t):
        on = np.zeros(block, dtype=bool)
        on[t.column("at").to_numpy()] = True
        return pa.Table.from_pylist([{"block": key[0].as_py(), "bits": np.packbits(on).tobytes()}], schema)

    packed = np.zeros(bits // 8, dtype=np.uint8)
    for r in cells.groupBy("block").applyInArrow(gather, out).collect():
        packed[r["block"] * (block // 8) : (r["block"] + 1) * (block // 8)] = np.frombuffer(r["bits"], dtype=np.uint8)
    return packed


def _all_stars(edges: DataFrame) -> bool:
    """Whether each u has one edge and no v is a u: then v is its component's smallest node."""
    ends = edges.select(F.col("u").alias("x"), F.lit(1).alias("as_u"), F.lit(0).alias("as_v")).union(edges.select(F.col("v").alias("x"), F.lit(0).alias("as_u"), F.lit(1).alias("as_v")))
    each = ends.groupBy("x").agg(F.sum("as_u").alias("as_u"), F.max("as_v").alias("as_v"))
    return each.where("as_u > 1 or as_u + as_v > 1").isEmpty()


def connected_components(links: DataFrame, a: str, b: str) -> DataFrame:
    """(node, component): component is the smallest node of each connected set; nodes without a link are absent.

    Alternates two star contractions until only stars are left, a logarithmic number of rounds. Each round
    is a minimum per node (combined before the shuffle) and a join that adaptive execution may split where one
    node has very many links. No step holds a component or a node's links in one task's memory.
    """
    edges = materialise(links.select(F.least(a, b).alias("v"), F.greatest(a, b).alias("u")).where("u <> v").distinct(), "edges")
    while not _all_stars(edges):
        # large star: each node's larger neighbours move to the smallest of the node and its neighbours
        both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        large = materialise(large, "large")
        # small star: each node's smaller neighbours, and the node, move to the smallest neighbour
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        near = large.join(least, "u")
        small = near.select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v")))
        small = materialise(small.where("u <> v").distinct(), "small")
        discard(large)
        discard(edges)
        edges = small
    tops = edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct()
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).union(tops)
