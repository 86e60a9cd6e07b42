"""Uniform shuffle into shards of exact sizes by a hypergeometric communication matrix."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from viewmend.llm.common import discard, materialise, new_path, table, utf8

_LOW = (1 << 33) - 1  #: monotonically_increasing_id() counts a partition's rows in these bits


def _by_inversion(rng: np.random.Generator, good: int, bad: int, drawn: int) -> int:
    """Hypergeometric draw for populations beyond the library's limit: inversion outward from the mode."""
    low, high = max(0, drawn - bad), min(good, drawn)
    mode = min(high, max(low, (drawn + 1) * (good + 1) // (good + bad + 2)))
    choose = lambda n, k: math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1)
    p = math.exp(choose(good, mode) + choose(bad, drawn - mode) - choose(good + bad, drawn))
    left, up, down, p_up, p_down = rng.random() - p, mode, mode, p, p
    while left > 0 and (up < high or down > low):
        if up < high:
            p_up *= (good - up) * (drawn - up) / ((up + 1) * (bad - drawn + up + 1))
            up += 1
            left -= p_up
            if left <= 0:
                return up
        if down > low:
            p_down *= down * (bad - drawn + down) / ((good - down + 1) * (drawn - down + 1))
            down -= 1
            left -= p_down
            if left <= 0:
                return down
    return mode


def communication_matrix(rows: list[int], shards: list[int], seed: int) -> np.ndarray:
    """How many rows each partition sends to each shard under a uniform shuffle: both margins are met exactly.

    Each partition draws its row from what the shards still lack, one shard after the other, so a cell follows
    the hypergeometric law. Work and memory are partitions x shards; nothing depends on the number of rows.
    """
    if sum(rows) != sum(shards):
        raise ValueError("partitions and shards must have the same number of rows")
    rng, lack = np.random.default_rng(seed), list(shards)
    out = np.zeros((len(rows), len(shards)), dtype=np.int64)
    for i, n in enumerate(rows):
        rest = sum(lack)
        for j in range(len(lack)):
            if n == 0:
                break
            good, bad = lack[j], rest - lack[j]
            x = n if bad == 0 else int(rng.hypergeometric(good, bad, n)) if rest < 10**9 else _by_inversion(rng, good, bad, n)
            out[i, j] = x
            rest, n, lack[j] = bad, n - x, lack[j] - x
    return out


def shard_sizes(n: int, shards: int) -> list[int]:
    return [n // shards + (j < n % shards) for j in range(shards)]


def write_shards(docs: DataFrame, shards: int = 8, seed: int = 11, block_rows: int = 8192, path: str | None = None) -> DataFrame:
    """Write the shards and read them: one row per document, as slot, row (a struct of all its columns), shard.

    1. each input partition orders its rows at random, without an exchange;
    2. the driver gets one count per partition and draws the communication matrix;
    3. a partition's first rows go to shard 0, the next to shard 1, and so on by its row of the matrix;
    4. whole rows are exchanged once; each shard orders them at random anew, in blocks of about block_rows rows,
       numbers them from 0 and writes them to its folder shard=j under path, each file in slot order.

    Shard sizes differ by one at most. Nothing is keyed by a value of the data, so copies, null ids and hot
    sources change nothing: repeated rows are rows like any other. An empty table gives empty shards. The local
    permutation is written once in the shared folder, so lost executors can't change it, and goes when the
    shards are written. The driver and broadcasts hold one row per input partition and one per block.
    """
    spark = docs.sparkSession
    local = docs.select(F.struct("*").alias("row"), F.monotonically_increasing_id().alias("_row"))
    local = local.sortWithinPartitions(F.xxhash64(F.lit(seed), "_row"), "_row").withColumn("_at", F.monotonically_increasing_id())
    base = materialise(local.select("row", F.shiftrightunsigned("_at", 33).alias("_part"), F.col("_at").bitwiseAND(F.lit(_LOW)).alias("_pos")), "rows", "zstd")
    counts = sorted((r["_part"], r["n"]) for r in base.groupBy("_part").agg(F.count(F.lit(1)).alias("n")).collect())
    total = sum(n for _, n in counts)
    matrix = communication_matrix([n for _, n in counts], shard_sizes(total, shards), seed)
    ends = [(int(p), [int(x) for x in row]) for (p, _), row in zip(counts, np.cumsum(matrix, axis=1), strict=True)]
    plan = spark.createDataFrame(ends, "_part long, _ends array<long>")  # one row per input partition
    placed = base.join(F.broadcast(plan), "_part").select(
        "row", F.expr("size(filter(_ends, e -> e <= _pos))").alias("shard"), F.xxhash64(F.lit(seed + 1), "_part", "_pos").alias("_key"), "_part", "_pos"
    )
    blocks = max(1, -(-total // (shards * block_rows)))
    placed = placed.withColumn("_block", F.pmod(F.shiftrightunsigned("_key", 7), F.lit(blocks)).cast("int"))
    before = Window.partitionBy("shard").orderBy("_block").rowsBetween(Window.unboundedPreceding, -1)
    starts = placed.groupBy("shard", "_block").agg(F.count(F.lit(1)).alias("n")).select("shard", "_block", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("_start"))
    inside = Window.partitionBy("shard", "_block").orderBy("_key", "_part", "_pos")
    numbered = placed.withColumn("_n", F.row_number().over(inside)).join(F.broadcast(starts), ["shard", "_block"])
    whole = numbered.select((F.col("_start") + F.col("_n") - 1).cast("long").alias("slot"), "row", "shard")
    path = path or new_path(spark, "shards")
    whole.sortWithinPartitions("shard", "slot").write.partitionBy("shard").option("compression", "zstd").parquet(path)
    discard(base)
    return spark.read.schema(whole.schema).parquet(path)


def shuffle_into_shards(docs: DataFrame, shards: int = 8, seed: int = 11, id_col: str = "doc_id", text_col: str = "text", block_rows: int = 8192) -> DataFrame:
    """One row per document of the written shards: doc_id, size, text_crc32, shard, slot.

    Size and checksum are those of the text that the shard holds. Null text counts as empty (size 1), long texts as
    a whole; null and repeated ids, copies and further columns are rows like any other, no rows give no rows.
    """
    held = write_shards(docs, shards, seed, block_rows)
    raw = utf8(F.col("row")[text_col])
    return held.select(
        F.col("row")[id_col].alias("doc_id"), (F.octet_length(raw).cast("long") + 1).alias("size"), F.crc32(raw).alias("text_crc32"), F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard")
    )


def op2_shards(spark, sf_dir):
    """shuffle_into_shards() of every document, eight shards; nulls, ties and the rest as there and in write_shards()."""
    return shuffle_into_shards(table(spark, sf_dir, "documents"))
