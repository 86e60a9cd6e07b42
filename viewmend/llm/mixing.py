"""Mixing sources to target weights that change over training."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from viewmend.llm.common import WORD, discard, materialise, table

MOST_REPEATS = 3


@dataclass(frozen=True)
class Schedule:
    """A source's weight over training time 0..1: weights[i] holds up to ends[i], the last of which is 1."""

    ends: tuple[float, ...]
    weights: tuple[float, ...]

    def integral(self) -> float:
        return sum(w * (e - s) for w, e, s in zip(self.weights, self.ends, (0.0, *self.ends), strict=False))

    def demand(self) -> list[float]:
        """The share of the source's demand that is met by each end."""
        out, total = [], 0.0
        for w, e, s in zip(self.weights, self.ends, (0.0, *self.ends), strict=False):
            total += w * (e - s)
            out.append(total / self.integral())
        return out


def cycle(i: int) -> Schedule:
    """Weights 5, 2, 1 in turn, on average over training: the first kind fades in, the second fades out."""
    return (Schedule((0.5, 1.0), (4.0, 6.0)), Schedule((0.5, 1.0), (3.0, 1.0)), Schedule((1.0,), (1.0,)))[i % 3]


def targets(sizes: list[int], weights: list[float], most: float = MOST_REPEATS) -> list[float]:
    """Shares of the total by weight; none above most times its size, the excess going to the others by weight."""
    out, total, free = [0.0] * len(sizes), float(sum(sizes)), sum(weights)
    for i in sorted(range(len(sizes)), key=lambda i: most * sizes[i] / weights[i]):
        share = total * weights[i] / free if free > 0 else 0.0
        out[i] = min(share, float(most * sizes[i]))
        total, free = total - out[i], free - weights[i]
    return out


def n_words(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def plan_mix(docs: DataFrame, schedule=cycle, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", whole: bool = False, keep: tuple[str, ...] = (), block_rows: int = 16384) -> DataFrame:
    """One row per document: doc_id, source, size, source_size, target, starts (word offset in its source), takes, taken.

    block and place number the documents of a source, so that copies are told apart.

    A source's words are laid end to end in a random order of its documents, and this line is repeated; the mix
    takes the first target words of it. So each document is taken at most the number of repeats, rounded up, and
    taken words of a source equal its target but for rounding. With whole, documents are taken as wholes: a
    repeat counts if the middle of it lies before the target.

    Sources sort by code point, null last, and get schedule(0), schedule(1), ... One row per source goes through
    the driver and is broadcast. The offsets come from sums per random block of about block_rows documents of a
    source, so a source with a third of all rows is split over many tasks. The order is that of a digest of id
    and text; repeated rows are laid one after the other. Null text has size 0 and is never taken; an empty
    table gives no rows.
    """
    spark = docs.sparkSession
    base = docs.select(
        F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), n_words(F.col(text_col)).alias("size"), F.md5(F.concat(F.coalesce(F.col(id_col).cast("string"), F.lit("")), F.lit("|"), F.coalesce(F.col(text_col), F.lit("")))).alias("key"), *keep
    )
    found = base.groupBy("source").agg(F.sum("size").alias("size"), F.count(F.lit(1)).alias("n")).collect()
    found.sort(key=lambda r: (r["source"] is None, (r["source"] or "").encode()))
    plans = [schedule(i) for i in range(len(found))]
    goals = targets([r["size"] for r in found], [p.integral() for p in plans])
    digits = 1
    while found and 16**digits * block_rows < max(r["n"] for r in found):
        digits += 1
    sources = spark.createDataFrame(
        [(r["source"], r["size"], float(g), [float(e) for e in p.ends], p.demand()) for r, g, p in zip(found, goals, plans, strict=True)], "s string, source_size long, target double, ends array<double>, demand array<double>"
    )
    base = base.withColumn("block", F.substring("key", 1, digits))
    before = Window.partitionBy("source").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    offsets = base.groupBy("source", "block").agg(F.sum("size").alias("n")).select(F.col("source").alias("s"), F.col("block").alias("b"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset"))
    inside = Window.partitionBy("source", "block").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    laid = base.withColumn("upto", F.sum("size").over(inside)).withColumn("place", F.row_number().over(inside))
    laid = laid.join(offsets, F.col("source").eqNullSafe(F.col("s")) & (F.col("block") == F.col("b"))).drop("s", "b")
    laid = laid.withColumn("starts", F.col("offset") + F.col("upto") - F.col("size")).drop("offset", "upto")
    laid = laid.join(F.broadcast(sources), F.col("source").eqNullSafe(F.col("s"))).drop("s")
    size, at, whole_size, goal = F.col("size"), F.col("starts"), F.col("source_size"), F.round("target").cast("long")
    if whole:
        each = [F.when((size > 0) & (2 * (at + r * whole_size) + size <= 2 * goal), size).otherwise(F.lit(0)) for r in range(MOST_REPEATS)]
    else:
        each = [F.greatest(F.lit(0), F.least(size, goal - at - r * whole_size)) for r in range(MOST_REPEATS)]
    return laid.withColumn("takes", F.array(*[x.cast("long") for x in each])).withColumn("taken", (each[0] + each[1] + each[2]).cast("long"))


def positions(plan: DataFrame, untaken: bool = False) -> DataFrame:
    """One row per taken repeat, with its position 0..1 in training, sorted by range of it.

    A repeat whose middle is word x of its source's line is due when the source's cumulative demand reaches x:
    the demand curve, the integral of the weight schedule, is inverted piece by piece. With untaken, a document
    that isn't taken has one row too, first in the order, with 0 words and neither repeat nor position.
    """
    rows = plan.select("*", F.posexplode("takes").alias("repeat", "words")).where(F.col("words") > 0)
    if untaken:
        rows = rows.unionByName(plan.where("taken = 0").select("*", F.lit(None).cast("int").alias("repeat"), F.lit(0).cast("long").alias("words")))
    x = (F.col("starts") + F.col("repeat") * F.col("source_size") + F.col("words") / 2) / F.col("target")
    rows = rows.withColumn("x", F.least(F.lit(1.0), x)).withColumn("piece", F.expr("least(size(filter(demand, d -> d < x)), size(demand) - 1)"))
    from_demand, from_end = F.expr("if(piece = 0, 0D, demand[piece - 1])"), F.expr("if(piece = 0, 0D, ends[piece - 1])")
    to_demand, to_end = F.expr("demand[piece]"), F.expr("ends[piece]")
    step = F.when(to_demand > from_demand, (F.col("x") - from_demand) / (to_demand - from_demand)).otherwise(F.lit(1.0))
    at = F.when(F.col("words") > 0, from_end + step * (to_end - from_end))
    rows = rows.withColumn("position", at).drop("x", "piece", "takes")
    return rows.orderBy("position", "source", "key", "repeat")


def mixed_documents(docs: DataFrame, schedule=cycle, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The documents in training order, each as often as the mix takes it as a whole; columns as they were, of any name.

    Null text has no words and is never taken, a null source is one more source, a null id is an id. Ties in
    position go by source, digest and repeat; repeated rows are rows like others; a long text may be taken as a
    whole where its middle is due; an empty table gives no rows.
    """
    row = F.struct("*")
    packed = docs.select(row.alias("whole_row")).select(F.col("whole_row")[id_col].alias("doc_id"), F.col("whole_row")[text_col].alias("text"), F.col("whole_row")[source_col].alias("source"), "whole_row")
    return positions(plan_mix(packed, schedule, whole=True, keep=("whole_row",))).select("whole_row.*")


def training_order(docs: DataFrame, schedule=cycle) -> DataFrame:
    """positions() of all documents, written in training order to the shared folder and read from there.

    The plan is written first: the range sort reads it twice, and words are counted once.
    """
    plan = materialise(plan_mix(docs, schedule), "plan")
    order = materialise(positions(plan, untaken=True), "order")
    discard(plan)
    return order


def op1_mixing(spark, sf_dir):
    """What the training order of all documents takes of each, and where in training it is due first (null: never).

    Nulls, empty and long texts, ties, repeated rows and further columns fare as in plan_mix() and positions(); an
    empty table gives no rows.
    """
    order = training_order(table(spark, sf_dir, "documents"))
    document = ["source", "block", "place", "doc_id", "size", "source_size", "target"]
    taken = order.groupBy(*document).agg(F.sum("words").alias("taken"), F.round(F.min("position"), 6).alias("position"))
    return taken.select("doc_id", "size", "source_size", "target", "taken", "position")


ORACLE = r"""
WITH d AS (
  SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
         md5(coalesce(doc_id::VARCHAR, '') || '|' || coalesce(text, '')) AS key FROM documents),
s AS (
  SELECT source, sum(size)::BIGINT AS source_size,
         CASE (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS w
  FROM d GROUP BY source),
r AS (
  SELECT *, 3.0 * source_size / w AS ratio, sum(source_size) OVER () AS total FROM s),
o AS (
  SELECT *, coalesce(sum(3 * source_size) OVER (ORDER BY ratio, source ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS capped,
         sum(w) OVER (ORDER BY ratio, source ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS free FROM r),
l AS (SELECT min_by((total - capped)::DOUBLE / free, place) FILTER (ratio * free >= total - capped) AS level
      FROM (SELECT *, row_number() OVER (ORDER BY ratio, source) AS place FROM o)),
t AS (SELECT source, source_size, least(3.0 * source_size, level * w)::DOUBLE AS target FROM r, l),
x AS (
  SELECT d.*, sum(size) OVER (PARTITION BY source ORDER BY key, doc_id, size ROWS UNBOUNDED PRECEDING) - size AS pos FROM d),
z AS (
  SELECT x.doc_id, x.size, t.source_size, t.target, x.pos, (t.n - 1) % 3 AS kind, greatest(0, least(x.size, round(t.target) - x.pos)) AS words
  FROM x JOIN (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) AS n FROM t) t ON x.source IS NOT DISTINCT FROM t.source),
p AS (SELECT *, least(1.0::DOUBLE, (pos + words / 2) / target) AS due, CASE kind WHEN 0 THEN 0.4::DOUBLE WHEN 1 THEN 0.75::DOUBLE END AS half FROM z)
SELECT doc_id, size, source_size, target,
       (greatest(0, least(size, round(target) - pos)) + greatest(0, least(size, round(target) - pos - source_size))
        + greatest(0, least(size, round(target) - pos - 2 * source_size)))::BIGINT AS taken,
       CASE WHEN words > 0 THEN round(CASE WHEN kind = 2 THEN due WHEN due <= half THEN due / half * 0.5 ELSE 0.5 + (due - half) / (1 - half) * 0.5 END, 6) END AS position
FROM p
"""
