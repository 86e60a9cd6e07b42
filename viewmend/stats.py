"""Statistics of relations and join rules: exact from group-bys, or from sketches and key samples."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewmend.catalog import Catalog, JoinRule

_FIXED_BYTES = {"int": 4, "float": 4, "bigint": 8, "double": 8, "timestamp": 8, "timestamp_ntz": 8, "date": 4, "boolean": 1, "smallint": 2, "tinyint": 1}
ROWS_PER_BLOCK = 1000


def sizes(catalog: Catalog, names: list[str]) -> DataFrame:
    out = None
    for name in names:
        row = catalog.relations[name].agg(F.count(F.lit(1)).alias("n_rows")).select(F.lit(name).alias("relation"), "n_rows")
        out = row if out is None else out.unionByName(row)
    return out


def width(catalog: Catalog, relation: str, column: str) -> F.Column:
    """Average bytes of a column, as an aggregate."""
    kind = catalog.type_of(relation, column)
    if kind in _FIXED_BYTES:
        return F.lit(float(_FIXED_BYTES[kind]))
    return F.avg(F.octet_length(F.col(column)).cast("double")) if kind == "string" else F.lit(16.0)


def plain_columns(catalog: Catalog, relation: str) -> list[str]:
    """Columns of plain types, which statistics are about."""
    kinds = {f.name: f.dataType.simpleString() for f in catalog.relations[relation].schema.fields}
    return [c for c, kind in kinds.items() if kind in _FIXED_BYTES or kind == "string"]


def _entries(row: DataFrame, relation: str, columns: list[str], names: tuple[str, ...]) -> DataFrame:
    entry = lambda c: F.struct(F.lit(c).alias("column_name"), *[F.col(f"{c}:{x}").alias(x) for x in names])
    return row.select(F.lit(relation).alias("relation"), F.explode(F.array(*map(entry, columns))).alias("e")).select("relation", "e.*")


def distinct_counts(catalog: Catalog, relation: str, mode: str = "exact") -> DataFrame:
    """(relation, column_name, ndv) without nulls.

    exact: each column is scanned alone, combined to its distinct values before they move, and counted; strings move
    as digests of 128 bits. sketch: all columns in one scan by HyperLogLog of 2 percent, whatever their size.
    """
    df, columns = catalog.relations[relation], plain_columns(catalog, relation)
    if mode == "sketch":
        return _entries(df.agg(*[F.approx_count_distinct(F.col(c), 0.02).alias(f"{c}:ndv") for c in columns]), relation, columns, ("ndv",))
    out = None
    for c in columns:
        value = F.unhex(F.md5(F.col(c))) if catalog.type_of(relation, c) == "string" else F.col(c)
        values = df.select(value.alias("value")).where("value is not null").distinct()
        row = values.agg(F.count(F.lit(1)).alias("ndv")).select(F.lit(relation).alias("relation"), F.lit(c).alias("column_name"), "ndv")
        out = row if out is None else out.unionByName(row)
    return out


def ranges(catalog: Catalog, relation: str, what: tuple[str, ...] = ("avg_bytes", "low", "high")) -> DataFrame:
    """(relation, column_name, avg_bytes, low, high), or some of them, in one scan."""
    columns = plain_columns(catalog, relation)
    of = {"avg_bytes": lambda c: width(catalog, relation, c), "low": lambda c: F.min(F.col(c)).cast("string"), "high": lambda c: F.max(F.col(c)).cast("string")}
    row = catalog.relations[relation].agg(*[of[x](c).alias(f"{c}:{x}") for c in columns for x in what])
    return _entries(row, relation, columns, what)


def profile(catalog: Catalog, relation: str, mode: str = "exact") -> DataFrame:
    """(relation, column_name, ndv, avg_bytes, low, high); distinct values are counted exactly or by sketch."""
    counts = distinct_counts(catalog, relation, mode).drop("relation")
    return ranges(catalog, relation).join(F.broadcast(counts), "column_name").select("relation", "column_name", "ndv", "avg_bytes", "low", "high")


def join_stats(catalog: Catalog, rule: JoinRule, mode: str = "exact", sample_of: int = 16) -> DataFrame:
    """One row of join_rows, selectivity, fan-outs, survival shares and sigma of a rule.

    Both sides are counted per key first, so the join is of keys, not of rows, and a frequent key is one row on
    either side. mode sample keeps the keys of one hash class of sample_of: the same keys on both sides, so that
    ratios are unbiased. sigma is the share of the joined rows that pass the rule's local clauses.
    """
    left, right = catalog.relations[rule.left], catalog.relations[rule.right]
    keys = [f"k{i}" for i in range(len(rule.on))]

    def counted(df, columns, name, where):
        rows = df.select(*[F.col(c).alias(k) for c, k in zip(columns, keys, strict=True)], F.expr(f"CASE WHEN {where} THEN 1 ELSE 0 END").alias("ok"))
        if mode == "sample":
            rows = rows.where(F.pmod(F.xxhash64(*keys), F.lit(sample_of)) == 0)
        return rows.groupBy(*keys).agg(F.count(F.lit(1)).alias(f"n_{name}"), F.sum("ok").alias(f"ok_{name}"))

    a = counted(left, [x for x, _ in rule.on], "l", rule.local_sql(rule.left))
    b = counted(right, [y for _, y in rule.on], "r", rule.local_sql(rule.right))
    totals = a.join(b, keys, "full_outer").agg(
        F.coalesce(F.sum("n_l"), F.lit(0)).alias("rows_l"),
        F.coalesce(F.sum("n_r"), F.lit(0)).alias("rows_r"),
        F.coalesce(F.sum(F.col("n_l") * F.col("n_r")), F.lit(0)).alias("join_rows"),
        F.coalesce(F.sum(F.col("ok_l") * F.col("ok_r")), F.lit(0)).alias("pass_rows"),
        F.coalesce(F.sum(F.when(F.col("n_r").isNotNull(), F.col("n_l"))), F.lit(0)).alias("met_l"),
        F.coalesce(F.sum(F.when(F.col("n_l").isNotNull(), F.col("n_r"))), F.lit(0)).alias("met_r"),
    )
    ratio = lambda x, y: F.coalesce(F.try_divide(F.col(x).cast("double"), y), F.lit(0.0))
    return totals.select(
        F.lit(rule.rule_id).alias("rule_id"), F.col("join_rows").cast("long").alias("join_rows"),
        ratio("join_rows", F.col("rows_l").cast("double") * F.col("rows_r")).alias("selectivity"),
        ratio("join_rows", F.col("rows_l")).alias("fanout_lr"), ratio("join_rows", F.col("rows_r")).alias("fanout_rl"),
        ratio("met_l", F.col("rows_l")).alias("survive_lr"), ratio("met_r", F.col("rows_r")).alias("survive_rl"),
        ratio("pass_rows", F.col("join_rows")).alias("sigma"), F.lit(mode).alias("mode"),
    )


def all_join_stats(catalog: Catalog, rule_ids: list[str], mode: str = "exact") -> DataFrame:
    out = None
    for r in rule_ids:
        row = join_stats(catalog, catalog.rules[r], mode)
        out = row if out is None else out.unionByName(row)
    return out


def overlap(a: DataFrame, b: DataFrame, keys: list[str], mode: str = "exact") -> DataFrame:
    """n_overlap: distinct keys that both have; mode theta intersects sketches of fixed size instead."""
    if mode == "theta":
        x = a.agg(F.expr(f"theta_sketch_agg(xxhash64({', '.join(keys)}))").alias("x"))
        y = b.agg(F.expr(f"theta_sketch_agg(xxhash64({', '.join(keys)}))").alias("y"))
        return x.crossJoin(y).select(F.expr("theta_sketch_estimate(theta_intersection(x, y))").alias("n_overlap"))
    return a.select(*keys).distinct().join(b.select(*keys), keys, "left_semi").agg(F.count(F.lit(1)).alias("n_overlap"))


def containment(catalog: Catalog, rule) -> DataFrame:
    """(rule_id, kind, share_left, share_right): how much of each fragment's rows the other has, on the paired columns."""
    left = catalog.relations[rule.left].where(rule.left_where).select(*[F.col(a).alias(f"c{i}") for i, (a, _) in enumerate(rule.columns)])
    right = catalog.relations[rule.right].where(rule.right_where).select(*[F.col(b).alias(f"c{i}") for i, (_, b) in enumerate(rule.columns)])
    keys = left.columns
    both = left.groupBy(*keys).agg(F.count(F.lit(1)).alias("l")).join(right.groupBy(*keys).agg(F.count(F.lit(1)).alias("r")), keys, "full_outer")
    total = both.agg(F.sum("l").alias("l"), F.sum("r").alias("r"), F.sum(F.least("l", "r")).alias("b"), F.sum(F.when(F.col("l").isNotNull() & F.col("r").isNotNull(), F.least("l", "r"))).alias("both"))
    share = lambda c: F.coalesce(F.try_divide(F.col("both").cast("double"), F.col(c)), F.lit(0.0))
    return total.select(F.lit(rule.rule_id).alias("rule_id"), F.lit(rule.kind).alias("kind"), share("l").alias("share_left"), share("r").alias("share_right"))
