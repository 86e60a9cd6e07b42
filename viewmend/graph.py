"""The rule graph: relations as vertices, join rules as edges in both directions, labels folded along chains."""

from __future__ import annotations

from dataclasses import dataclass
from math import ceil

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from viewmend.catalog import Catalog
from viewmend.changes import Change
from viewmend.score import ROUNDTRIP, Params, ext_div, ext_div_col, total, total_col
from viewmend.stats import ROWS_PER_BLOCK, all_join_stats
from viewmend.stats import sizes as relation_sizes

START = "V"  #: the surviving relations of the view, as one vertex

MOST_CHAINS = 1_000_000  #: chains that enumeration holds, as metadata

EDGE = "rule_id string, src string, dst string, fanout double, sigma double, survive double, width_way double, width_end double, crosses int, blocks long"


@dataclass(frozen=True)
class Edge:
    """fanout: joined rows per row of src; sigma: share of them that pass local clauses; survive: share of src rows with a partner.

    width_way, width_end: bytes shipped per row if dst is passed, or is the replacement; crosses: 1 between sources.
    """

    rule_id: str
    src: str
    dst: str
    fanout: float
    sigma: float
    survive: float
    width_way: float
    width_end: float
    crosses: int
    blocks: int


def multiplies(e: Edge) -> bool:
    """Whether some row of src has several partners: more joined rows than rows that have any."""
    return e.fanout > e.survive * (1 + 1e-9)


@dataclass(frozen=True)
class Label:
    """What is known of a chain: it grows by one edge at a time and carries its whole path."""

    path: tuple[str, ...] = (START,)
    rules: tuple[str, ...] = ()
    card: float = 1.0
    survive: float = 1.0
    msgs: int = 0
    bytes_way: float = 0.0
    bytes: float = 0.0
    ios: float = 0.0
    raw: float = 1.0
    grows: bool = False

    def extend(self, e: Edge) -> Label:
        card = self.card * e.fanout * e.sigma
        return Label(
            (*self.path, e.dst), (*self.rules, e.rule_id), card, self.survive * e.survive * e.sigma, self.msgs + e.crosses,
            self.bytes_way + ROUNDTRIP * card * e.width_way, self.bytes_way + ROUNDTRIP * card * e.width_end,
            self.ios + min(float(e.blocks), self.card * ceil(e.fanout / ROWS_PER_BLOCK)), self.raw * e.fanout * e.sigma, self.grows or multiplies(e),
        )

    @property
    def chain(self) -> str:
        return ">".join(self.rules)


@dataclass(frozen=True)
class Extent:
    """Sizes of the view and of what is left of it, and the share of a replacement that is in the deleted relation."""

    view: float
    left: float
    contained: float = 1.0


def label_score(label: Label, p: Params, extent: Extent, attr: float = 0.0) -> float:
    """The score of the rewriting that ends here; with the label's fold it is the incremental form."""
    if p.ext_mode == "raw_product":
        ext = label.raw
    else:
        size = extent.left * label.card
        both = min(extent.view * label.survive * extent.contained, extent.view, size)
        ext = ext_div(extent.view, size, both, p.wm, p.ws)
    return total(p, attr, ext, label.msgs, label.bytes, label.ios)


def closed_label(edges: list[Edge]) -> Label:
    """The label of a complete chain from closed forms: every card is a product over all hops up to it."""
    card = lambda k: _product(e.fanout * e.sigma for e in edges[:k])
    n = len(edges)
    last = edges[-1]
    return Label(
        (START, *(e.dst for e in edges)), tuple(e.rule_id for e in edges), card(n), _product(e.survive * e.sigma for e in edges), sum(e.crosses for e in edges),
        sum(ROUNDTRIP * card(k + 1) * edges[k].width_way for k in range(n)),
        sum(ROUNDTRIP * card(k + 1) * edges[k].width_way for k in range(n - 1)) + ROUNDTRIP * card(n) * last.width_end,
        sum(min(float(edges[k].blocks), card(k) * ceil(edges[k].fanout / ROWS_PER_BLOCK)) for k in range(n)), card(n), any(map(multiplies, edges)),
    )


def label_of(edges: list[Edge], rules: list[str]) -> Label:
    """The label of a chain that is given by its rules."""
    label = Label()
    for rule in rules:
        label = label.extend(next(e for e in edges if e.rule_id == rule and e.src == label.path[-1]))
    return label


def chain_ios(edges: list[Edge], mode: str = "min") -> float:
    """I/O of a chain: scan reads every block of each relation, probe those that hold partners of what came so far, min the cheaper."""
    if mode not in ("scan", "probe", "min"):
        raise ValueError(f"unknown mode of the I/O term: {mode}")
    total_, card = 0.0, 1.0
    for e in edges:
        scan, probe = float(e.blocks), card * ceil(e.fanout / ROWS_PER_BLOCK)
        total_ += {"scan": scan, "probe": probe, "min": min(scan, probe)}[mode]
        card *= e.fanout * e.sigma
    return total_


def _product(xs) -> float:
    out = 1.0
    for x in xs:
        out *= x
    return out


# --- building ----------------------------------------------------------------------------------------------------


def topology(catalog: Catalog, start: list[str], change: Change | None = None, rule_ids: list[str] | None = None) -> list[tuple[str, str, str, str]]:
    """(rule_id, src, dst, origin) of every usable direction of every rule.

    Rules of a deleted relation or column are gone, and so is a deleted relation. Relations of start are one vertex;
    no edge leads back to it. origin is the relation that the hop leaves from.
    """
    gone = {change.relation} if change is not None and change.kind == "drop_relation" else set()
    out = []
    for rule in catalog.rules.values():
        if rule_ids is not None and rule.rule_id not in rule_ids:
            continue
        if gone & {rule.left, rule.right}:
            continue
        if change is not None and change.kind in ("drop_column", "retype") and change.column in rule.columns(change.relation):
            continue
        for a, b in ((rule.left, rule.right), (rule.right, rule.left)):
            if b not in start and a != b:
                out.append((rule.rule_id, START if a in start else a, b, a))
    return out


def build(catalog: Catalog, start: list[str], change: Change, rule_ids: list[str] | None = None, mapped: dict[str, set[str]] | None = None, known: tuple[dict, dict, dict] | None = None) -> list[Edge]:
    """Labelled edges: statistics of the data meet the topology. One small row per rule and relation reaches the driver.

    known is what facts() measured for these rules and relations and perhaps others.
    """
    hops = topology(catalog, start, change, rule_ids)
    used = sorted({h[0] for h in hops})
    if not used:
        return []
    stats, rows, widths = known or facts(catalog, used, sorted({h[2] for h in hops}))
    out = []
    for rule_id, src, dst, origin in hops:
        rule, s = catalog.rules[rule_id], stats[rule_id]
        ahead = rule.left == origin
        ways = {c for r in catalog.rules.values() if r.rule_id in used or rule_ids is None for c in r.columns(dst) if change.relation not in (r.left, r.right)}
        keys = {b for a, b in rule.on} if ahead else {a for a, _ in rule.on}
        end = keys | (mapped or {}).get(dst, set())
        out.append(
            Edge(
                rule_id, src, dst, s["fanout_lr" if ahead else "fanout_rl"], s["sigma"], s["survive_lr" if ahead else "survive_rl"], sum(widths[dst, c] for c in sorted(ways)),
                sum(widths[dst, c] for c in sorted(end)), int(catalog.source_of[origin] != catalog.source_of[dst]), max(1, ceil(rows[dst] / ROWS_PER_BLOCK)),
            )
        )
    return sorted(out, key=lambda e: (e.rule_id, e.src, e.dst))


def facts(catalog: Catalog, rule_ids: list[str], names: list[str]) -> tuple[dict, dict, dict]:
    """Join statistics by rule, rows by relation and widths by column, as the data have them."""
    stats = {r["rule_id"]: r for r in all_join_stats(catalog, rule_ids).collect()}
    return stats, {r["relation"]: r["n_rows"] for r in relation_sizes(catalog, names).collect()}, column_widths(catalog, names)


def column_widths(catalog: Catalog, names: list[str]) -> dict[tuple[str, str], float]:
    from viewmend.stats import width

    out = {}
    for name in names:
        columns = catalog.relations[name].columns
        row = catalog.relations[name].agg(*[F.first(width(catalog, name, c)).alias(c) if catalog.type_of(name, c) != "string" else width(catalog, name, c).alias(c) for c in columns]).first()
        out |= {(name, c): float(row[c] or 0.0) for c in columns}
    return out


def edges_frame(spark: SparkSession, edges: list[Edge]) -> DataFrame:
    return spark.createDataFrame([(e.rule_id, e.src, e.dst, float(e.fanout), float(e.sigma), float(e.survive), float(e.width_way), float(e.width_end), int(e.crosses), int(e.blocks)) for e in edges], EDGE)


# --- searches on frames -------------------------------------------------------------------------------------------


def reachable(edges: DataFrame, start: str = START) -> DataFrame:
    """(relation, hops) of all vertices that start reaches: breadth first, one small join per round."""
    spark = edges.sparkSession
    pairs = [(r["src"], r["dst"]) for r in edges.select("src", "dst").distinct().collect()]  # the graph is metadata
    seen, front, hops = {start: 0}, {start}, 0
    while front:
        hops += 1
        front = {d for s, d in pairs if s in front and d not in seen}
        seen |= dict.fromkeys(front, hops)
    return spark.createDataFrame([(r, h) for r, h in seen.items() if r != start], "relation string, hops long")


LABEL = ("path", "rules", "card", "survive", "msgs", "bytes_way", "bytes", "ios", "raw")


def first_labels(spark: SparkSession, start: str = START) -> DataFrame:
    one = lambda x, t: F.lit(x).cast(t)
    return spark.range(1).select(
        F.lit(start).alias("dst"), F.array(F.lit(start)).alias("path"), F.array().cast("array<string>").alias("rules"), one(1, "double").alias("card"), one(1, "double").alias("survive"),
        one(0, "long").alias("msgs"), one(0, "double").alias("bytes_way"), one(0, "double").alias("bytes"), one(0, "double").alias("ios"), one(1, "double").alias("raw"),
    )


def extend(labels: DataFrame, edges: DataFrame) -> DataFrame:
    """Labels of all chains one edge longer that visit no vertex twice: a broadcast join with the edges, then one projection."""
    e = F.broadcast(edges.select(*[F.col(c).alias(f"e_{c}") for c in edges.columns]))
    rows = labels.join(e, F.col("dst") == F.col("e_src")).where(~F.array_contains("path", F.col("e_dst")))
    card = F.col("card") * F.col("e_fanout") * F.col("e_sigma")
    return rows.select(
        F.col("e_dst").alias("dst"), F.array_append("path", F.col("e_dst")).alias("path"), F.array_append("rules", F.col("e_rule_id")).alias("rules"), card.alias("card"),
        (F.col("survive") * F.col("e_survive") * F.col("e_sigma")).alias("survive"), (F.col("msgs") + F.col("e_crosses")).alias("msgs"),
        (F.col("bytes_way") + ROUNDTRIP * card * F.col("e_width_way")).alias("bytes_way"), (F.col("bytes_way") + ROUNDTRIP * card * F.col("e_width_end")).alias("bytes"),
        (F.col("ios") + F.least(F.col("e_blocks").cast("double"), F.col("card") * F.ceil(F.col("e_fanout") / ROWS_PER_BLOCK))).alias("ios"), (F.col("raw") * F.col("e_fanout") * F.col("e_sigma")).alias("raw"),
    )


def all_chains(edges: DataFrame, start: str = START, max_hops: int | None = None) -> DataFrame:
    """Every simple chain from start with its label, by levels; each level is one broadcast join. Factorial: for small graphs.

    A level is fetched before the next one extends it, so that no level is computed twice; beyond MOST_CHAINS the
    enumeration gives up, and a guided search is the way.
    """
    spark = edges.sparkSession
    n = edges.select("dst").distinct().count()
    level, found = first_labels(spark, start), []
    for _ in range(min(n, max_hops or n)):
        level = extend(level, edges)
        rows = level.limit(MOST_CHAINS + 1 - len(found)).collect()
        found += rows
        if len(found) > MOST_CHAINS:
            raise ValueError(f"more than {MOST_CHAINS} chains")
        if not rows:
            break
        level = spark.createDataFrame(rows, level.schema)
    out = spark.createDataFrame(found, level.schema) if found else None
    return out.withColumn("chain", F.array_join("rules", ">")).withColumn("hops", F.size("rules").cast("long")) if out is not None else first_labels(spark, start).limit(0).withColumn("chain", F.lit("")).withColumn("hops", F.lit(0).cast("long"))


def chains_by_recursion(spark: SparkSession, edges: DataFrame, start: str = START) -> DataFrame:
    """The same chains by a recursive query; Spark limits it to 100 levels and a million rows."""
    edges.createOrReplaceTempView("viewmend_edges")
    return spark.sql(
        f"""WITH RECURSIVE walk(dst, path, rules) AS (
            SELECT dst, array(src, dst), array(rule_id) FROM viewmend_edges WHERE src = '{start}'
            UNION ALL
            SELECT e.dst, array_append(w.path, e.dst), array_append(w.rules, e.rule_id) FROM walk w JOIN viewmend_edges e ON e.src = w.dst WHERE NOT array_contains(w.path, e.dst))
        SELECT dst AS replacement, array_join(rules, '>') AS chain, CAST(size(rules) AS BIGINT) AS hops FROM walk"""
    )


def ext_col(p: Params, extent: Extent, contained: Column | float = 1.0) -> Column:
    if p.ext_mode == "raw_product":
        return F.col("raw")
    size = F.lit(float(extent.left)) * F.col("card")
    both = F.least(F.lit(float(extent.view)) * F.col("survive") * contained, F.lit(float(extent.view)), size)
    return ext_div_col(F.lit(float(extent.view)), size, both, p.wm, p.ws)


def score_col(p: Params, extent: Extent, attr: Column | float = 0.0) -> Column:
    attr = attr if isinstance(attr, Column) else F.lit(float(attr))
    return total_col(p, attr, ext_col(p, extent), F.col("msgs"), F.col("bytes"), F.col("ios"))


def one_shot(chains: DataFrame, edges: DataFrame) -> DataFrame:
    """chain -> card, bytes, ios, msgs, survive computed anew over the complete chain with closed forms (no fold)."""
    e = F.broadcast(edges)
    hops = chains.select("chain", F.posexplode("rules").alias("k", "rule_id"), F.col("path")).withColumn("src", F.expr("path[k]")).withColumn("dst_k", F.expr("path[k + 1]"))
    j = hops.join(e, (hops["rule_id"] == e["rule_id"]) & (hops["src"] == e["src"]) & (hops["dst_k"] == e["dst"]))
    rows = j.groupBy("chain").agg(F.array_sort(F.collect_list(F.struct("k", "fanout", "sigma", "survive", "width_way", "width_end", "crosses", "blocks"))).alias("h"))
    card = "aggregate(slice(h, 1, {}), 1D, (a, x) -> a * x.fanout * x.sigma)"
    return rows.select(
        "chain",
        F.expr(card.format("size(h)")).alias("card"),
        F.expr("aggregate(h, 1D, (a, x) -> a * x.survive * x.sigma)").alias("survive"),
        F.expr("aggregate(h, 0L, (a, x) -> a + x.crosses)").alias("msgs"),
        F.expr(f"aggregate(transform(h, x -> {ROUNDTRIP}D * {card.format('x.k + 1')} * if(x.k + 1 = size(h), x.width_end, x.width_way)), 0D, (a, x) -> a + x)").alias("bytes"),
        F.expr(f"aggregate(transform(h, x -> least(double(x.blocks), {card.format('x.k')} * ceil(x.fanout / {ROWS_PER_BLOCK}))), 0D, (a, x) -> a + x)").alias("ios"),
    )
