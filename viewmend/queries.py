"""Named queries over the given tables; each takes (spark, sf_dir) and returns a DataFrame."""

from __future__ import annotations

import json
import math
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from viewmend import catalog as catalogs
from viewmend import graph, guided, legality, maintain, rewrite, score, spaces, stats
from viewmend.changes import Change, detect
from viewmend.graph import Edge, Extent
from viewmend.streaming import changes as streams
from viewmend.views import AdaptableView, Cond, affected_views, elements_frame

STAND_INS = ["account_holder", "priority_client", "customer_replica", "event_kind"]
CANDIDATES = ("account_holder", "priority_client")
#: The two-hop chain as hops of a delta: relation, its source, clause, bytes shipped per row.
HOPS_A = [("account_holder", "finance", "d.o_custkey = r.holder AND r.amount > 8000", 16.0), ("priority_client", "finance", "d.account_holder_holder = r.client_key", 26.0)]
CHAINS_A = {"A5": ("account_holder",), "A6": ("priority_client",), "A5>A2": ("account_holder", "priority_client"), "A6>A2": ("priority_client", "account_holder")}


def example(spark: SparkSession, sf_dir: str):
    """(catalog, view, labelled edges, extent) of the worked example: customer is dropped."""
    cat, view = spaces.space_a(spark, sf_dir), spaces.customer_bookings()
    return cat, view, rewrite.rule_edges(view, spaces.DROP_CUSTOMER, cat), rewrite.measured_extent(view, spaces.DROP_CUSTOMER, cat)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    cat, view, edges, extent = example(spark, sf_dir)
    return rewrite.frame(spark, rewrite.repair_guided(view, spaces.DROP_CUSTOMER, cat, edges=edges, extent=extent))


def _edges(spark, sf_dir) -> tuple[DataFrame, Extent]:
    _, _, edges, extent = example(spark, sf_dir)
    return graph.edges_frame(spark, edges), extent


def _chains(spark, sf_dir) -> tuple[DataFrame, Extent]:
    edges, extent = _edges(spark, sf_dir)
    return graph.all_chains(edges), extent


def _attr(spark, sf_dir) -> DataFrame:
    """(dst, attr_div) of the replacements that cover something."""
    cat, view = spaces.space_a(spark, sf_dir), spaces.customer_bookings()
    rows = []
    for rule, covered, _ in rewrite.candidates(view, spaces.DROP_CUSTOMER, cat):
        kept = {a.name for a in view.attrs if a.relation != "customer" or a.expr in covered}
        rows.append((rule.right, score.attr_div({a.name: a.weight for a in view.attrs}, kept)))
    return spark.createDataFrame(rows, "dst string, attr_div double")


def _scored(spark, sf_dir, p: score.Params) -> DataFrame:
    chains, extent = _chains(spark, sf_dir)
    rows = chains.join(F.broadcast(_attr(spark, sf_dir)), "dst")
    return rows.withColumn("score", graph.score_col(p, extent, F.col("attr_div"))).withColumnRenamed("dst", "replacement")


# --- catalog and statistics ----------------------------------------------------------------------------------------


def relation_sizes(spark, sf_dir):
    return stats.sizes(spaces.space_b(spark, sf_dir), [*spaces.TABLES, *STAND_INS])


def _of_tables(spark, sf_dir, make) -> DataFrame:
    cat, out = spaces.space_b(spark, sf_dir), None
    for r in spaces.TABLES:
        out = make(cat, r) if out is None else out.unionByName(make(cat, r))
    return out


def column_ndv(spark, sf_dir):
    return _of_tables(spark, sf_dir, stats.distinct_counts)


def column_ndv_sketch(spark, sf_dir):
    """Distinct values by sketch, and whether they are within 6 percent (three standard errors) of the exact number."""
    exact = column_ndv(spark, sf_dir).withColumnRenamed("ndv", "exact_ndv")
    sketch = _of_tables(spark, sf_dir, lambda cat, r: stats.distinct_counts(cat, r, "sketch"))
    near = F.abs(F.col("ndv") - F.col("exact_ndv")) <= F.greatest(F.lit(1.0), 0.06 * F.col("exact_ndv"))
    return sketch.join(F.broadcast(exact), ["relation", "column_name"]).select("relation", "column_name", "exact_ndv", near.alias("near"))


def column_widths(spark, sf_dir):
    return _of_tables(spark, sf_dir, lambda cat, r: stats.ranges(cat, r, ("avg_bytes",))).select("relation", "column_name", F.round("avg_bytes", 6).alias("avg_bytes"))


def _rule_stats(spark, sf_dir, mode):
    s = stats.all_join_stats(spaces.space_b(spark, sf_dir), [f"J{i}" for i in range(1, 22)], mode)
    return s.select("rule_id", "join_rows", *[F.round(c, 12 if c == "selectivity" else 6).alias(c) for c in ("selectivity", "fanout_lr", "fanout_rl", "survive_lr", "survive_rl", "sigma")])


def join_rule_stats(spark, sf_dir):
    return _rule_stats(spark, sf_dir, "exact")


def join_rule_stats_sampled(spark, sf_dir):
    """Fan-out from a sixteenth of the keys beside the exact one, and whether they differ by half of it at most, or the sample is empty."""
    exact = join_rule_stats(spark, sf_dir).select("rule_id", F.col("fanout_lr").alias("exact_fanout"))
    sample = _rule_stats(spark, sf_dir, "sample").select("rule_id", "join_rows", "fanout_lr")
    near = (F.col("join_rows") == 0) | (F.abs(F.col("fanout_lr") - F.col("exact_fanout")) <= 0.5 * F.col("exact_fanout"))
    return sample.join(F.broadcast(exact), "rule_id").select("rule_id", "exact_fanout", near.alias("near"))


def rule_violations(spark, sf_dir):
    """Rows of the left relation without a partner, for every rule."""
    cat, out = spaces.space_b(spark, sf_dir), None
    for rule in cat.rules.values():
        row = cat.check_rule(rule)
        out = row if out is None else out.unionByName(row)
    return out


def proposed_rules(spark, sf_dir):
    """Which of the catalog's rules sketches would propose from left to right, and the exact share of left values that are among the right ones."""
    cat = spaces.space_b(spark, sf_dir)
    pairs = [(r.left, a, r.right, b) for r in cat.rules.values() for a, b in r.on]
    found = cat.propose_rules(pairs).select("left_rel", "left_col", "right_rel", "right_col", F.lit(True).alias("proposed"))
    out = None
    for left, a, right, b in pairs:
        x, y = cat.relations[left].select(F.col(a).alias("v")).distinct(), cat.relations[right].select(F.col(b).alias("v")).distinct()
        row = x.join(y.withColumn("met", F.lit(1)), "v", "left").agg(F.round(F.count("met") / F.count(F.lit(1)), 6).alias("share"))
        row = row.select(F.lit(left).alias("left_rel"), F.lit(a).alias("left_col"), F.lit(right).alias("right_rel"), F.lit(b).alias("right_col"), "share")
        out = row if out is None else out.unionByName(row)
    both = out.join(F.broadcast(found), ["left_rel", "left_col", "right_rel", "right_col"], "left")
    clear = F.abs(F.col("share") - 0.9) > 0.05  # beyond the sketch's error, its answer is certain
    return both.select("left_rel", "left_col", "right_rel", "right_col", "share", F.when(clear, F.coalesce("proposed", F.lit(False))).alias("proposed"))


def fragment_containment(spark, sf_dir):
    cat, out = spaces.space_b(spark, sf_dir), None
    for rule in cat.fragments.values():
        row = stats.containment(cat, rule)
        out = row if out is None else out.unionByName(row)
    return out.select("rule_id", "kind", F.round("share_left", 6).alias("share_left"), F.round("share_right", 6).alias("share_right"))


def _overlap_sides(spark, sf_dir):
    cat = spaces.space_b(spark, sf_dir)
    return cat.relations["account_holder"].select(F.col("holder").alias("k")), cat.relations["priority_client"].select(F.col("client_key").alias("k"))


def overlap_exact(spark, sf_dir):
    return stats.overlap(*_overlap_sides(spark, sf_dir), ["k"])


def overlap_sketch(spark, sf_dir):
    """Overlap by sketches beside the exact one, and whether they differ by a tenth at most."""
    a, b = _overlap_sides(spark, sf_dir)
    both = stats.overlap(a, b, ["k"], "theta").crossJoin(F.broadcast(overlap_exact(spark, sf_dir).withColumnRenamed("n_overlap", "exact_overlap")))
    return both.select("exact_overlap", (F.abs(F.col("n_overlap") - F.col("exact_overlap")) <= 0.1 * F.col("exact_overlap")).alias("near"))


def scan_profile(spark, sf_dir):
    cat = spaces.space_b(spark, sf_dir)
    n = spark.createDataFrame([(r, len(cat.relations[r].columns)) for r in spaces.TABLES], "relation string, n_cols long")
    return stats.sizes(cat, list(spaces.TABLES)).join(F.broadcast(n), "relation")


def _snapshots(spark, sf_dir):
    cat = spaces.space_b(spark, sf_dir)
    old = cat.columns_frame().where(F.col("relation").isin("region", "nation", "customer")).drop("source_id")
    new = old.where("NOT (relation = 'customer' AND column_name = 'c_acctbal') AND relation <> 'region'")
    new = new.withColumn("dtype", F.when((F.col("relation") == "nation") & (F.col("column_name") == "n_nationkey"), "bigint").otherwise(F.col("dtype")))
    return old, new.unionByName(spark.createDataFrame([("customer", "c_email", "string"), ("loyalty", "l_card", "string")], "relation string, column_name string, dtype string"))


def _held_snapshots(spark, sf_dir):
    """The snapshots without columns of which the tables hold no value."""
    cat, held = spaces.space_b(spark, sf_dir), None
    for r in ("region", "nation", "customer"):
        columns = cat.relations[r].columns
        counts = cat.relations[r].agg(*[F.count(c).alias(c) for c in columns])
        row = counts.select(F.explode(F.array(*[F.struct(F.lit(r).alias("relation"), F.lit(c).alias("column_name"), F.col(c).alias("n")) for c in columns])).alias("x")).select("x.*")
        held = row if held is None else held.unionByName(row)
    held = F.broadcast(held.where("n = 0"))
    return [x.join(held, ["relation", "column_name"], "left_anti") for x in _snapshots(spark, sf_dir)]


def schema_diff(spark, sf_dir):
    return catalogs.diff(*_snapshots(spark, sf_dir))


def detected_changes(spark, sf_dir):
    return detect(*_held_snapshots(spark, sf_dir))


def detected_renames(spark, sf_dir):
    """The same difference where the sources declare a column's new name and a relation's."""
    declared = spark.createDataFrame([("customer", "c_acctbal", "c_email"), ("region", None, "loyalty"), ("nation", "n_name", "never")], "relation string, column_name string, new_name string")
    return detect(*_held_snapshots(spark, sf_dir), declared)


def catalog_as_of(spark, sf_dir):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.col("event_id").cast("string").alias("change_id"), "ts")
    versions = spark.createDataFrame([(1, "2024-01-01"), (2, "2024-01-08"), (3, "2024-01-15"), (4, "2024-01-25")], "version int, at string")
    return catalogs.governing_version(events, versions.select("version", F.col("at").cast("timestamp_ntz").alias("valid_from")))


CHANGES = [
    ("c1", "drop_relation", "customer", None), ("c2", "drop_column", "orders", "o_custkey"), ("c3", "rename_column", "customer", "c_name"), ("c4", "add_column", "orders", "o_note"),
    ("c5", "drop_relation", "lineitem", None), ("c6", "add_relation", "loyalty", None), ("c7", "retype", "events", "user_id"), ("c8", "rename_relation", "events", None),
]


def affected(spark, sf_dir):
    """Events as the log of changes, as in catalog_as_of(): each event brings one of the kinds of CHANGES, in turn."""
    kinds = spark.createDataFrame([(str(i), *c[1:]) for i, c in enumerate(CHANGES)], "change_id string, kind string, relation string, column_name string")
    hit = affected_views(elements_frame(spark, spaces.views_of_space_b()), kinds).withColumnRenamed("change_id", "k")  # metadata
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    log = events.select(F.col("event_id").cast("string").alias("change_id"), (F.col("event_id") % len(CHANGES)).cast("string").alias("k")).distinct()
    return log.join(F.broadcast(hit), "k").select("change_id", "view_name", "element")


# --- views and rewritings ------------------------------------------------------------------------------------------


def view_original(spark, sf_dir):
    return spaces.customer_bookings().to_df(spaces.space_a(spark, sf_dir))


def view_by_merge_join(spark, sf_dir):
    """The view with both sides of every join sorted, whatever their size."""
    return spaces.customer_bookings().to_df(spaces.space_a(spark, sf_dir), strategy="merge")


def view_by_hash_join(spark, sf_dir):
    """The view with a hash table per partition of every join's right side."""
    return spaces.customer_bookings().to_df(spaces.space_a(spark, sf_dir), strategy="shuffle_hash")


def _rewritten(spark, sf_dir, chain: str):
    cat, view = spaces.space_a(spark, sf_dir), spaces.customer_bookings()
    path = CHAINS_A[chain]
    rule = next(r for r in cat.replacement_rules("customer") if r.right == path[-1])
    return rewrite.build(view, spaces.DROP_CUSTOMER, cat, tuple(chain.split(">")), (graph.START, *path), rule.supplies())


def rewrite_one_hop(spark, sf_dir):
    return _rewritten(spark, sf_dir, "A5").to_df(spaces.space_a(spark, sf_dir)).withColumnsRenamed({"c_custkey": "holder", "c_acctbal": "amount"})


def rewrite_two_hop(spark, sf_dir):
    return _rewritten(spark, sf_dir, "A5>A2").to_df(spaces.space_a(spark, sf_dir)).withColumnsRenamed({"c_custkey": "client_key", "c_name": "client_name"})


def rewrite_derived_name(spark, sf_dir):
    """The name isn't lost if it can be derived from the key that the replacement has."""
    cat, view = spaces.space_a(spark, sf_dir), spaces.customer_bookings()
    cat.add_dependency("account_holder", "c_name", "format_string('Customer#%09d', holder)")
    rule = next(r for r in cat.replacement_rules("customer") if r.right == "account_holder")
    new = rewrite.build(view, spaces.DROP_CUSTOMER, cat, ("A5",), (graph.START, "account_holder"), rule.supplies())
    return new.to_df(cat)


def _loose(view: AdaptableView) -> AdaptableView:
    """The view with all that customer gives droppable."""
    return replace(view, attrs=tuple(replace(a, droppable=True) for a in view.attrs), rels=tuple(replace(r, droppable=r.name == "customer") for r in view.rels), conds=tuple(replace(c, droppable=True) for c in view.conds))


def rewrite_drop_only(spark, sf_dir):
    return rewrite.drop_only(_loose(spaces.customer_bookings()), spaces.DROP_CUSTOMER).to_df(spaces.space_a(spark, sf_dir))


def rewrite_rename(spark, sf_dir):
    cat, view = spaces.space_a(spark, sf_dir), spaces.customer_bookings()
    view = rewrite.rename(view, Change.rename_relation("customer", "customer_replica"))
    for a, b in (("c_custkey", "rep_key"), ("c_name", "rep_name"), ("c_acctbal", "rep_bal")):
        view = rewrite.rename(view, Change.rename_column("customer_replica", a, b))
    return view.to_df(cat).withColumnsRenamed({"c_custkey": "rep_key", "c_name": "rep_name", "c_acctbal": "rep_bal"})


def rewrite_drop_column(spark, sf_dir):
    """Only the balance column goes: customer stays, and the amount comes from a relation joined by a rule that is left."""
    cat, view = spaces.space_a(spark, sf_dir), spaces.customer_bookings()
    change = Change.drop_column("customer", "c_acctbal")
    rule = next(r for r in cat.replacement_rules("customer") if r.right == "account_holder")
    new = rewrite.build(view, change, cat, ("A5",), (graph.START, "account_holder"), rule.supplies())
    return new.to_df(cat).withColumnsRenamed({"c_acctbal": "amount"})


# --- extents -------------------------------------------------------------------------------------------------------


def _measured(spark, sf_dir):
    cat = spaces.space_a(spark, sf_dir)
    old = spaces.customer_bookings().to_df(cat)
    made = {chain: _rewritten(spark, sf_dir, chain).to_df(cat) for chain in CHAINS_A}
    return score.measured_all(old, {chain: (new, [c for c in old.columns if c in new.columns]) for chain, new in made.items()})


def extent_missing(spark, sf_dir):
    return _measured(spark, sf_dir).select("rewriting", (F.col("n_old") - F.col("n_both")).cast("long").alias("n"))


def extent_surplus(spark, sf_dir):
    return _measured(spark, sf_dir).select("rewriting", (F.col("n_new") - F.col("n_both")).cast("long").alias("n"))


def extent_overlap(spark, sf_dir):
    return _measured(spark, sf_dir).select("rewriting", F.col("n_both").cast("long").alias("n"))


def extent_set_operations(spark, sf_dir):
    """The view and its one-hop rewriting on their common columns, as bags and as sets: rows that both have, and that one has alone."""
    cat = spaces.space_a(spark, sf_dir)
    new = _rewritten(spark, sf_dir, "A5").to_df(cat)
    old = spaces.customer_bookings().to_df(cat).select(*new.columns)
    parts = {"both_bag": old.intersectAll(new), "both_set": old.intersect(new), "old_bag": old.exceptAll(new), "old_set": old.subtract(new), "any_set": old.union(new).distinct()}
    out = None
    for name, part in parts.items():
        row = part.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("kind"), "n")
        out = row if out is None else out.unionByName(row)
    return out


def ext_div_measured(spark, sf_dir):
    d = score.ext_div_col(F.col("n_old").cast("double"), F.col("n_new").cast("double"), F.col("n_both").cast("double"))
    return _measured(spark, sf_dir).select("rewriting", F.round(d, 6).alias("ext_div"))


def ext_div_estimated(spark, sf_dir):
    chains, extent = _chains(spark, sf_dir)
    size = F.lit(extent.left) * F.col("card")
    both = F.least(F.lit(extent.view) * F.col("survive"), F.lit(extent.view), size)
    rows = chains.where(F.col("dst").isin(*CANDIDATES))
    return rows.select(F.col("chain").alias("rewriting"), F.round(size, 6).alias("est_size"), F.round(both, 6).alias("est_overlap"), F.round(graph.ext_col(score.P1, extent), 6).alias("ext_div"))


def estimates_vs_measured(spark, sf_dir):
    e, m = ext_div_estimated(spark, sf_dir), ext_div_measured(spark, sf_dir).withColumnRenamed("ext_div", "measured")
    return e.join(m, "rewriting").select("rewriting", F.col("ext_div").alias("estimated"), "measured", F.round(F.abs(F.col("ext_div") - F.col("measured")), 6).alias("gap"))


def attr_div(spark, sf_dir):
    cat, view, _, _ = example(spark, sf_dir)
    rows = []
    for chain in CHAINS_A:
        rows.append((chain, float(round(rewrite.interface_div(view, _rewritten(spark, sf_dir, chain)), 6))))
    return spark.createDataFrame(rows, "rewriting string, attr_div double")


# --- chains, costs and scores --------------------------------------------------------------------------------------


def msgs_by_chain(spark, sf_dir):
    return _chains(spark, sf_dir)[0].select("chain", F.col("msgs").cast("long").alias("value"))


def bytes_by_chain(spark, sf_dir):
    return _chains(spark, sf_dir)[0].select("chain", F.round("bytes", 6).alias("value"))


def ios_by_chain(spark, sf_dir):
    return _chains(spark, sf_dir)[0].select("chain", F.round("ios", 6).alias("value"))


def msgs_rollup(spark, sf_dir):
    """Chains per source of their replacement and length, with subtotals."""
    cat = spaces.space_b(spark, sf_dir)
    chains = _chains_b(spark, sf_dir)
    of = spark.createDataFrame(list(cat.source_of.items()), "replacement string, source string")
    return chains.join(F.broadcast(of), "replacement").rollup("source", "hops").agg(F.count(F.lit(1)).alias("n"))


def msgs_grouping_sets(spark, sf_dir):
    """Chains per source of their replacement, per length, and in all."""
    cat = spaces.space_b(spark, sf_dir)
    of = spark.createDataFrame(list(cat.source_of.items()), "replacement string, source string")
    rows = _met_chains_b(spark, sf_dir).join(F.broadcast(of), "replacement")
    return rows.groupingSets([["source"], ["hops"], []], "source", "hops").agg(F.count(F.lit(1)).alias("n"))


def score_rewritings(spark, sf_dir):
    return _scored(spark, sf_dir, score.P1).select("chain", "replacement", F.round("score", 6).alias("score"))


SWEEP = {
    "balanced": score.P1, "cost_first": score.P2, "quality_only": score.Params(wq=1.0, wc=0.0), "cost_only": score.Params(wq=0.0, wc=1.0), "interface_only": score.Params(wq=1.0, wc=0.0, wa=1.0, we=0.0),
    "extent_only": score.Params(wq=1.0, wc=0.0, wa=0.0, we=1.0), "messages": score.Params(wq=0.0, wc=1.0, um=0.1, ub=1e-9, ui=1e-9), "bytes": score.Params(wq=0.0, wc=1.0, um=1e-9, ub=0.005, ui=1e-9), "io": score.Params(wq=0.0, wc=1.0, um=1e-9, ub=1e-9, ui=0.1),
}


def score_param_sweep(spark, sf_dir):
    """The best score of each replacement under each parameter set: chains are labelled once and meet all sets."""
    chains, extent = _chains(spark, sf_dir)
    rows = chains.join(F.broadcast(_attr(spark, sf_dir)), "dst").withColumn("ext", graph.ext_col(score.P1, extent))
    sets = spark.createDataFrame([(k, p.wq, p.wc, p.wa, p.we, p.um, p.ub, p.ui) for k, p in SWEEP.items()], "params_id string, wq double, wc double, wa double, we double, um double, ub double, ui double")
    value = F.expr("1 - (wq * (wa * attr_div + we * ext) + wc * (um * msgs + ub * bytes + ui * ios))")
    return rows.crossJoin(F.broadcast(sets)).groupBy("params_id", F.col("dst").alias("replacement")).agg(F.round(F.max(value), 6).alias("score"))


def score_cube(spark, sf_dir):
    """Mean score over parameter sets, replacements and their combinations."""
    return score_param_sweep(spark, sf_dir).cube("params_id", "replacement").agg(F.round(F.avg("score"), 5).alias("mean_score"))


def _topology_b(spark, sf_dir) -> DataFrame:
    cat = spaces.space_b(spark, sf_dir)
    rows = [(rule, src, dst) for rule, src, dst, _ in graph.topology(cat, ["orders", "events"], spaces.DROP_CUSTOMER)]
    return spark.createDataFrame(rows, "rule_id string, src string, dst string")


def reachable_relations(spark, sf_dir):
    return graph.reachable(_topology_b(spark, sf_dir))


def candidate_replacements(spark, sf_dir):
    """The relations that can stand in for customer, what they cover, and how many of its rows they hold."""
    cat, view = spaces.space_b(spark, sf_dir), spaces.customer_bookings(balance_droppable=False)
    found, out = rewrite.candidates(view, spaces.DROP_CUSTOMER, cat), None
    for r, c, ok in found:
        held = cat.relations["customer"].join(cat.relations[r.right], F.col("c_custkey") == F.col(r.supplies()["c_custkey"]), "left_semi").agg(F.count(F.lit(1)).alias("n_held"))
        row = held.select(F.lit(r.right).alias("relation"), F.lit(len(c)).cast("long").alias("n_covered"), F.lit(ok).alias("covers_all"), "n_held")
        out = row if out is None else out.unionByName(row)
    return out


def all_chains_space_a(spark, sf_dir):
    return _chains(spark, sf_dir)[0].select("chain", F.col("dst").alias("replacement"), "hops")


def _met_topology_b(spark, sf_dir) -> DataFrame:
    """The topology without rules under which no rows of the tables meet."""
    met = stats.all_join_stats(spaces.space_b(spark, sf_dir), [f"J{i}" for i in range(1, 22)]).where("join_rows > 0").select("rule_id")
    return _topology_b(spark, sf_dir).join(F.broadcast(met), "rule_id", "left_semi")


def _met_chains_b(spark, sf_dir) -> DataFrame:
    known = [tuple(r) for r in _met_topology_b(spark, sf_dir).select("rule_id", "src", "dst").collect()]  # metadata: two rows a rule
    return graph.chains_by_recursion(spark, spark.createDataFrame(known, "rule_id string, src string, dst string"))


def _chains_b(spark, sf_dir):
    return graph.chains_by_recursion(spark, _topology_b(spark, sf_dir))


def all_chains_space_b(spark, sf_dir):
    return _met_chains_b(spark, sf_dir)


CASES = {
    "between": [["x", "between", [1, 3]], ["x", ">", 3]], "between_left": [["x", "between", [1, 3]], ["x", ">=", 3]], "cycle": [["x", "<", "y", "col"], ["y", "<", "x", "col"]], "soft_cycle": [["x", "<=", "y", "col"], ["y", "<=", "x", "col"], ["x", "<>", "y", "col"]],
    "ordered": [["x", "<", "y", "col"], ["x", ">", 5], ["y", "<", 3]], "ordered_left": [["x", "<", "y", "col"], ["x", ">", 3], ["y", "<", 6]], "chain": [["x", "<", "y", "col"], ["y", "<=", "z", "col"], ["x", ">=", 1], ["z", "<=", 1]], "lists": [["x", "in", [5]], ["y", "in", [2, 3]], ["x", "<", "y", "col"]],
    "null": [["n", "is null"], ["n", ">", 1]], "null_left": [["n", "is null"], ["x", ">", 1]],
    "range": [["x", ">", 5], ["x", "<", 3]], "classes": [["x", "=", "y", "col"], ["y", "=", 1], ["x", "=", 2]], "in_minus": [["x", "in", [1, 2]], ["x", "<>", 1], ["x", "<>", 2]], "point": [["x", ">=", 1], ["x", "<=", 1]],
    "strings": [["s", "=", "a"], ["s", "in", ["a", "b"]]], "dates": [["d", ">", "2024-01-05"], ["d", "<=", "2024-01-05"]], "open_point": [["x", ">=", 1], ["x", "<=", 1], ["x", "<>", 1]], "in_left": [["x", "in", [1, 2, 3]], ["x", ">", 1], ["x", "<>", 2]],
}


def contradiction_check(spark, sf_dir):
    """The cases above, and for each customer whether what is known of them contradicts a view's clauses."""
    cases = spark.createDataFrame([(k, json.dumps(v)) for k, v in CASES.items()], "case_id string, clauses string")
    view = json.dumps([["b", "between", [0, 5000]], ["n", "in", [1, 2, 3, 5, 8, 13, 21]], ["s", "<>", "BUILDING"], ["n", "<", "b", "col"]])[1:-1]
    facts = F.to_json(F.struct(F.col("c_acctbal").alias("b"), F.col("c_nationkey").alias("n"), F.col("c_mktsegment").alias("s")), {"ignoreNullFields": "false"})
    known = F.concat_ws(", ", F.lit(view), *[F.concat(F.lit(f'["{c}", "=", '), F.get_json_object(facts, f"$.{c}"), F.lit("]")) for c in "bn"], F.to_json(F.array(F.lit("s"), F.lit("="), F.col("c_mktsegment"))))
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select(F.col("c_custkey").cast("string").alias("case_id"), F.concat(F.lit("["), known, F.lit("]")).alias("clauses"))
    return legality.check_many(cases.unionByName(customers))


def legal_rewritings(spark, sf_dir):
    """Every chain to a candidate, with the name as an attribute that must stay."""
    cat, _, edges, extent = example(spark, sf_dir)
    view = spaces.customer_bookings(name_droppable=False)
    found = rewrite.repair_two_phase(view, spaces.DROP_CUSTOMER, cat, edges=edges, extent=extent)
    return rewrite.frame(spark, found).select("chain", "legal", "reason")


def legal_by_tolerance(spark, sf_dir):
    """Every chain of the whole catalog to a candidate under each extent tolerance."""
    cat, out = spaces.space_b(spark, sf_dir), []
    edges, extent = rewrite.rule_edges(spaces.customer_bookings(), spaces.DROP_CUSTOMER, cat), rewrite.measured_extent(spaces.customer_bookings(), spaces.DROP_CUSTOMER, cat)
    for tolerance in ("any", "superset", "subset", "equal"):
        for r in rewrite.repair_two_phase(spaces.customer_bookings(tolerance), spaces.DROP_CUSTOMER, cat, edges=edges, extent=extent):
            out.append((tolerance, ">".join(r.chain), r.replacement, r.legal))
    return spark.createDataFrame(out, "tolerance string, chain string, replacement string, legal boolean")


def repair_with_drop(spark, sf_dir):
    """Replacements against leaving out what is gone, for a view whose clause on the lost relation goes too and adds rows."""
    cat, view = spaces.space_a(spark, sf_dir), _loose(spaces.customer_bookings())
    view = replace(view, conds=(*view.conds, Cond("customer", "c_acctbal", ">", 5000, droppable=True)))
    found = rewrite.repair(view, spaces.DROP_CUSTOMER, cat)
    rows = [(r.replacement or "none", ">".join(r.chain), float(round(r.attr_div, 6)), float(round(r.ext_div, 6)), float(round(r.score, 6)), i + 1) for i, r in enumerate(found)]
    return spark.createDataFrame(rows, "replacement string, chain string, attr_div double, ext_div double, score double, rank long")


def rank_rewritings(spark, sf_dir):
    return rewrite.rank(_scored(spark, sf_dir, score.P1)).select("rank", "chain", F.round("score", 6).alias("score"))


def topk_rewritings(spark, sf_dir):
    return rewrite.rank(_scored(spark, sf_dir, score.P2), 3).select("rank", "chain", F.round("score", 6).alias("score"))


def _result(spark, rewritings):
    return spark.createDataFrame([(r.replacement, ">".join(r.chain), float(round(r.score, 6))) for r in rewritings], "replacement string, chain string, score double")


def two_phase_best(spark, sf_dir):
    cat, view, edges, extent = example(spark, sf_dir)
    best: dict[str, rewrite.Rewriting] = {}
    for r in rewrite.repair_two_phase(view, spaces.DROP_CUSTOMER, cat, edges=edges, extent=extent):
        best.setdefault(r.replacement, r)
    return _result(spark, best.values())


def guided_repair(spark, sf_dir):
    cat, view, edges, extent = example(spark, sf_dir)
    return _result(spark, rewrite.repair_guided(view, spaces.DROP_CUSTOMER, cat, score.P2, edges=edges, extent=extent))


def direct_substitution(spark, sf_dir):
    cat, view, edges, extent = example(spark, sf_dir)
    return _result(spark, rewrite.repair_two_phase(view, spaces.DROP_CUSTOMER, cat, max_hops=1, edges=edges, extent=extent))


def fold_equals_total(spark, sf_dir):
    """The folded labels of the worked example beside closed forms over the complete chain."""
    edges, _ = _edges(spark, sf_dir)
    chains = graph.all_chains(edges)
    names = ("card", "bytes", "ios", "msgs", "survive")
    shot = graph.one_shot(chains, edges).select("chain", *[F.col(c).alias(f"s_{c}") for c in names])
    both = chains.join(shot, "chain")
    return both.select("chain", *[F.round(F.col(c).cast("double"), 6).alias(f"folded_{c}") for c in names], *[F.round(F.col(f"s_{c}").cast("double"), 6).alias(f"total_{c}") for c in names])


def _best(spark, sf_dir, mode, p=score.P1, k=1):
    edges, extent = _edges(spark, sf_dir)
    rows = guided.best_chains(edges, p, extent, mode, k).where(F.col("rank") == 1).join(F.broadcast(_attr(spark, sf_dir)), "dst")
    return rows.select(F.col("dst").alias("replacement"), "chain", F.round(F.col("score") - p.wq * p.wa * F.col("attr_div"), 6).alias("score"))


def best_chain_scalar(spark, sf_dir):
    return _best(spark, sf_dir, "scalar")


def best_chain_beam(spark, sf_dir):
    return _best(spark, sf_dir, "beam", score.P2, 3)


def best_chain_hops(spark, sf_dir):
    return _best(spark, sf_dir, "hops")


def _local(spark, sf_dir, found, p, extent):
    attr = {r["dst"]: r["attr_div"] for r in _attr(spark, sf_dir).collect()}
    return spark.createDataFrame([(v, x.chain, round(graph.label_score(x, p, extent, attr[v]), 6)) for v, x in found.items() if v in attr], "replacement string, chain string, score double")


def best_chain_pareto(spark, sf_dir):
    _, _, edges, extent = example(spark, sf_dir)
    found = guided.best_chains_local(edges, score.P2, extent, "pareto")
    return _local(spark, sf_dir, {v: xs[0] for v, xs in found.items()}, score.P2, extent)


def best_chain_dijkstra(spark, sf_dir):
    _, _, edges, extent = example(spark, sf_dir)
    return _local(spark, sf_dir, guided.dijkstra_local(edges, score.P1, extent), score.P1, extent)


def best_chain_space_c(spark, sf_dir):
    """Undominated-label search on complete graphs of 2 to 7 vertices, weighted by the orders of classes of customers."""
    rows, measured = [], spaces.weights(spark, sf_dir)
    for n in range(2, 8):
        for v, xs in guided.best_chains_local(spaces.space_c(n, measured=measured), score.P1, Extent(1000.0, 1000.0), "pareto").items():
            rows.append((n, v, float(round(graph.label_score(xs[0], score.P1, Extent(1000.0, 1000.0)), 6))))
    return spark.createDataFrame(rows, "n long, replacement string, score double")


def guided_vs_exhaustive(spark, sf_dir):
    """Agreement and regret of the searches on complete graphs, weighted by the orders of classes of customers."""
    measured = spaces.weights(spark, sf_dir)
    rows = [(n, mode, v, ok, float(round(r, 9))) for n in range(2, 8) for mode in ("scalar", "pareto") for v, ok, r in guided.agreement(spaces.space_c(n, measured=measured), score.P1, Extent(1000.0, 1000.0), mode)]
    return spark.createDataFrame(rows, "n long, mode string, replacement string, agree boolean, regret double")


def work_counters(spark, sf_dir):
    """Chains that enumeration visits, one by one, on complete graphs, and the bound of what relaxation does instead."""
    rows = []
    for n in range(2, 10):
        rows.append((n, guided.exhaustive_local(spaces.space_c(n), score.P1, Extent(1000.0, 1000.0))[1], (n - 1) * n * (n - 1)))
    return spark.createDataFrame(rows, "n long, chains long, relaxation_bound long")


def fold_gaps(spark, sf_dir):
    """Of every simple chain of each space, whether the label folded edge by edge is that of the closed form over all edges."""
    view, rows = spaces.customer_bookings(), []
    named = [(name, rewrite.rule_edges(view, spaces.DROP_CUSTOMER, make(spark, sf_dir))) for name, make in (("A", spaces.space_a), ("B", spaces.space_b))]
    for name, edges in [*named, *((f"C{n}", spaces.space_c(n)) for n in range(2, 8))]:
        by_source: dict[str, list[Edge]] = {}
        for e in edges:
            by_source.setdefault(e.src, []).append(e)
        stack, chains, worst = [(graph.Label(), [])], 0, 0.0
        while stack:
            label, taken = stack.pop()
            for e in by_source.get(label.path[-1], []):
                if e.dst not in label.path:
                    longer, all_ = label.extend(e), [*taken, e]
                    whole = graph.closed_label(all_)
                    gaps = [abs(getattr(longer, c) - getattr(whole, c)) / max(1.0, abs(getattr(whole, c))) for c in ("card", "survive", "msgs", "bytes", "ios", "raw")]
                    chains, worst = chains + 1, max(worst, *gaps)
                    stack.append((longer, all_))
        rows.append((name, chains, worst < 1e-9))
    return spark.createDataFrame(rows, "space string, chains long, equal boolean")


def fold_raw_product(spark, sf_dir):
    """The score with the plain product of edge factors as its extent term, folded along each chain and over the whole chain at once."""
    edges, extent = _edges(spark, sf_dir)
    chains, p = graph.all_chains(edges), score.Params(ext_mode="raw_product")
    shot = graph.one_shot(chains, edges).select("chain", *[F.col(c).alias(f"s_{c}") for c in ("card", "bytes", "ios", "msgs")])
    whole = score.total_col(p, F.lit(0.0), F.col("s_card"), F.col("s_msgs"), F.col("s_bytes"), F.col("s_ios"))
    return chains.join(shot, "chain").select("chain", F.round(graph.score_col(p, extent), 6).alias("folded"), F.round(whole, 6).alias("one_shot"))


def score_normalised(spark, sf_dir):
    """Scores whose cost factors are brought to 0..1 first: by bounds known before the search, and by the spread over all rewritings."""
    cat, view, edges, extent = example(spark, sf_dir)
    most = len({e.dst for e in edges if e.dst in CANDIDATES})
    bounded = score.Params(scale=score.fixed_scales([e for e in edges if e.dst in CANDIDATES], score.P1, most))
    chains = graph.all_chains(graph.edges_frame(spark, edges)).join(F.broadcast(_attr(spark, sf_dir)), "dst").withColumn("ext", graph.ext_col(score.P1, extent))
    chains = chains.withColumn("fixed", score.total_col(bounded, F.col("attr_div"), F.col("ext"), F.col("msgs"), F.col("bytes"), F.col("ios")))
    spread = score.minmax(chains.select("chain", "dst", "attr_div", "ext", "fixed", "msgs", "bytes", "ios"), ["msgs", "bytes", "ios"])
    even = score.Params(um=1 / 3, ub=1 / 3, ui=1 / 3)
    value = score.total_col(even, F.col("attr_div"), F.col("ext"), F.col("msgs"), F.col("bytes"), F.col("ios"))
    return spread.select("chain", F.col("dst").alias("replacement"), F.round("fixed", 6).alias("fixed"), F.round(value, 6).alias("spread"))


def calibrated_units(spark, sf_dir):
    """Unit costs fitted to maintenance runs of four deltas, counted hop by hop, whose time is a known mix of what was counted."""
    cat, runs = spaces.space_a(spark, sf_dir), []
    for status in ("F", "O", "P", None):
        rows = cat.relations["orders"] if status is None else cat.relations["orders"].where(F.col("o_orderstatus") == status)
        for n in (1, 2):
            found = maintain.observe(spaces.customer_bookings(), cat, "orders", rows, HOPS_A[:n])
            m, b, i = (float(sum(x[k] for x in found)) for k in (1, 3, 4))
            runs.append((m, b / 1000, i, 0.5 * m + 0.25 * b / 1000 + 0.125 * i))
    names = ("message", "kilobyte", "block")
    return spark.createDataFrame([(n, float(round(u, 3))) for n, u in zip(names, score.calibrate(runs), strict=True)], "unit string, cost double")


def rewritings_generated(spark, sf_dir):
    """How many rewritings each strategy builds: one per chain to a candidate, or at most one per candidate."""
    rows = []
    for name, make in (("A", spaces.space_a), ("B", spaces.space_b)):
        cat, view = make(spark, sf_dir), spaces.customer_bookings()
        edges, extent = rewrite.rule_edges(view, spaces.DROP_CUSTOMER, cat), Extent(1000.0, 1000.0)
        rows.append((name, "two_phase", len(rewrite.repair_two_phase(view, spaces.DROP_CUSTOMER, cat, edges=edges, extent=extent))))
        rows.append((name, "guided", len(rewrite.repair_guided(view, spaces.DROP_CUSTOMER, cat, edges=edges, extent=extent))))
    return spark.createDataFrame(rows, "space string, strategy string, n_rewritings long")


def search_growth(spark, sf_dir):
    """Work on complete graphs of 2 to 12 vertices: chains that enumeration would visit, relaxations that the search makes, and their bound."""
    rows = []
    for n in range(2, 13):
        c = guided.Counters()
        guided.best_chains_local(spaces.space_c(n), score.P1, Extent(1000.0, 1000.0), counters=c)
        rows.append((n, sum(math.perm(n - 1, k) for k in range(1, n)), c.relaxations, (n - 1) * n * (n - 1)))
    return spark.createDataFrame(rows, "n long, chains long, relaxations long, relaxation_bound long")


def large_space_search(spark, sf_dir):
    """The search in sparse spaces of 100, 1,000 and 10,000 relations: what it reaches and how many relaxations it takes, weighted by the orders of classes of customers."""
    rows, measured = [], spaces.weights(spark, sf_dir)
    for n in (100, 1_000, 10_000):
        c, edges = guided.Counters(), spaces.sparse_space(n, measured=measured)
        found = guided.dijkstra_local(edges, score.P1, Extent(1000.0, 1000.0))
        guided.best_chains_local(edges, score.P1, Extent(1000.0, 1000.0), counters=c)
        rows.append((n, len(found), c.relaxations))
    return spark.createDataFrame(rows, "n long, n_reached long, relaxations long")


def guided_vs_exhaustive_catalogs(spark, sf_dir):
    """Agreement and regret of the guided searches on the catalogs, under both parameter sets."""
    rows = []
    for name, make in (("A", spaces.space_a), ("B", spaces.space_b)):
        cat, view = make(spark, sf_dir), spaces.customer_bookings()
        edges, extent = rewrite.rule_edges(view, spaces.DROP_CUSTOMER, cat), rewrite.measured_extent(view, spaces.DROP_CUSTOMER, cat)
        for params, p in (("P1", score.P1), ("P2", score.P2)):
            for mode in ("scalar", "pareto"):
                rows += [(name, params, mode, v, ok, float(round(r, 9))) for v, ok, r in guided.agreement(edges, p, extent, mode)]
    return spark.createDataFrame(rows, "space string, params string, mode string, replacement string, agree boolean, regret double")


KINDS_OF_CHANGE = {
    "drop_customer": spaces.DROP_CUSTOMER, "drop_orders": Change.drop_relation("orders"), "drop_balance": Change.drop_column("customer", "c_acctbal"), "drop_o_custkey": Change.drop_column("orders", "o_custkey"),
    "rename_customer": Change.rename_relation("customer", "client"), "rename_name": Change.rename_column("customer", "c_name", "c_label"), "add_relation": Change.add_relation("loyalty"), "add_column": Change.add_column("customer", "c_email"),
    "retype_balance_to_text": Change.retype("customer", "c_acctbal", "string"), "retype_key_to_int": Change.retype("customer", "c_custkey", "int"),
}


def repair_every_kind(spark, sf_dir):
    """What becomes of the view under every kind of change: its rewritings, and the first one's replacement and chain."""
    cat, view, rows = spaces.space_a(spark, sf_dir), spaces.customer_bookings(), []
    for change_id, change in KINDS_OF_CHANGE.items():
        found = rewrite.repair(view, change, cat)
        best = found[0] if found else None
        rows.append((change_id, change.kind, len(found), best.replacement if best else None, ">".join(best.chain) if best else None, bool(best and best.view != view)))
    return spark.createDataFrame(rows, "change_id string, kind string, n_rewritings long, replacement string, chain string, changed boolean")


def costs_estimated_vs_observed(spark, sf_dir):
    """Rows, bytes and I/O of each hop of the two-hop chain: estimated from the rules' statistics, and counted for all orders as one delta."""
    cat = spaces.space_a(spark, sf_dir)
    facts = {r["rule_id"]: r for r in stats.all_join_stats(cat, ["A5", "A2"]).collect()}
    n = float(cat.relations["orders"].count())
    one, two = facts["A5"], facts["A2"]
    first = n * one["fanout_lr"]
    estimated = [first, first * two["fanout_rl"] * two["sigma"]]  # the rule's clause is part of the second hop's estimate, of the first hop's run
    found = maintain.observe(spaces.customer_bookings(), cat, "orders", cat.relations["orders"], HOPS_A)
    rows = []
    for hop, (est, (relation, _, rows_, bytes_, ios)) in enumerate(zip(estimated, found, strict=True), 1):
        width = HOPS_A[hop - 1][3]
        rows.append((hop, relation, round(est, 3), rows_, round(2 * est * width, 3), float(bytes_), float(ios)))
    return spark.createDataFrame(rows, "hop long, relation string, est_rows double, n_rows long, est_bytes double, bytes double, ios double")


def hop_running_cost(spark, sf_dir):
    """Bytes of each hop of each chain, summed up along it."""
    edges, _ = _edges(spark, sf_dir)
    chains = graph.all_chains(edges)
    hops = chains.select("chain", F.posexplode("rules").alias("k", "rule_id"), "path", "hops").withColumn("src", F.expr("path[k]")).withColumn("dst", F.expr("path[k + 1]"))
    rows = hops.join(F.broadcast(edges), ["rule_id", "src", "dst"])
    along = Window.partitionBy("chain").orderBy("k").rowsBetween(Window.unboundedPreceding, 0)
    card = F.aggregate(F.collect_list(F.col("fanout") * F.col("sigma")).over(along), F.lit(1.0), lambda a, x: a * x)
    rows = rows.withColumn("b", 2 * card * F.when(F.col("k") + 1 == F.col("hops"), F.col("width_end")).otherwise(F.col("width_way")))
    return rows.select("chain", (F.col("k") + 1).cast("long").alias("hop"), F.round(F.sum("b").over(along), 6).alias("running_bytes"))


def chain_text(spark, sf_dir):
    chains, _ = _chains(spark, sf_dir)
    return chains.select("chain", F.concat_ws(" -> ", "path").alias("route"), F.format_string("%s/%d", F.upper("dst"), F.size("rules")).alias("tag"))


def column_mapping(spark, sf_dir):
    """What each stand-in gives for each column of customer, through a map, and how many values of each."""
    cat = spaces.space_b(spark, sf_dir)
    rows = [(r.rule_id, r.right, list(r.supplies().items())) for r in cat.fragments.values()]
    df = spark.createDataFrame(rows, "rule_id string, replacement string, pairs array<struct<l:string,r:string>>")
    df = df.withColumn("m", F.map_from_entries("pairs"))
    df = df.select("rule_id", "replacement", F.element_at("m", "c_custkey").alias("key"), F.element_at("m", "c_name").alias("name"), F.element_at("m", "c_acctbal").alias("balance"))
    counts = None
    for r in cat.fragments.values():
        gives = r.supplies()
        n = [F.count(gives[c] if c in gives else F.lit(None)).alias(a) for c, a in (("c_custkey", "n_keys"), ("c_name", "n_names"), ("c_acctbal", "n_balances"))]
        row = cat.relations[r.right].agg(*n).withColumn("rule_id", F.lit(r.rule_id))
        counts = row if counts is None else counts.unionByName(row)
    return df.join(F.broadcast(counts), "rule_id")


def label_dominance(spark, sf_dir):
    """Pairs of chains to one replacement of which the first is no worse in any component: a theta join of labels."""
    chains, _ = _chains(spark, sf_dir)
    a, b = chains.alias("a"), chains.alias("b")
    no_worse = (F.col("a.survive") >= F.col("b.survive")) & (F.col("a.msgs") <= F.col("b.msgs")) & (F.col("a.bytes") <= F.col("b.bytes")) & (F.col("a.ios") <= F.col("b.ios"))
    return a.join(b, (F.col("a.dst") == F.col("b.dst")) & (F.col("a.chain") != F.col("b.chain")) & no_worse).select(F.col("a.chain").alias("better"), F.col("b.chain").alias("worse"))


def chains_udtf(spark, sf_dir):
    """Chains as a table function: one row per chain of the whole catalog under whose rules rows meet, at most three hops."""
    from pyspark.sql.functions import udtf

    hops = [(r["rule_id"], r["src"], r["dst"]) for r in _met_topology_b(spark, sf_dir).collect()]

    @udtf(returnType="chain string, replacement string, hops int")
    class Chains:
        def eval(self, start: str, most: int):
            stack = [((), (start,))]
            while stack:
                rules, path = stack.pop()
                for r, s, d in hops:
                    if s == path[-1] and d not in path and len(rules) < most:
                        yield ">".join((*rules, r)), d, len(rules) + 1
                        stack.append(((*rules, r), (*path, d)))

    return Chains(F.lit(graph.START), F.lit(3))


def repair_batch(spark, sf_dir):
    """Every relation of the whole catalog dropped from every view that uses it, searched in one job.

    Edges and extents are measured as for a single repair, edges once for all problems. A problem has a row for each of its candidates that a
    chain leads to, judged and ranked like repair_guided; without a candidate it has none.
    """
    cat = spaces.space_b(spark, sf_dir)
    known = graph.facts(cat, sorted(cat.rules), sorted({r for x in cat.rules.values() for r in (x.left, x.right)}))
    rows, problems = [], {}
    for view in spaces.views_of_space_b():
        for gone in view.relations():
            change = Change.drop_relation(gone)
            if not rewrite.candidates(view, change, cat):
                continue
            edges, extent = rewrite.rule_edges(view, change, cat, known), rewrite.measured_extent(view, change, cat)
            problem = f"{view.name}/{gone}"
            problems[problem] = (view, change, edges, extent)
            rows += [
                (problem, extent.view, extent.left, e.rule_id, e.src, e.dst, float(e.fanout), float(e.sigma), float(e.survive), float(e.width_way), float(e.width_end), e.crosses, e.blocks) for e in edges
            ]
    frame = spark.createDataFrame(rows, f"problem_id string, view_size double, left_size double, {graph.EDGE}")
    best = {(r["problem_id"], r["replacement"]): r["chain"] for r in guided.batch(frame, score.P1).where("rank = 1").collect()}
    out = []
    for problem, (view, change, edges, extent) in problems.items():
        judged = []
        for rule, _, _ in rewrite.candidates(view, change, cat):
            if (problem, rule.right) in best:
                label = graph.label_of(edges, best[problem, rule.right].split(">"))
                judged.append(rewrite.judge(view, change, cat, label, rule, extent, score.P1))
        out += [(problem, r.replacement, ">".join(r.chain), round(float(r.score), 6), r.legal, r.reason, i + 1) for i, r in enumerate(rewrite.ranked(judged))]
    return spark.createDataFrame(out, "problem_id string, replacement string, chain string, score double, legal boolean, reason string, rank int")


# --- maintenance and streams ---------------------------------------------------------------------------------------


def delta_maintain_insert(spark, sf_dir):
    """The extent over older orders, maintained under the insertion of all later ones."""
    cat, view = spaces.space_a(spark, sf_dir), spaces.customer_bookings()
    orders = cat.relations["orders"]
    late = F.col("o_orderdate") >= F.lit("1998-01-01").cast("timestamp_ntz")
    before = view.to_df(cat, {"orders": orders.where(~late)})
    return maintain.apply_delta(before, view, cat, "orders", inserts=orders.where(late))


def delta_maintain_delete(spark, sf_dir):
    """The extent maintained under the deletion of ten customers' orders."""
    cat, view = spaces.space_a(spark, sf_dir), spaces.customer_bookings()
    return maintain.apply_delta(view.to_df(cat), view, cat, "orders", deletes=cat.relations["orders"].where("o_custkey <= 10"))


def maintenance_observed(spark, sf_dir):
    """Cost of all orders as one delta along the two-hop chain, counted hop by hop."""
    cat = spaces.space_a(spark, sf_dir)
    found = maintain.observe(spaces.customer_bookings(), cat, "orders", cat.relations["orders"], HOPS_A)
    return spark.createDataFrame([(r, m, n, float(b), float(i)) for r, m, n, b, i in found], "relation string, msgs long, n_rows long, bytes double, ios double")


def _events(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/events.parquet")


def delta_tumbling(spark, sf_dir):
    return streams.tumbling(_events(spark, sf_dir)).withColumn("window_start", F.date_format("window_start", "yyyy-MM-dd HH:mm:ss"))


def delta_sliding(spark, sf_dir):
    return streams.sliding(_events(spark, sf_dir)).withColumn("window_start", F.date_format("window_start", "yyyy-MM-dd HH:mm:ss"))


def delta_session(spark, sf_dir):
    return streams.sessions(_events(spark, sf_dir)).withColumn("window_start", F.date_format("window_start", "yyyy-MM-dd HH:mm:ss"))


def delta_by_day(spark, sf_dir):
    day = F.date_format(F.date_trunc("day", "ts"), "yyyy-MM-dd")
    return _events(spark, sf_dir).groupBy(day.alias("day")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 2).alias("total"))


def props_extract(spark, sf_dir):
    k = F.from_json("props", "k int")["k"]
    return _events(spark, sf_dir).groupBy("event_type").agg(F.sum(k).alias("sum_k"), F.count(k).alias("n"))


_NAMES = [
    fold_gaps, view_by_merge_join, view_by_hash_join, msgs_grouping_sets, extent_set_operations, detected_renames, overlap_exact, legal_by_tolerance, repair_with_drop, fold_raw_product, score_normalised, calibrated_units, rewritings_generated, search_growth, large_space_search,
    guided_vs_exhaustive_catalogs, repair_every_kind, costs_estimated_vs_observed,
    relation_sizes, column_ndv, column_ndv_sketch, column_widths, join_rule_stats, join_rule_stats_sampled, rule_violations, proposed_rules, fragment_containment, overlap_sketch, scan_profile,
    schema_diff, detected_changes, catalog_as_of, view_original, rewrite_one_hop, rewrite_two_hop, rewrite_derived_name, rewrite_drop_only, rewrite_rename, rewrite_drop_column, extent_missing,
    extent_surplus, extent_overlap, ext_div_measured, ext_div_estimated, estimates_vs_measured, attr_div, msgs_by_chain, bytes_by_chain, ios_by_chain, msgs_rollup, score_rewritings, score_param_sweep,
    score_cube, reachable_relations, candidate_replacements, all_chains_space_a, all_chains_space_b, contradiction_check, legal_rewritings, rank_rewritings, topk_rewritings, two_phase_best,
    guided_repair, direct_substitution, fold_equals_total, best_chain_scalar, best_chain_beam, best_chain_pareto, best_chain_hops, best_chain_dijkstra, best_chain_space_c, guided_vs_exhaustive,
    work_counters, hop_running_cost, chain_text, column_mapping, label_dominance, chains_udtf, repair_batch, delta_maintain_insert, delta_maintain_delete, maintenance_observed, delta_tumbling,
    delta_sliding, delta_session, delta_by_day, props_extract,
]


def queries():
    return {f.__name__: f for f in _NAMES} | {"affected_views": affected}
