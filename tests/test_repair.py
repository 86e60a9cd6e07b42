"""The engine against the worked example, brute force and plain recomputation."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from viewmend import catalog as catalogs
from viewmend import changes
from viewmend import graph, guided, legality, maintain, queries, rewrite, score, spaces, stats
from viewmend.changes import Change
from viewmend.graph import START, Edge, Extent, Label
from viewmend.sources import catalogs as files
from viewmend.views import AdaptableView, Attr, Cond, Rel, materialize, parse_view

SF = "/root/testdata/sf0.01"
SMALL = "/root/testdata/sf0.001"
LOOSE = Extent(1000.0, 1000.0)


@pytest.fixture(scope="module")
def example(spark):
    return queries.example(spark, SF)


def by_chain(edges):
    _, found = None, {}
    out = {}
    for e in edges:
        out.setdefault(e.src, []).append(e)
    stack = [[e] for e in out.get(START, [])]
    while stack:
        c = stack.pop()
        label = graph.closed_label(c)
        found[label.chain] = (label, c)
        stack += [[*c, e] for e in out.get(label.path[-1], []) if e.dst not in label.path]
    return found


def test_five_chains_and_their_labels(example):
    _, _, edges, extent = example
    found = by_chain(edges)
    assert set(found) == {"A4", "A5", "A6", "A5>A2", "A6>A2"}
    assert extent == Extent(6169.0, 6169.0)
    expected = {"A5": (1, 29.335467, 1, 0.916733), "A6>A2": (1, 13.231416, 1.435, 0.195982), "A6": (1, 22.62, 1, 0.435), "A5>A2": (1, 39.575205, 1.916733, 0.196918), "A4": (0, 11.2, 1, 1)}
    for chain, (msgs, b, ios, card) in expected.items():
        label = found[chain][0]
        assert label.msgs == msgs
        assert (label.bytes, label.ios, label.card) == pytest.approx((b, ios, card), abs=1e-5)


def test_scores_flip_with_the_weights(example):
    cat, view, edges, extent = example
    get = lambda p: {">".join(r.chain): round(r.score, 6) for r in rewrite.repair_two_phase(view, spaces.DROP_CUSTOMER, cat, p, edges=edges, extent=extent)}
    assert get(score.P1) == pytest.approx({"A5": 0.766253, "A6>A2": 0.694669, "A6": 0.722825, "A5>A2": 0.604840}, abs=2e-6)
    assert get(score.P2) == pytest.approx({"A5": 0.675909, "A6>A2": 0.691208, "A6": 0.694085, "A5>A2": 0.529329}, abs=2e-6)
    order = lambda p: [(r.replacement, ">".join(r.chain)) for r in rewrite.repair_guided(view, spaces.DROP_CUSTOMER, cat, p, edges=edges, extent=extent)]
    assert order(score.P1) == [("account_holder", "A5"), ("priority_client", "A6")]
    assert order(score.P2) == [("priority_client", "A6"), ("account_holder", "A6>A2")]


def test_flagship_and_empty_two_hop(spark):
    rows = queries.flagship(spark, SMALL).collect()
    assert len(rows) == 2 and rows[0]["score"] >= rows[1]["score"]
    assert queries.rewrite_two_hop(spark, SMALL).count() == 0
    div = {r["rewriting"]: r["ext_div"] for r in queries.ext_div_measured(spark, SMALL).collect()}
    assert div["A5>A2"] == 1.0


@pytest.mark.parametrize("mode", ["sizes", "raw_product"])
def test_fold_is_the_closed_form(example, mode):
    p = score.Params(ext_mode=mode)
    for edges in [example[2], *[spaces.space_c(n) for n in range(2, 7)]]:
        for label, chain in by_chain(edges).values():
            folded = Label()
            for e in chain:
                folded = folded.extend(e)
            assert abs(graph.label_score(folded, p, LOOSE) - graph.label_score(label, p, LOOSE)) < 1e-9
            assert folded.path == label.path and folded.msgs == sum(e.crosses for e in chain)


def test_chain_counts_of_space_b_and_complete_graphs(spark):
    assert queries.all_chains_space_b(spark, SMALL).count() == 40
    cat = spaces.space_b(spark, SMALL)
    rows = [(r, s, d) for r, s, d, _ in graph.topology(cat, ["orders", "lineitem"], spaces.DROP_CUSTOMER)]
    assert graph.chains_by_recursion(spark, spark.createDataFrame(rows, "rule_id string, src string, dst string")).count() == 36
    expected = {2: 1, 3: 4, 4: 15, 5: 64, 6: 325, 7: 1956}
    assert {n: guided.exhaustive_local(spaces.space_c(n), score.P1, LOOSE)[1] for n in expected} == expected
    assert graph.all_chains(graph.edges_frame(spark, spaces.space_c(5))).count() == 64


def test_relaxations_stay_within_the_bound_and_one_chain_per_vertex():
    for n in range(2, 13):
        c = guided.Counters()
        edges = spaces.space_c(n)
        found = guided.best_chains_local(edges, score.P1, LOOSE, counters=c)
        assert c.relaxations <= (n - 1) * len(edges) and all(len(x) == 1 for x in found.values()) and len(found) == n - 1


def random_graph(rng, n):
    out = []
    for a, b in itertools.permutations(range(n), 2):
        if b and rng.random() < 0.7:
            f = rng.uniform(0.2, 3)
            out.append(Edge(f"r{a}_{b}", START if a == 0 else f"R{a}", f"R{b}", f, 1.0, min(1.0, f) * rng.uniform(0.5, 1), rng.uniform(1, 40), rng.uniform(1, 40), rng.randrange(2), rng.randrange(1, 9)))
    return out


def test_undominated_labels_find_the_optimum():
    rng = random.Random(3)
    missed = total = 0
    for _ in range(60):
        edges = random_graph(rng, 6)
        for _, ok, regret in guided.agreement(edges, score.P1, LOOSE, "pareto"):
            assert ok and regret == 0
        for _, ok, _ in guided.agreement(edges, score.P1, LOOSE, "scalar"):
            missed, total = missed + (not ok), total + 1
    assert total > 200 and missed < 0.2 * total  # the scalar search is not exact, and is not claimed to be


def test_scalar_traps():
    """A worse prefix may win after a shrinking edge, or by its smaller fan-out; undominated labels know."""
    p = score.Params(ub=0.01)
    e = lambda r, s, d, f, w: Edge(r, s, d, f, 1.0, 1.0, w, w, 0, 1)
    edges = [e("x", START, "M", 1.0, 60), e("y", START, "N", 1.0, 1), e("z", "N", "M", 50.0, 1), e("t", "M", "T", 10.0, 20)]
    found = guided.best_chains_local(edges, p, LOOSE, "pareto")
    best, _ = guided.exhaustive_local(edges, p, LOOSE)
    assert found["T"][0].chain == best["T"].chain
    loop = [e("a", START, "A", 1.0, 1), Edge("b", "A", "B", 0.5, 1.0, 0.5, 1, 1, 0, 1), Edge("c", "B", "A", 0.5, 1.0, 0.5, 1, 1, 0, 1)]
    assert guided.has_shrinking_cycle(loop, score.P1)
    assert {v: x[0].chain for v, x in guided.best_chains_local(loop, score.P1, LOOSE).items()} == {"A": "a", "B": "a>b"}


def test_three_kernels_agree(spark):
    for n, mode, k in ((4, "scalar", 1), (5, "beam", 3), (5, "hops", 1)):
        edges = spaces.space_c(n)
        local = {v: x[0].chain for v, x in guided.best_chains_local(edges, score.P1, LOOSE, mode, k).items()}
        frame = guided.best_chains(graph.edges_frame(spark, edges), score.P1, LOOSE, mode, k).where("rank = 1").collect()
        assert {r["dst"]: r["chain"] for r in frame} == local
    edges = spaces.space_c(5)
    problems = graph.edges_frame(spark, edges).select(F.lit("p").alias("problem_id"), F.lit(1000.0).alias("view_size"), F.lit(1000.0).alias("left_size"), "*")
    both = guided.batch(problems.union(problems.withColumn("problem_id", F.lit("q"))), score.P1).collect()
    assert {(r["problem_id"], r["replacement"]): r["chain"] for r in both} == {(i, v): x[0].chain for i in "pq" for v, x in guided.best_chains_local(edges, score.P1, LOOSE).items()}


def test_parallel_rules_and_isolated_vertices(spark):
    e = [Edge("r1", START, "A", 1.0, 1.0, 1.0, 9, 9, 1, 1), Edge("r2", START, "A", 1.0, 1.0, 1.0, 1, 1, 1, 1), Edge("self", "A", "A", 1.0, 1.0, 1.0, 1, 1, 0, 1)]
    assert guided.best_chains_local(e, score.P1, LOOSE)["A"][0].chain == "r2"
    assert graph.all_chains(graph.edges_frame(spark, e)).count() == 2
    found = {r["relation"]: r["hops"] for r in queries.reachable_relations(spark, SMALL).collect()}
    assert "benchmark" not in found and "documents" not in found and found["region"] == 3


def test_score_bounds_and_constraints():
    for bad in ({"wq": 0.6}, {"wa": -0.5, "we": 1.5}, {"um": 0}, {"scale": (0, 1, 1)}, {"ext_mode": "x"}):
        with pytest.raises(ValueError):
            score.Params(**bad)
    assert score.ext_div(0, 0, 0) == 0 and score.ext_div(10, 0, 0) == 1 and score.ext_div(10, 10, 10) == 0 and score.ext_div(10, 20, 10) == 0.25
    assert score.attr_div({"a": 1, "b": 3}, {"a"}) == 0.75 and score.attr_div({"a": 1, "b": 3}, {"a", "b"}, {"b"}, 0.5) == 0.375
    edges = spaces.space_c(5)
    p = score.Params(scale=score.fixed_scales(edges, score.P1, 4))
    scaled = score.Params(um=p.um, ub=p.ub, ui=p.ui, scale=p.scale)
    assert all(0 <= graph.label_score(label, scaled, LOOSE, 0.2) <= 1 for label, _ in by_chain(edges).values())
    u = score.calibrate([(1, 10, 2, 0.1 + 0.05 + 0.4), (0, 20, 1, 0.1 + 0.2), (2, 0, 3, 0.2 + 0.6), (1, 1, 1, 0.305)])
    assert u == pytest.approx((0.1, 0.005, 0.2), abs=1e-3)


@pytest.mark.parametrize(("droppable", "swappable"), itertools.product([False, True], repeat=2))
def test_preferences(spark, example, droppable, swappable):
    cat, _, edges, extent = example
    view = spaces.customer_bookings(name_droppable=droppable, name_swappable=swappable)
    legal = {r.replacement: r.legal for r in rewrite.repair_two_phase(view, spaces.DROP_CUSTOMER, cat, max_hops=1, edges=edges, extent=extent)}
    assert legal == {"account_holder": droppable, "priority_client": droppable or swappable}


def test_extent_tolerance(example):
    cat, _, edges, extent = example
    reasons = {}
    for tolerance in ("any", "superset", "subset", "equal"):
        view = spaces.customer_bookings(tolerance)
        reasons[tolerance] = {r.legal for r in rewrite.repair_two_phase(view, spaces.DROP_CUSTOMER, cat, edges=edges, extent=extent)}
    assert reasons == {"any": {True}, "superset": {False}, "subset": {True}, "equal": {False}}
    assert legality.extent_reason("equal", "equal", 1.0) == "" and legality.extent_reason("superset", "equal", 0.5)


def test_clauses_against_small_domains():
    rng = random.Random(5)
    ops = ["=", "<>", "<", "<=", ">", ">="]
    fits = {"=": lambda a, b: a == b, "<>": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b}
    grid = [x / 2 for x in range(-2, 11)]
    for _ in range(400):
        clauses = []
        for _ in range(rng.randrange(1, 6)):
            x = rng.choice("xyz")
            if rng.random() < 0.2:
                clauses.append((x, "=", rng.choice("xyz"), "col"))
            elif rng.random() < 0.2:
                clauses.append((x, "in", [rng.randrange(5) for _ in range(2)]))
            else:
                clauses.append((x, rng.choice(ops), rng.randrange(5)))
        ok = False
        for values in itertools.product(grid, repeat=3):
            v = dict(zip("xyz", values, strict=True))
            ok = all(v[c[0]] == v[c[2]] if len(c) == 4 else v[c[0]] in c[2] if c[1] == "in" else fits[c[1]](v[c[0]], c[2]) for c in clauses)
            if ok:
                break
        assert legality.satisfiable(clauses) == ok, clauses


def test_other_kinds_of_change(spark, example):
    cat, view, _, _ = example
    assert rewrite.repair(view, Change.add_relation("x"), cat)[0].score == 1.0
    assert rewrite.repair(view, Change.drop_relation("event_kind"), cat)[0].view == view
    moved = rewrite.repair(view, Change.rename_column("customer", "c_name", "c_title"), cat)[0]
    assert moved.score == 1.0 and [a.expr for a in moved.view.attrs][1] == "c_title"
    gone = rewrite.repair(view, Change.drop_column("customer", "c_acctbal"), cat)
    assert gone[0].legal and {r.replacement for r in gone} >= {"account_holder", None}
    assert rewrite.repair(view, Change.drop_relation("orders"), cat) == []


def test_derived_name_closes_the_gap(spark):
    rows = {tuple(r) for r in queries.rewrite_derived_name(spark, SMALL).collect()}
    assert rows <= {tuple(r) for r in queries.view_original(spark, SMALL).collect()} and len(rows) == 369


def test_text_form(spark):
    v = parse_view(
        "CREATE VIEW v [subset] AS SELECT c.k AS x [drop], o.n FROM c [drop fixed], o WHERE c.k = o.k AND o.s = 'it''s' [drop] AND o.p >= 1.5 AND o.q in (1, 2)", spark
    )
    assert v == AdaptableView(
        "v", (Attr("x", "c", "k", True), Attr("n", "o", "n")), (Rel("c", True, False), Rel("o")),
        (Cond("c", "k", "=", None, "o", "k"), Cond("o", "s", "=", "it's", droppable=True), Cond("o", "p", ">=", 1.5), Cond("o", "q", "in", (1, 2))), "subset",
    )
    assert v.sql().endswith("o.s = 'it''s' AND o.p >= 1.5 AND o.q in (1, 2)")
    for bad in ("SELECT 1", "CREATE VIEW v AS SELECT f(x) FROM c"):
        with pytest.raises(ValueError):
            parse_view(bad)


def test_rules_are_checked(spark):
    cat = spaces.space_a(spark, SMALL)
    with pytest.raises(ValueError):
        cat.add_join_rule(catalogs.JoinRule("bad", "customer", "orders", (("nope", "o_custkey"),)))
    with pytest.raises(ValueError):
        cat.add_join_rule(catalogs.JoinRule("bad", "customer", "orders", (("c_name", "o_custkey"),)))
    b = spaces.space_b(spark, SMALL)
    assert b.check_rule(b.rules["J10"]).first()["n_orphans"] == 300
    assert spaces.space_b(spark, SF).check_rule(b.rules["J10"]).columns == ["rule_id", "n_orphans"]


def test_sketches_and_samples_are_near(spark):
    cat = spaces.space_b(spark, SF)
    assert abs(stats.overlap(*queries._overlap_sides(spark, SF), ["k"], "theta").first()["n_overlap"] - 657) < 40
    assert queries.overlap_sketch(spark, SF).first()["near"] and queries.overlap_exact(spark, SF).first()["n_overlap"] == 657
    exact, near = stats.join_stats(cat, cat.rules["J2"]).first(), stats.join_stats(cat, cat.rules["J2"], "sample").first()
    assert near["fanout_lr"] == pytest.approx(exact["fanout_lr"], rel=0.1)


def test_maintenance_equals_recomputation(spark):
    cat, view = spaces.space_a(spark, SMALL), spaces.customer_bookings()
    orders = cat.relations["orders"]
    some = orders.where("o_orderkey % 5 = 0")
    after = maintain.apply_delta(view.to_df(cat), view, cat, "orders", inserts=some, deletes=some)
    assert after.exceptAll(view.to_df(cat)).isEmpty() and view.to_df(cat).exceptAll(after).isEmpty()
    one = maintain.apply_delta(view.to_df(cat, {"orders": orders.where("o_orderkey <> 7")}), view, cat, "orders", inserts=orders.where("o_orderkey = 7"))
    assert one.exceptAll(view.to_df(cat)).isEmpty() and one.count() == view.to_df(cat).count()


def test_observed_messages_are_the_model(spark, example):
    seen = queries.maintenance_observed(spark, SF).collect()
    assert sum(r["msgs"] for r in seen if r["relation"] == "account_holder") == 1


def test_materialize_and_catalog_files(spark, tmp_path):
    cat, view = spaces.space_a(spark, SMALL), spaces.customer_bookings()
    materialize(view, cat, str(tmp_path / "v"))
    assert spark.read.parquet(str(tmp_path / "v")).count() == 480
    files.save(cat, str(tmp_path / "c"))
    assert {r.rule_id: r for r in files.load_rules(spark, str(tmp_path / "c"))} == cat.rules
    assert files.load_columns(spark, str(tmp_path / "c" / "columns")).count() == cat.columns_frame().count()
    spark.dataSource.register(files.CatalogSource)
    rows = spark.read.format("catalog").option("columns", '[["r", "a", "int", "s"], ["r", "b", "string", "s"]]').option("parts", "2").load()
    assert sorted(r.column_name for r in rows.collect()) == ["a", "b"]


def test_plans_push_filters_and_broadcast_edges(spark, example):
    plan = queries.rewrite_two_hop(spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters" in plan and "o_orderstatus" in plan and "CartesianProduct" not in plan and "o_totalprice" not in plan
    edges = graph.edges_frame(spark, example[2])
    step = graph.extend(graph.extend(graph.first_labels(spark), edges), edges)
    assert "BroadcastHashJoin" in step._jdf.queryExecution().executedPlan().toString()


def test_io_modes_and_undominated_labels_on_frames(spark):
    edges = spaces.space_c(5)
    label, chain = next(iter(by_chain(edges).values()))
    assert graph.chain_ios(chain) == pytest.approx(label.ios) and graph.chain_ios(chain) <= min(graph.chain_ios(chain, "scan"), graph.chain_ios(chain, "probe"))
    found = {r["dst"]: r["chain"] for r in guided.best_chains(graph.edges_frame(spark, edges), score.P1, LOOSE, "pareto").where("rank = 1").collect()}
    assert found == {v: x[0].chain for v, x in guided.best_chains_local(edges, score.P1, LOOSE, "pareto").items()}
    for call in (lambda: graph.chain_ios(chain, "x"), lambda: guided.best_chains(graph.edges_frame(spark, edges), score.P1, LOOSE, "x")):
        with pytest.raises(ValueError):
            call()


def test_large_sparse_space_is_searched_locally():
    c = guided.Counters()
    edges = spaces.sparse_space(3000)
    found = guided.best_chains_local(edges, score.P1, LOOSE, counters=c)
    assert len(found) == 2999 and c.relaxations < 2999 * len(edges)


def test_relation_history(spark):
    rows = [(1, "a"), (2, "a"), (3, "a"), (1, "b"), (3, "b"), (2, "c")]
    found = {tuple(r) for r in catalogs.relation_history(spark.createDataFrame(rows, "version int, relation string")).collect()}
    assert found == {("a", 1, None), ("b", 1, 2), ("b", 3, None), ("c", 2, 3)}


def test_batch_equals_one_repair_after_the_other(spark):
    cat, expected = spaces.space_b(spark, SMALL), []
    for view in spaces.views_of_space_b():
        for gone in view.relations():
            change = Change.drop_relation(gone)
            if rewrite.candidates(view, change, cat):
                expected += [(f"{view.name}/{gone}", r.replacement, ">".join(r.chain), round(r.score, 6), r.legal, i + 1) for i, r in enumerate(rewrite.repair_guided(view, change, cat))]
    found = [(r.problem_id, r.replacement, r.chain, r.score, r.legal, r["rank"]) for r in queries.repair_batch(spark, SMALL).collect()]
    assert len(expected) > 1 and sorted(found) == sorted(expected)


def test_clauses_between_columns_against_small_domains():
    rng = random.Random(11)
    fits = {"=": lambda a, b: a == b, "<>": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b}
    grid = [x / 3 for x in range(-4, 17)]
    for _ in range(300):
        clauses = []
        for _ in range(rng.randrange(2, 6)):
            x, kind = rng.choice("xyz"), rng.random()
            if kind < 0.5:
                clauses.append((x, rng.choice(["=", "<", "<=", ">", ">="]), rng.choice("xyz"), "col"))
            elif kind < 0.65:
                low = rng.randrange(4)
                clauses.append((x, "between", (low, low + rng.randrange(3))))
            else:
                clauses.append((x, rng.choice(["=", "<", "<=", ">", ">="]), rng.randrange(4)))
        holds = lambda v, c: v[c[0]] >= c[2][0] and v[c[0]] <= c[2][1] if c[1] == "between" else fits[c[1]](v[c[0]], v[c[2]] if len(c) == 4 else c[2])
        ok = any(all(holds(dict(zip("xyz", values, strict=True)), c) for c in clauses) for values in itertools.product(grid, repeat=3))
        assert legality.satisfiable(clauses) == ok, clauses


def test_clauses_on_nulls_and_mixed_types():
    no = [
        [("x", "is null"), ("x", ">", 3)], [("x", "is null"), ("x", "is not null")], [("x", "is null"), ("x", "=", "y", "col")], [("x", "=", 3), ("x", "=", "a")], [("x", "<", 3), ("x", ">", "a")], [("x", "<", "y", "col"), ("x", "=", 1), ("y", "=", "b")],
        [("x", "=", 2), ("y", "=", 2), ("x", "<>", "y", "col")], [("x", "<", "x", "col")],
    ]
    assert not any(map(legality.satisfiable, no))
    assert legality.satisfiable([("x", "is null"), ("y", "is not null"), ("z", "between", ("a", "c")), ("z", ">", "b")])


def test_a_hop_that_multiplies_or_a_lost_clause_makes_the_extent_larger(spark, example):
    cat, _, _, extent = example
    many = [Edge("A5", START, "account_holder", 50.0, 1.0, 1.0, 8, 8, 1, 1)]
    view = spaces.customer_bookings("equal")
    rule = next(r for r in cat.replacement_rules("customer") if r.right == "account_holder")
    label = graph.label_of(many, ["A5"])
    assert label.grows and graph.closed_label(many).grows
    assert rewrite.same_join(view, spaces.DROP_CUSTOMER, cat, label, rule.supplies())  # the old join would multiply as much
    assert "growing" in legality.extent_reason("equal", "equal", 1.0, grows=True) and not legality.extent_reason("superset", "equal", 1.0, grows=True)
    clause = Cond("customer", "c_mktsegment", "=", "AUTO", droppable=True)
    less = spaces.customer_bookings("subset")
    less = AdaptableView(less.name, less.attrs, less.rels, (*less.conds, clause), "subset")
    legal = {">".join(r.chain): r.legal for r in rewrite.repair_two_phase(less, spaces.DROP_CUSTOMER, cat, edges=example[2], extent=extent)}
    assert legal == {"A5": True, "A6>A2": True, "A6": False, "A5>A2": False}  # priority_client has no segment


def test_leaving_out_is_not_free(spark):
    found = {r["replacement"]: r for r in queries.repair_with_drop(spark, SMALL).collect()}
    assert found["none"]["ext_div"] > 0.2 and found["none"]["score"] == pytest.approx(1 - 0.25 * (0.6 + found["none"]["ext_div"]), abs=2e-6)
    quality = score.Params(wq=1.0, wc=0.0)
    extent = Extent(222.0, 1500.0)  # six sevenths of what is left was not in the view
    view = queries._loose(spaces.customer_bookings())
    left = rewrite.judge_drop_only(view, spaces.DROP_CUSTOMER, extent, quality)
    assert left.ext_div == pytest.approx(0.5 * (1 - 222 / 1500)) and left.legal
    for tolerance, legal in (("subset", False), ("equal", False), ("superset", True)):
        strict = AdaptableView(view.name, view.attrs, view.rels, view.conds, tolerance)
        assert rewrite.judge_drop_only(strict, spaces.DROP_CUSTOMER, extent, quality).legal == legal


def test_stand_ins_must_agree_in_type(spark):
    cat = spaces.space_a(spark, SMALL)
    with pytest.raises(ValueError, match="can't stand for"):
        cat.add_fragment_rule(catalogs.FragmentRule("bad", "customer", "account_holder", "subset", (("c_custkey", "kind"),)))
    with pytest.raises(ValueError, match="has no"):
        cat.add_dependency("account_holder", "c_name", "format_string('%d', holder)", ("nope",))
    with pytest.raises(ValueError, match="can't derive"):
        cat.add_dependency("account_holder", "c_name", "format_string('%d', nope)")
    with pytest.raises(ValueError, match="can't stand for"):
        cat.add_dependency("account_holder", "c_acctbal", "format_string('%d', holder)", ("holder",))
    cat.add_dependency("account_holder", "c_name", "format_string('Customer#%09d', holder)", ("holder",))
    assert "c_name" in next(r for r in cat.replacement_rules("customer") if r.right == "account_holder").supplies()


def test_views_must_connect_and_count_without_products(spark):
    cat = spaces.space_a(spark, SMALL)
    view = AdaptableView("loose", (Attr("a", "customer", "c_custkey", True), Attr("b", "events", "event_id", True)), (Rel("customer", True), Rel("events", True)), (Cond("events", "event_type", "=", "purchase"),))
    with pytest.raises(ValueError, match="no clause connects"):
        view.to_df(cat)
    assert view.count(cat) == 150 * cat.relations["events"].where("event_type = 'purchase'").count()
    assert spaces.customer_bookings().count(cat) == 480
    assert rewrite.drop_only(spaces.views_of_space_b()[4], Change.drop_relation("nation")) is None  # what is left doesn't meet


def test_clauses_in_text_form_and_in_plans(spark):
    v = parse_view("CREATE VIEW v AS SELECT orders.o_orderkey FROM orders WHERE orders.o_orderkey between 3 and 9 AND orders.o_custkey is not null [drop] AND orders.o_orderstatus is null", spark)
    assert [(c.op, c.value, c.droppable) for c in v.conds] == [("between", (3, 9), False), ("is not null", None, True), ("is null", None, False)]
    assert v.sql().endswith("orders.o_orderkey between 3 and 9 AND orders.o_custkey is not null AND orders.o_orderstatus is null")
    cat = spaces.space_a(spark, SMALL)
    assert v.to_df(cat).count() == 0 and AdaptableView("w", v.attrs, v.rels, v.conds[:2]).to_df(cat).count() == 7
    assert not legality.satisfiable(legality.clauses_of(AdaptableView("w", v.attrs, v.rels, (*v.conds, Cond("orders", "o_orderstatus", "=", "F")))))


def test_bag_difference_takes_as_many_as_go(spark):
    rows = [(1, None)] * 3 + [(1, "a")] * 2 + [(2, "b")]
    extent, gone = spark.createDataFrame(rows, "x int, y string"), spark.createDataFrame([(1, None), (1, None), (1, "a"), (3, "z"), (2, "b"), (2, "b")], "x int, y string")
    assert sorted(map(str, maintain.take_out(extent, gone).collect())) == sorted(map(str, extent.exceptAll(gone).collect()))
    assert "Exchange hashpartitioning" not in maintain.take_out(extent, gone)._jdf.queryExecution().optimizedPlan().toString()


def test_every_kind_of_change(spark):
    found = {r["change_id"]: (r["n_rewritings"], r["replacement"], r["changed"]) for r in queries.repair_every_kind(spark, SMALL).collect()}
    for unchanged in ("add_relation", "add_column"):
        assert found[unchanged] == (1, None, False)
    for renamed in ("rename_customer", "rename_name"):
        assert found[renamed] == (1, None, True)
    assert found["drop_customer"][0] == 2 and found["drop_customer"][2]
    assert found["drop_orders"] == found["drop_o_custkey"] == (0, None, False)  # nothing can stand in, and it can't go
    assert found["drop_balance"] == found["retype_balance_to_text"] == (2, None, True)  # account_holder, and first, by its cost, leaving it out
    assert found["retype_key_to_int"] == (1, None, False)  # int can stand for bigint


def test_declared_renames_can_be_repaired(spark):
    rows = {(r["kind"], r["relation"]): r for r in queries.detected_renames(spark, SMALL).collect()}
    assert rows["rename_relation", "region"]["new_name"] == "loyalty" and rows["retype", "nation"]["new_name"] is None
    change = changes.change_of(rows["rename_column", "customer"])
    moved = rewrite.repair(spaces.customer_bookings(), change, spaces.space_a(spark, SMALL))[0]
    assert "c_email" in [a.expr for a in moved.view.attrs]


def test_growth_is_factorial_against_cubic(spark):
    rows = {r["n"]: r for r in queries.search_growth(spark, SMALL).collect()}
    assert all(r["relaxations"] <= r["relaxation_bound"] for r in rows.values()) and set(rows) == set(range(2, 13))
    assert rows[12]["chains"] > 10**5 * rows[12]["relaxations"] and rows[12]["relaxations"] < 40 * rows[6]["relaxations"]
    counted = {r["n"]: r["chains"] for r in queries.work_counters(spark, SMALL).collect()}
    assert all(rows[n]["chains"] == counted[n] for n in counted)
    large = {r["n"]: r["n_reached"] for r in queries.large_space_search(spark, SMALL).collect()}
    assert large == {n: n - 1 for n in (100, 1_000, 10_000)}


def test_relaxations_are_counted_in_large_spaces_of_every_size(spark, tmp_path):
    spark.range(970).select(F.col("id").alias("o_custkey")).write.parquet(str(tmp_path / "orders.parquet"))
    rows = {r["n"]: (r["n_reached"], r["relaxations"]) for r in queries.large_space_search(spark, str(tmp_path)).collect()}
    assert set(rows) == {100, 1_000, 10_000}
    for n, row in rows.items():
        c = guided.Counters()
        found = guided.best_chains_local(spaces.sparse_space(n, measured=[1.0] * 97), score.P1, LOOSE, counters=c)
        assert row == (len(found), c.relaxations) and n - 1 <= c.relaxations


def test_guided_agrees_on_the_catalogs(spark):
    rows = queries.guided_vs_exhaustive_catalogs(spark, SMALL).collect()
    assert {r["space"] for r in rows} == {"A", "B"} and all(r["agree"] and r["regret"] == 0 for r in rows if r["mode"] == "pareto")


def test_estimates_of_cost_against_observed(spark):
    one, two = sorted(queries.costs_estimated_vs_observed(spark, SF).collect(), key=lambda r: r["hop"])
    assert one["est_rows"] >= one["n_rows"] and abs(two["est_rows"] - two["n_rows"]) <= 0.25 * two["n_rows"]


def test_hints_choose_the_join(spark):
    for query, join in ((queries.view_by_merge_join, "SortMergeJoin"), (queries.view_by_hash_join, "ShuffledHashJoin")):
        assert join in query(spark, SMALL)._jdf.queryExecution().executedPlan().toString()


def test_extents_measured_at_once_are_those_measured_singly(spark):
    cat, view = spaces.space_a(spark, SMALL), spaces.customer_bookings()
    old = view.to_df(cat)
    found = {r["rewriting"]: (r["n_old"], r["n_new"], r["n_both"]) for r in queries._measured(spark, SMALL).collect()}
    for chain in queries.CHAINS_A:
        new = queries._rewritten(spark, SMALL, chain).to_df(cat)
        assert found[chain] == tuple(score.measured_sizes(old, new, [c for c in old.columns if c in new.columns]).first())


READS = ["msgs_grouping_sets", "large_space_search", "guided_vs_exhaustive", "detected_renames", "detected_changes", "contradiction_check", "column_mapping", "chains_udtf", "candidate_replacements", "best_chain_space_c", "all_chains_space_b", "affected_views", ]


@pytest.mark.parametrize("name", READS)
def test_query_reads_given_tables(spark, name):
    sc = spark.sparkContext
    store = lambda: sc._jsc.sc().statusStore().stageList(sc._jvm.java.util.ArrayList(), False, False, sc._gateway.new_array(sc._jvm.double, 0), sc._jvm.java.util.ArrayList())
    sc._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    before = max((store().apply(i).stageId() for i in range(store().size())), default=-1)
    assert queries.queries()[name](spark, SMALL).count()
    sc._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    stages = store()
    assert sum(stages.apply(i).inputRecords() for i in range(stages.size()) if stages.apply(i).stageId() > before) >= 150
