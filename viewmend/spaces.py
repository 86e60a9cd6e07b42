"""Information spaces on the given tables: a small one, the whole catalog, complete graphs, and a batch of problems."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from viewmend.catalog import Catalog, FragmentRule, JoinRule
from viewmend.changes import Change
from viewmend.graph import START, Edge
from viewmend.views import AdaptableView, Attr, Cond, Rel

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SOURCES = {
    "crm": ("customer", "orders"), "fulfil": ("lineitem", "part", "supplier"), "geo": ("nation", "region"), "weblog": ("events", "event_kind"), "finance": ("account_holder", "priority_client"),
    "mirror": ("customer_replica",), "corpus": ("documents", "labels", "benchmark", "pages", "conversations"), "vector": ("embeddings",),
}


def _relations(spark: SparkSession, sf_dir: str, names: list[str]) -> dict[str, DataFrame]:
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    customer = read("customer")
    derived = {
        "account_holder": lambda: customer.where("c_acctbal > 0").select(F.col("c_custkey").alias("holder"), F.col("c_mktsegment").alias("kind"), F.col("c_acctbal").alias("amount"), F.col("c_nationkey").alias("home_nation")),
        "priority_client": lambda: customer.where("c_acctbal > 5000").select(F.col("c_custkey").alias("client_key"), F.col("c_name").alias("client_name"), F.col("c_nationkey").alias("client_nation")),
        "customer_replica": lambda: customer.select(F.col("c_custkey").alias("rep_key"), F.col("c_name").alias("rep_name"), F.col("c_acctbal").alias("rep_bal"), F.col("c_nationkey").alias("rep_nation")),
        "event_kind": lambda: read("events").select(F.col("event_type").alias("kind")).distinct(),
    }
    return {n: derived[n]() if n in derived else read(n) for n in names}


def _fragments() -> list[FragmentRule]:
    return [
        FragmentRule("F1", "customer", "account_holder", "subset", (("c_custkey", "holder"), ("c_mktsegment", "kind"), ("c_acctbal", "amount"), ("c_nationkey", "home_nation")), left_where="c_acctbal > 0"),
        FragmentRule("F2", "customer", "priority_client", "subset", (("c_custkey", "client_key"), ("c_name", "client_name"), ("c_nationkey", "client_nation")), left_where="c_acctbal > 5000"),
        FragmentRule("F3", "customer", "customer_replica", "equal", (("c_custkey", "rep_key"), ("c_name", "rep_name"), ("c_acctbal", "rep_bal"), ("c_nationkey", "rep_nation"))),
    ]


def _fill(catalog: Catalog, spark, sf_dir, names, rules, fragments) -> Catalog:
    frames = _relations(spark, sf_dir, names)
    for source, own in SOURCES.items():
        for name in own:
            if name in frames:
                catalog.add_relation(source, name, frames[name])
    for r in rules:
        catalog.add_join_rule(r)
    for f in fragments:
        catalog.add_fragment_rule(f)
    return catalog


AMOUNT_CLAUSE = (("account_holder", "amount", ">", 8000),)


def space_a(spark: SparkSession, sf_dir: str) -> Catalog:
    """Three sources around a view, six rules; two relations can stand in for customer in part, one for nothing."""
    rules = [
        JoinRule("A1", "customer", "orders", (("c_custkey", "o_custkey"),)),
        JoinRule("A2", "priority_client", "account_holder", (("client_key", "holder"),), AMOUNT_CLAUSE),
        JoinRule("A3", "customer", "events", (("c_custkey", "user_id"),)),
        JoinRule("A4", "events", "event_kind", (("event_type", "kind"),)),
        JoinRule("A5", "orders", "account_holder", (("o_custkey", "holder"),)),
        JoinRule("A6", "orders", "priority_client", (("o_custkey", "client_key"),)),
    ]
    names = ["customer", "orders", "events", "account_holder", "priority_client", "event_kind", "customer_replica"]
    return _fill(Catalog(spark), spark, sf_dir, names, rules, _fragments()[:2])


def space_b(spark: SparkSession, sf_dir: str) -> Catalog:
    """All tables and stand-ins, 21 rules."""
    pairs = [
        ("J1", "customer", "orders", "c_custkey", "o_custkey"), ("J2", "orders", "lineitem", "o_orderkey", "l_orderkey"), ("J3", "lineitem", "part", "l_partkey", "p_partkey"),
        ("J4", "lineitem", "supplier", "l_suppkey", "s_suppkey"), ("J5", "customer", "nation", "c_nationkey", "n_nationkey"), ("J6", "supplier", "nation", "s_nationkey", "n_nationkey"),
        ("J7", "nation", "region", "n_regionkey", "r_regionkey"), ("J8", "events", "customer", "user_id", "c_custkey"), ("J9", "labels", "documents", "doc_id", "doc_id"),
        ("J10", "embeddings", "documents", "vec_id", "doc_id"), ("J11", "conversations", "documents", "conv_id", "doc_id"), ("J12", "pages", "documents", "page_id", "doc_id"),
        ("J13", "customer", "supplier", "c_nationkey", "s_nationkey"), ("J14", "events", "orders", "user_id", "o_custkey"), ("J15", "events", "account_holder", "user_id", "holder"),
        ("J16", "orders", "account_holder", "o_custkey", "holder"), ("J17", "orders", "priority_client", "o_custkey", "client_key"), ("J18", "account_holder", "priority_client", "holder", "client_key"),
        ("J19", "priority_client", "nation", "client_nation", "n_nationkey"), ("J20", "orders", "customer_replica", "o_custkey", "rep_key"), ("J21", "customer_replica", "nation", "rep_nation", "n_nationkey"),
    ]
    rules = [JoinRule(i, a, b, ((x, y),), AMOUNT_CLAUSE if i == "J18" else ()) for i, a, b, x, y in pairs]
    names = [*TABLES, "account_holder", "priority_client", "customer_replica", "event_kind"]
    return _fill(Catalog(spark), spark, sf_dir, names, rules, _fragments())


def customer_bookings(extent: str = "any", **flags) -> AdaptableView:
    """Who booked what and bought: customer, orders of one status, purchases of the same customer.

    flags: name_droppable, name_swappable, ... override the preferences of the attributes name and balance.
    """
    f = {"name_droppable": True, "name_swappable": True, "balance_droppable": True, "balance_swappable": True} | flags
    return AdaptableView(
        "customer_bookings",
        (
            Attr("c_custkey", "customer", "c_custkey"),
            Attr("c_name", "customer", "c_name", f["name_droppable"], f["name_swappable"]),
            Attr("c_acctbal", "customer", "c_acctbal", f["balance_droppable"], f["balance_swappable"]),
            Attr("o_orderkey", "orders", "o_orderkey"),
            Attr("event_id", "events", "event_id"),
        ),
        (Rel("customer"), Rel("orders"), Rel("events")),
        (
            Cond("customer", "c_custkey", "=", None, "orders", "o_custkey"),
            Cond("orders", "o_orderstatus", "=", "F"),
            Cond("events", "user_id", "=", None, "orders", "o_custkey"),
            Cond("events", "event_type", "=", "purchase"),
        ),
        extent,
    )


DROP_CUSTOMER = Change.drop_relation("customer")


def weights(spark: SparkSession, sf_dir: str) -> list[float]:
    """Orders of each class of customers (key modulo 97) as a share of the largest class's: measured weights of the graphs below."""
    counts = spark.read.parquet(f"{sf_dir}/orders.parquet").groupBy(F.pmod("o_custkey", F.lit(97)).alias("k")).count().collect()  # 97 rows at most
    found = {r["k"]: r["count"] for r in counts}
    return [found.get(k, 0) / max(found.values(), default=1) for k in range(97)]


def space_c(n: int, symmetric: bool = False, measured: list[float] | None = None) -> list[Edge]:
    """A complete graph of n vertices, the first of which is the start; weights by integer arithmetic, or measured ones."""
    out = []
    for a in range(n):
        for b in range(1, n):
            if a == b:
                continue
            x, y = (min(a, b), max(a, b)) if symmetric else (a, b)
            k = (31 * x + 17 * y + 7) % 97
            w = k / 97.0 if measured is None else measured[k]
            name = START if a == 0 else f"R{a}"
            out.append(Edge(f"C{a}_{b}", name, f"R{b}", 0.5 + w, 1.0, min(1.0, 0.5 + w), 8.0 + (5 * x + 3 * y) % 11, 8.0 + (7 * x + y) % 13, (x + y) % 2, 1 + (3 * x + y) % 5))
    return out


def sparse_space(n: int, degree: int = 3, measured: list[float] | None = None) -> list[Edge]:
    """A large space of n vertices: a ring with chords, each vertex with degree edges out; weights by integer arithmetic, or measured ones."""
    out = []
    for a in range(n):
        for j in range(degree):
            b = (a + 1 + j * (17 + a % 13)) % n
            if b == 0 or b == a:
                continue
            k = (31 * a + 17 * b + 7) % 97
            w = k / 97.0 if measured is None else measured[k]
            out.append(Edge(f"S{a}_{j}", START if a == 0 else f"R{a}", f"R{b}", 0.6 + w / 2, 1.0, min(1.0, 0.6 + w / 2), 8.0 + a % 7, 8.0 + b % 5, (a + b) % 2, 1 + b % 9))
    return out


def views_of_space_b() -> list[AdaptableView]:
    """Ten views over the whole catalog, for batches; each joins its relations as the catalog's rules do."""

    def one(name: str, columns: str, joins: str) -> AdaptableView:
        shown = [c.split(".") for c in columns.split()]
        pairs = [[x.split(".") for x in j.split("=")] for j in joins.split()]
        return AdaptableView(
            name, tuple(Attr(f"{r}_{c}", r, c, True) for r, c in shown), tuple(Rel(r, True) for r in dict.fromkeys(r for r, _ in shown)), tuple(Cond(a, x, "=", None, b, y, True) for (a, x), (b, y) in pairs)
        )

    return [
        customer_bookings(),
        one("order_lines", "orders.o_orderkey lineitem.l_quantity", "orders.o_orderkey=lineitem.l_orderkey"),
        one("parts_sold", "part.p_name lineitem.l_quantity", "lineitem.l_partkey=part.p_partkey"),
        one("supplier_nations", "supplier.s_name nation.n_name", "supplier.s_nationkey=nation.n_nationkey"),
        one("customer_regions", "customer.c_name nation.n_name region.r_name", "customer.c_nationkey=nation.n_nationkey nation.n_regionkey=region.r_regionkey"),
        one("labelled_documents", "documents.doc_id labels.quality", "labels.doc_id=documents.doc_id"),
        one("page_documents", "pages.url documents.lang", "pages.page_id=documents.doc_id"),
        one("talks", "conversations.role documents.source", "conversations.conv_id=documents.doc_id"),
        one("vectors", "embeddings.label documents.lang", "embeddings.vec_id=documents.doc_id"),
        one("event_orders", "events.event_type orders.o_totalprice", "events.user_id=orders.o_custkey"),
    ]
