"""Independent DuckDB SQL for the named queries, on the same tables."""

from __future__ import annotations

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()

COLUMNS = {
    "region": {"r_regionkey": 4, "r_name": 0}, "nation": {"n_nationkey": 4, "n_name": 0, "n_regionkey": 4}, "customer": {"c_custkey": 8, "c_name": 0, "c_nationkey": 4, "c_acctbal": 8, "c_mktsegment": 0},
    "supplier": {"s_suppkey": 8, "s_name": 0, "s_nationkey": 4, "s_acctbal": 8}, "part": {"p_partkey": 8, "p_name": 0, "p_brand": 0, "p_type": 0, "p_size": 4, "p_retailprice": 8},
    "orders": {"o_orderkey": 8, "o_custkey": 8, "o_orderstatus": 0, "o_totalprice": 8, "o_orderdate": 8, "o_orderpriority": 0},
    "lineitem": {"l_orderkey": 8, "l_partkey": 8, "l_suppkey": 8, "l_linenumber": 4, "l_quantity": 8, "l_extendedprice": 8, "l_discount": 8, "l_tax": 8, "l_returnflag": 0, "l_linestatus": 0, "l_shipdate": 8},
    "events": {"event_id": 8, "ts": 8, "user_id": 8, "event_type": 0, "value": 8, "props": 0}, "documents": {"doc_id": 8, "text": 0, "lang": 0, "source": 0, "n_chars": 8}, "embeddings": {"vec_id": 8, "label": 4},
    "pages": {"page_id": 8, "url": 0, "html": 0}, "benchmark": {"item_id": 8, "text": 0}, "labels": {"doc_id": 8, "quality": 4, "toxic": 4}, "conversations": {"conv_id": 8, "turn": 8, "role": 0, "text": 0},
}

STAND_INS = """account_holder AS (SELECT c_custkey AS holder, c_mktsegment AS kind, c_acctbal AS amount, c_nationkey AS home_nation FROM customer WHERE c_acctbal > 0),
priority_client AS (SELECT c_custkey AS client_key, c_name AS client_name, c_nationkey AS client_nation FROM customer WHERE c_acctbal > 5000),
customer_replica AS (SELECT c_custkey AS rep_key, c_name AS rep_name, c_acctbal AS rep_bal, c_nationkey AS rep_nation FROM customer),
event_kind AS (SELECT DISTINCT event_type AS kind FROM events)"""

RULES_B = [
    ("J1", "customer", "c_custkey", "orders", "o_custkey"), ("J2", "orders", "o_orderkey", "lineitem", "l_orderkey"), ("J3", "lineitem", "l_partkey", "part", "p_partkey"),
    ("J4", "lineitem", "l_suppkey", "supplier", "s_suppkey"), ("J5", "customer", "c_nationkey", "nation", "n_nationkey"), ("J6", "supplier", "s_nationkey", "nation", "n_nationkey"),
    ("J7", "nation", "n_regionkey", "region", "r_regionkey"), ("J8", "events", "user_id", "customer", "c_custkey"), ("J9", "labels", "doc_id", "documents", "doc_id"),
    ("J10", "embeddings", "vec_id", "documents", "doc_id"), ("J11", "conversations", "conv_id", "documents", "doc_id"), ("J12", "pages", "page_id", "documents", "doc_id"),
    ("J13", "customer", "c_nationkey", "supplier", "s_nationkey"), ("J14", "events", "user_id", "orders", "o_custkey"), ("J15", "events", "user_id", "account_holder", "holder"),
    ("J16", "orders", "o_custkey", "account_holder", "holder"), ("J17", "orders", "o_custkey", "priority_client", "client_key"), ("J18", "account_holder", "holder", "priority_client", "client_key"),
    ("J19", "priority_client", "client_nation", "nation", "n_nationkey"), ("J20", "orders", "o_custkey", "customer_replica", "rep_key"), ("J21", "customer_replica", "rep_nation", "nation", "n_nationkey"),
]


def _stats(rules, clause="true") -> str:
    """One row per rule: join_rows, pass_rows, rows and matched rows of shared sides."""
    one = (
        "SELECT '{0}' AS rule_id, (SELECT count(*) FROM {1} l JOIN {3} r ON l.{2} = r.{4}) AS join_rows, (SELECT count(*) FROM {1} l JOIN {3} r ON l.{2} = r.{4} WHERE {5}) AS pass_rows, "
        "(SELECT count(*) FROM {1}) AS nl, (SELECT count(*) FROM {3}) AS nr, (SELECT count(*) FROM {1} l WHERE EXISTS (SELECT 1 FROM {3} r WHERE l.{2} = r.{4})) AS ml, "
        "(SELECT count(*) FROM {3} r WHERE EXISTS (SELECT 1 FROM {1} l WHERE l.{2} = r.{4})) AS mr"
    )
    return " UNION ALL ".join(one.format(*r, "amount > 8000" if r[0] in ("A2", "J18") else "true") for r in rules)


RULES_A = [("A2", "priority_client", "client_key", "account_holder", "holder"), ("A4", "events", "event_type", "event_kind", "kind"), ("A5", "orders", "o_custkey", "account_holder", "holder"), ("A6", "orders", "o_custkey", "priority_client", "client_key")]

LEFT_JOIN = "FROM orders JOIN events ON user_id = o_custkey WHERE o_orderstatus = 'F' AND event_type = 'purchase'"

#: The worked example: edges with labels from the data, and all simple chains with their folded labels.
EXAMPLE = f"""WITH RECURSIVE {STAND_INS},
st AS ({_stats(RULES_A)}),
ext AS (SELECT (SELECT count(*) FROM customer JOIN orders ON c_custkey = o_custkey JOIN events ON user_id = o_custkey WHERE o_orderstatus = 'F' AND event_type = 'purchase')::DOUBLE AS nv, (SELECT count(*) {LEFT_JOIN})::DOUBLE AS nl),
wide AS (SELECT 8 + (SELECT avg(strlen(client_name)) FROM priority_client) AS pc, (SELECT avg(strlen(kind)) FROM event_kind) AS ek,
  greatest(1, ceil((SELECT count(*) FROM account_holder) / 1000.0)) AS ah_blocks, greatest(1, ceil((SELECT count(*) FROM priority_client) / 1000.0)) AS pc_blocks),
edge AS (
  SELECT rule_id, 'V' AS src, 'event_kind' AS dst, join_rows::DOUBLE / nl AS fanout, pass_rows::DOUBLE / join_rows AS sigma, ml::DOUBLE / nl AS survive, ek AS way, ek AS fin, 0 AS crosses, 1.0 AS blocks FROM st, wide WHERE rule_id = 'A4'
  UNION ALL SELECT rule_id, 'V', 'account_holder', join_rows::DOUBLE / nl, pass_rows::DOUBLE / join_rows, ml::DOUBLE / nl, 16, 16, 1, ah_blocks FROM st, wide WHERE rule_id = 'A5'
  UNION ALL SELECT rule_id, 'V', 'priority_client', join_rows::DOUBLE / nl, pass_rows::DOUBLE / join_rows, ml::DOUBLE / nl, 8, pc, 1, pc_blocks FROM st, wide WHERE rule_id = 'A6'
  UNION ALL SELECT rule_id, 'priority_client', 'account_holder', join_rows::DOUBLE / nl, pass_rows::DOUBLE / join_rows, ml::DOUBLE / nl, 16, 16, 0, ah_blocks FROM st, wide WHERE rule_id = 'A2'
  UNION ALL SELECT rule_id, 'account_holder', 'priority_client', join_rows::DOUBLE / nr, pass_rows::DOUBLE / join_rows, mr::DOUBLE / nr, 8, pc, 0, pc_blocks FROM st, wide WHERE rule_id = 'A2'),
walk(dst, path, rules, hops, card, surv, msgs, bway, bytes, ios) AS (
  SELECT 'V', ['V'], CAST([] AS VARCHAR[]), 0, 1.0::DOUBLE, 1.0::DOUBLE, 0, 0.0::DOUBLE, 0.0::DOUBLE, 0.0::DOUBLE
  UNION ALL
  SELECT e.dst, list_append(w.path, e.dst), list_append(w.rules, e.rule_id), w.hops + 1, w.card * fanout * sigma, w.surv * survive * sigma, w.msgs + crosses,
    w.bway + 2 * w.card * fanout * sigma * way, w.bway + 2 * w.card * fanout * sigma * fin, w.ios + least(blocks, w.card * ceil(fanout / 1000))
  FROM walk w JOIN edge e ON e.src = w.dst WHERE NOT list_contains(w.path, e.dst)),
chain AS (SELECT *, array_to_string(rules, '>') AS chain, nv, nl, nl * card AS size, least(nv * surv, nv, nl * card) AS shared FROM walk, ext WHERE hops > 0),
lab AS (SELECT *, CASE WHEN nv = 0 AND size = 0 THEN 0 ELSE 0.5 * (CASE WHEN nv > 0 THEN (nv - shared) / nv ELSE 0 END) + 0.5 * (CASE WHEN size > 0 THEN (size - shared) / size ELSE 1 END) END AS ext FROM chain)
"""


def _score(p: tuple) -> str:
    wq, wc, wa, we, um, ub, ui = p
    return f"(1 - ({wq} * ({wa} * 0.2 + {we} * ext) + {wc} * ({um} * msgs + {ub} * bytes + {ui} * ios)))"


P1, P2 = (0.5, 0.5, 0.5, 0.5, 0.1, 0.005, 0.1), (0.1, 0.9, 0.5, 0.5, 0.1, 0.005, 0.1)
SWEEP = {
    "balanced": P1, "cost_first": P2, "quality_only": (1, 0, 0.5, 0.5, 0.1, 0.005, 0.1), "cost_only": (0, 1, 0.5, 0.5, 0.1, 0.005, 0.1), "interface_only": (1, 0, 1, 0, 0.1, 0.005, 0.1), "extent_only": (1, 0, 0, 1, 0.1, 0.005, 0.1),
    "messages": (0, 1, 0.5, 0.5, 0.1, 1e-9, 1e-9), "bytes": (0, 1, 0.5, 0.5, 1e-9, 0.005, 1e-9), "io": (0, 1, 0.5, 0.5, 1e-9, 1e-9, 0.1),
}
CAND = "dst IN ('account_holder', 'priority_client')"


def _best(p, where="true", order=None) -> str:
    return EXAMPLE + f"SELECT dst AS replacement, chain, round({_score(p)}, 6) AS score FROM lab WHERE {CAND} AND {where} QUALIFY row_number() OVER (PARTITION BY dst ORDER BY {order or f'round({_score(p)}, 9) DESC, hops, chain'}) = 1"


SWEEP_SQL = " UNION ALL ".join(f"SELECT '{k}' AS params_id, dst AS replacement, round(max({_score(p)}), 6) AS score FROM lab WHERE {CAND} GROUP BY dst" for k, p in SWEEP.items())

#: Rewritings of the worked example, on the attributes that they keep.
REWRITTEN = {
    "A5": ("o_orderkey, event_id, holder AS c_custkey, amount AS c_acctbal", "JOIN account_holder ON o_custkey = holder", "c_custkey, c_acctbal, o_orderkey, event_id"),
    "A6": ("o_orderkey, event_id, client_key AS c_custkey, client_name AS c_name", "JOIN priority_client ON o_custkey = client_key", "c_custkey, c_name, o_orderkey, event_id"),
    "A5>A2": ("o_orderkey, event_id, client_key AS c_custkey, client_name AS c_name", "JOIN account_holder ON o_custkey = holder AND amount > 8000 JOIN priority_client ON client_key = holder", "c_custkey, c_name, o_orderkey, event_id"),
    "A6>A2": ("o_orderkey, event_id, holder AS c_custkey, amount AS c_acctbal", "JOIN priority_client ON o_custkey = client_key JOIN account_holder ON client_key = holder AND amount > 8000", "c_custkey, c_acctbal, o_orderkey, event_id"),
}
VIEW = "SELECT c_custkey, c_name, c_acctbal, o_orderkey, event_id FROM customer JOIN orders ON c_custkey = o_custkey JOIN events ON user_id = o_custkey WHERE o_orderstatus = 'F' AND event_type = 'purchase'"


def _new(chain: str) -> str:
    select, join, _ = REWRITTEN[chain]
    return f"SELECT {select} FROM orders JOIN events ON user_id = o_custkey {join} WHERE o_orderstatus = 'F' AND event_type = 'purchase'"


def _extents(measure: str) -> str:
    parts = []
    for chain, (_, _, cols) in REWRITTEN.items():
        old, new = f"SELECT {cols} FROM ({VIEW})", f"SELECT {cols} FROM ({_new(chain)})"
        sides = {"n_old": old, "n_new": new, "n_both": f"({old}) INTERSECT ALL ({new})", "missing": f"({old}) EXCEPT ALL ({new})", "surplus": f"({new}) EXCEPT ALL ({old})"}
        if measure == "div":
            n = {k: f"(SELECT count(*) FROM ({sides[k]}))::DOUBLE" for k in ("n_old", "n_new", "n_both")}
            parts.append(
                f"SELECT '{chain}' AS rewriting, round(0.5 * (o - b) / greatest(o, 1) + 0.5 * (CASE WHEN n > 0 THEN (n - b) / n WHEN o = 0 THEN 0 ELSE 1 END), 6) AS ext_div FROM (SELECT {n['n_old']} AS o, {n['n_new']} AS n, {n['n_both']} AS b)"
            )
        else:
            parts.append(f"SELECT '{chain}' AS rewriting, count(*) AS n FROM ({sides[measure]})")
    return f"WITH {STAND_INS} " + " UNION ALL ".join(parts)


def _topology_b() -> str:
    out = []
    for r, a, _, b, _ in RULES_B:
        if "customer" in (a, b):
            continue
        for x, y in ((a, b), (b, a)):
            if y not in ("orders", "events"):
                out.append(f"('{r}', '{'V' if x in ('orders', 'events') else x}', '{y}')")
    return "edge(rule_id, src, dst) AS (VALUES " + ", ".join(out) + ")"


WALK_B = f"""WITH RECURSIVE {_topology_b()},
walk(dst, path, rules) AS (SELECT 'V', ['V'], CAST([] AS VARCHAR[]) UNION ALL
  SELECT e.dst, list_append(path, e.dst), list_append(rules, rule_id) FROM walk w JOIN edge e ON e.src = w.dst WHERE NOT list_contains(path, e.dst)),
chain AS (SELECT dst AS replacement, array_to_string(rules, '>') AS chain, len(rules)::BIGINT AS hops FROM walk WHERE len(rules) > 0)
"""
#: The same without rules under which no rows of the tables meet.
WALK_MET = WALK_B.replace(
    "WITH RECURSIVE edge(", f"WITH RECURSIVE {STAND_INS}, met AS (" + " UNION ALL ".join(f"SELECT '{r}' AS rule_id WHERE EXISTS (SELECT 1 FROM {a} l JOIN {b} r ON l.{x} = r.{y})" for r, a, x, b, y in RULES_B) + "), drawn(", 1
).replace(",\nwalk(", ", edge AS (SELECT * FROM drawn WHERE rule_id IN (SELECT rule_id FROM met)),\nwalk(", 1)
SOURCE_OF = "CASE WHEN replacement IN ('lineitem', 'part', 'supplier') THEN 'fulfil' WHEN replacement IN ('nation', 'region') THEN 'geo' WHEN replacement = 'customer_replica' THEN 'mirror' ELSE 'finance' END"

SPACE_C = """WITH RECURSIVE size(n) AS (VALUES (2), (3), (4), (5), (6), (7)),
class AS (SELECT o_custkey % 97 AS k, count(*) AS c FROM orders GROUP BY 1),
edge AS (SELECT n, a, b, coalesce((SELECT c::DOUBLE / (SELECT max(c) FROM class) FROM class WHERE k = (31 * a + 17 * b + 7) % 97), 0) + 0.5 AS f, 8.0 + (5 * a + 3 * b) % 11 AS way, 8.0 + (7 * a + b) % 13 AS fin, (a + b) % 2 AS crosses, 1.0 + (3 * a + b) % 5 AS blocks
  FROM size, range(0, 7) x(a), range(1, 7) y(b) WHERE a < n AND b < n AND a <> b),
walk(n, v, path, card, surv, msgs, bway, bytes, ios) AS (
  SELECT n, 0, [0], 1.0::DOUBLE, 1.0::DOUBLE, 0, 0.0::DOUBLE, 0.0::DOUBLE, 0.0::DOUBLE FROM size
  UNION ALL
  SELECT w.n, e.b, list_append(path, e.b), card * f, surv * least(1.0, f), msgs + crosses, bway + 2 * card * f * way, bway + 2 * card * f * fin, ios + least(blocks, card * ceil(f / 1000))
  FROM walk w JOIN edge e ON e.n = w.n AND e.a = w.v WHERE NOT list_contains(path, e.b)),
lab AS (SELECT *, 1000 * card AS size, least(1000 * surv, 1000, 1000 * card) AS shared FROM walk WHERE v > 0),
scored AS (SELECT n, v, 1 - (0.25 * (0.5 * (1000 - shared) / 1000 + 0.5 * (size - shared) / size) + 0.5 * (0.1 * msgs + 0.005 * bytes + 0.1 * ios)) AS score FROM lab)
SELECT n::BIGINT AS n, 'R' || v AS replacement, round(max(score), 6) AS score FROM scored GROUP BY n, v
"""


#: Views of the whole catalog, as their names, columns and joins.
VIEWS_B = [
    ("customer_bookings", "customer.c_custkey customer.c_name customer.c_acctbal orders.o_orderkey events.event_id", "customer.c_custkey = orders.o_custkey|orders.o_orderstatus = 'F'|events.user_id = orders.o_custkey|events.event_type = 'purchase'"),
    ("order_lines", "orders.o_orderkey lineitem.l_quantity", "orders.o_orderkey = lineitem.l_orderkey"), ("parts_sold", "part.p_name lineitem.l_quantity", "lineitem.l_partkey = part.p_partkey"),
    ("supplier_nations", "supplier.s_name nation.n_name", "supplier.s_nationkey = nation.n_nationkey"), ("customer_regions", "customer.c_name nation.n_name region.r_name", "customer.c_nationkey = nation.n_nationkey|nation.n_regionkey = region.r_regionkey"),
    ("labelled_documents", "documents.doc_id labels.quality", "labels.doc_id = documents.doc_id"), ("page_documents", "pages.url documents.lang", "pages.page_id = documents.doc_id"), ("talks", "conversations.role documents.source", "conversations.conv_id = documents.doc_id"),
    ("vectors", "embeddings.label documents.lang", "embeddings.vec_id = documents.doc_id"), ("event_orders", "events.event_type orders.o_totalprice", "events.user_id = orders.o_custkey"),
]


def _elements() -> str:
    """el(view_name, element, relation, col): the definitions above, taken apart."""
    rows = []
    for name, shown, clauses in VIEWS_B:
        parts = [x.split(".") for x in shown.split()]
        rows += [(name, f"attr:{c}" if name == "customer_bookings" else f"attr:{r}_{c}", r, c) for r, c in parts]
        rows += [(name, f"rel:{r}", r, None) for r in dict.fromkeys(r for r, _ in parts)]
        rows += [(name, f"cond:{clause}", *side.split(".")) for clause in clauses.split("|") for side in clause.split(" = ") if "." in side]
    quoted = lambda x: "NULL" if x is None else "'" + x.replace("'", "''") + "'"
    return "el(view_name, element, relation, col) AS (VALUES " + ", ".join("(" + ", ".join(map(quoted, r)) + ")" for r in rows) + ")"


#: Two snapshots of three tables' columns and what differs between them.
SNAPSHOTS = """old AS (SELECT 'region' AS relation, column_name, lower(column_type) AS dtype FROM (DESCRIBE region) UNION ALL SELECT 'nation', column_name, lower(column_type) FROM (DESCRIBE nation)
    UNION ALL SELECT 'customer', column_name, lower(column_type) FROM (DESCRIBE customer)),
new AS (SELECT relation, column_name, CASE WHEN column_name = 'n_nationkey' THEN 'bigint' ELSE dtype END AS dtype FROM old WHERE relation <> 'region' AND column_name <> 'c_acctbal' UNION ALL VALUES ('customer', 'c_email', 'varchar'), ('loyalty', 'l_card', 'varchar')),
d AS (SELECT relation, column_name, CASE WHEN o.dtype IS NULL THEN 'added' WHEN n.dtype IS NULL THEN 'dropped' ELSE 'retyped' END AS change,
    relation IN (SELECT relation FROM old) AS was, relation IN (SELECT relation FROM new) AS stays FROM old o FULL JOIN new n USING (relation, column_name) WHERE o.dtype IS DISTINCT FROM n.dtype),
k AS (SELECT DISTINCT relation, CASE WHEN was AND stays THEN column_name END AS column_name,
    CASE WHEN change = 'retyped' THEN 'retype' ELSE CASE WHEN change = 'added' THEN 'add' ELSE 'drop' END || CASE WHEN was AND stays THEN '_column' ELSE '_relation' END END AS kind FROM d)"""


#: The same without columns of which the tables hold no value.
HELD = SNAPSHOTS.replace("old AS (", "held AS (" + " UNION ALL ".join(f"SELECT '{t}' AS relation, '{c}' AS column_name, count({c}) AS n FROM {t}" for t in ("region", "nation", "customer") for c in COLUMNS[t]) + "), drawn AS (", 1).replace(
    "new AS (", "old AS (SELECT * FROM drawn WHERE (relation, column_name) IN (SELECT relation, column_name FROM held WHERE n > 0)),\nnew AS (", 1
)


def _directed_b() -> str:
    rows = [f"('{r}', '{'V' if x in ('orders', 'events') else x}', '{y}', {x == a})" for r, a, _, b, _ in RULES_B if "customer" not in (a, b) for x, y in ((a, b), (b, a)) if y not in ("orders", "events")]
    return ", ".join(rows).replace("True", "true").replace("False", "false")


TOLERANCE = f"""WITH RECURSIVE {STAND_INS}, st AS ({_stats(RULES_B)}),
edge AS (SELECT v.*, CASE WHEN ahead THEN join_rows > ml ELSE join_rows > mr END AS many, CASE WHEN ahead THEN ml < nl ELSE mr < nr END OR pass_rows < join_rows AS lossy
  FROM (VALUES {_directed_b()}) v(rule_id, src, dst, ahead) JOIN st USING (rule_id)),
walk(dst, path, rules, many, lossy) AS (SELECT 'V', ['V'], CAST([] AS VARCHAR[]), false, false UNION ALL
  SELECT e.dst, list_append(path, e.dst), list_append(rules, e.rule_id), w.many OR e.many, w.lossy OR e.lossy FROM walk w JOIN edge e ON e.src = w.dst WHERE NOT list_contains(path, e.dst)),
chain AS (SELECT array_to_string(rules, '>') AS chain, dst AS replacement, dst = 'customer_replica' AS same, lossy, many AND NOT (len(rules) = 1 AND rules[1] IN ('J16', 'J17', 'J20')) AS grows
  FROM walk WHERE dst IN ('account_holder', 'priority_client', 'customer_replica'))
SELECT tolerance, chain, replacement, CASE tolerance WHEN 'any' THEN true WHEN 'superset' THEN same AND NOT lossy WHEN 'subset' THEN NOT grows ELSE same AND NOT lossy AND NOT grows END AS legal
FROM chain, (VALUES ('any'), ('superset'), ('subset'), ('equal')) t(tolerance)"""


def oracle_sql() -> dict[str, str]:
    fact = "(SELECT coalesce(product(i), 1) FROM range(1, {} + 1) t(i))"
    out = {
        "relation_sizes": f"WITH {STAND_INS} " + " UNION ALL ".join(f"SELECT '{t}' AS relation, count(*) AS n_rows FROM {t}" for t in [*TABLES, "account_holder", "priority_client", "customer_replica", "event_kind"]),
        "scan_profile": " UNION ALL ".join(f"SELECT '{t}' AS relation, (SELECT count(*) FROM {t}) AS n_rows, (SELECT count(*) FROM (DESCRIBE {t})) AS n_cols" for t in TABLES),
        "column_ndv": " UNION ALL ".join(f"SELECT '{t}' AS relation, '{c}' AS column_name, count(DISTINCT {c}) AS ndv FROM {t}" for t, cs in COLUMNS.items() for c in cs),
        "column_widths": " UNION ALL ".join(f"SELECT '{t}' AS relation, '{c}' AS column_name, " + (f"{w}::DOUBLE AS avg_bytes" if w else f"(SELECT round(avg(strlen({c})), 6) FROM {t}) AS avg_bytes") for t, cs in COLUMNS.items() for c, w in cs.items()),
        "join_rule_stats": f"""WITH {STAND_INS}, st AS ({_stats(RULES_B)})
            SELECT rule_id, join_rows, round(join_rows::DOUBLE / (nl::DOUBLE * nr), 12) AS selectivity, round(join_rows::DOUBLE / nl, 6) AS fanout_lr, round(join_rows::DOUBLE / nr, 6) AS fanout_rl,
            round(ml::DOUBLE / nl, 6) AS survive_lr, round(mr::DOUBLE / nr, 6) AS survive_rl, round(CASE WHEN join_rows > 0 THEN pass_rows::DOUBLE / join_rows ELSE 0 END, 6) AS sigma FROM st""",
        "column_ndv_sketch": " UNION ALL ".join(f"SELECT '{t}' AS relation, '{c}' AS column_name, count(DISTINCT {c}) AS exact_ndv, true AS near FROM {t}" for t, cs in COLUMNS.items() for c in cs),
        "join_rule_stats_sampled": f"WITH {STAND_INS}, st AS ({_stats(RULES_B)}) SELECT rule_id, round(join_rows::DOUBLE / nl, 6) AS exact_fanout, true AS near FROM st",
        "rule_violations": f"WITH {STAND_INS} " + " UNION ALL ".join(f"SELECT '{r}' AS rule_id, count(*) AS n_orphans FROM {a} l WHERE NOT EXISTS (SELECT 1 FROM {b} r WHERE l.{x} = r.{y})" for r, a, x, b, y in RULES_B),
        "proposed_rules": f"WITH {STAND_INS}, s AS (" + " UNION ALL ".join(
            f"SELECT '{a}' AS left_rel, '{x}' AS left_col, '{b}' AS right_rel, '{y}' AS right_col, count(*) FILTER (v IN (SELECT {y} FROM {b}))::DOUBLE / count(*) AS share FROM (SELECT DISTINCT {x} AS v FROM {a})" for _, a, x, b, y in RULES_B
        ) + ") SELECT left_rel, left_col, right_rel, right_col, round(share, 6) AS share, CASE WHEN abs(round(share, 6) - 0.9) > 0.05 THEN share >= 0.9 END AS proposed FROM s",
        "overlap_exact": f"WITH {STAND_INS} SELECT count(*) AS n_overlap FROM (SELECT holder FROM account_holder INTERSECT SELECT client_key FROM priority_client)",
        "overlap_sketch": f"WITH {STAND_INS} SELECT count(*) AS exact_overlap, true AS near FROM (SELECT holder FROM account_holder INTERSECT SELECT client_key FROM priority_client)",
        "fragment_containment": f"""WITH {STAND_INS},
            t AS (SELECT 'F1' AS rule_id, 'subset' AS kind, (SELECT count(*) FROM customer WHERE c_acctbal > 0) AS l, (SELECT count(*) FROM account_holder) AS r,
              (SELECT count(*) FROM (SELECT c_custkey, c_mktsegment, c_acctbal, c_nationkey FROM customer WHERE c_acctbal > 0 INTERSECT ALL SELECT * FROM account_holder)) AS b
            UNION ALL SELECT 'F2', 'subset', (SELECT count(*) FROM customer WHERE c_acctbal > 5000), (SELECT count(*) FROM priority_client), (SELECT count(*) FROM (SELECT c_custkey, c_name, c_nationkey FROM customer WHERE c_acctbal > 5000 INTERSECT ALL SELECT * FROM priority_client))
            UNION ALL SELECT 'F3', 'equal', (SELECT count(*) FROM customer), (SELECT count(*) FROM customer_replica), (SELECT count(*) FROM (SELECT c_custkey, c_name, c_acctbal, c_nationkey FROM customer INTERSECT ALL SELECT * FROM customer_replica)))
            SELECT rule_id, kind, round(b::DOUBLE / l, 6) AS share_left, round(b::DOUBLE / r, 6) AS share_right FROM t""",
        "schema_diff": f"WITH {SNAPSHOTS} SELECT relation, column_name, change FROM d",
        "detected_changes": f"WITH {HELD} SELECT relation, column_name, kind FROM k",
        "detected_renames": f"""WITH {HELD}, said(relation, col, new_name) AS (VALUES ('customer', 'c_acctbal', 'c_email'), ('region', NULL, 'loyalty'), ('nation', 'n_name', 'never'))
            SELECT k.relation, column_name, CASE WHEN new_name IS NULL THEN kind ELSE replace(kind, 'drop', 'rename') END AS kind, new_name FROM k
            LEFT JOIN said ON k.relation = said.relation AND col IS NOT DISTINCT FROM column_name AND kind LIKE 'drop%'
            WHERE NOT (kind = 'add_column' AND (k.relation, column_name) IN (SELECT relation, new_name FROM said WHERE col IS NOT NULL)) AND NOT (kind = 'add_relation' AND k.relation IN (SELECT new_name FROM said WHERE col IS NULL))""",
        "catalog_as_of": """SELECT event_id::VARCHAR AS change_id, v.version FROM events e ASOF LEFT JOIN (VALUES (1, TIMESTAMP '2024-01-01'), (2, TIMESTAMP '2024-01-08'), (3, TIMESTAMP '2024-01-15'), (4, TIMESTAMP '2024-01-25')) v(version, valid_from) ON e.ts >= v.valid_from""",
        "affected_views": f"""WITH {_elements()}, kinds(k, relation, col) AS (VALUES (0, 'customer', NULL), (1, 'orders', 'o_custkey'), (2, 'customer', 'c_name'), (4, 'lineitem', NULL), (6, 'events', 'user_id'), (7, 'events', NULL)),
            ch AS (SELECT event_id::VARCHAR AS change_id, relation, col FROM events JOIN kinds ON event_id % 8 = k)
            SELECT DISTINCT change_id, view_name, element FROM ch JOIN el ON ch.relation = el.relation AND (ch.col IS NULL OR ch.col = el.col)""",
        "view_original": VIEW, "view_by_merge_join": VIEW, "view_by_hash_join": VIEW,
        "msgs_grouping_sets": WALK_MET + f", s AS (SELECT {SOURCE_OF} AS source, hops FROM chain) SELECT source, hops, count(*) AS n FROM s GROUP BY GROUPING SETS ((source), (hops), ())",
        "extent_set_operations": f"WITH {STAND_INS}, o AS (SELECT c_custkey, c_acctbal, o_orderkey, event_id FROM ({VIEW})), n AS (SELECT c_custkey, c_acctbal, o_orderkey, event_id FROM ({_new('A5')})) " + " UNION ALL ".join(
            f"SELECT '{k}' AS kind, count(*) AS n FROM ({q})" for k, q in (("both_bag", "FROM o INTERSECT ALL FROM n"), ("both_set", "FROM o INTERSECT FROM n"), ("old_bag", "FROM o EXCEPT ALL FROM n"), ("old_set", "FROM o EXCEPT FROM n"), ("any_set", "FROM o UNION FROM n"))
        ),
        "rewrite_one_hop": f"WITH {STAND_INS} SELECT holder, amount, o_orderkey, event_id FROM orders JOIN events ON user_id = o_custkey JOIN account_holder ON o_custkey = holder WHERE o_orderstatus = 'F' AND event_type = 'purchase'",
        "rewrite_two_hop": f"WITH {STAND_INS} SELECT client_key, client_name, o_orderkey, event_id FROM orders JOIN events ON user_id = o_custkey JOIN account_holder ON o_custkey = holder AND amount > 8000 JOIN priority_client ON client_key = holder WHERE o_orderstatus = 'F' AND event_type = 'purchase'",
        "rewrite_derived_name": f"WITH {STAND_INS} SELECT holder AS c_custkey, c_name, amount AS c_acctbal, o_orderkey, event_id FROM orders JOIN events ON user_id = o_custkey JOIN account_holder ON o_custkey = holder JOIN customer ON c_custkey = holder WHERE o_orderstatus = 'F' AND event_type = 'purchase'",
        "rewrite_drop_only": f"SELECT o_orderkey, event_id {LEFT_JOIN}",
        "rewrite_rename": f"WITH {STAND_INS} SELECT rep_key, rep_name, rep_bal, o_orderkey, event_id FROM customer_replica JOIN orders ON rep_key = o_custkey JOIN events ON user_id = o_custkey WHERE o_orderstatus = 'F' AND event_type = 'purchase'",
        "rewrite_drop_column": f"WITH {STAND_INS} SELECT c_custkey, c_name, amount, o_orderkey, event_id FROM customer JOIN orders ON c_custkey = o_custkey JOIN events ON user_id = o_custkey JOIN account_holder ON o_custkey = holder WHERE o_orderstatus = 'F' AND event_type = 'purchase'",
        "extent_missing": _extents("missing"), "extent_surplus": _extents("surplus"), "extent_overlap": _extents("n_both"), "ext_div_measured": _extents("div"),
        "ext_div_estimated": EXAMPLE + f"SELECT chain AS rewriting, round(size, 6) AS est_size, round(shared, 6) AS est_overlap, round(ext, 6) AS ext_div FROM lab WHERE {CAND}",
        "estimates_vs_measured": EXAMPLE + f", m AS ({_extents('div').split(STAND_INS, 1)[1]}) SELECT rewriting, round(ext, 6) AS estimated, ext_div AS measured, round(abs(round(ext, 6) - ext_div), 6) AS gap FROM lab JOIN m ON rewriting = chain",
        "attr_div": EXAMPLE + f"""SELECT chain AS rewriting, 1 - (2 + count(*)) / 5.0::DOUBLE AS attr_div FROM lab JOIN (VALUES ('account_holder', 'c_custkey'), ('account_holder', 'c_acctbal'), ('priority_client', 'c_custkey'), ('priority_client', 'c_name')) s(stand_in, gives) ON stand_in = dst WHERE {CAND} GROUP BY chain""",
        "msgs_by_chain": EXAMPLE + "SELECT chain, msgs::BIGINT AS value FROM lab", "bytes_by_chain": EXAMPLE + "SELECT chain, round(bytes, 6) AS value FROM lab", "ios_by_chain": EXAMPLE + "SELECT chain, round(ios, 6) AS value FROM lab",
        "msgs_rollup": WALK_B + f"SELECT {SOURCE_OF} AS source, hops, count(*) AS n FROM chain GROUP BY ROLLUP (1, 2)",
        "score_rewritings": EXAMPLE + f"SELECT chain, dst AS replacement, round({_score(P1)}, 6) AS score FROM lab WHERE {CAND}",
        "score_param_sweep": EXAMPLE + SWEEP_SQL,
        "score_cube": EXAMPLE + f", s AS ({SWEEP_SQL}) SELECT params_id, replacement, round(avg(score), 5) AS mean_score FROM s GROUP BY CUBE (params_id, replacement)",
        "reachable_relations": f"WITH RECURSIVE {_topology_b()}, far(v, h) AS (SELECT 'V', 0 UNION SELECT dst, h + 1 FROM far JOIN edge ON src = v WHERE h < 12) SELECT v AS relation, min(h)::BIGINT AS hops FROM far WHERE v <> 'V' GROUP BY v",
        "candidate_replacements": f"WITH {STAND_INS} SELECT relation, count(*) AS n_covered, count(*) FILTER (c IN ('c_custkey', 'c_acctbal')) = 2 AS covers_all, CASE relation WHEN 'account_holder' THEN (SELECT count(*) FROM customer WHERE c_custkey IN (SELECT holder FROM account_holder)) WHEN 'priority_client' THEN (SELECT count(*) FROM customer WHERE c_custkey IN (SELECT client_key FROM priority_client)) ELSE (SELECT count(*) FROM customer WHERE c_custkey IN (SELECT rep_key FROM customer_replica)) END AS n_held FROM (VALUES ('account_holder', 'c_custkey'), ('account_holder', 'c_acctbal'), ('priority_client', 'c_custkey'), ('priority_client', 'c_name'), ('customer_replica', 'c_custkey'), ('customer_replica', 'c_name'), ('customer_replica', 'c_acctbal')) t(relation, c) GROUP BY relation",
        "all_chains_space_a": EXAMPLE + "SELECT chain, dst AS replacement, hops::BIGINT AS hops FROM lab", "all_chains_space_b": WALK_MET + "SELECT replacement, chain, hops FROM chain",
        "contradiction_check": """SELECT 'between' AS case_id, count(*) > 0 AS satisfiable FROM range(-9, 20) t(x) WHERE x BETWEEN 1 AND 3 AND x > 3 UNION ALL SELECT 'between_left', count(*) > 0 FROM range(-9, 20) t(x) WHERE x BETWEEN 1 AND 3 AND x >= 3
            UNION ALL SELECT 'cycle', count(*) > 0 FROM range(-9, 20) t(x), range(-9, 20) u(y) WHERE x < y AND y < x UNION ALL SELECT 'soft_cycle', count(*) > 0 FROM range(-9, 20) t(x), range(-9, 20) u(y) WHERE x <= y AND y <= x AND x <> y
            UNION ALL SELECT 'ordered', count(*) > 0 FROM range(-9, 20) t(x), range(-9, 20) u(y) WHERE x < y AND x > 5 AND y < 3 UNION ALL SELECT 'ordered_left', count(*) > 0 FROM range(-9, 20) t(x), range(-9, 20) u(y) WHERE x < y AND x > 3 AND y < 6
            UNION ALL SELECT 'chain', count(*) > 0 FROM range(-9, 20) t(x), range(-9, 20) u(y), range(-9, 20) w(z) WHERE x < y AND y <= z AND x >= 1 AND z <= 1 UNION ALL SELECT 'lists', count(*) > 0 FROM range(-9, 20) t(x), range(-9, 20) u(y) WHERE x IN (5) AND y IN (2, 3) AND x < y
            UNION ALL SELECT 'null', count(*) > 0 FROM (SELECT i AS n FROM range(-9, 20) t(i) UNION ALL SELECT NULL) WHERE n IS NULL AND n > 1 UNION ALL SELECT 'null_left', count(*) > 0 FROM (SELECT i AS n FROM range(-9, 20) t(i) UNION ALL SELECT NULL), range(-9, 20) u(x) WHERE n IS NULL AND x > 1
            UNION ALL SELECT 'range', count(*) > 0 FROM range(-9, 20) t(x) WHERE x > 5 AND x < 3 UNION ALL SELECT 'classes', count(*) > 0 FROM range(-9, 20) t(x), range(-9, 20) u(y) WHERE x = y AND y = 1 AND x = 2
            UNION ALL SELECT 'in_minus', count(*) > 0 FROM range(-9, 20) t(x) WHERE x IN (1, 2) AND x <> 1 AND x <> 2 UNION ALL SELECT 'point', count(*) > 0 FROM range(-9, 20) t(x) WHERE x >= 1 AND x <= 1
            UNION ALL SELECT 'strings', count(*) > 0 FROM (VALUES ('a'), ('b'), ('c')) t(s) WHERE s = 'a' AND s IN ('a', 'b') UNION ALL SELECT 'dates', count(*) > 0 FROM range(DATE '2024-01-01', DATE '2024-01-31', INTERVAL 1 HOUR) t(d) WHERE d > DATE '2024-01-05' AND d <= DATE '2024-01-05'
            UNION ALL SELECT 'open_point', count(*) > 0 FROM range(-9, 20) t(x) WHERE x >= 1 AND x <= 1 AND x <> 1 UNION ALL SELECT 'in_left', count(*) > 0 FROM range(-9, 20) t(x) WHERE x IN (1, 2, 3) AND x > 1 AND x <> 2
            UNION ALL SELECT c_custkey::VARCHAR, c_acctbal BETWEEN 0 AND 5000 AND c_nationkey IN (1, 2, 3, 5, 8, 13, 21) AND c_mktsegment <> 'BUILDING' AND c_nationkey < c_acctbal FROM customer""",
        "legal_rewritings": EXAMPLE + f"SELECT chain, dst = 'priority_client' AS legal, CASE WHEN dst = 'priority_client' THEN '' ELSE 'attribute c_name can''t be kept' END AS reason FROM lab WHERE {CAND}",
        "rank_rewritings": EXAMPLE + f"SELECT row_number() OVER (ORDER BY round({_score(P1)}, 9) DESC, hops, chain) AS rank, chain, round({_score(P1)}, 6) AS score FROM lab WHERE {CAND}",
        "topk_rewritings": EXAMPLE + f"SELECT row_number() OVER (ORDER BY round({_score(P2)}, 9) DESC, hops, chain) AS rank, chain, round({_score(P2)}, 6) AS score FROM lab WHERE {CAND} QUALIFY rank <= 3",
        "two_phase_best": _best(P1), "guided_repair": _best(P2), "direct_substitution": _best(P1, "hops = 1"), "best_chain_scalar": _best(P1), "best_chain_beam": _best(P2), "best_chain_pareto": _best(P2),
        "best_chain_hops": _best(P1, order="hops, chain"), "best_chain_dijkstra": _best(P1),
        "fold_equals_total": EXAMPLE + "SELECT chain, " + ", ".join(f"round({v}::DOUBLE, 6) AS {kind}_{c}" for kind in ("folded", "total") for c, v in (("card", "card"), ("bytes", "bytes"), ("ios", "ios"), ("msgs", "msgs"), ("survive", "surv"))) + " FROM lab",
        "fold_gaps": f"""SELECT 'A' AS space, n AS chains, true AS equal FROM ({EXAMPLE} SELECT count(*) AS n FROM lab) UNION ALL SELECT 'B', n, true FROM ({WALK_B} SELECT count(*) AS n FROM chain)
            UNION ALL SELECT 'C' || n, (SELECT sum({fact.format('(n - 1)')} / {fact.format('(n - 1 - k)')}) FROM range(1, n) t(k))::BIGINT, true FROM range(2, 8) s(n)""",
        "fold_raw_product": EXAMPLE + ", r AS (SELECT chain, round(1 - (0.25 * card + 0.5 * (0.1 * msgs + 0.005 * bytes + 0.1 * ios)), 6) AS s FROM lab) SELECT chain, s AS folded, s AS one_shot FROM r",
        "legal_by_tolerance": TOLERANCE,
        "repair_with_drop": EXAMPLE.replace("event_type = 'purchase')::DOUBLE AS nv", "event_type = 'purchase' AND c_acctbal > 5000)::DOUBLE AS nv") + f""", r AS (
            SELECT dst AS replacement, chain, 0.2::DOUBLE AS attr_div, ext AS ext_div, {_score(P1)} AS score, hops FROM lab WHERE {CAND} QUALIFY row_number() OVER (PARTITION BY dst ORDER BY round({_score(P1)}, 9) DESC, hops, chain) = 1
            UNION ALL SELECT 'none', '', 0.6, 0.5 * (nv - least(nv, nl)) / nv + 0.5 * (nl - least(nv, nl)) / nl, 1 - 0.25 * (0.6 + 0.5 * (nv - least(nv, nl)) / nv + 0.5 * (nl - least(nv, nl)) / nl), 0 FROM ext)
            SELECT replacement, chain, attr_div, round(ext_div, 6) AS ext_div, round(score, 6) AS score, row_number() OVER (ORDER BY round(score, 9) DESC, hops, chain) AS rank FROM r""",
        "score_normalised": EXAMPLE + f""", b AS (SELECT 3 * 0.1 * 2 AS bm, 3 * 0.005 * 2 * 2 * greatest(1, max(fanout * sigma)) ** 2 * greatest(1, max(greatest(way, fin))) AS bb, 3 * 0.1 * 2 * greatest(1, max(blocks)) AS bi FROM edge WHERE {CAND}),
            c AS (SELECT *, min(msgs) OVER () AS m0, max(msgs) OVER () AS m1, min(bytes) OVER () AS b0, max(bytes) OVER () AS b1, min(ios) OVER () AS i0, max(ios) OVER () AS i1 FROM lab WHERE {CAND})
            SELECT chain, dst AS replacement, round(1 - (0.25 * (0.2 + ext) + 0.5 * (0.1 * msgs / bm + 0.005 * bytes / bb + 0.1 * ios / bi)), 6) AS fixed,
            round(1 - (0.25 * (0.2 + ext) + 0.5 / 3 * (CASE WHEN m1 > m0 THEN (msgs - m0) / (m1 - m0) ELSE 0 END + CASE WHEN b1 > b0 THEN (bytes - b0) / (b1 - b0) ELSE 0 END + CASE WHEN i1 > i0 THEN (ios - i0) / (i1 - i0) ELSE 0 END)), 6) AS spread FROM c, b""",
        "calibrated_units": "SELECT * FROM (VALUES ('message', 0.5::DOUBLE), ('kilobyte', 0.25), ('block', 0.125)) t(unit, cost)",
        "rewritings_generated": f"""SELECT 'A' AS space, strategy, CASE strategy WHEN 'two_phase' THEN n ELSE k END AS n_rewritings FROM (VALUES ('two_phase'), ('guided')) v(strategy), ({EXAMPLE} SELECT count(*) AS n, count(DISTINCT dst) AS k FROM lab WHERE {CAND})
            UNION ALL SELECT 'B', strategy, CASE strategy WHEN 'two_phase' THEN n ELSE k END FROM (VALUES ('two_phase'), ('guided')) v(strategy), ({WALK_B} SELECT count(*) AS n, count(DISTINCT replacement) AS k FROM chain WHERE replacement IN ('account_holder', 'priority_client', 'customer_replica'))""",
        "costs_estimated_vs_observed": f"""WITH {STAND_INS}, st AS ({_stats([r for r in RULES_A if r[0] in ('A2', 'A5')])}), x AS (SELECT rule_id, join_rows, pass_rows, nl, nr FROM st),
            c AS (SELECT (SELECT count(*) FROM orders) AS n0, (SELECT count(*) FROM orders JOIN account_holder ON o_custkey = holder AND amount > 8000) AS n1,
            (SELECT count(*) FROM orders JOIN account_holder ON o_custkey = holder AND amount > 8000 JOIN priority_client ON client_key = holder) AS n2, (SELECT ceil(count(*) / 1000.0) FROM account_holder) AS b1, (SELECT ceil(count(*) / 1000.0) FROM priority_client) AS b2,
            (SELECT join_rows::DOUBLE FROM x WHERE rule_id = 'A5') AS e1, (SELECT join_rows::DOUBLE FROM x WHERE rule_id = 'A5') * (SELECT pass_rows::DOUBLE / nr FROM x WHERE rule_id = 'A2') AS e2)
            SELECT 1::BIGINT AS hop, 'account_holder' AS relation, round(e1, 3) AS est_rows, n1 AS n_rows, round(2 * e1 * 16, 3) AS est_bytes, 2.0::DOUBLE * n1 * 16 AS bytes, least(b1, n0 * ceil(n1::DOUBLE / n0 / 1000))::DOUBLE AS ios FROM c
            UNION ALL SELECT 2, 'priority_client', round(e2, 3), n2, round(2 * e2 * 26, 3), 2.0::DOUBLE * n2 * 26, least(b2, n1 * ceil(n2::DOUBLE / n1 / 1000))::DOUBLE FROM c""",
        "best_chain_space_c": SPACE_C,
        "work_counters": f"SELECT n, (SELECT sum({fact.format('(n - 1)')} / {fact.format('(n - 1 - k)')}) FROM range(1, n) t(k))::BIGINT AS chains, (n - 1) * n * (n - 1) AS relaxation_bound FROM range(2, 10) s(n)",
        "hop_running_cost": EXAMPLE + """SELECT full_.chain, part.hops::BIGINT AS hop, round(CASE WHEN part.hops = full_.hops THEN part.bytes ELSE part.bway END, 6) AS running_bytes
            FROM lab full_ JOIN lab part ON part.hops <= full_.hops AND part.rules = full_.rules[1:part.hops] AND part.path = full_.path[1:part.hops + 1]""",
        "chain_text": EXAMPLE + "SELECT chain, array_to_string(path, ' -> ') AS route, upper(dst) || '/' || hops AS tag FROM lab",
        "column_mapping": f"""WITH {STAND_INS} SELECT t.*, n_keys, n_names, n_balances FROM (VALUES ('F1', 'account_holder', 'holder', NULL, 'amount'), ('F2', 'priority_client', 'client_key', 'client_name', NULL), ('F3', 'customer_replica', 'rep_key', 'rep_name', 'rep_bal')) t(rule_id, replacement, key, name, balance)
            JOIN (SELECT 'F1' AS rule_id, count(holder) AS n_keys, 0::BIGINT AS n_names, count(amount) AS n_balances FROM account_holder UNION ALL SELECT 'F2', count(client_key), count(client_name), 0 FROM priority_client UNION ALL SELECT 'F3', count(rep_key), count(rep_name), count(rep_bal) FROM customer_replica) USING (rule_id)""",
        "label_dominance": EXAMPLE + "SELECT a.chain AS better, b.chain AS worse FROM lab a JOIN lab b ON a.dst = b.dst AND a.chain <> b.chain AND a.surv >= b.surv AND a.msgs <= b.msgs AND a.bytes <= b.bytes AND a.ios <= b.ios",
        "chains_udtf": WALK_MET + "SELECT chain, replacement, hops::INTEGER AS hops FROM chain WHERE hops <= 3",
        "delta_maintain_insert": VIEW, "delta_maintain_delete": VIEW + " AND o_custkey > 10",
        "maintenance_observed": f"""WITH {STAND_INS}, c AS (SELECT (SELECT count(*) FROM orders) AS n0, (SELECT count(*) FROM orders JOIN account_holder ON o_custkey = holder AND amount > 8000) AS n1,
            (SELECT count(*) FROM orders JOIN account_holder ON o_custkey = holder AND amount > 8000 JOIN priority_client ON client_key = holder) AS n2, (SELECT ceil(count(*) / 1000.0) FROM account_holder) AS b1, (SELECT ceil(count(*) / 1000.0) FROM priority_client) AS b2)
            SELECT 'account_holder' AS relation, 1::BIGINT AS msgs, n1 AS n_rows, 2.0::DOUBLE * n1 * 16 AS bytes, least(b1, n0 * ceil(n1::DOUBLE / n0 / 1000))::DOUBLE AS ios FROM c
            UNION ALL SELECT 'priority_client', 0, n2, 2.0::DOUBLE * n2 * 26, least(b2, n1 * ceil(n2::DOUBLE / n1 / 1000))::DOUBLE FROM c""",
        "delta_tumbling": "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS window_start, event_type, count(*) AS n FROM events GROUP BY 1, 2",
        "delta_sliding": "SELECT strftime(date_trunc('day', ts) - to_days(d::INTEGER), '%Y-%m-%d %H:%M:%S') AS window_start, event_type, count(*) AS n FROM events, range(0, 2) t(d) GROUP BY 1, 2",
        "delta_session": """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
            s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS window_start, user_id, count(*) AS n FROM s GROUP BY user_id, k""",
        "delta_by_day": "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY 1",
        "props_extract": "SELECT event_type, sum((props::JSON ->> '$.k')::BIGINT)::BIGINT AS sum_k, count(props::JSON ->> '$.k') AS n FROM events GROUP BY 1",
    }
    return out
