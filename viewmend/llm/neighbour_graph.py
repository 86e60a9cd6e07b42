"""Approximate nearest neighbours: a neighbour graph by NN-descent in Spark joins, and greedy search on it."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from viewmend.llm.common import arrow_schema, discard, materialise, table

DEGREE = 24  #: neighbours that a node keeps
REVERSE = 20  #: nodes that keep it, of those that join at a node
TREES = 8
SLAB, LEAF = 4096, 192  #: vectors of a slab and of a leaf of the starting trees
BINS, CUT_SAMPLE = 8, 10_000  #: cells of a projection in the top of a tree; vectors that place its cuts
SETTLED = 0.01  #: the graph is done when a smaller share of its entries is new in a round
POOL = 512  #: nodes that a search holds
WIDTH = 128  #: nodes that a search opens in a round
_LISTS = "node long, ids binary, sims binary, known boolean"


def usable(vector: F.Column) -> F.Column:
    """Whether a vector takes part: not null or zero, every component finite."""
    good = F.forall(vector, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return F.coalesce(vector.isNotNull() & good & F.exists(vector, lambda x: x != 0), F.lit(False))


def _half(raw: list, size: int) -> np.ndarray:
    """Unit vectors of many rows, in half precision: for navigation, not for scores."""
    v = np.array(raw, dtype=np.float64).reshape(len(raw), size)
    v /= np.abs(v).max(axis=1, keepdims=True)
    return (v / np.sqrt((v * v).sum(axis=1, keepdims=True))).astype(np.float16)


def _unpack(values: list[bytes], size: int) -> np.ndarray:
    return np.frombuffer(b"".join(values), dtype=np.float16).reshape(-1, size).astype(np.float32)


def _groups(batches, key: str) -> Iterator[dict[str, np.ndarray | list]]:
    """Batches of sorted rows with the rows of each key together: the last key of a batch waits for the next."""
    rest = None
    for b in batches:
        t = pa.Table.from_batches([b]) if rest is None else pa.concat_tables([rest, pa.Table.from_batches([b])])
        if not t.num_rows:
            continue
        keys = t.column(key).to_numpy()
        cut = int(np.searchsorted(keys, keys[-1], side="left"))
        rest = t.slice(cut)
        if cut:
            yield t.slice(0, cut)
    if rest is not None and rest.num_rows:
        yield rest


def _best(node: np.ndarray, ids: np.ndarray, sims: np.ndarray, known: np.ndarray, keep: int):
    """The keep most similar distinct ids of each node; an id that was known stays known."""
    order = np.lexsort((~known, ids, node))
    node, ids, sims, known = node[order], ids[order], sims[order], known[order]
    first = np.ones(len(node), dtype=bool)
    first[1:] = (node[1:] != node[:-1]) | (ids[1:] != ids[:-1])
    first &= node != ids
    node, ids, sims, known = node[first], ids[first], sims[first], known[first]
    order = np.lexsort((ids, -sims, node))
    node, ids, sims, known = node[order], ids[order], sims[order], known[order]
    begin = np.flatnonzero(np.concatenate([[True], node[1:] != node[:-1]])) if len(node) else np.zeros(0, dtype=int)
    rank = np.arange(len(node)) - np.repeat(begin, np.diff(np.append(begin, len(node))))
    top = rank < keep
    return node[top], ids[top], sims[top], known[top]


def _merge_lists(lists: DataFrame, keep: int) -> DataFrame:
    """(node, id, sim, fresh): each node's best entries over all its lists."""
    out = "node long, id long, sim float, fresh boolean"
    schema = arrow_schema(out)

    def run(batches):
        for t in _groups(batches, "node"):
            raw = t.column("ids").to_pylist()
            n = np.array([len(x) // 8 for x in raw])
            node, known = np.repeat(t.column("node").to_numpy(), n), np.repeat(np.array(t.column("known").to_pylist(), dtype=bool), n)
            ids, sims = np.frombuffer(b"".join(raw), dtype="<i8"), np.frombuffer(b"".join(t.column("sims").to_pylist()), dtype="<f4")
            node, ids, sims, known = _best(node, ids, sims, known, keep)
            yield pa.RecordBatch.from_arrays([pa.array(node), pa.array(ids), pa.array(sims), pa.array(~known)], schema=schema)

    return lists.repartition("node").sortWithinPartitions("node").mapInArrow(run, out)


def _packed(node: np.ndarray, ids: np.ndarray, sims: np.ndarray, known: bool, schema) -> pa.RecordBatch:
    """Rows of lists from entries sorted by node."""
    begin = np.flatnonzero(np.concatenate([[True], node[1:] != node[:-1]])) if len(node) else np.zeros(0, dtype=int)
    ends = np.append(begin, len(node))[1:]
    ids, sims = ids.astype("<i8"), sims.astype("<f4")
    return pa.RecordBatch.from_arrays(
        [pa.array(node[begin]), pa.array([ids[a:b].tobytes() for a, b in zip(begin, ends, strict=True)], pa.binary()), pa.array([sims[a:b].tobytes() for a, b in zip(begin, ends, strict=True)], pa.binary()), pa.array([known] * len(begin), pa.bool_())],
        schema=schema,
    )


def _start(vectors: DataFrame, size: int, n: int, seed: int = 5) -> DataFrame:
    """First lists: every vector against those of its leaf, in several random trees.

    A tree's top cuts at quantiles of random projections, one more for each BINS-fold of the slabs, then by range
    of another into slabs of SLAB vectors; a task halves its slab at the median of further projections down to
    leaves. So a slab gets narrow in more directions as n grows.
    """
    out = "tree int, cell long, along double, node long, v binary"
    schema = arrow_schema(out)
    slabs, levels = max(1, -(-n // SLAB)), 0
    while BINS ** (levels + 1) <= slabs:
        levels += 1
    directions = np.random.default_rng(seed).normal(size=(TREES, levels + 1, size)).astype(np.float32)
    cuts = np.zeros((TREES, levels, BINS - 1), dtype=np.float32)
    if levels:
        chosen = vectors.orderBy(F.xxhash64("node"), "node").limit(CUT_SAMPLE).collect()
        along = np.einsum("nd,tld->tln", _unpack([bytes(r["v"]) for r in chosen], size), directions[:, :levels])
        cuts = np.moveaxis(np.quantile(along, np.arange(1, BINS) / BINS, axis=2), 0, 2).astype(np.float32)

    def project(batches):
        for b in batches:
            v = _unpack(b.column("v").to_pylist(), size)
            for t in range(TREES):
                cell = np.zeros(len(v), dtype=np.int64)
                for d, at in zip(directions[t], cuts[t], strict=False):
                    cell = cell * BINS + np.searchsorted(at, v @ d)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(v), t, dtype=np.int32)), pa.array(cell), pa.array((v @ directions[t, -1]).astype(np.float64)), b.column("node"), b.column("v")], schema=schema)

    lists = arrow_schema(_LISTS)

    def compare(batches):
        ts = [b for b in batches if b.num_rows]
        if not ts:
            return
        t = pa.Table.from_batches(ts)
        trees, nodes, v = t.column("tree").to_numpy(), t.column("node").to_numpy(), _unpack(t.column("v").to_pylist(), size)
        rng = np.random.default_rng(seed + 1)
        leaves = [np.flatnonzero(trees == x) for x in np.unique(trees)]
        while leaves:
            i = leaves.pop()
            if len(i) > LEAF:
                order = i[np.argsort(v[i] @ rng.normal(size=size).astype(np.float32), kind="stable")]
                leaves += [order[: len(i) // 2], order[len(i) // 2 :]]
            elif len(i) > 1:
                s = v[i] @ v[i].T
                np.fill_diagonal(s, -2)
                k = min(DEGREE, len(i) - 1)
                best = np.argpartition(-s, k - 1, axis=1)[:, :k]
                yield _packed(np.repeat(nodes[i], k), nodes[i][best.ravel()], np.take_along_axis(s, best, axis=1).ravel(), False, lists)

    spread = vectors.mapInArrow(project, out).repartitionByRange(TREES * slabs, "tree", "cell", "along", "node")
    return spread.mapInArrow(compare, _LISTS)


def _join(graph: DataFrame, vectors: DataFrame, size: int, turn: int = 0) -> DataFrame:
    """Lists of new partners: at each node its neighbours, and some nodes that it is a neighbour of, meet.

    Of a pair, at least one must be fresh at this node. The nodes that keep a node may be very many; REVERSE of
    them, by a digest that differs from round to round, join in a round, and the rank is limited before rows move.
    A member gets all partners that can enter its list: the DEGREE best that are as similar as its last neighbour.
    """
    there = graph.select(F.col("node").alias("at"), F.col("id").alias("member"), "fresh")
    back = graph.select(F.col("id").alias("at"), F.col("node").alias("member"), "fresh")
    rank = F.row_number().over(Window.partitionBy("at").orderBy(F.desc("fresh"), F.xxhash64(F.lit(turn), "member", "at")))
    back = back.withColumn("rank", rank).where(F.col("rank") <= REVERSE).drop("rank")
    members = there.union(back).repartition("at").groupBy("at", "member").agg(F.max("fresh").alias("fresh"))
    members = members.withColumn("any", F.max("fresh").over(Window.partitionBy("at"))).where("any").drop("any")  # nothing is new where all know each other
    last = graph.groupBy("node").agg(F.when(F.count(F.lit(1)) >= DEGREE, F.min("sim")).alias("last"))
    bounded = vectors.join(last, "node", "left").select(F.col("node").alias("member"), "v", F.coalesce("last", F.lit(-2.0)).cast("float").alias("last"))
    rows = members.join(bounded, "member").select("at", "member", "fresh", "v", "last")
    schema = arrow_schema(_LISTS)

    def run(batches):
        for t in _groups(batches, "at"):
            at, member, fresh = t.column("at").to_numpy(), t.column("member").to_numpy(), np.array(t.column("fresh").to_pylist(), dtype=bool)
            v, last = _unpack(t.column("v").to_pylist(), size), t.column("last").to_numpy()
            begin = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
            nodes, ids, sims = [], [], []
            for a, b in zip(begin, np.append(begin[1:], len(at)), strict=True):
                if b - a < 2 or not fresh[a:b].any():
                    continue
                s = v[a:b] @ v[a:b].T
                s[~(fresh[a:b][:, None] | fresh[a:b][None, :])] = -2
                np.fill_diagonal(s, -2)
                k = min(DEGREE, b - a - 1)
                best = np.argpartition(-s, k - 1, axis=1)[:, :k]
                top = np.take_along_axis(s, best, axis=1)
                good = ((top > -2) & (top >= last[a:b, None])).ravel()
                nodes.append(np.repeat(member[a:b], k)[good])
                ids.append(member[a:b][best.ravel()][good])
                sims.append(top.ravel()[good])
            if nodes:
                yield _packed(np.concatenate(nodes), np.concatenate(ids), np.concatenate(sims), False, schema)

    return rows.repartition("at").sortWithinPartitions("at").mapInArrow(run, _LISTS)


def _as_lists(graph: DataFrame) -> DataFrame:
    schema = arrow_schema(_LISTS)

    def run(batches):
        for b in batches:
            if b.num_rows:
                yield _packed(b.column("node").to_numpy(), b.column("id").to_numpy(), b.column("sim").to_numpy(), True, schema)

    return graph.select("node", "id", "sim").mapInArrow(run, _LISTS)


def build(vectors: DataFrame, size: int) -> DataFrame:
    """(node, id, sim, fresh): the neighbour graph of vectors (node, v: unit vector in half precision).

    Each round joins neighbours of neighbours; there are as many as it takes until less than a share of SETTLED of
    the entries is new. Lists only get better, so this ends.
    """
    n, turn = vectors.count(), 0
    graph = materialise(_merge_lists(_start(vectors, size, n), DEGREE), "graph")
    while True:
        after = materialise(_merge_lists(_join(graph, vectors, size, turn).unionByName(_as_lists(graph)), DEGREE), "graph")
        discard(graph)
        graph, turn = after, turn + 1
        if graph.where("fresh").count() <= SETTLED * n * DEGREE:
            return graph


def search(graph: DataFrame, vectors: DataFrame, queries: DataFrame, size: int, pool: int = POOL, width: int = WIDTH) -> DataFrame:
    """(query, id): the pool of each query (query, q, begin) after greedy search from its begin node.

    A round opens the width most similar nodes of each pool that have not been opened; it ends when every node of
    every pool has been. A node's row holds its neighbours' vectors, so to open it is one join by node.
    """
    near = graph.join(vectors.select(F.col("node").alias("id"), "v"), "id").groupBy("node").agg(F.collect_list(F.struct("id", "v")).alias("near"))  # DEGREE entries each
    near = materialise(near.select("node", F.transform("near", lambda x: x["id"]).alias("ids"), F.expr("aggregate(near, cast('' as binary), (a, x) -> concat(a, x.v))").alias("vs")), "near")
    state_ddl = "query long, q binary, ids binary, sims binary, opened binary, todo array<long>"
    out_ddl = "query long, q binary, ids binary, sims binary, opened binary"
    state_schema, out_schema = arrow_schema(state_ddl), arrow_schema(out_ddl)

    def look(batches):
        for b in batches:
            q = _unpack(b.column("q").to_pylist(), size) if b.num_rows else None
            rows = []
            for i, (ids, vs) in enumerate(zip(b.column("ids").to_pylist(), b.column("vs").to_pylist(), strict=True)):
                rows.append((np.array(ids, dtype="<i8").tobytes(), (_unpack([vs], size) @ q[i]).astype("<f4").tobytes()))
            ids, sims = zip(*rows, strict=True) if rows else ((), ())
            yield pa.RecordBatch.from_arrays([b.column("query"), pa.nulls(len(rows), pa.binary()), pa.array(ids, pa.binary()), pa.array(sims, pa.binary()), pa.nulls(len(rows), pa.binary())], schema=out_schema)

    def gather(batches):
        for t in _groups(batches, "query"):
            query, raw = t.column("query").to_numpy(), t.to_pydict()
            begin = np.flatnonzero(np.concatenate([[True], query[1:] != query[:-1]]))
            rows = []
            for a, b in zip(begin, np.append(begin[1:], len(query)), strict=True):
                ids = np.frombuffer(b"".join(raw["ids"][a:b]), dtype="<i8")
                sims = np.frombuffer(b"".join(raw["sims"][a:b]), dtype="<f4")
                opened = np.concatenate([np.frombuffer(o, dtype=bool) if o is not None else np.zeros(len(x) // 8, dtype=bool) for o, x in zip(raw["opened"][a:b], raw["ids"][a:b], strict=True)])
                order = np.lexsort((~opened, ids))
                ids, sims, opened = ids[order], sims[order], opened[order]
                first = np.concatenate([[True], ids[1:] != ids[:-1]])
                ids, sims, opened = ids[first], sims[first], opened[first]
                order = np.lexsort((ids, -sims))[:pool]
                ids, sims, opened = ids[order], sims[order], opened[order].copy()
                todo = np.flatnonzero(~opened)[:width]
                opened[todo] = True
                rows.append({"query": int(query[a]), "q": next(x for x in raw["q"][a:b] if x is not None), "ids": ids.tobytes(), "sims": sims.tobytes(), "opened": opened.tobytes(), "todo": ids[todo].tolist()})
            yield pa.RecordBatch.from_pylist(rows, state_schema)

    one = np.array([1], dtype="<f4").tobytes()
    state = queries.select("query", "q", F.unhex(F.expr("hex(reverse(unhex(lpad(hex(begin), 16, '0'))))")).alias("ids"), F.lit(one).alias("sims"), F.lit(b"\x01").alias("opened"), F.array("begin").alias("todo"))
    state = materialise(state, "state")
    while True:
        ahead = state.select("query", "q", F.explode("todo").alias("node")).join(near, "node").select("query", "q", "ids", "vs")
        rows = ahead.mapInArrow(look, out_ddl).unionByName(state.select("query", "q", "ids", "sims", "opened"))
        after = materialise(rows.repartition("query").sortWithinPartitions("query").mapInArrow(gather, state_ddl), "state")
        discard(state)
        state = after
        if state.where(F.size("todo") > 0).isEmpty():
            break
    ids_schema = arrow_schema("query long, id long")

    def spread(batches):
        for b in batches:
            raw = b.column("ids").to_pylist()
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(b.column("query").to_numpy(), [len(x) // 8 for x in raw])), pa.array(np.frombuffer(b"".join(raw), dtype="<i8"))], schema=ids_schema)

    return state.select("query", "ids").mapInArrow(spread, "query long, id long")


def nearest(table_: DataFrame, is_query: F.Column, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest found of each query row, by cosine in double precision.

    Equal vectors are one node of the graph; a group of copies contributes its k + 1 smallest ids, which is all
    that can be among the k nearest. Candidates from the search are scored on the original vectors; ties go to
    the smaller id. Null, zero and non-finite vectors and null ids take no part; vectors must be of one length
    (the most frequent; others take no part). Ids are taken as distinct; of repeated rows one takes part. Fewer
    candidates than k give fewer rows, an empty table none; other columns are ignored.
    """
    spark = table_.sparkSession
    rows = table_.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).cast("array<double>").alias("x"), F.coalesce(is_query, F.lit(False)).alias("asks")).where(F.col("vec_id").isNotNull() & usable(F.col("x")))
    lengths = rows.groupBy(F.size("x").alias("n")).count().orderBy(F.desc("count"), "n").first()
    empty = "query_id long, rank int, vec_id long, score double"
    if lengths is None:
        return spark.createDataFrame([], empty)
    size = lengths["n"]
    rows = rows.where(F.size("x") == size).dropDuplicates(["vec_id"])
    classes = materialise(rows.groupBy("x").agg(F.min("vec_id").alias("node")), "classes")
    packed = arrow_schema("node long, v binary")

    def pack(batches):
        for b in batches:
            if b.num_rows:
                v = _half(b.column("x").to_pylist(), size)
                yield pa.RecordBatch.from_arrays([b.column("node"), pa.array([r.tobytes() for r in v], pa.binary())], schema=packed)

    vectors = materialise(classes.select("node", "x").mapInArrow(pack, "node long, v binary"), "vectors")
    named = materialise(rows.join(classes, "x").select("vec_id", "node", "asks"), "named")
    graph = build(vectors, size)
    asked = named.where("asks").select(F.col("node").alias("query")).distinct()
    queries = asked.join(vectors, asked["query"] == vectors["node"]).select("query", F.col("v").alias("q"), F.col("query").alias("begin"))
    pools = search(graph, vectors, queries, size)
    score_schema = arrow_schema("query long, id long, score double")

    def scores(batches):
        for b in batches:
            if b.num_rows:
                x, y = (np.array(b.column(c).to_pylist(), dtype=np.float64) for c in ("x", "y"))
                x, y = x / np.abs(x).max(axis=1, keepdims=True), y / np.abs(y).max(axis=1, keepdims=True)  # no overflow
                s = (x * y).sum(axis=1) / (np.sqrt((x * x).sum(axis=1)) * np.sqrt((y * y).sum(axis=1)))
                yield pa.RecordBatch.from_arrays([b.column("query"), b.column("id"), pa.array(s)], schema=score_schema)

    pairs = pools.join(classes.select(F.col("node").alias("query"), "x"), "query").join(classes.select(F.col("node").alias("id"), F.col("x").alias("y")), "id")
    scored = pairs.select("query", "id", "x", "y").mapInArrow(scores, "query long, id long, score double")
    best = F.row_number().over(Window.partitionBy("query").orderBy(F.desc("score"), "id"))
    scored = scored.withColumn("r", best).where(F.col("r") <= k + 1).drop("r")
    first = F.row_number().over(Window.partitionBy("node").orderBy("vec_id"))
    members = named.select("vec_id", F.col("node").alias("id")).withColumnRenamed("id", "node").withColumn("r", first).where(F.col("r") <= k + 1).select("vec_id", F.col("node").alias("id"))
    answers = named.where("asks").select(F.col("vec_id").alias("query_id"), F.col("node").alias("query"))
    rows = answers.join(scored, "query").join(members, "id").where("vec_id <> query_id")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return rows.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def op10_neighbours(spark, sf_dir):
    """nearest() of every fiftieth id against all rows of embeddings; nulls, ties and the rest as there."""
    return nearest(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0)
