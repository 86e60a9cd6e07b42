"""Best chains by relaxation: scalar, several labels per vertex, undominated labels, and baselines."""

from __future__ import annotations

import heapq
from collections import defaultdict
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from viewmend.graph import EDGE, LABEL, START, Edge, Extent, Label, edges_frame, extend, first_labels, label_score, score_col
from viewmend.score import Params


@dataclass
class Counters:
    """Work of a search: relaxations are edge extensions that were scored."""

    relaxations: int = 0
    rounds: int = 0


def _key(label: Label, p: Params, extent: Extent, mode: str):
    length = float(len(label.rules)) if mode == "hops" else round(1 - label_score(label, p, extent), 12)
    return (length, len(label.rules), label.chain)


def dominates(a: Label, b: Label) -> bool:
    """Whether no way to go on from b can be better than the same way from a.

    Holds where the view is no larger than what is left of it: then the overlap never exceeds the new extent.
    """
    return (
        a.survive >= b.survive and a.card <= b.card and a.raw <= b.raw and a.msgs <= b.msgs and a.bytes_way <= b.bytes_way and a.bytes <= b.bytes and a.ios <= b.ios and set(a.path) <= set(b.path)
    )


def best_chains_local(edges: list[Edge], p: Params, extent: Extent, mode: str = "scalar", k: int = 1, counters: Counters | None = None) -> dict[str, list[Label]]:
    """Labels of each vertex that start reaches, best first, in plain Python: for one small problem no Spark job pays.

    Rounds are synchronous: labels of a round extend those of the round before, so the order of edges doesn't
    matter. A label carries its whole path, which no extension may enter again: with factors below 1 a cycle would
    shorten a walk without end. scalar keeps one label per vertex, beam keeps k, pareto all undominated ones, hops
    one with the fewest hops.
    """
    counters = counters if counters is not None else Counters()
    out = defaultdict(list)
    for e in edges:
        out[e.src].append(e)
    keep: dict[str, list[Label]] = {START: [Label()]}
    front = [Label()]
    vertices = {e.dst for e in edges} | {START}
    for _ in range(len(vertices) - 1):
        found = defaultdict(list)
        for label in front:
            for e in out[label.path[-1]]:
                if e.dst not in label.path:
                    counters.relaxations += 1
                    found[e.dst].append(label.extend(e))
        if not found:
            break
        counters.rounds += 1
        front = []
        for v, new in found.items():
            old = keep.get(v, [])
            both = sorted([*old, *new], key=lambda x: _key(x, p, extent, mode))
            if mode == "pareto":
                kept: list[Label] = []
                for x in both:
                    if not any(dominates(y, x) for y in kept):
                        kept = [y for y in kept if not dominates(x, y)] + [x]
                kept.sort(key=lambda x: _key(x, p, extent, mode))
            else:
                kept = both[: k if mode == "beam" else 1]
            keep[v] = kept
            front += [x for x in kept if x not in old]
        if not front:
            break
    keep.pop(START)
    return keep


def dijkstra_local(edges: list[Edge], p: Params, extent: Extent) -> dict[str, Label]:
    """Settles each vertex once, by the shortest label so far: with factors below 1 that may be too early."""
    out = defaultdict(list)
    for e in edges:
        out[e.src].append(e)
    heap: list[tuple[tuple, Label]] = [((0.0, 0, ""), Label())]
    done: dict[str, Label] = {}
    while heap:
        _, label = heapq.heappop(heap)
        v = label.path[-1]
        if v in done:
            continue
        done[v] = label
        for e in out[v]:
            if e.dst not in done and e.dst not in label.path:
                new = label.extend(e)
                heapq.heappush(heap, (_key(new, p, extent, "scalar"), new))
    done.pop(START)
    return done


def has_shrinking_cycle(edges: list[Edge], p: Params) -> bool:
    """Diagnosis only: whether some cycle multiplies the raw extent factor by less than 1."""
    import math

    vertices = {e.src for e in edges} | {e.dst for e in edges}
    dist = dict.fromkeys(vertices, 0.0)
    for i in range(len(vertices)):
        changed = False
        for e in edges:
            f = e.fanout * e.sigma
            w = math.log(f) if f > 0 else -1e9
            if dist[e.src] + w < dist[e.dst] - 1e-12:
                dist[e.dst], changed = dist[e.src] + w, True
        if not changed:
            return False
    return True


def best_chains(edges: DataFrame, p: Params, extent: Extent, mode: str = "scalar", k: int = 1) -> DataFrame:
    """The same search on frames: (dst, label columns, score), best first by rank.

    Each round extends the labels that changed by a broadcast join with the edges, then keeps the best of each
    vertex: one small shuffle by vertex, combined before it where one label is kept. Labels are checkpointed by
    value: a round's result, one row per vertex and rank of the rule graph, is collected on the driver and made a
    local relation again, so the graph must fit there. Undominated labels (pareto) are a
    set per vertex that no built-in aggregate keeps, so that search runs as one group in a worker.
    """
    spark = edges.sparkSession
    if mode == "pareto":
        one = edges.select(F.lit("").alias("problem_id"), F.lit(float(extent.view)).alias("view_size"), F.lit(float(extent.left)).alias("left_size"), "*")
        return batch(one, p, "pareto").select(F.col("replacement").alias("dst"), "chain", "score", "rank")
    if mode not in ("scalar", "beam", "hops"):
        raise ValueError(f"unknown mode of search: {mode}")
    n = edges.select("src").union(edges.select("dst")).distinct().count()
    labels = front = first_labels(spark)
    length = F.size("rules").cast("double") if mode == "hops" else F.round(1 - score_col(p, extent), 12)
    keep = k if mode == "beam" else 1
    rank = F.row_number().over(Window.partitionBy("dst").orderBy(length, F.size("rules"), F.array_join("rules", ">")))
    before: set[tuple] = set()
    for _ in range(n - 1):
        new = extend(front, edges)
        both = labels.unionByName(new)
        if keep == 1:
            rest = [c for c in both.columns if c != "dst"]
            least = F.min_by(F.struct(*rest), F.struct(length, F.size("rules"), F.array_join("rules", ">")))
            best = both.groupBy("dst").agg(least.alias("best")).select("dst", "best.*").select(*both.columns)
        else:
            best = both.dropDuplicates(["dst", "rules"]).withColumn("_rank", rank).where(F.col("_rank") <= keep).drop("_rank")
        rows = best.collect()  # at most keep rows per vertex of the rule graph
        now = {(r["dst"], tuple(r["rules"])) for r in rows}
        labels = spark.createDataFrame(rows, best.schema)
        fresh = [r for r in rows if (r["dst"], tuple(r["rules"])) not in before]
        before = now
        fresh = [r for r in fresh if r["rules"]]
        if not fresh:
            break
        front = spark.createDataFrame(fresh, best.schema)
    out = labels.where(F.size("rules") > 0).withColumn("rank", rank)
    return out.select("dst", *LABEL, "rank", score_col(p, extent).alias("score"), F.array_join("rules", ">").alias("chain"))


def batch(problems: DataFrame, p: Params, mode: str = "scalar", k: int = 1) -> DataFrame:
    """Many problems in one job: problems has problem_id, view_size, left_size and the edge columns; one group is one problem.

    (problem_id, replacement, chain, score, rank). A group is the rule graph of one problem, which is metadata.
    """
    out = "problem_id string, replacement string, chain string, score double, rank int"
    columns = [c.split()[0] for c in EDGE.split(", ")]

    def solve(pdf):
        import pandas as pd

        edges = [Edge(*row) for row in pdf[columns].itertuples(index=False)]
        extent = Extent(float(pdf["view_size"].iloc[0]), float(pdf["left_size"].iloc[0]))
        found = best_chains_local(edges, p, extent, mode, k)
        rows = [(pdf["problem_id"].iloc[0], v, x.chain, label_score(x, p, extent), i + 1) for v, xs in sorted(found.items()) for i, x in enumerate(xs)]
        return pd.DataFrame(rows, columns=["problem_id", "replacement", "chain", "score", "rank"])

    return problems.groupBy("problem_id").applyInPandas(solve, out)


def exhaustive_local(edges: list[Edge], p: Params, extent: Extent) -> tuple[dict[str, Label], int]:
    """(the best simple chain to each vertex, number of chains): enumerate first, score afterwards."""
    out = defaultdict(list)
    for e in edges:
        out[e.src].append(e)
    best: dict[str, Label] = {}
    count, stack = 0, [Label()]
    while stack:
        label = stack.pop()
        for e in out[label.path[-1]]:
            if e.dst in label.path:
                continue
            new = label.extend(e)
            count += 1
            if e.dst not in best or _key(new, p, extent, "scalar") < _key(best[e.dst], p, extent, "scalar"):
                best[e.dst] = new
            stack.append(new)
    return best, count


def agreement(edges: list[Edge], p: Params, extent: Extent, mode: str = "scalar") -> list[tuple[str, bool, float]]:
    """(replacement, whether the guided search found the exhaustive optimum, how much score it gave up)."""
    best, _ = exhaustive_local(edges, p, extent)
    found = best_chains_local(edges, p, extent, mode)
    out = []
    for v in sorted(best):
        gap = label_score(best[v], p, extent) - label_score(found[v][0], p, extent)
        out.append((v, gap < 1e-9, max(0.0, gap)))
    return out


__all__ = ["Counters", "agreement", "batch", "best_chains", "best_chains_local", "dijkstra_local", "edges_frame", "exhaustive_local", "has_shrinking_cycle"]
