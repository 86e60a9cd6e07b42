"""The score of a rewriting: divergence of interface and extent, and future maintenance cost."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

ROUNDTRIP = 2.0  #: each byte of a delta is sent and answered


@dataclass(frozen=True)
class Params:
    """Weights: quality and cost sum to 1, and so do interface and extent, missing and surplus; unit costs are positive.

    scale: what msgs, bytes and ios are divided by, fixed before a search so that the sum stays linear.
    """

    wq: float = 0.5
    wc: float = 0.5
    wa: float = 0.5
    we: float = 0.5
    um: float = 0.1
    ub: float = 0.005
    ui: float = 0.1
    wm: float = 0.5
    ws: float = 0.5
    ext_mode: str = "sizes"
    scale: tuple[float, float, float] = (1.0, 1.0, 1.0)

    def __post_init__(self):
        for a, b in ((self.wq, self.wc), (self.wa, self.we), (self.wm, self.ws)):
            if a < 0 or b < 0 or abs(a + b - 1) > 1e-9:
                raise ValueError("weights of a pair must be at least 0 and sum to 1")
        if min(self.um, self.ub, self.ui) <= 0 or min(self.scale) <= 0:
            raise ValueError("unit costs and scales must be positive")
        if self.ext_mode not in ("sizes", "raw_product"):
            raise ValueError(f"unknown mode of the extent term: {self.ext_mode}")


P1, P2 = Params(), Params(wq=0.1, wc=0.9)


def attr_div(names: dict[str, float], kept: set[str], swapped: set[str] = frozenset(), swap_penalty: float = 0.0) -> float:
    """Weight of the attributes that are gone (and the penalty share of swapped ones) over the weight of all."""
    total = sum(names.values())
    gone = sum(w for n, w in names.items() if n not in kept) + swap_penalty * sum(w for n, w in names.items() if n in kept and n in swapped)
    return gone / total if total else 0.0


def ext_div(size: float, size_new: float, both: float, wm: float = 0.5, ws: float = 0.5) -> float:
    """Relative number of missing and of surplus rows. An empty extent in place of one that isn't counts as wholly surplus."""
    if size == 0 and size_new == 0:
        return 0.0
    missing = (size - both) / size if size else 0.0
    surplus = (size_new - both) / size_new if size_new else 1.0
    return wm * missing + ws * surplus


def ext_div_col(size: Column, size_new: Column, both: Column, wm: float = 0.5, ws: float = 0.5) -> Column:
    missing = F.when(size > 0, (size - both) / size).otherwise(0.0)
    surplus = F.when(size_new > 0, (size_new - both) / size_new).otherwise(1.0)
    return F.when((size == 0) & (size_new == 0), 0.0).otherwise(wm * missing + ws * surplus)


def total(p: Params, attr: float, ext: float, msgs: float, bytes_: float, ios: float) -> float:
    m, b, i = p.scale
    return 1 - (p.wq * (p.wa * attr + p.we * ext) + p.wc * (p.um * msgs / m + p.ub * bytes_ / b + p.ui * ios / i))


def total_col(p: Params, attr: Column, ext: Column, msgs: Column, bytes_: Column, ios: Column) -> Column:
    m, b, i = p.scale
    return 1 - (p.wq * (p.wa * attr + p.we * ext) + p.wc * (p.um * msgs / m + p.ub * bytes_ / b + p.ui * ios / i))


def fixed_scales(edges: list, p: Params, hops: int) -> tuple[float, float, float]:
    """Bounds of the three cost factors over all chains of so many hops, times their unit costs: the cost stays within 0..1."""
    card = max([1.0, *(e.fanout * e.sigma for e in edges)]) ** hops
    wide = max([1.0, *(max(e.width_way, e.width_end) for e in edges)])
    blocks = max([1.0, *(e.blocks for e in edges)])
    return (3 * p.um * hops, 3 * p.ub * ROUNDTRIP * card * wide * hops, 3 * p.ui * blocks * hops)


def minmax(frame: DataFrame, columns: list[str]) -> DataFrame:
    """Each column scaled to 0..1 over all rewritings (metadata rows); needs them all, so it is for the two-phase way only."""
    bounds = frame.agg(*[F.min(c).alias(f"_lo_{c}") for c in columns], *[F.max(c).alias(f"_hi_{c}") for c in columns])
    out = frame.crossJoin(F.broadcast(bounds))
    for c in columns:
        span = F.col(f"_hi_{c}") - F.col(f"_lo_{c}")
        out = out.withColumn(c, F.when(span > 0, (F.col(c) - F.col(f"_lo_{c}")) / span).otherwise(0.0))
    return out.select(*frame.columns)


def measured_sizes(view: DataFrame, new: DataFrame, common: list[str], bag: bool = True) -> DataFrame:
    """One row (n_old, n_new, n_both) of the extents on the common interface.

    Both are counted per distinct row, combined before the shuffle, and the counts are joined: a row that occurs
    very often is one row of the join. Set semantics counts each once.
    """
    one = F.lit(1)
    a = view.select(*common).groupBy(*common).agg(F.count(one).alias("_a"))
    b = new.select(*common).groupBy(*common).agg(F.count(one).alias("_b"))
    on = None
    b = b.select(*[F.col(c).alias(f"_r_{c}") for c in common], "_b")
    for c in common:
        same = F.col(c).eqNullSafe(F.col(f"_r_{c}"))
        on = same if on is None else on & same
    both = a.join(b, on, "full_outer")
    n = (lambda c: F.sum(c)) if bag else (lambda c: F.count(c))
    least = F.sum(F.when(F.col("_a").isNotNull() & F.col("_b").isNotNull(), F.least("_a", "_b") if bag else one))
    zero = F.lit(0)
    return both.agg(F.coalesce(n("_a"), zero).alias("n_old"), F.coalesce(n("_b"), zero).alias("n_new"), F.coalesce(least, zero).alias("n_both"))


def measured_all(view: DataFrame, rewritten: dict[str, tuple[DataFrame, list[str]]]) -> DataFrame:
    """(rewriting, n_old, n_new, n_both) of many rewritings (extent, common columns) at once.

    The view is computed once. A row of it counts for each rewriting on the columns that they share, the others as
    null; all are counted in one shuffle, combined before it.
    """
    columns, one = view.columns, F.lit(1).cast("long")
    none = F.lit(0).cast("long")
    tags = F.array(*[F.struct(F.lit(name).alias("rewriting"), *[F.lit(c in common).alias(f"has_{i}") for i, c in enumerate(columns)]) for name, (_, common) in rewritten.items()])
    old = view.select("*", F.explode(tags).alias("tag"))
    rows = old.select(F.col("tag.rewriting").alias("rewriting"), *[F.when(F.col(f"tag.has_{i}"), F.col(c)).alias(f"c{i}") for i, c in enumerate(columns)], one.alias("a"), none.alias("b"))
    for name, (new, common) in rewritten.items():
        kinds = dict(rows.dtypes)
        rows = rows.unionByName(new.select(F.lit(name).alias("rewriting"), *[(F.col(c) if c in common else F.lit(None).cast(kinds[f"c{i}"])).alias(f"c{i}") for i, c in enumerate(columns)], none.alias("a"), one.alias("b")))
    counted = rows.groupBy("rewriting", *[f"c{i}" for i in range(len(columns))]).agg(F.sum("a").alias("a"), F.sum("b").alias("b"))
    return counted.groupBy("rewriting").agg(F.sum("a").alias("n_old"), F.sum("b").alias("n_new"), F.sum(F.least("a", "b")).alias("n_both"))


def calibrate(runs: list[tuple[float, float, float, float]]) -> tuple[float, float, float]:
    """Non-negative unit costs (um, ub, ui) that fit runs of (msgs, bytes, ios, seconds) best: coordinate descent."""
    u = [0.0, 0.0, 0.0]
    for _ in range(500):
        for k in range(3):
            top = sum(r[k] * (r[3] - sum(u[j] * r[j] for j in range(3) if j != k)) for r in runs)
            below = sum(r[k] ** 2 for r in runs)
            u[k] = max(0.0, top / below) if below else 0.0
    return tuple(u)
