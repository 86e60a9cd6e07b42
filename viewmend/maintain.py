"""Incremental maintenance of a view under inserted and deleted rows, and what it costs."""

from __future__ import annotations

from math import ceil

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from viewmend.catalog import Catalog
from viewmend.stats import ROWS_PER_BLOCK
from viewmend.views import AdaptableView


def delta(view: AdaptableView, catalog: Catalog, relation: str, rows: DataFrame) -> DataFrame:
    """Rows that these rows of one relation add to the view (or take from it): the view's plan over the delta alone."""
    first = [r for r in view.rels if r.name == relation]
    if not first:
        raise ValueError(f"{view.name} doesn't use {relation}")
    ordered = AdaptableView(view.name, view.attrs, (*first, *(r for r in view.rels if r.name != relation)), view.conds, view.extent)
    return ordered.to_df(catalog, {relation: rows})


def take_out(extent: DataFrame, gone: DataFrame) -> DataFrame:
    """Bag difference whose shuffle follows what is taken out, not the extent.

    Rows to take are counted. Rows of the extent that equal none of them pass by a join that is a broadcast while
    the delta is small; only those that meet one are numbered, and as many as the count says go.
    """
    columns = extent.columns
    counted = gone.select(*columns).groupBy(*columns).agg(F.count(F.lit(1)).alias("_n")).select(*[F.col(c).alias(f"_g_{c}") for c in columns], "_n")
    same = F.lit(True)
    for c in columns:
        same = same & F.col(c).eqNullSafe(F.col(f"_g_{c}"))
    untouched = extent.join(counted, same, "left_anti")
    met = extent.join(counted, same).withColumn("_k", F.row_number().over(Window.partitionBy(*columns).orderBy(F.lit(1))))
    return untouched.unionByName(met.where(F.col("_k") > F.col("_n")).select(*columns))


def apply_delta(extent: DataFrame, view: AdaptableView, catalog: Catalog, relation: str, inserts: DataFrame | None = None, deletes: DataFrame | None = None) -> DataFrame:
    """The extent after the change: bag difference with what the deletes took, then what the inserts add."""
    if deletes is not None:
        extent = take_out(extent, delta(view, catalog, relation, deletes).select(*extent.columns))
    if inserts is not None:
        extent = extent.unionByName(delta(view, catalog, relation, inserts))
    return extent


def observe(view: AdaptableView, catalog: Catalog, relation: str, rows: DataFrame, hops: list[tuple[str, str, str, float]]) -> list[tuple[str, int, int, float, float]]:
    """(relation, msgs, rows, bytes, ios) of each hop of a delta that visits relations one after the other.

    hops: (relation, its source, join clause over aliases d and r, bytes shipped per row). Each hop joins what came so
    far with one relation and counts the rows that it makes.
    """
    out, now, source, card = [], rows, catalog.source_of[relation], rows.count()
    for name, own, clause, width in hops:
        right = catalog.relations[name]
        n = right.count()
        before = card
        now = now.alias("d").join(right.alias("r"), F.expr(clause)).select("d.*", *[F.col(f"r.{c}").alias(f"{name}_{c}") for c in right.columns])
        card = now.count()
        per = card / before if before else 0.0
        out.append((name, int(own != source), card, 2.0 * card * width, float(min(ceil(n / ROWS_PER_BLOCK), before * ceil(per / ROWS_PER_BLOCK)))))
        source = own
    return out
