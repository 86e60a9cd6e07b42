"""Capability changes of sources."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewmend import catalog as catalogs

KINDS = ("drop_relation", "drop_column", "rename_relation", "rename_column", "add_relation", "add_column", "retype")


@dataclass(frozen=True)
class Change:
    kind: str
    relation: str
    column: str | None = None
    new_name: str | None = None
    new_type: str | None = None

    def __post_init__(self):
        if self.kind not in KINDS:
            raise ValueError(f"unknown kind of change: {self.kind}")

    @classmethod
    def drop_relation(cls, relation):
        return cls("drop_relation", relation)

    @classmethod
    def drop_column(cls, relation, column):
        return cls("drop_column", relation, column)

    @classmethod
    def rename_relation(cls, relation, new_name):
        return cls("rename_relation", relation, None, new_name)

    @classmethod
    def rename_column(cls, relation, column, new_name):
        return cls("rename_column", relation, column, new_name)

    @classmethod
    def add_relation(cls, relation):
        return cls("add_relation", relation)

    @classmethod
    def add_column(cls, relation, column):
        return cls("add_column", relation, column)

    @classmethod
    def retype(cls, relation, column, new_type):
        """A change of type; where the types don't agree it is a drop and an addition."""
        return cls("retype", relation, column, None, new_type)

    def takes_away(self) -> bool:
        return self.kind in ("drop_relation", "drop_column", "retype")


def detect(old: DataFrame, new: DataFrame, declared: DataFrame | None = None) -> DataFrame:
    """Changes between two snapshots of (relation, column_name, dtype): relation, column_name, kind.

    A relation all of whose columns went is dropped as a whole, one that has only new columns is added. declared
    (relation, column_name, new_name) turns a drop and an addition into a rename, of the relation where column_name is
    null; the rows then have new_name too, which is null but for renames.
    """
    found = catalogs.diff(old, new)
    before, after = old.groupBy("relation").agg(F.count(F.lit(1)).alias("n_old")), new.groupBy("relation").agg(F.count(F.lit(1)).alias("n_new"))
    found = found.join(before, "relation", "left").join(after, "relation", "left")
    kind = (
        F.when((F.col("change") == "dropped") & F.col("n_new").isNull(), "drop_relation")
        .when((F.col("change") == "added") & F.col("n_old").isNull(), "add_relation")
        .when(F.col("change") == "dropped", "drop_column")
        .when(F.col("change") == "added", "add_column")
        .otherwise("retype")
    )
    whole = kind.isin("drop_relation", "add_relation")
    out = found.select("relation", F.when(~whole, F.col("column_name")).alias("column_name"), kind.alias("kind")).distinct()
    if declared is None:
        return out
    d = F.broadcast(declared.select(F.col("relation").alias("_r"), F.col("column_name").alias("_c"), F.col("new_name").alias("_n")))  # metadata
    column = (F.col("relation") == F.col("_r")) & (F.col("column_name") == F.col("_c")) & (F.col("kind") == "drop_column")
    table = (F.col("relation") == F.col("_r")) & F.col("_c").isNull() & (F.col("kind") == "drop_relation")
    arrived = ((F.col("relation") == F.col("_r")) & (F.col("column_name") == F.col("_n")) & F.col("_c").isNotNull() & (F.col("kind") == "add_column")) | (
        (F.col("relation") == F.col("_n")) & F.col("_c").isNull() & (F.col("kind") == "add_relation")
    )
    rest = out.join(d, column | table | arrived, "left_anti").withColumn("new_name", F.lit(None).cast("string"))
    renamed = out.join(d, column | table).select("relation", "column_name", F.when(table, "rename_relation").otherwise("rename_column").alias("kind"), F.col("_n").alias("new_name"))
    return rest.unionByName(renamed)


def change_of(row) -> Change:
    """The change that a row of detect() stands for."""
    return Change(row["kind"], row["relation"], row["column_name"], row["new_name"] if "new_name" in row else None)
