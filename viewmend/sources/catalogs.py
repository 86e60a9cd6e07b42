"""Catalogs from JSON or CSV files, and as a data source of their own."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from viewmend.catalog import Catalog, FragmentRule, JoinRule

COLUMNS = "relation string, column_name string, dtype string, source_id string"


def save(catalog: Catalog, path: str) -> None:
    """Write the catalog's columns and rules as JSON tables."""
    catalog.columns_frame().coalesce(1).write.mode("overwrite").json(f"{path}/columns")
    catalog.rules_frame().coalesce(1).write.mode("overwrite").json(f"{path}/rules")


def load_rules(spark: SparkSession, path: str) -> list[JoinRule]:
    """Join rules from a JSON table as save() writes it."""
    schema = "rule_id string, left_rel string, right_rel string, on array<struct<l:string,r:string,op:string>>, local array<struct<rel:string,col:string,op:string,lit:string>>"
    rows = spark.read.schema(schema).json(f"{path}/rules").collect()
    value = lambda x: x[1:-1] if x.startswith("'") else (float(x) if "." in x else int(x))
    return [JoinRule(r["rule_id"], r["left_rel"], r["right_rel"], tuple((p["l"], p["r"]) for p in r["on"]), tuple((c["rel"], c["col"], c["op"], value(c["lit"])) for c in r["local"])) for r in rows]


def load_columns(spark: SparkSession, path: str, kind: str = "json") -> DataFrame:
    reader = spark.read.schema(COLUMNS)
    return reader.option("header", True).csv(path) if kind == "csv" else reader.json(path)


def fragment_from_json(text: str) -> FragmentRule:
    d = json.loads(text)
    return FragmentRule(d["rule_id"], d["left"], d["right"], d["kind"], tuple(map(tuple, d["columns"])), d.get("left_where", "true"), d.get("right_where", "true"), tuple(map(tuple, d.get("derive", []))))


class CatalogSource(DataSource):
    """spark.read.format("catalog").option("columns", <JSON list of rows>).load(): a snapshot given in the options."""

    @classmethod
    def name(cls):
        return "catalog"

    def schema(self):
        return COLUMNS

    def reader(self, schema):
        return _CatalogReader(json.loads(self.options.get("columns", "[]")), int(self.options.get("parts", "1")))


class _CatalogReader(DataSourceReader):
    def __init__(self, rows: list, parts: int):
        self.rows, self.parts = rows, parts

    def partitions(self):
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition):
        for row in self.rows[partition.value :: self.parts]:
            yield tuple(row)
