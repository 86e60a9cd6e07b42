"""What is known of the sources: relations, join rules, fragment rules, dependencies, versions."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Numeric types in the order in which one widens to the next.
_WIDENING = ("int", "bigint", "decimal", "double")


@dataclass(frozen=True)
class JoinRule:
    """Two relations may be joined where all pairs of columns are equal, perhaps on parts of them only.

    local: (relation, column, operator, literal) clauses that come with the rule.
    """

    rule_id: str
    left: str
    right: str
    on: tuple[tuple[str, str], ...]
    local: tuple[tuple[str, str, str, object], ...] = ()

    def columns(self, relation: str) -> set[str]:
        own = {a for a, _ in self.on} if relation == self.left else set()
        own |= {b for _, b in self.on} if relation == self.right else set()
        return own | {c for r, c, _, _ in self.local if r == relation}

    def local_sql(self, relation: str) -> str:
        return " AND ".join(f"{c} {op} {literal(x)}" for r, c, op, x in self.local if r == relation) or "true"


@dataclass(frozen=True)
class FragmentRule:
    """A fragment of right is contained in (subset), contains (superset) or equals a fragment of left.

    columns pairs left columns with right columns; derive gives left columns as expressions over right.
    """

    rule_id: str
    left: str
    right: str
    kind: str
    columns: tuple[tuple[str, str], ...]
    left_where: str = "true"
    right_where: str = "true"
    derive: tuple[tuple[str, str], ...] = ()

    def __post_init__(self):
        if self.kind not in ("subset", "superset", "equal"):
            raise ValueError(f"unknown kind of fragment rule: {self.kind}")

    def supplies(self) -> dict[str, str]:
        """Left column -> expression over right."""
        return dict(self.columns) | dict(self.derive)


def literal(x: object) -> str:
    if isinstance(x, str):
        return "'" + x.replace("'", "''") + "'"
    if isinstance(x, (list, tuple)):
        return "(" + ", ".join(map(literal, x)) + ")"
    return str(x)


def types_agree(a: str, b: str) -> bool:
    """Whether values of type a can stand for values of type b: the same type, or a widening of numbers."""
    a, b = a.split("(")[0], b.split("(")[0]
    if a == b:
        return True
    return a in _WIDENING and b in _WIDENING and _WIDENING.index(a) <= _WIDENING.index(b)


@dataclass
class Catalog:
    spark: SparkSession
    relations: dict[str, DataFrame] = field(default_factory=dict)
    source_of: dict[str, str] = field(default_factory=dict)
    rules: dict[str, JoinRule] = field(default_factory=dict)
    fragments: dict[str, FragmentRule] = field(default_factory=dict)

    def add_relation(self, source: str, name: str, df_or_path) -> None:
        self.relations[name] = self.spark.read.parquet(df_or_path) if isinstance(df_or_path, str) else df_or_path
        self.source_of[name] = source

    def add_join_rule(self, rule: JoinRule) -> None:
        for relation in (rule.left, rule.right):
            missing = rule.columns(relation) - set(self.relations[relation].columns)
            if missing:
                raise ValueError(f"rule {rule.rule_id}: {relation} has no {sorted(missing)}")
        for a, b in rule.on:
            x, y = self.type_of(rule.left, a), self.type_of(rule.right, b)
            if not (types_agree(x, y) or types_agree(y, x)):
                raise ValueError(f"rule {rule.rule_id}: {x} and {y} don't agree")
        self.rules[rule.rule_id] = rule

    def add_fragment_rule(self, rule: FragmentRule) -> None:
        """A stand-in's column must be of a type whose values can stand for the replaced column's."""
        for a, b in rule.columns:
            x, y = self.type_of(rule.right, b), self.type_of(rule.left, a)
            if not types_agree(x, y):
                raise ValueError(f"rule {rule.rule_id}: {x} can't stand for {y}")
        self.fragments[rule.rule_id] = rule

    def add_dependency(self, relation: str, dependent: str, expr: str, determinants: tuple[str, ...] = ()) -> None:
        """A column of a replaced relation that the relation, which has the determinants, can derive by expr."""
        missing = set(determinants) - set(self.relations[relation].columns)
        if missing:
            raise ValueError(f"{relation} has no {sorted(missing)}")
        try:
            made = self.relations[relation].select(F.expr(expr)).schema[0].dataType.simpleString()
        except AnalysisException as e:
            raise ValueError(f"{relation} can't derive {dependent}: {e.getCondition()}") from e
        for r in self.fragments.values():
            if r.right == relation and not types_agree(made, self.type_of(r.left, dependent)):
                raise ValueError(f"rule {r.rule_id}: {made} can't stand for {dependent}")
        for k, r in self.fragments.items():
            if r.right == relation:
                self.fragments[k] = FragmentRule(r.rule_id, r.left, r.right, r.kind, r.columns, r.left_where, r.right_where, (*r.derive, (dependent, expr)))

    def type_of(self, relation: str, column: str) -> str:
        return self.relations[relation].schema[column].dataType.simpleString()

    def replacement_rules(self, relation: str) -> list[FragmentRule]:
        return sorted((r for r in self.fragments.values() if r.left == relation), key=lambda r: r.right)

    # --- the catalog as tables -----------------------------------------------------------------------

    def columns_frame(self) -> DataFrame:
        rows = [(r, f.name, f.dataType.simpleString(), self.source_of[r]) for r, df in self.relations.items() for f in df.schema.fields]
        return self.spark.createDataFrame(rows, "relation string, column_name string, dtype string, source_id string")

    def rules_frame(self) -> DataFrame:
        rows = [(r.rule_id, r.left, r.right, [(a, b, "=") for a, b in r.on], [(x, c, op, literal(v)) for x, c, op, v in r.local]) for r in self.rules.values()]
        return self.spark.createDataFrame(
            rows, "rule_id string, left_rel string, right_rel string, on array<struct<l:string,r:string,op:string>>, local array<struct<rel:string,col:string,op:string,lit:string>>"
        )

    def check_rule(self, rule: JoinRule) -> DataFrame:
        """How many rows of the left relation find no partner: (rule_id, n_orphans)."""
        left, right = self.relations[rule.left], self.relations[rule.right]
        on = [left[a] == right[b] for a, b in rule.on]
        return left.join(right, on, "left_anti").agg(F.count(F.lit(1)).alias("n_orphans")).select(F.lit(rule.rule_id).alias("rule_id"), "n_orphans")

    def propose_rules(self, pairs: list[tuple[str, str, str, str]], least: float = 0.9) -> DataFrame:
        """Pairs (left, column, right, column) of which a sketch says that the left values are among the right ones.

        One scan and one sketch of fixed size per column; a proposal is checked with check_rule() before use.
        """
        out = None
        for left, a, right, b in pairs:
            x = self.relations[left].agg(F.expr(f"theta_sketch_agg({a})").alias("x"))
            y = self.relations[right].agg(F.expr(f"theta_sketch_agg({b})").alias("y"))
            share = F.expr("theta_sketch_estimate(theta_intersection(x, y)) / theta_sketch_estimate(x)")
            row = x.crossJoin(y).select(F.lit(left).alias("left_rel"), F.lit(a).alias("left_col"), F.lit(right).alias("right_rel"), F.lit(b).alias("right_col"), share.alias("share"))
            out = row if out is None else out.unionByName(row)
        return out.where(F.col("share") >= least)


def diff(old: DataFrame, new: DataFrame) -> DataFrame:
    """What became of each column between two snapshots (relation, column_name, dtype): added, dropped or retyped.

    A rename looks like a drop and an addition; it is one only if its source declares it.
    """
    o, n = old.select("relation", "column_name", F.col("dtype").alias("was")), new.select("relation", "column_name", F.col("dtype").alias("now"))
    change = F.when(F.col("was").isNull(), "added").when(F.col("now").isNull(), "dropped").when(F.col("was") != F.col("now"), "retyped")
    return o.join(n, ["relation", "column_name"], "full_outer").withColumn("change", change).where("change is not null").select("relation", "column_name", "change")


def governing_version(changes: DataFrame, versions: DataFrame) -> DataFrame:
    """Which catalog version was in force at each change (changes: change_id, ts; versions: version, valid_from).

    Versions become validity intervals, which are metadata and broadcast; each change meets the one that holds it.
    """
    from pyspark.sql.window import Window

    spans = versions.withColumn("valid_to", F.lead("valid_from").over(Window.orderBy("valid_from")))
    inside = (F.col("ts") >= F.col("valid_from")) & (F.col("valid_to").isNull() | (F.col("ts") < F.col("valid_to")))
    return changes.join(F.broadcast(spans), inside, "left").select("change_id", "version")


def relation_history(snapshots: DataFrame) -> DataFrame:
    """(relation, valid_from, valid_to) from rows (version, relation): the first version with it and the first without.

    A relation that goes and comes back has a row for each stay; versions are consecutive numbers.
    """
    from pyspark.sql.window import Window

    last = snapshots.agg(F.max("version").alias("_last"))
    rows = snapshots.select("version", "relation").distinct().withColumn("stay", F.col("version") - F.row_number().over(Window.partitionBy("relation").orderBy("version")))
    stays = rows.groupBy("relation", "stay").agg(F.min("version").alias("valid_from"), F.max("version").alias("_to")).crossJoin(F.broadcast(last))
    return stays.select("relation", "valid_from", F.when(F.col("_to") < F.col("_last"), F.col("_to") + 1).alias("valid_to"))
