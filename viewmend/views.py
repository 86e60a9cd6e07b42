"""Adaptable views: select-project-join views whose elements say what may become of them."""

from __future__ import annotations

import re
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewmend.catalog import Catalog, literal

#: How the extent of a rewriting may differ from the original one (the text only says whether it may; the kinds are ours).
TOLERANCES = ("any", "superset", "subset", "equal")


@dataclass(frozen=True)
class Attr:
    """An output column: an expression over one relation. droppable: may be left out; swappable: may come from elsewhere."""

    name: str
    relation: str
    expr: str
    droppable: bool = False
    swappable: bool = True
    weight: float = 1.0


@dataclass(frozen=True)
class Rel:
    name: str
    droppable: bool = False
    swappable: bool = True


@dataclass(frozen=True)
class Cond:
    """relation.column op value, or relation.column op other.other_column if other is given."""

    relation: str
    column: str
    op: str
    value: object = None
    other: str | None = None
    other_column: str | None = None
    droppable: bool = False
    swappable: bool = True

    def relations(self) -> set[str]:
        return {self.relation} | ({self.other} if self.other else set())

    def sql(self) -> str:
        left = f"{self.relation}.{self.column}"
        return _clause(left, self.op, f"{self.other}.{self.other_column}") if self.other else _clause(left, self.op, self.value, True)


def _clause(left: str, op: str, right: object, value: bool = False) -> str:
    if op in ("is null", "is not null"):
        return f"{left} {op}"
    if op == "between":
        return f"{left} between {literal(right[0])} and {literal(right[1])}"
    return f"{left} {op} {literal(right) if value else right}"


@dataclass(frozen=True)
class AdaptableView:
    name: str
    attrs: tuple[Attr, ...]
    rels: tuple[Rel, ...]
    conds: tuple[Cond, ...]
    extent: str = "any"

    def __post_init__(self):
        if self.extent not in TOLERANCES:
            raise ValueError(f"unknown extent tolerance: {self.extent}")
        known = {r.name for r in self.rels}
        for a in self.attrs:
            if a.relation not in known:
                raise ValueError(f"{a.name} is of {a.relation}, which the view doesn't use")
        for c in self.conds:
            if not c.relations() <= known:
                raise ValueError(f"{c.sql()} names a relation that the view doesn't use")

    def relations(self) -> list[str]:
        return [r.name for r in self.rels]

    def uses(self, relation: str, column: str | None = None) -> list[str]:
        """Elements of the view that a relation, or one of its columns, is part of."""
        word = None if column is None else re.compile(rf"\b{re.escape(column)}\b")
        out = [f"attr:{a.name}" for a in self.attrs if a.relation == relation and (word is None or word.search(a.expr))]
        out += [f"rel:{r.name}" for r in self.rels if r.name == relation and column is None]
        for c in self.conds:
            if (c.relation == relation and column in (None, c.column)) or (c.other == relation and column in (None, c.other_column)):
                out.append(f"cond:{c.sql()}")
        return out

    def sql(self) -> str:
        select = ", ".join(f"{qualified(a.expr, a.relation)} AS {a.name}" for a in self.attrs)
        where = " AND ".join(c.sql() for c in self.conds) or "true"
        return f"SELECT {select} FROM {', '.join(self.relations())} WHERE {where}"

    def components(self) -> list[list[str]]:
        """Its relations, in groups that clauses connect."""
        groups = [[r] for r in self.relations()]
        for c in self.conds:
            if c.other:
                a, b = (next(g for g in groups if r in g) for r in (c.relation, c.other))
                if a is not b:
                    a += b
                    groups.remove(b)
        return groups

    def count(self, catalog: Catalog) -> int:
        """Rows of the extent; groups of relations that nothing connects are counted one by one, not multiplied out."""
        n = 1
        for group in self.components():
            inside = [c for c in self.conds if c.relation in group]
            part = replace(self, attrs=(Attr("one", group[0], "1"),), rels=tuple(r for r in self.rels if r.name in group), conds=tuple(inside))
            n *= part.to_df(catalog).count()
        return n

    def to_df(self, catalog: Catalog, given: dict[str, DataFrame] | None = None, strategy: str | None = None) -> DataFrame:
        """The view as a plan: local clauses first, then a chain of joins in which each relation meets what is there.

        A view whose relations no clause connects has no plan: its extent would be a product of whole relations.
        strategy (merge, shuffle_hash, broadcast) is a hint for every join; by default adaptive execution decides.
        """
        if len(self.components()) > 1:
            raise ValueError(f"{self.name}: no clause connects {' and '.join('/'.join(g) for g in self.components())}")
        frames = {r: (given or {}).get(r, catalog.relations[r]) for r in self.relations()}
        parts = {r: df.select(*[F.col(c).alias(f"{r}.{c}") for c in df.columns]) for r, df in frames.items()}
        local = [c for c in self.conds if not c.other]
        joins = [c for c in self.conds if c.other]
        for c in local:
            parts[c.relation] = parts[c.relation].where(_condition(c))
        todo = self.relations()
        out, done = parts[todo[0]], {todo.pop(0)}
        while todo:
            at = next((r for r in todo if any(c.relations() <= done | {r} and r in c.relations() for c in joins)), todo[0])
            todo.remove(at)
            on = [c for c in joins if at in c.relations() and c.relations() <= done | {at}]
            joins = [c for c in joins if c not in on]
            condition = None
            for c in on:
                condition = _condition(c) if condition is None else condition & _condition(c)
            out = out.join(parts[at] if strategy is None else parts[at].hint(strategy), condition)
            done.add(at)
        return out.select(*[F.expr(_columns(a.expr, a.relation, frames[a.relation].columns)).alias(a.name) for a in self.attrs])


def qualified(expr: str, relation: str) -> str:
    return f"{relation}.{expr}" if re.fullmatch(r"\w+", expr) else re.sub(r"\b(?!\d)(\w+)\b(?=\s*[,)+*/-]|$)", rf"{relation}.\1", expr)


def _columns(expr: str, relation: str, columns: list[str]) -> str:
    return re.sub(r"\w+|'[^']*'", lambda m: f"`{relation}.{m[0]}`" if m[0] in columns else m[0], expr)


def _condition(c: Cond) -> F.Column:
    left = f"`{c.relation}.{c.column}`"
    return F.expr(_clause(left, c.op, f"`{c.other}.{c.other_column}`") if c.other else _clause(left, c.op, c.value, True))


# --- text form: plain SQL with our own marks ---------------------------------------------------------------------

_MARK = re.compile(r"\[([^\]]*)\]\s*$")


def _marks(text: str) -> tuple[str, set[str]]:
    m = _MARK.search(text)
    return (text[: m.start()].strip(), set(m[1].split())) if m else (text.strip(), set())


def _split(text: str, by: str) -> list[str]:
    out, depth, at = [], 0, 0
    for m in re.finditer(rf"[()]|{by}", text, re.I):
        if m[0] in "()":
            depth += 1 if m[0] == "(" else -1
        elif not depth:
            out.append(text[at : m.start()])
            at = m.end()
    return [*out, text[at:]]


def _clauses(text: str) -> list[str]:
    """Clauses of a conjunction; the AND of a between isn't one between clauses."""
    out: list[str] = []
    for part in _split(text, r"\bAND\b"):
        if out and re.search(r"\bbetween\b", out[-1], re.I) and not re.search(r"\band\b", out[-1], re.I):
            out[-1] += f"AND{part}"
        else:
            out.append(part)
    return out


def parse_view(text: str, spark=None) -> AdaptableView:
    """CREATE VIEW name [extent] AS SELECT rel.col AS x [drop fixed], ... FROM rel [drop fixed], ... WHERE clause [drop fixed] AND ...

    Marks in brackets: drop makes an element droppable, fixed makes it not swappable. Without its marks, the text is
    SQL, and Spark's parser checks it if a session is given.
    """
    m = re.fullmatch(r"\s*CREATE\s+VIEW\s+(\w+)\s*(?:\[(\w+)\])?\s+AS\s+(SELECT\s+(.*?)\s+FROM\s+(.*?)(?:\s+WHERE\s+(.*?))?)\s*;?\s*", text, re.S | re.I)
    if not m:
        raise ValueError("not a view definition")
    if spark is not None:
        plain = re.sub(r"\[[^\]]*\]", "", m[3])
        spark._jsparkSession.sessionState().sqlParser().parsePlan(plain)
    attrs, rels, conds = [], [], []
    for item in _split(m[4], ","):
        body, marks = _marks(item)
        a = re.fullmatch(r"(\w+)\.(\w+)(?:\s+AS\s+(\w+))?", body, re.I)
        if not a:
            raise ValueError(f"not a column of a relation: {body}")
        attrs.append(Attr(a[3] or a[2], a[1], a[2], "drop" in marks, "fixed" not in marks))
    for item in _split(m[5], ","):
        body, marks = _marks(item)
        rels.append(Rel(body, "drop" in marks, "fixed" not in marks))
    for item in _clauses(m[6]) if m[6] else []:
        body, marks = _marks(item)
        flags = {"droppable": "drop" in marks, "swappable": "fixed" not in marks}
        if n := re.fullmatch(r"(\w+)\.(\w+)\s+is\s+(not\s+)?null", body, re.I):
            conds.append(Cond(n[1], n[2], "is not null" if n[3] else "is null", **flags))
            continue
        if n := re.fullmatch(r"(\w+)\.(\w+)\s+between\s+(.+?)\s+and\s+(.+)", body, re.I | re.S):
            conds.append(Cond(n[1], n[2], "between", (_value(n[3].strip()), _value(n[4].strip())), **flags))
            continue
        c = re.fullmatch(r"(\w+)\.(\w+)\s*(=|<>|<=|>=|<|>|in)\s*(.+)", body, re.I | re.S)
        if not c:
            raise ValueError(f"not a primitive clause: {body}")
        if other := re.fullmatch(r"(\w+)\.(\w+)", c[4].strip()):
            if not other[1].isdigit():
                conds.append(Cond(c[1], c[2], c[3], None, other[1], other[2], **flags))
                continue
        conds.append(Cond(c[1], c[2], c[3].lower(), _value(c[4].strip()), **flags))
    return AdaptableView(m[1], tuple(attrs), tuple(rels), tuple(conds), (m[2] or "any").lower())


def _value(text: str):
    if text.startswith("("):
        return tuple(_value(x.strip()) for x in _split(text[1:-1], ","))
    if text.startswith("'"):
        return text[1:-1].replace("''", "'")
    return float(text) if "." in text else int(text)


def elements_frame(spark, views: list[AdaptableView]) -> DataFrame:
    """One row per element of each view and relation it is of: view_name, elem_kind, elem_id, relation, column_name, droppable, swappable, weight."""
    rows = []
    for v in views:
        rows += [(v.name, "attr", a.name, a.relation, a.expr, a.droppable, a.swappable, a.weight) for a in v.attrs]
        rows += [(v.name, "rel", r.name, r.name, None, r.droppable, r.swappable, 1.0) for r in v.rels]
        for c in v.conds:
            rows.append((v.name, "cond", c.sql(), c.relation, c.column, c.droppable, c.swappable, 1.0))
            if c.other:
                rows.append((v.name, "cond", c.sql(), c.other, c.other_column, c.droppable, c.swappable, 1.0))
    return spark.createDataFrame(rows, "view_name string, elem_kind string, elem_id string, relation string, column_name string, droppable boolean, swappable boolean, weight double")


def affected_views(elements: DataFrame, changes: DataFrame) -> DataFrame:
    """(change_id, view_name, element) of changes that take something away or rename it; changes: change_id, kind, relation, column_name."""
    hurting = changes.where(~F.col("kind").isin("add_relation", "add_column"))
    c, e = hurting.alias("c"), elements.alias("e")
    same = (F.col("c.relation") == F.col("e.relation")) & (F.col("c.column_name").isNull() | (F.col("c.column_name") == F.col("e.column_name")))
    return c.join(e, same).select("change_id", "view_name", F.concat_ws(":", "elem_kind", "elem_id").alias("element")).distinct()


def materialize(view: AdaptableView, catalog: Catalog, path: str, mode: str = "overwrite", partition_by: tuple[str, ...] = ()) -> None:
    writer = view.to_df(catalog).write.mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)


def renamed(view: AdaptableView, relation: str, new: str, columns: dict[str, str] | None = None) -> AdaptableView:
    """The view after a relation, and columns of it, got other names; its extent and interface stay."""
    columns = columns or {}
    fix = lambda r: new if r == relation else r
    name = lambda r, c: columns.get(c, c) if r == relation else c
    words = lambda r, e: re.sub(r"\w+", lambda m: columns.get(m[0], m[0]), e) if r == relation else e
    return replace(
        view,
        attrs=tuple(replace(a, relation=fix(a.relation), expr=words(a.relation, a.expr)) for a in view.attrs),
        rels=tuple(replace(r, name=fix(r.name)) for r in view.rels),
        conds=tuple(replace(c, relation=fix(c.relation), column=name(c.relation, c.column), other=fix(c.other), other_column=name(c.other, c.other_column)) for c in view.conds),
    )
