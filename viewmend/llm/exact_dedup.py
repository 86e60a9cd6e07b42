"""Exact deduplication by content digest, smallest stable id and byte comparison."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from viewmend.llm.common import BLANKS, materialise, table


def content_digest(text: Column) -> Column:
    """128 bits of the text."""
    return F.unhex(F.md5(text))


def normalised(text: Column) -> Column:
    """Each run of ASCII blanks as one space; null as the empty text."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), BLANKS, " ")


def _rows(docs: DataFrame, id_col: str, text_col: str, digest: Callable[[Column], Column]) -> DataFrame:
    norm = docs.select(F.col(id_col).alias("doc_id"), normalised(F.col(text_col)).alias("norm"))
    return norm.select("doc_id", "norm", digest(F.col("norm")).alias("digest"))


def text_groups(rows: DataFrame) -> DataFrame:
    """One row per distinct text: grouping by digest and then by the bytes keeps colliding texts apart.

    Rows are combined before the shuffle, so a group of copies sends one row per task, however large it is.
    """
    grouped = rows.groupBy("digest", "norm").agg(F.min("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    return grouped.select("digest", "norm", "keep_id", "group_size", F.sha2("norm", 256).alias("text_sha256"))


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", digest: Callable[[Column], Column] = content_digest) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256.

    Texts are equal when their bytes are, after blanks are normalised; a digest only brings candidates together.
    The smallest id of equal texts stays; a null id sorts last, so a group without any other keeps one row whose
    keep_id is null. Null and empty texts are equal. Of repeated rows (same id, same text) one is kept. Other
    columns are ignored; an empty table gives no rows. Only (id, digest) of each row is shuffled for the answer,
    and the join that spreads a group's outcome to its members is one that adaptive execution may split.
    """
    rows = _rows(docs, id_col, text_col, digest)
    groups = materialise(text_groups(rows).drop("norm"), "groups")
    clashes = groups.groupBy("digest").count().where("count > 1").select("digest")
    if clashes.isEmpty():
        out = rows.drop("norm").join(groups, "digest")
    else:  # different texts under one digest: those rows are told apart by their bytes
        odd = materialise(clashes, "clashes")
        texts = text_groups(rows.join(odd, "digest", "left_semi"))
        plain = rows.drop("norm").join(groups.join(odd, "digest", "left_anti"), "digest")
        out = plain.unionByName(rows.join(odd, "digest", "left_semi").join(texts, ["digest", "norm"]).select(plain.columns))
    out = out.select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), "text_sha256")
    ids = docs.select(F.col(id_col).alias("doc_id")).groupBy("doc_id").count().where("count > 1")
    if ids.isEmpty():
        return out
    same = out.groupBy(*out.columns).agg(F.count(F.lit(1)).alias("n"))
    return same.select("*", F.explode(F.sequence(F.lit(1), F.col("n").cast("int"))).alias("i")).select(
        "doc_id", "keep_id", "group_size", (F.col("kept") & (F.col("i") == 1)).alias("kept"), "text_sha256"
    )


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The documents that exact_dedup() keeps, with all their columns as they were, of any name.

    A kept row is found by its id and digest, which are unique among kept rows: the join has no hot key. Where
    ids repeat, rows that agree in id and text are reduced to one. A null id sorts last, null text counts as empty,
    long texts count as a whole, an empty table gives no rows.
    """
    stays = text_groups(_rows(docs, id_col, text_col, content_digest)).select("keep_id", "digest")
    packed = docs.select(F.struct("*").alias("row"))
    keyed = packed.select("row", F.col("row")[id_col].alias("own_id"), content_digest(normalised(F.col("row")[text_col])).alias("own_digest"))
    kept = keyed.join(stays, F.col("own_id").eqNullSafe(F.col("keep_id")) & (F.col("own_digest") == F.col("digest")), "left_semi")
    if not docs.groupBy(id_col).count().where("count > 1").isEmpty():
        kept = kept.dropDuplicates(["own_id", "own_digest"])
    return kept.select("row.*")


def op7_exact_dedup(spark, sf_dir):
    """exact_dedup() of documents, every row and whole text; nulls, ties and the rest as there."""
    return exact_dedup(table(spark, sf_dir, "documents"))


ORACLE = r"""
SELECT doc_id, min(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size,
       doc_id = min(doc_id) OVER g AS kept, sha256(norm) AS text_sha256
FROM (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS norm FROM documents)
WINDOW g AS (PARTITION BY norm)
"""
