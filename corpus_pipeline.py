"""Corpus pipeline: language, copies, near copies, mix, tokens."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from viewmend.llm import common, exact_dedup, jaccard_join, language_id, mixing, sentencepiece_codec


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is told; those without a letter and those between languages go.

    Null and empty texts go, since they tell none. Rows are judged one by one: ties and repeated rows stay or go
    alike, long texts are read as a whole, other columns pass through, an empty table stays empty.
    """
    return language_id.accepted(docs)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the document with the smallest id stays.

    Null text counts as empty, a null id sorts last, of rows that agree in id and text one stays; whole texts of any
    length are compared, other columns pass through, an empty table stays empty.
    """
    return exact_dedup.drop_copies(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by 0.8 of their five-word shingles the one with the smallest id stays.

    Documents without words (null, empty) are linked with nothing and stay, null ids sort last, of rows that agree in
    id and text one stays; whole texts count, other columns pass through, an empty table stays empty.
    """
    return jaccard_join.one_of_each(docs, 5, 80, 100)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in training order, each as often as the mix takes it, so some repeat and some are left out.

    Null text has no words and is never taken; a null source is a source, last in order; ties in position go by
    source and digest, repeated rows are taken like others; other columns pass through, an empty table stays empty.
    """
    return mixing.mixed_documents(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, ids_crc32, decodes of each document of the mix; a repeated document has a row each time.

    Null and empty texts have no ids, long texts are encoded as a whole, other columns are ignored, an empty table
    gives no rows.
    """
    coded = sentencepiece_codec.encode_documents(docs, sentencepiece_codec.public_model())
    return coded.select("doc_id", "n_tokens", "ids_crc32", coded["same"].alias("decodes"))


STAGES = [
    ("language_id", identify_language),
    ("exact_dedup", drop_copies),
    ("jaccard_join", drop_near_copies),
    ("mixing", mix_sources),
    ("sentencepiece", encode_pieces),
]

#: Sequence labelling, piece segmentation and components of a similarity join are beyond SQL; the tests compare
#: the stages with plain versions instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to documents, each on the table that the one before it wrote; a table goes when its reader has written.

    Nulls, empty and long texts, ties, repeated rows and further columns fare as the stages say; an empty table gives
    no rows.
    """
    docs, before = common.table(spark, sf_dir, "documents"), None
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            docs = common.materialise(docs, name)
            if before is not None:
                common.discard(before)
            before = docs
    return docs
