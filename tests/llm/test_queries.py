"""The registered queries over whole small tables."""

import duckdb
import pytest

from viewmend.llm import registry

SMALL = "/root/testdata/sf0.001"
COLUMNS = {
    "op1_mixing": {"doc_id", "size", "source_size", "target", "taken", "position"},
    "op2_shards": {"doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard"},
    "op3_sentencepiece": {"doc_id", "n_tokens", "ids_crc32", "decodes"},
    "op4_token_files": {"doc_id", "start", "n_tokens", "ids_crc32"},
    "op5_jaccard_join": {"doc_id", "n_shingles", "component_id"},
    "op6_html_text": {"page_id", "url", "text", "n_chars"},
    "op7_exact_dedup": {"doc_id", "keep_id", "group_size", "kept", "text_sha256"},
    "op8_language_id": {"doc_id", "held_out", "lang_pred", "score"},
    "op9_suffix_dedup": {"doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"},
    "op10_neighbours": {"query_id", "rank", "vec_id", "score"},
}


@pytest.mark.parametrize("name", list(COLUMNS))
def test_rows_and_columns(spark, name):
    df = registry.queries()[name](spark, SMALL)
    assert set(df.columns) == COLUMNS[name]
    assert df.count() == {"op6_html_text": 50, "op10_neighbours": 50}.get(name, 200)


@pytest.mark.parametrize("name", list(registry.oracle_sql()))
def test_sql_agrees(spark, name):
    db = duckdb.connect()
    db.execute(f"CREATE VIEW documents AS SELECT * FROM '{SMALL}/documents.parquet'")
    found = registry.queries()[name](spark, SMALL)
    result = db.execute(registry.oracle_sql()[name])
    columns = [c[0] for c in result.description]
    rounded = lambda r: tuple(round(x, 6) if isinstance(x, float) else x for x in r)
    assert sorted(map(str, map(rounded, result.fetchall()))) == sorted(map(str, map(rounded, found.select(*columns).collect())))
