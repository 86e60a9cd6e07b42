"""The pipeline against a plain version of its stages."""

import random
import re

import numpy as np
import sentencepiece

import corpus_pipeline
from viewmend.llm import common, sentencepiece_codec

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def shingles(text):
    w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def test_stages_against_brute_force(spark):
    rng = random.Random(1)
    words = ["the and of to in house tree water", "der und die das ein haus baum wasser"]
    rows = []
    for i in range(120):
        w = [rng.choice(words[i % 2].split()) + rng.choice(["", "s", "x", "y"]) for _ in range(40)]
        rows.append([i, " ".join(w), ("en", "de")[i % 2], f"s{i % 3}", 0])
    rows += [[200 + i, rows[i][1].replace(" ", "  "), "en", "s1", 0] for i in range(10)]
    rows += [[300 + i, rows[i][1] + " more", "en", "s2", 0] for i in range(10)]
    rows += [[400, None, "en", None, 0], [401, "12 34 !!", "en", "s0", 0], [402, "", None, None, 0]]
    docs = spark.createDataFrame([tuple(r) for r in rows], SCHEMA)
    got = {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, "")
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == docs.columns
            docs = common.materialise(out, name)
            got[name] = docs.collect()
        else:
            got[name] = out.collect()
    assert {r.doc_id for r in got["language_id"]} == {r[0] for r in rows if r[0] < 400}
    assert {r.doc_id for r in got["exact_dedup"]} == {r[0] for r in rows if r[0] < 200 or 300 <= r[0] < 400}
    kept = sorted(got["exact_dedup"], key=lambda r: r.doc_id)
    top = {r.doc_id: r.doc_id for r in kept}
    sets = {r.doc_id: shingles(r.text) for r in kept}
    for _ in range(3):
        for a in top:
            for b in top:
                if 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                    top[a] = top[b] = min(top[a], top[b])
    assert {r.doc_id for r in got["jaccard_join"]} == set(top.values())
    mixed = got["mixing"]
    assert {r.doc_id for r in mixed} <= set(top.values()) and len({r.doc_id for r in mixed}) > 50
    lib = sentencepiece.SentencePieceProcessor(model_file=sentencepiece_codec.public_model())
    texts = {r.doc_id: r.text for r in mixed}
    assert len(got["sentencepiece"]) == len(mixed)
    for r in got["sentencepiece"]:
        assert r.n_tokens == len(lib.encode(texts[r.doc_id])) and r.decodes
    assert np.isfinite(len(got))


def test_empty_documents(spark):
    docs = spark.createDataFrame([], SCHEMA)
    for name, stage in corpus_pipeline.STAGES:
        docs = common.materialise(stage(spark, docs, ""), name)
        assert docs.count() == 0


def test_run_on_given_documents(spark):
    found = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert found.count() > 100
