"""Repeated strings against brute force over all strings."""

import random

import pytest
from pyspark.sql import functions as F

from viewmend.llm import common, suffix_dedup


def brute(texts, length):
    seen = {}
    raws = [(t or "").encode() for t in texts]
    for i, r in enumerate(raws):
        for p in range(len(r) - length + 1):
            seen.setdefault(r[p : p + length], []).append((i, p))
    gone = [bytearray(len(r)) for r in raws]
    for places in seen.values():
        if len(places) > 1:
            for i, p in places:
                gone[i][p : p + length] = b"\x01" * length
    return [bytes(b for b, g in zip(r, x, strict=True) if not g) for r, x in zip(raws, gone, strict=True)]


def check(spark, rows, length):
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("row", F.lit(1)).repartition(3)
    found = suffix_dedup.remove_repeats(docs, length).collect()
    assert sorted((str(r.doc_id), bytes(r.kept)) for r in found) == sorted((str(i), k) for (i, _), k in zip(rows, brute([t for _, t in rows], length), strict=True))
    for r in found:
        assert sum(s.end - s.begin for s in r.spans) == r.n_bytes - len(r.kept)
        assert all(a.end < b.begin for a, b in zip(r.spans, r.spans[1:], strict=False))


@pytest.mark.parametrize(("seed", "length"), [(1, 20), (2, 30), (3, 50)])
def test_random_passages(spark, seed, length):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdé ") for _ in range(rng.randrange(1, 2 * length)))
    passages = [word() for _ in range(12)]
    texts = ["".join(rng.choice(passages) if rng.random() < 0.4 else word() for _ in range(rng.randrange(8))) for _ in range(120)]
    texts += [None, "", "a" * (3 * length), "ab" * length, "x" * (length - 1), "x" * length, texts[0], texts[0]]
    check(spark, [(i, t) for i, t in enumerate(texts)] + [(0, texts[0]), (None, texts[3])], length)


def test_one_anchor_in_many_contexts(spark):
    rng = random.Random(4)
    core = "".join(rng.choice("pqrstuv") for _ in range(14))
    texts = ["".join(rng.choice("ab") for _ in range(8)) + core + "".join(rng.choice("ab") for _ in range(8)) for _ in range(300)]
    check(spark, list(enumerate(texts)), 20)


def test_merge_orders_runs_and_knows_prefixes():
    rng = random.Random(7)
    words = [bytes(rng.choice(b"ab") for _ in range(rng.randrange(12))) for _ in range(500)]
    runs = [suffix_dedup.write_run(sorted((w, b"l", 1) for w in words[i::7])) for i in range(7)]
    got = list(suffix_dedup.merge([suffix_dedup.read_run(r) for r in runs]))
    assert [g[0] for g in got] == sorted(words)
    assert all(b[1] == suffix_dedup.common(a[0], b[0]) for a, b in zip(got, got[1:], strict=False))
    assert list(suffix_dedup.merge([])) == []


def test_equal_contexts_of_many_runs_come_together():
    run = suffix_dedup.write_run(sorted((r, le, 1) for r in (b"aa", b"ab") for le in (b"x", b"y", b"z")))
    got = [(g[0], g[2]) for g in suffix_dedup.merge([suffix_dedup.read_run(run) for _ in range(5)])]
    assert got == sorted(got)


def test_given_documents(spark):
    rows = [tuple(r) for r in common.table(spark, "/root/testdata/sf0.001", "documents").select("doc_id", "text").collect()]
    check(spark, rows, 200)
    assert suffix_dedup.remove_repeats(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_long_texts_clashing_columns_and_one_id_for_many(spark):
    rng = random.Random(12)
    words = lambda n: " ".join("".join(rng.choice("abcdefgh") for _ in range(5)) for _ in range(n))
    shared = words(60)
    rows = [(1, words(20000) + shared + words(9000)), (1, words(50) + shared), (1, None), (None, shared), (None, ""), (2, shared + words(3))]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for name in ("row", "context", "begins", "ends", "own_id", "kept", "spans"):
        docs = docs.withColumn(name, F.lit(1))
    found = suffix_dedup.remove_repeats(docs, 200).collect()
    expected = brute([t for _, t in rows], 200)
    assert sorted((str(r.doc_id), bytes(r.kept)) for r in found) == sorted((str(i), k) for (i, _), k in zip(rows, expected, strict=True))
