"""The join against brute force over all pairs."""

import random
import re

import pytest
from pyspark.sql import functions as F

from viewmend.llm import common, jaccard_join
from viewmend.llm.shingles import shingle_sets

SCHEMA = "doc_id long, text string"


def brute(rows, n, num, den):
    sets = []
    for _, t in rows:
        low = "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")
        w = re.findall(r"[^\x20\x09-\x0D]+", low)
        sets.append({tuple(w[i : i + n]) for i in range(len(w) - n + 1)} if len(w) >= n else {tuple(w)} if w else set())
    top = list(range(len(rows)))

    def find(i):
        while top[i] != i:
            i = top[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j] and den * len(sets[i] & sets[j]) >= num * len(sets[i] | sets[j]):
                top[find(i)] = find(j)
    ids = {}
    for i, r in enumerate(rows):
        ids.setdefault(find(i), []).append(r[0])
    low = {k: min((x for x in v if x is not None), default=None) for k, v in ids.items()}
    return sorted(str((r[0], len(sets[i]), low[find(i)])) for i, r in enumerate(rows))


def check(spark, rows, n, num, den):
    docs = spark.createDataFrame(rows, SCHEMA).withColumn("node", F.lit(1)).repartition(4)
    found = jaccard_join.jaccard_components(docs, n, num, den).collect()
    assert sorted(str(tuple(r)) for r in found) == brute(rows, n, num, den)


def test_sets_are_those_of_the_words():
    texts = ["A b  c\td E f", "a b c d e f", "", None, "x y", "X  y", "word", "a b c d e g", " ".join(["w"] * 50), "\xa0 é É ünïcode w"]
    s = shingle_sets(texts, 4)
    assert [len(x) for x in s] == [3, 3, 0, 0, 1, 1, 1, 3, 1, 2]
    assert (s[0] == s[1]).all() and s[4][0] == s[5][0] and len(set(s[0]) & set(s[7])) == 2


def test_boundary_follows_the_cost():
    assert [jaccard_join.choose_boundary(x, 85, 100) for x in (0, 3, 30, 3000)] == sorted(jaccard_join.choose_boundary(x, 85, 100) for x in (0, 3, 30, 3000))
    assert jaccard_join.choose_boundary(0, 85, 100) < jaccard_join.choose_boundary(300, 85, 100) <= 64


@pytest.mark.parametrize("boundary", [0, 7, 13, 24])
def test_any_boundary_gives_the_same_links(spark, monkeypatch, boundary):
    monkeypatch.setattr(jaccard_join, "choose_boundary", lambda *a: boundary)
    rng = random.Random(boundary)
    base = [f"w{i}" for i in range(26)]
    rows = []
    for i in range(90):
        w = base[: rng.randrange(6, 26)]
        if rng.random() < 0.6:
            w[rng.choice([0, -1])] = f"q{rng.randrange(3)}"
        rows.append((i, " ".join(w)))
    check(spark, rows, 4, 85, 100)


def near_copies(rng, kinds=6, each=40):
    rows = []
    for k in range(kinds):
        size = rng.choice([5, 8, 12, 30, 80, 200])
        base = [f"w{rng.randrange(40 if k % 2 else 5000)}" for _ in range(size)]
        for _ in range(each):
            w = list(base)
            for _ in range(rng.randrange(0, max(2, size // 25))):
                w[rng.randrange(len(w))] = f"x{rng.randrange(9)}"
            rows.append(" ".join(w[rng.randrange(2) :]))
    return rows


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_random_near_copies(spark, seed):
    rng = random.Random(seed)
    texts = near_copies(rng) + [None, "", " ", "one", "one", "One two", "a b c d e f g h i j k l m n o p"]
    check(spark, [(i + 7, t) for i, t in enumerate(texts)], *[(4, 85, 100), (5, 80, 100), (2, 60, 100)][seed % 3])


def test_large_group_shares_lists_longer_than_the_limit(spark):
    rng = random.Random(9)
    base = [f"w{i}" for i in range(60)]
    rows = []
    for i in range(260):
        w = list(base)
        w[rng.randrange(60)] = f"y{i}"
        if i % 3:
            w[10:40] = [f"z{i % 7}{j}" for j in range(30)]
        rows.append((i, " ".join(w)))
    check(spark, rows + [(5, rows[5][1]), (None, rows[6][1]), (None, "lone words of a row without id")], 4, 85, 100)


def test_given_documents(spark):
    rows = [tuple(r) for r in common.table(spark, "/root/testdata/sf0.001", "documents").select("doc_id", "text").collect()]
    check(spark, rows, 4, 85, 100)
    assert jaccard_join.jaccard_components(spark.createDataFrame([], SCHEMA)).count() == 0


def test_one_of_each_keeps_rows_without_words(spark):
    rows = [(1, "a b c d e f g h"), (2, "A b c d e f g h"), (3, None), (4, ""), (5, "z"), (5, "z")]
    kept = jaccard_join.one_of_each(spark.createDataFrame(rows, SCHEMA))
    assert sorted(r.doc_id for r in kept.collect()) == [1, 3, 4, 5]


def test_sets_with_one_fingerprint_are_told_apart(spark):
    rows = [(i, " ".join(f"w{i // 3}x{j}" for j in range(30)) + (" tail" if i % 3 else "")) for i in range(60)] + [(70, ""), (71, None), (72, "long words " * 20000)]
    docs = spark.createDataFrame(rows, SCHEMA).repartition(3)
    found = jaccard_join.jaccard_components(docs, 4, 85, 100, print_bits=3).collect()
    assert sorted(str(tuple(r)) for r in found) == brute(rows, 4, 85, 100)


def test_one_of_each_with_clashing_columns_and_repeated_ids(spark):
    text = "a b c d e f g h"
    rows = [(1, text), (5, text.upper()), (5, "quite other words are in here"), (5, "quite other words are in here"), (None, "null id words are in here"), (None, None), (8, None)]
    names = ["_id", "_t", "mark", "node", "own_id", "own_mark", "row", "component_id", "n_shingles", "a.b"]
    docs = spark.createDataFrame(rows, SCHEMA)
    for i, name in enumerate(names):
        docs = docs.withColumn(name, F.lit(i))
    kept = jaccard_join.one_of_each(docs)
    assert kept.columns == docs.columns
    assert sorted(str((r.doc_id, r.text)) for r in kept.collect()) == sorted(map(str, [rows[0], rows[2], rows[4], rows[5], rows[6]]))
    assert jaccard_join.one_of_each(docs.limit(0)).count() == 0


def test_sketches_never_understate_the_overlap():
    rng = random.Random(4)
    for _ in range(200):
        words = [f"w{rng.randrange(900)}" for _ in range(rng.randrange(5, 400))]
        other = words[: rng.randrange(len(words))] + [f"x{rng.randrange(900)}" for _ in range(rng.randrange(0, 300))]
        a, b = shingle_sets([" ".join(words), " ".join(other)], 3)
        if len(a) and len(b):
            assert len(set(a.tolist()) & set(b.tolist())) <= jaccard_join.overlap_at_most(jaccard_join.sketch(a), jaccard_join.sketch(b)) <= min(len(a), len(b))
    assert jaccard_join.overlap_at_most(None, jaccard_join.sketch(a)) > 10**9


def test_pairs_of_a_large_group_that_are_no_links_stay_in_their_list(spark, monkeypatch):
    """Copies of one text with two words changed each: hardly any two link, and not each two of them become a row."""
    rng, base, rows = random.Random(11), [f"w{i}" for i in range(150)], []
    for i in range(400):
        w = list(base)
        for at in rng.sample(range(1, 146, 7), 2):
            w[at] = f"v{i}"
        rows.append((i, " ".join(w)))
    met, write = [], jaccard_join.materialise

    def counted(df, name, *a):
        out = write(df, name, *a)
        if name == "met":
            met.append(out.count())
        return out

    monkeypatch.setattr(jaccard_join, "materialise", counted)
    check(spark, rows, 4, 85, 100)
    assert sum(met) < 20 * len(rows)
