"""Exact dedup, sharding and mixing on small awkward tables."""

import hashlib
import re

import pytest
from pyspark.sql import functions as F

from viewmend.llm import common, exact_dedup, mixing, sharding

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
ROWS = [
    (1, "a b  c", "en", "s1", 6),
    (2, "a\tb c", "en", "s1", 5),
    (3, None, None, None, None),
    (4, "", "en", "s2", 0),
    (5, "other words here", "en", "s2", 3),
    (5, "other words here", "en", "s2", 3),
    (None, "a b c", "en", "s3", 5),
    (None, "alone", "en", None, 5),
    (9, "word " * 5000, "de", "s3", 25000),
]


def docs(spark, rows=ROWS):
    return spark.createDataFrame(rows, SCHEMA)


def brute_dedup(rows):
    groups = {}
    for r in rows:
        t = re.sub(r"[\x20\x09-\x0D]+", " ", r[1] or "")
        groups.setdefault(t, []).append(r[0])
    out, used = [], set()
    for r in rows:
        t = re.sub(r"[\x20\x09-\x0D]+", " ", r[1] or "")
        keep = min((i for i in groups[t] if i is not None), default=None)
        kept = r[0] == keep and (t, r[0]) not in used
        used |= {(t, r[0])} if kept else set()
        out.append((r[0], keep, len(groups[t]), kept, hashlib.sha256(t.encode()).hexdigest()))
    return sorted(map(str, out))


@pytest.mark.parametrize("digest", [exact_dedup.content_digest, lambda c: F.lit(b"\x00"), lambda c: F.substring(F.md5(c), 1, 1).cast("binary")])
def test_exact_dedup_even_when_every_digest_clashes(spark, digest):
    found = exact_dedup.exact_dedup(docs(spark), digest=digest).collect()
    assert sorted(str(tuple(r)) for r in found) == brute_dedup(ROWS)


def test_drop_copies_keeps_one_row_and_all_columns(spark):
    kept = exact_dedup.drop_copies(docs(spark).withColumn("norm", F.lit(1)).withColumn("digest", F.lit(2)))
    assert kept.columns == [*docs(spark).columns, "norm", "digest"]
    assert sorted((r.doc_id is None, r.doc_id or 0) for r in kept.collect()) == [(False, 1), (False, 3), (False, 5), (False, 9), (True, 0)]


def test_empty_tables(spark):
    none = docs(spark, [])
    assert exact_dedup.exact_dedup(none).count() == exact_dedup.drop_copies(none).count() == 0
    assert sharding.shuffle_into_shards(none).count() == 0
    assert mixing.plan_mix(none).count() == mixing.mixed_documents(none).count() == 0


@pytest.mark.parametrize("parts", [1, 5])
def test_shards_are_exact_and_gapless(spark, parts):
    many = spark.range(1003).select(F.col("id").alias("doc_id"), F.lit("same").alias("text"), F.lit(0).alias("shard")).repartition(parts)
    found = sharding.shuffle_into_shards(many, 8, block_rows=16).collect()
    assert sorted(r.doc_id for r in found) == list(range(1003))
    for j in range(8):
        slots = sorted(r.slot for r in found if r.shard == j)
        assert slots == list(range(len(slots))) and len(slots) in (125, 126)
    again = sharding.shuffle_into_shards(docs(spark), 2).collect()
    assert len(again) == len(ROWS) and {r.size for r in again} >= {1, 25001}


def test_shards_hold_whole_rows_in_slot_order(spark, tmp_path):
    many = spark.range(700).select(F.col("id").alias("doc_id"), F.repeat(F.lit("x"), F.col("id").cast("int") % 9).alias("text"), F.lit("kept").alias("source"), (F.col("id") * 2).alias("slot")).repartition(4)
    held = sharding.write_shards(many, 3, block_rows=16, path=str(tmp_path / "out"))
    rows = held.select("shard", "slot", "row", F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("at")).collect()
    assert sorted(tuple(r.row) for r in rows) == sorted(map(tuple, many.collect()))
    assert {p.name for p in (tmp_path / "out").glob("shard=*")} == {"shard=0", "shard=1", "shard=2"}
    for j in range(3):
        own = [r for r in rows if r.shard == j]
        assert sorted(r.slot for r in own) == list(range(len(own))) and all(f"shard={j}/" in r.file for r in own)
        for f in {r.file for r in own}:
            slots = [r.slot for r in sorted(own, key=lambda r: r.at) if r.file == f]
            assert slots == sorted(slots)


def test_communication_matrix_margins_and_mean():
    rows, shards = [30, 0, 50, 21], sharding.shard_sizes(101, 4)
    total = 0
    for seed in range(400):
        m = sharding.communication_matrix(rows, shards, seed)
        assert list(m.sum(axis=1)) == rows and list(m.sum(axis=0)) == shards
        total += m[2, 1]
    assert abs(total / 400 - 50 * shards[1] / 101) < 0.6


def test_inversion_draws_follow_the_law():
    import numpy as np

    rng = np.random.default_rng(1)
    drawn = [sharding._by_inversion(rng, 30, 50, 20) for _ in range(4000)]
    assert abs(np.mean(drawn) - 7.5) < 0.15 and abs(np.var(drawn) - 20 * 0.375 * 0.625 * 60 / 79) < 0.35
    big = sharding._by_inversion(rng, 10**10, 7 * 10**10, 10**6)
    assert abs(big - 125000) < 3000


def test_targets_fill_up_to_the_cap():
    assert mixing.targets([100, 100, 800], [5, 2, 1]) == pytest.approx([300, 300, 400])
    assert mixing.targets([0, 10], [5, 2]) == pytest.approx([0, 10])


def test_mix_meets_targets_and_sorts_by_schedule(spark):
    rows = [(i, "w " * (1 + i % 7), "en", f"s{i % 3}", 0) for i in range(600)]
    plan = mixing.plan_mix(docs(spark, rows), block_rows=8)
    found = plan.collect()
    for s in ("s0", "s1", "s2"):
        own = [r for r in found if r.source == s]
        assert abs(sum(r.taken for r in own) - own[0].target) <= 1
        assert all(r.taken <= 3 * r.size for r in own)
    order = mixing.positions(plan).select("source", "position", "words").collect()
    assert [r.position for r in order] == sorted(r.position for r in order) and 0 <= order[0].position and order[-1].position <= 1
    early = sum(r.words for r in order if r.source == "s0" and r.position < 0.5)
    late = sum(r.words for r in order if r.source == "s0" and r.position >= 0.5)
    assert early / late == pytest.approx(4 / 6, rel=0.05)
    mixed = mixing.mixed_documents(docs(spark, rows))
    assert mixed.columns == docs(spark).columns
    assert mixing.plan_mix(docs(spark)).count() == len(ROWS)


def test_mixing_query_reads_the_training_order(spark, tmp_path, monkeypatch):
    rows = [*ROWS, *((20 + i, "w " * (1 + i % 7), "en", f"s{i % 3 + 1}", 0) for i in range(300))]
    docs(spark, rows).write.parquet(str(tmp_path / "documents.parquet"))
    seen, whole = [], mixing.positions
    monkeypatch.setattr(mixing, "positions", lambda *a, **b: seen.append(whole(*a, **b)) or seen[-1])
    found = mixing.op1_mixing(spark, str(tmp_path))
    due = found.select("doc_id", "taken", "position").collect()
    assert all((r.position is None) == (r.taken == 0) for r in due) and all(0 <= r.position <= 1 for r in due if r.taken)
    found = found.drop("position").collect()
    plan = mixing.plan_mix(docs(spark, rows)).select("doc_id", "size", "source_size", "target", "taken").collect()
    assert seen and sorted(map(str, found)) == sorted(map(str, plan))
    order = mixing.training_order(docs(spark, rows))
    assert order.where("words > 0 and (position is null or position < 0 or position > 1)").isEmpty()
    assert order.where("words = 0 and position is not null").isEmpty()
    assert order.select("source", "block", "place").distinct().count() == len(rows)
    again = mixing.training_order(docs(spark, rows), lambda i: mixing.Schedule((0.5, 1.0), (2.0, 0.0)) if i == 0 else mixing.cycle(i))
    assert again.where("source = 's1'").agg(F.max("position")).first()[0] <= 0.5
    files = order.select("position", F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("at")).orderBy("file", "at").collect()
    places = [-1 if r.position is None else r.position for r in files]
    assert places == sorted(places)


def test_components_of_chains_and_stars(spark):
    links = [(i, i + 1) for i in range(40)] + [(100, j) for j in range(101, 140)] + [(7, 7)]
    found = dict(common.connected_components(spark.createDataFrame(links, "a long, b long"), "a", "b").collect())
    assert found == {**{i: 0 for i in range(41)}, **{j: 100 for j in range(100, 140)}}


CLASHES = ["_id", "_t", "_d", "_keep", "_digest", "_all", "whole_row", "row", "keep_id", "digest", "own_id", "own_digest", "norm", "key", "block", "position", "starts", "a.b"]


def clashing(frame):
    for i, name in enumerate(CLASHES):
        frame = frame.withColumn(name, F.lit(i))
    return frame


def test_stages_keep_columns_of_any_name(spark):
    wide = clashing(docs(spark))
    kept = exact_dedup.drop_copies(wide)
    assert kept.columns == wide.columns
    assert sorted((r.doc_id is None, r.doc_id or 0) for r in kept.collect()) == [(False, 1), (False, 3), (False, 5), (False, 9), (True, 0)]
    assert all([r[n] for n in CLASHES] == list(range(len(CLASHES))) for r in kept.collect())
    mixed = mixing.mixed_documents(wide)
    assert mixed.columns == wide.columns and all([r[n] for n in CLASHES] == list(range(len(CLASHES))) for r in mixed.collect())
    assert exact_dedup.drop_copies(wide.limit(0)).count() == mixing.mixed_documents(wide.limit(0)).count() == 0


def brute_mix(rows):
    """(doc_id, text) of the mix in training order, by the schedules' definition."""
    sources = sorted({r[3] for r in rows}, key=lambda s: (s is None, (s or "").encode()))
    size = lambda r: len(re.findall(r"[^\x20\x09-\x0D]+", r[1] or ""))
    totals = [sum(size(r) for r in rows if r[3] == s) for s in sources]
    goals, out = mixing.targets(totals, [mixing.cycle(i).integral() for i in range(len(sources))]), []
    for i, (s, total, goal) in enumerate(zip(sources, totals, goals, strict=True)):
        digest = lambda r: hashlib.md5(f"{'' if r[0] is None else r[0]}|{r[1] or ''}".encode()).hexdigest()
        own = sorted((r for r in rows if r[3] == s), key=lambda r: (digest(r), r[0] is not None, r[0] or 0, size(r)))
        plan, at = mixing.cycle(i), 0
        for r in own:
            for repeat in range(mixing.MOST_REPEATS):
                begin = at + repeat * total
                if size(r) and 2 * begin + size(r) <= 2 * round(goal):
                    x, before, start = min(1.0, (begin + size(r) / 2) / goal), 0.0, 0.0
                    for end, share in zip(plan.ends, plan.demand(), strict=True):
                        if x <= share or end == plan.ends[-1]:
                            due = start + (x - before) / (share - before) * (end - start)
                            break
                        before, start = share, end
                    out.append((round(due, 9), s is not None, (s or "").encode(), digest(r), repeat, r[0], r[1]))
            at += size(r)
    return [(r[5], r[6]) for r in sorted(out, key=lambda r: r[:5])]


@pytest.mark.parametrize("seed", [1, 2])
def test_mix_against_brute_force(spark, seed):
    rng = __import__("random").Random(seed)
    rows = [(i, " ".join("w" for _ in range(rng.randrange(30))), "en", rng.choice(["a", "b", "b", "b", "c", None]), 0) for i in range(400)]
    rows += [rows[7], (3, None, None, "a", None), (None, "null id words", "en", "b", 3), (900, "long " * 3000, "en", "c", 0)]
    found = [(r.doc_id, r.text) for r in mixing.mixed_documents(docs(spark, rows)).collect()]
    assert found == brute_mix(rows)


def test_shuffle_is_uniform(spark):
    """Every row is as likely in each shard, and in each quarter of a shard's slots, whatever partition and place it came from."""
    rows, shards, runs = 128, 4, 20
    many = spark.range(rows).select(F.col("id").alias("doc_id"), F.lit("x").alias("text")).repartitionByRange(4, "doc_id").cache()
    cells = __import__("collections").Counter()
    for seed in range(runs):
        for r in sharding.shuffle_into_shards(many, shards, seed=seed, block_rows=5).collect():
            cells["shard", r.doc_id // 32, r.shard] += 1
            cells["slot", r.doc_id % 32 // 8, r.slot // 8] += 1
            cells["both", r.doc_id % 2, r.shard * 4 + r.slot // 8] += 1
    for kind, groups, values in (("shard", 4, 4), ("slot", 4, 4), ("both", 2, 16)):
        expected = rows * runs / groups / values
        statistic = sum((cells[kind, g, v] - expected) ** 2 / expected for g in range(groups) for v in range(values))
        freedom = (groups - 1) * (values - 1)
        assert statistic < freedom + 4 * (2 * freedom) ** 0.5, kind
