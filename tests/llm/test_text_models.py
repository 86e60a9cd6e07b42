"""HTML extraction, language labels and SentencePiece codes."""

import os
import random
from itertools import product

import numpy as np
from viewmend import _tokenizer_assets
import pyarrow as pa
import pytest
import sentencepiece
from pyspark.sql import functions as F

from viewmend.llm import common, html_text, language_id, sentencepiece_codec

MODEL = sentencepiece_codec.public_model()
TEXTS = [
    "", " ", "  two", "plain words here", "tabs\tand\nlines\n\n x", "é ünï 漢字 🙂 ▁ mark", "a" * 400, " " * 40 + "x" + " " * 3, "Mixed   runs  of    spaces ", "\n \n", "x" * 50 + " " + "th" * 60, "<s> </s> <0x41> <unk>",
    "don't 12345 !!!", "\x00\x01 control", "نص عربي", "ﬁ ligature Ａ wide",
]


def test_codes_are_those_of_the_library(spark):
    lib = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    own = sentencepiece_codec.Codec(MODEL)
    texts = TEXTS + [r.text for r in common.table(spark, "/root/testdata/sf0.001", "documents").select("text").collect()]
    for text, ids in zip(texts, own.encode(texts), strict=True):
        assert np.frombuffer(ids, dtype="<u4").tolist() == lib.encode(text), text[:100]
        if "▁" not in text:
            assert own.decode(ids) == text


def test_unigram_scores_are_the_best(tmp_path):
    own = sentencepiece_codec.Codec(MODEL)
    own.kind = sentencepiece_codec.UNIGRAM
    own.scores = {p: -1.0 - (i % 7) / 3 - 0.2 * len(p) for i, p in enumerate(["a", "b", "ab", "ba", "aab", "bb", "abba"])}
    own.ids = {p: i for i, p in enumerate(own.scores)}
    own.longest, own.lowest = 4, min(own.scores.values())
    words = sorted({"".join(w) for n in range(1, 7) for w in product("abc", repeat=n)})

    def best(word):
        top = {0: 0.0}
        for e in range(1, len(word) + 1):
            top[e] = max(top[b] + own.scores.get(word[b:e], own.lowest - 10 if e - b == 1 else -1e9) for b in range(e))
        return top[len(word)]

    for w, pieces in own.segment(words).items():
        assert "".join(pieces) == w
        assert sum(own.scores.get(p, own.lowest - 10) for p in pieces) == pytest.approx(best(w))


def test_documents_encode_and_decode(spark):
    rows = [(i, t) for i, t in enumerate(TEXTS)] + [(None, None), (1, " "), (1, " ")]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("ids", F.lit(1))
    coded = sentencepiece_codec.encode_documents(docs, MODEL)
    found = coded.collect()
    assert len(found) == len(rows) and all(r.same or "▁" in TEXTS[r.doc_id] for r in found)
    back = sentencepiece_codec.decode_documents(coded, MODEL).collect()
    assert sorted(str((r.doc_id, r.text)) for r in back) == sorted(str((i, (t or "").replace("▁", " "))) for i, t in rows)
    assert sentencepiece_codec.encode_documents(docs.limit(0), MODEL).count() == 0


def page(body, extra=""):
    return f'<!DOCTYPE html><html><head><title>T t</title><style>p{{margin:0}}</style><script>var t="</p>";</script></head><body><nav><ul><li><a href="/x">menu</a></li></ul></nav><div class="ad">Buy this now</div>{extra}<article>{body}</article><footer>&copy; me &middot; all rights</footer></body></html>'


BODY = "<h1>Title  here</h1><p><b>Bold</b>er &amp; <i>more</i>\n text<br>line<p>Second &lt;one&gt;</p>"
BODY_TEXT = "Title here Bolder & more text line Second <one>"


def test_main_text():
    costs = html_text.fit([page(BODY + "<p>" + "w " * 50 + "</p>")] * 3)
    cases = {
        page(BODY): BODY_TEXT,
        page(BODY)[: -len("</footer></body></html>")]: BODY_TEXT,
        page(BODY + '<div class="comments"><p>Nice post</p></div><aside>side bar words</aside><form>Enter mail</form>', '<header><h1>Site</h1></header><div id="cookie-notice">We use cookies</div>'): BODY_TEXT,
        page("<p>a < b and c</p><!-- no <p>this</p> --><p>x&nbsp;&#233;</p>"): "a < b and c x é",
        page(""): "",
        "": "",
        "no markup at all": "no markup at all",
    }
    for given, expected in cases.items():
        assert html_text.main_text(given, costs) == expected


def test_scan_finds_the_best_region():
    rng = random.Random(2)
    for _ in range(300):
        s = [rng.choice([-3, -1, 0, 1, 2]) for _ in range(rng.randrange(12))]
        a, b = html_text.best_region(s)
        best = max([sum(s[i:j]) for i in range(len(s)) for j in range(i + 1, len(s) + 1)], default=0)
        assert sum(s[a:b]) == max(0, best)


def test_extract_rows(spark):
    rows = [(1, "u", page(BODY)), (1, "u", page(BODY)), (None, None, None), (2, "v", ""), (3, "w", "<p>" + "long " * 20000)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("text", F.lit(1))
    found = html_text.extract(pages).collect()
    assert sorted((str(r.page_id), r.n_chars) for r in found) == sorted([("1", len(BODY_TEXT))] * 2 + [("None", 0), ("2", 0), ("3", 99999)])
    assert html_text.extract(pages.limit(0)).count() == 0


def brute_marginals(emit, moves):
    n, k = emit.shape
    out, total = np.zeros((n, k)), 0.0
    for path in product(range(k), repeat=n):
        w = np.exp(sum(emit[t, y] for t, y in enumerate(path)) + sum(moves[a, b] for a, b in zip(path, path[1:], strict=False)))
        total += w
        for t, y in enumerate(path):
            out[t, y] += w
    return out / total


def test_forward_backward_against_all_paths():
    rng = np.random.default_rng(1)
    lengths = np.array([3, 1, 5, 2])
    emit, moves = rng.normal(size=(11, 3)) * 3, rng.normal(size=(3, 3))
    found, expected = language_id.forward_backward(emit, lengths, moves, pairs=True)
    at = 0
    for n in lengths:
        assert np.allclose(found[at : at + n], brute_marginals(emit[at : at + n], moves))
        at += n
    assert expected.sum() == pytest.approx(sum(lengths - 1))


def test_language_held_out_accuracy_and_code_switching(spark):
    docs = common.table(spark, "/root/testdata/sf0.01", "documents")
    model = language_id.fit(language_id.training_rows(docs, per_language=40))
    assert model.languages == ["de", "en", "es", "fr"]
    found = language_id.identify(docs, model).where(language_id.held_out(F.col("doc_id"))).select("lang", "lang_pred", "score").collect()
    assert sum(r.lang == r.lang_pred for r in found) >= 0.97 * len(found) and all(0 <= r.score <= 1 for r in found)
    by = {lang: docs.where(F.col("lang") == lang).orderBy("doc_id").first().text.split()[:60] for lang in ("de", "fr")}
    labels = language_id.label_words(" ".join(by["de"] + by["fr"]), model)
    half = len(labels) // 2
    assert sum(x[1] == "de" for x in labels[:half]) > 0.9 * half and sum(x[1] == "fr" for x in labels[half:]) > 0.9 * half


def test_language_rows_without_letters(spark):
    rows = [(1, None, "en"), (2, "", None), (3, "123 !!", "de"), (None, "the words", "en"), (4, "der Satz", "de"), (5, "the " * 30000, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("score", F.lit(7))
    model = language_id.fit(language_id.training_rows(docs))
    found = {str(r.doc_id): (r.lang_pred, r.score) for r in language_id.identify(docs, model).collect()}
    assert found["1"] == found["2"] == found["3"] == ("und", 0.0) and len(found) == 6
    assert language_id.fit([]) is None
    assert {r.lang_pred for r in language_id.identify(docs, None).collect()} == {"und"}
    assert language_id.identify(docs.limit(0), model).count() == 0


def test_every_letter_of_a_long_run_is_read():
    rng = random.Random(3)
    words = {lang: ["".join(rng.choices(letters, k=rng.randrange(3, 9))) for _ in range(300)] for lang, letters in (("aa", "abcdef"), ("zz", "uvwxyz"))}
    model = language_id.fit([(" ".join(rng.choices(own, k=60)), lang) for lang, own in words.items() for _ in range(20)])
    run = "".join(words["aa"][:12])[:40] + "".join(words["zz"])
    assert language_id.predict([run, run.replace("w", "w.")], model)[0] == ["zz", "zz"]
    pieces = language_id.words_of("A" + run)
    assert all(any(t in p for p in pieces) for t in {("a" + run)[i : i + 3] for i in range(len(run) - 1)})
    compound = "abcabcabcabc" + "uvwxyzzyxwvuuvwxyz" + "abcdef"
    classes, begins = language_id.feature_table([compound, "", "uv"], {})
    assert np.diff([*begins, len(classes)]).tolist() == [9 + 2 * len(compound), 9, 13]
    other, _ = language_id.feature_table(["abcabcabcabc" + "uvwxyzzyaxwvuuvwxy" + "abcdef"], {})
    assert sorted(other.tolist()) != sorted(classes[: len(other)].tolist())


def test_accepted_keeps_columns_of_any_name_and_long_texts(spark):
    base = common.table(spark, "/root/testdata/sf0.001", "documents").select("doc_id", "text", "lang")
    odd = spark.createDataFrame([(900, None, "en"), (901, "", None), (902, "12 !!", "de"), (None, "the of and to in that it was for on are with as his they be at one have this", None)], "doc_id long, text string, lang string")
    long_ = base.limit(1).select(F.lit(903).cast("long").alias("doc_id"), F.repeat(F.concat("text", F.lit(" ")), 400).alias("text"), "lang")
    docs = base.union(odd).union(long_)
    for i, name in enumerate(["row", "lang_pred", "score", "all", "h", "a.b"]):
        docs = docs.withColumn(name, F.lit(i))
    kept = language_id.accepted(docs)
    assert kept.columns == docs.columns
    rows = kept.collect()
    assert {r.doc_id for r in rows} >= {903} and not {r.doc_id for r in rows} & {900, 901, 902}
    assert all((r["row"], r["lang_pred"], r["a.b"]) == (0, 1, 5) for r in rows) and len(rows) >= 195
    assert language_id.accepted(docs.limit(0)).count() == 0


def test_copies_count_once_for_fitting(spark):
    rows = [(i, "same words again and again", "en") for i in range(500)] + [(1000 + i, f"other words number {i}", "en") for i in range(20)]
    found = language_id.training_rows(spark.createDataFrame(rows, "doc_id long, text string, lang string"), per_language=10)
    assert len(found) == 10 == len(set(found))


def test_pairs_stay_apart_as_merging_says():
    own, rng = sentencepiece_codec.Codec(MODEL), random.Random(8)
    pieces = sorted(own.ids)
    for _ in range(3000):
        a, b = rng.choice(pieces), rng.choice(pieces)
        assert own._apart(a, b) == (own.merged(a + b) == [a, b])
        whole = rng.choice(pieces)
        cut = rng.randrange(1, len(whole)) if len(whole) > 1 else 0
        if cut and whole[:cut] in own.ids and whole[cut:] in own.ids:
            assert own._apart(whole[:cut], whole[cut:]) == (own.merged(whole) == [whole[:cut], whole[cut:]])


def test_workers_keep_caches_of_one_operator_and_give_memory_back(spark):
    """A worker that goes on to another operator's task has neither the codec nor the memory of the task before."""

    def resident():
        import re
        from pathlib import Path

        return int(re.search(r"\nPss_Anon:\s+(\d+)", Path("/proc/self/smaps_rollup").read_text())[1]) // 1024

    def codec_task(batches):
        sentencepiece_codec.codec(sentencepiece_codec.public_model()).encode(["some words"])
        held = [bytes(1000) for _ in range(300_000)]  # 300 MB in small pieces, of which every hundredth stays
        common.kept("sentencepiece")["few"] = held[::100]
        yield from batches

    def other_task(batches):
        for b in batches:
            yield pa.RecordBatch.from_pydict({"pid": [os.getpid()], "kept": [sorted(common._kept)], "mb": [resident()]})

    one = spark.range(1).coalesce(1)
    first = one.mapInArrow(common.tidy("sentencepiece", codec_task), "id long")
    assert first.count() == 1
    found = one.mapInArrow(common.tidy("language_id", other_task), "pid long, kept array<string>, mb long").collect()
    assert found[0].kept == []
    assert found[0].mb < 200
