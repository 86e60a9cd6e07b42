"""Token packs: exact ids, exact offsets, keyed access."""

import zlib

import numpy as np
from viewmend import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

from viewmend.llm import common, token_files

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
TEXTS = [
    "", " ", "plain words, it's fine", "tabs\tand\n\nlines \n  mixed \n", "  lead and trail  ", "é ünï  \nnb sp", "x" * 3000, "a\x1cb \x1c c", "1234 5678!!! ... ###",
    "emoji 🙂🙂 漢字 と", "　wide em   sep", "<|endoftext|> as text", "\r\n\r\n  \r\n x", "don't we'll I'm", " \n a", "X\n \nY  \t Z", "a" + " " * 50 + "b",
]


@pytest.fixture(scope="module")
def whole():
    return Tokenizer.from_file(PATH)  # as it is: strings of added tokens are those tokens


def test_chunks_encode_like_whole_texts(spark, whole):
    texts = TEXTS + [r.text for r in common.table(spark, "/root/testdata/sf0.001", "documents").select("text").collect()]
    found = token_files.Encoder(PATH).encode(texts)
    for text, ids in zip(texts, found, strict=True):
        assert np.frombuffer(ids, dtype=np.uint16).tolist() == whole.encode(text, add_special_tokens=False).ids, text[:80]


def test_added_tokens_are_encoded_as_the_library_does():
    texts = ["a <|endoftext|> b", "<|endoftext|>", "x<|endoftext|><|endoftext|>\n", "<|endoftext|", "word " * 1000 + "<|endoftext|>"]
    whole = Tokenizer.from_file(PATH)
    for text, ids in zip(texts, token_files.Encoder(PATH).encode(texts), strict=True):
        assert np.frombuffer(ids, dtype=np.uint16).tolist() == whole.encode(text, add_special_tokens=False).ids
    assert np.frombuffer(token_files.Encoder(PATH).encode(texts[:1])[0], dtype=np.uint16).tolist() == [64, 220, 50256, 275]


def test_index_is_minimal_and_perfect():
    rng = np.random.default_rng(5)
    for n in (0, 1, 2, 7, 1000, 5000):
        keys = np.unique(rng.integers(-(2**62), 2**62, n))
        pilots, slots = token_files.build_index(keys)
        assert sorted(slots.tolist()) == list(range(len(keys)))
        prints = np.zeros(len(keys), dtype=np.uint32)
        if len(keys):
            prints[slots] = token_files.fingerprint(token_files._mix(keys.view(np.uint64)))
        assert token_files.find(keys, pilots, prints).tolist() == slots.tolist()
        assert (token_files.find(keys + 1, pilots, prints) >= 0).sum() <= 1


def test_round_trip_with_repeats_and_nulls(spark, whole, tmp_path):
    rows = [(i, t) for i, t in enumerate(TEXTS)] + [(3, "again"), (3, "again"), (None, "no id"), (None, None), (99, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    path = str(tmp_path / "packs")
    token_files.write_tokens(docs, path, PATH, pack_ids=40)
    found = token_files.read_tokens(spark, path).collect()

    def expected(text):
        ids = whole.encode(text or "", add_special_tokens=False).ids + [0]
        return len(ids), zlib.crc32(np.array(ids, dtype="<u4").tobytes())

    assert sorted((str(r.doc_id), r.n_tokens, r.ids_crc32) for r in found) == sorted((str(i), *expected(t)) for i, t in rows)
    found.sort(key=lambda r: r.start)
    assert [r.start for r in found] == list(np.cumsum([0] + [r.n_tokens for r in found[:-1]]))
    assert [r.doc_id for r in found if r.doc_id is not None] == sorted(r.doc_id for r in found if r.doc_id is not None)
    got = token_files.lookup(spark, path, [3, 7, 500]).collect()
    assert sorted(r.doc_id for r in got) == [3, 3, 3, 7]
    assert token_files.lookup(spark, path, []).count() == 0
    assert [r.ids for r in got if r.doc_id == 7] == [whole.encode(TEXTS[7], add_special_tokens=False).ids + [0]]


def test_empty_table(spark, tmp_path):
    path = str(tmp_path / "none")
    token_files.write_tokens(spark.createDataFrame([], "doc_id long, text string"), path, PATH)
    assert token_files.read_tokens(spark, path).count() == 0


def test_new_chunks_are_encoded_at_once(whole, monkeypatch):
    alone = []
    one = token_files.Encoder._chunk
    monkeypatch.setattr(token_files.Encoder, "_chunk", lambda self, chunk: alone.append(chunk) or one(self, chunk))
    monkeypatch.setattr(token_files, "_AT_ONCE", 7)
    monkeypatch.setattr(token_files, "_CACHED", 20)
    texts = [" ".join(f"w{i * j}é {j}\n\tx'll  " for j in range(30)) for i in range(20)] + ["", " ", "one", " two \x0b\x0c"]
    coder = token_files.Encoder(PATH)
    for _ in range(2):
        for text, ids in zip(texts, coder.encode(texts), strict=True):
            assert np.frombuffer(ids, dtype=np.uint16).tolist() == whole.encode(text, add_special_tokens=False).ids
    assert len(alone) < 3 * len(texts)  # first chunks of texts, and blanks at their ends


def test_words_are_encoded_once_with_and_without_ends(whole, monkeypatch):
    sent = []
    one = token_files.Encoder._joined
    monkeypatch.setattr(token_files.Encoder, "_joined", lambda self, chunks: sent.extend(chunks) or one(self, chunks))
    words = [f" w{chr(97 + i % 26)}{i}x" for i in range(300)] + [" don't", " I'm", " it's", "\nEnd", " 12", " é"]
    texts = ["a" + "".join(w + end for w in words for end in ("", ".", ",", "...", ".,", "'s.", ".5,")) + last for last in ("", " . , ", "\n.\n", ". ", ",")]
    coder = token_files.Encoder(PATH)
    for text, ids in zip(texts, coder.encode(texts), strict=True):
        assert np.frombuffer(ids, dtype=np.uint16).tolist() == whole.encode(text, add_special_tokens=False).ids
    assert not [c for c in sent if c[-1] in ".," and c[-2].isascii() and c[-2].isalnum()]
    assert len(sent) == len(set(sent))
    for text, ids in zip(texts[::-1], coder.encode(texts[::-1]), strict=True):
        assert np.frombuffer(ids, dtype=np.uint16).tolist() == whole.encode(text, add_special_tokens=False).ids
