"""SentencePiece encoding and decoding with one forward pass over the trie of distinct marked words."""

from __future__ import annotations

import heapq
import re
import struct
import zlib
from math import inf

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewmend.llm.common import arrow_schema, bound_batches, kept, table, tidy, utf8

MARK = "▁"
_MARK_BYTES = MARK.encode()
_SLICE_CHARS = 4 << 20
_CACHED = 120_000  #: words in each of two generations of a worker's cache, and pairs of pieces
_ENDING = 3  #: letters by which pieces that may end at a place are found
_BLANK, _APART = 32, (9, 10, 13)
NORMAL, UNKNOWN, CONTROL, USER_DEFINED, UNUSED, BYTE = 1, 2, 3, 4, 5, 6  #: kinds of pieces in a model file
UNIGRAM, BPE = 1, 2  #: kinds of models


def _fields(data: bytes):
    """(number, value) of each field of a protocol buffer message."""
    at = 0

    def varint() -> int:
        nonlocal at
        value = shift = 0
        while True:
            b = data[at]
            at += 1
            value |= (b & 127) << shift
            shift += 7
            if b < 128:
                return value

    while at < len(data):
        key = varint()
        if key & 7 == 0:
            value = varint()
        elif key & 7 == 2:
            n = varint()
            value, at = data[at : at + n], at + n
        else:
            n = 4 if key & 7 == 5 else 8
            value, at = data[at : at + n], at + n
        yield key >> 3, value


def _shared_prefixes(words: list[str]) -> list[int]:
    """How many characters each of the sorted distinct words has in common with the word before it."""
    wide, out = 16, []
    for i in range(0, len(words), 50_000):
        some = [words[i - 1] if i else "", *words[i : i + 50_000]]
        heads = np.array([w[:wide] for w in some], dtype=f"<U{wide}").view("<u4").reshape(len(some), wide)
        differs = heads[1:] != heads[:-1]
        known = np.where(differs.any(axis=1), differs.argmax(axis=1), wide).tolist()
        for a, b, n in zip(some, some[1:], known, strict=False):
            n = min(n, len(a), len(b))
            if n == wide:
                while n < len(a) and n < len(b) and a[n] == b[n]:
                    n += 1
            out.append(n)
    return out


class Codec:
    """Pieces of a model file, their kinds and scores, and the two kinds of best segmentation.

    A unigram model's best segmentation of a prefix has the largest sum of scores. A merge model's is the one
    whose neighbouring pieces all stay apart when the merges run on the two of them alone; merges within two
    neighbours don't depend on what is around them, so every prefix has just one. Either way what is known at a
    prefix depends on the prefix alone, and words that begin alike share it.
    """

    def __init__(self, path: str):
        with open(path, "rb") as f:
            data = f.read()
        self.pieces, self.kind, self.prefix_mark = [], UNIGRAM, True
        for number, value in _fields(data):
            if number == 1:
                piece = dict(_fields(value))
                self.pieces.append((piece[1].decode(), struct.unpack("<f", piece.get(2, b"\0\0\0\0"))[0], piece.get(3, NORMAL)))
            elif number == 2:
                self.kind = dict(_fields(value)).get(3, UNIGRAM)
            elif number == 3:
                rules = dict(_fields(value))
                self.prefix_mark = bool(rules.get(3, 1))
                if rules.get(2) or rules.get(4, 1) or not rules.get(5, 1):
                    raise ValueError("only models that leave text as it is, but for marking spaces, are supported")
        usable = [(p, s, i) for i, (p, s, kind) in enumerate(self.pieces) if kind == NORMAL]
        if any(MARK in p.lstrip(MARK) for p, _, _ in usable):
            raise ValueError("a piece of the model reaches over a word's begin")
        self.ids = {p: i for p, _, i in usable}
        self.scores = {p: s for p, s, _ in usable}
        self.longest = max(map(len, self.ids), default=1)
        lengths: dict[str, set[int]] = {}
        for p in self.ids:
            lengths.setdefault(p[-_ENDING:], set()).add(len(p))
        self.lengths = {end: sorted(found, reverse=True) for end, found in lengths.items()}  # of pieces that end so
        self.lowest = min(self.scores.values(), default=0.0)
        self.unknown = next((i for i, p in enumerate(self.pieces) if p[2] == UNKNOWN), 0)
        self.bytes = {int(p[3:5], 16): i for i, (p, _, kind) in enumerate(self.pieces) if kind == BYTE}
        fixed = sorted((p for p, _, kind in self.pieces if kind == USER_DEFINED), key=lambda p: (-len(p), p))
        self.fixed = {p: i for i, (p, _, kind) in enumerate(self.pieces) if kind == USER_DEFINED}
        apart = "".join(re.escape(c) for c in "\n\t\r" if not any(c in p for p in self.ids))
        plain = rf"[^{MARK}{apart}]"
        self.chunks = re.compile("|".join([*map(re.escape, fixed), rf"{MARK}+{plain}*", rf"{plain}+", *([f"[{apart}]"] if apart else [])])).findall
        if fixed and any(p.strip(MARK) for p in fixed):
            self.chunks = self._split_fixed(re.compile("(" + "|".join(map(re.escape, fixed)) + ")"), self.chunks)
        elif fixed:  # runs of marks: a chunk may begin with one mark at most, the rest has been taken
            self.chunks = re.compile("|".join([*map(re.escape, fixed), rf"{MARK}?{plain}+", MARK, *([f"[{apart}]"] if apart else [])])).findall
        self.apart_bytes = np.zeros(256, dtype=bool)
        self.apart_bytes[[b for b in _APART if re.escape(chr(b)) in apart]] = True
        self.apart: dict[tuple[str, str], bool] = {}
        self.edges: dict[str, list | bool | None] = {}
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        raw = [b"" if kind in (UNKNOWN, CONTROL) else bytes([int(p[3:5], 16)]) if kind == BYTE else p.replace(MARK, " ").encode() for p, _, kind in self.pieces]
        self.raw = pa.array(raw, pa.binary())

    @staticmethod
    def _split_fixed(fixed, chunks):
        return lambda text: [c for i, part in enumerate(fixed.split(text)) for c in ([part] if i % 2 else chunks(part)) if c]

    # --- segmentation ------------------------------------------------------------------------------------

    def merged(self, text: str) -> list[str]:
        """The pieces that merging leaves of a short text: the best-scored neighbours first, then the leftmost."""
        return self._merge(text)[0]

    def _merge(self, text: str) -> tuple[list[str], tuple[str, str] | None]:
        """(pieces left, the two that were merged last)."""
        parts: list[str | None] = list(text)
        before, after = list(range(-1, len(parts) - 1)), [*range(1, len(parts)), -1]
        heap: list[tuple[float, int, int, str]] = []
        latest = None

        def offer(a: int, b: int) -> None:
            if a >= 0 and b >= 0 and (s := self.scores.get(parts[a] + parts[b])) is not None:
                heapq.heappush(heap, (-s, a, b, parts[a] + parts[b]))

        for i in range(len(parts) - 1):
            offer(i, i + 1)
        while heap:
            _, a, b, whole = heapq.heappop(heap)
            if parts[a] is None or parts[b] is None or after[a] != b or parts[a] + parts[b] != whole:
                continue
            latest = (parts[a], parts[b])
            parts[a], parts[b], after[a] = whole, None, after[b]
            if after[b] >= 0:
                before[after[b]] = a
            offer(before[a], a)
            offer(a, after[a])
        return [p for p in parts if p is not None], latest

    def _edges(self, piece: str):
        """What stands at a piece's left and right end while it is merged: [(when, part)] of each, from one character on.

        Merges happen in the order of their scores if no part is merged later than the whole; None if that isn't
        so, False if merging doesn't lead to the piece at all.
        """
        found = self.edges.get(piece)
        if found is None and piece in self.edges:
            return None
        if found is None:
            if len(piece) == 1:
                found = [[(-inf, piece)], [(-inf, piece)]]
            else:
                left, two = self._merge(piece)
                if left != [piece]:
                    found = False
                else:
                    when, parts = -self.scores[piece], [self._edges(x) for x in two]
                    if all(x and x[0][-1][0] <= when for x in parts):
                        found = [parts[0][0] + [(when, piece)], parts[1][1] + [(when, piece)]]
            self.edges[piece] = found
        return found

    def _apart(self, a: str, b: str) -> bool:
        """Whether a and b stay apart: no two parts that meet at their border are merged before either grows."""
        left, right = self._edges(a), self._edges(b)
        if left is None or right is None:
            return self.merged(a + b) == [a, b]
        if left is False or right is False:
            return False
        x, y, scores, i, j = left[1], right[0], self.scores, 0, 0
        while True:
            s = scores.get(x[i][1] + y[j][1])
            x_grows, y_grows = x[i + 1][0] if i + 1 < len(x) else inf, y[j + 1][0] if j + 1 < len(y) else inf
            if s is not None and -s < x_grows and -s <= y_grows:  # of equal scores the leftmost goes first
                return False
            if x_grows == y_grows == inf:
                return True
            if x_grows <= y_grows:
                i += 1
            else:
                j += 1

    def stays_apart(self, a: str, b: str) -> bool:
        found = self.apart.get((a, b))
        if found is None:
            if len(self.apart) >= _CACHED:
                self.apart.clear()
            found = self.apart[a, b] = self._apart(a, b) if a else self._edges(b) is not False
        return found

    def segment(self, words: list[str]) -> dict[str, list[str]]:
        """The pieces of each of the sorted distinct words.

        The words are visited as their trie is walked depth first: what was found at each prefix stays on a
        stack, and a word begins where its common prefix with the word before it ends.
        """
        out: dict[str, list[str]] = {}
        last: list[str] = [""]  # the last piece of each prefix's best segmentation
        best: list[float] = [0.0]  # its score, of a unigram model
        scores, longest, merging, apart = self.scores, self.longest, self.kind == BPE, self.apart
        least = self.lowest - 10.0  # of a character that is no piece
        for word, known in zip(words, _shared_prefixes(words), strict=True):
            del last[known + 1 :], best[known + 1 :]
            for end in range(known + 1, len(word) + 1):
                if merging:
                    last.append(self._last_piece(word, end, last, apart))
                else:
                    single = word[end - 1]
                    top, found = best[end - 1] + scores.get(single, least), single
                    for begin in range(max(0, end - longest), end - 1):
                        piece = word[begin:end]
                        if piece in scores and best[begin] + scores[piece] > top:
                            top, found = best[begin] + scores[piece], piece
                    last.append(found)
                    best.append(top)
            pieces, at = [], len(word)
            while at:
                pieces.append(last[at])
                at -= len(last[at])
            out[word] = pieces[::-1]
        return out

    def _last_piece(self, word: str, end: int, last: list[str], apart: dict) -> str:
        """The one piece that may end a merge model's segmentation of word[:end]; last has those of shorter prefixes."""
        ids, lengths = self.ids, self.lengths
        for ending in range(min(_ENDING, end), 0, -1):
            for n in lengths.get(word[end - ending : end], ()):
                if n <= end and (ending == _ENDING or n == ending):
                    begin = end - n
                    piece = word[begin:end]
                    if piece in ids:
                        pair = (last[begin], piece)
                        found = apart.get(pair)
                        if found if found is not None else self.stays_apart(*pair):
                            return piece
        if word[end - 1] not in ids:
            return word[end - 1]
        raise ValueError(f"no segmentation of {word[:end]!r}")

    def _word_ids(self, pieces: list[str]) -> bytes:
        out = [self.ids.get(p, -1) for p in pieces]
        if -1 not in out:
            return struct.pack(f"<{len(out)}I", *out)
        out = []
        for p in pieces:
            if p in self.ids:
                out.append(self.ids[p])
            elif self.bytes:
                out += [self.bytes[b] for b in p.encode("utf-8", "surrogatepass")]
            else:
                out.append(self.unknown)
        return np.array(out, dtype="<u4").tobytes()

    def _words(self, raw: list[bytes]) -> tuple[pa.DictionaryArray, list[int]]:
        """(marked words of all texts, spaces not yet replaced, how many each text has).

        A text is cut where a run of spaces begins and around the characters that stay apart, on its bytes.
        """
        lead = b" " if self.prefix_mark else b""
        texts = [lead + t if t else t for t in raw]
        ends = np.cumsum([len(t) for t in texts])
        data = b"".join(texts)
        if not data:
            return pa.array([], pa.string()).dictionary_encode(), [0] * len(raw)
        x = np.frombuffer(data, dtype=np.uint8)
        blank, alone = x == _BLANK, self.apart_bytes[x]
        cut = np.ones(len(x) + 1, dtype=bool)
        cut[1:-1] = (blank[1:] & ~blank[:-1]) | alone[1:] | alone[:-1]
        cut[ends] = True
        at = np.flatnonzero(cut)
        counts = np.diff(np.searchsorted(at, ends), prepend=0)
        at = at.astype(np.int32)
        return pa.StringArray.from_buffers(len(at) - 1, pa.py_buffer(at), pa.py_buffer(data)).dictionary_encode(), counts

    def _split_words(self, raw: list[bytes]) -> tuple[pa.DictionaryArray, list[int]]:
        """The same for models with pieces that the user defined, which are cut out first."""
        words: list[str] = []
        counts = []
        for text in raw:
            marked = text.decode().replace(" ", MARK)
            found = self.chunks(MARK + marked if self.prefix_mark and marked else marked)
            words += found
            counts.append(len(found))
        return pa.array(words, pa.string()).dictionary_encode(), counts

    def encode_all(self, raw: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts end to end, end of each text's) of texts in UTF-8."""
        if self.fixed:
            coded, counts = self._split_words(raw)
        else:  # a mark that a text has itself is a space to the model
            coded, counts = self._words([t.replace(_MARK_BYTES, b" ") for t in raw])
        distinct = [w.replace(" ", MARK) for w in coded.dictionary.to_pylist()]
        known = {w: struct.pack("<I", self.fixed[w]) for w in distinct if w in self.fixed} if self.fixed else {}
        known |= {w: ids for w in distinct if (ids := self.young.get(w) or self.old.get(w)) is not None and w not in known}
        for w, pieces in self.segment(sorted(w for w in distinct if w not in known)).items():
            known[w] = self._word_ids(pieces)
        if len(self.young) + len(known) > _CACHED:  # two generations of words are kept
            self.old, self.young = self.young, {}
        self.young |= known
        ids = [known[w] for w in distinct]
        lengths = np.array([len(x) // 4 for x in ids], dtype=np.int64)
        starts = np.cumsum(lengths) - lengths
        pool = np.frombuffer(b"".join(ids), dtype="<u4")
        which = coded.indices.to_numpy()
        n = lengths[which]
        upto = np.cumsum(n)
        flat = pool[np.repeat(starts[which] - (upto - n), n) + np.arange(upto[-1])] if len(upto) else pool
        return flat, np.concatenate([[0], upto])[np.cumsum(counts)] if len(raw) else np.zeros(0, dtype=np.int64)

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text as little-endian 32-bit integers."""
        flat, ends = self.encode_all([t.encode("utf-8", "surrogatepass") for t in texts])
        return [flat[a:b].tobytes() for a, b in zip([0, *ends[:-1]], ends, strict=True)]

    def decode_all(self, flat: np.ndarray, ends: np.ndarray) -> list[bytes]:
        """The bytes of each text: pieces joined, marks as spaces, without the mark put before the text."""
        joined = self.raw.take(pa.array(flat, pa.uint32()))
        offsets = np.frombuffer(joined.buffers()[1], dtype=np.int32)[joined.offset :]
        data = memoryview(joined.buffers()[2]) if joined.buffers()[2] is not None else memoryview(b"")
        out, begin = [], 0
        for end in offsets[ends].tolist():
            text = bytes(data[begin:end])
            out.append(text[1:] if self.prefix_mark and text[:1] == b" " else text)
            begin = end
        return out

    def decode(self, ids: bytes) -> str:
        flat = np.frombuffer(ids, dtype="<u4")
        return self.decode_all(flat, np.array([len(flat)]))[0].decode("utf-8", "replace")


def codec(path: str) -> Codec:
    """One codec per worker and file, while the worker serves this operator."""
    codecs = kept("sentencepiece")
    if path not in codecs:
        codecs[path] = Codec(path)
    return codecs[path]


def slices(texts: list):
    """Numbers of texts, a few MB of them at a time."""
    some, size = [], 0
    for i, t in enumerate(texts):
        some.append(i)
        size += len(t)
        if size >= _SLICE_CHARS:
            yield some
            some, size = [], 0
    if some:
        yield some


def encode_documents(docs: DataFrame, model: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, ids (array), n_tokens, ids_crc32 (of the ids as 32-bit integers), same.

    Whole texts are encoded as the model's own library does; same tells whether decoding the ids gives the text
    back, which holds for every text without the mark character itself. Null and empty texts have no ids. The work
    of a task is in its distinct words; nothing is shuffled. Repeated rows give repeated rows, other columns are
    ignored, an empty table gives no rows.
    """
    bound_batches(docs.sparkSession)
    out = "doc_id long, ids array<int>, n_tokens long, ids_crc32 long, same boolean"
    schema = arrow_schema(out)

    def run(batches):
        own = codec(model)
        for b in batches:
            keys, texts = b.column("doc_id"), b.column("text").to_pylist()
            begin = 0
            for some in slices(texts):
                raw = texts[begin : begin + len(some)]
                flat, ends = own.encode_all(raw)
                begun = np.concatenate([[0], ends]).astype(np.int32)
                ids = pa.ListArray.from_arrays(pa.array(begun), pa.array(flat.view(np.int32)))
                crc = [zlib.crc32(memoryview(flat[a:e])) for a, e in zip(begun.tolist(), ends.tolist(), strict=False)]
                same = [x == y for x, y in zip(own.decode_all(flat, ends), raw, strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [keys.slice(begin, len(some)), ids.cast(schema.field("ids").type), pa.array(np.diff(begun).astype(np.int64)), pa.array(crc, pa.int64()), pa.array(same, pa.bool_())], schema=schema
                )
                begin += len(some)

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), utf8(F.col(text_col)).alias("text")).mapInArrow(tidy("sentencepiece", run), out)


def decode_documents(coded: DataFrame, model: str) -> DataFrame:
    """(doc_id, text) of rows with doc_id and ids; null ids give the empty text."""
    out = "doc_id long, text string"
    schema = arrow_schema(out)

    def run(batches):
        own = codec(model)
        for b in batches:
            texts = [own.decode(np.array(x or [], dtype="<u4").tobytes()) for x in b.column("ids").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), pa.array(texts, pa.string())], schema=schema)

    return coded.select("doc_id", "ids").mapInArrow(tidy("sentencepiece", run), out)


def public_model() -> str:
    from viewmend import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def op3_sentencepiece(spark, sf_dir, model: str | None = None):
    """encode_documents() of every whole text of documents; nulls, ties and the rest as there."""
    coded = encode_documents(table(spark, sf_dir, "documents"), model or public_model())
    return coded.select("doc_id", "n_tokens", "ids_crc32", F.col("same").alias("decodes"))
