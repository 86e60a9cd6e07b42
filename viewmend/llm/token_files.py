"""Token ids as binary packs with a minimal perfect hash index for keyed access."""

from __future__ import annotations

import os
import re
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from viewmend.llm.common import arrow_schema, new_path, table

PACK_IDS = 1 << 20  #: ids after which a pack is closed
END_ID = 0
_SLICE_BYTES = 6 << 20  #: text that is encoded at once
_CACHED = 400_000  #: entries of each of two generations of the chunk cache
_AT_ONCE = 20_000  #: new chunks that go through the tokenizer as one text
#: Blanks that the tokenizer knows beside the six ASCII ones (and ASCII separators that only Python takes for blanks).
_OTHER_BLANKS = re.compile("[\x1c-\x1f\x85\xa0  -     　]")
_BLANKS = "\t\n\x0b\x0c\r "
_ENDS = ".,"  #: pieces of their own between one of _PLAIN and a blank
_PLAIN = frozenset("abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789")
_BLANK_BYTE = np.zeros(256, dtype=bool)
_BLANK_BYTE[[9, 10, 11, 12, 13, 32]] = True


def _byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in a byte-level vocabulary: itself if printable, else from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {b: chr(b) for b in plain} | {b: chr(256 + i) for i, b in enumerate(rest)}


class Encoder:
    """Encodes batches of texts with a byte-level tokenizer file.

    A text's encoding is that of its chunks (a run of blanks and the word after it), since no token crosses from
    a word into a blank. So each distinct chunk of a batch is encoded once, and ids are gathered by number. Two
    generations of a bounded cache carry chunks over to later batches. A full stop or comma after a plain word is a
    piece of its own, so the word is encoded without it. New chunks are encoded as one text; the bytes
    that each id stands for tell where a chunk's ids end. Texts with blanks that are not ASCII, and
    those with the string of an added token, which the tokenizer takes for that token, go through it whole.
    """

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        from viewmend import _tokenizer_assets
        import regex
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.added = [t.content for t in self.whole.get_added_tokens_decoder().values()]
        self.model = self.whole.model
        self.pieces = regex.compile(_tokenizer_assets.PATTERN).findall
        self.letters = {chr(b): c for b, c in _byte_letters().items()}
        self.letters = str.maketrans(self.letters)
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        vocabulary = self.whole.get_vocab()
        self.n_bytes = np.zeros(max(vocabulary.values()) + 1, dtype=np.int64)
        self.n_bytes[list(vocabulary.values())] = [len(token) for token in vocabulary]  # a letter a byte
        self.width = np.uint16 if self.whole.get_vocab_size() <= 1 << 16 else np.uint32
        self.ends = {x: self._chunk(x) for x in _ENDS}

    def _chunk(self, chunk: str) -> bytes:
        tokens = [t.id for piece in self.pieces(chunk) for t in self.model.tokenize(piece.encode().decode("latin1").translate(self.letters))]
        return np.array(tokens, dtype=self.width).tobytes()

    def _joined(self, chunks: list[str]) -> list[bytes]:
        """The ids of chunks that begin with a blank and end with a word, which neighbours leave as they are."""
        ids = np.array(self.whole.encode_batch_fast(["".join(chunks)], add_special_tokens=False)[0].ids, dtype=self.width)
        ends, upto = np.cumsum([len(c.encode()) for c in chunks]), np.cumsum(self.n_bytes[ids])
        last = np.searchsorted(upto, ends)
        if not len(upto) or last[-1] >= len(upto) or not np.array_equal(upto[last], ends):
            return [*map(self._chunk, chunks)]
        raw, unit = ids.tobytes(), np.dtype(self.width).itemsize
        cuts = ((last + 1) * unit).tolist()
        return [raw[i:j] for i, j in zip([0, *cuts[:-1]], cuts, strict=True)]

    def _new(self, chunks: list[str]) -> dict[str, bytes]:
        """The ids of distinct chunks that no cache has, and of those without their ends."""
        out: dict[str, bytes] = {}
        cut, alone = [], {}
        for chunk in chunks:
            if chunk[0] not in _BLANKS or chunk[-1] in _BLANKS:
                out[chunk] = self._chunk(chunk)
            elif chunk[-1] in _ENDS and chunk[-2] in _PLAIN:
                cut.append(chunk)
                alone[chunk[:-1]] = None
            else:
                alone[chunk] = None
        young, old = self.young.get, self.old.get
        known = {c: x for c in [c[:-1] for c in cut] if (x := young(c) or old(c)) is not None}
        rest = [c for c in alone if c not in known]
        if rest:
            out.update(zip(rest, self._joined(rest), strict=True))
        out |= known
        out |= {c: out[c[:-1]] + self.ends[c[-1]] for c in cut}
        return out

    def _chunks(self, chunks: list[str]) -> list[bytes]:
        """The ids of distinct chunks."""
        ids = [*map(self.young.get, chunks)]
        missed = [i for i, x in enumerate(ids) if x is None]
        for begin in range(0, len(missed), _AT_ONCE):
            part = missed[begin : begin + _AT_ONCE]
            words = [chunks[i] for i in part]
            found = dict(zip(words, map(self.old.get, words), strict=True))
            found |= self._new([w for w, x in found.items() if x is None])
            for i, w in zip(part, words, strict=True):
                ids[i] = found[w]
            if len(self.young) >= _CACHED:
                self.old, self.young = self.young, {}
            self.young |= found
        return ids

    def encode(self, texts: list[str]) -> list[bytes]:
        """The ids of each text as little-endian integers of self.width."""
        out: list[bytes] = [b""] * len(texts)
        some, size = [], 0
        for i, text in enumerate(texts):
            if _OTHER_BLANKS.search(text) or any(t in text for t in self.added):
                out[i] = np.array(self.whole.encode(text, add_special_tokens=False).ids, dtype=self.width).tobytes()
                continue
            some.append(i)
            size += len(text)
            if size >= _SLICE_BYTES:
                self._slice(texts, some, out)
                some, size = [], 0
        if some:
            self._slice(texts, some, out)
        return out

    def _slice(self, texts: list[str], some: list[int], out: list[bytes]) -> None:
        raw = [texts[i].encode() for i in some]
        ends = np.cumsum([len(x) for x in raw])
        data = b"".join(raw)
        if not data:
            return
        blank = _BLANK_BYTE[np.frombuffer(data, dtype=np.uint8)]
        cut = np.zeros(len(data) + 1, dtype=bool)
        cut[1:-1] = blank[1:] & ~blank[:-1]
        cut[0] = cut[-1] = True
        cut[ends] = True
        at = np.flatnonzero(cut).astype(np.int32)
        chunks = pa.StringArray.from_buffers(len(at) - 1, pa.py_buffer(at), pa.py_buffer(data)).dictionary_encode()
        found = pa.array(self._chunks(chunks.dictionary.to_pylist()), pa.large_binary()).take(chunks.indices)
        upto = np.frombuffer(found.buffers()[1], dtype=np.int64)[: len(at)]
        flat = memoryview(found.buffers()[2])
        text_end = upto[np.searchsorted(at, ends, side="left")]
        begin = 0
        for i, end in zip(some, text_end.tolist(), strict=True):
            out[i] = flat[begin:end].tobytes()
            begin = end


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One encoder per worker and file."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


# --- minimal perfect hashing ---------------------------------------------------------------------------------


def _mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser; the constants are the usual ones of a multiply-and-shift generator."""
    x = x + np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _slots(hashes: np.ndarray, pilots: np.ndarray, n: int) -> np.ndarray:
    return (_mix(hashes ^ (pilots.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))) % np.uint64(n)).astype(np.int64)


def _bucket(hashes: np.ndarray, n: int) -> np.ndarray:
    return ((hashes >> np.uint64(32)) % np.uint64(-(-n // 4))).astype(np.int64)


def build_index(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(pilots per bucket, slot of each key) for distinct 64-bit keys; the slots are 0..n-1.

    Buckets of about four keys are placed from the largest on; each takes the first pilot under which all its
    keys fall into free slots.
    """
    n = len(keys)
    if n == 0:
        return np.zeros(0, dtype=np.uint32), np.zeros(0, dtype=np.int64)
    hashes = _mix(keys.astype(np.int64).view(np.uint64))
    bucket = _bucket(hashes, n)
    order = np.argsort(bucket, kind="stable")
    sizes = np.bincount(bucket, minlength=-(-n // 4))
    ends = np.cumsum(sizes)
    pilots, slots, free = np.zeros(len(sizes), dtype=np.uint32), np.zeros(n, dtype=np.int64), np.ones(n, dtype=bool)
    tries = np.arange(128, dtype=np.uint64)
    for b in np.argsort(-sizes, kind="stable"):
        if sizes[b] == 0:
            break
        mine = order[ends[b] - sizes[b] : ends[b]]
        first = 0
        while True:
            where = _slots(hashes[mine][None, :], tries[:, None] + np.uint64(first), n)
            good = free[where].all(axis=1)
            if sizes[b] > 1 and good.any():
                s = np.sort(where, axis=1)
                good &= (s[:, 1:] != s[:, :-1]).all(axis=1)
            if good.any():
                k = int(np.argmax(good))
                pilots[b], slots[mine] = first + k, where[k]
                free[where[k]] = False
                break
            first += len(tries)
    return pilots, slots


def find(keys: np.ndarray, pilots: np.ndarray, prints: np.ndarray) -> np.ndarray:
    """The slot of each key, or -1 if the fingerprint stored there is another key's."""
    n = len(prints)
    if n == 0:
        return np.full(len(keys), -1, dtype=np.int64)
    hashes = _mix(keys.astype(np.int64).view(np.uint64))
    slots = _slots(hashes, pilots[_bucket(hashes, n)], n)
    return np.where(prints[slots] == fingerprint(hashes), slots, -1)


def fingerprint(hashes: np.ndarray) -> np.ndarray:
    return (_mix(hashes ^ np.uint64(0xA5A5A5A5A5A5A5A5)) >> np.uint64(32)).astype(np.uint32)


# --- packs ---------------------------------------------------------------------------------------------------

#: ids: raw little-endian ids of the pack's documents one after the other, width bytes each. ends: each document's
#: end in ids, 64 bits. doc_ids: 64 bits each; the first n_null documents have none. pilots, prints (32 bits) and
#: slots (32 bits: number of the key's first document, and how many it has) are the index.
PACK_SCHEMA = (
    "part int, pack int, first_id long, last_id long, n_docs int, n_null int, n_ids long, part_start long, width int, "
    "ids binary, ends binary, doc_ids binary, pilots binary, prints binary, slots binary"
)


def _pack(part: int, pack: int, keys: list, ids: list[bytes], part_start: int, width: int) -> dict:
    ends = np.cumsum([len(x) for x in ids]) // width
    n_null = sum(k is None for k in keys)
    own = np.array(keys[n_null:], dtype=np.int64)
    distinct, first, count = np.unique(own, return_index=True, return_counts=True)
    pilots, slot = build_index(distinct)
    prints, slots = np.zeros(len(distinct), dtype=np.uint32), np.zeros((len(distinct), 2), dtype=np.uint32)
    if len(distinct):
        prints[slot] = fingerprint(_mix(distinct.view(np.uint64)))
        slots[slot] = np.stack([first + n_null, count], axis=1)
    return {
        "part": part, "pack": pack, "first_id": int(own[0]) if len(own) else None, "last_id": int(own[-1]) if len(own) else None, "n_docs": len(keys), "n_null": n_null, "n_ids": int(ends[-1]),
        "part_start": part_start, "width": width, "ids": b"".join(ids), "ends": ends.astype("<u8").tobytes(), "doc_ids": own.astype("<i8").tobytes(),
        "pilots": pilots.astype("<u4").tobytes(), "prints": prints.astype("<u4").tobytes(), "slots": slots.astype("<u4").tobytes(),
    }


def write_tokens(docs: DataFrame, path: str, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", pack_ids: int = PACK_IDS) -> None:
    """Encode every whole text and write packs to path, in ascending order of id (null first).

    Documents are dealt by range of (id, text digest) and sorted, so many rows of one id spread too. Each task
    streams its documents into packs of about pack_ids ids, with at least one document. Spark's writer commits a
    task's file once, so a lost executor leaves no half a shard. Null text is the empty text (the end id alone).
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    ordered = rows.withColumn("_h", F.xxhash64("text")).repartitionByRange("doc_id", "_h").sortWithinPartitions("doc_id", "_h")
    schema = arrow_schema(PACK_SCHEMA)

    def packs(batches):
        coder = encoder(tokenizer)
        unit = np.dtype(coder.width).itemsize
        end = np.array([END_ID], dtype=coder.width).tobytes()
        part, n, start, size, keys, ids = TaskContext.get().partitionId(), 0, 0, 0, [], []
        for batch in batches:
            if not batch.num_rows:
                continue
            found = coder.encode(batch.column("text").to_pylist())
            for key, x in zip(batch.column("doc_id").to_pylist(), found, strict=True):
                keys.append(key)
                ids.append(x + end)
                size += len(x) // unit + 1
                if size >= pack_ids:
                    yield pa.RecordBatch.from_pylist([_pack(part, n, keys, ids, start, unit)], schema)
                    n, start, size, keys, ids = n + 1, start + size, 0, [], []
        if keys:
            yield pa.RecordBatch.from_pylist([_pack(part, n, keys, ids, start, unit)], schema)

    ordered.select("doc_id", "text").mapInArrow(packs, PACK_SCHEMA).write.option("compression", "zstd").parquet(path)


def _array(value: bytes, kind: str) -> np.ndarray:
    return np.frombuffer(value, dtype=kind)


def _documents(row: dict) -> tuple[list, np.ndarray, np.ndarray]:
    """(ids, starts, ends) of a pack's documents, each found through the index."""
    ends = _array(row["ends"], "<u8").astype(np.int64)
    own = _array(row["doc_ids"], "<i8")
    distinct = np.unique(own)
    slot = find(distinct, _array(row["pilots"], "<u4"), _array(row["prints"], "<u4"))
    if len(slot) and slot.min() < 0:
        raise ValueError("a pack's index doesn't find a key of the pack")
    at = _array(row["slots"], "<u4").reshape(-1, 2).astype(np.int64)[slot] if len(slot) else np.zeros((0, 2), dtype=np.int64)
    numbers = np.concatenate([np.arange(row["n_null"]), *[np.arange(a, a + n) for a, n in at]]).astype(np.int64)
    keys = [None] * row["n_null"] + np.repeat(distinct, at[:, 1]).tolist()
    starts = np.concatenate([[0], ends[:-1]]) if len(ends) else ends
    return keys, starts[numbers], ends[numbers]


def read_tokens(spark: SparkSession, path: str) -> DataFrame:
    """One row per document of the packs: doc_id, start, n_tokens, ids_crc32 (of the ids as 32-bit integers).

    The starts of parts are sums over one row per part; everything else stays within a pack. Documents of null or
    empty text have the end id alone, repeated rows a row each, in pack order; no packs give no rows.
    """
    packs = spark.read.parquet(path)
    parts = packs.groupBy("part").agg(F.sum("n_ids").alias("n"))
    parts = parts.select("part", F.expr("coalesce(sum(n) over (order by part rows between unbounded preceding and 1 preceding), 0)").alias("before"))
    out_schema = "doc_id long, start long, n_tokens long, ids_crc32 long"
    schema = arrow_schema(out_schema)

    def unpack(batches):
        for batch in batches:
            for row in batch.to_pylist():
                keys, starts, ends = _documents(row)
                ids = _array(row["ids"], f"<u{row['width']}")
                base = row["before"] + row["part_start"]
                crc = [zlib.crc32(ids[a:b].astype("<u4").tobytes()) for a, b in zip(starts.tolist(), ends.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(starts + base), pa.array(ends - starts), pa.array(crc, pa.int64())], schema=schema)

    return packs.join(F.broadcast(parts), "part").mapInArrow(unpack, out_schema)


def lookup(spark: SparkSession, path: str, keys: list[int]) -> DataFrame:
    """(doc_id, ids) of the given keys: packs whose range can hold one are opened, and each key costs one probe.

    A key that several documents have gives a row for each, a key of none gives none; documents without an id are
    not found by key. No keys or no packs give no rows.
    """
    if not keys:
        return spark.createDataFrame([], "doc_id long, ids array<long>")
    lo, hi = min(keys), max(keys)
    packs = spark.read.parquet(path).where((F.col("first_id") <= hi) & (F.col("last_id") >= lo))
    out_schema = "doc_id long, ids array<long>"
    schema = arrow_schema(out_schema)
    wanted = np.array(sorted(set(keys)), dtype=np.int64)

    def probe(batches):
        for batch in batches:
            for row in batch.to_pylist():
                slot = find(wanted, _array(row["pilots"], "<u4"), _array(row["prints"], "<u4"))
                ids, ends = _array(row["ids"], f"<u{row['width']}"), _array(row["ends"], "<u8").astype(np.int64)
                slots, own = _array(row["slots"], "<u4").reshape(-1, 2).astype(np.int64), _array(row["doc_ids"], "<i8")
                rows = []
                for key, s in zip(wanted.tolist(), slot.tolist(), strict=True):
                    if s < 0 or own[slots[s, 0] - row["n_null"]] != key:  # a fingerprint of 32 bits may be another key's
                        continue
                    for i in range(slots[s, 0], slots[s, 0] + slots[s, 1]):
                        rows.append({"doc_id": key, "ids": ids[ends[i - 1] if i else 0 : ends[i]].tolist()})
                yield pa.RecordBatch.from_pylist(rows, schema)

    return packs.select("first_id", "last_id", "n_null", "width", "ids", "ends", "doc_ids", "pilots", "prints", "slots").mapInArrow(probe, out_schema)


def op4_token_files(spark, sf_dir, tokenizer: str | None = None):
    """read_tokens() of the packs that write_tokens() made of every document; nulls, ties and the rest as there."""
    if tokenizer is None:
        from viewmend import _tokenizer_assets

        tokenizer = _tokenizer_assets.path("byte_bpe_50k.json")
    path = new_path(spark, "tokens")
    write_tokens(table(spark, sf_dir, "documents"), path, tokenizer)
    return read_tokens(spark, path)
