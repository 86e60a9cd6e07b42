"""Removal of long repeated strings by a distributed merge sort of suffixes that knows common prefixes.

A string of `length` bytes that occurs twice holds, in both places, the same sampled positions: a position is
sampled if the hash of the k bytes from it is least in some window of length - k + 1 positions, which depends on
those bytes alone. So only sampled suffixes are sorted, about one in 85 for 200 bytes, each as far as `length`
bytes, and with the bytes to its left. From the common prefix to the right and the common part to the left of two
neighbours follows the repeated string around them, and from that which bytes go.
"""

from __future__ import annotations

import hashlib
import struct

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewmend.llm.common import FILTER_BITS, arrow_schema, bound_batches, class_filter, discard, materialise, table
from viewmend.llm.shingles import _BYTES, mix, powers

_SLICE_BYTES = 2 << 20
_PAIRWISE = 96  #: contexts of one anchor up to which pairs are compared directly
_PART_ANCHORS = 40_000  #: sampled places that a task merges, on average


def gram(length: int) -> int:
    return max(4, length * 4 // 25)


def _slide(x: np.ndarray, w: int, best) -> np.ndarray:
    """best (minimum or maximum) of each w neighbours, by doubling."""
    span = 1
    while span * 2 <= w:
        x = best(x[:-span], x[span:])
        span *= 2
    return best(x[: len(x) - (w - span)], x[w - span :]) if w > span else x


def anchors(texts: list[bytes], length: int):
    """(data, begin of each text in it, anchor positions, their hashes, text number of each) for texts of length or more."""
    k = gram(length)
    w = length - k + 1
    data = b"".join(texts)
    sizes = np.array([len(t) for t in texts], dtype=np.int64)
    begin = np.cumsum(sizes) - sizes
    n = len(data)
    power, inverse = powers(n + 1)
    sums = np.zeros(n + 1, dtype=np.uint64)
    np.cumsum(_BYTES[np.frombuffer(data, dtype=np.uint8)] * power[:n], out=sums[1:])
    h = mix((sums[k:] - sums[:-k]) * inverse[: n - k + 1]) >> np.uint64(1)
    most = np.uint64(2**63)
    for b in begin[1:].tolist():  # strings over the border of two texts
        h[b - k + 1 : b] = most
    least = _slide(h, w, np.minimum)
    wide = np.zeros(len(h) + w - 1, dtype=np.uint64)
    wide[w - 1 : w - 1 + len(least)] = least
    at = np.flatnonzero((_slide(wide, w, np.maximum) == h) & (h != most))
    return data, begin, at, h[at].view(np.int64), np.searchsorted(begin, at, side="right") - 1


def _slices(batch, length: int):
    """Texts of at least length bytes, a few MB at a time, with their row keys."""
    some, keys, size = [], [], 0
    for text, key in zip(batch.column("text").to_pylist(), zip(batch.column("doc_id").to_pylist(), batch.column("row").to_pylist(), strict=True), strict=True):
        raw = (text or "").encode("utf-8", "surrogatepass")
        if len(raw) < length:
            continue
        some.append(raw)
        keys.append(key)
        size += len(raw)
        if size >= _SLICE_BYTES:
            yield some, keys
            some, keys, size = [], [], 0
    if some:
        yield some, keys


def _contexts(texts, length, bits):
    """For each anchor that the filter lets through: (hash, right context, left context reversed, text, position)."""
    k = gram(length)
    data, begin, at, hashes, owner = anchors(texts, length)
    cell = hashes % (1 << FILTER_BITS)
    seen = (bits[cell >> 3] >> (7 - (cell & 7)).astype(np.uint8)) & 1
    pick = np.flatnonzero(seen)
    ends = begin + np.array([len(t) for t in texts])
    for p, h, o in zip(at[pick].tolist(), hashes[pick].tolist(), owner[pick].tolist(), strict=True):
        b = int(begin[o])
        yield h, data[p : min(p + length, int(ends[o]))], data[max(b, p - (length - k)) : p][::-1], o, p - b


def context_id(right: bytes, left: bytes) -> tuple[int, int]:
    """128 bits of a context, as two signed integers."""
    return struct.unpack("<qq", hashlib.blake2b(struct.pack("<I", len(right)) + right + left, digest_size=16).digest())


def common(a: bytes, b: bytes, known: int = 0) -> int:
    """Length of the common prefix, given that known bytes agree: the rest is compared as one number."""
    end = min(len(a), len(b))
    if known >= end:
        return end
    differ = int.from_bytes(a[known:end]) ^ int.from_bytes(b[known:end])
    return end - (differ.bit_length() + 7) // 8


def write_run(entries: list[tuple[bytes, bytes, int]]) -> bytes:
    """A sorted run, front-coded: of each right context the length it shares with the one before, and the rest."""
    out, before = [], b""
    for right, left, count in entries:
        shared = common(before, right)
        out.append(struct.pack("<HHHH", shared, len(right) - shared, len(left), min(count, 2)))
        out.append(right[shared:])
        out.append(left)
        before = right
    return b"".join(out)


def read_run(run: bytes):
    """(right, shared with the one before, left, count) one after the other."""
    at, before = 0, b""
    while at < len(run):
        shared, rest, n_left, count = struct.unpack_from("<HHHH", run, at)
        at += 8
        right = before[:shared] + run[at : at + rest]
        left = run[at + rest : at + rest + n_left]
        at += rest + n_left
        yield right, shared, left, count
        before = right


def merge(runs: list):
    """Merge sorted runs with a tree of losers: (right, shared with the one before, left, count) in order.

    A node keeps the loser of its match and what it shares with the winner. All contenders of a match know what
    they share with the string that left the tree last: who shares more is smaller, without a look at the bytes;
    if they share as much, they are compared from there on. So no byte of a known prefix is compared again.
    """
    size = 1
    while size < len(runs):
        size *= 2
    heads: list = [next(r, None) for r in runs] + [None] * (size - len(runs))
    shared = [0] * size  # of each head with the last winner
    losers = [-1] * size

    def play(a: int, b: int) -> tuple[int, int]:
        """(winner, loser); afterwards the loser's shared length is that with the winner."""
        if heads[b] is None:
            return a, b
        if heads[a] is None:
            return b, a
        if shared[a] != shared[b]:
            return (a, b) if shared[a] > shared[b] else (b, a)
        x, y = heads[a][0], heads[b][0]
        at = common(x, y, shared[a])
        if at == len(x) == len(y):  # equal to the right: by the left, so that equal contexts come together
            first = heads[a][2] <= heads[b][2]
        else:
            first = at == len(x) or (at < len(y) and x[at] < y[at])
        if first:
            shared[b] = at
            return a, b
        shared[a] = at
        return b, a

    def build(node: int) -> int:
        if node >= size:
            return node - size
        winner, losers[node] = play(build(2 * node), build(2 * node + 1))
        return winner

    top, first = build(1) if size > 1 else 0, True
    while heads[top] is not None:
        right, _, left, count = heads[top]
        yield right, 0 if first else shared[top], left, count
        first = False
        heads[top] = next(runs[top], None)
        shared[top] = heads[top][1] if heads[top] is not None else 0
        node = (top + size) // 2
        while node:
            top, losers[node] = play(top, losers[node])
            node //= 2


def spans_of_group(group: list[tuple[bytes, int, bytes, int]], length: int) -> list[tuple[int, int]]:
    """For each context of one anchor, how far to the left and right of the anchor bytes go; (0, 0): nothing goes.

    group: (right, shared with the one before, left, count), sorted by right. Two contexts repeat a string if
    what they share to the left and to the right has length bytes together; it is then removed as a whole.
    """
    left_most, right_most = [0] * len(group), [0] * len(group)

    def found(i: int, left: int, right: int) -> None:
        left_most[i], right_most[i] = max(left_most[i], left), max(right_most[i], right)

    for i, (right, _, left, count) in enumerate(group):
        if count > 1 and len(left) + len(right) >= length:
            found(i, len(left), len(right))
    if len(group) <= _PAIRWISE:
        for i in range(len(group)):
            right, _, left, _ = group[i]
            to_right = len(right)
            for j in range(i + 1, len(group)):
                if group[j][1] < to_right:
                    to_right = group[j][1]
                    if to_right + len(left) < length:  # those that follow share less
                        break
                to_left = common(left, group[j][2])
                if to_left + to_right >= length:
                    found(i, to_left, to_right)
                    found(j, to_left, to_right)
    else:
        k = gram(length)
        rights, n = np.array([len(g[0]) for g in group]), len(group)
        shared = np.array([g[1] for g in group])
        by_left = sorted(range(n), key=lambda i: group[i][2])
        lefts = np.array([len(g[2]) for g in group])
        left_shared = np.array([0] + [common(group[a][2], group[b][2]) for a, b in zip(by_left, by_left[1:], strict=False)])
        place = np.empty(n, dtype=np.int64)
        place[by_left] = np.arange(n)
        count = np.array([g[3] for g in group])
        for o in range(length - k + 1):  # strings that begin o bytes left of the anchor
            whole = np.flatnonzero((rights >= length - o) & (lefts >= o))
            if len(whole) < 1:
                continue
            key = np.cumsum(shared < length - o)[whole] * np.int64(n + 1) + np.cumsum(left_shared < o)[place[whole]]
            _, inverse = np.unique(key, return_inverse=True)
            for i in whole[np.bincount(inverse, weights=count[whole])[inverse] > 1].tolist():
                found(i, o, length - o)
    return list(zip(left_most, right_most, strict=True))


def _rows(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    return rows.withColumn("row", F.xxhash64("doc_id", "text"))


def repeated_spans(docs: DataFrame, length: int) -> DataFrame:
    """(doc_id, row, begin, end): byte spans of rows (doc_id, text, row) that a repeated string of length bytes covers.

    A row is told by its id and 64 bits of id and text, a context by 128 bits.
    """
    spark = docs.sparkSession
    rows = docs.select("doc_id", "row", "text")

    sample_schema = arrow_schema("anchor long, n long")

    def sample(batches):
        for b in batches:
            for texts, _ in _slices(b, length):
                values, counts = np.unique(anchors(texts, length)[3], return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(values), pa.array(counts)], schema=sample_schema)

    twice = rows.mapInArrow(sample, "anchor long, n long").groupBy("anchor").agg(F.sum("n").alias("n")).where("n > 1")
    twice = materialise(twice, "anchors")
    shared_bits = spark.sparkContext.broadcast(class_filter(twice, "anchor"))
    n_parts = 16 + (twice.agg(F.sum("n")).first()[0] or 0) // _PART_ANCHORS

    send_runs_schema = arrow_schema("part int, run binary")

    def send_runs(batches):
        for b in batches:
            for texts, _ in _slices(b, length):
                parts: dict[int, dict[tuple[bytes, bytes], int]] = {}
                for h, right, left, _, _ in _contexts(texts, length, shared_bits.value):
                    mine = parts.setdefault(h % n_parts, {})
                    mine[right, left] = mine.get((right, left), 0) + 1
                found = [{"part": p, "run": write_run(sorted((r, le, c) for (r, le), c in x.items()))} for p, x in parts.items()]
                for i in range(0, len(found), 64):
                    yield pa.RecordBatch.from_pylist(found[i : i + 64], send_runs_schema)

    merge_runs_ddl, occurrences_ddl = "context long, context_low long, left int, right int", "context long, context_low long, doc_id long, row long, at int"
    merge_runs_schema = arrow_schema(merge_runs_ddl)

    def merge_runs(key, t):
        k, group, out = gram(length), [], []

        def close():
            for (right, _, left, _), (to_left, to_right) in zip(group, spans_of_group(group, length), strict=True):
                if to_left + to_right:
                    out.append((*context_id(right, left), to_left, to_right))

        last = None
        for right, shared, left, count in merge([read_run(r.as_py()) for r in t.column("run")]):
            if last is not None and shared == len(right) == len(last[0]) and left == last[2]:
                group[-1] = last = (last[0], last[1], left, last[3] + count)
                continue
            if group and shared < k:
                close()
                group = []
            last = (right, shared, left, count)
            group.append(last)
        close()
        columns = list(zip(*out, strict=True)) or [[]] * 4
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(columns, merge_runs_schema, strict=True)], schema=merge_runs_schema)

    runs = rows.mapInArrow(send_runs, "part int, run binary")
    results = runs.groupBy("part").applyInArrow(merge_runs, merge_runs_ddl)

    occurrences_schema = arrow_schema(occurrences_ddl)

    def occurrences(batches):
        for b in batches:
            for texts, keys in _slices(b, length):
                found = [(*context_id(right, left), *keys[o], p) for _, right, left, o, p in _contexts(texts, length, shared_bits.value)]
                columns = list(zip(*found, strict=True)) or [[]] * 5
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, occurrences_schema, strict=True)], schema=occurrences_schema)

    places = rows.mapInArrow(occurrences, occurrences_ddl)
    discard(twice)
    return places.join(materialise(results, "spans"), ["context", "context_low"]).select("doc_id", "row", (F.col("at") - F.col("left")).alias("begin"), (F.col("at") + F.col("right")).alias("end"))


def cut(raw: bytes, begins: list[int], ends: list[int]) -> tuple[bytes, list[tuple[int, int]]]:
    """(what is left of raw, the maximal removed spans)."""
    merged: list[tuple[int, int]] = []
    for b, e in sorted(zip(begins, ends, strict=True)):
        if merged and b <= merged[-1][1]:
            merged[-1] = (merged[-1][0], max(merged[-1][1], e))
        else:
            merged.append((b, e))
    at, kept = 0, []
    for b, e in merged:
        kept.append(raw[at:b])
        at = e
    return b"".join([*kept, raw[at:]]), merged


def remove_repeats(docs: DataFrame, length: int = 200, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, n_bytes, kept (bytes), spans (removed: begin, end).

    A byte goes if a string of length bytes around it also starts anywhere else in the input, the same document
    included; strings never span documents and are judged on the input as it is. Null text is empty. Repeated
    rows are copies of each other like any other texts. Other columns are ignored; an empty table gives no rows.
    What is shuffled: anchor hashes, front-coded contexts of anchors that occur twice, their places, and the texts
    once to meet their spans. Equal contexts are one entry of a run, so a large group of copies sends one context
    per task and place; the join of places with outcomes may be split where a context is frequent.
    """
    bound_batches(docs.sparkSession)
    rows = _rows(docs, id_col, text_col)
    spans = repeated_spans(rows, length).distinct().groupBy("doc_id", "row").agg(F.collect_list("begin").alias("begins"), F.collect_list("end").alias("ends"))
    spans = spans.select(F.col("doc_id").alias("own_id"), F.col("row").alias("own_row"), "begins", "ends")
    out = "doc_id long, n_bytes long, kept binary, spans array<struct<begin: int, end: int>>"
    schema = arrow_schema(out)

    def run(batches):
        for b in batches:
            found = []
            for doc_id, text, begins, ends in zip(*(b.column(c).to_pylist() for c in ("doc_id", "text", "begins", "ends")), strict=True):
                raw = text.encode("utf-8", "surrogatepass")
                kept, merged = cut(raw, begins or [], ends or [])
                found.append({"doc_id": doc_id, "n_bytes": len(raw), "kept": kept, "spans": [{"begin": x, "end": y} for x, y in merged]})
            for i in range(0, len(found), 1000):
                yield pa.RecordBatch.from_pylist(found[i : i + 1000], schema)

    mine = (F.col("row") == F.col("own_row")) & F.col("doc_id").eqNullSafe(F.col("own_id"))
    return rows.join(spans, mine, "left").select("doc_id", "text", "begins", "ends").mapInArrow(run, out)


def op9_suffix_dedup(spark, sf_dir):
    """remove_repeats() of 200 bytes over every whole text of documents; nulls, ties and the rest as there."""
    found = remove_repeats(table(spark, sf_dir, "documents"))
    return found.select("doc_id", "n_bytes", (F.col("n_bytes") - F.octet_length("kept")).cast("long").alias("n_removed"), F.size("spans").cast("long").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))
