"""N-gram Jaccard self-join: size-aware, with subsets for small sets and inverted lists for large ones."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewmend.llm.common import FILTER_BITS, arrow_schema, class_filter, connected_components, discard, materialise, slices, table, tidy
from viewmend.llm.shingles import mix, set_print, shingle_sets

_COUNT_BITS = 20  #: counters of the frequency sketch that orders shingles: 4 MB, at any size of input
_LIST_ALL = 48  #: lists up to this length are compared pair by pair at once
_LARGEST_BOUNDARY = 64
_SLICE_BYTES = 1 << 20  #: text whose sets a task holds at once
_FEW = 200_000  #: nodes that are broadcast, 8 bytes each
_FOLDED = 128  #: bytes of the shortest sketch, and of those that go with the members of long lists
_PAIRS = 500  #: pairs of sets that a task holds as Python objects


def overlap_needed(n: int, m: int, num: int, den: int) -> int:
    """The least intersection at which sets of sizes n and m have num/den of their union in common."""
    return -(-num * (n + m) // (num + den))


def prefix_length(n: int, num: int, den: int) -> int:
    return n - -(-num * n // den) + 1


def partner_sizes(n: int, num: int, den: int) -> range:
    return range(-(-num * n // den), den * n // num + 1)


def subset_plan(n: int, boundary: int, num: int, den: int) -> list[tuple[int, int, int]]:
    """(smaller size, larger size, subset size) for each size up to the boundary that a set of size n can link to."""
    plan = []
    for m in partner_sizes(n, num, den):
        lo, hi = min(n, m), max(n, m)
        if m >= 1 and hi <= boundary and not (lo == hi and overlap_needed(n, n, num, den) == n):  # else equal sets only
            plan.append((lo, hi, overlap_needed(n, m, num, den)))
    return plan


def prefix_list_length(counts: np.ndarray, num: int, den: int) -> float:
    """How many other sets a list of a prefix holds on average, by the sketch of frequencies.

    A prefix has the rarest shingles of a set, so the lists that count are those of the lowest frequencies that
    make up a prefix's share of all occurrences; what a class holds by chance is taken off.
    """
    low = np.sort(counts).astype(np.float64)
    low = low[: np.searchsorted(np.cumsum(low), counts.sum() * (1 - num / den)) + 1]
    mass = low.sum()
    return max(0.0, float((low * low).sum() / mass) - float(counts.sum()) / len(counts) - 1) if mass else 0.0


def choose_boundary(list_length: float, num: int, den: int) -> int:
    """The largest size up to which enumerating subsets costs no more than scanning the lists of the prefix.

    A set of size n has prefix_length(n) lists of list_length other sets on average; or it sends the subsets of
    its plan, each of which is nearly never another set's.
    """
    boundary = 0
    for n in range(1, _LARGEST_BOUNDARY + 1):
        subsets = sum(comb(n, c) for _, _, c in subset_plan(n, _LARGEST_BOUNDARY, num, den))
        if subsets > prefix_length(n, num, den) * (1 + list_length):
            break
        boundary = n
    return boundary


def sketch(hashes: np.ndarray) -> bytes | None:
    """The size of a set (32 bits), and of each class of hashes whether an odd number of its shingles falls into it, a bit each.

    A power of two of classes, 2 to 4 for a shingle, 1024 at least. None of an empty set. Classes of a longer sketch fold
    into those of a shorter one.
    """
    if not len(hashes):
        return None
    classes = 8 * max(_FOLDED, 1 << (len(hashes) // 4).bit_length())
    odd = np.bincount((hashes >> np.uint64(7)).astype(np.int64) & (classes - 1), minlength=classes) & 1
    return len(hashes).to_bytes(4, "little") + np.packbits(odd.astype(np.uint8)).tobytes()


def fold(bits: bytes, size: int) -> np.ndarray:
    """The bits of a sketch (without its set's size) as size bytes."""
    return np.bitwise_xor.reduce(np.frombuffer(bits, dtype=np.uint8).reshape(-1, size), axis=0)


def overlap_at_most(x: bytes | None, y: bytes | None) -> float:
    """What two sets can have in common at most, by their sketches: each class that differs holds a shingle that only one of them has."""
    if x is None or y is None:
        return np.inf
    n, m, size = int.from_bytes(x[:4], "little"), int.from_bytes(y[:4], "little"), min(len(x), len(y)) - 4
    return min(n, m, (n + m - int(np.bitwise_count(fold(x[4:], size) ^ fold(y[4:], size)).sum())) / 2)


_SCANNED = "doc_id long, mark long, n_shingles long, node long, second long, sketch binary, block int, counts binary"


def _sliced(batches):
    """The batches in slices of a few MB of text."""
    for b in batches:
        for begin, n in slices(b.column("text"), _SLICE_BYTES):
            yield b.slice(begin, n)


@dataclass(frozen=True)
class Names:
    """The number of a set: bits of its first fingerprint, unless another set has them; renamed has those. Fewer bits clash more."""

    renamed: dict[tuple[int, int], int]
    bits: int = 64

    def prints(self, hashes: np.ndarray) -> tuple[int, int]:
        first, second = set_print(hashes)
        return first >> (64 - self.bits), second

    def node(self, hashes: np.ndarray) -> int:
        prints = self.prints(hashes)
        return self.renamed.get(prints, prints[0]) if self.renamed else prints[0]


def _scanned(docs: DataFrame, n: int, names: Names) -> DataFrame:
    """One pass over doc_id, mark, text: a row per document (doc_id, mark, n_shingles, its set's fingerprints and sketch) and,

    with block set, how many documents of a task hold shingles of each of 2**20 hash classes, in blocks.
    """
    block = 1 << 14
    schema = arrow_schema(_SCANNED)

    def run(batches):
        counts = np.zeros(1 << _COUNT_BITS, dtype=np.int64)
        for b in _sliced(batches):
            sets = shingle_sets(b.column("text").to_pylist(), n)
            counts += np.bincount((np.concatenate(sets) >> np.uint64(64 - _COUNT_BITS)).astype(np.int64), minlength=len(counts))
            prints = np.array([names.prints(s) for s in sets], dtype=np.int64).reshape(-1, 2)
            size, none = pa.array([len(s) for s in sets], pa.int64()), len(sets)
            yield pa.RecordBatch.from_arrays([b.column("doc_id").cast(pa.int64()), b.column("mark"), size, pa.array(prints[:, 0]), pa.array(prints[:, 1]), pa.array(map(sketch, sets), pa.binary()), pa.nulls(none, pa.int32()), pa.nulls(none, pa.binary())], schema=schema)
        for i in range(len(counts) // block):
            part = counts[i * block : (i + 1) * block]
            if part.any():
                yield pa.RecordBatch.from_pylist([{"block": i, "counts": part.astype("<i8").tobytes()}], schema)

    return docs.mapInArrow(tidy("jaccard_join", run), _SCANNED)


def _frequencies(scanned: DataFrame) -> np.ndarray:
    out = "block int, counts binary"
    schema = arrow_schema(out)

    def add(key, t):
        total = sum(np.frombuffer(x.as_py(), dtype="<i8") for x in t.column("counts"))
        return pa.Table.from_pylist([{"block": key[0].as_py(), "counts": total.tobytes()}], schema)

    found = scanned.where("block is not null").select("block", "counts").groupBy("block").applyInArrow(add, out).collect()  # 64 rows at most
    counts = np.zeros(1 << _COUNT_BITS, dtype=np.int64)
    for r in found:
        part = np.frombuffer(r["counts"], dtype="<i8")
        counts[r["block"] * len(part) : (r["block"] + 1) * len(part)] = part
    return counts


def _renamed(profiles: DataFrame) -> dict[tuple[int, int], int]:
    """Other numbers for sets whose first fingerprint is another set's too.

    A set's node is its first fingerprint, unless the second tells that sets of several kinds have it; each of
    those gets a number that no set has. Of n sets about n * n / 2**65 are concerned, none below 10**9 as a rule.
    """
    kinds = profiles.groupBy("node").agg(F.min("second").alias("low"), F.max("second").alias("high")).where("low <> high").select("node")
    clashing = [(r["node"], r["second"]) for r in profiles.join(F.broadcast(kinds), "node").select("node", "second").distinct().collect()]
    out, left, turn = {}, sorted(clashing), 0
    while left:
        turn += 1
        tried = {pair: int(mix(np.array([pair[1], turn], dtype=np.int64).view(np.uint64))[0].view(np.int64)) ^ (turn << 20) for pair in left}
        once = {v for v in tried.values() if list(tried.values()).count(v) == 1} - set(out.values())
        asked = profiles.sparkSession.createDataFrame([(v,) for v in once], "node long")
        taken = {r["node"] for r in profiles.join(F.broadcast(asked), "node", "left_semi").select("node").distinct().collect()}
        out |= {pair: v for pair, v in tried.items() if v in once - taken}
        left = [pair for pair in left if pair not in out]
    return out


def _subset_keys(s: np.ndarray, boundary: int, num: int, den: int) -> np.ndarray:
    """A hash of each fixed-size subset of a small set, with the sizes it stands for."""
    keys = []
    for lo, hi, c in subset_plan(len(s), boundary, num, den):
        salt = mix(np.array([lo * 1000 + hi], dtype=np.uint64))[0]
        scattered = mix(s + salt)
        total = scattered.sum(dtype=np.uint64)
        gone = len(s) - c
        drops = np.array(list(combinations(range(len(s)), gone)), dtype=np.int64).reshape(comb(len(s), gone), gone)
        keys.append(mix(total - scattered[drops].sum(axis=1, dtype=np.uint64) + salt) | np.uint64(1))
    return np.concatenate(keys) if keys else np.zeros(0, dtype=np.uint64)


def _entries(docs: DataFrame, n: int, num: int, den: int, order: np.ndarray, boundary: int, names: Names) -> DataFrame:
    """List entries (key, node, size, place) of every distinct set of a task.

    Sets above the boundary, and those that can link to one, enter the lists of their prefix: the shingles that
    are rarest by the sketch. Sets up to the boundary enter the lists of their subsets.
    """
    out = "key long, node long, size int, place int"
    schema = arrow_schema(out)
    rank = docs.sparkSession.sparkContext.broadcast(order.astype(np.uint32))

    def run(batches):
        seen: set[int] = set()
        ranks = rank.value
        for b in _sliced(batches):
            keys, nodes, sizes, places = [], [], [], []
            for s in shingle_sets(b.column("text").to_pylist(), n):
                if not len(s):
                    continue
                node = names.node(s)
                if node in seen:
                    continue
                seen.add(node)
                size = len(s)
                parts, at = [], []
                if size <= boundary:
                    sub = _subset_keys(s, boundary, num, den)
                    parts.append(sub)
                    at.append(np.zeros(len(sub), dtype=np.int32))
                if partner_sizes(size, num, den)[-1] > boundary:
                    p = prefix_length(size, num, den)
                    freq = ranks[(s >> np.uint64(64 - _COUNT_BITS)).astype(np.int64)]
                    if p < size:
                        low = np.flatnonzero(freq <= np.partition(freq, p - 1)[p - 1])
                    else:
                        low = np.arange(size)
                    low = low[np.lexsort((s[low], freq[low]))][:p]
                    parts.append(s[low] & ~np.uint64(1))
                    at.append(np.arange(len(low), dtype=np.int32))
                for k, a in zip(parts, at, strict=True):
                    keys.append(k)
                    places.append(a)
                    nodes.append(np.full(len(k), node, dtype=np.int64))
                    sizes.append(np.full(len(k), size, dtype=np.int32))
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in ([k.view(np.int64) for k in keys], nodes, sizes, places)], schema=schema)

    return docs.select("text").mapInArrow(tidy("jaccard_join", run), out)


_FOUND = "key long, a long, b long, size int, place int, team long"


def _scan(entries: DataFrame, num: int, den: int, leaders: int) -> DataFrame:
    """Compare the members of each list. entries: key, node, size, place, team (the component so far).

    A short list is compared pair by pair. In a long one the first few members lead: each is compared with all
    others, and the rest stay for another round unless they are all of one team. Pairs of one team, and pairs
    that sizes and places rule out, are left out, as are those that sketches rule out (bits of _FOLDED bytes, which
    entries have from the second round on). Rows with b are pairs; rows without are members that stay.
    Lists come sorted, so a task holds one short list, or the leaders of a long one, at a time.
    """
    schema = arrow_schema(_FOUND)
    columns = ["key", "node", "size", "place", "team"]
    sketched = "sketch" in entries.columns

    def close(x, y):
        """Whether the pair can reach the overlap, if this is the first shingle that both prefixes have."""
        n, m = x["size"].astype(np.int64), y["size"].astype(np.int64)
        need = -(-num * (n + m) // (num + den))
        return (1 + np.minimum(n - 1 - x["place"], m - 1 - y["place"]) >= need) & (x["team"] != y["team"]) & (x["node"] != y["node"])

    def pairs(x, y):
        ok = np.flatnonzero(close(x, y))
        if sketched:
            n, m = x["size"][ok].astype(np.int64), y["size"][ok].astype(np.int64)
            apart = np.bitwise_count(x["sketch"][ok] ^ y["sketch"][ok]).sum(axis=1, dtype=np.int64)
            ok = ok[n + m - apart >= 2 * -(-num * (n + m) // (num + den))]
        a, b = x["node"][ok], y["node"][ok]
        lo, hi = np.minimum(a, b), np.maximum(a, b)
        u = np.unique(np.stack([lo, hi], axis=1), axis=0)
        k = len(u)
        if k:
            yield pa.RecordBatch.from_arrays([pa.nulls(k, pa.int64()), pa.array(u[:, 0]), pa.array(u[:, 1]), pa.nulls(k, pa.int32()), pa.nulls(k, pa.int32()), pa.nulls(k, pa.int64())], schema=schema)

    def stay(x):
        k = len(x["key"])
        if k:
            yield pa.RecordBatch.from_arrays([pa.array(x["key"]), pa.array(x["node"]), pa.nulls(k, pa.int64()), pa.array(x["size"]), pa.array(x["place"]), pa.array(x["team"])], schema=schema)

    def take(x, i):
        return {c: v[i] for c, v in x.items()}

    def join(x, y):
        return y if x is None else {c: np.concatenate([x[c], y[c]]) for c in y}

    def short(x):
        """All pairs of each list of x; every list is whole and short."""
        d = 1
        while d < len(x["key"]):
            i = np.flatnonzero(x["key"][d:] == x["key"][:-d])
            if not len(i):
                break
            yield from pairs(take(x, i), take(x, i + d))
            d += 1

    def long_part(x, lead):
        for j in range(len(lead["key"])):
            one = {c: np.repeat(v[j : j + 1], len(x["key"]), axis=0) for c, v in lead.items()}
            yield from pairs(one, x)

    def run(batches):
        carry, lead, open_key = None, None, None
        for b in batches:
            read = {c: b.column(c).to_numpy(zero_copy_only=False) for c in columns}
            if sketched:
                read["sketch"] = np.frombuffer(b"".join(b.column("sketch").to_pylist()), dtype="<u8").reshape(-1, _FOLDED // 8)
            x = join(carry, read)
            carry = None
            if not len(x["key"]):
                continue
            new = np.ones(len(x["key"]), dtype=bool)
            new[1:] = (x["key"][1:] != x["key"][:-1]) | (x["node"][1:] != x["node"][:-1])
            x = take(x, new)  # a set that several tasks sent
            if lead is not None:  # the long list that is open goes on
                mine = x["key"] == open_key
                part, x = take(x, mine), take(x, ~mine)
                yield from long_part(part, lead)
                yield from stay(part)
                if not len(x["key"]):
                    continue
                lead = None
            first = np.flatnonzero(np.concatenate([[True], x["key"][1:] != x["key"][:-1]]))
            length = np.diff(np.append(first, len(x["key"])))
            each = np.repeat(length, length)
            last = np.arange(len(x["key"])) >= first[-1]
            yield from short(take(x, (each > 1) & (each <= _LIST_ALL) & ~last))
            for f, n in zip(first[:-1][length[:-1] > _LIST_ALL], length[:-1][length[:-1] > _LIST_ALL], strict=True):
                whole = take(x, slice(f, f + n))
                if len(np.unique(whole["team"])) > 1:
                    yield from long_part(whole, take(whole, slice(0, leaders)))
                    yield from stay(take(whole, slice(leaders, None)))
            carry = take(x, last)
            if length[-1] > max(_LIST_ALL, leaders):
                lead, open_key = take(carry, slice(0, leaders)), carry["key"][0]
                yield from long_part(carry, lead)
                yield from stay(take(carry, slice(leaders, None)))
                carry = None
        if carry is not None:
            yield from short(carry)

    return entries.select(*columns, *["sketch"] * sketched).repartition("key").sortWithinPartitions("key", "node").mapInArrow(tidy("jaccard_join", run), _FOUND)


def _has(bits: np.ndarray, nodes: np.ndarray) -> np.ndarray:
    cells = nodes % (1 << FILTER_BITS)
    return (bits[cells >> 3] >> (7 - (cells & 7)).astype(np.uint8) & 1).astype(bool)


def _sets(docs: DataFrame, n: int, wanted: DataFrame, names: Names) -> DataFrame:
    """(node, hashes) of the wanted sets, once each, and of a few others that the filter lets through."""
    chosen = docs.sparkSession.sparkContext.broadcast(class_filter(wanted))
    out = "node long, hashes binary"
    schema = arrow_schema(out)

    def run(batches):
        seen: set[int] = set()
        for b in _sliced(batches):
            sets = [s for s in shingle_sets(b.column("text").to_pylist(), n) if len(s)]
            nodes = np.array([names.node(s) for s in sets], dtype=np.int64)
            rows = []
            for i in np.flatnonzero(_has(chosen.value, nodes)).tolist():
                if int(nodes[i]) not in seen:
                    seen.add(int(nodes[i]))
                    rows.append({"node": int(nodes[i]), "hashes": sets[i].astype("<u8").tobytes()})
            for i in range(0, len(rows), 500):
                yield pa.RecordBatch.from_pylist(rows[i : i + 500], schema)

    return docs.select("text").mapInArrow(tidy("jaccard_join", run), out).dropDuplicates(["node"])


def _only(rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """The rows whose node is wanted, and perhaps a few others: what a join with few nodes has to move.

    Up to _FEW nodes are broadcast, which is counted first; beyond, a filter of fixed size is.
    """
    nodes = wanted.distinct()
    if nodes.count() <= _FEW:
        return rows.join(F.broadcast(nodes), "node", "left_semi")
    chosen = rows.sparkSession.sparkContext.broadcast(class_filter(wanted))

    def run(batches):
        for b in batches:
            yield b.filter(pa.array(_has(chosen.value, b.column("node").to_numpy()), pa.bool_()))

    return rows.mapInArrow(tidy("jaccard_join", run), rows.schema)


def _folded(sketches: DataFrame) -> DataFrame:
    """(node, sketch): the bits of each sketch as _FOLDED bytes."""
    schema = arrow_schema("node long, sketch binary")

    def run(batches):
        for b in batches:
            bits = [fold(x[4:], _FOLDED).tobytes() for x in b.column("sketch").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("node"), pa.array(bits, pa.binary())], schema=schema)

    return sketches.select("node", "sketch").mapInArrow(tidy("jaccard_join", run), "node long, sketch binary")


def _possible(pairs: DataFrame, sketches: DataFrame, num: int, den: int) -> DataFrame:
    """The pairs (a, b) that their sketches don't rule out. A sketch is a thirtieth to a sixteenth of a large set, and moves in its place."""
    schema = arrow_schema("a long, b long")

    def run(batches):
        for b in batches:
            columns = zip(*(b.column(c).to_pylist() for c in ("n", "m", "x", "y")), strict=True)
            good = [overlap_at_most(x, y) >= overlap_needed(n, m, num, den) for n, m, x, y in columns]
            yield pa.RecordBatch.from_arrays([b.column("a"), b.column("b")], schema=schema).filter(pa.array(good, pa.bool_()))

    left, right = sketches.select(F.col("node").alias("a"), F.col("n_shingles").alias("n"), F.col("sketch").alias("x")), sketches.select(F.col("node").alias("b"), F.col("n_shingles").alias("m"), F.col("sketch").alias("y"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "n", "m", "x", "y").mapInArrow(tidy("jaccard_join", run), "a long, b long")


def _verified(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """The pairs (a, b) whose sets have num/den of their union in common, counted on the whole sets."""
    schema = arrow_schema("a long, b long")

    def run(batches):
        for t in (b.slice(i, _PAIRS) for b in batches for i in range(0, b.num_rows, _PAIRS)):
            rows = []
            for a, b, x, y in zip(*(t.column(c).to_pylist() for c in ("a", "b", "x", "y")), strict=True):
                both = len(np.intersect1d(np.frombuffer(x, dtype="<u8"), np.frombuffer(y, dtype="<u8"), assume_unique=True))
                if den * both >= num * (len(x) // 8 + len(y) // 8 - both):
                    rows.append({"a": a, "b": b})
            yield pa.RecordBatch.from_pylist(rows, schema)

    left, right = sets.select(F.col("node").alias("a"), F.col("hashes").alias("x")), sets.select(F.col("node").alias("b"), F.col("hashes").alias("y"))
    return pairs.join(left, "a").join(right, "b").select("a", "b", "x", "y").mapInArrow(tidy("jaccard_join", run), "a long, b long")


def _ends(pairs: DataFrame) -> DataFrame:
    return pairs.select(F.col("a").alias("node")).union(pairs.select(F.col("b").alias("node")))


def linked_sets(docs: DataFrame, scanned: DataFrame, profiles: DataFrame, n: int, num: int, den: int, names: Names) -> DataFrame | None:
    """(node, component) of sets that have a link to another set, if any.

    docs: text; scanned: _scanned() of them; profiles: node, n_shingles, sketch. Pairs that share a list meet by
    their sketches first, and those that are left by their sets. Members of lists that go on to another round take
    their sketches along, so that of the pairs of a large group only those come out that are nearly links.

    What a round verified stays as the components that it led to; its other tables are deleted.
    """
    counts = _frequencies(scanned)
    if not counts.any():
        return None
    order = np.minimum(counts, 2**32 - 1)
    boundary = choose_boundary(prefix_list_length(counts, num, den), num, den)
    entries = _entries(docs, n, num, den, order, boundary, names).withColumn("team", F.col("node"))
    done: list[DataFrame] = []
    last = teams = sets = None
    leaders = 1
    while True:
        found = materialise(_scan(entries, num, den, leaders), "lists")
        pairs = found.where("b is not null").select("a", "b").distinct()
        for before in done:
            pairs = pairs.join(before, ["a", "b"], "left_anti")
        met = materialise(pairs, "met")
        sketches = _only(profiles.select("node", "n_shingles", "sketch"), _ends(met)).dropDuplicates(["node"])
        pairs = materialise(_possible(met, sketches, num, den), "pairs")
        waiting = found.where("b is null").select("key", F.col("a").alias("node"), "size", "place")
        if sets is None:  # no later round meets another set
            sets = materialise(_sets(docs, n, _ends(pairs).union(waiting.select("node")), names), "sets")
        if not pairs.isEmpty():
            links = materialise(_verified(pairs, _only(sets, _ends(pairs)), num, den), "links")
            known = links if teams is None else links.union(teams.select(F.col("node").alias("a"), F.col("component").alias("b")))
            after = materialise(connected_components(known, "a", "b"), "teams")
            discard(links)
            if teams is not None:
                discard(teams)
            teams = after
        if last is not None:
            discard(last)
        discard(pairs)
        last = found
        done.append(met)
        if waiting.isEmpty():
            break
        entries = waiting if teams is None else waiting.join(teams, "node", "left")
        entries = entries.withColumn("team", F.coalesce("component", "node") if teams is not None else F.col("node"))
        along = _only(profiles.select("node", "sketch"), waiting.select("node")).dropDuplicates(["node"])
        entries = entries.select("key", "node", "size", "place", "team").join(_folded(along), "node", "left")
        leaders *= 8 if leaders == 1 else 64  # few at first: most members are of one component after them
    for old in (sets, last, *done):
        discard(old)
    return teams


def _marked(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.xxhash64(text_col).alias("mark"), F.col(text_col).alias("text"))


def _components(rows: DataFrame, n: int, num: int, den: int, print_bits: int = 64) -> DataFrame:
    """doc_id, mark, n_shingles, component_id of rows with doc_id, mark and text."""
    scanned = materialise(_scanned(rows, n, Names({}, print_bits)), "scanned")
    profiles = scanned.where("block is null")
    renamed = _renamed(profiles.where("n_shingles > 0"))
    if renamed:
        other = rows.sparkSession.createDataFrame([(*k, v) for k, v in renamed.items()], "node long, second long, other long")
        profiles = profiles.join(F.broadcast(other), ["node", "second"], "left").withColumn("node", F.coalesce("other", "node"))
    teams = linked_sets(rows, scanned, profiles.where("n_shingles > 0"), n, num, den, Names(renamed, print_bits))
    nodes = profiles.where("n_shingles > 0").groupBy("node").agg(F.min("doc_id").alias("low"))
    nodes = nodes.join(teams, "node", "left") if teams is not None else nodes.withColumn("component", F.col("node"))
    nodes = materialise(nodes.withColumn("component", F.coalesce("component", "node")), "nodes")
    if teams is not None:
        discard(teams)
    least = nodes.groupBy("component").agg(F.min("low").alias("component_id"))
    named = nodes.join(least, "component").select(F.col("node").alias("named"), "component_id")
    out = profiles.join(named, (F.col("node") == F.col("named")) & (F.col("n_shingles") > 0), "left")
    return out.select("doc_id", "mark", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("doc_id")).alias("component_id"))


def jaccard_components(docs: DataFrame, n: int = 5, num: int = 80, den: int = 100, id_col: str = "doc_id", text_col: str = "text", print_bits: int = 64) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id (the smallest id that links reach, itself included).

    Two documents link when their sets of n-word shingles have num/den or more of their union in common. Equal
    sets are one node, so copies cost nothing; the other links are found by lists that every linked pair shares
    at least once (subsets up to a size chosen by cost, rarest shingles above) and counted on whole sets. A
    document without words links with nothing and is its own component. Null text has no words. A null id never
    is a component's smallest unless all are null. Sets are told by 128 bits, shingles by 64. Whole texts count,
    however long. Repeated rows share their component; other columns, of any name, are ignored; an empty table
    gives no rows.
    """
    return _components(_marked(docs, id_col, text_col), n, num, den, print_bits).select("doc_id", "n_shingles", "component_id")


def one_of_each(docs: DataFrame, n: int = 5, num: int = 80, den: int = 100, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The document with the smallest id of each component, and each document without words; all columns as they were.

    Rows are found by id and text, so of different texts under one id only the one that stays does; of rows that
    agree in both one stays. Null ids and texts are values like others here. Columns of any name pass through, an
    empty table gives no rows.
    """
    parts = _components(_marked(docs, id_col, text_col), n, num, den)
    stays = parts.where("doc_id <=> component_id").select("doc_id", "mark").distinct()
    packed = docs.select(F.struct("*").alias("row"))
    keyed = packed.select("row", F.col("row")[id_col].cast("long").alias("own_id"), F.xxhash64(F.col("row")[text_col]).alias("own_mark"))
    kept = keyed.join(stays, F.col("own_id").eqNullSafe(F.col("doc_id")) & (F.col("own_mark") == F.col("mark")), "left_semi")
    if not docs.groupBy(id_col).count().where("count > 1").isEmpty():
        kept = kept.dropDuplicates(["own_id", "own_mark"])
    return kept.select("row.*")


def op5_jaccard_join(spark, sf_dir):
    """jaccard_components() of every whole text of documents, four words and 85 of 100; nulls and the rest as there."""
    return jaccard_components(table(spark, sf_dir, "documents"), 4, 85, 100)
