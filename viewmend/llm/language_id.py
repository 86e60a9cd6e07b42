"""Language of words and texts by a linear-chain conditional random field."""

from __future__ import annotations

import zlib
from collections import Counter
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from viewmend.llm.common import arrow_schema, bound_batches, slices, table, tidy

TRAINING_DOCUMENTS = 150  #: documents of each language that the model is fitted on, at most
TRAINING_WORDS = 100_000  #: words of each language, at most
TRAINING_CHARS = 100_000  #: texts of more characters are chosen last for fitting, and cut there for it
UNDETERMINED = "und"
_BITS = 15
_LETTERS = 40  #: letters of a position of the chain; longer runs take several positions
_FIXED = 8  #: classes of a word besides its n-grams
_LEXICON = 400
_STEPS = 30
_BUCKETS = 64  #: in which the least digests of a language are found, before those of all
_CACHED = 150_000  #: words whose emissions a worker keeps
_SEGMENT = 24
_SLICE_CHARS = 1 << 20  #: letters whose words are labelled at once


@dataclass
class Model:
    """weights: feature class x language; moves: log weight of language after language; lexicon: word -> languages."""

    languages: list[str]
    weights: np.ndarray
    moves: np.ndarray
    lexicon: dict[str, int]
    rows: dict[str, int] = field(default_factory=dict, repr=False)  #: words whose emissions a worker has computed
    known: np.ndarray | None = None

    def __getstate__(self):
        return self.__dict__ | {"rows": {}, "known": None}


def _class(salt: int, *letters: np.ndarray) -> np.ndarray:
    """A class 0..2**_BITS - 1 of each row of letters; no class (2**_BITS) where the last letter is missing."""
    h = np.full(letters[0].shape, salt * 0x9E3779B1 & 0xFFFFFFFF, dtype=np.uint32)
    for x in letters:
        h = (h ^ x) * np.uint32(0x85EBCA6B)
        h ^= h >> np.uint32(15)
    return np.where(letters[-1] == 0, 1 << _BITS, (h >> np.uint32(7)) & np.uint32((1 << _BITS) - 1)).astype(np.int32)


def _letters(word: str) -> str:
    return word if word.isalpha() else "".join(c for c in word if c.isalpha())


def feature_table(words: list[str], lexicon: dict[str, int]) -> tuple[np.ndarray, np.ndarray]:
    """(classes, begins): classes of each word's affixes, lexicon entries and all its bigrams and trigrams, end to end.

    A word's classes begin at begins[i], _FIXED + 1 + 2 x its letters of them; what it lacks is one class more,
    which weighs nothing.
    """
    plain = [_letters(w) for w in words]
    size = np.array([len(w) for w in plain], dtype=np.int64)
    m = np.frombuffer("".join(f"^{w}$" for w in plain).encode("utf-32-le"), dtype=np.uint32)
    first = np.cumsum(size + 2) - (size + 2)
    begins = np.cumsum(2 * size + 1 + _FIXED) - (2 * size + 1 + _FIXED)
    letter = lambda i, at: m[np.where(size > i, at, 0)] * (size > i) if len(m) else m
    front = [letter(i, first + 1 + i) for i in range(3)]
    back = [letter(i, first + size - i) for i in range(3)]  # the last letters, from the end
    held = np.array([lexicon.get(w, 0) for w in plain], dtype=np.uint32)
    whole = np.array([zlib.crc32(w.encode()) if h else 0 for w, h in zip(plain, held.tolist(), strict=True)], dtype=np.uint32)
    out = np.empty(int((2 * size + 1 + _FIXED).sum()), dtype=np.int32)
    fixed = [_class(1, front[0]), _class(2, front[0], front[1]), _class(3, *front), _class(4, back[0]), _class(5, back[0], back[1]), _class(6, *back), _class(7, held), _class(8, whole)]
    for i, x in enumerate(fixed):
        out[begins + i] = x
    word = np.repeat(np.arange(len(words)), size + 2)
    at = np.arange(len(m)) - first[word]
    two, three = np.flatnonzero(at <= size[word]), np.flatnonzero(at < size[word])
    out[begins[word[two]] + _FIXED + at[two]] = _class(10, m[two], m[two + 1])
    out[begins[word[three]] + _FIXED + 1 + size[word[three]] + at[three]] = _class(9, m[three], m[three + 1], m[three + 2])
    return out, begins


def _sums(weights: np.ndarray, table_: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
    """The summed weights of each word's classes, by language."""
    classes, begins = table_
    return np.add.reduceat(weights[classes], begins, axis=0) if len(begins) else np.zeros((0, weights.shape[1]), dtype=weights.dtype)


def emissions(words: list[str], model: Model) -> np.ndarray:
    weights = np.vstack([model.weights, np.zeros((1, len(model.languages)))]).astype(np.float32)
    found = [_sums(weights, feature_table(words[i : i + 20_000], model.lexicon)) for i in range(0, len(words), 20_000)]
    return np.concatenate(found) if found else np.zeros((0, len(model.languages)))


def kept_emissions(words: list[str], model: Model) -> np.ndarray:
    """emissions() of distinct words, of which those that earlier slices had are looked up."""
    if len(model.rows) + len(words) > _CACHED:
        model.rows, model.known = {}, None
    new = [w for w in words if w not in model.rows]
    if new:
        found = emissions(new, model)
        model.known = found if model.known is None else np.concatenate([model.known, found])
        model.rows.update(zip(new, range(len(model.rows), len(model.rows) + len(new)), strict=True))
    return model.known[[model.rows[w] for w in words]]


def forward_backward(emit: np.ndarray, lengths: np.ndarray, moves: np.ndarray, pairs: bool = False):
    """(marginals of each word, expected moves or None) of sequences laid end to end, all advanced together.

    Each step handles the sequences that are that long, in scaled probabilities, so nothing under- or overflows.
    """
    order = np.argsort(-lengths, kind="stable")
    sizes = lengths[order]
    first = (np.cumsum(lengths) - lengths)[order]
    e = np.exp(emit - emit.max(axis=1, keepdims=True)) if len(emit) else emit
    a = np.exp(moves - moves.max()).astype(e.dtype)
    alpha = np.zeros_like(e)
    longest = int(sizes[0]) if len(sizes) else 0
    active = np.searchsorted(-sizes, -np.arange(1, longest + 1), side="right")
    now = None
    for t in range(longest):
        n = active[t]
        at = first[:n] + t
        now = e[at] if t == 0 else (now[:n] @ a) * e[at]
        now = now / now.sum(axis=1, keepdims=True)
        alpha[at] = now
    marginal, expected = np.zeros_like(e), np.zeros_like(a) if pairs else None
    beta = np.ones((len(sizes), e.shape[1]), dtype=e.dtype) if len(sizes) else None
    for t in range(longest - 1, -1, -1):
        n = active[t]
        at = first[:n] + t
        g = alpha[at] * beta[:n]
        marginal[at] = g / g.sum(axis=1, keepdims=True)
        if t:
            back = e[at] * beta[:n]
            if pairs:
                joint = alpha[at - 1][:, :, None] * a[None] * back[:, None, :]
                expected += (joint / joint.sum(axis=(1, 2), keepdims=True)).sum(axis=0)
            b = back @ a.T
            beta[:n] = b / b.sum(axis=1, keepdims=True)
    return marginal, expected


def words_of(text: str) -> list[str]:
    """Words with a letter, in lower case; the letters of a longer one as pieces of _LETTERS.

    Pieces overlap by two letters, so each trigram of a run lies within one of them.
    """
    out = []
    for w in text.lower().split():
        if len(w) <= _LETTERS:
            if w.isalpha() or any(map(str.isalpha, w)):
                out.append(w)
        elif x := _letters(w):
            out += [x[i : i + _LETTERS] for i in range(0, max(1, len(x) - 2), _LETTERS - 2)]
    return out


def fit(texts: list[tuple[str, str]]) -> Model | None:
    """Fit on (text, language) pairs; all words of a text carry its language.

    Training sequences join segments of different texts, so moves between languages are seen too. Gradient ascent
    on the penalised likelihood, with a step size for each weight.
    """
    languages = sorted({lang for _, lang in texts})
    if not languages:
        return None
    number = {lang: i for i, lang in enumerate(languages)}
    counts: dict[str, Counter] = {lang: Counter() for lang in languages}
    segments: list[tuple[list[str], int]] = []
    for text, lang in texts:
        words = words_of(text)
        words = words[: max(0, TRAINING_WORDS - sum(counts[lang].values()))]
        counts[lang].update("".join(c for c in w if c.isalpha()) for w in words)
        segments += [(words[i : i + _SEGMENT], number[lang]) for i in range(0, len(words), _SEGMENT)]
    lexicon: dict[str, int] = {}
    for lang in languages:
        for w, _ in counts[lang].most_common(_LEXICON):
            lexicon[w] = lexicon.get(w, 0) | 1 << number[lang]
    rng = np.random.default_rng(3)
    segments = [segments[i] for i in rng.permutation(len(segments))]
    distinct: dict[str, int] = {}
    index = np.array([distinct.setdefault(w, len(distinct)) for words, _ in segments for w in words], dtype=np.int64)
    gold = np.array([lang for words, lang in segments for _ in words], dtype=np.int64)
    sizes = [len(words) for words, _ in segments]
    lengths = np.array([sum(sizes[i : i + 3]) for i in range(0, len(sizes), 3)], dtype=np.int64)  # three segments make a sequence
    table_ = feature_table(list(distinct), lexicon)
    held = np.diff(np.append(table_[1], len(table_[0])))
    k, n = len(languages), max(1, len(index))
    model = Model(languages, np.zeros((1 << _BITS, k)), np.zeros((k, k)), lexicon)
    if not len(index):
        return model
    inside = np.ones(len(index), dtype=bool)
    inside[np.cumsum(lengths) - lengths] = False
    seen = np.zeros((k, k))
    np.add.at(seen, (gold[:-1][inside[1:]], gold[1:][inside[1:]]), 1)
    truth = np.zeros((len(index), k))
    truth[np.arange(len(index)), gold] = 1
    squares, move_squares = np.full(model.weights.shape, 1e-8), np.full((k, k), 1e-8)
    for _ in range(_STEPS):
        weights = np.vstack([model.weights, np.zeros((1, k))])
        emit = _sums(weights, table_)[index]
        marginal, expected = forward_backward(emit, lengths, model.moves, pairs=True)
        gap = truth - marginal
        by_word = np.stack([np.bincount(index, weights=gap[:, j], minlength=len(distinct)) for j in range(k)], axis=1)
        up = np.stack([np.bincount(table_[0], weights=np.repeat(by_word[:, j], held), minlength=(1 << _BITS) + 1)[:-1] for j in range(k)], axis=1) / n
        up -= 1e-7 * model.weights
        squares += up * up
        model.weights += 0.5 * up / np.sqrt(squares)
        move = (seen - expected) / n - 1e-5 * model.moves
        move_squares += move * move
        model.moves += 0.3 * move / np.sqrt(move_squares)
    model.weights = model.weights.astype(np.float32)
    return model


def training_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", per_language: int = TRAINING_DOCUMENTS) -> list[tuple[str, str]]:
    """A bounded sample of labelled texts: of each language the distinct texts with the least digests.

    Rows whose crc32 of the id, as text, is 2 modulo 4 are held out. Digests are chosen first, so that texts of the
    chosen rows alone are moved: per_language x TRAINING_CHARS characters of each language at most. Copies count
    once, so a text or a language with most of the rows is no burden. Null texts and languages take no part.
    """
    text = F.col(text_col)
    open_ = docs.where(~held_out(F.col(id_col)) & F.col(lang_col).isNotNull() & text.isNotNull())
    rows = open_.select(F.col(lang_col).alias("lang"), (F.length(text) > TRAINING_CHARS).alias("long"), F.xxhash64(text).alias("h"), text.alias("text"))
    digests = rows.select("lang", "long", "h").distinct().withColumn("bucket", F.pmod("h", F.lit(_BUCKETS)))
    rank = lambda *keys: F.row_number().over(Window.partitionBy(*keys).orderBy("long", "h"))
    digests = digests.withColumn("rank", rank("lang", "bucket")).where(F.col("rank") <= per_language).drop("rank")  # _BUCKETS x per_language of a language are left
    chosen = digests.withColumn("rank", rank("lang")).where(F.col("rank") <= per_language).select("lang", "h", "rank")
    held = F.broadcast(chosen)  # per_language rows of each language
    texts = rows.select("lang", "h", F.substring("text", 1, TRAINING_CHARS).alias("text")).join(held, ["lang", "h"]).groupBy("lang", "rank").agg(F.min("text").alias("text")).collect()
    return [(r["text"], r["lang"]) for r in sorted(texts, key=lambda r: (r["lang"], r["rank"]))]


def held_out(doc_id):
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def _marginals(texts: list[str | None], model: Model):
    """(words of each text, marginals of all words, lengths), for texts a few MB at a time with their numbers."""
    some, size = [], 0
    for i, text in enumerate(texts):
        some.append(i)
        size += len(text or "")
        if size >= _SLICE_CHARS or i == len(texts) - 1:
            words = [words_of(texts[j] or "") for j in some]
            lengths = np.array([len(w) for w in words], dtype=np.int64)
            flat = pa.array([w for ws in words for w in ws], pa.string()).dictionary_encode()
            emit = kept_emissions(flat.dictionary.to_pylist(), model)[flat.indices.to_numpy()] if len(flat) else np.zeros((0, len(model.languages)))
            keep = lengths > 0
            yield some, words, forward_backward(emit, lengths[keep], model.moves)[0], lengths
            some, size = [], 0


def predict(texts: list[str | None], model: Model | None) -> tuple[list[str], list[float]]:
    """The language with the largest sum of word marginals and its mean marginal; und and 0 without a letter."""
    names, scores = [UNDETERMINED] * len(texts), [0.0] * len(texts)
    if model is None:
        return names, scores
    for some, _, marginal, lengths in _marginals(texts, model):
        at = 0
        for i, n in zip(some, lengths.tolist(), strict=True):
            if n:
                total = marginal[at : at + n].sum(axis=0)
                best = int(np.argmax(total))
                names[i], scores[i] = model.languages[best], float(min(1.0, total[best] / n))
                at += n
    return names, scores


def label_words(text: str, model: Model) -> list[tuple[str, str, float]]:
    """(word, language, marginal) of each word of one text, which may switch languages."""
    for _, words, marginal, _ in _marginals([text], model):
        return [(w, model.languages[int(np.argmax(m))], float(m.max())) for w, m in zip(words[0], marginal, strict=True)]
    return []


def identify(docs: DataFrame, model: Model | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with lang_pred and score appended; every whole text is labelled, on the text alone.

    Null texts and texts without a letter are und with score 0; without any labelled row all are. Ties go to the
    first language by code point. Existing columns of these names are replaced, other columns stay as they are.
    Repeated rows give repeated rows, very long texts are labelled a slice of a batch each, an empty table gives
    no rows.
    """
    bound_batches(docs.sparkSession)
    held = docs.sparkSession.sparkContext.broadcast(model)
    base = docs.drop("lang_pred", "score")
    schema = arrow_schema("lang_pred string, score double")
    out = base.withColumns({"lang_pred": F.lit("").cast("string"), "score": F.lit(0.0)}).schema

    def run(batches):
        for b in batches:
            for begin, n in slices(b.column(text_col), _SLICE_CHARS):
                part = b.slice(begin, n)
                names, scores = predict(part.column(text_col).to_pylist(), held.value)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(names, schema.field(0).type), pa.array(scores, schema.field(1).type)], names=[*b.schema.names, "lang_pred", "score"])

    return base.mapInArrow(tidy("language_id", run), out)


def accepted(docs: DataFrame, least: float = 0.4, text_col: str = "text") -> DataFrame:
    """The documents whose language is determined with a score of least or more; all columns as they were.

    Null texts and texts without a letter go; if no row has a language to learn from, nothing else does. Rows
    are judged one by one: ties and repeated rows are kept or go alike, long texts are judged as a whole, columns
    of any name pass through, null ids are ids, and an empty table gives no rows.
    """
    model = fit(training_rows(docs, text_col=text_col))
    if model is None:
        return docs.where(F.coalesce(F.regexp_like(text_col, F.lit(r"\p{L}")), F.lit(False)))
    bound_batches(docs.sparkSession)
    held, at = docs.sparkSession.sparkContext.broadcast(model), docs.columns.index(text_col)
    packed = docs.select(F.struct("*").alias("row"))

    def run(batches):
        for b in batches:
            rows = b.column(0)
            for begin, n in slices(rows.field(at), _SLICE_CHARS):
                names, scores = predict(rows.field(at).slice(begin, n).to_pylist(), held.value)
                good = pa.array([name != UNDETERMINED and s >= least for name, s in zip(names, scores, strict=True)], pa.bool_())
                yield pa.RecordBatch.from_arrays([rows.slice(begin, n).filter(good)], names=["row"])

    return packed.mapInArrow(tidy("language_id", run), packed.schema).select("row.*")


def op8_language_id(spark, sf_dir):
    """identify() of every document; held_out tells which rows the model wasn't fitted on. Nulls and the rest as there."""
    docs = table(spark, sf_dir, "documents")
    model = fit(training_rows(docs))
    return identify(docs.select("doc_id", "text"), model).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "lang_pred", "score")
