"""Toxicity by class-conditional Kneser-Ney models.

A toxic and an ordinary model score each text; its evidence are differences of their log-likelihoods. Both count the same
labelled sample and share what they back off to:

- word model: P(w | class) discounts in how many distinct contexts (predecessors) the class has the word, and gives the discounted
  mass to the class's leading letters of ``w`` (their contexts, discounted again) and from there to the
  shared continuation counts, both classes pooled;
- pair model: P(w | predecessor u, class) discounts the class's count of the pair, over its count of ``u``, and gives
  the rest to the shared pair distribution of ``u``, which backs off to the shared continuation counts. ``STRENGTH`` counts
  as seen in each context, so a context seen once proves little.

Counts of the larger class are scaled to the smaller one's total before they are discounted, so classes of unlike size
leave alike mass to what they have not seen. Every unit of the sample is kept, however rare.

A toxic text need not be toxic throughout. Beside the plain length-normalised difference of each model, the ratio of a
mixture counts, in which each word comes from the toxic model with probability ``RATE`` and else from the ordinary one
(normalised by length; for words also by its root). A logistic curve calibrates these differences, each text of
the sample scored by models that have not counted its own part of the sample; weights restore the classes' shares of all labels. Parts are halves; a sample of up to ``FEW`` characters has ``FOLDS`` parts, as models of half
of it give much less evidence than the model of all.

The sample: at most ``rows`` labelled rows of each class, and at most ``size`` bytes of their text, smallest hashes of the
id first. These are the only bounds. One task counts the sample in arrays of hashes; the driver receives sorted hashes and
ratios (12 bytes a distinct pair of the sample) and broadcasts them, so both are bounded by ``size``.
Texts are scored where they lie, in one pass, without a shuffle.

Defined results: null and empty texts score the curve at no evidence; without labels of both classes all score 0;
repeated rows score alike and count once in the sample; empty tables give empty results; a document with several
labels takes the largest; other columns pass.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from fragjoin.llm.common import cut, ship, table, tidy

#: The sample's bounds: labelled rows of a class, bytes of their text.
ROWS, SIZE = 4_000, 16 << 20
#: Parts of a small sample in calibration, and the characters up to which a sample is small.
FOLDS, FEW = 10, 1 << 18
LEAD, DISCOUNT, STRENGTH, RATE, CUT = 6, 0.75, 20.0, 0.005, 0.7
STRIP = ".,;:!?\"'()[]{}<>#*|_-~`+=/\\$%&@^"
HELD = ("words", "after", "fronts", "pairs")
#: Words a worker scores at once (and the rest of one text); results do not depend on it.
CHUNK = 100_000
#: Models: 0 and 1 have not counted that half of the sample, 2 counts all. Columns that each counts, ordinary and
#: toxic, of ordinary and toxic texts of the first and of the second half.
BOTH = 2
COUNTED = {0: ((2,), (3,)), 1: ((0,), (1,)), BOTH: ((0, 2), (1, 3))}
EVIDENCE = ("word_mean", "word_mixture", "word_mixture_root", "pair_mean", "pair_mixture")
#: Leading bits of a pair's hash that name the range it is sorted in.
RANGE_BITS = 4
START = np.uint64(0x9E3779B97F4A7C15)


def units(text: str) -> list[str]:
    """Lower-case words without punctuation around them."""
    return [w for w in (x.strip(STRIP) for x in text.lower().split()) if w]


def hashed(word: str) -> int:
    return xxhash.xxh64_intdigest(word) or 1


def pair_hash(u: np.ndarray, w: np.ndarray) -> np.ndarray:
    """One 64-bit hash of each pair of hashes."""
    x = (u * np.uint64(0xD6E8FEB86659FD93)) ^ w
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xC2B2AE3D27D4EB4F)
    return x ^ (x >> np.uint64(29))


def half_of(doc_id: int) -> int:
    return zlib.crc32(f"h{doc_id}".encode()) & 1


class Ratios:
    """One model's log ratios (toxic against ordinary): sorted hashes and the ratio of each."""

    def __init__(self, words, after, fronts, pairs, unseen: float):
        self.words, self.after, self.fronts, self.pairs, self.unseen = words, after, fronts, pairs, unseen


class Table:
    """Looks hashes up in a sorted array: their leading bits give the place to look from."""

    def __init__(self, names: np.ndarray, values: np.ndarray):
        bits = max(1, min(26, len(names).bit_length()))
        self.shift = np.uint64(64 - bits)
        self.names, self.values = names, values
        self.starts = np.searchsorted(names, np.arange(1 << bits, dtype=np.uint64) << self.shift).astype(np.int32)

    def find(self, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ratio of each key, whether it is there)"""
        last = len(self.names) - 1
        if last < 0:
            return np.full(len(keys), np.nan, np.float32), np.zeros(len(keys), bool)
        at = np.minimum(self.starts[keys >> self.shift], last)
        below = np.flatnonzero((self.names[at] < keys) & (at < last))
        while len(below):
            at[below] += 1
            below = below[(self.names[at[below]] < keys[below]) & (at[below] < last)]
        return self.values[at], self.names[at] == keys


class Words:
    """The words of some texts: of each word its text, its hash and whether it begins the text."""

    def __init__(self, texts: list[list[str]]):
        sizes = [len(t) for t in texts]
        at, kinds = pd.factorize(np.array([w for t in texts for w in t], dtype=object))
        bare = [x.strip(STRIP) for x in kinds]
        #: Hash of each distinct word; 0 where nothing but punctuation is there.
        self.bare, self.names = bare, np.array([hashed(x) if x else 0 for x in bare], dtype=np.uint64)
        doc = np.repeat(np.arange(len(sizes)), sizes)
        real = self.names[at] != 0 if len(at) else np.zeros(0, bool)
        self.at, self.doc, self.count = at[real], doc[real], len(sizes)
        self.word = self.names[self.at]
        self.first = np.concatenate([[True], self.doc[1:] != self.doc[:-1]])[: len(self.at)]
        self.before = np.concatenate([[START], self.word[:-1]])[: len(self.at)]
        self.before[self.first] = START

    def fronts(self, of: np.ndarray) -> np.ndarray:
        """Hashes of the leading letters of some distinct words."""
        return np.array([hashed(self.bare[i][:LEAD]) for i in of], dtype=np.uint64)


def chunked(texts: list[str | None]) -> Iterator[Words]:
    """``Words`` of consecutive texts, about ``CHUNK`` words at a time."""
    held, n = [], 0
    for x in texts:
        t = x.as_py() if isinstance(x, pa.Scalar) else x
        held.append(t.lower().split() if t else [])
        n += len(held[-1])
        if n >= CHUNK:
            yield Words(held)
            held, n = [], 0
    yield Words(held)


def models(texts: list[str], toxic: np.ndarray, half: np.ndarray, of: tuple[int, ...] = tuple(COUNTED)) -> dict[int, Ratios | None]:
    """Log ratios of the three models, or those named (None where a class has no word)."""
    # Distinct words, their leading letters, distinct pairs; everything below is arrays over these.
    found: dict[str, list[np.ndarray]] = {k: [] for k in ("names", "fronts", "kinds", "at", "heads", "before", "key", "side")}
    side_of, n = (2 * half + toxic).astype(np.int8), 0
    for c in chunked(texts):
        own = np.flatnonzero(c.names)
        heads, before = np.unique(c.before, return_inverse=True)
        for k, x in (("names", c.names[own]), ("fronts", c.fronts(own)), ("kinds", c.names), ("at", c.at.astype(np.int32)), ("heads", heads), ("before", before.astype(np.int32)), ("key", pair_hash(c.before, c.word)), ("side", side_of[n + c.doc])):
            found[k].append(x)
        n += c.count
    names, at = np.unique(np.concatenate(found["names"]), return_index=True)
    letters, front_of = np.unique(np.concatenate(found["fronts"])[at], return_inverse=True)
    heads = np.unique(np.concatenate(found["heads"]))
    # Places among all words instead of those of a chunk.
    w_of = np.concatenate([np.searchsorted(names, x).astype(np.int32)[i] for x, i in zip(found.pop("kinds"), found.pop("at"), strict=True)])
    u_of = np.concatenate([np.searchsorted(heads, x).astype(np.int32)[i] for x, i in zip(found.pop("heads"), found.pop("before"), strict=True)])
    key, side = (np.concatenate(found.pop(k)) for k in ("key", "side"))
    del found
    # Pairs are sorted a range of their hashes at a time: what is sorted stays small beside what is kept.
    range_of = (key >> np.uint64(64 - RANGE_BITS)).astype(np.int8)
    parts = []
    for r in range(1 << RANGE_BITS):
        own = np.flatnonzero(range_of == r)
        own = own[np.argsort(key[own])]
        k, s = key[own], side[own]
        start = np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]])[: len(k)])
        first = own[start]
        parts.append((k[start], w_of[first], u_of[first], *(np.add.reduceat(s == y, start, dtype=np.int32) if len(start) else np.zeros(0, np.int32) for y in range(4))))
    del key, side, range_of, w_of, u_of
    columns = [list(c) for c in zip(*parts, strict=True)]
    del parts
    pairs, w_of, u_of, *counts = (np.concatenate(columns.pop(0)) for _ in range(7))
    tidy()
    out: dict[int, Ratios | None] = {}
    for m in of:
        ordinary, poisoned = COUNTED[m]
        seen = [sum(counts[i] for i in c) for c in (ordinary, poisoned)]
        out[m] = _ratios(names, letters, front_of, pairs, heads, w_of, u_of, seen)
        del seen
    del counts, pairs, w_of, u_of
    tidy()
    return out


def _ratios(names, letters, front_of, pairs, heads, w_of, u_of, seen) -> Ratios | None:
    kinds = [int((n > 0).sum()) for n in seen]
    if not all(kinds):
        return None
    total = float(min(kinds))
    scale = [total / k for k in kinds]
    pooled = seen[0] + seen[1]
    some = pooled > 0

    def add(where: np.ndarray, what: np.ndarray, n: int) -> np.ndarray:
        return np.bincount(where, weights=what, minlength=n)

    # Contexts: distinct predecessors of a word; of leading letters the sum over their words.
    contexts = [add(w_of, n > 0, len(names)) for n in seen]
    shared = add(w_of, some, len(names))
    front_contexts = [add(front_of, c, len(letters)) for c in contexts]
    front_shared, front_words = add(front_of, shared, len(letters)), add(front_of, shared > 0, len(letters))

    def kept(n: np.ndarray, y: int) -> np.ndarray:
        return np.maximum(n * scale[y] - DISCOUNT, 0.0)

    def left(n: np.ndarray, y: int) -> np.ndarray:
        return np.minimum(n * scale[y], DISCOUNT)

    of_word = [left(contexts[y], y).sum() / total for y in (0, 1)]
    of_front = [left(front_contexts[y], y).sum() / total for y in (0, 1)]
    # The shared counts stand below all, with one more for each kind and one for the unknown.
    front_share = (front_shared + 1) / (front_shared.sum() + (front_shared > 0).sum() + 1)
    part = (shared + 1) / (front_shared + front_words + 1)[front_of]
    front = [kept(front_contexts[y], y) / total + of_front[y] * front_share for y in (0, 1)]
    word = [kept(contexts[y], y) / total + of_word[y] * front[y][front_of] * part for y in (0, 1)]
    # Pairs: the class's count over its predecessor's, then the shared pairs of that predecessor.
    pool, after_kinds = add(u_of, pooled, len(heads)), add(u_of, some, len(heads))
    every = [add(u_of, seen[y], len(heads)) * scale[y] + STRENGTH for y in (0, 1)]
    rest = [add(u_of, left(seen[y], y), len(heads)) + STRENGTH for y in (0, 1)]
    lowest = front_share[front_of] * part
    of_pair = np.empty(len(pairs), np.float32)
    for i in range(0, len(pairs), CHUNK):
        k = slice(i, i + CHUNK)
        u = u_of[k]
        below = (np.maximum(pooled[k] - DISCOUNT, 0) + DISCOUNT * np.maximum(after_kinds, 1)[u] * lowest[w_of[k]]) / np.maximum(pool, 1)[u]
        ordinary, poisoned = ((kept(seen[y][k], y) + rest[y][u] * below) / every[y][u] for y in (0, 1))
        of_pair[k] = np.log(poisoned / ordinary)

    def table(keys: np.ndarray, of: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
        return keys, np.log(of[1] / of[0]).astype(np.float32)

    unknown = [of_word[y] * front[y] for y in (0, 1)]
    none = float(np.log(of_word[1] * of_front[1] / (of_word[0] * of_front[0])))
    return Ratios(table(names, word), table(heads, [rest[y] / every[y] for y in (0, 1)]), table(letters, unknown), (pairs, of_pair), none)


class Reader:
    """Turns texts into evidence under one model, in chunks of words."""

    def __init__(self, ratios: Ratios):
        self.unseen = ratios.unseen
        self.words, self.after, self.fronts, self.pairs = (Table(*getattr(ratios, n)) for n in HELD)
        first, known = self.after.find(np.array([START]))
        self.at_start = first[0] if known[0] else np.float32(0)

    def evidence(self, texts: list[str | None]) -> np.ndarray:
        """One row of ``EVIDENCE`` a text."""
        return np.concatenate([self._score(c) for c in chunked(texts)])

    def word_ratios(self, words: Words) -> np.ndarray:
        """Of each distinct word: its own ratio, else that of its leading letters, else of the unknown."""
        out, known = self.words.find(words.names)
        new = np.flatnonzero(~known)
        front, known = self.fronts.find(words.fronts(new))
        out[new] = np.where(known, front, np.float32(self.unseen))
        return out

    def pair_ratios(self, words: Words) -> np.ndarray:
        """Of each word after its predecessor: the pair's ratio, else what its predecessor leaves to pairs not seen."""
        out, known = self.pairs.find(pair_hash(words.before, words.word))
        after, follows = self.after.find(words.names)
        after[~follows] = 0
        after = np.concatenate([[self.at_start], after[words.at[:-1]]])
        after[words.first] = self.at_start
        return np.where(known, out, after)

    def _score(self, words: Words) -> np.ndarray:
        if not len(words.at):
            return np.zeros((words.count, len(EVIDENCE)))
        word, pair = self.word_ratios(words)[words.at].astype(float), self.pair_ratios(words).astype(float)

        def total(x: np.ndarray | None) -> np.ndarray:
            return np.bincount(words.doc, weights=x, minlength=words.count)

        n = np.maximum(total(None), 1)
        mixed = [total(np.log1p(RATE * np.expm1(np.clip(x, -20, 20)))) for x in (word, pair)]
        return np.stack([total(word) / n, mixed[0] / n, mixed[0] / np.sqrt(n), total(pair) / n, mixed[1] / n], axis=1)


class Curve:
    """Weighted logistic regression on standardised evidence (Newton steps with a small ridge).

    Evidence beyond what the fit has seen counts as its limit: texts of the sample, which the model of all has counted, go far beyond.
    """

    def __init__(self, x: np.ndarray, y: np.ndarray, weight: np.ndarray):
        self.mean, self.scale, self.low, self.high = x.mean(0), x.std(0) + 1e-9, x.min(0), x.max(0)
        z = self._design(x)
        w = np.zeros(z.shape[1])
        for _ in range(100):
            p = 1 / (1 + np.exp(-np.clip(z @ w, -35, 35)))
            step = np.linalg.solve(z.T @ (z * (weight * p * (1 - p))[:, None]) + 1e-2 * np.eye(len(w)), z.T @ (weight * (y - p)) - 1e-2 * w)
            w = w + step * min(1.0, 4.0 / max(np.abs(step).max(), 1e-12))
            if np.abs(step).max() < 1e-8:
                break
        self.w = w

    def _design(self, x: np.ndarray) -> np.ndarray:
        z = np.clip((np.clip(x, self.low, self.high) - self.mean) / self.scale, -12, 12)
        return np.concatenate([np.ones((len(z), 1)), z], axis=1)

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self._design(x) @ self.w, -35, 35)))


class Judge:
    """Everything that scoring needs: the model of all the sample (once trained, its broadcast) and the curve."""

    def __init__(self, ratios, curve: Curve | None):
        self.ratios, self.curve = ratios, curve


def sample(docs: DataFrame, labels: DataFrame, text: str, id_col: str, label: str, rows: int, size: int) -> tuple[DataFrame, dict[int, int]]:
    """(half, toxic, text) of the sample, and how many labelled rows each class has in all."""
    marks = labels.where(F.col(id_col).isNotNull() & F.col(label).isNotNull())
    marks = marks.groupBy(F.col(id_col).cast("long").alias("_fj_id")).agg(F.max((F.col(label) > 0).cast("int")).alias("_fj_toxic"))
    own = docs.select(F.col(id_col).cast("long").alias("_fj_id"), F.col(text).cast("string").alias("_fj_text")).where("_fj_id IS NOT NULL AND _fj_text IS NOT NULL")
    # Narrow rows decide; the texts of the chosen few are read after.
    narrow = own.select("_fj_id", F.xxhash64("_fj_text").alias("_fj_hash"), F.octet_length("_fj_text").alias("_fj_size")).distinct()
    known = cut(narrow.join(marks, "_fj_id"), "toxic-labelled")
    shares = {r["_fj_toxic"]: r["n"] for r in known.groupBy("_fj_toxic").agg(F.count("*").alias("n")).collect()}
    chosen = []
    for y in (0, 1):
        left = size
        for r in known.where(F.col("_fj_toxic") == y).orderBy(F.xxhash64("_fj_id"), "_fj_id", "_fj_hash").limit(rows).collect():
            if left < r["_fj_size"] and left < size:
                break
            left -= r["_fj_size"]
            chosen.append((r["_fj_id"], r["_fj_hash"], half_of(r["_fj_id"]), y))
    few = docs.sparkSession.createDataFrame(chosen, "_fj_id long, _fj_hash long, half int, toxic int")
    hashes = own.withColumn("_fj_hash", F.xxhash64("_fj_text"))
    found = hashes.join(F.broadcast(few), ["_fj_id", "_fj_hash"]).dropDuplicates(["_fj_id", "_fj_hash"])  # at most 2 x rows small rows
    return found.select("half", "toxic", F.col("_fj_text").alias("text")), shares


def train(docs: DataFrame, labels: DataFrame, use: Column | None = None, text: str = "text", id_col: str = "doc_id", label: str = "toxic", rows: int = ROWS, size: int = SIZE) -> Judge:
    """Fit on a sample (see the module's bounds) of the labelled documents for whose row ``use`` holds (default: all of them)."""
    spark = docs.sparkSession
    ship(spark)
    chosen, shares = sample(docs if use is None else docs.where(use), labels, text, id_col, label, rows, size)
    if not shares.get(0) or not shares.get(1):
        return Judge(None, None)
    share = shares[1] / (shares[0] + shares[1])

    def fit(sampled: pa.Table) -> pa.Table:
        rows = stored(fitted(*(sampled.column(c) for c in ("text", "toxic", "half")), share))
        tidy()
        return rows

    # One task holds the sample, which is bounded; what it returns are sorted hashes and ratios.
    judge = restored(chosen.groupBy().applyInArrow(fit, "name string, part int, body binary").toArrow())
    if judge.curve is None:
        return Judge(None, None)
    # From here only the broadcast has the arrays; the driver gives its copies back.
    held = Judge(spark.sparkContext.broadcast(judge.ratios), judge.curve)
    del judge
    tidy()
    return held


def folds(texts: list[str], toxic: np.ndarray) -> np.ndarray:
    """A part of ``FOLDS`` for each text, whatever the order of the rows; classes are spread alike, equal texts of a class stay together."""
    keys = [(int(y), xxhash.xxh64_intdigest(t)) for t, y in zip(texts, toxic, strict=True)]
    part = {k: i % FOLDS for i, k in enumerate(sorted(set(keys)))}
    return np.array([part[k] for k in keys])


def fitted(text, toxic, half, share: float) -> Judge:
    """Models and curve of a sample; ``share``: of toxic rows among all labelled ones."""
    texts, y, h = text.to_pylist(), toxic.to_numpy(), half.to_numpy()
    few = sum(map(len, texts)) <= FEW
    ratios = models(texts, y, h, (BOTH,) if few else tuple(COUNTED))
    if ratios[BOTH] is None:
        return Judge(None, None)
    x, known = np.zeros((len(texts), len(EVIDENCE))), np.zeros(len(texts), bool)
    part = folds(texts, y) if few else h
    for k in range(FOLDS if few else 2):
        own, rest = np.flatnonzero(part == k), np.flatnonzero(part != k)
        if not len(own) or not len(rest):
            continue
        model = models([texts[i] for i in rest], y[rest], h[rest], (BOTH,))[BOTH] if few else ratios.pop(k)
        if model is not None:
            x[own], known[own] = Reader(model).evidence([texts[i] for i in own]), True
    tidy()
    x, y = x[known], y[known].astype(float)
    if not 0 < y.sum() < len(y):
        return Judge(ratios[BOTH], None)
    return Judge(ratios[BOTH], Curve(x, y, np.where(y == 1, share / y.mean(), (1 - share) / (1 - y.mean()))))


PART = 4 << 20


def stored(judge: Judge) -> pa.Table:
    """A judge as rows of bytes."""
    rows: list[tuple[str, int, memoryview]] = []

    def put(name: str, x: np.ndarray) -> None:
        body = memoryview(np.ascontiguousarray(x)).cast("B")
        rows.extend((name, i, body[i * PART : (i + 1) * PART]) for i in range(max(1, -(-len(body) // PART))))

    if judge.ratios is not None:
        for n in HELD:
            keys, values = getattr(judge.ratios, n)
            put(f"{n} keys", keys)
            put(f"{n} values", values)
        put("unseen", np.array([judge.ratios.unseen]))
    if judge.curve is not None:
        c = judge.curve
        put("curve", np.stack([*([0.0, *x] for x in (c.mean, c.scale, c.low, c.high)), c.w]))
    names, parts, bodies = zip(*rows, strict=True) if rows else ((), (), ())
    return pa.table({"name": pa.array(names, pa.string()), "part": pa.array(parts, pa.int32()), "body": pa.array(bodies, pa.binary())})


def restored(rows: pa.Table) -> Judge:
    found: dict[str, list[tuple[int, memoryview]]] = {}
    for name, part, body in zip(rows.column(0).to_pylist(), rows.column(1).to_pylist(), rows.column(2), strict=True):
        found.setdefault(name, []).append((part, memoryview(body.as_buffer())))

    def get(name: str, kind) -> np.ndarray:
        return np.frombuffer(b"".join(b for _, b in sorted(found.pop(name), key=lambda x: x[0])), dtype=kind)

    if "unseen" not in found:
        return Judge(None, None)
    held = [(get(f"{n} keys", np.uint64), get(f"{n} values", np.float32)) for n in HELD]
    ratios = Ratios(*held, float(get("unseen", float)[0]))
    if "curve" not in found:
        return Judge(ratios, None)
    curve = Curve.__new__(Curve)
    *rows_of, curve.w = get("curve", float).reshape(5, -1)
    curve.mean, curve.scale, curve.low, curve.high = (x[1:] for x in rows_of)
    return Judge(ratios, curve)


def score_column(docs: DataFrame, judge: Judge, text: str = "text") -> DataFrame:
    """``docs`` and ``_fj_score``."""
    ship(docs.sparkSession)
    held, curve = judge.ratios, judge.curve
    if curve is None:
        return docs.withColumn("_fj_score", F.lit(0.0))

    @F.arrow_udf("double")
    def score(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        reader = Reader(held.value)
        for texts in batches:
            yield pa.array(curve.score(reader.evidence(texts)))
        del reader
        tidy()

    return docs.withColumn("_fj_score", score(F.col(f"`{text}`").cast("string")))


def held_out(id_col: str = "doc_id") -> Column:
    """The third of all ids that training never sees."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels")
    scored = score_column(docs, train(docs, labels, ~held_out()))
    return scored.select("doc_id", held_out().alias("held_out"), F.col("_fj_score").alias("score"), (F.col("_fj_score") >= CUT).cast("int").alias("predicted"))
