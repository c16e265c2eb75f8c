"""MinHash near-dedup with sequential Bayesian verification.

1. One pass over the texts gives each document its number of distinct shingles, a 128-bit
   fingerprint of the whole set, band keys of ``ROWS`` minima each and a sketch of
   two bits of each of 128 minima, in four batches of 32. Documents with one fingerprint share a
   representative, the smallest id: exact copies cost nothing further.
2. Documents that share a band key are candidates. In every bucket all compare with one leader (chosen by hash, another one
   in each bucket): pairs grow with documents, not with the square of a bucket.
3. A candidate pair compares its sketches batch by batch. After n of 128 minima with k agreements, the
   posterior probability that the similarity reaches the threshold (uniform prior) is known; a pair below ``MISS`` is dropped at
   that batch. The test is a short table of numbers inside the join, in generated code. Of a document's surviving leaders the one
   that agrees most is verified on the full sets of 64-bit shingle hashes: one pair a document and round.
4. Links merge into components. Buckets that still hold several components are joined with
   themselves across components only, so a link that no leader saw is found; no pair is made inside a component and
   no bucket is capped; one of more than ``SPLIT`` documents is dealt over blocks, and pairs of blocks meet in tasks of their own. These documents get ``DEEP`` further batches of 128 minima first, so that the same test goes on until
   the posterior is narrow and few pairs below the threshold are left to verify.
5. Components by alternating large-star and small-star steps on written edge tables.

There are as many bands as make a pair at the threshold share none with probability ``BAND_MISS`` at most
(22 at 0.85, 35 at 0.8).

Defined results: null and empty texts have an empty set and link with nothing; rows of one id with unlike texts each
return the size of their own set, and the id is one node of the links; rows with a null id get the size of their own text's set and link with nothing (component null, kept); empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

import functools
import hashlib
import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from fragjoin.llm.common import cut, ship, table, tidy

WIDTH, THRESHOLD = 5, 0.85
ROWS, MISS, BAND_MISS, SEED = 6, 1e-4, 3e-5, 77
BATCHES, LANES = 4, 32
CHUNK = 100_000
STAR_ROUNDS = 2
DEEP = 8
#: Documents of an open bucket that one task compares with each other.
SPLIT = 2_000
LANE_LOW = 0x5555555555555555


def min_agreements(threshold: float, lanes: int = LANES, batches: int = BATCHES, miss: float = MISS) -> list[int]:
    """Fewest agreeing lanes after each batch for which the similarity may still reach ``threshold``.

    Two bits of a minimum agree with probability ``(1 + 3 s) / 4`` at similarity ``s``.
    """
    s = (np.arange(4000) + 0.5) / 4000
    p = (1 + 3 * s) / 4
    out = []
    for n in range(lanes, lanes * batches + 1, lanes):
        low, high = 0, n  # the posterior grows with agreements: bisect
        while low < high:
            k = (low + high) // 2
            logs = k * np.log(p) + (n - k) * np.log1p(-p)
            mass = np.exp(logs - logs.max())
            low, high = (low, k) if mass[s >= threshold].sum() >= miss * mass.sum() else (k + 1, high)
        out.append(low)
    return out


def bands_for(threshold: float) -> int:
    return max(1, math.ceil(math.log(BAND_MISS) / math.log(1 - threshold**ROWS) - 1e-3))


@functools.lru_cache(maxsize=4)
def _multipliers(bands: int) -> tuple[np.ndarray, np.ndarray]:
    g = np.random.Generator(np.random.PCG64(SEED))
    n = max(ROWS * bands, BATCHES * LANES)
    return g.integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1), g.integers(0, 1 << 63, n, dtype=np.uint64)


def _finish(x: np.ndarray) -> np.ndarray:
    """Spread all input bits over the output (xor-shift and multiply)."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


#: Words whose hashes a task keeps at most.
KNOWN = 100_000


class _Words(dict):
    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) >= KNOWN:
            self.clear()
        self[word] = h = xxhash.xxh3_64_intdigest(word)
        return h


_WORDS = _Words()


def _leave() -> None:
    """At a pass's end: workers live on through later stages, so they keep no words either."""
    _WORDS.clear()
    tidy()


def shingle_set(text: str | None, width: int = WIDTH) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the text's word shingles.

    bytes.lower() and bytes.split() are exactly A-Z to a-z and the six ASCII spaces.
    """
    import xxhash

    words = (text or "").encode().lower().split()
    n = len(words)
    if not n:
        return np.empty(0, dtype=np.uint64)
    if n < width:
        return np.array([xxhash.xxh3_64_intdigest(b" ".join(words), seed=1)], dtype=np.uint64)
    w = np.fromiter(map(_WORDS.__getitem__, words), np.uint64, n)
    s = w[: n - width + 1].copy()
    for i in range(1, width):
        s *= np.uint64(0x9E3779B97F4A7C15)
        s += w[i : n - width + 1 + i]
    return np.unique(_finish(s))


def _signatures(sets: list[np.ndarray], bands: int) -> tuple[np.ndarray, np.ndarray]:
    """Band keys (sets x bands) and sketch words (sets x BATCHES) of non-empty sets."""
    a, b = _multipliers(bands)
    every = np.concatenate(sets)
    starts = np.cumsum([0] + [len(s) for s in sets[:-1]])
    minima = np.empty((len(a), len(sets)), dtype=np.uint64)
    held = np.empty_like(every)
    for i in range(len(a)):
        np.multiply(every, a[i], out=held)
        held += b[i]
        minima[i] = np.minimum.reduceat(held, starts)
    keys = np.empty((len(sets), bands), dtype=np.uint64)
    for j in range(bands):
        k = np.full(len(sets), j + 1, dtype=np.uint64)
        for i in range(j * ROWS, j * ROWS + ROWS):
            k = _finish(k * np.uint64(0x9E3779B97F4A7C15) + minima[i])
        keys[:, j] = k
    low = _finish(minima[: BATCHES * LANES]) & np.uint64(3)
    sketch = np.zeros((len(sets), BATCHES), dtype=np.uint64)
    for i in range(BATCHES * LANES):
        sketch[:, i // LANES] |= low[i] << np.uint64(2 * (i % LANES))
    return keys.view(np.int64), sketch.view(np.int64)


def _deep_sketch(s: np.ndarray) -> list[int]:
    """``DEEP`` x 128 further minima of one set, two bits of each, in 64-bit words of 32 lanes."""
    g = _deep_multipliers()
    low = np.empty(len(g), dtype=np.uint64)
    for i in range(0, len(g), 128):
        low[i : i + 128] = (s[None, :] * g[i : i + 128, None]).min(axis=1)
    low = (_finish(low) & np.uint64(3)).reshape(-1, LANES)
    return (low << (np.arange(LANES, dtype=np.uint64) * np.uint64(2))).sum(axis=1, dtype=np.uint64).view(np.int64).tolist()


@functools.lru_cache(maxsize=1)
def _deep_multipliers() -> np.ndarray:
    return np.random.Generator(np.random.PCG64(SEED + 1)).integers(0, 1 << 63, DEEP * 128, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


SIGNED = "_fj_id long, _fj_n long, _fj_f1 long, _fj_f2 long, _fj_s array<long>, _fj_bands array<long>"


def signatures(docs: DataFrame, text: str, id_col: str, width: int, n_bands: int) -> DataFrame:
    ship(docs.sparkSession)

    def flush(ids: list, sets: list) -> pa.RecordBatch:
        full = [s for s in sets if len(s)]
        keys, sketch = _signatures(full, n_bands) if full else (np.empty((0, n_bands), np.int64), np.empty((0, BATCHES), np.int64))
        k, f1, f2, lanes, bands = 0, [], [], [], []
        for s in sets:
            d = hashlib.blake2b(s.tobytes(), digest_size=16).digest()
            f1.append(int.from_bytes(d[:8], "little", signed=True))
            f2.append(int.from_bytes(d[8:], "little", signed=True))
            lanes.append(sketch[k].tolist() if len(s) else [])
            bands.append(keys[k].tolist() if len(s) else [])
            k += bool(len(s))
        longs = pa.list_(pa.int64())
        return pa.RecordBatch.from_arrays(
            [pa.array(ids, pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array(f1, pa.int64()), pa.array(f2, pa.int64()), pa.array(lanes, longs), pa.array(bands, longs)],
            names=["_fj_id", "_fj_n", "_fj_f1", "_fj_f2", "_fj_s", "_fj_bands"],
        )

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, sets, held = [], [], 0
            for i, t in zip(batch.column(0), batch.column(1), strict=True):
                ids.append(i.as_py())
                sets.append(s := shingle_set(t.as_py(), width))
                held += len(s)
                if held >= CHUNK:
                    yield flush(ids, sets)
                    ids, sets, held = [], [], 0
            if ids:
                yield flush(ids, sets)
        _leave()

    return docs.select(F.col(id_col).cast("long"), F.col(text).cast("string")).mapInArrow(work, SIGNED)


def _differ(a: Column, b: Column) -> Column:
    """Lanes of two sketch words that differ."""
    x = a.bitwiseXOR(b)
    return F.bit_count(x.bitwiseOR(F.shiftrightunsigned(x, 1)).bitwiseAND(F.lit(LANE_LOW)))


def _wrong(a: str, b: str) -> Column:
    return sum((_differ(F.element_at(f"{a}._fj_s", i), F.element_at(f"{b}._fj_s", i)) for i in range(2, BATCHES + 1)), _differ(F.element_at(f"{a}._fj_s", 1), F.element_at(f"{b}._fj_s", 1)))


def _may_link(a: str, b: str, threshold: float, deep: bool = False) -> Column:
    """Set sizes, then the batches of the sketches in order; false at the first that rules the pair out."""
    top = round(threshold * 100)
    n1, n2 = F.col(f"{a}._fj_n"), F.col(f"{b}._fj_n")
    ok = (n1 * 100 >= n2 * top) & (n2 * 100 >= n1 * top)
    wrong: Column | None = None
    for i, least in enumerate(min_agreements(threshold)):
        here = _differ(F.element_at(f"{a}._fj_s", i + 1), F.element_at(f"{b}._fj_s", i + 1))
        wrong = here if wrong is None else wrong + here
        ok = ok & (wrong <= LANES * (i + 1) - least)
    if deep:
        # Two looks at the further batches, half and whole: plain columns, so that the test stays in generated code.
        half = DEEP * 128 // LANES // 2
        for look, least in enumerate(min_agreements(threshold, DEEP * 64, 2)):
            first = _differ(F.col(f"{a}._fj_x0"), F.col(f"{b}._fj_x0"))
            ok = ok & (sum((_differ(F.col(f"{a}._fj_x{i}"), F.col(f"{b}._fj_x{i}")) for i in range(1, half * (look + 1))), first) <= DEEP * 64 * (look + 1) - least)
    return ok


def packed_texts(docs: DataFrame, ids: DataFrame, text: str, id_col: str) -> DataFrame:
    """(_fj_id, _fj_z): compressed whole texts of the documents that share a bucket: smaller to move than their sets."""

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([zlib.compress(t.as_py().encode(), 1) for t in b.column(1)], pa.binary())], names=["_fj_id", "_fj_z"])
        tidy()

    own = docs.where(F.col(text).isNotNull()).select(F.col(id_col).cast("long").alias("_fj_id"), F.col(text).cast("string").alias("_fj_text"))
    # Packed before they move; merged at every size, as the ids grow with the input.
    return cut(own.mapInArrow(pack, "_fj_id long, _fj_z binary").join(ids.hint("merge"), "_fj_id", "left_semi"), "near-texts")


class _Sets(dict):
    """Sets of the last few documents: neighbouring pairs share one."""

    def of(self, i: int, z: bytes, width: int) -> np.ndarray:
        got = self.get((i, hash(z)))
        if got is None:
            if len(self) >= 64:
                self.clear()
            got = self[i, hash(z)] = shingle_set(zlib.decompress(z).decode(), width)
        return got


def verify(pairs: DataFrame, texts: DataFrame, width: int, threshold: float) -> DataFrame:
    """Of distinct pairs (_fj_a, _fj_b), those whose full sets reach the threshold."""
    top = round(threshold * 100)

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = _Sets()
        for b in batches:
            good = []
            for i, j, x, y in zip(*(b.column(c) for c in range(4)), strict=True):
                u, v = held.of(i.as_py(), x.as_py(), width), held.of(j.as_py(), y.as_py(), width)
                both = len(u) + len(v) - len(np.unique(np.concatenate([u, v])))
                good.append(100 * both >= top * (len(u) + len(v) - both) and both > 0)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1)], names=["_fj_a", "_fj_b"]).filter(pa.array(good, pa.bool_()))
        held.clear()
        _leave()

    one = texts.select(F.col("_fj_id").alias("_fj_a"), F.col("_fj_z").alias("_fj_za"))
    two = texts.select(F.col("_fj_id").alias("_fj_b"), F.col("_fj_z").alias("_fj_zb"))
    both = pairs.join(one, "_fj_a").join(two, "_fj_b").select("_fj_a", "_fj_b", "_fj_za", "_fj_zb")
    return both.mapInArrow(compare, "_fj_a long, _fj_b long").distinct()


def deep_sketches(texts: DataFrame, ids: DataFrame, width: int) -> DataFrame:
    """(_fj_rep, _fj_x) of the named documents."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            got = [_deep_sketch(s) if len(s := shingle_set(zlib.decompress(z.as_py()).decode(), width)) else [0] * (DEEP * 128 // LANES) for z in b.column(1)]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(got, pa.list_(pa.int64()))], names=["_fj_rep", "_fj_x"])
        _leave()

    return texts.join(ids, "_fj_id", "left_semi").select("_fj_id", "_fj_z").mapInArrow(work, "_fj_rep long, _fj_x array<long>")


def components(links: DataFrame, most: int = 60) -> DataFrame:
    """(_fj_node, _fj_root) of every linked node; the root is the smallest node reachable.

    Large-star and small-star steps in turn. Minima are aggregated before they are joined back, so a
    hub's edges need not meet in one task. Each step's edges are written to the shared folder.
    """
    edges = cut(links.select(F.greatest("_fj_a", "_fj_b").alias("u"), F.least("_fj_a", "_fj_b").alias("v")).where("u <> v").distinct(), "near-edges")

    def mark(df: DataFrame):
        r = df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(20,0)"))).first()
        return r[0], r[1]

    before = mark(edges)
    for _ in range(most):
        turned = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        lows = turned.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = turned.join(lows, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        lows = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(lows, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(lows.select("u", F.col("m").alias("v"))).distinct()
        edges = cut(small, "near-edges")
        after = mark(edges)
        if after == before:
            return edges.groupBy(F.col("u").alias("_fj_node")).agg(F.min("v").alias("_fj_root"))
        before = after
    raise RuntimeError("components did not settle")


def near_duplicates(docs: DataFrame, text: str = "text", id_col: str = "doc_id", width: int = WIDTH, threshold: float = THRESHOLD) -> DataFrame:
    """(_fj_id, _fj_n, _fj_component) of every row with an id."""
    named = docs.where(F.col(id_col).isNotNull()).select(id_col, text)
    signed = cut(signatures(named, text, id_col, width, bands_for(threshold)), "near-signed")
    full = signed.where("_fj_n > 0")
    print_of = ["_fj_f1", "_fj_f2", "_fj_n"]
    reps = full.groupBy(*print_of).agg(F.min("_fj_id").alias("_fj_rep"), F.first("_fj_s").alias("_fj_s"), F.first("_fj_bands").alias("_fj_bands"))
    reps = cut(reps, "near-reps")
    sketch = reps.select("_fj_rep", "_fj_n", "_fj_s")
    sketch_and_bands = reps.select("_fj_rep", "_fj_n", "_fj_s", "_fj_bands")
    banded = reps.select("_fj_rep", F.explode("_fj_bands").alias("_fj_key"))
    shared = banded.groupBy("_fj_key").agg(F.min("_fj_rep").alias("_fj_lo"), F.max("_fj_rep").alias("_fj_hi")).where("_fj_lo < _fj_hi").select("_fj_key")
    members = cut(banded.join(shared, "_fj_key", "left_semi"), "near-members")
    texts = packed_texts(named, members.select(F.col("_fj_rep").alias("_fj_id")).distinct(), text, id_col)
    roots = reps.select(F.col("_fj_rep").alias("_fj_node"), F.col("_fj_rep").alias("_fj_root"))
    for turn in range(STAR_ROUNDS + 1):
        # Only buckets that still hold two components can add a link.
        placed = members.join(roots, F.col("_fj_rep") == F.col("_fj_node")).select("_fj_key", "_fj_rep", "_fj_root")
        open_ = placed.groupBy("_fj_key").agg(F.min("_fj_root").alias("_fj_lo"), F.max("_fj_root").alias("_fj_hi"), F.min(F.struct(F.xxhash64("_fj_rep", "_fj_key", F.lit(turn)), F.col("_fj_rep"), F.col("_fj_root"))).alias("_fj_first"), F.count("*").alias("_fj_size"))
        open_ = open_.where("_fj_lo < _fj_hi")
        if turn < STAR_ROUNDS:
            lead = open_.select("_fj_key", F.col("_fj_first._fj_rep").alias("_fj_l"), F.col("_fj_first._fj_root").alias("_fj_lr"))
            star = placed.join(lead, "_fj_key").where("_fj_root <> _fj_lr").select("_fj_l", F.col("_fj_rep").alias("_fj_m")).distinct()
            x = star.join(sketch.alias("x"), F.col("_fj_m") == F.col("x._fj_rep"))
            kept = x.join(sketch.alias("y"), (F.col("_fj_l") == F.col("y._fj_rep")) & _may_link("x", "y", threshold))
            best = kept.select("_fj_m", F.struct(_wrong("x", "y").alias("w"), F.col("_fj_l").alias("l")).alias("c")).groupBy("_fj_m").agg(F.min("c").alias("c"))
            pairs = best.select(F.least("_fj_m", "c.l").alias("_fj_a"), F.greatest("_fj_m", "c.l").alias("_fj_b"))
        else:
            # A bucket of many documents is dealt over blocks; pairs of blocks are compared in tasks of their own.
            dealt = open_.select("_fj_key", F.ceil(F.col("_fj_size") / SPLIT).cast("int").alias("_fj_blocks"))
            rows = placed.join(dealt, "_fj_key").join(sketch_and_bands, "_fj_rep")
            own = F.pmod(F.xxhash64("_fj_rep"), F.col("_fj_blocks")).cast("int")
            rows = rows.withColumns({"_fj_own": own, "_fj_other": F.explode(F.sequence(F.lit(0), F.col("_fj_blocks") - 1))})
            rows = rows.withColumns({"_fj_g1": F.least("_fj_own", "_fj_other"), "_fj_g2": F.greatest("_fj_own", "_fj_other")}).drop("_fj_other", "_fj_blocks")
            deep = deep_sketches(texts, open_.join(members, "_fj_key").select(F.col("_fj_rep").alias("_fj_id")).distinct(), width)
            words = [F.col("_fj_x")[i].alias(f"_fj_x{i}") for i in range(DEEP * 128 // LANES)]
            rows = cut(rows.join(deep.select("_fj_rep", *words), "_fj_rep"), "near-open")
            a, b = rows.alias("a"), rows.alias("b")
            same = [F.col(f"a.{c}") == F.col(f"b.{c}") for c in ("_fj_key", "_fj_g1", "_fj_g2")]
            blocks = (F.least("a._fj_own", "b._fj_own") == F.col("a._fj_g1")) & (F.greatest("a._fj_own", "b._fj_own") == F.col("a._fj_g2"))
            across = same[0] & same[1] & same[2] & blocks & (F.col("a._fj_root") < F.col("b._fj_root"))
            # Of the buckets that two documents share the first one names the pair.
            shared_keys = F.filter(F.zip_with("a._fj_bands", "b._fj_bands", lambda x, y: F.when(x == y, x)), lambda x: x.isNotNull())
            once = F.element_at(shared_keys, 1) == F.col("a._fj_key")
            pairs = a.join(b, across & _may_link("a", "b", threshold, deep=True) & once).select(F.least("a._fj_rep", "b._fj_rep").alias("_fj_a"), F.greatest("a._fj_rep", "b._fj_rep").alias("_fj_b"))
        pairs = cut(pairs.distinct(), "near-pairs")
        found = cut(verify(pairs, texts, width, threshold), "near-links")
        # What was linked before comes back as one edge a document, to its root.
        linked = components(found.union(roots.where("_fj_node <> _fj_root").select(F.col("_fj_node").alias("_fj_a"), F.col("_fj_root").alias("_fj_b"))))
        roots = cut(reps.select("_fj_rep").distinct().join(linked, F.col("_fj_rep") == F.col("_fj_node"), "left").select(F.col("_fj_rep").alias("_fj_node"), F.coalesce("_fj_root", "_fj_rep").alias("_fj_root")), "near-roots")
    by_print = reps.select(*print_of, "_fj_rep").join(roots, F.col("_fj_rep") == F.col("_fj_node")).select(*print_of, "_fj_root")
    placed = signed.select("_fj_id", *print_of).join(by_print, print_of, "left")
    return placed.select("_fj_id", "_fj_n", F.coalesce("_fj_root", "_fj_id").alias("_fj_component"))


def miss_probability(similarity: float, bands: int) -> float:
    """Chance that a pair of this similarity shares no band."""
    return math.pow(1 - similarity**ROWS, bands)


def op3_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = near_duplicates(docs).select(F.col("_fj_id").alias("doc_id"), F.col("_fj_n").alias("n_shingles"), F.col("_fj_component").alias("component_id"), (F.col("_fj_id") == F.col("_fj_component")).alias("kept"))
    bare = signatures(docs.where("doc_id IS NULL"), "text", "doc_id", WIDTH, bands_for(THRESHOLD)).select(F.col("_fj_id").alias("doc_id"), F.col("_fj_n").alias("n_shingles"), F.lit(None).cast("long").alias("component_id"), F.lit(True).alias("kept"))
    return found.unionByName(bare)
