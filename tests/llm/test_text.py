"""Near-dedup, BPE, token counts, personal data, toxicity and neighbours against brute force, libraries and held-out labels."""

import hashlib
import random
import re
import time
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from fragjoin.llm import ann, bpe, neardup, pii, registry, tokencount, toxicity
from tests.llm import helpers


def _components(rows, top):
    def shingles(t):
        w = (t or "").encode().lower().split()
        return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])

    sets = {i: shingles(t) for i, t in rows if i is not None}
    root = {i: i for i in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    ids = sorted(sets)
    for n, i in enumerate(ids):
        for j in ids[:n]:
            both = len(sets[i] & sets[j])
            if both and 100 * both >= top * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                root[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), find(i)) for i in ids}


def _near_rows():
    random.seed(8)
    base = [f"w{random.randint(0, 400)}" for _ in range(300)]
    rows = [(0, " ".join(base))]
    for i in range(1, 60):  # copies with few to many changed words around one base
        w = list(base)
        for _ in range(random.randint(0, 14)):
            w[random.randrange(300)] = f"n{random.random()}"
        rows.append((1000 - i, " ".join(w)))
    rows += [(2000 + i, " ".join(f"u{random.randint(0, 10**6)}" for _ in range(random.randint(1, 60)))) for i in range(40)]
    return rows


@pytest.mark.parametrize("top", [80, 85])
def test_near_dedup_against_all_pairs(spark, top):
    rows = _near_rows() + [(r[0], r[1]) for r in helpers.rows() if r[0] is None or r[0] < 100]
    rows = [r for r in rows if r[0] != 0] + [(3000, rows[0][1])]
    got = neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), threshold=top / 100).collect()
    want = _components(rows, top)
    assert {r["_fj_id"]: (r["_fj_n"], r["_fj_component"]) for r in got} == want


def test_near_dedup_query_and_empty(spark, sf):
    rows = [tuple(r) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    want = _components(rows, 85)
    for r in registry.QUERIES["op3_near_dedup"](spark, sf).collect():
        assert (r["n_shingles"], r["component_id"]) == want[r["doc_id"]] and r["kept"] == (r["doc_id"] == r["component_id"])
    assert neardup.near_duplicates(helpers.empty(spark)).count() == 0


def test_near_dedup_counts_shingles_of_rows_without_id(spark, tmp_path):
    rows = [(None, "a b c d e f g"), (None, "a b c d e f g"), (None, "short"), (None, None), (1, "a b c d e f g")]
    sf = helpers.write(spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame([], "doc_id long, toxic int"), tmp_path)
    got = registry.QUERIES["op3_near_dedup"](spark, sf).collect()
    assert sorted(r["n_shingles"] for r in got if r["doc_id"] is None) == [0, 1, 3, 3]
    assert all(r["component_id"] is None and r["kept"] for r in got if r["doc_id"] is None)


def test_near_dedup_workers_keep_no_words(spark):
    """Workers live on through later stages; what a pass has cached goes with it."""

    def kept(batches):
        yield from (pa.RecordBatch.from_arrays([pa.array([len(neardup._WORDS)] * b.num_rows, pa.int64())], names=["n"]) for b in batches)

    docs = spark.createDataFrame([(i, " ".join(f"w{i}x{j}" for j in range(50))) for i in range(200)], "doc_id long, text string")
    assert neardup.signatures(docs, "text", "doc_id", neardup.WIDTH, 4).where("_fj_n = 46").count() == 200
    for _ in range(3):  # several tasks, so that workers of the pass are met
        assert {r["n"] for r in spark.range(64, numPartitions=8).mapInArrow(kept, "n long").collect()} == {0}


def test_posterior_table():
    few = neardup.min_agreements(0.85)
    assert few == sorted(few) and few[-1] <= 128 * (1 + 3 * 0.85) / 4
    assert neardup.miss_probability(0.85, neardup.bands_for(0.85)) <= 3.1e-5


def test_bpe_is_the_library_and_round_trips(spark, sf):
    enc = bpe.encoding(bpe.default_path(bpe.RANKS))
    rows = {r[0]: r[1] for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}
    for r in registry.QUERIES["op6_bpe"](spark, sf).collect():
        ids = enc.encode_ordinary(rows[r["doc_id"]])
        assert r["n_tokens"] == len(ids) and r["ids_sha256"] == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(rows[r["doc_id"]].encode()).hexdigest()
    got = bpe.decode_column(bpe.encode_column(helpers.table(spark))).collect()
    assert all(bytes(r["_fj_bytes"]).decode() == (r["text"] or "") for r in got)
    assert bpe.round_trip(helpers.table(spark), with_ids=True).where(F.size("ids") != F.col("n_tokens")).count() == 0
    assert bpe.round_trip(helpers.empty(spark)).count() == 0


def test_bpe_hands_rows_on_in_bounded_batches():
    enc = bpe.encoding(bpe.default_path(bpe.RANKS))
    texts = [None, "", *(f"some words of text {i} " * 400 for i in range(600)), "x"]
    whole = pa.RecordBatch.from_arrays([pa.array(range(len(texts))), pa.array(texts)], names=["doc_id", "text"])
    got = list(bpe.digests(iter([whole, whole.slice(0, 0)]), enc, with_ids=True))
    most = max(len(enc.encode_ordinary(t or "")) for t in texts)
    assert len(got) > 4 and all(sum(b.column("n_tokens").to_pylist()) < bpe.CHUNK + most for b in got)
    rows = [r for b in got for r in b.to_pylist()]
    assert [r["doc_id"] for r in rows] == list(range(len(texts)))
    assert all(r["ids"] == enc.encode_ordinary(t or "") and r["n_tokens"] == len(r["ids"]) for r, t in zip(rows, texts, strict=True))
    assert all(r["decoded_sha256"] == hashlib.sha256((t or "").encode()).hexdigest() for r, t in zip(rows, texts, strict=True))


def test_safe_parts_change_no_id():
    enc = bpe.encoding(bpe.default_path(bpe.RANKS))
    random.seed(2)
    for _ in range(200):
        t = "".join(random.choice(["a", " ", "\n", "  ", "é", "1", ".", " ", "'ll", "\x85", " "]) for _ in range(random.randint(0, 400)))
        parts = list(bpe.safe_parts(t, 16))
        assert "".join(parts) == t and [i for p in parts for i in enc.encode_ordinary(p)] == enc.encode_ordinary(t)


def _reference():
    import tokenizers

    t = tokenizers.Tokenizer.from_file(tokencount.default_path())
    return lambda s: len(t.encode(s, add_special_tokens=False).ids)


def test_counts_at_every_prefix_are_the_library_s():
    ref, c = _reference(), tokencount.counter(tokencount.default_path())
    random.seed(11)
    letters = [*"abetTh  \n\t\r'\x0b\x1c\x85  .,!-19²éßж中🙂́", "'s", "'ll", "<|endoftext|>", " the", "ation"]
    for _ in range(400):
        s = "".join(random.choice(letters) for _ in range(random.randint(0, 24)))
        p = c.prefixes(s)
        want = [ref(s[:q]) for q in range(len(s) + 1)]
        assert [p.at(q) for q in range(len(s) + 1)] == want and c.count(s) == want[-1] == len(p)
        for budget in (0, want[-1] // 2, want[-1]):
            assert p.longest(budget) == max(q for q, k in enumerate(want) if k <= budget)


def test_token_count_query(spark, sf):
    ref = _reference()
    rows = {r[0]: r[1] for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}
    for r in registry.QUERIES["op10_token_counts"](spark, sf).collect():
        t = rows[r["doc_id"]]
        assert r["n_tokens"] == ref(t) and r["n_bytes"] == len(t.encode()) and r["over_limit"] == (ref(t) > 1024)
        assert ref(t[: r["fit_chars"]]) <= 1024 and (r["fit_chars"] == len(t) or ref(t[: r["fit_chars"] + 1]) > 1024)
    got = tokencount.token_counts(helpers.table(spark)).collect()
    assert sorted(r["n_tokens"] for r in got) == sorted(ref(r[1] or "") for r in helpers.rows())
    assert tokencount.token_counts(helpers.empty(spark)).count() == 0


PLAIN = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def _plain(text):
    def good(k, s):
        d = pii.only_digits(s)
        return {"email": True, "ip": k != "ip" or all(int(p) <= 255 for p in s.split(".")), "card": 16 <= len(d) <= 19 and pii.luhn(d), "phone": 8 <= len(d) <= 15}[k]

    return {k: [m.span() for m in re.finditer(p, text) if good(k, m[0])] for k, p in PLAIN.items()}


def test_base_spans_are_the_plain_patterns():
    random.seed(5)
    for _ in range(8000):
        t = "".join(random.choice("a1290@@..-- +()é\n%5") for _ in range(random.randint(0, 40)))
        assert pii.base_spans(t) == _plain(t), t
    assert pii.luhn("4111111111111111") and not pii.luhn("4111111111111112")


def test_personal_data_query_and_edges(spark, sf):
    rows = {r[0]: r[1] for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}
    for r in registry.QUERIES["op9_pii"](spark, sf).collect():
        want = _plain(rows[r["doc_id"]])
        text = ",".join(f"{k}:{a}:{b}" for k in pii.KINDS for a, b in want[k])
        assert r["base_sha256"] == hashlib.sha256(text.encode()).hexdigest() and [r[f"n_{k}"] for k in pii.KINDS] == [len(want[k]) for k in pii.KINDS]
        assert set(text.split(",")) <= set(r["spans"].split(",")) or not text
    docs = [(i, f"call my phone 415-555-{1000 + i} today", None) for i in range(30)] + [(100 + i, f"phone +1 (415) 555-{2000 + i} please", None) for i in range(60)] + [(300, None, None), (301, "version 1.2.3.4.5 and a@b", None)]
    got = {r["doc_id"]: r for r in pii.find(spark.createDataFrame(docs, "doc_id long, text string, spans string")).collect()}
    assert got[3]["n_phone"] == 0 and got[3]["spans"] == "phone:14:26" and got[100]["spans"].startswith("phone:6:")
    assert got[300]["spans"] == "" and got[300]["base"] == ""
    assert pii.find(helpers.empty(spark)).count() == 0


def test_expectation_maximisation_ranks_labelers():
    good, bad = "phone|0|0,1,0,1,0|24", "phone|0|0,-1,-1,-1,-1|24"
    cases = {"phone|1|1,1,0,1,0|24": 500, good: 50, bad: 400}
    soft = pii.estimate(cases)
    assert soft["phone|1|1,1,0,1,0|24"] == 1 and soft[good] > 0.9 > 0.1 > soft[bad]
    score = pii.classify(cases, soft)
    assert score[good] > pii.ACCEPT > score[bad]


def test_toxicity_on_held_out_rows(spark, tmp_path):
    random.seed(6)
    toxic = ["idiot", "scum", "moron", "trash"]
    rows, labels = [], []
    for i in range(1200):
        w = [f"w{int(random.expovariate(0.02))}" for _ in range(random.randint(20, 200))]
        y = int(i % 6 == 0)
        for _ in range(3 * y):
            w.insert(random.randrange(len(w)), random.choice(toxic))
        rows.append((i, " ".join(w)))
        labels.append((i, 1, y))
    rows += [(5000, None), (5001, ""), (None, "x")]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    got = registry.QUERIES["op7_toxicity"](spark, str(tmp_path)).collect()
    assert len(got) == len(rows) and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.7) for r in got)
    tally = Counter((r["doc_id"] % 6 == 0, r["predicted"]) for r in got if r["held_out"] and r["doc_id"] < 1200)
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in got if r["doc_id"] is not None)
    assert tally[True, 1] >= 0.95 * (tally[True, 0] + tally[True, 1]) and tally[False, 1] <= 0.01 * tally[False, 0]


def _phrases(spark):
    """Ordinary words everywhere; ``red fox`` side by side in toxic texts only, so no single word tells."""
    random.seed(8)
    rows, labels = [], []
    for i in range(600):
        w = [f"w{random.randrange(12)}" for _ in range(40)]
        y = int(i % 4 == 0)
        for _ in range(3):
            k = random.randrange(len(w))
            w[k:k] = ["red", "fox"] if y else ["fox", "w1", "red", "w2"]
        rows.append((i, " ".join(w)))
        labels.append((i, y))
    return spark.createDataFrame(rows, "doc_id long, text string"), spark.createDataFrame(labels, "doc_id long, toxic int")


def test_toxicity_of_a_pair_of_ordinary_words(spark):
    docs, labels = _phrases(spark)
    judge = toxicity.train(docs, labels, ~toxicity.held_out())
    got = toxicity.score_column(docs.where(toxicity.held_out()), judge).collect()
    tally = Counter((r["doc_id"] % 4 == 0, r["_fj_score"] >= 0.7) for r in got)
    assert tally[True, True] >= 0.95 * (tally[True, True] + tally[True, False]) and not tally[False, True]


class PlainModels:
    """Class-conditional Kneser-Ney by plain dictionaries over (text, toxic) rows."""

    def __init__(self, rows):
        self.pairs = [Counter(), Counter()]
        for t, y in rows:
            w = toxicity.units(t)
            self.pairs[y].update(zip(["", *w[:-1]], w, strict=bool(w)))
        self.pool = self.pairs[0] + self.pairs[1]
        d = toxicity.DISCOUNT
        total = min(map(len, self.pairs))
        self.scale = [total / len(p) for p in self.pairs]
        self.words = [Counter(w for _, w in p) for p in self.pairs]
        self.fronts = [Counter(w[:6] for _, w in p) for p in self.pairs]
        self.shared, self.shared_front = Counter(w for _, w in self.pool), Counter(w[:6] for _, w in self.pool)
        self.kept = lambda n, y: max(n * self.scale[y] - d, 0.0)
        self.mass = lambda of, y: sum(min(n * self.scale[y], d) for n in of[y].values()) / total
        self.total = total

    def front(self, f, y):
        shared = (self.shared_front[f] + 1) / (len(self.pool) + len(self.shared_front) + 1)
        return self.kept(self.fronts[y][f], y) / self.total + self.mass(self.fronts, y) * shared

    def part(self, w):
        same = [x for x in self.shared if x[:6] == w[:6]]
        return (self.shared[w] + 1) / (self.shared_front[w[:6]] + len(same) + 1)

    def word(self, w, y):
        return self.kept(self.words[y][w], y) / self.total + self.mass(self.words, y) * self.front(w[:6], y) * self.part(w)

    def continuation(self, w):
        return (self.shared_front[w[:6]] + 1) / (len(self.pool) + len(self.shared_front) + 1) * self.part(w)

    def pair(self, u, w, y):
        n = sum(k for (a, _), k in self.pairs[y].items() if a == u) * self.scale[y]
        rest = sum(min(k * self.scale[y], toxicity.DISCOUNT) for (a, _), k in self.pairs[y].items() if a == u) + toxicity.STRENGTH
        after = {b: k for (a, b), k in self.pool.items() if a == u}
        shared = self.continuation(w)
        if after:
            shared = (max(after.get(w, 0) - toxicity.DISCOUNT, 0) + toxicity.DISCOUNT * len(after) * shared) / sum(after.values())
        return (self.kept(self.pairs[y][u, w], y) + rest * shared) / (n + toxicity.STRENGTH)


def _texts():
    random.seed(9)
    texts = [(" ".join(random.choice(["a", "bb", "idiotic", "idiots", f"rare{i}{random.randrange(99)}", "the", "of."]) for _ in range(30)), i % 3 == 0) for i in range(24)]
    return [(t, int(y)) for t, y in texts] + [("the zorgle the", 1), ("", 0), ("... a", 0)]


def _models(texts):
    return toxicity.models([t for t, _ in texts], np.array([y for _, y in texts]), np.arange(len(texts)) % 2)


@pytest.mark.parametrize("m", [0, 1, 2])
def test_toxicity_ratios_are_those_of_plain_models(m):
    texts = _texts()
    plain = PlainModels([r for i, r in enumerate(texts) if m == toxicity.BOTH or i % 2 != m])
    got = _models(texts)[m]

    def ratio(held, word):
        value, known = toxicity.Table(*held).find(np.array([toxicity.hashed(word)], dtype=np.uint64))
        assert known[0]
        return float(value[0])

    for w in plain.shared:
        assert ratio(got.words, w) == pytest.approx(np.log(plain.word(w, 1) / plain.word(w, 0)), abs=1e-4)
    pairs = toxicity.Table(*got.pairs)
    for u, w in plain.pool:
        name = np.array([toxicity.hashed(u)], dtype=np.uint64) if u else np.array([toxicity.START])
        key = toxicity.pair_hash(name, np.array([toxicity.hashed(w)], dtype=np.uint64))
        assert float(pairs.find(key)[0][0]) == pytest.approx(np.log(plain.pair(u, w, 1) / plain.pair(u, w, 0)), abs=1e-4)
    # What was never seen: a word of known letters, one of unknown letters, a pair.
    assert "idioticest" not in plain.shared
    assert ratio(got.fronts, "idioti") == pytest.approx(np.log(plain.word("idioticest", 1) / plain.word("idioticest", 0)), abs=1e-4)
    assert got.unseen == pytest.approx(np.log(plain.word("qqq", 1) / plain.word("qqq", 0)), abs=1e-6)
    assert ratio(got.after, "the") == pytest.approx(np.log(plain.pair("the", "qqq", 1) / plain.pair("the", "qqq", 0)), abs=1e-4)
    if m == toxicity.BOTH:
        assert len(got.pairs[0]) == len(plain.pool) and len(got.words[0]) == len(plain.shared)  # every unit, however rare


def test_toxicity_table_finds_what_it_holds():
    g = np.random.default_rng(4)
    for n in (0, 1, 2, 1000):
        names = np.unique(g.integers(1, 2**64 - 1, n, dtype=np.uint64))
        names[: n // 2] = np.unique(names[: n // 2] >> np.uint64(20))[: n // 2]  # crowded buckets
        names = np.unique(names)
        table = toxicity.Table(names, np.arange(len(names), dtype=np.float32))
        value, known = table.find(names)
        assert known.all() and (value == np.arange(len(names))).all()
        other = np.setdiff1d(names + np.uint64(1), names)
        assert not table.find(other)[1].any()


def test_toxicity_probabilities_sum_to_one():
    plain = PlainModels(_texts())
    unseen = [plain.kept(0, 0)]
    assert unseen == [0.0]
    for y in (0, 1):
        fronts = sum(plain.front(f, y) for f in plain.shared_front) + plain.front("######", y)
        assert fronts == pytest.approx(1)
        shared = sum(plain.continuation(w) for w in plain.shared)
        assert 0.5 < shared < 1


def test_toxicity_evidence_of_texts():
    texts = _texts()
    got = _models(texts)[toxicity.BOTH]
    plain = PlainModels(texts)
    asked = ["the idiots of the zorgle", None, "", " ... ", "x " * 5_000, "THE, zorgle! qqq the the"]
    for chunk in (2, toxicity.CHUNK):
        old, toxicity.CHUNK = toxicity.CHUNK, chunk
        rows = toxicity.Reader(got).evidence(asked)
        toxicity.CHUNK = old
        for t, row in zip(asked, rows, strict=True):
            w = toxicity.units(t or "")
            if not w:
                assert not row.any()
                continue
            word = np.array([np.log(plain.word(x, 1) / plain.word(x, 0)) for x in w[:50]])
            pair = np.array([np.log(plain.pair(u, x, 1) / plain.pair(u, x, 0)) for u, x in zip(["", *w[:49]], w[:50], strict=False)])
            if len(w) > 50:
                assert row[0] == pytest.approx(word[0], abs=1e-4)
                continue
            mixed = [np.log(1 + toxicity.RATE * (np.exp(x) - 1)) for x in (word, pair)]
            want = [word.mean(), mixed[0].mean(), mixed[0].sum() / np.sqrt(len(w)), pair.mean(), mixed[1].mean()]
            assert row == pytest.approx(want, abs=1e-3)


def test_toxicity_sample_is_bounded(spark):
    docs, labels = _phrases(spark)
    docs = docs.unionByName(docs.limit(100))  # repeated rows count once
    rows, shares = toxicity.sample(docs, labels, "text", "doc_id", "toxic", 50, 1 << 30)
    assert Counter(r["toxic"] for r in rows.collect()) == {0: 50, 1: 50} and shares == {0: 450, 1: 150}
    size = len(docs.first()["text"])
    rows, _ = toxicity.sample(docs, labels, "text", "doc_id", "toxic", 50, 10 * size)
    assert all(5 <= n <= 20 for n in Counter(r["toxic"] for r in rows.collect()).values())


def test_toxicity_of_small_samples_marks_no_ordinary_texts():
    """Models of half of a small sample give much less evidence than the model of all: no scale to calibrate by."""
    marked = missed = 0
    for seed in range(9, 14):
        r = random.Random(seed)
        texts, toxic = [], np.arange(900) % 8 == 0
        for y in toxic:
            w = [f"w{int(r.expovariate(0.01))}" for _ in range(60)]
            for _ in range(3 * y):
                w.insert(r.randrange(60), r.choice(["idiot", "scum", "moron"]))
            texts.append(" ".join(w))
        few = np.flatnonzero((np.arange(900) % 16 == 0) | (np.arange(900) % 4 == 1))
        half = np.array([toxicity.half_of(int(i)) for i in few])
        judge = toxicity.fitted(pa.array([texts[i] for i in few]), pa.array(toxic[few].astype(int)), pa.array(half), 0.2)
        kept = toxicity.restored(toxicity.stored(judge))
        score = kept.curve.score(toxicity.Reader(kept.ratios).evidence(texts))
        marked, missed = marked + (score[~toxic] >= toxicity.CUT).sum(), missed + (score[toxic] < toxicity.CUT).sum()
    assert marked <= 8 and missed <= 8, (marked, missed)  # of 3935 and 565


def test_toxicity_passes_clashing_columns_and_long_texts(spark):
    docs, labels = _phrases(spark)
    judge = toxicity.train(docs, labels)
    odd = spark.createDataFrame([(1, None, "a", 1.0), (1, "red fox " * 200_000, "b", 2.0), (None, "", "c", None)], "doc_id long, text string, label string, score double")
    got = toxicity.score_column(odd, judge).collect()
    assert [(r["label"], r["score"]) for r in got] == [("a", 1.0), ("b", 2.0), ("c", None)]
    assert got[0]["_fj_score"] == got[2]["_fj_score"] < 0.7 < got[1]["_fj_score"]


def test_toxicity_without_labels(spark):
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    judge = toxicity.train(helpers.table(spark), labels)
    assert {r["_fj_score"] for r in toxicity.score_column(helpers.table(spark), judge).collect()} == {0.0}
    assert toxicity.score_column(helpers.empty(spark), judge).count() == 0


def _vectors():
    g = np.random.default_rng(3)
    v = [g.normal(size=16).astype("float32").tolist() for _ in range(400)]
    rows = [(i, x, 1) for i, x in enumerate(v)] + [(1000 + i, v[0], 1) for i in range(300)]  # one vector hundreds of times
    odd = [(2000, None, 1), (2050, [0.0] * 16, 1), (2100, [float("nan")] + v[1][1:], 1), (2150, [None] + v[1][1:], 1), (2200, [float("inf")] * 16, 1), (2250, v[3][:8], 1), (None, v[4], 1)]
    return rows, odd


def test_neighbours_against_brute_force(spark):
    rows, odd = _vectors()
    df = spark.createDataFrame(rows + odd, "vec_id long, embedding array<float>, label int")
    got = {}
    for r in ann.nearest(df, F.pmod("vec_id", F.lit(50)) == 0).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    v = np.array([r[1] for r in rows], dtype="float32").astype(float)
    ids, norm = np.array([r[0] for r in rows]), np.sqrt((v * v).sum(1))
    asked = [i for i in ids if i % 50 == 0]
    assert sorted(got) == sorted(asked)
    hit = 0
    for q in asked:
        at = int(np.flatnonzero(ids == q)[0])
        cos = v @ v[at] / (norm * norm[at])
        cos[at] = -9
        best = np.lexsort((ids, -np.round(cos, 12)))[:5]
        mine = sorted(got[q])
        assert [r for r, *_ in mine] == [1, 2, 3, 4, 5]
        assert all(abs(s - cos[int(np.flatnonzero(ids == i)[0])]) < 1e-12 for _, i, s in mine)
        hit += len(set(ids[best]) & {i for _, i, _ in mine})
    assert hit >= 0.95 * 5 * len(asked)
    assert [i for _, i, _ in sorted(got[0])] == [1000, 1001, 1002, 1003, 1004]


def test_tree_walks_leaves_in_growing_distance():
    g = np.random.default_rng(5)
    points = np.concatenate([g.normal(size=(700, 4)), np.zeros((50, 4))])
    tree, cover = ann.Tree(points, 20), ann.Tree(points, 20, cover=True)
    assert sorted(np.concatenate(tree.members)) == list(range(750))
    for q in g.normal(size=(20, 4)):
        walked = list(tree.walk(q))
        assert [d for d, _ in walked] == sorted(d for d, _ in walked) and len(walked) == len(tree.members)
        for d, leaf in walked:
            assert d <= ((points[tree.members[leaf]] - q) ** 2).sum(1).min() + 1e-12
        assert next(cover.walk(q)) == (0.0, cover.leaves(q[None])[0])
    assert all(i in cover.members[leaf] for i, leaf in enumerate(cover.leaves(points)))


def test_neighbours_over_parts_and_blocks(spark, monkeypatch):
    """Cells dealt over parts and searched in blocks of queries give the same answer."""
    rows, _ = _vectors()
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    want = sorted(map(tuple, ann.nearest(df, F.pmod("vec_id", F.lit(50)) == 0).collect()))
    monkeypatch.setattr(ann, "CELL", 60)
    monkeypatch.setattr(ann, "SAMPLE", 64)
    monkeypatch.setattr(ann, "BLOCK", 3)
    got = sorted(map(tuple, ann.nearest(df, F.pmod("vec_id", F.lit(50)) == 0).collect()))
    assert len(got) == len(want) and len(set(got) & set(want)) >= 0.95 * len(want)


def test_neighbours_of_little(spark):
    few = spark.createDataFrame([(0, [1.0, 0.0]), (50, [1.0, 1.0]), (7, [0.0, 2.0])], "vec_id long, embedding array<float>")
    got = ann.nearest(few, F.col("vec_id") % 50 == 0).orderBy("query_id", "rank").collect()
    assert [(r["query_id"], r["vec_id"]) for r in got] == [(0, 50), (0, 7), (50, 0), (50, 7)]
    assert ann.nearest(few.where("vec_id < 0"), F.lit(True)).count() == 0


def test_chi_square():
    assert ann.chi_square_quantile(0.95, 8) == pytest.approx(15.507, abs=1e-3)


LONG = {"letters": "x" * 10**6, "digits": "1234567890" * 10**5, "spaces": " " * 10**6 + "a", "line feeds": "abcdefgh" + "\n" * 10**6, "mixed": "é中" * 10**5 + "\t\n" * 10**5, "parts": "0" * 10**5 + ".1.2.3 " + "1." * 10**5}


@pytest.mark.parametrize("name", sorted(LONG))
def test_long_runs_take_seconds(spark, tmp_path, name):
    """Every operator on texts, pieces and lines of 10^5 to 10^6 code points."""
    docs = spark.createDataFrame([(0, LONG[name]), (1, LONG[name]), (2, "a b"), (3, None)], "doc_id long, text string").selectExpr("*", "'en' lang", "'s' source", "0L n_chars")
    sf = helpers.write(docs, spark.createDataFrame([(0, 1, 0), (2, 1, 1)], "doc_id long, quality int, toxic int"), tmp_path)
    for q in ("op2_sharding", "op3_near_dedup", "op4_line_dedup", "op5_exact_dedup", "op6_bpe", "op9_pii", "op10_token_counts"):
        start = time.perf_counter()
        assert registry.QUERIES[q](spark, sf).count() >= 4
        assert time.perf_counter() - start < 90, q


def test_long_runs_count_as_the_library_counts():
    ref, c = _reference(), tokencount.counter(tokencount.default_path())
    for t in ("x" * 3000, "abcdefgh" + "\n" * 3000, " " * 3000 + "a", "12" * 1500, "\t\n" * 1500 + "b", "a" + "\n " * 900, "'" * 2000 + "ll", "é" * 2000):
        assert c.count(t) == ref(t)
        for limit in (5, 64, 333):
            want = max(q for q in range(len(t) + 1) if q < 40 or ref(t[:q]) <= limit) if len(t) < 50 else None
            got = c.prefixes(t).longest(limit)
            assert ref(t[:got]) <= limit and (want is None or got == want)
            assert all(ref(t[:q]) > limit for q in (*range(got + 1, min(got + 40, len(t) + 1)), len(t)) if q <= len(t) and ref(t) > limit)


def test_internet_addresses_of_many_digits():
    for t in ("0" * 10**5 + ".1.2.3", "1" * 10**5 + ".1.2.3", "000255.0.0.00001", "256.1.1.1"):
        spans = pii.base_spans(t)["ip"]
        assert spans == ([(0, len(t))] if t[0] == "0" else [])
