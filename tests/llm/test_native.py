"""Mixing, sharding, line dedup and exact dedup against direct computation."""

import re
import zlib
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from fragjoin.llm import exactdedup, linededup, mixing, registry, sharding
from tests.llm import helpers
from tests.oracle import same


@pytest.mark.parametrize("name", sorted(registry.SQL))
def test_query_equals_its_sql(spark, sf, name):
    same(registry.QUERIES[name](spark, sf), sf, registry.SQL[name])


@pytest.mark.parametrize("keep", ["min", "max"])
def test_exact_dedup_edges(spark, keep):
    got = exactdedup.exact_dedup(helpers.table(spark), keep=keep).collect()
    groups = defaultdict(list)
    for r in helpers.rows():
        groups[r[1] or ""].append(r[0])
    for r in got:
        ids = [i for i in groups[r["text"] or ""] if i is not None]
        assert r["_fj_group_size"] == len(groups[r["text"] or ""])
        assert r["_fj_keep_id"] == ((min if keep == "min" else max)(ids) if ids else None)
    assert Counter(r["_fj_norm"] for r in got if r["_fj_kept"]) == Counter(groups.keys())
    assert exactdedup.exact_dedup(helpers.empty(spark)).count() == 0


def test_exact_dedup_of_one_huge_group(spark):
    """A frequent text is cut into sub-ranges; one row of it stays."""
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.when(F.col("id") < 2000, "same").otherwise(F.col("id").cast("string")).alias("text"))
    got = exactdedup.exact_dedup(docs)
    assert got.where("_fj_kept").count() == 1001
    assert got.where("text = 'same'").select("_fj_keep_id", "_fj_group_size").distinct().collect() == [(1999, 2000)]
    low = exactdedup.exact_dedup(docs, normalise=F.upper, keep="min").where("_fj_kept AND text = 'same'").collect()
    assert [r["doc_id"] for r in low] == [0]


def _lines(rows, least=10):
    key = lambda x: "".join(c.lower() if "A" <= c <= "Z" else c for c in x.strip(" \t\n\x0b\f\r"))
    held = defaultdict(set)
    for i, t in rows:
        if i is not None:
            for x in (t or "").split("\n"):
                if len(key(x)) >= least:
                    held[key(x)].add(i)
    out = []
    for i, t in rows:
        ls = (t or "").split("\n")
        left = [x for x in ls if i is None or not (len(key(x)) >= least and min(held[key(x)]) < i)]
        out.append((i, len(ls), len(ls) - len(left), "\n".join(left)))
    return sorted(out, key=repr)


def test_line_dedup_edges(spark):
    got = linededup.line_dedup(helpers.table(spark)).collect()
    mine = sorted(((r["doc_id"], r["_fj_n_lines"], r["_fj_n_dropped"], r["_fj_kept_text"]) for r in got), key=repr)
    assert mine == _lines([(r[0], r[1]) for r in helpers.rows()])
    assert linededup.line_dedup(helpers.empty(spark)).count() == 0


def test_line_dedup_with_a_line_in_every_document(spark):
    rows = [(i, f"the same common line\nown line number {i}\n\n{'THE same common LINE ' if i % 2 else 'x'}") for i in range(900)]
    rows += [(5000, "\n".join(f"own line number {i}" for i in range(200)))]
    got = linededup.line_dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted(((r["doc_id"], r["_fj_n_lines"], r["_fj_n_dropped"], r["_fj_kept_text"]) for r in got), key=repr) == _lines(rows)


def test_mixing_meets_targets(spark):
    rows = [(i, "w " * (1 + i * i % 37), f"s{i % 4}" if i % 11 else None) for i in range(3000)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string")
    got = mixing.mix(docs).collect()
    again = {(r["doc_id"], r["_fj_copies"]) for r in mixing.mix(docs.repartition(7)).collect()}
    assert again == {(r["doc_id"], r["_fj_copies"]) for r in got}
    taken, target, size = Counter(), {}, Counter()
    for r in got:
        assert r["_fj_size"] == len(r["text"].split()) and 0 <= r["_fj_copies"] <= 2
        taken[r["source"]] += r["_fj_copies"] * r["_fj_size"]
        size[r["source"]] += r["_fj_size"]
        target[r["source"]] = r["_fj_target"]
    for s in target:
        assert abs(taken[s] - target[s]) <= 37 and target[s] <= 2 * size[s] + 1e-6
    assert sum(target.values()) == pytest.approx(1.5 * sum(size.values()))
    order = sorted(k for k in target if k is not None) + [None]
    free = [s for s in order if target[s] < 2 * size[s] - 1e-6]
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(order)}
    assert len({round(target[s] / weight[s], 3) for s in free}) <= 1


def test_mixing_edges(spark):
    got = mixing.mix(helpers.table(spark)).collect()
    assert len(got) == len(helpers.rows())
    assert all(r["_fj_copies"] == 1 for r in got if r["_fj_size"] == 0)
    assert mixing.mix(helpers.empty(spark)).count() == 0
    bare = spark.createDataFrame([(1, None, None), (2, "", "a")], "doc_id long, text string, source string")
    assert sorted((r["doc_id"], r["_fj_target"], r["_fj_copies"]) for r in mixing.mix(bare).collect()) == [(1, 0.0, 1), (2, 0.0, 1)]
    assert set(mixing.mixed_rows(helpers.table(spark)).columns) == set(helpers.table(spark).columns)


def _minimax(sums, k):
    def fits(c):
        n, a = 1, 0
        for b in sums:
            if a + b > c:
                n, a = n + 1, 0
            a += b
        return n <= k

    lo, hi = max(sums), sum(sums)
    while lo < hi:
        mid = (lo + hi) // 2
        lo, hi = (lo, mid) if fits(mid) else (mid + 1, hi)
    return lo


@pytest.mark.parametrize("hot", [False, True])
def test_sharding_is_minimax_and_keeps_groups(spark, sf, hot):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    if hot:  # one text holds over a third of all bytes
        docs = docs.unionByName(spark.range(400).select((F.col("id") + 10_000).alias("doc_id"), F.lit("q" * 900).alias("text")))
    got = sharding.shard(docs).collect()
    by, slots, groups = Counter(), defaultdict(list), defaultdict(set)
    for r in got:
        assert r["_fj_size"] == len(r["text"].encode()) + 1
        by[r["_fj_shard"]] += r["_fj_size"]
        slots[r["_fj_shard"]].append(r["_fj_slot"])
        groups[r["text"]].add(r["_fj_shard"])
    assert all(sorted(v) == list(range(len(v))) for v in slots.values()) and all(len(g) == 1 for g in groups.values())
    ordered = docs.select(F.shiftrightunsigned(F.xxhash64("text"), 1).alias("k"), (F.octet_length("text") + 1).alias("b")).groupBy("k").agg(F.sum("b").alias("b")).orderBy("k").collect()
    assert max(by.values()) == _minimax([r["b"] for r in ordered], 8)
    if not hot:
        assert len(by) == 8 and min(by.values()) > 0.7 * sum(by.values()) / 8


def test_sharding_edges(spark, tmp_path):
    got = sharding.shard(helpers.table(spark), 3).collect()
    assert sorted(r["_fj_size"] for r in got) == sorted(len((r[1] or "").encode()) + 1 for r in helpers.rows())
    assert sharding.shard(helpers.empty(spark)).count() == 0
    one = sharding.shard(spark.createDataFrame([(1, "a")], "doc_id long, text string")).collect()
    assert len(one) == 1 and one[0]["_fj_slot"] == 0 and 0 <= one[0]["_fj_shard"] < 8
    sharding.write_shards(helpers.table(spark), str(tmp_path / "s"), 3)
    assert spark.read.parquet(str(tmp_path / "s")).count() == len(helpers.rows())


def test_shard_query_digests(spark, sf):
    texts = {r[0]: r[1] for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}
    for r in registry.QUERIES["op2_sharding"](spark, sf).collect():
        assert r["text_crc32"] == zlib.crc32(texts[r["doc_id"]].encode()) and r["law"] == "bytes" and r["grown_shard"] is None


def test_word_rule():
    assert len(re.findall(r"[^\x20\x09-\x0D]+", "a b c\x1cd\x0be")) == 3
