"""The pipeline's stages on planted cases."""

import random

from py4j.protocol import Py4JError

import corpus_pipeline
from fragjoin.llm import common
from tests.llm import helpers


def _planted(spark, path):
    random.seed(9)
    rows, labels = [], []
    for i in range(900):
        w = [f"w{int(random.expovariate(0.01))}" for _ in range(60)]
        y = int(i % 8 == 0)
        for _ in range(3 * y):
            w.insert(random.randrange(60), random.choice(["idiot", "scum", "moron"]))
        rows.append((i, " ".join(w), "en", f"s{i % 3}", 1))
        if i % 2 == 0:
            labels.append((i, 1, y))
    rows += [(2000 + i, rows[1][1], "en", "s0", 1) for i in range(40)]  # copies
    rows += [(3000 + i, " ".join(rows[3][1].split()[:-1] + [f"end{i}"]), "en", "s1", 1) for i in range(40)]  # near copies
    rows += [(4000, None, None, None, None), (None, "no id here at all", "en", "s2", 1)]
    return helpers.write(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long"), spark.createDataFrame(labels, "doc_id long, quality int, toxic int"), path)


def test_stages_act(spark, tmp_path):
    sf = _planted(spark, tmp_path)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    seen = []
    for n, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, sf)
        if n < 4:
            assert out.columns == docs.columns
        out.write.parquet(f"{tmp_path}/{n}")
        docs = spark.read.parquet(f"{tmp_path}/{n}")
        seen.append([r["doc_id"] for r in docs.select("doc_id").collect()])
    clean = {i for i in range(900) if i % 8}
    assert clean <= set(seen[0]) and len(set(seen[0]) & {i for i in range(900) if i % 8 == 0}) <= 6
    assert len(set(seen[1]) & {1, *range(2000, 2040)}) == 1 and 1 in seen[1]
    assert set(seen[2]) & {3, *range(3000, 3040)} == {3}
    assert clean <= set(seen[2]) and None in seen[2] and 4000 in seen[2]
    assert len(seen[3]) == len(seen[4]) and set(seen[3]) <= set(seen[2]) and max(map(seen[3].count, set(seen[3]))) <= 2


def test_pipeline_of_nothing(spark, tmp_path):
    empty = spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")
    sf = helpers.write(empty, spark.createDataFrame([], "doc_id long, quality int, toxic int"), tmp_path)
    assert corpus_pipeline.run(spark, sf).count() == 0


def test_driver_gives_memory_back_between_phases(spark, monkeypatch):
    def full_collections():
        return sum(b.getCollectionCount() for b in spark._jvm.java.lang.management.ManagementFactory.getGarbageCollectorMXBeans() if "Young" not in b.getName())

    before = full_collections()
    assert common.cut(spark.range(10), "test-settle").count() == 10
    assert full_collections() > before
    assert "Trim native heap" in common.trim_jvm(spark)

    def absent(_):
        raise Py4JError("no such command")

    monkeypatch.setattr(common, "trim_jvm", absent)
    assert common.cut(spark.range(3), "test-settle").count() == 3
