"""Approximate nearest neighbours by low-dimensional stable projections under a kd-tree.

Unit vectors are projected on ``DIMS`` Gaussian directions. The squared projected distance of a
pair divided by its squared true distance follows chi-square with ``DIMS`` degrees of freedom, so once the
next projected neighbour is farther than ``sqrt(quantile) * d_k`` (``d_k``: the k-th best true
distance so far), a point not yet seen is among the k nearest with probability at most ``MISS``.

A kd-tree cuts the projected space. Its top, fitted on the projections of at most ``SAMPLE`` vectors, deals all
vectors to cells; its lower levels, built in the cell over all its rows, go on from there. A walk hands out
leaves in growing projected distance from the query (a heap of nodes), at the top as in the cell, and ends where the
stopping test holds. A query first searches its own cell, then, with the distance found, each other cell that the walk of
the top reaches before the test ends it.

Memory of a task is bounded at every size: a cell of more than ``CELL`` rows is dealt over parts of which a
query visits each, and a cell that more than ``BLOCK`` queries visit is searched in blocks of queries. Only the rows of such
a cell are copied, once a block.

Equal vectors are one candidate that carries its k+1 smallest ids: any answer needs no more.

Defined results: null, zero and non-finite vectors, vectors with null components, null ids and
vectors of another length than most take no part, neither as query nor as candidate; ties go to
the smaller id; an empty table gives an empty result; repeated rows of one id and vector are one candidate; other columns are ignored.
"""

from __future__ import annotations

import heapq
import itertools
import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fragjoin.llm.common import cut, ship, table

DIMS, MISS, SAMPLE, CELL, BLOCK, LEAF, SEED = 8, 0.01, 200_000, 4_000, 20_000, 256, 20_240


def chi_square_quantile(p: float, dims: int) -> float:
    """For even ``dims`` the distribution function is a finite sum; bisection inverts it."""
    low, high = 0.0, 1000.0
    for _ in range(200):
        x = (low + high) / 2
        term, tail = 1.0, 0.0
        for i in range(dims // 2):
            tail += term
            term *= x / 2 / (i + 1)
        low, high = (x, high) if 1 - math.exp(-x / 2) * tail < p else (low, x)
    return high


def directions(size: int) -> np.ndarray:
    return np.random.Generator(np.random.PCG64(SEED)).standard_normal((size, DIMS))


class Tree:
    """A kd-tree: median cuts of the widest side down to ``size`` points a leaf.

    ``cover``: boxes are the regions of the cuts and cover the whole space, else they are tight around the points.
    """

    def __init__(self, points: np.ndarray, size: int, cover: bool = False):
        dims = points.shape[1]
        self.nodes: list[tuple] = []  # (side, value, left, right) or (leaf,)
        self.members: list[np.ndarray] = []
        low, high = [], []
        stack = [(np.arange(len(points)), np.full(dims, -np.inf), np.full(dims, np.inf), -1, 0)]
        while stack:
            at, lo, hi, parent, place = stack.pop()
            me = len(self.nodes)
            if parent >= 0:
                node = list(self.nodes[parent])
                node[place] = me
                self.nodes[parent] = tuple(node)
            own = points[at]
            least, most = (own.min(0), own.max(0)) if len(at) else (np.zeros(dims), np.zeros(dims))
            low.append(lo if cover else least)
            high.append(hi if cover else most)
            side = int(np.argmax(most - least))
            if len(at) <= size or most[side] == least[side]:
                self.nodes.append((len(self.members),))
                self.members.append(at)
                continue
            value = float(np.median(own[:, side]))
            if value == least[side]:
                value = float(own[:, side][own[:, side] > value].min())
            left = own[:, side] < value
            to, frm = hi.copy(), lo.copy()
            to[side] = frm[side] = value
            self.nodes.append((side, value, -1, -1))
            stack += [(at[~left], frm, hi, me, 3), (at[left], lo, to, me, 2)]
        self.low, self.high = np.array(low), np.array(high)

    def leaves(self, points: np.ndarray) -> np.ndarray:
        """The leaf whose region holds each point."""
        out = np.zeros(len(points), dtype=np.int64)
        stack = [(0, np.arange(len(points)))]
        while stack:
            at, who = stack.pop()
            node = self.nodes[at]
            if len(node) == 1:
                out[who] = node[0]
            else:
                left = points[who, node[0]] < node[1]
                stack += [(node[2], who[left]), (node[3], who[~left])]
        return out

    def walk(self, point: np.ndarray) -> Iterator[tuple[float, int]]:
        """(squared distance of its box, leaf) in growing distance."""
        heap = [(0.0, 0)]
        while heap:
            near, at = heapq.heappop(heap)
            node = self.nodes[at]
            if len(node) == 1:
                yield near, node[0]
                continue
            both = list(node[2:])
            gap = np.maximum(np.maximum(self.low[both] - point, point - self.high[both]), 0.0)
            for d, child in zip(np.einsum("ij,ij->i", gap, gap).tolist(), both, strict=True):
                heapq.heappush(heap, (d, child))

    def reach(self, point: np.ndarray, radius2: float) -> list[int]:
        """Leaves that a walk meets before its distance exceeds the radius."""
        return [leaf for _, leaf in itertools.takewhile(lambda x: x[0] <= radius2, self.walk(point))]


def project(vectors: np.ndarray, axes: np.ndarray) -> np.ndarray:
    return (vectors / np.linalg.norm(vectors, axis=1, keepdims=True)) @ axes


def search(cell: Tree, points, vectors, norms, weight, first, query, norm, place, k: int, bound2: float, factor: float) -> tuple[np.ndarray, np.ndarray]:
    """Rows of the cell and cosines, nearest first: enough rows to hold ``k`` ids.

    Leaves come in growing box distance; within them, points in the radius that the test still
    allows are verified on the original vectors.
    """
    rows, score = np.empty(0, dtype=np.int64), np.empty(0)
    for near, leaf in cell.walk(place):
        if near > factor * bound2:
            break
        idx = cell.members[leaf]
        gap = points[idx] - place
        idx = idx[np.einsum("ij,ij->i", gap, gap) <= factor * bound2]
        if not len(idx):
            continue
        cos = np.einsum("ij,j->i", vectors[idx], query) / (norms[idx] * norm)
        rows, score = np.concatenate([rows, idx]), np.concatenate([score, cos])
        keep = np.lexsort((first[rows], -score))
        held = np.cumsum(weight[rows[keep]])
        keep = keep[: int(np.searchsorted(held, k)) + 1]
        rows, score = rows[keep], score[keep]
        if weight[rows].sum() >= k:
            bound2 = min(bound2, max(0.0, 2 - 2 * score[-1]) + 1e-12)
    return rows, score


def valid(vec: Column) -> Column:
    """Usable vectors: finite components only, not all zero."""
    return vec.isNotNull() & F.forall(vec, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf")))) & F.exists(vec, lambda x: x != 0)


def nearest(rows: DataFrame, queries: Column, k: int = 5, vec: str = "embedding", id_col: str = "vec_id") -> DataFrame:
    """(query_id, rank, vec_id, score): the ``k`` nearest of every row that ``queries`` marks, by cosine."""
    spark = rows.sparkSession
    ship(spark)
    usable = rows.select(F.col(id_col).cast("long").alias("_fj_id"), F.col(vec).cast("array<double>").alias("_fj_vec"), F.coalesce(queries, F.lit(False)).alias("_fj_q")).where(F.col("_fj_id").isNotNull() & valid(F.col("_fj_vec")))
    usable = usable.withColumn("_fj_len", F.size("_fj_vec"))
    lengths = usable.groupBy("_fj_len").count().orderBy(F.desc("count"), "_fj_len").limit(1).collect()
    if not lengths:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    size = lengths[0]["_fj_len"]
    # Vectors as bytes: a compact key, equal exactly where the vectors are (no component is NaN; -0.0 becomes 0.0).
    usable = usable.where(F.col("_fj_len") == size).withColumn("_fj_vec", F.transform("_fj_vec", lambda x: F.when(x == 0, F.lit(0.0)).otherwise(x))).withColumn("_fj_key", F.xxhash64("_fj_vec")).drop("_fj_len")
    usable = cut(usable, "ann-rows")
    lead = Window.partitionBy("_fj_key", "_fj_vec").orderBy("_fj_id")
    few = usable.select("_fj_id", "_fj_key", "_fj_vec").withColumn("_fj_at", F.row_number().over(lead)).where(F.col("_fj_at") <= k + 1)
    points = few.groupBy("_fj_key", "_fj_vec").agg(F.sort_array(F.collect_set("_fj_id")).alias("_fj_ids"))
    points = cut(points.withColumn("_fj_first", F.element_at("_fj_ids", 1)), "ann-points")
    n = points.count()
    axes = directions(size)

    def place(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            if len(b):
                yield pd.DataFrame({"_fj_p": list(project(np.stack(b["_fj_vec"].to_list()), axes))})

    chosen = points.orderBy(F.xxhash64("_fj_first"), "_fj_first").limit(SAMPLE).select("_fj_vec") if n > SAMPLE else points.select("_fj_vec")
    sample = np.stack(chosen.mapInPandas(place, "_fj_p array<double>").toPandas()["_fj_p"].to_list()) if n else np.zeros((1, DIMS))
    cells = max(1, min(-(-n // CELL), len(sample) // 8))
    top = Tree(sample, -(-len(sample) // cells), cover=True)
    top.members = []
    factor = chi_square_quantile(1 - MISS, DIMS)
    asked = usable.where("_fj_q").groupBy("_fj_key", "_fj_vec").agg(F.min("_fj_id").alias("_fj_query"))

    def deal(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            if len(b):
                b["_fj_cell"] = top.leaves(project(np.stack(b["_fj_vec"].to_list()), axes))
                yield b

    in_cells = points.select("_fj_first", "_fj_ids", "_fj_vec").mapInPandas(deal, "_fj_first long, _fj_ids array<long>, _fj_vec array<double>, _fj_cell long")
    in_cells = cut(in_cells, "ann-cells")
    # One row a cell, and the top has at most SAMPLE / 8 of them.
    parts = in_cells.groupBy("_fj_cell").agg(F.ceil(F.count("*") / CELL).cast("int").alias("_fj_parts"))
    in_cells = in_cells.join(F.broadcast(parts), "_fj_cell").withColumn("_fj_part", F.pmod(F.xxhash64("_fj_first"), F.col("_fj_parts")).cast("int")).drop("_fj_parts")
    home = asked.select("_fj_query", "_fj_vec").mapInPandas(deal, "_fj_query long, _fj_vec array<double>, _fj_cell long")
    home = home.withColumns({"_fj_bound": F.lit(4.0).cast("double"), "_fj_home": F.col("_fj_cell")})
    found_schema = "_fj_query long, _fj_vec array<double>, _fj_home long, _fj_ids array<long>, _fj_score double"

    def look(_key, own: pd.DataFrame, asks: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(asks):
            if len(own):
                own = own.sort_values("_fj_first", ignore_index=True)
                vectors = np.stack(own["_fj_vec"].to_list())
                norms = np.sqrt(np.einsum("ij,ij->i", vectors, vectors))
                places = project(vectors, axes)
                weight = own["_fj_ids"].map(len).to_numpy()
                boxes = Tree(places, LEAF)
            for q, v, h, bound in zip(asks["_fj_query"], asks["_fj_vec"], asks["_fj_home"], asks["_fj_bound"], strict=True):
                v = np.asarray(v)
                if len(own):
                    norm = math.sqrt(float(np.einsum("i,i->", v, v)))
                    rows, score = search(boxes, places, vectors, norms, weight, own["_fj_first"].to_numpy(), v, norm, project(v[None], axes)[0], k + 1, bound, factor)
                    out += [(q, v, h, own["_fj_ids"].iat[r], s) for r, s in zip(rows, score, strict=True)]
                elif h == _key[0] and _key[1] == 0:
                    out.append((q, v, h, [], -2.0))  # keeps the query for the second round
        return pd.DataFrame(out, columns=["_fj_query", "_fj_vec", "_fj_home", "_fj_ids", "_fj_score"])

    def searched(asks: DataFrame) -> DataFrame:
        asks = cut(asks, "ann-asks")
        blocks = asks.groupBy("_fj_cell").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("_fj_blocks"))
        asks = asks.join(F.broadcast(blocks), "_fj_cell").join(F.broadcast(parts), "_fj_cell", "left")
        asks = asks.withColumn("_fj_block", F.pmod(F.xxhash64("_fj_query"), F.col("_fj_blocks")).cast("int"))
        asks = asks.withColumn("_fj_part", F.explode(F.sequence(F.lit(0), F.coalesce("_fj_parts", F.lit(1)) - 1))).drop("_fj_blocks", "_fj_parts")
        own = in_cells.join(F.broadcast(blocks), "_fj_cell").withColumn("_fj_block", F.explode(F.sequence(F.lit(0), F.col("_fj_blocks") - 1))).drop("_fj_blocks")
        by = ["_fj_cell", "_fj_part", "_fj_block"]
        return own.groupBy(*by).cogroup(asks.groupBy(*by)).applyInPandas(look, found_schema)

    first = cut(searched(home), "ann-first")
    tally = Window.partitionBy("_fj_query").orderBy(F.desc("_fj_score")).rowsBetween(Window.unboundedPreceding, -1)
    worst = first.withColumn("_fj_have", F.coalesce(F.sum(F.size("_fj_ids")).over(tally), F.lit(0))).groupBy("_fj_query", "_fj_home").agg(F.any_value("_fj_vec").alias("_fj_vec"), F.sum(F.size("_fj_ids")).alias("_fj_n"), F.min(F.when(F.col("_fj_have") < k + 1, F.col("_fj_score"))).alias("_fj_low"))
    worst = worst.withColumn("_fj_bound", F.when(F.col("_fj_n") >= k + 1, F.greatest(F.lit(0.0), 2 - 2 * F.col("_fj_low")) + 1e-12).otherwise(4.0))

    def spread(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            out = []
            for q, v, h, bound in zip(b["_fj_query"], b["_fj_vec"], b["_fj_home"], b["_fj_bound"], strict=True):
                out += [(q, v, c, h, bound) for c in top.reach(project(np.asarray(v)[None], axes)[0], factor * bound) if c != h]
            yield pd.DataFrame(out, columns=["_fj_query", "_fj_vec", "_fj_cell", "_fj_home", "_fj_bound"])

    others = worst.select("_fj_query", "_fj_vec", "_fj_home", "_fj_bound").mapInPandas(spread, "_fj_query long, _fj_vec array<double>, _fj_cell long, _fj_home long, _fj_bound double")
    pairs = first.select("_fj_query", "_fj_ids", "_fj_score").unionByName(searched(others).select("_fj_query", "_fj_ids", "_fj_score"))
    by = Window.partitionBy("_fj_query").orderBy(F.desc("_fj_score"), "_fj_id2")
    best = pairs.select("_fj_query", "_fj_score", F.explode("_fj_ids").alias("_fj_id2")).withColumn("_fj_r", F.row_number().over(by)).where(F.col("_fj_r") <= k + 1)
    # Each query row takes the answer of its vector, without itself.
    who = usable.where("_fj_q").select(F.col("_fj_id").alias("query_id"), "_fj_key", "_fj_vec").distinct().join(asked, ["_fj_key", "_fj_vec"]).select("query_id", "_fj_query")
    mine = who.join(best, "_fj_query").where(F.col("_fj_id2") != F.col("query_id"))
    last = Window.partitionBy("query_id").orderBy(F.desc("_fj_score"), "_fj_id2")
    return mine.withColumn("rank", F.row_number().over(last)).where(F.col("rank") <= k).select("query_id", "rank", F.col("_fj_id2").alias("vec_id"), F.col("_fj_score").alias("score"))


def op8_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nearest(table(spark, sf_dir, "embeddings"), F.pmod("vec_id", F.lit(50)) == 0)
