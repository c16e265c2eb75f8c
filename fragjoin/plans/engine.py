"""Front door: run a block with a named method over the tables of a folder."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from fragjoin.plans import allocate, baselines, execute
from fragjoin.plans.block import Block
from fragjoin.sources import catalog

METHODS = ("ridgrid", "pairgrid", "auto", "fullpart", "exchange", "single", "default")


def choose(block: Block, sizes: dict[str, int], m: int, method: str = "auto", pair_size: str = "sum", how: str = "range") -> execute.Layout:
    """Grid of ``m`` units. ``auto``: the pair form where an equality ties two tables, record ids otherwise."""
    pair = allocate.pick_pair(block, sizes)
    if pair is None or method == "ridgrid":
        return execute.ridgrid(block.tables, allocate.symmetric(sizes, m))
    return execute.pairgrid(block.tables, pair, allocate.symmetric_pair(sizes, pair, m, pair_size), how)


def run(spark: SparkSession, sf_dir: str, block: Block, method: str = "auto", m: int = 10, mode: str = "tagged", hint: str = "shuffle_hash", **more) -> DataFrame:
    with_rid = method in ("ridgrid", "pairgrid", "auto")
    inputs = more.pop("inputs", None) or {t: catalog.load(spark, sf_dir, t, with_rid) for t in block.tables}
    if method == "exchange":
        return baselines.exchange(block, inputs)
    if method == "default":
        return baselines.spark_default(block, inputs)
    if method == "single":
        return baselines.single(block, inputs)
    rows = more.pop("rows", None) or catalog.rows(spark, sf_dir, block.tables)
    other = catalog.measured({t: execute.narrowed(block, t, inputs[t]).drop(catalog.FILE, catalog.ROW) for t in rows if t not in catalog.WIDTHS})
    sizes = {t: n * catalog.WIDTHS[t] if t in catalog.WIDTHS else other[t] for t, n in rows.items()}
    if method == "fullpart":
        pair = allocate.pick_pair(block, sizes)
        return baselines.fullpart(block, baselines.prepare_fullpart(block, inputs, m, pair), pair)
    ready = more.pop("ready", None)
    layout = more.pop("layout", None) or choose(block, sizes, m, method, **more)
    if mode == "prepared":
        pair, q = layout.dims[0]
        return execute.prepared(block, ready or execute.prepare_pair(block, inputs, pair, q), layout, rows)
    if mode == "union":
        return execute.union(block, inputs, layout, rows)
    return execute.tagged(block, inputs, layout, rows, hint, sizes=other)
