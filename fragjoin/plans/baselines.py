"""What the work-unit methods are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame

from fragjoin.plans import aggregate, execute
from fragjoin.plans.block import Block


def exchange(block: Block, inputs: dict[str, DataFrame]) -> DataFrame:
    """Repartition base and intermediate results on every join column (sort-merge joins, no broadcast)."""
    return execute.plain(block, inputs, "merge")


def spark_default(block: Block, inputs: dict[str, DataFrame]) -> DataFrame:
    return execute.plain(block, inputs)


def single(block: Block, inputs: dict[str, DataFrame]) -> DataFrame:
    """One worker for everything: the denominator of speed-ups. By definition it does not scale."""
    return execute.plain(block, {t: df.coalesce(1) for t, df in inputs.items()}, "shuffle_hash")


def prepare_fullpart(block: Block, inputs: dict[str, DataFrame], m: int, pair: tuple[str, str]) -> dict[str, DataFrame]:
    """The two largest tables bucketed and sorted on their join column; what no single layout can align is kept whole.

    This cost is the baseline's own and is not counted in its timings.
    """
    return execute.prepare_pair(block, inputs, pair, m)


def fullpart(block: Block, inputs: dict[str, DataFrame], pair: tuple[str, str]) -> DataFrame:
    """The block over prepared tables: the pair joins bucket by bucket, the other tables reach every worker whole."""
    return aggregate.direct(execute.join_prepared(block, inputs, pair), block.group_by, block.aggs)
