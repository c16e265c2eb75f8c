"""Units that read their own segments from shared storage and join them in Arrow: no exchange of input.

Each task is one unit: it opens the tables' Parquet files, reads only the row groups and columns
its segments need, filters each segment as it is read, joins them by hash or by merging, and hands the rows to the partial
aggregate in the same task. It holds one unit's segments: choose units of bounded size. Files are opened by path or through
the address of a file system that Arrow knows, so every worker must be able to reach them.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.parquet as pq
from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession

from fragjoin.plans import execute
from fragjoin.plans.block import Block
from fragjoin.plans.scratch import ship
from fragjoin.plans.workunits import UNIT, grid


COMPARISON = re.compile(r"^\s*(\w+)\s*(<=|>=|<>|!=|<|>|=)\s*(?:timestamp_ntz\s*)?('[^']*'|-?\d+(?:\.\d+)?)\s*$", re.I)
COMPARE = {"<=": pc.less_equal, ">=": pc.greater_equal, "<": pc.less, ">": pc.greater, "=": pc.equal, "<>": pc.not_equal, "!=": pc.not_equal}


def files_of(df: DataFrame) -> list[str]:
    """The table's files in the order of their names."""
    return sorted(df.inputFiles())


def opened(file: str) -> pq.ParquetFile:
    system, path = fs.FileSystem.from_uri(file) if ":/" in file else (fs.LocalFileSystem(), file)
    return pq.ParquetFile(system.open_input_file(path))


def pushed(test: str) -> tuple[list[tuple[str, str, str]], str | None]:
    """Comparisons of a column with a constant, which the unit applies as it reads, and what is left for after the join."""
    if re.search(r"\b(or|not|between|case)\b", test, re.I):
        return [], test
    here, rest = [], []
    for part in re.split(r"\s+and\s+", test, flags=re.I):
        m = COMPARISON.match(part)
        here.append(m.groups()) if m else rest.append(part)
    return here, " AND ".join(rest) or None


def kept(part: pa.Table, tests: list[tuple[str, str, str]]) -> pa.Table:
    for column, op, value in tests:
        kind = part.schema.field(column).type
        constant = pa.scalar(value[1:-1]) if value.startswith("'") else pa.scalar(float(value))
        if pa.types.is_timestamp(kind):
            constant = constant.cast(pa.timestamp("us")).cast(kind)
        part = part.filter(COMPARE[op](part[column], constant))
    return part


def merge_join(left: pa.Table, right: pa.Table, on: list[tuple[str, str]]) -> pa.Table:
    """Inner join on one key by sorting the right side and meeting each left row with its run; columns of both."""
    (a, b), *more = on
    right = right.filter(pc.is_valid(right[b])).sort_by(b)
    left = left.filter(pc.is_valid(left[a]))
    lk, rk = left[a].to_numpy(zero_copy_only=False), right[b].to_numpy(zero_copy_only=False)
    low, high = np.searchsorted(rk, lk, "left"), np.searchsorted(rk, lk, "right")
    n = high - low
    i = np.repeat(np.arange(len(lk)), n)
    j = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n) + np.repeat(low, n)
    out = left.take(pa.array(i))
    met = right.take(pa.array(j))
    for c in met.column_names:
        out = out.append_column(c, met[c])
    for x, y in more:
        out = out.filter(pc.equal(out[x], out[y]))
    return out


def hash_join(left: pa.Table, right: pa.Table, on: list[tuple[str, str]]) -> pa.Table:
    """Inner join on keys of any type; both key columns stay."""
    for i, (a, b) in enumerate(on):
        kind = left[a].type if left[a].type == right[b].type else pa.int64()
        left, right = left.append_column(f"k_{i}", left[a].cast(kind)), right.append_column(f"r_{i}", right[b].cast(kind))
    keys = [f"k_{i}" for i in range(len(on))]
    return left.join(right, keys, [f"r_{i}" for i in range(len(on))], join_type="inner").drop_columns(keys)


def read_rows(files: list[str], columns: list[str], lo: int, hi: int) -> pa.Table:
    """Rows lo..hi (record ids over all files in order): only row groups that meet the range are read."""
    at, got = 0, []
    schema = None
    for f in files:
        pf = opened(f)
        schema = schema or pa.schema([pf.schema_arrow.field(c) for c in columns])
        for g in range(pf.num_row_groups):
            n = pf.metadata.row_group(g).num_rows
            if at < hi and at + n > lo:
                a, b = max(lo - at, 0), min(hi - at, n)
                got.append(pf.read_row_group(g, columns=columns).slice(a, b - a))
            at += n
    return pa.concat_tables(got) if got else schema.empty_table()


def run(spark: SparkSession, sf_dir: str, block: Block, layout: execute.Layout, rows: dict[str, int], join_algo: str = "hash") -> DataFrame:
    """The block over a record-id grid. All joins need an equality; other conditions apply to the joined rows.

    ``join_algo``: ``hash``, or ``merge`` for units whose hash table would not fit beside their segments.
    """
    ship(spark)
    join = {"hash": hash_join, "merge": merge_join}[join_algo]
    if any(len(tables) > 1 for tables, _ in layout.dims):
        raise ValueError("units read record ranges: the layout must be a record-id grid")
    names = block.names()
    order, p = block.order(), {tables[0]: q for tables, q in layout.dims}
    digit = {tables[0]: i for i, (tables, _) in enumerate(layout.dims)}
    frames = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in block.tables}
    columns = {t: [c for c in df.columns if c in names] for t, df in frames.items()}
    paths = {t: files_of(df) for t, df in frames.items()}
    tests, after = {t: [] for t in block.tables}, [j.where for j in block.joins if j.where]
    for t, f in block.filters.items():
        tests[t], rest = pushed(f)
        after += [rest] if rest else []
    if any(not joins or not any(j.on for j in joins) for _, joins in order[1:]):
        raise ValueError("every joined table needs an equality")
    schema = ", ".join([f"{UNIT} int", *[f"{f.name} {f.dataType.simpleString()}" for t in block.tables for f in frames[t].schema if f.name in columns[t]]])
    out_names = [UNIT, *[c for t in block.tables for c in columns[t]]]

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for wu, coord in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                held = None
                for t, joins in order:
                    d, q, n = coord[digit[t]], p[t], rows[t]
                    own = kept(read_rows(paths[t], columns[t], -(-d * n // q), -(-(d + 1) * n // q)), tests[t])
                    held = own if held is None else join(held, own, execute.condition(joins, t, False)[0])
                unit = held.append_column(UNIT, pa.array([wu] * len(held), pa.int32())).select(out_names)
                yield from unit.combine_chunks().to_batches(max_chunksize=65_536)

    units = grid(spark, layout.p).repartition(layout.m, "wu")
    joined = units.mapInArrow(work, schema)
    for f in after:
        joined = joined.where(f)
    return execute.finish(block, joined)
