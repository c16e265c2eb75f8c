"""Byte-level BPE encoding and decoding with the tiktoken library and a local rank file.

Long texts are cut at safe boundaries first: a place after a non-space and before a space or
line feed is the end of a match of the split pattern whatever follows, so the parts' ids joined
are the ids of the whole. Runs without such a place stay whole. Ids become bytes again by a raw byte join, so any id list decodes.

Each task holds one text at a time beside its Arrow batch, and hands ids on by ``CHUNK``. Defined results: null text encodes
as the empty text (no ids); repeated rows are encoded each; empty tables give empty results; other columns pass.
"""

from __future__ import annotations

import base64
import functools
import hashlib
from array import array
from collections.abc import Iterator
from itertools import accumulate

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fragjoin.llm.common import ship, table, tidy

RANKS = "byte_bpe_multi_50k.tiktoken"
PART = 1 << 15
#: Ids that a task gathers before it hands rows on (and the rest of one text's).
CHUNK = 250_000


def default_path(name: str) -> str:
    from fragjoin import _tokenizer_assets

    return _tokenizer_assets.path(name)


@functools.lru_cache(maxsize=4)
def encoding(path: str, pattern: str | None = None):
    """A tiktoken encoding from a rank file (base64 token, space, rank on each line)."""
    from fragjoin import _tokenizer_assets
    import tiktoken

    with open(path, "rb") as f:
        ranks = {base64.b64decode(t): int(r) for t, r in (line.split() for line in f if line.strip())}
    return tiktoken.Encoding("local", pat_str=pattern or _tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def safe_parts(text: str, part: int = PART) -> Iterator[str]:
    """Cut ``text`` into parts of about ``part`` characters at places where the split pattern always breaks."""
    at, n = 0, len(text)
    while n - at > part:
        to = at + part
        while True:
            places = [p for p in (text.find(" ", to), text.find("\n", to)) if p >= 0]
            to = min(places, default=n)
            if to >= n or not text[to - 1].isspace():
                break
            while to < n and text[to].isspace():  # inside a run of white space: go past it
                to += 1
        yield text[at:to]
        at = to
    yield text[at:]


def encode(enc, text: str) -> list[int]:
    """Ids of the whole text."""
    if len(text) <= PART:
        return enc.encode_ordinary(text)
    return [i for p in safe_parts(text) for i in _encode_part(enc, p)]


def _encode_part(enc, part: str) -> list[int]:
    """A part without a safe place can hold a run that overflows the library's regex; it is matched apart."""
    if len(part) <= 8 * PART:
        return enc.encode_ordinary(part)
    import regex

    return [i for m in regex.finditer(enc._pat_str, part) for i in enc._encode_single_piece(m[0].encode())]


def encode_column(docs: DataFrame, text: str = "text", path: str | None = None) -> DataFrame:
    """``docs`` and ``_fj_ids`` (array<int>)."""
    ship(docs.sparkSession)
    path = path or default_path(RANKS)

    @F.pandas_udf("array<int>")
    def ids(texts):
        enc = encoding(path)
        return texts.map(lambda t: encode(enc, t or ""))

    return docs.withColumn("_fj_ids", ids(F.col(text)))


def decode_column(rows: DataFrame, ids: str = "_fj_ids", path: str | None = None) -> DataFrame:
    """``rows`` and ``_fj_bytes``: the raw bytes of the ids (null ids: none)."""
    ship(rows.sparkSession)
    path = path or default_path(RANKS)

    @F.pandas_udf("binary")
    def raw(lists):
        enc = encoding(path)
        return lists.map(lambda x: b"" if x is None else enc.decode_bytes(list(x)))

    return rows.withColumn("_fj_bytes", raw(F.col(ids)))


def digests(batches: Iterator[pa.RecordBatch], enc, with_ids: bool = False) -> Iterator[pa.RecordBatch]:
    """Rows of ``round_trip`` for batches of (id, text), in batches that end with the row that brings them to ``CHUNK`` ids."""
    names = [str(i) for i in range(enc.n_vocab)]
    for b in batches:
        first, n, a, d, held, size = 0, [], [], [], array("i"), 0
        for at, t in enumerate(b.column(1), 1):
            ids = encode(enc, t.as_py() or "")
            n.append(len(ids))
            size += len(ids)
            if with_ids:
                held.extend(ids)
            a.append(hashlib.sha256(",".join([names[i] for i in ids]).encode()).hexdigest())
            d.append(hashlib.sha256(enc.decode_bytes(ids)).hexdigest())
            if size >= CHUNK or at == b.num_rows:
                cols = {"doc_id": b.column(0).slice(first, at - first), "n_tokens": pa.array(n, pa.int64()), "ids_sha256": pa.array(a, pa.string()), "decoded_sha256": pa.array(d, pa.string())}
                if with_ids:
                    ends = pa.array([0, *accumulate(n)], pa.int32())
                    cols["ids"] = pa.ListArray.from_arrays(ends, pa.Array.from_buffers(pa.int32(), size, [None, pa.py_buffer(held)]))
                yield pa.RecordBatch.from_arrays(list(cols.values()), names=list(cols))
                first, n, a, d, held, size = at, [], [], [], array("i"), 0


def round_trip(docs: DataFrame, text: str = "text", id_col: str = "doc_id", path: str | None = None, with_ids: bool = False) -> DataFrame:
    """(id, n_tokens, ids_sha256, decoded_sha256, and ids if asked for) of every row: encodes, then decodes the ids."""
    ship(docs.sparkSession)
    path = path or default_path(RANKS)

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids array<int>" * with_ids

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from digests(batches, encoding(path), with_ids)
        tidy()

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).cast("string").alias("text")).mapInArrow(work, schema)


def op6_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(table(spark, sf_dir, "documents"))
