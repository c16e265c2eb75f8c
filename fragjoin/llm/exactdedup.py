"""Exact dedup by content sort (DataFrame functions only).

Rows are range-partitioned by sampled splitters over a bounded key, the first 24 characters of
the normalised text and its digest, sorted externally by the whole content, and compared with
their neighbours on the full text. Splitters stay small whatever the texts' lengths.

A text that a sample shows to be very frequent is dealt over ``SPREAD`` further sub-ranges, compared in full in each; its
few sub-results (at most as many texts as ``hot_keys`` names x ``SPREAD``) then meet by SHA-256 in a broadcast table. The
result does not depend on the sample.

Defined results: null text is the empty text; repeated rows are one group and one row of the
chosen id stays; a row with a null id stays only where no row of its group has an id, whichever end is kept; empty tables give empty results; other columns pass.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fragjoin.llm.common import hot_keys, shuffle_width, table, whole

SPREAD = 64


def exact_dedup(docs: DataFrame, text: str = "text", id_col: str = "doc_id", normalise=None, keep: str = "max") -> DataFrame:
    """``docs`` and ``_fj_keep_id``, ``_fj_group_size``, ``_fj_kept``, ``_fj_norm`` (normalised text).

    ``normalise`` maps a text column to the column compared (default: no change). ``keep`` is
    ``min`` (smallest identifier stays) or ``max``.
    """
    spark = docs.sparkSession
    norm: Column = (normalise or (lambda c: c))(whole(text))
    rows = docs.withColumns({"_fj_norm": norm})
    rows = rows.withColumns({"_fj_head": F.left("_fj_norm", F.lit(24)), "_fj_hash": F.xxhash64("_fj_norm"), "_fj_len": F.octet_length("_fj_norm")})
    hot = hot_keys(rows.select("_fj_hash", id_col), "_fj_hash", id_col)
    rows = rows.withColumn("_fj_part", F.when(F.col("_fj_hash").isin(hot), F.pmod(F.xxhash64(id_col), F.lit(SPREAD))).otherwise(F.lit(0)) if hot else F.lit(0).cast("long"))
    place = ["_fj_head", "_fj_hash", "_fj_part"]
    dealt = rows.repartitionByRange(shuffle_width(spark), *place)
    best = F.max if keep == "max" else F.min
    first = F.desc_nulls_last(id_col) if keep == "max" else F.asc_nulls_last(id_col)
    group = Window.partitionBy(*place, "_fj_len", "_fj_norm").orderBy(first)
    every = group.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    found = dealt.withColumns({"_fj_best": F.first(id_col).over(every), "_fj_n": F.count(F.lit(1)).over(every), "_fj_at": F.row_number().over(group)})
    if not hot:
        return _named(found.withColumns({"_fj_keep_id": F.col("_fj_best"), "_fj_group_size": F.col("_fj_n"), "_fj_kept": F.col("_fj_at") == 1}), docs)
    # One row for each sub-range of a frequent text, named by its SHA-256: texts of any length, rows of one size.
    found = found.withColumn("_fj_sha", F.when(F.col("_fj_hash").isin(hot), F.sha2("_fj_norm", 256)))
    heads = found.where(F.col("_fj_sha").isNotNull() & (F.col("_fj_at") == 1)).select("_fj_sha", "_fj_best", "_fj_n", "_fj_part")
    whole_group = heads.groupBy("_fj_sha").agg(
        best("_fj_best").alias("_fj_all_best"), F.sum("_fj_n").alias("_fj_all_n"),
        F.min_by("_fj_part", F.struct(F.col("_fj_best").isNull(), -F.col("_fj_best") if keep == "max" else F.col("_fj_best"), F.col("_fj_part"))).alias("_fj_all_part"),
    )
    joined = found.join(F.broadcast(whole_group.select(F.col("_fj_sha").alias("_fj_hh"), "_fj_all_best", "_fj_all_n", "_fj_all_part")), F.col("_fj_sha") == F.col("_fj_hh"), "left")
    here = F.col("_fj_all_part").isNull()
    return _named(
        joined.withColumns({
            "_fj_keep_id": F.when(here, F.col("_fj_best")).otherwise(F.col("_fj_all_best")),
            "_fj_group_size": F.when(here, F.col("_fj_n")).otherwise(F.col("_fj_all_n")),
            "_fj_kept": (F.col("_fj_at") == 1) & (here | (F.col("_fj_all_part") == F.col("_fj_part"))),
        }),
        docs,
    )


def _named(df: DataFrame, docs: DataFrame) -> DataFrame:
    return df.select(*[F.col(f"`{c}`") for c in docs.columns], "_fj_keep_id", "_fj_group_size", "_fj_kept", "_fj_norm")


def op5_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = exact_dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", F.col("_fj_keep_id").alias("keep_id"), F.col("_fj_group_size").alias("group_size"), F.col("_fj_kept").alias("kept"), F.sha2("_fj_norm", 256).alias("text_sha256"))


OP5_SQL = """
SELECT doc_id, max(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size,
       doc_id = max(doc_id) OVER g AS kept, sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW g AS (PARTITION BY coalesce(text, ''))
"""
