"""Line dedup with keep bitmaps (DataFrame functions only).

Each eligible line becomes (digest, document, position). The digests are range-partitioned and
sorted by document and position within a digest; a running window over that stream finds the
first document of every digest without a second shuffle. Only dropped positions leave the
stream; they fold into one bitmap a document, and a document's text meets its own bitmap alone.

A digest that a sample shows to be very frequent is cut into ``SPREAD`` sub-ranges; their first documents
(at most ``1/share`` digests x ``SPREAD`` rows) meet in a broadcast table.
Neither the sample nor the cut changes a result.

Defined results: a null or empty text has one empty line; repeated rows of one id are one
document, and rows of one id with other texts each get their own bitmap; a line in one document only stays, however often; null ids are
left whole and take no part; other columns pass.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from fragjoin.llm.common import SPACES, ascii_lower, cut, hot_keys, shuffle_width, table, whole

SPREAD = 64
LEAST_CODE_POINTS = 10


def line_key(line: Column) -> Column:
    return ascii_lower(F.btrim(line, F.lit(SPACES)))


def dropped_lines(docs: DataFrame, text: str = "text", id_col: str = "doc_id", least: int = LEAST_CODE_POINTS) -> DataFrame:
    """``_fj_doc``, ``_fj_row`` (digest of the row's text), ``_fj_pos``: lines whose key an earlier document (smaller id) holds."""
    spark = docs.sparkSession
    lines = (
        docs.where(F.col(id_col).isNotNull())
        .select(F.col(id_col).alias("_fj_doc"), F.xxhash64(whole(text)).alias("_fj_row"), F.posexplode(F.split(whole(text), "\n", -1)).alias("_fj_pos", "_fj_line"))
        .withColumn("_fj_key", line_key(F.col("_fj_line")))
        .where(F.length("_fj_key") >= least)
        .select("_fj_doc", "_fj_row", "_fj_pos", F.unhex(F.sha2("_fj_key", 256)).alias("_fj_hash"))
    )
    # Written once: the splitters' sample and the stream read the narrow table, not the texts again.
    lines = cut(lines, "line-keys")
    hot = hot_keys(lines, "_fj_hash", "_fj_doc")
    part = F.when(F.col("_fj_hash").isin([bytes(h) for h in hot]), F.pmod(F.xxhash64("_fj_doc"), F.lit(SPREAD))).otherwise(F.lit(0)) if hot else F.lit(0).cast("long")
    dealt = lines.withColumn("_fj_part", part).repartitionByRange(shuffle_width(spark), "_fj_hash", "_fj_part")
    stream = Window.partitionBy("_fj_hash", "_fj_part").orderBy("_fj_doc", "_fj_pos").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = dealt.withColumn("_fj_first", F.first("_fj_doc").over(stream))
    if hot:
        firsts = seen.where((F.col("_fj_part") >= 0) & F.col("_fj_hash").isin([bytes(h) for h in hot])).groupBy(F.col("_fj_hash").alias("_fj_hh")).agg(F.min("_fj_first").alias("_fj_all"))
        seen = seen.join(F.broadcast(firsts), F.col("_fj_hash") == F.col("_fj_hh"), "left").withColumn("_fj_first", F.coalesce("_fj_all", "_fj_first"))
    return seen.where(F.col("_fj_doc") > F.col("_fj_first")).select("_fj_doc", "_fj_row", "_fj_pos")


def keep_bitmaps(docs: DataFrame, text: str = "text", id_col: str = "doc_id", least: int = LEAST_CODE_POINTS) -> DataFrame:
    """``_fj_doc``, ``_fj_row``, ``_fj_words`` (map word number -> 64-bit word with a bit set for each dropped line).

    Only documents that lose a line have a row and only words with a set bit are stored: the
    bitmap's size follows what was dropped, and no text is returned.
    """
    bits = dropped_lines(docs, text, id_col, least).groupBy("_fj_doc", "_fj_row", F.shiftright("_fj_pos", 6).alias("_fj_w")).agg(F.bit_or(F.expr("shiftleft(1L, _fj_pos & 63)")).alias("_fj_bits"))
    return bits.groupBy("_fj_doc", "_fj_row").agg(F.map_from_entries(F.collect_list(F.struct("_fj_w", "_fj_bits"))).alias("_fj_words"))


def line_dedup(docs: DataFrame, text: str = "text", id_col: str = "doc_id", least: int = LEAST_CODE_POINTS) -> DataFrame:
    """``docs`` and ``_fj_n_lines``, ``_fj_n_dropped``, ``_fj_kept_text``."""
    maps = keep_bitmaps(docs.select(id_col, text), text, id_col, least)
    both = docs.withColumn("_fj_lines", F.split(whole(text), "\n", -1)).join(maps, (F.col(id_col) == F.col("_fj_doc")) & (F.xxhash64(whole(text)) == F.col("_fj_row")), "left")
    stays = "filter(_fj_lines, (x, i) -> (coalesce(try_element_at(_fj_words, shiftright(i, 6)), 0L) & shiftleft(1L, i & 63)) = 0L)"
    kept = F.when(F.col("_fj_words").isNull(), F.col("_fj_lines")).otherwise(F.expr(stays))
    return both.withColumn("_fj_left", kept).select(
        *[docs[f"`{c}`"] for c in docs.columns],
        F.size("_fj_lines").cast("long").alias("_fj_n_lines"),
        (F.size("_fj_lines") - F.size("_fj_left")).cast("long").alias("_fj_n_dropped"),
        F.when(F.col("_fj_words").isNull(), whole(text)).otherwise(F.array_join("_fj_left", "\n")).alias("_fj_kept_text"),
    )


def op4_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = line_dedup(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", F.col("_fj_n_lines").alias("n_lines"), F.col("_fj_n_dropped").alias("n_dropped"), F.sha2("_fj_kept_text", 256).alias("kept_sha256"))


OP4_SQL = r"""
WITH parts AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS l FROM documents),
lines AS (SELECT doc_id, unnest(l) AS line, generate_subscripts(l, 1) AS pos FROM parts),
keyed AS (SELECT *, translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
          'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS k FROM lines),
firsts AS (SELECT k, min(doc_id) AS f FROM keyed WHERE length(k) >= 10 GROUP BY k HAVING count(DISTINCT doc_id) > 1),
marked AS (SELECT doc_id, pos, line, coalesce(keyed.doc_id > f, false) AS gone FROM keyed LEFT JOIN firsts USING (k))
SELECT doc_id, count(*) AS n_lines, count(*) FILTER (WHERE gone) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""
