"""Small tables with the awkward cases: nulls, empties, repeats, ties, long texts, clashing columns."""


SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size int, _p string"
BASE = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty " * 3


def rows():
    texts = [
        (1, None), (2, ""), (3, "a b c"), (4, "a b c"), (5, BASE), (6, BASE), (7, BASE + "tail"), (8, BASE.upper()), (9, "line one here\nx\nline one here"),
        (10, "  LINE one HERE \nother text line"), (11, "word " * 30_000), (12, "zzz"), (12, "zzz"), (None, "nobody"), (13, " \n\t "), (14, "élan naïf mot"), (15, "x" * 50_000),
    ]
    return [(i, t, "en", None if i in (3, 12) else f"s{(i or 0) % 3}", len(t or ""), 7, "p") for i, t in texts]


def table(spark):
    return spark.createDataFrame(rows(), SCHEMA)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def write(df, labels, path):
    df.write.parquet(f"{path}/documents.parquet")
    labels.write.parquet(f"{path}/labels.parquet")
    return str(path)


