"""Awkward documents that every operator of the subpackage must take."""

from pyspark.sql import functions as F

LONG = "the rain in spain stays mainly in the plain and " * 40
TEXTS = [
    (1, "alpha beta gamma delta epsilon zeta eta theta"),
    (2, None),
    (3, ""),
    (4, "alpha beta gamma delta epsilon zeta eta theta"),
    (4, "alpha beta gamma delta epsilon zeta eta theta"),
    (None, "a row without id"),
    (5, "  spaced \t out\n\nlines  éè \U0001f600 <|endoftext|> ​ end "),
    (6, LONG),
    (7, LONG + "with a tail"),
    (8, "x" * 5000),
    (9, "\n".join(["same line again"] * 9)),
    (10, "z " + LONG + " z"),
]


def docs(spark, rows=None):
    """documents, with extra columns whose names clash with the operators' own."""
    rows = TEXTS if rows is None else rows
    df = spark.createDataFrame(rows, "doc_id long, text string")
    return df.select("doc_id", "text", F.lit("en").alias("lang"), F.lit(None).cast("string").alias("source"), F.length("text").cast("long").alias("n_chars"), F.lit(1).alias("shard"), F.lit("x").alias("digest"), F.lit(0).alias("bucket"), F.lit(3.5).alias("size"), F.lit(True).alias("kept"))
