"""A training-data pipeline: quality rules, line dedup, near duplicates, secret scans, packing.

Each stage takes all that its predecessor kept.  All but the last return the columns of documents;
stages keep rows that their operator has nothing against, repeated rows and null ids too.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from joingraph.llm import chosen_path, line_dedup, packing, quality, secret_scan
from joingraph.llm.common import table
from joingraph.recovery import cut, release

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def _counted(docs: DataFrame) -> DataFrame:
    """The columns of documents, with n_chars for the text as it is now."""
    return docs.withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def _verdicts(docs: DataFrame, verdict: DataFrame) -> DataFrame:
    """Rows of `docs` whose id and text are among those of `verdict`."""
    text = F.xxhash64(F.coalesce("text", F.lit("")))
    return docs.withColumn("twin_", text).join(verdict, F.col("doc_id").eqNullSafe(F.col("id_")) & (F.col("twin_") == F.col("same_")), "left_semi")


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the rules reject go."""
    release(spark)
    model = quality.train(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    return quality.keep_good(docs, model).select(*COLUMNS)


def without_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Later repeated runs of lines go from the texts."""
    release(spark)
    return _counted(line_dedup.line_dedup(docs))


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents that links connect, the one of least id stays; rows without id come last, and of
    those of one group the least by text hash stays."""
    release(spark)
    kept = _verdicts(docs, chosen_path.representatives(docs))
    # rows that share an id and a text are copies: one stays
    nth = F.row_number().over(Window.partitionBy("doc_id", F.xxhash64(F.coalesce("text", F.lit("")))).orderBy("lang", "source", "n_chars"))
    return kept.withColumn("nth_", nth).where("nth_ = 1").select(*COLUMNS)


def masked_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets in the texts are replaced by a mark."""
    release(spark)
    return _counted(secret_scan.mask_secrets(docs))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Sequences of 2048 ids."""
    release(spark)
    from joingraph import _tokenizer_assets

    pieces = packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))
    return pieces.select("doc_id", "start", "length", F.crc32("ids").alias("ids_crc32"), "doc_tokens", "sequence_id", "offset")


STAGES = [
    ("quality_rules", good_quality),
    ("line_dedup", without_repeated_lines),
    ("near_duplicates", one_of_each_group),
    ("secret_scan", masked_secrets),
    ("packing", packed),
]

#: Model scores, chosen paths and tokenizers are beyond SQL; tests hold the stages against plain code.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each one's rows written before the next reads them."""
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = cut(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
