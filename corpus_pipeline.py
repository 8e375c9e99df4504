"""From raw documents to token ids: five stages over the whole table.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written
as Parquet and read again as the next stage's docs. All stages but the last return
the columns of documents; other columns of the input, whatever their names, are left
behind and never matter. Empty tables give empty tables in every stage.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patterncube.llm import decontam, neardup, pieces, pii, quality
from patterncube.llm.common import documents, shared_folder, table

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the attention classifier rejects go; it learns from all labelled rows but the held-out ones.

    Row by row: repeated rows share their fate, a null id is never labelled. A null or
    empty text is scored as one empty passage; a text of any length by all its
    passages. Without any usable label nothing is rejected.
    """
    model = quality.learn(docs, table(spark, sf_dir, "labels"), ~quality.held_out())
    return quality.with_score(docs.select(*COLUMNS), model).where(F.col("quality_score") >= (quality.THRESHOLD if model is not None else 0.0)).select(*COLUMNS)


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate component stays, the one with the smallest id.

    Rows whose id is null or repeated are documents of their own, told apart by id and
    text and ranked behind all others; of rows equal in both, one stays (the least by
    its other columns). Null and empty texts are no one's copies, but such rows of one
    id are equal. Ties of similarity don't arise: a link is a link.
    """
    docs = docs.select(*COLUMNS)
    odd = docs.groupBy("doc_id").agg(F.count("*").alias("_n")).where("_n > 1 or doc_id is null").select(F.col("doc_id").alias("_id"), F.lit(True).alias("_odd"))
    if not odd.limit(1).count():
        gone = neardup.near_duplicates(docs).where(~F.col("kept")).select("doc_id")
        return docs.join(gone, "doc_id", "left_anti").select(*COLUMNS)
    behind = F.lit(1 << 62).bitwiseOR(F.shiftrightunsigned(F.xxhash64("doc_id", F.coalesce("text", F.lit(""))), 2))
    rows = docs.join(odd, F.col("doc_id").eqNullSafe(F.col("_id")), "left").withColumn("_node", F.when(F.col("_odd"), behind).otherwise(F.col("doc_id")))
    gone = neardup.near_duplicates(rows.select(F.col("_node").alias("doc_id"), "text")).where(~F.col("kept")).select(F.col("doc_id").alias("_node"))
    left = rows.join(gone, "_node", "left_anti")
    once = left.where("_odd").groupBy("_node").agg(F.min(F.struct(*COLUMNS)).alias("_row")).select("_row.*")
    return left.where("_odd is null").select(*COLUMNS).unionByName(once)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold a window of a benchmark item go, row by row.

    A null or empty text has no window and stays; repeated rows and null ids are rows
    like others; an empty benchmark lets everything stay.
    """
    return decontam.with_hits(docs.select(*COLUMNS), table(spark, sf_dir, "benchmark")).where("n_hit_words = 0").select(*COLUMNS)


def mask_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data is replaced by its kind; n_chars follows the text. No row goes.

    A null text becomes empty. Repeated rows, null ids and texts of any length are
    masked row by row; spans that overlap are replaced as one.
    """
    weight = pii.learn(docs)
    out = pii.with_spans(docs.select(*COLUMNS), weight).withColumn("text", pii.masked(F.col("text"), F.col("spans")))
    return out.withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


def to_token_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids with merge dropout, and whether decoding gives the text back. No row goes.

    A null or empty text has no token. Rows of equal id and text have equal tokens.
    """
    return pieces.with_pieces(docs.select(*COLUMNS)).select("doc_id", "lang", "source", "n_chars", "token_ids", "n_tokens", "lossless")


STAGES: list[tuple[str, Stage]] = [
    ("quality", keep_quality),
    ("near_duplicates", keep_one_of_each_group),
    ("decontamination", drop_contaminated),
    ("personal_data", mask_personal_data),
    ("token_ids", to_token_ids),
]

#: The stages learn and search; SQL cannot express them. Tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of sf_dir, each written below the shared folder and read again."""
    folder = f"{shared_folder(spark)}/corpus-pipeline-{uuid.uuid4().hex}"
    docs = documents(spark, sf_dir)
    for k, (name, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{k}-{name}")
        docs = spark.read.parquet(f"{folder}/{k}-{name}")
    return docs
