"""The corpus pipeline: quality rules, line dedup, near duplicates, mixing, encoding.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that run() writes
as Parquet in the shared folder and reads again for the next one. When a stage
begins, the one before has been written, so tables that it kept are deleted.

Every stage reads the columns of documents only, so others, whatever their name,
go at the first one. Null and empty texts have no words and are rejected by the
first stage; later ones take them as empty, linked with nothing, and keep them.
Texts of any length are read whole. Repeated rows stay repeated until the join,
which keeps all rows of the doc_id that stays; ties are broken by doc_id. A null
doc_id is never a copy of another row; null ones share one count when mixed. An empty
table gives an empty one with the same columns.
"""

from __future__ import annotations

import functools
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from driftfields.llm import jaccard_join, line_dedup, quality_rules, sentencepiece_codec, source_mixing
from driftfields.llm.common import checkpoint_root, collecting, release, saved

_KEPT: list[str] = []


def stage(f):
    """f, deleting what the stage before has kept."""

    @functools.wraps(f)
    def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
        release(spark, _KEPT)
        _KEPT.clear()
        with collecting() as mine:
            out = f(spark, docs, sf_dir)
        _KEPT.extend(mine)
        return out

    return run_stage


COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


@stage
def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected documents go."""
    return quality_rules.judge(docs.select(*COLUMNS)).where("kept").select(*COLUMNS)


@stage
def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeated passages are cut out; a document of which nothing is left goes."""
    cut = line_dedup.dedup_lines(docs.select(*COLUMNS))
    left = (F.col("removed_chunks") == 0) | F.col("text").rlike(r"[^\x20\x09-\x0D]")
    return cut.where(left).withColumn("n_chars", F.length("text").cast("long")).select(*COLUMNS)


@stage
def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of linked documents (five-word shingles, similarity 0.8 or more) the one with the least doc_id stays."""
    docs = docs.select(*COLUMNS)
    groups = saved(jaccard_join.join_components(docs, shingle=5, num=80, den=100), "pipeline-groups")
    return docs.join(groups.where("doc_id <> component_id").select("doc_id"), "doc_id", "left_anti").select(*COLUMNS)


@stage
def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Copies by source, all sources to the same weight, in shuffled order."""
    return source_mixing.mix_sources(docs.select(*COLUMNS)).select(*COLUMNS)


@stage
def encoding(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Piece ids, read back as text to prove the round trip."""
    ids = sentencepiece_codec.encode(docs.select(*COLUMNS), decoded_col="decoded")
    return ids.select("doc_id", "lang", "source", F.size("ids").cast("long").alias("n_ids"), "ids", (F.col("decoded") == F.coalesce("text", F.lit(""))).alias("round_trip"))


STAGES = [
    ("quality_rules", quality),
    ("line_dedup", lines),
    ("ngram_jaccard_join", near_duplicates),
    ("source_mixing", mixing),
    ("sentencepiece", encoding),
]

#: Several stages (model, join components, piece codec) are beyond SQL; tests hold them against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, step in STAGES:
        path = f"{checkpoint_root(spark)}/pipeline-{name}-{uuid.uuid4().hex}"
        out = step(spark, docs, sf_dir)
        out.write.parquet(path)
        docs = spark.read.schema(out.schema).parquet(path)
    return docs
