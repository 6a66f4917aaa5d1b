"""A corpus pipeline over documents: toxicity, line dedup, near duplicates, decontamination, mixing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as
the next one's docs. All but the last keep the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tally.llm.common import stored
from tally.llm.decontaminate import contaminated_spans
from tally.llm.jaccard_join import jaccard_classes
from tally.llm.line_dedup import dedup_lines
from tally.llm.mixing import mix
from tally.llm.toxicity import fit, score_toxicity

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def toxicity(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that score 0.3 or more."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    scored = score_toxicity(docs.select(COLUMNS), fit(docs.select("doc_id", "text"), labels))
    return scored.filter("toxic_score < 0.3").select(COLUMNS)


def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts keep their other lines; a null text stays null."""
    out = dedup_lines(docs.select(COLUMNS))
    text = F.when(F.col("text").isNotNull(), F.col("kept_text")).alias("text")
    return out.select("doc_id", text, "lang", "source", F.coalesce(F.length("kept_text"), F.lit(0)).cast("long").alias("n_chars"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of texts with Jaccard similarity of 0.8 on five words, the smallest id stays."""
    out = jaccard_classes(docs.select("doc_id", "text"), k=5, num=80, den=100)
    gone = out.filter("component_id <> doc_id").select("doc_id").distinct()
    return docs.select(COLUMNS).join(gone, "doc_id", "left_anti").select(COLUMNS)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drop documents that hold ten consecutive words of a benchmark item."""
    items = spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text")
    hit = contaminated_spans(docs.select("doc_id", "text"), items).select(F.col("doc_id").alias("hit_id"), F.col("row_hash").alias("hit_hash")).distinct()
    hit = stored(hit, "pipeline-contaminated")
    rows = docs.select(COLUMNS).withColumn("row_hash", F.xxhash64("doc_id", "text"))
    return rows.join(hit, F.col("hit_id").eqNullSafe(F.col("doc_id")) & (F.col("hit_hash") == F.col("row_hash")), "left_anti").select(COLUMNS)


def mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The uses of documents that realise the mix; nothing is used more than about twice."""
    return mix(docs.select("doc_id", "source", "text"), max_repeats=2.0)


STAGES = [("toxicity", toxicity), ("line_dedup", line_dedup), ("near_duplicates", near_duplicates), ("decontamination", decontamination), ("mixing", mixing)]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
