"""A corpus pipeline of five operators: quality rules, line dedup, near duplicates, source mix and packing.

Every stage takes (spark, docs, sf_dir), works on all that its predecessor kept and returns a DataFrame; all but the
last return the columns of ``documents``. ``run`` writes each stage as Parquet and reads it back for the next one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from haloframe.llm.jaccard_join import Similarity, one_of_each_class
from haloframe.llm.line_dedup import dedup_lines
from haloframe.llm.mixing import mix
from haloframe.llm.native import BLANK
from haloframe.llm.packing import pack
from haloframe.llm.quality_rules import quality_rules
from haloframe.llm.scratch import materialize

#: Near duplicates share eight tenths of their five-word shingles.
NEAR = Similarity(shingle=5, percent=80)


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that no quality rule rejects."""
    judged = quality_rules(docs)
    kept = judged[judged.columns[-1]]  # named kept, or longer where the documents have such a column
    # rows are dropped by a generator: a filter would be pushed down and evaluate all measures once more for itself
    return judged.select(*docs.columns, F.explode(F.when(kept, F.array(F.lit(True))).otherwise(F.array())).alias("_kept")).select(*docs.columns)


def lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without later repeated runs of lines; documents that consist of such runs alone go."""
    cut = dedup_lines(docs)
    cut = cut.where((F.col("n_removed_lines") == 0) | F.col("text").rlike(f"[^{BLANK}]"))
    n_chars = F.when(F.col("n_removed_lines") > 0, F.length("text").cast("long")).otherwise(F.col("n_chars"))
    return cut.withColumn("n_chars", n_chars).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class."""
    return one_of_each_class(docs, NEAR)


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix: each document as many times as its source's target and the sample ask for."""
    mixed = mix(docs).where("copies > 0")
    return mixed.withColumn("_copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies")))).select(*docs.columns)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the mixed documents, packed into sequences."""
    return pack(docs.select("doc_id", "text"))


STAGES = [
    ("quality rules", quality),
    ("line dedup", lines),
    ("n-gram Jaccard join", near_duplicates),
    ("mixing sources", mixture),
    ("packing", packing),
]

#: Token ids are outside SQL's reach; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
