"""A corpus pipeline: quality classifier, near-duplicates, decontamination, mixing, sharding.

Every stage takes (spark, docs, sf_dir) and works on all rows that the stage before it kept.  All but the last
return the columns of ``documents``.  ``run`` writes each stage's rows to the shared folder and reads them back, then deletes
what the stage wrote on its way and the rows of the stage before.

Defined results: null and empty texts are scored like any other by the classifier, which rejects or keeps them; near-duplicates then link
them with nothing, decontamination keeps them, and the mix does not draw them, as they have no words.  Repeated rows are
copies, of which one stays.  Rows with a null id are kept or dropped by their text alone.  An empty table gives an empty table.  Extra
columns are carried up to the last stage, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from snapdelta.llm import decontam, mixing, neardup, quality, shards
from snapdelta.scratch import mark, materialise, release_since


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier does not reject."""
    return quality.keep_good(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def without_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates (five-word shingles, similarity of 0.8)."""
    return neardup.keep_one_of_each(docs)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark passage of weight."""
    return decontam.remove_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def mixed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them: not at all, once or twice."""
    return mixing.draw(docs)


def sharded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Shard and slot of every document of the mix, by id and checksum of its text."""
    return shards.place(docs).select("doc_id", "size", "text_crc32", "shard", "slot")


STAGES = [
    ("quality", good_quality),
    ("near_duplicates", without_near_duplicates),
    ("decontamination", decontaminated),
    ("mixing", mixed),
    ("sharding", sharded),
]

#: A learnt classifier decides in the first stage, which SQL cannot express.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    start = mark()
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"pipeline-{name}")
        release_since(spark, start, docs)
    return STAGES[-1][1](spark, docs, sf_dir)
