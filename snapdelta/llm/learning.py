"""Bounded labelled samples and one-task training."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from snapdelta.ship import arrow_map


def remainder(doc_id, modulus: int):
    """crc32 of the id as text, modulo ``modulus``; null ids count as the empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary")) % modulus


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, modulus: int, held: int, per_class: int) -> DataFrame:
    """text, y, weight of at most ``per_class`` documents of each class whose remainder is not ``held``.

    The rows with the least hashes of their ids are taken, one for each id; ``weight`` restores the shares of the classes.
    """
    known = labels.select(labels["doc_id"].alias("id"), F.col(label).cast("int").alias("y")).filter("id is not null and y in (0, 1)")
    known = known.filter(remainder(F.col("id"), modulus) != held).dropDuplicates(["id"])
    known = known.join(docs.select(F.col("doc_id").alias("own")).filter("own is not null").distinct(), F.col("id") == F.col("own"), "left_semi")
    share = known.groupBy("y").agg(F.count("*").alias("n"))
    drawn = None
    for y in (0, 1):
        part = known.filter(F.col("y") == y).orderBy(F.xxhash64("id"), "id").limit(per_class)
        drawn = part if drawn is None else drawn.unionByName(part)
    drawn = drawn.join(F.broadcast(share), "y").withColumn("weight", F.greatest(F.lit(1.0), F.col("n") / per_class))
    texts = docs.select("doc_id", "text").join(F.broadcast(drawn), F.col("doc_id") == F.col("id"))  # twice ``per_class`` rows
    return texts.dropDuplicates(["id"]).select(F.coalesce("text", F.lit("")).alias("text"), "y", "weight")


def train_in_one_task(sample: DataFrame, train: Callable[[Iterator[pa.RecordBatch]], bytes]) -> bytes:
    """Run ``train`` over the bounded sample in one task and return the model it makes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield pa.RecordBatch.from_arrays([pa.array([train(batches)], pa.binary())], names=["model"])

    dealt = sample.repartition(1).sortWithinPartitions(F.xxhash64("text"), "y", "weight")
    made = dealt.transform(arrow_map, run, "model binary").first()
    return bytes(made[0]) if made else train(iter([]))  # no labels at all
