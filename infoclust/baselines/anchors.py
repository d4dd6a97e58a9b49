"""Clusterings that any method should beat, or can't: random, all in one, by the class itself."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def random_clusters(enc: DataFrame, k: int, seed: int = 0) -> DataFrame:
    return enc.select("tid", F.pmod(F.xxhash64("tid", F.lit(seed)), F.lit(k)).alias("cid"))


def one_cluster(enc: DataFrame) -> DataFrame:
    return enc.select("tid", F.lit(0).cast("long").alias("cid"))


def by_label(labels: DataFrame) -> DataFrame:
    """(tid, cid) of (tid, cls)."""
    return labels.select("tid", F.xxhash64("cls").alias("cid"))
