"""Cluster summaries: (cid, w, vids, mass) in one row, or long (cid, vid, mass); masses are counts and simply add."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

SUMMARY = "cid long, w double, vids array<long>, mass array<double>"


def h(x: np.ndarray) -> np.ndarray:
    """x log2 x, 0 at 0."""
    return x * np.log2(np.where(x > 0, x, 1.0))


def singletons(enc: DataFrame, key: str = "tid") -> DataFrame:
    """A summary for each tuple of (tid, vids, w)."""
    return enc.select(F.col(key).alias("cid"), "w", "vids", F.transform("vids", lambda _: F.col("w") / F.size("vids")).alias("mass"))


def to_long(summaries: DataFrame) -> DataFrame:
    return summaries.select("cid", F.explode(F.arrays_zip("vids", "mass")).alias("c")).select("cid", F.col("c.vids").alias("vid"), F.col("c.mass").alias("mass"))


def from_long(cells: DataFrame) -> DataFrame:
    """One row for each cluster; a cluster's values are gathered, as many as its summary has."""
    rows = cells.groupBy("cid").agg(F.sum("mass").alias("w"), F.sort_array(F.collect_list(F.struct("vid", "mass"))).alias("c"))
    return rows.select("cid", "w", F.col("c.vid").alias("vids"), F.col("c.mass").alias("mass"))


def merge_many(cells: DataFrame, mapping: DataFrame) -> DataFrame:
    """Long summaries of super-clusters: cells (cid, vid, mass), mapping (cid, parent)."""
    return cells.join(mapping, "cid").groupBy(F.col("parent").alias("cid"), "vid").agg(F.sum("mass").alias("mass"))


class Local:
    """Summaries of one task as a dense matrix over the values that occur in them."""

    def __init__(self, vids: list, mass: list, weights):
        flat = np.concatenate([np.asarray(v, np.int64) for v in vids]) if len(vids) else np.zeros(0, np.int64)
        self.vids, column = np.unique(flat, return_inverse=True)
        row = np.repeat(np.arange(len(vids)), [len(v) for v in vids])
        self.m = np.zeros((len(vids), max(1, len(self.vids))))
        if len(flat):
            np.add.at(self.m, (row, column), np.concatenate([np.asarray(x, float) for x in mass]))
        self.w = np.asarray(weights, float).copy()

    def losses(self, i: int, rows: np.ndarray | None = None) -> np.ndarray:
        """Loss of merging i with each of the rows: only values that both hold count."""
        rows = np.arange(len(self.w)) if rows is None else rows
        own = np.flatnonzero(self.m[i])
        part = self.m[rows[:, None], own]
        at, column = np.nonzero(part)
        theirs, mine = part[at, column], self.m[i, own][column]
        both = theirs + mine
        shared = np.bincount(at, both * np.log2(both) - theirs * np.log2(theirs) - mine * np.log2(mine), len(rows))
        return h(self.w[rows] + self.w[i]) - h(self.w[rows]) - h(self.w[i]) - shared
