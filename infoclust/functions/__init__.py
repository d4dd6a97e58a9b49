"""Column expressions, SQL functions, pandas functions and table functions of the measures."""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def xlog2x(x: Column) -> Column:
    """x log2 x, 0 at 0; stays inside generated code."""
    return F.when(x > 0, x * F.log2(x)).otherwise(F.lit(0.0))


def entropy_of(masses: Column) -> Column:
    """Entropy in bits of an array of masses, which need not add up to 1; 0 for an empty array."""
    total = F.aggregate(masses, F.lit(0.0), lambda a, x: a + x)
    return F.when(total > 0, F.log2(total) - F.aggregate(masses, F.lit(0.0), lambda a, x: a + xlog2x(x)) / total).otherwise(F.lit(0.0))


def kl_of(p: Column, q: Column) -> Column:
    """Divergence in bits of map p from map q (keys to probabilities); infinite where q misses a key of p."""
    terms = F.map_values(F.map_zip_with(p, q, lambda _, x, y: F.when(F.coalesce(x, F.lit(0.0)) == 0, F.lit(0.0)).when(F.coalesce(y, F.lit(0.0)) == 0, F.lit(float("inf"))).otherwise(x * F.log2(x / y))))
    return F.aggregate(terms, F.lit(0.0), lambda a, x: a + x)


def js_of(p: Column, q: Column, wp: Column, wq: Column) -> Column:
    """Weighted symmetric divergence in bits of two distributions: between 0 and 1."""
    a, b = wp / (wp + wq), wq / (wp + wq)
    mean = F.map_zip_with(p, q, lambda _, x, y: a * F.coalesce(x, F.lit(0.0)) + b * F.coalesce(y, F.lit(0.0)))
    return a * kl_of(p, mean) + b * kl_of(q, mean)


def loss_of(p: Column, q: Column, wp: Column, wq: Column) -> Column:
    """Information lost by merging two clusters of masses wp, wq with distributions p, q, in bits of that mass."""
    return (wp + wq) * js_of(p, q, wp, wq)


def merged(p: Column, q: Column) -> Column:
    """Mass maps of two clusters added up."""
    return F.map_zip_with(p, q, lambda _, x, y: F.coalesce(x, F.lit(0.0)) + F.coalesce(y, F.lit(0.0)))


SQL_FUNCTIONS = {
    "xlog2x": "CREATE OR REPLACE TEMPORARY FUNCTION xlog2x(x DOUBLE) RETURNS DOUBLE RETURN CASE WHEN x > 0 THEN x * log2(x) ELSE 0D END",
    "merge_cost": "CREATE OR REPLACE TEMPORARY FUNCTION merge_cost(a DOUBLE, b DOUBLE) RETURNS DOUBLE RETURN CASE WHEN a + b > 0 THEN (a + b) * log2(a + b) ELSE 0D END - CASE WHEN a > 0 THEN a * log2(a) ELSE 0D END - CASE WHEN b > 0 THEN b * log2(b) ELSE 0D END",
    "js_term": "CREATE OR REPLACE TEMPORARY FUNCTION js_term(p DOUBLE, m DOUBLE) RETURNS DOUBLE RETURN CASE WHEN p > 0 THEN p * log2(p / m) ELSE 0D END",
}


def register(spark: SparkSession) -> None:
    """Make the functions callable from SQL: scalar functions, entropy_agg and merge_summaries (aggregates), cut_levels,
    merge_path and explode_summary (tables). nearest_rep needs representatives: operators.assign.nearest_rep."""
    from pyspark.sql.functions import pandas_udf, udtf

    for text in SQL_FUNCTIONS.values():
        spark.sql(text)

    @pandas_udf("double")
    def entropy_agg(masses: pd.Series) -> float:
        x = masses.to_numpy(dtype=float)
        x = x[x > 0]
        return float(np.log2(x.sum()) - (x * np.log2(x)).sum() / x.sum()) if len(x) else 0.0

    @pandas_udf("map<bigint, double>")
    def merge_summaries(vids: pd.Series, mass: pd.Series) -> dict:
        """Masses of a group's summaries added up by value, in one task; operators.summary.merge_many does it with partial sums."""
        total: dict[int, float] = {}
        for own, weights in zip(vids, mass):
            for v, x in zip([] if own is None else own, [] if weights is None else weights):
                total[int(v)] = total.get(int(v), 0.0) + float(x)
        return total

    @udtf(returnType="leaf: bigint, k: int, cid: bigint")
    class CutLevels:
        """Membership of every leaf at the wanted sizes, from a merge list as JSON [[left, right], ...] and leaves as JSON."""

        def eval(self, leaves: str, merges: str, sizes: str) -> Iterator:
            from infoclust.operators.agglomerate import cut_local

            for k, own in cut_local(json.loads(leaves), json.loads(merges), json.loads(sizes)).items():
                for leaf, cid in own.items():
                    yield leaf, k, cid

    @udtf(returnType="step: int, cid: bigint, other: bigint")
    class MergePath:
        """The merges that a leaf's cluster takes part in, in order: its name after the step and the name of the cluster that
        it met; the merge list is JSON [[left, right], ...]."""

        def eval(self, leaf: int, merges: str) -> Iterator:
            own = leaf
            for step, (left, right) in enumerate(json.loads(merges), 1):
                if own in (left, right):
                    yield step, left, right if own == left else left
                    own = left

    @udtf(returnType="vid: bigint, mass: double")
    class ExplodeSummary:
        def eval(self, vids: list, mass: list) -> Iterator:
            yield from zip(vids or [], mass or [])

    spark.udf.register("entropy_agg", entropy_agg)
    spark.udf.register("merge_summaries", merge_summaries)
    spark.udtf.register("cut_levels", CutLevels)
    spark.udtf.register("merge_path", MergePath)
    spark.udtf.register("explode_summary", ExplodeSummary)
