"""From relations and baskets to (tid, vids, w): each tuple a set of attribute-qualified value ids."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def vid(attr: str, value):
    """64-bit id of a value of an attribute; equal strings of different attributes differ."""
    return F.xxhash64(F.lit(attr), value)


def qualify(rel: DataFrame, attrs: list[str]) -> DataFrame:
    """(tid, vids, w): map-only; w is 1."""
    keep = [c for c in ("label",) if c in rel.columns]
    return rel.select("tid", F.array(*[vid(a, F.col(a)) for a in attrs]).alias("vids"), F.lit(1.0).alias("w"), *keep)


def qualify_baskets(baskets: DataFrame, attr: str = "item") -> DataFrame:
    """(tid, vids, w) of (tid, items); empty baskets are dropped."""
    keep = [c for c in ("label",) if c in baskets.columns]
    return baskets.where(F.size("items") > 0).select("tid", F.transform(F.array_distinct("items"), lambda x: F.xxhash64(F.lit(attr), x)).alias("vids"), F.lit(1.0).alias("w"), *keep)


def long_values(rel: DataFrame, attrs: list[str]) -> DataFrame:
    """(tid, attr, val): one row a cell."""
    return rel.select("tid", F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.col(a).alias("val")) for a in attrs])).alias("c")).select("tid", "c.attr", "c.val")


def dictionary(rel: DataFrame, attrs: list[str]) -> DataFrame:
    """(vid, attr, val, cnt) of all values; one shuffle of partial counts."""
    cells = rel.select(F.explode(F.array(*[F.struct(vid(a, F.col(a)).alias("vid"), F.lit(a).alias("attr"), F.col(a).alias("val")) for a in attrs])).alias("c")).select("c.*")
    return cells.groupBy("vid", "attr", "val").agg(F.count("*").alias("cnt"))


def collapse_identical(enc: DataFrame) -> DataFrame:
    """(cid, vids, w, n): tuples with equal values become one weighted tuple, named by its least tid; lossless."""
    return enc.groupBy(F.array_sort("vids").alias("vids")).agg(F.min("tid").alias("cid"), F.sum("w").alias("w"), F.count("*").alias("n"))


def clustered(rows: DataFrame, asg: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """rows with a tid, and the cid (and `by`) of their tuple. Both sides are sorted, whatever their files' sizes: a small file
    of few values may hold millions of tuples, more than a broadcast can carry."""
    return rows.join(asg.select(*by, "tid", "cid").hint("merge"), "tid")


def long_mass(enc: DataFrame, key: str = "tid") -> DataFrame:
    """(key, vid, mass): a tuple of weight w spreads it evenly over its values."""
    return enc.select(key, F.explode("vids").alias("vid"), (F.col("w") / F.size("vids")).alias("mass"))


def normalized_rows(rel: DataFrame, attrs: list[str]) -> DataFrame:
    """(tid, attr, val, p): every value of a tuple has 1 / m."""
    return long_values(rel, attrs).withColumn("p", F.lit(1.0 / len(attrs)))


def normalized_basket(baskets: DataFrame) -> DataFrame:
    """(tid, item, p): every item of a basket has 1 / its size."""
    return baskets.select("tid", F.explode("items").alias("item"), (F.lit(1.0) / F.size("items")).alias("p"))


def wide_matrix(rel: DataFrame, attrs: list[str]) -> DataFrame:
    """The normalised matrix as columns attr.val, for display of small relations."""
    cells = normalized_rows(rel, attrs).withColumn("column", F.concat_ws(".", "attr", "val"))
    return cells.groupBy("tid").pivot("column").agg(F.first("p")).na.fill(0.0)
