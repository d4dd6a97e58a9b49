"""Entropy, mutual information, divergence and merge loss as aggregations, in bits."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from infoclust.functions import xlog2x

from .encode import clustered, long_mass


def entropy(df: DataFrame, columns: list[str], weight: str | None = None) -> DataFrame:
    """(h): entropy of the joint values; null is a value, an empty table has 0."""
    n = F.sum(weight) if weight else F.count("*")
    sums = df.groupBy(*columns).agg(n.cast("double").alias("n"))
    return sums.agg(F.coalesce(F.log2(F.sum("n")) - F.sum(xlog2x(F.col("n"))) / F.sum("n"), F.lit(0.0)).alias("h"))


def entropy_by_attribute(cells: DataFrame) -> DataFrame:
    """(attr, h) of (attr, val, ...): all attributes in one pass."""
    sums = cells.groupBy("attr", "val").agg(F.count("*").cast("double").alias("n"))
    return sums.groupBy("attr").agg((F.log2(F.sum("n")) - F.sum(xlog2x(F.col("n"))) / F.sum("n")).alias("h"))


def cond_entropy(df: DataFrame, of: list[str], given: list[str]) -> DataFrame:
    """(h): H(of | given) = H(of, given) - H(given)."""
    return entropy(df, [*of, *given]).withColumnRenamed("h", "joint").crossJoin(entropy(df, given)).select((F.col("joint") - F.col("h")).alias("h"))


def mutual_info(df: DataFrame, a: list[str], b: list[str]) -> DataFrame:
    """(i): H(a) + H(b) - H(a, b); three aggregations of one row each meet."""
    return (
        entropy(df, a).withColumnRenamed("h", "ha")
        .crossJoin(entropy(df, b).withColumnRenamed("h", "hb"))
        .crossJoin(entropy(df, [*a, *b]).withColumnRenamed("h", "hab"))
        .select((F.col("ha") + F.col("hb") - F.col("hab")).alias("i"))
    )


def kl(p: DataFrame, q: DataFrame, key: str, mass: str = "mass") -> DataFrame:
    """(kl): divergence of two mass tables over key; infinite where q misses a key of p."""
    total = lambda x: x.agg(F.sum(mass).alias("t"))
    pp = p.crossJoin(total(p)).select(key, (F.col(mass) / F.col("t")).alias("p")).where("p > 0")
    qq = q.crossJoin(total(q)).select(key, (F.col(mass) / F.col("t")).alias("q")).where("q > 0")
    return pp.join(qq, key, "left").agg(F.sum(F.when(F.col("q").isNull(), F.lit(float("inf"))).otherwise(F.col("p") * F.log2(F.col("p") / F.col("q")))).alias("kl"))


def total_information(enc: DataFrame) -> DataFrame:
    """(i, n): I(A;T) in bits a tuple, tuples as objects of their own, from one grouping by value.

    I = H(A) minus the mean of the tuples' own entropies; a tuple of d values spread evenly has log2 d.
    """
    per_value = long_mass(enc).groupBy("vid").agg(F.sum("mass").alias("m"))
    h = per_value.agg((F.log2(F.sum("m")) - F.sum(xlog2x(F.col("m"))) / F.sum("m")).alias("h"))
    own = enc.agg(F.sum("w").alias("n"), (F.sum(F.col("w") * F.log2(F.size("vids").cast("double"))) / F.sum("w")).alias("own"))
    return h.crossJoin(own).select((F.col("h") - F.col("own")).alias("i"), "n")


def sampled(enc: DataFrame, percent: int) -> DataFrame:
    """Tuples of a deterministic share, by their id."""
    return enc.where(F.pmod(F.xxhash64("tid"), F.lit(100)) < percent)


def loss_threshold(enc: DataFrame, phi: float, sample_percent: int = 100) -> float:
    """tau(phi) in count mass: phi times the average contribution of a tuple to I(A;T)."""
    row = total_information(enc if sample_percent >= 100 else sampled(enc, sample_percent)).first()
    return phi * (row["i"] or 0.0)


def information(enc: DataFrame, asg: DataFrame) -> DataFrame:
    """(i): I(A;C) in bits a tuple of an assignment (tid, cid); one grouping by (cid, vid)."""
    return information_of(long_mass(clustered(enc, asg), "cid").groupBy("cid", "vid").agg(F.sum("mass").alias("mass")))


def information_of(summaries: DataFrame) -> DataFrame:
    """(i) of long summaries (cid, vid, mass)."""
    cells = summaries.agg(F.sum(xlog2x(F.col("mass"))).alias("joint"), F.sum("mass").alias("w"))
    clusters = summaries.groupBy("cid").agg(F.sum("mass").alias("m")).agg(F.sum(xlog2x(F.col("m"))).alias("c"))
    values = summaries.groupBy("vid").agg(F.sum("mass").alias("m")).agg(F.sum(xlog2x(F.col("m"))).alias("v"))
    return cells.crossJoin(clusters).crossJoin(values).select(((F.col("joint") - F.col("c") - F.col("v") + xlog2x(F.col("w"))) / F.col("w")).alias("i"))


def avg_kl(enc: DataFrame, asg: DataFrame) -> DataFrame:
    """(d): mean divergence of a tuple's distribution from its cluster's; equals I(A;T) - I(A;C)."""
    cells = clustered(enc, asg).select("cid", F.size("vids").alias("d"), F.explode("vids").alias("vid"), (F.col("w") / F.size("vids")).alias("mass"))
    inside = cells.groupBy("cid", "vid").agg(F.sum("mass").alias("m"))
    inside = inside.join(inside.groupBy("cid").agg(F.sum("m").alias("c")), "cid").select("cid", "vid", (F.col("m") / F.col("c")).alias("q"))
    return cells.join(inside, ["cid", "vid"]).agg((F.sum(F.col("mass") * F.log2(1 / (F.col("d") * F.col("q")))) / F.sum("mass")).alias("d"))


def pairwise_loss(summaries: DataFrame) -> DataFrame:
    """(i, j, loss) of all pairs i < j of long summaries (cid, vid, mass), in count mass.

    Only shared values add to a pair, by an equi-join on vid; pairs without one cost what their masses say. For the few
    summaries of Phase 2 only: the result has a row for each pair.
    """
    w = summaries.groupBy("cid").agg(F.sum("mass").alias("w"))
    pairs = w.toDF("i", "wi").crossJoin(w.toDF("j", "wj")).where("i < j")
    cost = lambda a, b: xlog2x(a + b) - xlog2x(a) - xlog2x(b)
    a, b = summaries.toDF("i", "vid", "mi"), summaries.toDF("j", "vid", "mj")
    shared = a.join(b, "vid").where("i < j").groupBy("i", "j").agg(F.sum(cost(F.col("mi"), F.col("mj"))).alias("s"))
    return pairs.join(shared, ["i", "j"], "left").select("i", "j", (cost(F.col("wi"), F.col("wj")) - F.coalesce("s", F.lit(0.0))).alias("loss"))
