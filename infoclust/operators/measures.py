"""Quality of clusterings: information loss, category utility, minimum classification error, precision and recall."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .encode import clustered


def info_loss(enc: DataFrame, asg: DataFrame) -> DataFrame:
    """(info, kept, loss, loss_pct): information of the tuples, what the clustering keeps of it, and what it loses."""
    from .info import information, total_information

    return total_information(enc).crossJoin(information(enc, asg).withColumnRenamed("i", "kept")).select(F.col("i").alias("info"), "kept", (F.col("i") - F.col("kept")).alias("loss"), (100 * (F.col("i") - F.col("kept")) / F.col("i")).alias("loss_pct"))


def category_utility(cells: DataFrame, asg: DataFrame) -> DataFrame:
    """(cu) of (tid, attr, val) and (tid, cid): expected extra values guessed right when the cluster is known."""
    inside = clustered(cells, asg).groupBy("cid", "attr", "val").agg(F.count("*").cast("double").alias("n"))
    sizes = asg.groupBy("cid").agg(F.count("*").cast("double").alias("size"))
    n = asg.agg(F.count("*").cast("double").alias("total"))
    first = inside.join(F.broadcast(sizes), "cid").agg(F.sum(F.col("n") * F.col("n") / F.col("size")).alias("x"))
    whole = inside.groupBy("attr", "val").agg(F.sum("n").alias("n")).agg(F.sum(F.col("n") * F.col("n")).alias("y"))
    return first.crossJoin(whole).crossJoin(n).select((F.col("x") / F.col("total") - F.col("y") / (F.col("total") * F.col("total"))).alias("cu"))


def quality_by_run(enc: DataFrame, cells: DataFrame, asg: DataFrame, by: list[str]) -> DataFrame:
    """(*by, il, cu) of many assignments (*by, tid, cid) of one relation at once: IL % and CU of each."""
    from infoclust.functions import xlog2x
    from infoclust.storage import settled

    from .info import total_information

    x = lambda c: F.sum(xlog2x(F.col(c)))
    # Equal tuples of a cluster are counted before their values are listed; tuples meet their clusters once.
    tuples = settled(clustered(enc, asg, tuple(by)).groupBy(*by, "cid", "vids").agg(F.sum("w").alias("w"), F.count("*").cast("double").alias("c")), "tuples")
    listed = tuples.select(*by, "cid", F.explode("vids").alias("vid"), (F.col("w") / F.size("vids")).alias("mass"), "c")
    mass = listed.groupBy(*by, "cid", "vid").agg(F.sum("mass").alias("mass"))
    joint = mass.groupBy(*by).agg(x("mass").alias("joint"), F.sum("mass").alias("w"))
    inside = mass.groupBy(*by, "cid").agg(F.sum("mass").alias("m")).groupBy(*by).agg(x("m").alias("c"))
    over = mass.groupBy(*by, "vid").agg(F.sum("mass").alias("m")).groupBy(*by).agg(x("m").alias("v"))
    kept = joint.join(inside, by).join(over, by).select(*by, ((F.col("joint") - F.col("c") - F.col("v") + xlog2x(F.col("w"))) / F.col("w")).alias("kept"))
    il = kept.crossJoin(total_information(enc)).select(*by, (100 * (F.col("i") - F.col("kept")) / F.col("i")).alias("il"))
    counts = listed.groupBy(*by, "cid", "vid").agg(F.sum("c").alias("n"))  # a value id stands for an attribute and a value
    sizes = asg.groupBy(*by, "cid").agg(F.count("*").cast("double").alias("size"))
    first = counts.join(sizes, [*by, "cid"]).groupBy(*by).agg(F.sum(F.col("n") * F.col("n") / F.col("size")).alias("x"))
    whole = counts.groupBy(*by, "vid").agg(F.sum("n").alias("n")).groupBy(*by).agg(F.sum(F.col("n") * F.col("n")).alias("y"))
    total = sizes.groupBy(*by).agg(F.sum("size").alias("t"))
    cu = first.join(whole, by).join(total, by).select(*by, (F.col("x") / F.col("t") - F.col("y") / (F.col("t") * F.col("t"))).alias("cu"))
    return il.join(cu, by)


def contingency(asg: DataFrame, labels: DataFrame) -> DataFrame:
    """(cls, cid, n) of (tid, cid) and (tid, cls); tuples without a class aren't counted."""
    return clustered(labels.where("cls is not null"), asg).groupBy("cls", "cid").agg(F.count("*").alias("n"))


def best_map(counts: np.ndarray) -> np.ndarray:
    """Column of each row so that the sum is greatest, by shortest augmenting paths; a matrix has no more rows than columns."""
    n, width = counts.shape
    cost = counts.max() - counts if n else counts
    u, v, match = np.zeros(n + 1), np.zeros(width + 1), np.zeros(width + 1, int)
    for i in range(1, n + 1):
        match[0], j0 = i, 0
        least, way, used = np.full(width + 1, np.inf), np.zeros(width + 1, int), np.zeros(width + 1, bool)
        while True:
            used[j0] = True
            reduced = cost[match[j0] - 1] - u[match[j0]] - v[1:]
            free = ~used[1:]
            better = free & (reduced < least[1:])
            least[1:][better], way[1:][better] = reduced[better], j0
            delta = least[1:][free].min()
            j1 = int(np.flatnonzero(free & (least[1:] == delta))[0]) + 1
            u[match[used]] += delta
            v[used] -= delta
            least[~used] -= delta
            j0 = j1
            if match[j0] == 0:
                break
        while j0:
            match[j0], j0 = match[way[j0]], way[j0]
    out = np.zeros(n, int)
    taken = np.flatnonzero(match[1:])
    out[match[1:][taken] - 1] = taken
    return out


def min_error(table: DataFrame) -> dict:
    """Of a contingency table (cls, cid, n), which has classes times clusters rows: mapping, matched, n, error count and
    rate, weighted precision and recall; classes or clusters without a partner have none."""
    rows = table.collect()
    classes, clusters = sorted({r["cls"] for r in rows}), sorted({r["cid"] for r in rows})
    counts = np.zeros((len(classes), max(len(classes), len(clusters))))  # clusters may be many more than classes
    row, column = ({x: i for i, x in enumerate(names)} for names in (classes, clusters))
    for r in rows:
        counts[row[r["cls"]], column[r["cid"]]] = r["n"]
    to = best_map(counts)
    n, hit = counts.sum(), counts[np.arange(len(classes)), to]
    size, of = counts.sum(0)[to], counts.sum(1)
    p = np.where(size > 0, hit / np.maximum(size, 1), 0.0)
    r = np.where(of > 0, hit / np.maximum(of, 1), 0.0)
    share = of / max(n, 1)
    return {
        "map": {classes[i]: clusters[to[i]] for i in range(len(classes)) if to[i] < len(clusters)}, "matched": int(hit.sum()), "n": int(n), "errors": int(n - hit.sum()), "error_rate": float(1 - hit.sum() / max(n, 1)),
        "precision": float((share * p).sum()), "recall": float((share * r).sum()), "by_class": {classes[i]: (float(p[i]), float(r[i])) for i in range(len(classes))},
    }


def class_error(table: DataFrame, mapping: DataFrame) -> DataFrame:
    """(errors, n) of a given mapping (cls, cid)."""
    hit = table.join(F.broadcast(mapping.withColumn("hit", F.lit(True))), ["cls", "cid"], "left")
    return hit.agg(F.sum(F.when(F.col("hit").isNull(), F.col("n")).otherwise(0)).alias("errors"), F.sum("n").alias("n"))


def cluster_pr(table: DataFrame, mapping: DataFrame) -> DataFrame:
    """(cls, cid, precision, recall) for each mapped pair."""
    size, of = table.groupBy("cid").agg(F.sum("n").alias("size")), table.groupBy("cls").agg(F.sum("n").alias("of"))
    return mapping.join(table, ["cls", "cid"], "left").join(size, "cid").join(of, "cls").select("cls", "cid", (F.coalesce("n", F.lit(0)) / F.col("size")).alias("precision"), (F.coalesce("n", F.lit(0)) / F.col("of")).alias("recall"))


def run_stats(runs: DataFrame, by: str, measures: list[str]) -> DataFrame:
    """Least, greatest, mean and (population) variance of each measure over runs."""
    return runs.groupBy(by).agg(*[f(m).alias(f"{m}_{n}") for m in measures for n, f in (("min", F.min), ("max", F.max), ("avg", F.avg), ("var", F.var_pop))])


def leaf_reduction(leaves: int, whole: int) -> float:
    return 100 * (1 - leaves / whole)


def validate_partition(asg: DataFrame, tuples: DataFrame) -> DataFrame:
    """(missing, twice, foreign): tuples without a cluster, with several, and assignments of unknown tuples; all 0 for a partition."""
    per = asg.groupBy("tid").agg(F.count("*").alias("c"))
    joined = tuples.select("tid").distinct().withColumn("own", F.lit(1)).join(per, "tid", "full")
    count = lambda c: F.sum(F.when(c, 1).otherwise(0)).cast("long")
    return joined.agg(count(F.col("c").isNull()).alias("missing"), count(F.col("c") > 1).alias("twice"), count(F.col("own").isNull()).alias("foreign"))


def block_matrix(cells: DataFrame, asg: DataFrame) -> DataFrame:
    """(cid, block, n, share) of (tid, val) cells: tuples by cluster against values by the cluster that holds them most."""
    joined = clustered(cells, asg).groupBy("cid", "val").agg(F.count("*").alias("n"))
    top = joined.groupBy("val").agg(F.max(F.struct("n", (-F.col("cid")).alias("c"))).alias("t")).select("val", (-F.col("t.c")).alias("block"))
    return joined.join(top, "val").groupBy("cid", "block").agg(F.sum("n").alias("n")).select("cid", "block", "n", (F.col("n") / F.sum("n").over(Window.partitionBy("cid"))).alias("share"))


def shared_values(cells: DataFrame, asg: DataFrame) -> DataFrame:
    """(c1, c2, n): values that occur in both clusters (c1 = c2: in one)."""
    own = clustered(cells, asg).select("cid", "val").distinct()
    return own.toDF("c1", "val").join(own.toDF("c2", "val"), "val").where("c1 <= c2").groupBy("c1", "c2").agg(F.count("*").alias("n"))


def scaling_fit(points: DataFrame, x: str, y: str) -> DataFrame:
    """(slope, r2) of a line through (x, y)."""
    return points.agg(F.regr_slope(y, x).alias("slope"), F.regr_r2(y, x).alias("r2"))


def relative_time(times: DataFrame, by: str, seconds: str) -> DataFrame:
    """Change of time against the smallest setting, in percent."""
    w = Window.orderBy(by).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return times.withColumn("change_pct", 100 * (F.col(seconds) / F.first(seconds).over(w) - 1))


def quality_delta(exact: float, compressed: float, digits: int = 3) -> bool:
    return round(exact, digits) == round(compressed, digits)


def largest_share(asg: DataFrame) -> DataFrame:
    """(share): of the largest cluster; near 1 tells of a giant one."""
    return asg.groupBy("cid").count().agg((F.max("count") / F.sum("count")).alias("share"))
