"""The three phases together: compress, agglomerate, assign."""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from infoclust.operators import agglomerate as ga
from infoclust.operators.assign import assign, assign_many
from infoclust.operators.encode import qualify
from infoclust.operators.summarize import LEAVES, summaries, summarize, tree_stats
from infoclust.operators.summary import to_long
from infoclust.storage import settled


@dataclass
class Model:
    """What a run leaves: leaf summaries, merge log, long representatives (k, cid, vid, mass), statistics, seconds by phase."""

    leaves: DataFrame
    merges: DataFrame
    reps: DataFrame
    stats: DataFrame
    timings: dict[str, float] = field(default_factory=dict)

    def save(self, path: str) -> None:
        for name in ("leaves", "merges", "reps", "stats"):
            getattr(self, name).write.mode("overwrite").parquet(f"{path}/{name}")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> Model:
        return cls(*(spark.read.parquet(f"{path}/{name}") for name in ("leaves", "merges", "reps", "stats")))

    def transform(self, rel: DataFrame, attrs: list[str], k: int | None = None) -> DataFrame:
        """Assignment of new tuples by a saved model."""
        reps = self.reps if k is None else self.reps.where(F.col("k") == k)
        return assign(qualify(rel, attrs), reps.drop("k"))


def cluster_summaries(rows: DataFrame, k: int, mode: str = "exact", phi: float = 1.0, space: int | str = "1MB", branching: int = 4, max_local: int = ga.MAX_LOCAL) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(long representatives (cid, vid, mass), merge log, leaves) of weighted summaries (cid, w, vids, mass); max_local as in cluster()."""
    if mode != "exact":
        from infoclust.operators.summarize import local_trees, node_budget, parse_space

        n, tau, nodes = rows.agg(F.sum("w")).first()[0], 0.0, None
        if mode == "space":
            nodes = node_budget(parse_space(space), 16 * max(1, rows.select(F.explode("vids").alias("v")).distinct().count()), branching)
        else:
            from infoclust.operators.info import information_of

            tau = phi * information_of(to_long(rows)).first()[0] * n / max(1, rows.count())
        leaves = settled(local_trees(rows.coalesce(1).sortWithinPartitions("cid"), branching, tau, nodes), "leaves")
        rows = settled(summaries(leaves), "summaries")
    merges = ga.agglomerate(rows, engine="auto", max_local=max_local)
    cuts = ga.cut(rows, merges, min(k, rows.count()))
    return ga.representatives(rows, cuts).drop("k"), merges, rows


def entropy_phase2(rows: DataFrame, k: int) -> DataFrame:
    """(leaf, k, cid): another second phase, placing leaves by sampled entropy; seeds from all leaves."""
    from infoclust.baselines.entropy_sample import entropy_sample

    n = rows.count()
    asg = entropy_sample(rows.select(F.col("cid").alias("tid"), "vids", F.lit(1.0).alias("w")), k, n)
    return asg.select(F.col("tid").alias("leaf"), F.lit(k).alias("k"), "cid")


def cluster(enc: DataFrame, ks: int | list[int], mode: str = "loss", phase2=None, max_local: int = ga.MAX_LOCAL, **options) -> tuple[DataFrame, Model]:
    """(assignment, model) of an encoded relation; several sizes come from one merge log.

    mode: 'space' (space=...), 'loss' (phi=...) or 'exact'. The assignment is (tid, cid, loss) for one size, (tid, k, cid,
    loss) for several. Two scans of the relation: one for the leaves, one for the assignment. phase2(summaries, k) gives
    (leaf, k, cid) by another method than greedy agglomeration, such as entropy_phase2; the merge log then is empty.
    Above max_local leaves the agglomeration keeps its rows in tables and runs a job for each merge.
    """
    sizes = [ks] if isinstance(ks, int) else ks
    t = [time.time()]
    leaves = summarize(enc, mode=mode, **options)
    rows = settled(summaries(leaves), "summaries")
    t.append(time.time())
    n = rows.count()
    wanted = sorted({min(k, n) for k in sizes})
    if phase2 is None:
        merges = ga.agglomerate(rows, engine="auto", max_local=max_local)
        cuts = ga.cut_many(rows, merges, wanted)
    else:
        merges, cuts = enc.sparkSession.createDataFrame([], ga.MERGES), None
        for k in wanted:
            own = phase2(rows, k)
            cuts = own if cuts is None else cuts.unionByName(own)
    reps = settled(ga.representatives(rows, cuts), "reps")
    t.append(time.time())
    asg = assign(enc, reps.drop("k")) if isinstance(ks, int) else assign_many(enc, reps)
    asg = settled(asg, "assignment")
    t.append(time.time())
    return asg, Model(leaves, merges, reps, tree_stats(leaves), dict(zip(("summarize", "agglomerate", "assign"), (b - a for a, b in zip(t, t[1:])))))


def repeat(enc: DataFrame, cells: DataFrame, k: int, runs: int, **options) -> DataFrame:
    """(run, il, cu): the same clustering over `runs` random orders; measures.run_stats() sums it up."""
    from infoclust.operators.measures import category_utility, info_loss

    out = []
    for seed in range(runs):
        asg, _ = cluster(enc, k, order_seed=seed, **options)
        out.append((seed, info_loss(enc, asg).first()["loss_pct"], category_utility(cells, asg).first()["cu"]))
    return enc.sparkSession.createDataFrame(out, "run int, il double, cu double")


def cost_model(n: float, d: float, height: float, branching: int, inner: float, leaves: float, k: int) -> dict[str, float]:
    """Operations that the analysis predicts for each phase, and for agglomerating all tuples."""
    from math import log2

    return {
        "phase1": n * height * d * branching + d * inner * branching**2, "phase2": leaves**2 * d**2 * max(1.0, log2(max(2.0, leaves))),
        "phase3": k * d * n, "exact": n**2 * d**2 * max(1.0, log2(max(2.0, n))),
    }


def scan_count(df: DataFrame) -> int:
    """File scans in the plan of df."""
    return df._jdf.queryExecution().executedPlan().toString().count("FileScan")


__all__ = ["LEAVES", "Model", "cluster", "cluster_summaries", "cost_model", "repeat", "scan_count"]
