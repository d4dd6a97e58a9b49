"""The experiment workloads on the given tables and on planted data: each returns rows of the measures reported for it."""

from __future__ import annotations

import time
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from infoclust import sources
from infoclust.baselines import entropy_sample as es
from infoclust.baselines import links, propagation
from infoclust.operators import agglomerate as ga
from infoclust.operators import measures, values
from infoclust.operators.assign import assign, inherit
from infoclust.operators.encode import long_values, qualify, qualify_baskets
from infoclust.operators.summarize import node_budget, parse_space, summaries, summarize
from infoclust.storage import settled

from .pipeline import Model, cluster

#: Hubs and authorities of the web workload have more than so many edges, whatever the table.
WEB_DEGREE = 10
QUALITY = "algorithm string, size long, il double, p double, r double, emin double, cu double"


def quality(enc: DataFrame, cells: DataFrame, asg: DataFrame, labels: DataFrame) -> dict[str, float]:
    """IL %, P, R, Emin rate and CU of an assignment."""
    e = measures.min_error(measures.contingency(asg, labels))
    return {"il": measures.info_loss(enc, asg).first()["loss_pct"], "p": e["precision"], "r": e["recall"], "emin": e["error_rate"], "cu": measures.category_utility(cells, asg).first()["cu"]}


class Relation:
    """A relation with a hidden class, in the forms that the methods take."""

    def __init__(self, rel: DataFrame, attrs: list[str]):
        rel = settled(rel, "relation")
        self.attrs, self.enc = attrs, qualify(rel.drop("label"), attrs)
        self.cells, self.labels = long_values(rel, attrs), rel.select("tid", F.col("label").alias("cls"))


def flags(spark: SparkSession, sf_dir: str) -> Relation:
    """Sixteen yes/no flags of labelled documents; class: quality."""
    rows = sources.text_flags(sources.load(spark, sf_dir, "documents"), sources.load(spark, sf_dir, "labels"))
    attrs = [c for c in rows.columns if c not in ("doc_id", "quality")]
    return Relation(sources.as_relation(rows, attrs, "doc_id", "quality"), attrs)


def planted(spark: SparkSession, n: int, m: int = 10, k: int = 5, **options) -> Relation:
    attrs = [f"a{i}" for i in range(m)]
    return Relation(sources.as_relation(sources.planted_range(spark, n, m=m, k=k, **options), attrs, "id", "cls"), attrs)


def planted_wide(spark: SparkSession, n: int = 8124, m: int = 22, nulls: int = 2480) -> Relation:
    """Two classes over m attributes of 2 to 12 values, the last of which is null in `nulls` of n rows."""
    attrs = [f"a{i}" for i in range(m)]
    rows = sources.planted_range(spark, n, m=m, k=2)
    rows = rows.select("id", "cls", *[(F.col(a).cast("long") % (2 + i % 11)).cast("string").alias(a) for i, a in enumerate(attrs)])
    rows = rows.withColumn(attrs[-1], F.when(F.col("id") * 7919 % n >= nulls, F.col(attrs[-1])))
    return Relation(sources.as_relation(rows, attrs, "id", "cls"), attrs)


def leaf_reduction(rels: dict[str, tuple[Relation, int, str]], **options) -> DataFrame:
    """(data, leaves, tuples, reduction) of leaves built within a space, for each name: (relation, k, space)."""
    rows = []
    for name, (rel, k, space) in rels.items():
        leaves, n = cluster(rel.enc, k, mode="space", space=space, **options)[1].leaves.count(), rel.enc.count()
        rows.append((name, leaves, n, measures.leaf_reduction(leaves, n)))
    return rel.enc.sparkSession.createDataFrame(rows, "data string, leaves long, tuples long, reduction double")


def compare(rel: Relation, k: int, settings: dict[str, dict], s: int | None = 125, theta: float | None = None, seed: int = 0) -> DataFrame:
    """One row an algorithm: the three-phase method under each setting, sampled entropy with s tuples, links at theta."""
    rows = []
    for name, options in settings.items():
        asg, model = cluster(rel.enc, k, **options)
        rows.append((name, model.leaves.count(), *quality(rel.enc, rel.cells, asg, rel.labels).values()))
    if s:
        rows.append((f"sampled entropy s={s}", s, *quality(rel.enc, rel.cells, es.entropy_sample(rel.enc, k, s, seed), rel.labels).values()))
    if theta is not None:
        rows.append((f"links theta={theta}", None, *quality(rel.enc, rel.cells, links.link_cluster(rel.enc, k, theta), rel.labels).values()))
    return rel.enc.sparkSession.createDataFrame(rows, QUALITY)


def sweep(rel: Relation, k: int, spaces: list[str | None], phis: list[float], **options) -> DataFrame:
    """(setting, leaves, kb, height, phase seconds, quality): the same data under each space (None: unbounded) and each phi."""
    rows = []
    for name, own in [*((f"space={s}", {"mode": "space", "space": s} if s else {"mode": "exact"}) for s in spaces), *((f"phi={p}", {"mode": "loss", "phi": p}) for p in phis)]:
        asg, model = cluster(rel.enc, k, **own, **options)
        stats = {r["name"]: r["value"] for r in model.stats.collect()}
        t = model.timings
        rows.append((name, model.leaves.count(), stats.get("kb"), stats.get("height"), stats.get("occupancy"), stats.get("density"), t["summarize"], t["agglomerate"], t["assign"], *quality(rel.enc, rel.cells, asg, rel.labels).values()))
    return rel.enc.sparkSession.createDataFrame(rows, "setting string, leaves long, kb double, height double, occupancy double, density double, phase1_s double, phase2_s double, phase3_s double, il double, p double, r double, emin double, cu double")


#: Up to so many tuples an order is run by one task, and all orders in one job; beyond, each order is a run on all tasks.
#: Tuples of at most ORDER_SETS distinct value lists go to the tasks as numbers of lists, so a task may have more of them.
ORDER_TUPLES, ORDER_CODED, ORDER_SETS = 100_000, 10_000_000, 10_000


def in_one_job(enc: DataFrame) -> bool:
    """Whether each order fits one task."""
    n = enc.count()
    return n <= ORDER_TUPLES or n <= ORDER_CODED and enc.select("vids").distinct().limit(ORDER_SETS + 1).count() <= ORDER_SETS


def ordered_runs(enc: DataFrame, k: int, runs: int, s: int, nodes: int, branching: int = 4) -> DataFrame:
    """(run, algorithm, tid, cid): all three phases over `runs` random orders, a task each, and sampled entropy beside them.

    The same rules as cluster(parallel=False, order_seed=run) and entropy_sample(seed=run, order_seed=run).
    """
    import numpy as np
    import pyarrow as pa

    lists = enc.select("vids").distinct().limit(ORDER_SETS + 1).collect()
    known = {tuple(r[0]): i for i, r in enumerate(lists)} if len(lists) <= ORDER_SETS else None
    shared = enc.sparkSession.sparkContext.broadcast(None if known is None else [list(v) for v in known])

    def kernel(key: tuple, table: pa.Table) -> pa.Table:
        from infoclust.operators.summary import Local, h
        from infoclust.operators.tree import SummaryTree

        run = key[0].as_py()
        table = table.sort_by([("o", "ascending"), ("tid", "ascending")])
        tids, w = table["tid"].to_pylist(), table["w"].to_pylist()
        vids = table["vids"].to_pylist() if shared.value is None else [shared.value[c] for c in table["code"].to_pylist()]
        tree = SummaryTree(branching, 0.0, nodes)
        for v, x in zip(vids, w):
            tree.insert(v, [x / len(v)] * len(v), x)
        leaves = tree.leaves()
        local = Local([x[1] for x in leaves], [x[2] for x in leaves], [x[0] for x in leaves])
        size = min(k, len(leaves))
        log = ga.greedy(Local([x[1] for x in leaves], [x[2] for x in leaves], [x[0] for x in leaves]), np.arange(len(leaves)), size)
        names = ga.cut_local(range(len(leaves)), [(x[1], x[2]) for x in log], [size])[size]
        cids = sorted(set(names.values()))
        reps = np.stack([local.m[[q for q, c in names.items() if c == cid]].sum(0) for cid in cids])
        total = reps.sum(1)
        found, nearest = [], {}
        for v, x in zip(vids, w):
            own = (tuple(v), x)
            if own in nearest:  # equal tuples go to the same representative
                found.append(nearest[own])
                continue
            at = np.searchsorted(local.vids, v)
            known = reps[:, at]  # of each representative
            common = np.where(known > 0, h(known + x / len(v)) - h(known) - h(np.full(known.shape, x / len(v))), 0.0).sum(1)
            nearest[own] = cids[int(np.round(h(total + x) - h(total) - h(np.float64(x)) - common, 9).argmin())]
            found.append(nearest[own])
        some = list(range(len(tids)))[: max(k, s)]  # in the order of the sample's hash, which is that of the run
        seeds = {tids[some[q]]: vids[some[q]] for q in es.far_seeds([vids[q] for q in some], k)}
        other = es.placed_equal(tids, vids, seeds)
        both = (("summary tree", dict(zip(tids, found))), ("sampled entropy", other))
        return pa.concat_tables(
            pa.table([pa.array([run] * len(own), pa.int32()), pa.array([name] * len(own), pa.string()), pa.array(list(own), pa.int64()), pa.array(list(own.values()), pa.int64())], names=["run", "algorithm", "tid", "cid"])
            for name, own in both
        )

    rows = enc
    if known is not None:
        codes = enc.sparkSession.createDataFrame([(list(v), i) for v, i in known.items()], "vids array<long>, code int")
        rows = enc.join(F.broadcast(codes), "vids").select("tid", "code", "w")
    rows = rows.select("*", F.explode(F.sequence(F.lit(0), F.lit(runs - 1))).alias("run")).withColumn("o", F.xxhash64("tid", "run"))
    return settled(rows.groupBy("run").applyInArrow(kernel, "run int, algorithm string, tid long, cid long"), "runs")


def orders(rel: Relation, k: int, runs: int, s: int, space: str) -> DataFrame:
    """Least, greatest, mean and variance of IL and CU over random orders, of the space-bounded method and of sampled entropy."""
    if in_one_job(rel.enc):
        size = 16 * max(1, rel.enc.select(F.explode("vids").alias("v")).agg(F.approx_count_distinct("v")).first()[0])
        asg = ordered_runs(rel.enc, k, runs, s, node_budget(parse_space(space), size, 4))
        return measures.run_stats(measures.quality_by_run(rel.enc, rel.cells, asg, ["run", "algorithm"]), "algorithm", ["il", "cu"])
    rows = []
    for seed in range(runs):
        for name, asg in (("summary tree", cluster(rel.enc, k, order_seed=seed, parallel=False, mode="space", space=space)[0]), ("sampled entropy", es.entropy_sample(rel.enc, k, s, seed, seed))):
            q = quality(rel.enc, rel.cells, asg, rel.labels)
            rows.append((name, q["il"], q["cu"]))
    return measures.run_stats(rel.enc.sparkSession.createDataFrame(rows, "algorithm string, il double, cu double"), "algorithm", ["il", "cu"])


def equal_input(rel: Relation, k: int, **options) -> DataFrame:
    """The method and sampled entropy with as many tuples in the sample as the method has leaves."""
    asg, model = cluster(rel.enc, k, **options)
    leaves = model.leaves.count()
    rows = [("summary tree", leaves, *quality(rel.enc, rel.cells, asg, rel.labels).values()), ("sampled entropy", leaves, *quality(rel.enc, rel.cells, es.entropy_sample(rel.enc, k, max(k, leaves)), rel.labels).values())]
    return rel.enc.sparkSession.createDataFrame(rows, QUALITY)


def web(spark: SparkSession, sf_dir: str, k: int = 3, degree: int = WEB_DEGREE) -> tuple[DataFrame, DataFrame]:
    """(assignment, (tid, val) cells) of link targets described by the hosts that point to them; both keep more than `degree`
    edges. Empty if no edge is left."""
    edges = sources.degree_filter(sources.hub_edges(sources.load(spark, sf_dir, "pages")), degree)
    baskets = settled(sources.as_baskets(edges, "dst", "src").withColumn("name", F.col("tid")).withColumn("tid", F.xxhash64("name")), "baskets")
    if baskets.isEmpty():
        return spark.createDataFrame([], "tid long, cid long, loss double"), baskets.select("tid", F.explode("items").alias("val"))
    asg, _ = cluster(qualify_baskets(baskets), k, mode="exact")
    return asg, baskets.select("tid", F.explode("items").alias("val"))


def words(spark: SparkSession, sf_dir: str, least: int = 10) -> DataFrame:
    """Sentence tuples whose first word occurs `least` times; the third word fills in for a missing second."""
    rows = sources.sentence_tuples(sources.load(spark, sf_dir, "documents"))
    return settled(sources.copy_if_null(sources.min_support(rows, "w1", least), "w2", "w3"), "sentences")


def value_classes(rows: DataFrame, attr: str = "w1") -> DataFrame:
    """(v, cls): the language in which most sentences with the value are."""
    counts = rows.groupBy(F.col(attr).alias("v"), "lang").count()
    return counts.groupBy("v").agg(F.max(F.struct("count", "lang"))["lang"].alias("cls"))


def value_quality(rows: DataFrame, attr: str, k: int = 2, **options) -> DataFrame:
    """Quality of clusters of an attribute's values against their languages, of the method and of weight propagation; the two
    run side by side, as the method agglomerates in one task."""
    others = [c for c in ("w1", "w2", "w3", "w4") if c != attr]
    truth = value_classes(rows, attr).select(F.col("v").alias("tid"), "cls")
    methods = {"summary tree": lambda: values.cluster_values(rows, attr, others, k, **options), "weight propagation": lambda: propagate_values(rows, attr)}

    def measured(name: str) -> tuple:
        e = measures.min_error(measures.contingency(methods[name]().select(F.col("v").alias("tid"), "cid"), truth))
        return name, e["precision"], e["recall"], e["error_rate"]

    with ThreadPoolExecutor(len(methods)) as pool:
        out = list(pool.map(measured, methods))
    return rows.sparkSession.createDataFrame(out, "algorithm string, p double, r double, emin double")


def propagate_values(rows: DataFrame, attr: str, iters: int = 10) -> DataFrame:
    cells = long_values(rows.withColumn("tid", F.xxhash64("doc_id", "s")), ["w1", "w2", "w3", "w4"])
    return propagation.sign_clusters(propagation.propagate(cells, iters), attr)


def timed_run(rel: Relation, k: int, **options) -> tuple[DataFrame, Model, list[float]]:
    """(assignment, model, seconds): of the whole run, then of each phase."""
    began = time.time()
    asg, model = cluster(rel.enc, k, **options)
    return asg, model, [time.time() - began, *model.timings.values()]


def scale(spark: SparkSession, sizes: list[int], m: int = 10, k: int = 10, **options) -> DataFrame:
    """(n, m, k, seconds by phase, leaves, IL, P, R, Emin, CU) for each size: smaller sets are prefixes of one generator."""
    rows = []
    for n in sizes:
        rel = planted(spark, n, m, k)
        asg, model, seconds = timed_run(rel, k, **options)
        rows.append((n, m, k, *seconds, model.leaves.count(), *quality(rel.enc, rel.cells, asg, rel.labels).values()))
    return spark.createDataFrame(rows, "n long, m int, k int, total_s double, phase1_s double, phase2_s double, phase3_s double, leaves long, il double, p double, r double, emin double, cu double")


def scale_fit(spark: SparkSession, sizes: list[int], settings: dict[str, dict], m: int = 10, k: int = 10) -> DataFrame:
    """(setting, phase, slope, r2): a line through the seconds of each phase, and of all three, against n. Every size is made
    once and run under each setting; quality is what scale() measures."""
    rows = []
    for n in sizes:
        rel = planted(spark, n, m, k)
        rows += [(name, n, *timed_run(rel, k, **options)[2]) for name, options in settings.items()]
    times = spark.createDataFrame(rows, "setting string, n long, total_s double, phase1_s double, phase2_s double, phase3_s double")
    out = None
    for name in settings:
        for phase in ("phase1_s", "phase2_s", "phase3_s", "total_s"):
            own = measures.scaling_fit(times.where(F.col("setting") == name), "n", phase).select(F.lit(name).alias("setting"), F.lit(phase).alias("phase"), "slope", "r2")
            out = own if out is None else out.unionByName(own)
    return out


def ablation(rel: Relation, k: int, **options) -> DataFrame:
    """IL with and without the assignment scan, over the same leaves: without it, a tuple stays with the leaf it went to."""
    leaves, places = summarize(rel.enc, members=True, **options)
    rows = settled(summaries(leaves), "summaries")
    cuts = ga.cut(rows, ga.agglomerate(rows, engine="auto"), min(k, rows.count()))
    asg = assign(rel.enc, ga.representatives(rows, cuts).drop("k"))
    out = [(name, measures.info_loss(rel.enc, a).first()["loss_pct"]) for name, a in (("assigned", asg), ("inherited", inherit(places, leaves, cuts)))]
    return rel.enc.sparkSession.createDataFrame(out, "variant string, il double")


def branching(rel: Relation, k: int, sizes: list[int], **options) -> DataFrame:
    """(branching, leaves, quality): the branching factor should hardly matter."""
    rows = []
    for b in sizes:
        asg, model = cluster(rel.enc, k, branching=b, **options)
        rows.append((b, model.leaves.count(), *quality(rel.enc, rel.cells, asg, rel.labels).values()))
    return rel.enc.sparkSession.createDataFrame(rows, "branching int, leaves long, il double, p double, r double, emin double, cu double")


def growth_in_k(rel: Relation, ks: list[int], **options) -> DataFrame:
    """(k, assign_s, change_pct): seconds of the assignment scan against the smallest k, one merge log for all."""
    _, model = cluster(rel.enc, sorted(ks), **options)
    rows = []
    for k in sorted(ks):
        began = time.time()
        assign(rel.enc, model.reps.where(F.col("k") == k).drop("k")).write.format("noop").mode("overwrite").save()
        rows.append((k, time.time() - began))
    return measures.relative_time(rel.enc.sparkSession.createDataFrame(rows, "k int, assign_s double"), "k", "assign_s")


def growth_in_m(spark: SparkSession, n: int, ms: list[int], k: int = 10, **options) -> DataFrame:
    """The scale rows for several numbers of attributes."""
    out = None
    for m in ms:
        own = scale(spark, [n], m, k, **options)
        out = own if out is None else out.unionByName(own)
    return out


def outliers(rel: Relation, k: int, s: int, injected: int = 3) -> DataFrame:
    """(data, algorithm, il): both methods before and after tuples of values that occur nowhere else come in."""
    spark = rel.enc.sparkSession
    strange = spark.range(injected).select((-F.col("id") - 1).alias("tid"), *[F.concat(F.lit(f"odd-{a}-"), F.col("id").cast("string")).alias(a) for a in rel.attrs])
    out = []
    for name, enc in (("as given", rel.enc), ("with outliers", settled(rel.enc.unionByName(qualify(strange, rel.attrs)), "outliers"))):
        out.append((name, "summary tree", measures.info_loss(enc, cluster(enc, k, mode="exact")[0]).first()["loss_pct"]))
        out.append((name, "sampled entropy", measures.info_loss(enc, es.entropy_sample(enc, k, s)).first()["loss_pct"]))
    return spark.createDataFrame(out, "data string, algorithm string, il double")
