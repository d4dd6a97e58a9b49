"""Invariants of the summary tree and of Phase 1."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from infoclust.operators import encode, info
from infoclust.operators.summarize import node_budget, summaries, summarize, tree_stats
from infoclust.operators.summary import Local, h, to_long
from infoclust.operators.tree import SummaryTree
from infoclust.plans import workloads
from infoclust.plans.pipeline import Model, cluster
from infoclust.operators.measures import info_loss

tuples = st.lists(st.tuples(st.integers(0, 4), st.integers(10, 14), st.integers(20, 22)), min_size=1, max_size=80)


def check(tree: SummaryTree, rows, depth_of=None):
    total = sum(w for w, _, _ in tree.leaves())
    assert total == pytest.approx(len(rows))
    depths = set()

    def walk(node, depth):
        assert 1 <= node.n <= tree.b
        if node.children is None:
            depths.add(depth)
            return
        assert len(node.children) == node.n
        for k, child in enumerate(node.children):
            m = np.zeros(max(tree.columns, node.m.shape[1]))
            m[: child.m.shape[1]] = child.m[: child.n].sum(0)
            own = np.zeros_like(m)
            own[: node.m.shape[1]] = node.m[k]
            assert np.allclose(own, m) and node.w[k] == pytest.approx(child.w[: child.n].sum())
            walk(child, depth + 1)

    walk(tree.root, 1)
    assert depths == {tree.stats["height"]}


@settings(max_examples=40, deadline=None)
@given(tuples, st.sampled_from([2, 3, 4]), st.sampled_from([0.0, 0.5, 2.0]))
def test_loss_bound(rows, b, tau):
    tree = SummaryTree(b, tau)
    for r in rows:
        tree.insert(r, [1 / 3] * 3, 1.0)
    check(tree, rows)
    assert tree.stats["max_loss"] <= tau + 1e-6


@settings(max_examples=40, deadline=None)
@given(tuples, st.integers(1, 12))
def test_space_bound(rows, nodes):
    tree = SummaryTree(3, 0.0, nodes)
    for r in rows:
        tree.insert(r, [1 / 3] * 3, 1.0)
    check(tree, rows)
    assert sum(1 for _ in tree.nodes()) == tree.stats["nodes"] <= max(1, nodes)


@settings(max_examples=20, deadline=None)
@given(tuples, st.sampled_from([None, 4]))
def test_block_insert_keeps_mass(rows, nodes):
    tree = SummaryTree(3, 0.3, nodes)
    for begin in range(0, len(rows), 16):
        some = rows[begin : begin + 16]
        tree.insert_block(np.array(some), np.ones(len(some)))
    check(tree, rows)


@settings(max_examples=30, deadline=None)
@given(st.lists(st.lists(st.integers(0, 6), min_size=1, max_size=4, unique=True), min_size=2, max_size=6))
def test_losses(rows):
    """Not negative, symmetric, equal to the divergence form, at most the mass in bits."""
    local = Local(rows, [[1 / len(r)] * len(r) for r in rows], [1.0] * len(rows))
    for i in range(len(rows)):
        d = local.losses(i)
        for j in range(len(rows)):
            p, q = local.m[i], local.m[j]
            mean = (p + q) / 2
            js = h(p).sum() / 2 + h(q).sum() / 2 - h(mean).sum()
            if i != j:
                assert -1e-9 <= d[j] <= 2 + 1e-9 and d[j] == pytest.approx(2 * js, abs=1e-9) and d[j] == pytest.approx(local.losses(j)[i], abs=1e-9)


def test_budget():
    assert node_budget(1 << 20, 256, 4) == 1024 and node_budget(1, 256, 4) == 1


def test_modes_on_planted_classes(spark, tmp_path):
    rel = workloads.planted(spark, 1500, k=5)
    n, d = 1500, rel.cells.select("attr", "val").distinct().count()
    for options in ({"mode": "space", "space": "256KB"}, {"mode": "loss", "phi": 0.75}, {"mode": "space", "space": "256KB", "block": True}):
        leaves = summarize(rel.enc, partitions=4, fan_in=2, **options)
        assert leaves.agg({"w": "sum"}).first()[0] == pytest.approx(n)
        assert to_long(summaries(leaves)).select("vid").distinct().count() == d
        stats = {r["name"]: r["value"] for r in tree_stats(leaves).collect()}
        assert stats["leaves"] == leaves.count() and stats["height"] <= 11
    assert summarize(rel.enc, mode="loss", phi=0.0).count() == encode.collapse_identical(rel.enc).count()
    asg, model = cluster(rel.enc, 5, mode="space", space="256KB", partitions=4)
    q = workloads.quality(rel.enc, rel.cells, asg.select("tid", "cid"), rel.labels)
    assert q["r"] >= 0.95 and q["r"] == pytest.approx(1 - q["emin"])
    model.save(str(tmp_path / "m"))
    again = Model.load(spark, str(tmp_path / "m"))
    assert again.reps.count() == model.reps.count()
    random = rel.enc.selectExpr("tid", "tid % 5 AS cid")
    assert info_loss(rel.enc, random).first()["loss_pct"] > q["il"] + 5


def test_assignment_engines_agree(spark):
    from infoclust.operators.assign import assign

    rel = workloads.planted(spark, 400, k=3)
    asg, model = cluster(rel.enc, 3, mode="exact")
    reps = model.reps.drop("k")
    a = {r["tid"]: r["cid"] for r in assign(rel.enc, reps, "broadcast").collect()}
    b = {r["tid"]: r["cid"] for r in assign(rel.enc, reps, "shuffle").collect()}
    assert a == b and len(a) == 400
    assert info.total_information(rel.enc).first()["n"] == 400


def test_statistics_and_membership_go_through_folds(spark):
    from infoclust.operators.assign import assign, assign_many, inherit
    from infoclust.operators.summarize import numbered_leaves

    rel = workloads.planted(spark, 1000)
    for options in ({"mode": "space", "space": "64KB"}, {"mode": "loss", "phi": 0.75}, {"mode": "exact"}):
        leaves, places = summarize(rel.enc, partitions=4, members=True, fan_in=2, **options)
        held = {r["cid"]: r["w"] for r in numbered_leaves(leaves).collect()}
        of = places.join(numbered_leaves(leaves).select("part", "leaf", "cid"), ["part", "leaf"]).groupBy("cid").count().collect()
        assert sorted(held) == list(range(len(held))) and {r["cid"]: r["count"] for r in of} == pytest.approx(held)
        told = {r["name"]: r["value"] for r in tree_stats(leaves).collect()}
        assert options["mode"] == "exact" or told["inserted"] == 1000 and told["mass"] == pytest.approx(1000)
    cuts = spark.createDataFrame([(k, 0) for k in held], "leaf long, cid long")
    assert inherit(places, leaves, cuts).groupBy("cid").count().collect()[0]["count"] == 1000
    reps = spark.createDataFrame([(2, 0, 1, 5.0), (2, 1, 2, 3.0), (3, 7, 1, 1.0)], "k int, cid long, vid long, mass double")
    some = spark.createDataFrame([(1, [1], 1.0), (2, [], 1.0), (3, [9], 1.0)], "tid long, vids array<long>, w double")
    got = {(r["tid"], r["k"]): r["cid"] for r in assign_many(some, reps).collect()}
    assert got == {(1, 2): 0, (2, 2): 1, (3, 2): 1, (1, 3): 7, (2, 3): 7, (3, 3): 7}
    two = reps.where("k = 2").drop("k")
    assert {r["tid"]: r["cid"] for r in assign(some, two, "shuffle").collect()} == {1: 0, 2: 1, 3: 1}
    assert assign(some, two.limit(0)).count() == 0


def test_degree_filter_goes_on_to_the_fixed_point(spark):
    from infoclust.sources import degree_filter

    chain = [(f"s{i}", f"d{i + j}") for i in range(60) for j in (0, 1)]  # ends fall away one by one
    assert degree_filter(spark.createDataFrame(chain, "src string, dst string"), 1).count() == 0


def test_pairs_are_compared_only_where_their_bound_does_not_tell(monkeypatch):
    rng = np.random.default_rng(5)
    rows = [np.unique(rng.integers(0, 60, rng.integers(3, 15)) + 40 * (i % 3)).tolist() for i in range(600)]
    asked, own = [0], SummaryTree.pairs
    monkeypatch.setattr(SummaryTree, "pairs", lambda self, node: asked.__setitem__(0, asked[0] + 1) or own(self, node))

    def built(always: bool):
        asked[0], tree = 0, SummaryTree(4, 0.0, 1)
        for v in rows:
            if always:
                tree.root.floor = -np.inf
            tree.insert(v, [1 / len(v)] * len(v), 1.0)
        return tree.leaves(), tree.stats["max_loss"], asked[0]

    each, bound = built(True), built(False)
    assert each[:2] == bound[:2] and each[2] > 500 and bound[2] < each[2] / 4
