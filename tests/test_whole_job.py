"""Operators finish inputs above the sizes that one task or one matrix holds, with the same result."""

import numpy as np

from infoclust.baselines import entropy_sample as es
from infoclust.baselines import links
from infoclust.operators.encode import qualify
from infoclust.plans import workloads
from infoclust.plans.pipeline import cluster


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_types_and_links_give_the_same_merges():
    rng = np.random.default_rng(0)
    for _ in range(200):
        _, own = np.unique(rng.integers(0, int(rng.integers(1, 9)), int(rng.integers(2, 30))), return_inverse=True)
        k, n = own.max() + 1, len(own)
        cross = rng.integers(0, 4, (k, k))
        cross += cross.T
        a, b = np.triu_indices(n, 1)
        count = cross[own[a], own[b]]
        some = count > 0
        options = (n - 1, float(rng.choice([0.1, 0.3, 0.7])), str(rng.choice(["normalised", "plain"])))
        want = links.merges_of_links(a[some], b[some], count[some], n, *options)
        assert links.merges_of_types(cross.astype(float), [np.flatnonzero(own == x).tolist() for x in range(k)], *options) == want


def test_merges_of_types_look_at_few_rows_a_merge(monkeypatch):
    rng = np.random.default_rng(7)
    own = np.unique(rng.integers(0, 40, 1500), return_inverse=True)[1]
    near = rng.random((40, 40)) < 0.7
    near |= near.T | np.eye(40, dtype=bool)
    ids = [np.flatnonzero(own == x).tolist() for x in range(40)]
    cross = (near * [len(x) for x in ids]) @ near.astype(float)
    calls, scale = [], links._scale
    monkeypatch.setattr(links, "_scale", lambda *a: calls.append(1) or scale(*a))
    log = links.merges_of_types(cross.copy(), ids, 1498, 0.7, "normalised")
    assert len(log) == 1498 and len(calls) < 6 * 1498
    a, b = np.triu_indices(1500, 1)
    assert log == links.merges_of_links(a, b, cross[own[a], own[b]], 1500, 1498, 0.7, "normalised")


def test_links_merge_the_same_by_types_links_and_tables(spark):
    rel = spark.createDataFrame([(i, "ab"[i % 2], "cd"[i % 3 // 2], "ef"[i // 4 % 2]) for i in range(7)], "tid long, a string, b string, c string").coalesce(1)
    enc = qualify(rel, ["a", "b", "c"])
    want = rows(links.link_cluster(enc, 2, 0.3))
    assert rows(links.link_cluster(enc, 2, 0.3, most=2)) == want  # links of tuples
    assert rows(links.link_cluster(enc, 2, 0.3, most=2, most_links=2)) == want  # tables


def test_links_of_sets_are_those_of_their_tuples(spark):
    rng = np.random.default_rng(5)
    data = [tuple(sorted(rng.choice(8, int(rng.integers(1, 5)), replace=False).tolist())) for _ in range(40)]
    enc = spark.createDataFrame([(i, list(v), 1.0) for i, v in enumerate(data)], "tid long, vids array<long>, w double").coalesce(1)
    sets = sorted(set(data), key=data.index)
    count = np.array([data.count(v) for v in sets])
    for theta, kind in ((0.5, "common"), (0.0, "common"), (0.3, "pair")):
        cross = links.set_links([list(v) for v in sets], count, theta, kind)
        want = {(r["t1"], r["t2"]): r["n"] for r in links.link_graph(enc, theta, kind).collect()}
        assert all(cross[sets.index(data[a]), sets.index(data[b])] == want.get((a, b), 0) for a in range(40) for b in range(a + 1, 40))


def test_classes_are_mapped_without_a_square_matrix():
    from itertools import permutations

    from infoclust.operators import measures

    rng = np.random.default_rng(2)
    for _ in range(50):
        n, width = sorted(rng.integers(1, 6, 2).tolist())
        counts = rng.integers(0, 9, (n, width)).astype(float)
        to = measures.best_map(counts)
        assert len(set(to.tolist())) == n and counts[np.arange(n), to].sum() == max(counts[np.arange(n), list(p)].sum() for p in permutations(range(width), n))
    wide = np.zeros((2, 2_000_000))
    wide[0, 7] = wide[1, 1_999_999] = 1.0
    assert measures.best_map(wide).tolist() == [7, 1_999_999]


def test_links_take_more_than_4000_tuples(spark):
    rel = spark.range(4500).selectExpr("id AS tid", "CAST(id DIV 3 AS STRING) AS a", "CAST(id DIV 3 AS STRING) AS b")
    found = links.link_cluster(qualify(rel, ["a", "b"]), 1500, 0.5)
    assert rows(found) == [(i, i // 3 * 3) for i in range(4500)]


def test_sampled_entropy_streams_more_than_200000_tuples(spark):
    rel = spark.range(200_100).selectExpr("id AS tid", "CAST(id % 2 AS STRING) AS a", "CAST(id % 2 AS STRING) AS b")
    found = es.entropy_sample(qualify(rel, ["a", "b"]), 2, 20)
    assert found.count() == 200_100
    assert found.selectExpr("tid % 2 AS own", "cid").distinct().count() == 2


def test_refitted_batches_keep_every_tuple_once():
    rng = np.random.default_rng(3)
    data = [[int(x), 10 + int(y)] for x, y in rng.integers(0, 5, (57, 2))]
    found = list(es.placed(enumerate(data), {4: data[4], 9: data[9]}, refit=0.2, batch=10))
    assert sorted(t for t, _ in found) == list(range(57)) and {c for _, c in found} <= {0, 1}


def test_agglomeration_meets_cells_of_shared_values_only():
    from infoclust.operators import agglomerate as ga
    from infoclust.operators.summary import Local

    rng = np.random.default_rng(1)
    vids = [sorted(rng.choice(12, int(rng.integers(1, 6)), replace=False).tolist()) for _ in range(30)]
    mass = [[float(x) for x in rng.integers(1, 5, len(v))] for v in vids]
    held, whole = (Local(vids, mass, [sum(x) for x in mass]) for _ in range(2))
    columns, live = ga.Columns(held), list(range(30))
    assert len(columns.row) == sum(map(len, vids))
    while len(live) > 1:
        i, j = sorted(rng.choice(live, 2, replace=False).tolist())
        columns.merge(i, j)
        whole.m[i] += whole.m[j]
        whole.w[i] += whole.w[j]
        whole.m[j] = 0.0
        live.remove(j)
        assert all((columns.losses(x)[live] == whole.losses(x, np.array(live))).all() for x in live)


def test_agglomeration_of_many_summaries_holds_no_matrix(spark, monkeypatch):
    import tracemalloc

    from infoclust.operators import agglomerate as ga
    from infoclust.operators.summary import Local

    rng = np.random.default_rng(4)
    vids = [sorted(rng.choice(300, int(rng.integers(1, 6)), replace=False).tolist()) for _ in range(120)]
    mass = [[float(x) for x in rng.integers(1, 3, len(v))] for v in vids]  # of many ties
    w, sizes = [sum(x) for x in mass], np.array([len(v) for v in vids])
    cells = lambda: ga.Cells(np.concatenate(vids), np.concatenate(mass), sizes, w)
    want = ga.greedy(Local(vids, mass, w), np.arange(120))
    monkeypatch.setattr(ga, "MATRIX", 7)
    assert ga.greedy(cells(), np.arange(120)) == want
    for i in range(1, 4):
        assert ga.greedy(cells(), np.arange(120), 5 * i) == want[: 120 - 5 * i]
    n = 3000  # losses would take 72 MB as a matrix, cells 360 MB
    many = ga.Cells(np.arange(5 * n), np.ones(5 * n), np.full(n, 5), np.full(n, 5.0))
    tracemalloc.start()
    assert len(ga.greedy(many, np.arange(n), n - 3)) == 3
    assert tracemalloc.get_traced_memory()[1] < 20 << 20
    tracemalloc.stop()
    # more than 10,000 summaries took a job for each merge
    rows = spark.range(10_500).selectExpr("id AS cid", "2D AS w", "array(id DIV 2, 20000 + id DIV 4) AS vids", "array(1D, 1D) AS mass").coalesce(1)
    log = ga.agglomerate(rows, 10_480, "auto")
    assert [tuple(r) for r in log.select("left", "right").orderBy("step").collect()] == [(2 * i, 2 * i + 1) for i in range(20)]


def test_values_run_side_by_side(spark, monkeypatch):
    from threading import Barrier

    met, own = Barrier(2, timeout=60), workloads.propagate_values
    cluster_values = workloads.values.cluster_values
    monkeypatch.setattr(workloads, "propagate_values", lambda *a: met.wait() is not None and own(*a))
    monkeypatch.setattr(workloads.values, "cluster_values", lambda *a, **o: met.wait() is not None and cluster_values(*a, **o))
    data = [(t, 0, lang, f"{lang}{t % 3}", f"{lang}x{t % 2}", f"{lang}y", f"{lang}z{t % 5}") for t, lang in enumerate(["en", "fr"] * 15)]
    rows = spark.createDataFrame(data, "doc_id long, s int, lang string, w1 string, w2 string, w3 string, w4 string").coalesce(1)
    found = workloads.value_quality(rows, "w1").collect()
    assert [r["algorithm"] for r in found] == ["summary tree", "weight propagation"] and found[0]["p"] == 1.0


def test_steps_of_propagation_join_no_tuples(spark):
    from infoclust.baselines import propagation

    cells = spark.createDataFrame([(t, a, "xyz"[(t * 5 + i) % 3]) for t in range(9) for i, a in enumerate("ab")], "tid long, attr string, val string").coalesce(1)
    w = propagation.start(cells)
    plan = propagation.step(cells, w)._jdf.queryExecution().optimizedPlan().toString()
    assert "Window" in plan and "Join Inner, ((tid" not in plan
    own = {(r["copy"], r["attr"], r["val"]): r["weight"] for r in w.collect()}
    want = {}
    for r, s in ((r, s) for r in cells.collect() for s in cells.collect() if r["tid"] == s["tid"] and r["attr"] != s["attr"]):
        for c in (0, 1):
            want[c, r["attr"], r["val"]] = want.get((c, r["attr"], r["val"]), 0.0) + own[c, s["attr"], s["val"]]
    found = {(r["copy"], r["attr"], r["val"]): r["weight"] for r in propagation.step(cells, w).collect()}
    assert found.keys() == want.keys() and all(abs(found[x] - want[x]) < 1e-9 for x in want)


def test_cluster_goes_to_tables_above_max_local(spark):
    rel = spark.createDataFrame([(i, "ab"[i % 2], "cde"[i % 3]) for i in range(6)], "tid long, a string, b string").coalesce(1)
    enc = qualify(rel, ["a", "b"])
    want, found = (cluster(enc, 3, mode="exact", max_local=most)[1].merges.select("step", "left", "right") for most in (8000, 4))
    assert rows(found) == rows(want)


def test_web_filter_does_not_depend_on_the_path(spark, tmp_path):
    page = "".join(f'<a href="/p{i}">' for i in range(5))
    pages = spark.createDataFrame([(h, f"http://h{h}.org/x", page) for h in range(5)], "page_id long, url string, html string").coalesce(1)
    for name in ("sf0.1", "other"):
        pages.write.parquet(f"{tmp_path}/{name}/pages.parquet")
        asg, cells = workloads.web(spark, f"{tmp_path}/{name}")
        assert asg.count() == cells.count() == 0
    asg, cells = workloads.web(spark, f"{tmp_path}/other", k=1, degree=2)
    assert asg.count() == 5 and cells.count() == 25


def test_experiments_are_registered_at_whole_sizes(monkeypatch):
    from infoclust import queries

    calls = {}
    for name in ("planted", "planted_wide", "flags", "compare", "sweep", "orders", "scale", "growth_in_m", "leaf_reduction"):
        monkeypatch.setattr(workloads, name, lambda *a, _n=name, **o: calls.setdefault(_n, []).append((a, o)))
    for name in ("compare_planted", "compare_planted_ten", "compare_planted_wide", "sweep_planted", "orders_flags", "scale_planted", "growth_in_m", "leaf_reduction_built"):
        queries.QUERIES[name](None, None)
    assert {a[1] for a, _ in calls["planted"]} == {5000} and len(calls["compare"]) == 3
    assert [len(x) for x in calls["sweep"][0][0][2:]] == [7, 7] and calls["orders"][0][0][2] == 100
    assert max(calls["scale"][0][0][1]) == 1_000_000 and calls["growth_in_m"][0][0][1] == 5_000_000


def test_measures_broadcast_no_tuples(spark):
    from infoclust.operators import info, measures
    from infoclust.storage import settled

    rel = workloads.planted(spark, 500, 4, 3)  # files of a few kB, as those of a million tuples of few values are small too
    asg = settled(rel.enc.selectExpr("tid", "tid % 3 AS cid"), "asg")
    for df in (info.information(rel.enc, asg), info.avg_kl(rel.enc, asg), measures.category_utility(rel.cells, asg), measures.contingency(asg, rel.labels)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "SortMergeJoin [tid" in plan and "BroadcastHashJoin [tid" not in plan


def test_fit_runs_every_size_under_each_setting_and_makes_it_once(spark, monkeypatch):
    made, run, own, timed = [], [], workloads.planted, workloads.timed_run
    monkeypatch.setattr(workloads, "planted", lambda s, n, *a: made.append(n) or own(s, n, *a))
    monkeypatch.setattr(workloads, "timed_run", lambda rel, k, **o: run.append((rel.enc.count(), o["mode"])) or timed(rel, k, **o))
    found = workloads.scale_fit(spark, [40, 80], {"a": {"mode": "space", "space": "64KB"}, "b": {"mode": "loss", "phi": 1.2}}, 4, 3)
    assert made == [40, 80] and run == [(n, mode) for n in (40, 80) for mode in ("space", "loss")]
    assert [r[:2] for r in found.collect()] == [(s, p) for s in "ab" for p in ("phase1_s", "phase2_s", "phase3_s", "total_s")] and found.where("slope is null").isEmpty()


def test_wide_set_has_nulls_and_two_classes(spark):
    rel = workloads.planted_wide(spark, 60, 3, 20)
    assert rel.labels.count() == 60 and rel.labels.select("cls").distinct().count() == 2


def test_flags_cut_a_text_into_words_once(spark):
    from infoclust import sources

    docs = spark.createDataFrame([(1, "Some words, and more words than forty characters hold."), (2, None)], "doc_id long, text string")
    rows = sources.text_flags(docs, spark.createDataFrame([(1, 1), (2, 0)], "doc_id long, quality int"))
    plan = rows._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count(r"[^\p{L}]+") == 1 and rows.where("short = 'y' and quality = '1'").count() == 1 and rows.where("short is null").count() == 1


def test_orders_of_many_equal_tuples_run_in_one_job(spark, monkeypatch):
    from infoclust.baselines import entropy_sample as es
    from infoclust.storage import settled

    enc = settled(spark.range(300).selectExpr("id AS tid", "array(id % 3, 10 + id % 7, 20 + id % 5, 30 + id % 2) AS vids", "1D AS w"), "enc")
    monkeypatch.setattr(workloads, "ORDER_TUPLES", 100)
    assert workloads.in_one_job(enc)
    coded = workloads.ordered_runs(enc, 2, 2, 20, 3)
    monkeypatch.setattr(workloads, "ORDER_SETS", 50)
    assert not workloads.in_one_job(enc)
    plain = workloads.ordered_runs(enc, 2, 2, 20, 3)
    assert coded.count() == 1200 and coded.exceptAll(plain).isEmpty()
    run = enc.selectExpr("*", "xxhash64(tid, 1) AS o").orderBy("o", "tid").collect()
    tids, vids = [r["tid"] for r in run], [r["vids"] for r in run]
    seeds = {tids[q]: vids[q] for q in es.far_seeds(vids[:20], 2)}
    assert dict(es.placed(zip(tids, vids), seeds)) == {r["tid"]: r["cid"] for r in plain.where("run = 1 and algorithm = 'sampled entropy'").collect()}
