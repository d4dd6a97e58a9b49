"""Golden numbers of the six-tuple example, in bits."""

import numpy as np
import pytest

from infoclust.operators import agglomerate as ga
from infoclust.operators import encode, info, measures, values
from infoclust.operators.summary import Local, singletons
from infoclust.queries import MOVIE_ATTRS, movies

C = [(1, 0), (2, 0), (3, 1), (4, 1), (5, 1), (6, 1)]
D = [(1, 0), (2, 0), (3, 0), (4, 0), (5, 1), (6, 1)]


@pytest.fixture(scope="module")
def enc(spark):
    return encode.qualify(movies(spark), MOVIE_ATTRS)


def test_information(spark, enc):
    assert info.total_information(enc).first()["i"] == pytest.approx(1.696074, abs=1e-6)


@pytest.mark.parametrize("groups,kept,loss,cu", [(C, 0.918296, 45.8575, 0.888889), (D, 0.696074, 58.9597, 0.722222)])
def test_clusterings(spark, enc, groups, kept, loss, cu):
    asg = spark.createDataFrame(groups, "tid long, cid long")
    row = measures.info_loss(enc, asg).first()
    assert (row["kept"], row["loss_pct"]) == pytest.approx((kept, loss), abs=1e-4)
    cells = encode.long_values(movies(spark), MOVIE_ATTRS)
    assert measures.category_utility(cells, asg).first()["cu"] == pytest.approx(cu, abs=1e-6)
    assert info.avg_kl(enc, asg).first()["d"] == pytest.approx(row["loss"], abs=1e-9)


def test_greedy_merges_and_optimum(spark, enc):
    rows = singletons(enc)
    log = ga.agglomerate(rows).orderBy("step").collect()
    assert [r["loss"] / 6 for r in log] == pytest.approx([1 / 9, 1 / 9, 1 / 9, 4 / 9, 0.918296], abs=1e-6)
    assert [(r["left"], r["right"]) for r in log] == [(1, 2), (3, 4), (5, 6), (3, 5), (1, 3)]
    assert sum(r["loss"] for r in log) / 6 == pytest.approx(1.696074, abs=1e-5)
    same = ga.agglomerate(rows, engine="spark").orderBy("step").collect()
    assert [(r["left"], r["right"]) for r in same] == [(r["left"], r["right"]) for r in log]
    held = rows.orderBy("cid").collect()
    best, loss = ga.optimal(Local([r["vids"] for r in held], [r["mass"] for r in held], [r["w"] for r in held]), 2)
    assert best == [[0, 1], [2, 3, 4, 5]] and loss / 6 == pytest.approx(1.696074 - 0.918296, abs=1e-6)


def test_value_distances(spark):
    ctx = values.value_context(movies(spark), "director", ["actor", "genre"])
    d = {(r["v1"], r["v2"]): r["loss"] / 6 for r in values.value_distance(ctx).collect()}
    assert d["d1", "d2"] == pytest.approx(0, abs=1e-9)
    assert [d[x] for x in (("d1", "h"), ("d1", "k"), ("d2", "h"), ("d2", "k"))] == pytest.approx([0.459148] * 4, abs=1e-6)
    assert d["h", "k"] == pytest.approx(1 / 3, abs=1e-6)


def test_cut_rejects_impossible_sizes():
    assert ga.cut_local([1, 2, 3], [(1, 2), (1, 3)], [1, 3]) == {1: {1: 1, 2: 1, 3: 1}, 3: {1: 1, 2: 2, 3: 3}}
    with pytest.raises(ValueError):
        ga.cut_local([1, 2], [(1, 2)], [3])


def test_best_map_is_optimal():
    import itertools

    rng = np.random.default_rng(1)
    for n in range(1, 7):
        for _ in range(20):
            c = rng.integers(0, 9, (n, n)).astype(float)
            best = max(sum(c[i, p[i]] for i in range(n)) for p in itertools.permutations(range(n)))
            to = measures.best_map(c)
            assert sorted(to) == list(range(n)) and sum(c[np.arange(n), to]) == best
