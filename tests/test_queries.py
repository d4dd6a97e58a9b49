"""Queries against their SQL on the smallest tables, and the contract of the entry module."""

import math

import duckdb
import pytest

import __spark_entry__ as entry
from infoclust import queries as core

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
SLOW = {"agglomerate_nations", "agglomerate_brands"}
NAMES = [n for n in core.ORACLES if n not in SLOW]


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def rows(found, names):
    order = [names.index(n) for n in sorted(names)]
    clean = lambda v: round(v, 6) + 0.0 if isinstance(v, float) and not math.isnan(v) else v
    return sorted((tuple(clean(r[i]) for i in order) for r in found), key=repr)


@pytest.mark.parametrize("name", NAMES)
def test_equals_sql(spark, con, name):
    df = core.QUERIES[name](spark, SF)
    want = con.sql(core.ORACLES[name])
    assert sorted(df.columns) == sorted(want.columns)
    assert rows([tuple(r) for r in df.collect()], df.columns) == rows(want.fetchall(), want.columns)


def test_entry(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_nothing_in_the_library_imports_the_corpus_operators():
    from pathlib import Path

    root = Path(core.__file__).parent
    for p in root.rglob("*.py"):
        if "llm" not in p.relative_to(root).parts:
            assert "llm" not in p.read_text(), p


@pytest.mark.parametrize("name", ["anchors_loss", "leaf_reduction", "loss_three_forms", "node_budgets", "planted_ds10", "planted_ds5", "planted_rules_hold", "tuple_distance_by_values"])
def test_reads_a_given_table(spark, monkeypatch, name):
    from infoclust import sources

    read, load = [], sources.load
    monkeypatch.setattr(sources, "load", lambda s, d, t, *a: read.append(t) or load(s, d, t, *a))
    core.QUERIES[name](spark, SF)
    assert "orders" in read


def test_space_bound_is_met_by_weighted_tuples(spark, monkeypatch):
    made, seen = core.summarize, []

    def spied(enc, **options):
        leaves = made(enc, **options)
        seen.append((enc.count(), {r["name"]: r["value"] for r in core.tree_stats(leaves).collect()}))
        return leaves

    monkeypatch.setattr(core, "summarize", spied)
    assert tuple(core.QUERIES["tree_space_bound"](spark, SF).first()) == (True, core.sources.load(spark, SF, "orders").count())
    (n, stats), = seen
    assert n == stats["inserted"] <= 60 and stats["fused"] > 0  # a row for each distinct order, and more of them than the nodes hold
