"""Embedding near-duplicates by lattice hashing.

Each of TABLES random orthonormal projections takes a unit vector to eight dimensions, scaled by SCALE, where the nearest
point of the E8 lattice names its cell. A vector is at home in its cell and probes the PROBES next lattice points. Vectors
with one label that meet in a cell are verified by cosine in double precision, blocks of about BLOCK against BLOCK.

A pair may meet in many cells; it counts in the first of them only, which both vectors' cells tell, so a block can add up
links by itself: it returns a number for each vector and a spanning set of links, never its pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import components, dropped, joined, mixed, written

TABLES, SCALE, PROBES, BLOCK = 8, 2.2, 4, 512


def nearest(points: np.ndarray) -> np.ndarray:
    """The closest point of E8 (integer vectors of even sum, or all shifted by one half) to each row, doubled to integers."""

    def even(x: np.ndarray) -> np.ndarray:
        r = np.rint(x)
        gap = x - r
        worst = np.abs(gap).argmax(1)
        rows = np.arange(len(x))
        step = np.where(gap[rows, worst] >= 0, 1.0, -1.0)
        r[rows, worst] += np.where(r.sum(1) % 2 != 0, step, 0.0)
        return r

    a, b = even(points), even(points - 0.5) + 0.5
    pick = ((points - a) ** 2).sum(1) <= ((points - b) ** 2).sum(1)
    return np.where(pick[:, None], 2 * a, 2 * b).astype(np.int64)


def roots() -> np.ndarray:
    """The 240 shortest lattice vectors, doubled to integers: two entries of 2, or eight of 1 with evenly many minus signs."""
    long = [(i, j, s, t) for i in range(8) for j in range(i) for s in (-2, 2) for t in (-2, 2)]
    first = np.zeros((len(long), 8), np.int64)
    for k, (i, j, s, t) in enumerate(long):
        first[k, i], first[k, j] = s, t
    signs = 1 - 2 * ((np.arange(256)[:, None] >> np.arange(8)) & 1)
    return np.concatenate([first, signs[(signs == -1).sum(1) % 2 == 0]])


ROOTS = roots()


def projections(dims: int, tables: int = TABLES, seed: int = 8) -> np.ndarray:
    """tables x dims x 8 with orthonormal columns, times sqrt(dims / 8): lengths are kept on average."""
    rng = np.random.default_rng(seed)
    wide = max(dims, 8)
    return np.stack([np.linalg.qr(rng.standard_normal((wide, 8)))[0][:dims] for _ in range(tables)]) * np.sqrt(wide / 8)


def cells(unit: np.ndarray, projection: np.ndarray, probes: int = PROBES) -> np.ndarray:
    """Cell numbers of each vector: its home first, then the next lattice points by distance."""
    points = unit @ projection * SCALE
    home = nearest(points)
    if probes:
        to = points - home / 2
        gain = to @ ROOTS.T / 1.0  # |to - root / 2|^2 is least where this is greatest: all roots are equally long
        next_ = np.argpartition(-gain, probes - 1, axis=1)[:, :probes]
        near = np.concatenate([home[:, None], home[:, None] + ROOTS[next_]], 1)
    else:
        near = home[:, None]
    h = np.zeros(near.shape[:2], np.uint64)
    for k in range(8):
        h = mixed(h + near[:, :, k].astype(np.uint64))
    return h.view(np.int64)


def _matrix(column: pa.Array) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1)


def _unit(v: np.ndarray) -> np.ndarray:
    v = v / np.abs(v).max(1, keepdims=True)
    return v / np.linalg.norm(v, axis=1, keepdims=True)


def first_meeting(a: np.ndarray, b: np.ndarray, table: int, cell: int) -> np.ndarray:
    """Of pairs of rows of a and b (pairs x TABLES x (1 + PROBES) cells, home first), those whose first common cell, by
    table and number, is this one. They meet where one's home is a cell of the other."""
    met = np.ones(len(a), bool)
    for t in range(table):
        met &= ~((a[:, t] == b[:, t, :1]).any(1) | (b[:, t] == a[:, t, :1]).any(1))
    ours, theirs = a[:, table, 0], b[:, table, 0]
    # In this table they meet at one's home or the other's; the lesser number counts.
    at_theirs, at_ours = (a[:, table] == theirs[:, None]).any(1), (b[:, table] == ours[:, None]).any(1)
    lesser = np.where(at_theirs & at_ours, np.minimum(ours, theirs), np.where(at_theirs, theirs, ours))
    return met & (lesser == cell)


def spanning(n: int, p: np.ndarray, q: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, least node of its component) of the graph p - q over n nodes, for nodes that aren't the least."""
    name = np.arange(n)
    while len(p):
        low = np.minimum(name[p], name[q])
        before = name.copy()
        np.minimum.at(name, p, low)
        np.minimum.at(name, q, low)
        name = name[name]
        if (name == before).all():
            break
    node = np.flatnonzero(name != np.arange(n))
    return node, name[node]


def near_vectors(vectors: DataFrame, cosine: float = 0.98, key: str = "vec_id", vector: str = "embedding", label: str = "label") -> DataFrame:
    """(vec_id, n_links, component_id, kept), a row for each vector.

    Vectors with equal non-null labels link at this cosine or more. Null, empty, zero and non-finite vectors, and those
    whose label or id is null, link with nothing. Equal vectors of one label are one class: they are compared once, and
    count as links of each other. Vectors of different lengths don't meet. Repeated ids are vectors of their own. Other
    columns aren't read.
    """
    rows = vectors.select(F.col(key).cast("long").alias("id"), F.col(vector).cast("array<double>").alias("v"), F.col(label).cast("string").alias("label"))
    bad = F.exists("v", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    good = F.coalesce(F.col("label").isNotNull() & F.col("id").isNotNull() & ~bad & F.exists("v", lambda x: x != 0), F.lit(False))
    rows = written(rows.select("id", "label", F.when(good, F.col("v")).alias("v"), F.when(good, F.xxhash64("v", "label")).alias("h1"), F.when(good, F.xxhash64(F.lit(1), "label", "v")).alias("h2")), "vectors")
    classes = rows.where("h1 is not null").groupBy("h1", "h2").agg(F.count("*").alias("c"), F.min(F.struct("id", "label", "v")).alias("r"))
    classes = written(classes.select("h1", "h2", "c", F.col("r.id").alias("rep"), "r.label", "r.v"), "classes")

    def places(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        made: dict[int, np.ndarray] = {}
        for batch in batches:
            dims = pa.compute.list_value_length(batch.column("v")).to_numpy(zero_copy_only=False)
            for d in np.unique(dims):
                some = batch.filter(pa.array(dims == d))
                for begin in range(0, some.num_rows, 1024):
                    part = some.slice(begin, 1024)
                    v = _unit(_matrix(part.column("v")))
                    if d not in made:
                        made[d] = projections(int(d))
                    c = np.stack([cells(v, made[d][t]) for t in range(TABLES)], 1)
                    yield pa.RecordBatch.from_arrays(
                        [part.column("label"), part.column("h1"), part.column("c"), part.column("v"), pa.array(np.full(len(v), d, np.int32)), pa.ListArray.from_arrays(pa.array(np.arange(0, c.size + 1, c[0].size, dtype=np.int32)), pa.array(c.ravel()))],
                        ["label", "x", "c", "v", "dims", "cells"],
                    )

    own = classes.select("label", "h1", "c", "v").mapInArrow(places, "label string, x long, c long, v array<double>, dims int, cells array<long>")
    own = written(own, "placed")
    wide = 1 + PROBES
    met = own.select("label", "dims", "x", F.posexplode("cells").alias("k", "cell")).select("label", F.expr(f"cast(k div {wide} as int)").alias("t"), "dims", "cell", (F.col("k") % wide == 0).alias("home"), "x")
    met = written(met, "cells")
    at = ["label", "t", "dims", "cell"]
    counted = met.groupBy(at).agg(F.sum(F.col("home").cast("int")).alias("n_home"), F.count("*").alias("c"))
    busy = written(counted.where("n_home > 0 and c > 1").select(*at, "c", F.ceil(F.col("n_home") / BLOCK).cast("int").alias("na"), F.ceil(F.col("c") / BLOCK).cast("int").alias("nb")), "busy")
    # A home row is asked by all rows of its cell: block (i, j) holds home rows i and asking rows j.
    hit = written(joined(met, busy, at), "hit")
    dropped(met, busy)
    spread = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    mine = lambda n: F.pmod(F.xxhash64("x"), F.col(n)).cast("int")
    one = (F.col("na") == 1) & (F.col("nb") == 1)
    asked = hit.where("home").select(*at, mine("na").alias("i"), spread("nb").alias("j"), "x", F.lit(True).alias("home"), one.alias("asks"))
    asking = hit.where(~(F.col("home") & one)).select(*at, spread("na").alias("i"), mine("nb").alias("j"), "x", F.lit(False).alias("home"), F.lit(True).alias("asks"))
    blocks = asked.unionByName(asking).join(own.select("x", "c", "v", "cells"), "x")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held = None, []

        def settle() -> pa.RecordBatch | None:
            x, home, asks, c, v, place = zip(*held)
            unit, x = _unit(np.stack(v)), np.array(x)
            p, q = np.flatnonzero(asks), np.flatnonzero(home)
            if not ((unit[p] @ unit[q].T >= cosine) & (x[p, None] != x[q])).any():
                return None
            names, at = np.unique(x, return_inverse=True)  # a vector may stand on both sides
            first = np.unique(at, return_index=True)[1]
            c = np.array(c)[first]
            v, place = unit[first], np.stack([place[k] for k in first]).reshape(len(first), TABLES, -1)
            home, asks = np.unique(at[np.array(home)]), np.unique(at[np.array(asks)])
            links, to, low = np.zeros(len(names), np.int64), [], []
            at_home = place[:, key[1], 0] == key[3]
            for begin in range(0, len(asks), 64):
                some = asks[begin : begin + 64]
                p, q = np.nonzero(v[some] @ v[home].T >= cosine)
                p, q = some[p], home[q]
                # Two vectors that are both at home here ask each other; the answer to the greater one counts.
                keep = (p != q) & ~(at_home[p] & at_home[q] & (p < q))
                p, q = p[keep], q[keep]
                keep = first_meeting(place[p], place[q], key[1], key[3])
                p, q = p[keep], q[keep]
                links += np.bincount(p, c[q], len(names)).astype(np.int64) + np.bincount(q, c[p], len(names)).astype(np.int64)
                node, least = spanning(len(names), p, q)
                to.append(node)
                low.append(least)
            node, least = spanning(len(names), np.concatenate(to), np.concatenate(low)) if to else (np.zeros(0, int), np.zeros(0, int))
            name = np.arange(len(names))
            name[node] = least
            some = np.flatnonzero(links)
            return pa.RecordBatch.from_arrays([pa.array(names[some]), pa.array(names[name[some]]), pa.array(links[some])], ["x", "low", "links"])

        for batch in batches:
            lists, places_ = ([np.asarray(x) for x in np.split(column.flatten().to_numpy(zero_copy_only=False), np.cumsum(pa.compute.list_value_length(column).to_numpy(zero_copy_only=False))[:-1])] if batch.num_rows else [] for column in (batch.column("v"), batch.column("cells")))
            for *k, x, home, asks, c, v, place in zip(*(batch.column(n).to_pylist() for n in ("label", "t", "dims", "cell", "i", "j", "x", "home", "asks", "c")), lists, places_):
                if k != key:
                    if len(held) > 1 and (told := settle()):
                        yield told
                    key, held = k, []
                held.append((x, home, asks, c, v, place))
        if len(held) > 1 and (told := settle()):
            yield told

    keys = [*at, "i", "j"]
    found = written(blocks.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(verify, "x long, low long, links long"), "found")
    dropped(hit, own)
    linked = found.groupBy(F.col("x").alias("h1")).agg(F.sum("links").alias("o"))
    comp = components(found.select(F.col("x").alias("a"), F.col("low").alias("b")))
    told = classes.select("h1", "h2", "rep", "c").join(linked, "h1", "left").join(comp.withColumnRenamed("id", "h1"), "h1", "left")
    told = written(told.select("h1", "h2", "rep", "c", (F.coalesce("o", F.lit(0)) + F.col("c") - 1).alias("n_links"), F.coalesce("component", "h1").alias("component")), "told")
    least = written(told.groupBy("component").agg(F.min("rep").alias("least"), F.count("*").alias("n")), "least")
    told = written(joined(told, least, ["component"], "n").select("h1", "h2", "c", "n_links", "least"), "named")
    met = joined(rows.where("h1 is not null").select("id", "h1", "h2"), told, ["h1", "h2"]).select("id", "n_links", F.col("least").alias("component"))
    alone = rows.where("h1 is null").select("id", F.lit(0).cast("long").alias("n_links"), F.col("id").alias("component"))
    return met.unionByName(alone).select(F.col("id").alias(key), "n_links", F.col("component").alias("component_id"), F.coalesce(F.col("id") == F.col("component"), F.lit(True)).alias("kept"))


def op2_lattice(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All embeddings at .98."""
    return near_vectors(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


OP2_SQL = r"""
WITH RECURSIVE v AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings),
p AS (
  SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id
  WHERE len(a.e) = len(b.e) AND list_inner_product(a.e, b.e) >= 0.98 * sqrt(list_inner_product(a.e, a.e)) * sqrt(list_inner_product(b.e, b.e))
    AND list_inner_product(a.e, a.e) > 0 AND list_inner_product(b.e, b.e) > 0
), r AS (SELECT vec_id, vec_id AS m FROM v UNION SELECT p.b, r.m FROM r JOIN p ON p.a = r.vec_id),
c AS (SELECT vec_id, min(m) AS component_id FROM r GROUP BY vec_id), n AS (SELECT a, count(*) AS n FROM p GROUP BY a)
SELECT c.vec_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_links, component_id, c.vec_id = component_id AS kept FROM c LEFT JOIN n ON n.a = c.vec_id
"""
