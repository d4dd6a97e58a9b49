"""Neighbour links: thresholded Jaccard similarity, links, agglomeration by cross links."""

from __future__ import annotations

import heapq
import random
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from infoclust.storage import settled, unsettled

#: Distinct value sets whose matrix one task holds (0.8 GB), and links that one task holds otherwise.
MAX_SETS, MAX_LINKS = 10_000, 5_000_000


def jaccard(enc: DataFrame) -> DataFrame:
    """(t1, t2, s) of pairs t1 < t2 that share a value, by an equi-join on values. Quadratic in a value's tuples."""
    own = enc.select("tid", F.size("vids").alias("d"), F.explode("vids").alias("vid"))
    shared = own.toDF("t1", "d1", "vid").join(own.toDF("t2", "d2", "vid"), "vid").where("t1 < t2").groupBy("t1", "t2", "d1", "d2").agg(F.count("*").alias("c"))
    return shared.select("t1", "t2", (F.col("c") / (F.col("d1") + F.col("d2") - F.col("c"))).alias("s"))


def link_graph(enc: DataFrame, theta: float, links: str = "pair") -> DataFrame:
    """(t1, t2, n): 'pair' links tuples more alike than theta; 'common' counts the neighbours (at least theta) they share."""
    s = jaccard(enc)
    if links == "pair":
        return s.where(F.col("s") > theta).select("t1", "t2", F.lit(1).cast("long").alias("n"))
    near = s.where(F.col("s") >= theta)
    near = near.select("t1", "t2").union(near.select("t2", "t1")).union(enc.select("tid", "tid")).toDF("t", "mid")
    return near.toDF("t1", "mid").join(near.toDF("t2", "mid"), "mid").where("t1 < t2").groupBy("t1", "t2").agg(F.count("*").alias("n"))


def interconnectivity(graph: DataFrame, asg: DataFrame) -> DataFrame:
    """(c1, c2, n): links between clusters, c1 <= c2."""
    a, b = asg.select(F.col("tid").alias("t1"), F.col("cid").alias("x")), asg.select(F.col("tid").alias("t2"), F.col("cid").alias("y"))
    return graph.join(a, "t1").join(b, "t2").groupBy(F.least("x", "y").alias("c1"), F.greatest("x", "y").alias("c2")).agg(F.sum("n").alias("n"))


def _scale(powers, x, y):
    """What the links of clusters of x and y tuples are divided by; powers[s] is s to the exponent of the links expected."""
    return powers[x + y] - (powers[x] + powers[y])


def _exponent(theta: float) -> float:
    return 1 + 2 * (1 - theta) / (1 + theta)


def merges_of_types(cross: np.ndarray, ids: list[list[int]], most: int, theta: float, goodness: str) -> list[tuple[int, int]]:
    """At most `most` merges (i, j), i < j, of clusters named by their least id; equals go by smaller i, then j.

    ids: the sorted ids of the tuples of each value set; cross: links between two tuples of any two sets, of one set on the
    diagonal. Clusters with as many tuples of each set are one type: they have the same links, so rows and columns are
    types and not clusters.
    """
    k, n = len(cross), sum(map(len, ids))
    powers = np.arange(2 * n + 2) ** _exponent(theta)
    rng = random.Random(1)
    name = [rng.getrandbits(128) for _ in range(k)]  # of a type: the sum over its tuples, modulo 2^128
    at = {x: t for t, x in enumerate(name)}
    own = [list(x) for x in ids]
    size, count = np.ones(k, int), np.array([len(x) for x in ids])
    none = np.iinfo(np.int64).max
    least = np.array([x[0] for x in own], np.int64)
    # A type's best partner and its goodness; where stale, as that partner may have gone, all are at most as good as `top`.
    best, top, stale, free = np.zeros(k, int), np.zeros(k), np.zeros(k, bool), []

    def good(t: int) -> np.ndarray:
        """Goodness of merging a cluster of type t with another of each type."""
        there = (count > 0) & (cross[t] > 0)
        there[t] &= count[t] > 1
        if goodness != "normalised":
            return np.where(there, cross[t], 0.0)
        return np.divide(cross[t], _scale(powers, size[t], size), out=np.zeros(len(there)), where=there)

    def look(t: int) -> None:
        row = good(t)
        best[t], stale[t] = int(row.argmax()), False
        top[t] = row[best[t]]

    for t in range(k):
        look(t)
    log: list[tuple[int, int]] = []
    while len(log) < most:
        while True:
            g = top.max()
            some = np.flatnonzero(top == g)
            again = some[stale[some]]
            if not len(again):
                break
            for t in again:
                look(t)
        if g <= 0:
            break
        x = int(some[least[some].argmin()])
        some = np.flatnonzero(good(x) == g)
        seconds = [min(own[x][1:3]) if t == x else least[t] for t in some]
        y = int(some[int(np.argmin(seconds))])
        i, j = heapq.heappop(own[x]), heapq.heappop(own[y])
        log.append((i, j))
        both, key = int(size[x] + size[y]), (name[x] + name[y]) % (1 << 128)
        row, inside = cross[x] + cross[y], cross[x, x] + 2 * cross[x, y] + cross[y, y]
        for t in {x, y}:
            count[t] = len(own[t])
            if own[t]:
                least[t] = own[t][0]
                stale[t] = True
            else:
                least[t], top[t], stale[t] = none, 0.0, False
                stale |= (best == t) & (count > 0)
                free.append(t)
                del at[name[t]]
        z = at.get(key)
        if z is None:
            if not free:
                more = max(64, len(cross) // 4)
                free = list(range(len(cross), len(cross) + more))
                cross = np.pad(cross, ((0, more), (0, more)))
                row = np.pad(row, (0, more))
                size, count, best, top, stale = (np.pad(v, (0, more)) for v in (size, count, best, top, stale))
                least = np.pad(least, (0, more), constant_values=none)
                name += [0] * more
                own += [[] for _ in range(more)]
            z = free.pop()
            cross[z], cross[:, z] = row, row
            cross[z, z] = inside
            size[z], name[z], at[key] = both, key, z
        heapq.heappush(own[z], i)
        count[z] = len(own[z])
        least[z] = own[z][0]
        fresh = good(z)
        best[z], stale[z] = int(fresh.argmax()), False
        top[z] = fresh[best[z]]
        fresh[z] = 0.0
        better = (fresh >= top) & (fresh > 0)
        best[better], top[better], stale[better] = z, fresh[better], False
    return log


def merges_of_links(a: np.ndarray, b: np.ndarray, count: np.ndarray, n: int, most: int, theta: float, goodness: str) -> list[tuple[int, int]]:
    """The same merges from the links alone (a < b < n): memory grows with the links and not with n squared."""
    size, live, version = [1] * n, [True] * n, [0] * n
    powers = np.arange(n + 2) ** _exponent(theta)
    cross: list[dict[int, int]] = [{} for _ in range(n)]
    for x, y, c in zip(a.tolist(), b.tolist(), count.tolist()):
        cross[x][y] = cross[y][x] = c

    def entry(x: int, y: int):
        x, y = min(x, y), max(x, y)
        return (-(cross[x][y] / (_scale(powers, size[x], size[y]) if goodness == "normalised" else 1.0)), x, y, version[x], version[y])

    heap = [entry(x, y) for x in range(n) for y in cross[x] if x < y]
    heapq.heapify(heap)
    log: list[tuple[int, int]] = []
    while len(log) < most and heap:
        _, i, j, vi, vj = heapq.heappop(heap)
        if not (live[i] and live[j] and version[i] == vi and version[j] == vj):
            continue
        for q, c in cross[j].items():
            del cross[q][j]
            if q != i:
                cross[i][q] = cross[q][i] = cross[i].get(q, 0) + c
        cross[j] = {}
        size[i] += size[j]
        live[j] = False
        version[i] += 1
        for q in cross[i]:
            heapq.heappush(heap, entry(i, q))
        log.append((i, j))
    return log


def merges_by_rounds(graph: DataFrame, most: int, theta: float, goodness: str) -> list[tuple[int, int]]:
    """The same merges, of tids, with the links kept in tables: each round finds the best pair and writes the links anew."""
    f = _exponent(theta)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best = None
        for batch in batches:
            if not batch.num_rows:
                continue
            x, y, c, sx, sy = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(5))
            good = c / (((sx + sy).astype(float) ** f - (sx.astype(float) ** f + sy.astype(float) ** f)) if goodness == "normalised" else 1.0)
            i = np.lexsort((y, x, -good))[0]
            own = (-float(good[i]), int(x[i]), int(y[i]), int(sx[i] + sy[i]))
            best = own if best is None else min(best, own)
        if best is not None:
            yield pa.RecordBatch.from_arrays([pa.array([v]) for v in best], ["worse", "t1", "t2", "size"])

    one = F.lit(1).cast("long")
    rows = settled(graph.select("t1", "t2", "n", one.alias("s1"), one.alias("s2")), "links")
    log: list[tuple[int, int]] = []
    while len(log) < most:
        found = rows.mapInArrow(kernel, "worse double, t1 long, t2 long, size long").orderBy("worse", "t1", "t2").first()
        if found is None:
            break
        i, j, size = found["t1"], found["t2"], found["size"]
        log.append((i, j))
        end = lambda t, s: F.struct(F.when(F.col(t) == j, i).otherwise(F.col(t)).alias("t"), F.when(F.col(t).isin(i, j), size).otherwise(F.col(s)).alias("s"))
        both = rows.select(F.array_sort(F.array(end("t1", "s1"), end("t2", "s2"))).alias("e"), "n").where("e[0].t <> e[1].t")
        fresh = both.groupBy(F.col("e")[0]["t"].alias("t1"), F.col("e")[1]["t"].alias("t2")).agg(F.sum("n").alias("n"), F.max(F.col("e")[0]["s"]).alias("s1"), F.max(F.col("e")[1]["s"]).alias("s2"))
        fresh = settled(fresh, "links")
        unsettled(rows)
        rows = fresh
    return log


def set_links(vids: list[list[int]], count: np.ndarray, theta: float, links: str = "common") -> np.ndarray:
    """Links between two tuples of any two distinct value sets, of one set on the diagonal: link_graph over sets, where
    `count` tuples have each. A value costs the square of its sets; a matrix of the sets is held at a time, or two."""
    n = len(vids)
    sizes = np.array([len(v) for v in vids])
    flat = np.concatenate([np.asarray(v, np.int64) for v in vids])
    order = np.argsort(flat, kind="stable")
    rows = np.repeat(np.arange(n), sizes)[order]
    shared = np.zeros((n, n), np.int32)
    for own in np.split(rows, np.flatnonzero(np.diff(flat[order])) + 1):
        shared[own[:, None], own] += 1
    cross = np.zeros((n, n))
    near = np.zeros((n, n), bool)
    for i in range(n):
        alike = shared[i] / (sizes[i] + sizes - shared[i])
        near[i] = (shared[i] > 0) & (alike > theta if links == "pair" else alike >= theta)
        near[i, i] = links != "pair" or theta < 1
    del shared
    for begin in range(0, n, 64):
        some = near[begin : begin + 64]
        if links == "pair":
            cross[begin : begin + 64] = some
        else:
            mid = np.flatnonzero(some.any(0))
            cross[begin : begin + 64] = (some[:, mid] * count[mid].astype(float)) @ near[mid].astype(float)
    return cross


def link_cluster(enc: DataFrame, k: int, theta: float, links: str = "common", goodness: str = "normalised", engine: str | None = None, most: int = MAX_SETS, most_links: int = MAX_LINKS) -> DataFrame:
    """(tid, cid): merge the pair of clusters with the best links until k are left, or no links. No size is refused.

    engine: 'types' (one task, a matrix of the distinct value sets), 'links' (one task, memory by links of tuples) or
    'tables' (links in tables, a job for each merge); the merges are the same. None takes 'types' up to `most` distinct
    sets, then 'links' up to `most_links` links, then 'tables'.
    """
    spark, steps = enc.sparkSession, max(0, enc.count() - k)
    if engine is None and enc.select(F.array_sort("vids")).distinct().count() <= most:
        engine = "types"
    if engine == "types":
        own = enc.where(F.size("vids") > 0).select("tid", F.array_sort("vids").alias("vids"))
        rows = own.groupBy("vids").agg(F.sort_array(F.collect_list("tid")).alias("tids")).select("vids", "tids")
    else:
        rows = settled(link_graph(enc, theta, links), "graph")
        engine = engine or ("links" if rows.count() <= most_links else "tables")
        if engine == "tables":
            log = merges_by_rounds(rows, steps, theta, goodness)
            moved = spark.createDataFrame(_owners(log), "tid long, cid long")
        else:
            ids = np.sort(np.fromiter((r[0] for r in rows.select(F.explode(F.array("t1", "t2"))).distinct().toLocalIterator()), np.int64))
    if engine != "tables":
        shared = None if engine == "types" else spark.sparkContext.broadcast(ids)

        def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            if engine == "types":
                sets = sorted(((t, v) for b in batches for v, t in zip(b.column("vids").to_pylist(), b.column("tids").to_pylist())), key=lambda x: x[0][0])
                own = [t for t, _ in sets]
                log = merges_of_types(set_links([v for _, v in sets], np.array([len(t) for t in own]), theta, links), own, steps, theta, goodness) if own else []
            else:
                ids = shared.value
                found = [np.concatenate(x) for x in zip(*([b.column(x).to_numpy() for x in ("t1", "t2", "n")] for b in batches if b.num_rows))]
                log = merges_of_links(*(np.searchsorted(ids, x) for x in found[:2]), found[2], len(ids), steps, theta, goodness) if found else []
                log = [(int(ids[i]), int(ids[j])) for i, j in log]
            out = _owners(log)
            for begin in range(0, len(out), 10_000):
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*out[begin : begin + 10_000])], ["tid", "cid"])

        moved = rows.repartition(1).mapInArrow(kernel, "tid long, cid long")
    return settled(enc.select("tid").join(moved, "tid", "left").select("tid", F.coalesce("cid", "tid").alias("cid")), "linked")


def _owners(log: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """(id, cluster) of the ids that a merge log moved."""
    owner: dict[int, int] = {}
    for i, j in reversed(log):  # a cluster that is merged later has its last owner already
        owner[j] = owner.get(i, i)
    return list(owner.items())


def link_cluster_best(enc: DataFrame, k: int, thetas: list[float], quality, **options) -> tuple[float, DataFrame]:
    """The threshold of a grid whose clustering has the greatest quality(assignment)."""
    found = [(theta, link_cluster(enc, k, theta, **options)) for theta in thetas]
    return max(found, key=lambda x: quality(x[1]))
