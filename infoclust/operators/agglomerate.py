"""Phase 2: greedy agglomeration of summaries, the merge log, and clusterings of every size cut from it."""

from __future__ import annotations

import itertools
from collections.abc import Iterable

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from infoclust.storage import settled

from .info import pairwise_loss
from .summary import Local, h, to_long

MERGES = "step int, left long, right long, loss double, cum_loss double, k_after int, w_parent double"
#: Summaries that one task agglomerates, and their cells (some 50 bytes each); rows whose losses are kept in a matrix (128 MB).
MAX_LOCAL, MAX_CELLS, MATRIX = 100_000, 20_000_000, 4_000
#: Losses that agree to so many decimals are equal; sums of large counts carry no more.
DIGITS = 6


class Cells:
    """Summaries of one task as their cells that are not 0; vids and mass hold those of all summaries, one after the other."""

    def __init__(self, vids: np.ndarray, mass: np.ndarray, sizes: np.ndarray, weights):
        names, column = np.unique(vids, return_inverse=True)
        row = np.repeat(np.arange(len(sizes)), sizes)
        order = np.lexsort((row, column))
        column, row, mass = column[order], row[order], np.asarray(mass, float)[order]
        if len(row):  # a value that a summary has twice is one cell
            first = np.flatnonzero(np.append(True, (np.diff(column) != 0) | (np.diff(row) != 0)))
            column, row, mass = column[first], row[first], np.add.reduceat(mass, first)
        there = mass != 0
        self.column, self.row, self.mass = column[there], row[there], mass[there]
        self.w = np.asarray(weights, float).copy()


class Columns:
    """The cells of a Local, or Cells, that are not 0, value by value, so that losses meet those of shared values only. Losses
    are those of Local.losses, to the last bit; memory grows with the cells. lone: keep cells whose value no other row has,
    which count in the loss of a row with itself only."""

    def __init__(self, local: Local | Cells, lone: bool = True):
        if isinstance(local, Local):
            self.column, self.row = np.nonzero(local.m.T)
            self.mass = local.m[self.row, self.column]
        else:
            self.column, self.row, self.mass = local.column, local.row, local.mass.copy()
        self.w, self.lone = local.w, lone
        self.index()

    def index(self) -> None:
        """What follows from cells in order of values, then rows."""
        self.hw, self.part = h(self.w), h(self.mass)
        sizes = np.bincount(self.row, minlength=len(self.w))
        self.own = np.split(np.argsort(self.row, kind="stable"), np.cumsum(sizes)[:-1])  # positions of each row's cells, in order
        self.begins()

    def only(self, rows: np.ndarray) -> None:
        """Leave these rows, numbered anew in their order; the others have no cells any more."""
        there = np.flatnonzero(self.row < len(self.w))
        row = np.searchsorted(rows, self.row[there])
        order = np.lexsort((row, self.column[there]))
        self.column, self.row, self.mass, self.w = self.column[there][order], row[order], self.mass[there][order], self.w[rows]
        self.index()

    def begins(self) -> None:
        self.size = np.bincount(self.column, minlength=1)
        self.end = np.cumsum(self.size)
        self.gone = 0

    def fill(self) -> None:
        """Leave out cells that have gone, and lone ones."""
        keep = self.row < len(self.w)
        if not self.lone:
            keep &= np.bincount(self.column[keep], minlength=len(self.size))[self.column] > 1
        to = np.cumsum(keep) - 1
        self.own = [to[x[keep[x]]] for x in self.own]
        self.column, self.row, self.mass, self.part = self.column[keep], self.row[keep], self.mass[keep], self.part[keep]
        self.begins()

    def merge(self, i: int, j: int) -> None:
        mine, theirs = self.own[i], self.own[j]
        both = np.isin(self.column[theirs], self.column[mine], assume_unique=True)
        there = mine[np.searchsorted(self.column[mine], self.column[theirs[both]])]
        self.mass[there] += self.mass[theirs[both]]
        self.part[there] = h(self.mass[there])
        self.row[theirs[both]] = len(self.w)  # nobody's
        self.row[theirs[~both]] = i
        self.own[i], self.own[j] = np.sort(np.concatenate([mine, theirs[~both]])), theirs[:0]
        self.w[i] += self.w[j]
        self.hw[i] = h(self.w[i])
        self.gone += int(both.sum())
        if 8 * self.gone > len(self.row):
            self.fill()

    def losses(self, i: int, after: bool = False) -> np.ndarray:
        """Loss of merging i with each row. after: only of later rows; after index(), before any merge."""
        w, n, mine = self.w, len(self.w), self.own[i]
        column = self.column[mine]
        size = self.end[column] - mine - 1 if after else self.size[column]
        at = np.arange(size.sum()) + np.repeat(self.end[column] - np.cumsum(size), size)
        both = self.mass[at] + np.repeat(self.mass[mine], size)
        shared = np.bincount(self.row[at], both * np.log2(both) - self.part[at] - np.repeat(self.part[mine], size), n + 1)[:n]
        return h(w + w[i]) - self.hw - self.hw[i] - shared


def greedy(local: Local | Cells, ids: np.ndarray, k_min: int = 1) -> list[tuple]:
    """Merge log of the cheapest pair each time: equal losses (to DIGITS decimals) by smaller ids. The parent keeps the smaller id."""
    log: list[tuple] = []
    if len(ids) > 1:
        held = Columns(local, lone=False)
        if len(ids) > max(k_min, MATRIX):
            ids = _by_bounds(held, ids, max(k_min, MATRIX), log)
        if len(ids) > k_min:
            _by_matrix(held, ids, k_min, log)
    return log


def _merged(held: Columns, ids: np.ndarray, i: int, j: int, loss: float, k_after: int, log: list[tuple]) -> None:
    held.merge(i, j)
    log.append((len(log) + 1, int(ids[i]), int(ids[j]), loss, (log[-1][4] if log else 0.0) + loss, k_after, float(held.w[i])))


def _by_bounds(held: Columns, ids: np.ndarray, k_min: int, log: list[tuple]) -> np.ndarray:
    """Merges until k_min rows, which held then is left with, are live; their ids. Each row keeps its cheapest later partner
    and a bound on all others, and no matrix of losses: where that partner has gone and the bound doesn't tell the next one,
    the row is stale, and compared anew once its bound comes up as the cheapest."""
    n = len(ids)
    live, stale = np.ones(n, bool), np.zeros(n, bool)
    best, least, others = np.zeros(n, int), np.full(n, np.inf), np.full(n, np.inf)  # no other partner loses less than `others`

    def look(i: int, losses: np.ndarray) -> None:
        own = np.where(live[i + 1 :], np.round(losses[i + 1 :], DIGITS), np.inf)
        stale[i], least[i], others[i] = False, np.inf, np.inf
        if len(own):
            k = int(own.argmin())
            best[i], least[i], own[k] = i + 1 + k, own[k], np.inf
            others[i] = own.min()

    for i in range(n):
        look(i, held.losses(i, after=True))
    for left in range(n - 1, k_min - 1, -1):
        while stale[i := int(least.argmin())]:
            look(i, held.losses(i))
        j = int(best[i])
        _merged(held, ids, i, j, float(least[i]), left, log)
        live[j], stale[j], least[j] = False, False, np.inf
        losses = held.losses(i)
        gone = np.flatnonzero(live & ~stale & ((best == i) | (best == j)))
        least[gone], stale[gone] = others[gone], True
        fresh = np.where(live[:i], np.round(losses[:i], DIGITS), np.inf)
        first = (fresh == least[:i]) & live[:i] & ~stale[:i] & (i < best[:i])
        q = np.flatnonzero((fresh < least[:i]) | first)
        others[:i] = np.minimum(others[:i], fresh)
        others[q] = least[q]
        best[q], least[q], stale[q] = i, fresh[q], False
        look(i, losses)
    rows = np.flatnonzero(live)
    held.only(rows)
    return ids[rows]


def _by_matrix(held: Columns, ids: np.ndarray, k_min: int, log: list[tuple]) -> None:
    """Merges until k_min rows are left, with a matrix of losses."""
    n = len(ids)
    d = np.full((n, n), np.inf)
    for i in range(n):
        d[i, i + 1 :] = np.round(held.losses(i, after=True), DIGITS)[i + 1 :]  # only j > i
    live = np.ones(n, bool)
    best = d.argmin(1)
    least = d[np.arange(n), best]
    for left in range(n - 1, k_min - 1, -1):
        i = int(least.argmin())
        j = int(best[i])
        _merged(held, ids, i, j, float(d[i, j]), left, log)
        live[j] = False
        d[j, :], d[:, j] = np.inf, np.inf
        least[j] = np.inf
        rows = np.flatnonzero(live)
        rows = rows[rows != i]
        if not len(rows):
            break
        fresh = np.round(held.losses(i)[rows], DIGITS)
        below, above = rows < i, rows > i
        d[rows[below], i] = fresh[below]
        d[i, :] = np.inf
        d[i, rows[above]] = fresh[above]
        stale = np.flatnonzero(live & ((best == i) | (best == j)))
        stale = np.union1d(stale, [i])
        best[stale] = d[stale].argmin(1)
        least[stale] = d[stale, best[stale]]
        q = rows[below]
        better = (fresh[below] < least[q]) | ((fresh[below] == least[q]) & (i < best[q]))
        best[q[better]], least[q[better]] = i, fresh[below][better]


def agglomerate(summaries: DataFrame, k_min: int = 1, engine: str = "local", max_local: int = MAX_LOCAL) -> DataFrame:
    """MERGES of summaries (cid, w, vids, mass).

    'local': the summaries go to one task, whose memory grows with their cells; more than max_local are refused (lower phi
    or space, or take engine='spark'). 'spark': a join and a minimum for each merge, written each round; the same log.
    'auto': 'local' up to max_local summaries and MAX_CELLS cells, 'spark' beyond.
    """
    spark = summaries.sparkSession
    n = summaries.count()
    if engine == "spark" or (engine == "auto" and (n > max_local or n and summaries.agg(F.sum(F.size("vids"))).first()[0] > MAX_CELLS)):
        return _by_rounds(summaries, k_min)
    if n > max_local:
        raise ValueError(f"{n} summaries are too many for one task ({max_local}); compress more or use engine='spark'")

    def kernel(table: pa.Table) -> pa.Table:
        table = table.sort_by("cid")
        flat = [pc.list_flatten(table[x]).to_numpy() for x in ("vids", "mass")]
        local = Cells(*flat, pc.fill_null(pc.list_value_length(table["vids"]), 0).to_numpy(), table["w"].to_numpy())
        log = greedy(local, table["cid"].to_numpy(), k_min)
        kinds = (pa.int32(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.int32(), pa.float64())
        names = [x.split()[0] for x in MERGES.split(", ")]
        return pa.table([pa.array(x, t) for x, t in zip(zip(*log) if log else [[]] * 7, kinds)], names=names)

    if not n:
        return spark.createDataFrame([], MERGES)
    return settled(summaries.select(F.lit(0).alias("g"), "cid", "w", "vids", "mass").groupBy("g").applyInArrow(kernel, MERGES), "merges")


def _by_rounds(summaries: DataFrame, k_min: int) -> DataFrame:
    spark = summaries.sparkSession
    cells = settled(to_long(summaries), "cells")
    k = cells.select("cid").distinct().count()
    log, total, step = [], 0.0, 0
    while k > max(1, k_min):
        pairs = pairwise_loss(cells).select(F.round("loss", DIGITS).alias("loss"), "i", "j")
        loss, i, j = pairs.orderBy("loss", "i", "j").first()
        cells = settled(cells.groupBy(F.when(F.col("cid") == j, i).otherwise(F.col("cid")).alias("cid"), "vid").agg(F.sum("mass").alias("mass")), "cells")
        w = cells.where(F.col("cid") == i).agg(F.sum("mass")).first()[0]
        step, k, total = step + 1, k - 1, total + loss
        log.append((step, i, j, loss, total, k, w))
    return spark.createDataFrame(log, MERGES)


def cut_local(leaves: Iterable[int], merges: Iterable[tuple[int, int]], sizes: Iterable[int]) -> dict[int, dict[int, int]]:
    """Membership of each leaf at each size, from (left, right) in order."""
    leaves, merges = list(leaves), list(merges)
    parent = {x: x for x in leaves}
    wanted = sorted(set(sizes), reverse=True)
    for k in wanted:
        if not 1 <= k <= len(leaves):
            raise ValueError(f"{len(leaves)} leaves can't be cut into {k} clusters")

    def root(x):
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    out, done = {}, 0
    for k in wanted:
        need = len(leaves) - k
        if need > len(merges):
            raise ValueError(f"the log ends before {k} clusters")
        for left, right in merges[done:need]:
            parent[root(right)] = root(left)
        done = max(done, need)
        out[k] = {x: root(x) for x in leaves}
    return out


def cut_many(summaries: DataFrame, merges: DataFrame, sizes: list[int]) -> DataFrame:
    """(leaf, k, cid) at each size, in one pass over the log; as many rows as leaves times sizes, so leaves are few."""
    leaves = [r[0] for r in summaries.select("cid").orderBy("cid").collect()]
    log = [(r["left"], r["right"]) for r in merges.orderBy("step").select("left", "right").collect()]
    rows = [(leaf, k, cid) for k, own in cut_local(leaves, log, sizes).items() for leaf, cid in own.items()]
    return summaries.sparkSession.createDataFrame(rows, "leaf long, k int, cid long")


def cut(summaries: DataFrame, merges: DataFrame, k: int) -> DataFrame:
    return cut_many(summaries, merges, [k])


def ancestry(summaries: DataFrame, merges: DataFrame) -> DataFrame:
    """(leaf, hop, step, cid): the clusters that each leaf comes to belong to, by the steps that take its cluster into another
    one; hop 0 is the leaf itself. A recursive query over the merge log: Spark's own limit of rows in a recursion (a session
    setting, a million by default) raises an error for large logs; merge_path follows one leaf without it."""
    levels = merges.count() + 1
    return summaries.sparkSession.sql(
        f"WITH RECURSIVE up(leaf, hop, step, cid) MAX RECURSION LEVEL {levels} AS (SELECT cid, 0, 0, cid FROM {{leaves}} UNION ALL"
        " SELECT up.leaf, up.hop + 1, m.step, m.left FROM up JOIN {log} m ON m.right = up.cid) SELECT leaf, hop, step, cid FROM up",
        leaves=summaries.select("cid"), log=merges.select("step", "left", "right"),
    )


def representatives(summaries: DataFrame, cuts: DataFrame) -> DataFrame:
    """Long summaries (k, cid, vid, mass) of the clusters of each cut."""
    cells = to_long(summaries).withColumnRenamed("cid", "leaf")
    return cells.join(F.broadcast(cuts), "leaf").groupBy("k", "cid", "vid").agg(F.sum("mass").alias("mass"))


def k_profile(merges: DataFrame, total_info: float, n: float) -> DataFrame:
    """(k, loss, info, cum_loss_pct, drop): what the merge down to k lost, in bits a tuple, and by how much more than the one before."""
    w = Window.orderBy("step")
    return merges.select(
        F.col("k_after").alias("k"), (F.col("loss") / n).alias("loss"), (F.lit(total_info) - F.sum(F.col("loss") / n).over(w)).alias("info"),
        (100 * F.sum(F.col("loss") / n).over(w) / total_info).alias("cum_loss_pct"), ((F.col("loss") - F.lag("loss").over(w)) / n).alias("drop"),
    )


def suggest_k(merges: DataFrame, most: int = 50) -> int:
    """The size whose next merge costs the most more than the merge that led to it, among at most `most` clusters."""
    w = Window.orderBy("step")
    row = merges.withColumn("next", F.lead("loss").over(w)).where(f"next is not null and k_after <= {most}").orderBy(F.desc(F.col("next") - F.col("loss")), "k_after").first()
    return row["k_after"] if row else 1


def check_monotone(merges: DataFrame) -> DataFrame:
    """Steps whose loss is negative: information may only fall. Empty if all is well."""
    return merges.where(F.col("loss") < -1e-9)


def optimal(local: Local, k: int) -> tuple[list[list[int]], float]:
    """Best partition into k clusters by trying all; for at most eight objects."""
    n = len(local.w)
    if n > 8:
        raise ValueError("too many objects to try all partitions")
    from .summary import h

    def value(groups):
        return sum(h(local.m[list(g)].sum(0)).sum() - h(local.w[list(g)].sum()) for g in groups)

    best = None
    for code in itertools.product(range(k), repeat=n):
        groups: dict[int, list[int]] = {}
        for i, c in enumerate(code):
            groups.setdefault(c, []).append(i)
        if len(groups) == k and (best is None or value(groups.values()) > best[1] + 1e-12):
            best = (sorted(groups.values()), value(groups.values()))
    singles = value([[i] for i in range(n)])
    return best[0], float(singles - best[1])
