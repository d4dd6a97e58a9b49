"""Phase 3: every tuple goes to the representative that loses least."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from infoclust.functions import xlog2x

from .encode import long_mass
from .summary import h

#: Representatives go to every executor as a dense matrix of at most so many cells (8 bytes each); beyond, assignment is a join.
MAX_CELLS = 20_000_000
#: Values of tuples that a task compares at a time: tuples may have thousands of values each.
SLICE = 1 << 17


def _dense(reps: DataFrame) -> int:
    """Cells of the matrix of representatives."""
    return int(reps.agg(F.count_distinct("vid") * F.count_distinct("cid")).first()[0] or 0)


def assign(enc: DataFrame, reps: DataFrame, engine: str = "auto", metric: str = "loss") -> DataFrame:
    """(tid, cid, loss) of (tid, vids, w) and long representatives (cid, vid, mass); ties go to the lowest cid.

    'broadcast' keeps a matrix of representatives in each task and shuffles nothing; 'shuffle' joins on vid. 'auto' counts
    the matrix's cells first. metric 'kl' takes the divergence of the tuple from the representative instead of the merge
    loss. A tuple without values, or none of whose values is known, has the mass-only loss; it goes to the lightest
    representative. Without representatives no tuple is assigned.
    """
    if engine == "auto":
        engine = "broadcast" if metric != "loss" or _dense(reps) <= MAX_CELLS else "shuffle"
    if engine == "shuffle":
        if metric != "loss":
            raise ValueError("the join knows the merge loss only")
        return _by_join(enc, reps)
    return _by_matrix(enc, reps.withColumn("k", F.lit(0)), metric).select("tid", "cid", "loss")


def _matrix(reps: DataFrame) -> tuple | None:
    """(names, vids, m, w) of long representatives (k, cid, vid, mass): m has a row for each value, and one of zeros for
    values that no representative has; None without representatives."""
    cells = reps.select("k", "cid", "vid", "mass").toArrow()
    if not cells.num_rows:
        return None
    names, row = np.unique(np.stack([cells["k"].to_numpy(), cells["cid"].to_numpy()], 1), axis=0, return_inverse=True)
    vids, column = np.unique(cells["vid"].to_numpy(), return_inverse=True)
    m = np.zeros((len(vids) + 1, len(names)))
    np.add.at(m, (column, row.ravel()), cells["mass"].to_numpy())
    return names, vids, m, m.sum(0)


def _costs(flat: np.ndarray, sizes: np.ndarray, own: np.ndarray, vids: np.ndarray, m: np.ndarray, w: np.ndarray, metric: str = "loss") -> np.ndarray:
    """What each tuple (a run of `flat` of its size, with its weight in `own`) loses at each representative."""
    at = np.minimum(np.searchsorted(vids, flat), len(vids) - 1)
    at = np.where(vids[at] == flat, at, len(vids))
    x = np.repeat(own / np.maximum(sizes, 1), sizes)[:, None]
    known = m[at]
    if metric == "kl":
        p = np.repeat(1 / np.maximum(sizes, 1), sizes)[:, None]
        term = np.where(known > 0, p * np.log2(p * w / np.where(known > 0, known, 1)), np.inf)
    else:
        term = np.where(known > 0, h(known + x) - h(known) - h(x), 0.0)
    sums = np.zeros((len(sizes), len(w)))
    full = sizes > 0
    if full.any():
        sums[full] = np.add.reduceat(term, (np.cumsum(sizes) - sizes)[full])
    return sums if metric == "kl" else h(w + own[:, None]) - h(w) - h(own)[:, None] - sums


def _parts(batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    """The rows of a batch in parts of at most 4,096 tuples and SLICE values, or one tuple."""
    ends = np.cumsum(pc.fill_null(pc.list_value_length(batch.column("vids")), 0).to_numpy(zero_copy_only=False).astype(np.int64))
    begin = 0
    while begin < len(ends):
        end = int(np.searchsorted(ends, (ends[begin - 1] if begin else 0) + SLICE, "right"))
        end = min(max(begin + 1, end), begin + 4096)
        yield batch.slice(begin, end - begin)
        begin = end


def nearest_rep(reps: DataFrame):
    """A pandas function of `vids` that gives struct(cid, loss) of the nearest of long representatives (cid, vid, mass), for
    tuples of weight 1; ties go to the lowest cid. Null for null vids and without representatives. As the matrix is
    broadcast, more than MAX_CELLS cells are refused: assign() has a join for those."""
    if _dense(reps) > MAX_CELLS:
        raise ValueError(f"representatives have more than {MAX_CELLS} cells; use assign(engine='shuffle')")
    shared = reps.sparkSession.sparkContext.broadcast(_matrix(reps.withColumn("k", F.lit(0))))

    @F.pandas_udf("cid long, loss double")
    def nearest(lists: pd.Series) -> pd.DataFrame:
        out = pd.DataFrame({"cid": pd.array([None] * len(lists), "Int64"), "loss": np.nan}, index=lists.index)
        if shared.value is None:
            return out
        names, vids, m, w = shared.value
        there = np.flatnonzero(lists.notna().to_numpy())
        for rows in np.split(there, range(4096, len(there), 4096)):
            own = [np.asarray(v, np.int64) for v in lists.iloc[rows]]
            cost = _costs(np.concatenate([np.zeros(0, np.int64), *own]), np.array([len(v) for v in own], np.int64), np.ones(len(own)), vids, m, w)
            if len(own):
                best = np.round(cost, 9).argmin(1)
                out.iloc[rows, 0], out.iloc[rows, 1] = names[best, 1], cost[np.arange(len(best)), best]
        return out

    return nearest


def _by_matrix(enc: DataFrame, reps: DataFrame, metric: str = "loss") -> DataFrame:
    """(tid, k, cid, loss): the best representative of each k, all in one scan."""
    known = _matrix(reps)
    if known is None:
        return enc.sparkSession.createDataFrame([], "tid long, k int, cid long, loss double")
    shared = enc.sparkSession.sparkContext.broadcast(known)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, vids, m, w = shared.value
        sizes_k, begins = np.unique(names[:, 0], return_index=True)
        for batch in batches:
            for part in _parts(batch):
                lists = part.column("vids")
                flat = lists.flatten().to_numpy()
                sizes = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False).astype(np.int64)
                own = part.column("w").to_numpy()
                cost = _costs(flat, sizes, own, vids, m, w, metric)
                for k, begin, end in zip(sizes_k, begins, [*begins[1:], len(names)]):
                    best = begin + np.round(cost[:, begin:end], 9).argmin(1)
                    yield pa.RecordBatch.from_arrays([part.column("tid"), pa.array(np.full(len(best), k, np.int32)), pa.array(names[best, 1]), pa.array(cost[np.arange(len(best)), best])], ["tid", "k", "cid", "loss"])

    return enc.select("tid", "vids", "w").mapInArrow(kernel, "tid long, k int, cid long, loss double")


def _by_join(enc: DataFrame, reps: DataFrame) -> DataFrame:
    cost = lambda a, b: xlog2x(a + b) - xlog2x(a) - xlog2x(b)
    w = reps.groupBy("cid").agg(F.sum("mass").alias("wc"))
    shared = long_mass(enc).toDF("tid", "vid", "x").join(reps, "vid").groupBy("tid", "cid").agg(F.sum(cost(F.col("mass"), F.col("x"))).alias("s"))
    every = enc.select("tid", "w").crossJoin(F.broadcast(w))  # k rows a tuple, k clusters
    every = every.join(shared, ["tid", "cid"], "left").select("tid", "cid", (cost(F.col("wc"), F.col("w")) - F.coalesce("s", F.lit(0.0))).alias("loss"))
    return every.groupBy("tid").agg(F.min(F.struct(F.round("loss", 9).alias("r"), "cid", "loss")).alias("b")).select("tid", F.col("b.cid").alias("cid"), F.col("b.loss").alias("loss"))


def assign_many(enc: DataFrame, reps: DataFrame) -> DataFrame:
    """(tid, k, cid, loss) for representatives (k, cid, vid, mass) of several sizes: one scan, one matrix for all of them;
    beyond MAX_CELLS a join for each size."""
    if _dense(reps.select(F.struct("k", "cid").alias("cid"), "vid")) <= MAX_CELLS:
        return _by_matrix(enc, reps)
    out = None
    for k in [r[0] for r in reps.select("k").distinct().orderBy("k").collect()]:
        own = _by_join(enc, reps.where(F.col("k") == k).drop("k")).withColumn("k", F.lit(k))
        out = own if out is None else out.unionByName(own)
    return out.select("tid", "k", "cid", "loss")


def inherit(places: DataFrame, leaves: DataFrame, cuts: DataFrame) -> DataFrame:
    """(tid, cid): without Phase 3, a tuple takes the cluster of the leaf it went to; places (tid, part, leaf) and leaves
    from summarize(members=True), cuts (leaf, cid) by the leaves' numbers."""
    from .summarize import numbered_leaves

    of = numbered_leaves(leaves).select("part", F.col("leaf").alias("l"), F.col("cid").alias("leaf")).join(cuts.select("leaf", "cid"), "leaf")
    return places.join(F.broadcast(of.select("part", F.col("l").alias("leaf"), "cid")), ["part", "leaf"]).select("tid", "cid")


def refine(enc: DataFrame, reps: DataFrame, rounds: int = 3) -> tuple[DataFrame, DataFrame]:
    """Assign and recompute representatives, a few times: (representatives, assignment). Empty clusters disappear."""
    from infoclust.storage import settled

    for _ in range(rounds):
        asg = settled(assign(enc, reps), "asg")
        reps = settled(long_mass(enc).join(asg.select("tid", "cid"), "tid").groupBy("cid", "vid").agg(F.sum("mass").alias("mass")), "reps")
    return reps, assign(enc, reps)
