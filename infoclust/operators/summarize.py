"""Phase 1 on Spark: a summary tree in every task, leaves folded together a few at a time."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from infoclust.storage import numbered, settled

from .encode import collapse_identical
from .summary import singletons
from .tree import SummaryTree

LEAVES = "part int, leaf int, w double, vids array<long>, mass array<double>, stats map<string,double>"
ARROW = pa.schema([("part", pa.int32()), ("leaf", pa.int32()), ("w", pa.float64()), ("vids", pa.list_(pa.int64())), ("mass", pa.list_(pa.float64())), ("stats", pa.map_(pa.string(), pa.float64()))])
#: Where the tuples, or the leaves of an earlier tree (source, from_leaf), are: rows beside the leaves, without w.
MEMBERS = LEAVES + ", tid long, source int, from_leaf int"
ARROW_MEMBERS = pa.schema([*ARROW, ("tid", pa.int64()), ("source", pa.int32()), ("from_leaf", pa.int32())])
ENTRY_BYTES = 16
#: Statistics that add up over trees and folds; max_loss is the greatest, occupancy the least, the others are the last tree's.
COUNTERS = ("splits", "distances", "absorbed", "fused")


def node_budget(space: int, entry: int, branching: int) -> int:
    """Nodes that fit into `space` bytes: space / (entry size x entries a node)."""
    return max(1, space // (entry * branching))


def parse_space(space: int | str) -> int:
    units = {"KB": 1 << 10, "MB": 1 << 20, "GB": 1 << 30}
    return int(float(space[:-2]) * units[space[-2:]]) if isinstance(space, str) else space


def _record(part: int, tree: SummaryTree, before: list[dict] = (), schema: pa.Schema = ARROW) -> Iterator[pa.RecordBatch]:
    """A tree's leaves; the first carries its statistics, with those of the trees whose leaves went in."""
    leaves, told = tree.leaves(), tree.report()
    if before:
        told |= {k: told[k] + sum(x[k] for x in before) for k in COUNTERS}
        told |= {k: sum(x[k] for x in before) for k in ("inserted", "mass")}
        told["max_loss"] = max(told["max_loss"], *(x["max_loss"] for x in before))
        told["occupancy"] = min(told["occupancy"], *(x["occupancy"] for x in before))
    for begin in range(0, len(leaves), 1000):
        some = leaves[begin : begin + 1000]
        rows = [{"part": part, "leaf": begin + k, "w": w, "vids": v, "mass": m, "stats": list(told.items()) if begin + k == 0 else None} for k, (w, v, m) in enumerate(some)]
        yield pa.RecordBatch.from_pylist(rows, schema=schema)


def _places(part: int, leaf: np.ndarray, tid=None, source=None, from_leaf=None) -> pa.RecordBatch:
    """Rows of MEMBERS without a leaf's columns."""
    n = len(leaf)
    held = {"part": np.full(n, part, np.int32), "leaf": leaf.astype(np.int32), "tid": tid, "source": source, "from_leaf": from_leaf}
    return pa.RecordBatch.from_arrays([pa.nulls(n, f.type) if held.get(f.name) is None else pa.array(held[f.name], f.type) for f in ARROW_MEMBERS], schema=ARROW_MEMBERS)


def local_trees(enc: DataFrame, branching: int, tau: float, nodes: int | None, block: bool = False, members: bool = False) -> DataFrame:
    """LEAVES of (vids, w) or (vids, mass, w): one tree a task over its rows as they come. A task holds one tree.

    members: MEMBERS instead, with the leaf of each tid (a task then holds a number for each of its tuples).
    """
    weighted = "mass" in enc.columns

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        tree, tids, labels = SummaryTree(branching, tau, nodes), [], []
        for batch in batches:
            vids, w = batch.column("vids").to_pylist(), batch.column("w").to_pylist()
            if weighted:
                own = [tree.insert(v, m, x) for v, m, x in zip(vids, batch.column("mass").to_pylist(), w)]
            elif block and vids and len(set(map(len, vids))) == 1 and vids[0]:
                own = np.concatenate([tree.insert_block(np.array(vids[k : k + 2048], np.int64), np.array(w[k : k + 2048], float)) for k in range(0, len(vids), 2048)])
            else:
                own = [tree.insert(v, [x / len(v)] * len(v), x) if v else tree.insert([], [], x) for v, x in zip(vids, w)]
            if members:
                tids.append(batch.column("tid").to_numpy(zero_copy_only=False))
                labels.append(np.asarray(own, np.int64))
        if tree.root.n:
            part = TaskContext.get().partitionId()
            yield from _record(part, tree, schema=ARROW_MEMBERS if members else ARROW)
            if members:
                yield _places(part, tree.leaf_of(np.concatenate(labels)), tid=np.concatenate(tids))

    columns = [*(["tid"] if members else []), "vids", *(["mass"] if weighted else []), "w"]
    return enc.select(columns).mapInArrow(kernel, MEMBERS if members else LEAVES)


def fold(leaves: DataFrame, branching: int, tau: float, nodes: int | None, fan_in: int, members: bool = False) -> DataFrame:
    """LEAVES of one tree for every fan_in parts: their leaves go in, in order of (part, leaf), as weighted summaries.

    members: MEMBERS, with the new leaf of each old one.
    """
    schema = ARROW_MEMBERS if members else ARROW

    def kernel(key: tuple, table: pa.Table) -> pa.Table:
        tree, number = SummaryTree(branching, tau, nodes), key[0].as_py()
        table = table.sort_by([("part", "ascending"), ("leaf", "ascending")])
        labels = [tree.insert(v, m, w) for w, v, m in zip(table["w"].to_pylist(), table["vids"].to_pylist(), table["mass"].to_pylist())]
        before = [dict(x) for x in table["stats"].to_pylist() if x is not None]
        out = list(_record(number, tree, before, schema))
        if members:
            out.append(_places(number, tree.leaf_of(np.array(labels)), source=table["part"].to_numpy(), from_leaf=table["leaf"].to_numpy()))
        return pa.Table.from_batches(out, schema=schema)

    return leaves.withColumn("group", F.floor(F.col("part") / fan_in).cast("int")).groupBy("group").applyInArrow(kernel, MEMBERS if members else LEAVES)


def summarize(
    enc: DataFrame, mode: str = "loss", phi: float = 1.0, space: int | str = "1MB", tau: float | None = None, branching: int = 4,
    parallel: bool = True, partitions: int = 8, fan_in: int = 16, order_seed: int | None = None, block: bool | None = None, entry_bytes: int | None = None, members: bool = False,
) -> DataFrame | tuple[DataFrame, DataFrame]:
    """LEAVES of an encoded relation (tid, vids, w), written and read back; with members=True also (tid, part, leaf).

    mode 'exact': identical tuples merge, nothing else (no kernel). 'loss': absorb while a merge loses at most tau(phi), or
    a given tau in count mass. 'space': bounded by `space` bytes of nodes in each tree. parallel=False is the sequential
    rule over one task in the order of tid, or of a hash of tid and order_seed; otherwise tasks take tuples by hash of tid
    and leaves are folded fan_in trees at a time. Total mass is kept by all modes.
    """
    from .info import loss_threshold

    nodes = None
    if mode == "loss" and tau is None:
        tau = loss_threshold(enc, phi)
    if mode == "exact" or mode == "loss" and tau <= 0:  # only identical tuples merge: a grouping finds all of them
        rows = numbered(singletons(collapse_identical(enc), "cid"), ["cid"], "leaf").withColumn("leaf", F.col("leaf").cast("int"))
        leaves = settled(rows.select(F.lit(0).alias("part"), "leaf", "w", "vids", "mass", F.lit(None).cast("map<string,double>").alias("stats")), "leaves")
        return (leaves, enc.select("tid", F.array_sort("vids").alias("vids")).join(leaves, "vids").select("tid", "part", "leaf")) if members else leaves
    if mode == "space":
        size = entry_bytes or ENTRY_BYTES * max(1, enc.select(F.explode("vids").alias("v")).agg(F.approx_count_distinct("v")).first()[0])
        tau, nodes = 0.0, node_budget(parse_space(space), size, branching)
    order = [F.xxhash64("tid", F.lit(order_seed)), F.col("tid")] if order_seed is not None else [F.col("tid")]
    if parallel and not members:  # identical tuples go in once, with their weight: combined before the shuffle
        enc = collapse_identical(enc).select(F.col("cid").alias("tid"), "vids", "w")
    dealt = enc.repartition(partitions, F.xxhash64("tid")) if parallel else enc.coalesce(1)
    block = parallel if block is None else block
    made = settled(local_trees(dealt.sortWithinPartitions(*order), branching, tau, nodes, block, members), "leaves")
    kinds = [x.split()[0] for x in LEAVES.replace("map<string,double>", "map").split(", ")]
    leaves = made.where("w is not null").select(kinds) if members else made
    place = made.where("tid is not null").select("tid", "part", "leaf") if members else None
    parts = partitions if parallel else 1
    while parts > 1:
        made = settled(fold(leaves, branching, tau, nodes, fan_in, members), "leaves")
        leaves = made.where("w is not null").select(kinds) if members else made
        if members:
            moved = made.where("w is null").select(F.col("source").alias("part"), F.col("from_leaf").alias("leaf"), F.col("part").alias("p"), F.col("leaf").alias("l"))
            place = place.join(F.broadcast(moved), ["part", "leaf"]).select("tid", F.col("p").alias("part"), F.col("l").alias("leaf"))
        parts = math.ceil(parts / fan_in)
    return (leaves, place) if members else leaves


def numbered_leaves(leaves: DataFrame) -> DataFrame:
    """leaves plus cid: leaves numbered from 0 by (part, leaf). A part's leaves are numbered already; parts are few."""
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    sizes = leaves.groupBy("part").agg(F.count("*").alias("n")).select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("above"))
    return leaves.join(F.broadcast(sizes), "part").withColumn("cid", (F.col("above") + F.col("leaf")).cast("long")).drop("above")


def summaries(leaves: DataFrame) -> DataFrame:
    """(cid, w, vids, mass): leaves numbered from 0 by (part, leaf)."""
    return numbered_leaves(leaves).select("cid", "w", "vids", "mass")


def tree_stats(leaves: DataFrame) -> DataFrame:
    """(name, value) of all trees and folds behind the leaves: tuples inserted and their mass, splits, distances, absorbed
    and fused tuples add up, max_loss is the greatest, occupancy the least; nodes, height, leaves, density and KB are of
    the trees that are left (added up, or the greatest)."""
    rows = leaves.where("stats is not null").select(F.explode("stats").alias("name", "value"))
    per = rows.groupBy("name").agg(F.max("value").alias("top"), F.min("value").alias("low"), F.sum("value").alias("sum"))
    return per.select("name", F.when(F.col("name").isin("height", "density", "max_loss"), F.col("top")).when(F.col("name") == "occupancy", F.col("low")).otherwise(F.col("sum")).alias("value"))
