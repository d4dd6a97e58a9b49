"""Streams of categorical tuples: windowed summaries, a bounded global model, keyed models, assignment, drift."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from infoclust.operators.encode import collapse_identical, qualify
from infoclust.operators.summarize import LEAVES, local_trees, node_budget, parse_space

ATTRS = ["event_type", "bucket", "k", "hour"]
SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def read_events(spark: SparkSession, path: str, per_trigger: int = 1) -> DataFrame:
    """The events of a folder of Parquet files as a stream."""
    return spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", per_trigger).parquet(path)


def event_tuples(events: DataFrame) -> DataFrame:
    """(event_id, ts, user_id, event_type, bucket, k, hour): categorical form; works on batches and streams."""
    k = F.get_json_object("props", "$.k").cast("int")
    return events.select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type", F.floor("value").cast("string").alias("bucket"), F.floor(k / 10).cast("string").alias("k"), F.date_format("ts", "HH").alias("hour"))


def cells(tuples: DataFrame) -> DataFrame:
    """(ts, attr, val) with one row a cell."""
    return tuples.select("ts", F.explode(F.array(*[F.struct(F.lit(a).alias("attr"), F.coalesce(a, F.lit("∅")).alias("val")) for a in ATTRS])).alias("c")).select("ts", "c.attr", "c.val")


def window_summaries(tuples: DataFrame, length: str = "1 day", late: str = "2 hours", slide: str | None = None) -> DataFrame:
    """(start, attr, val, n): counts of each value in tumbling or sliding windows; rows later than the watermark are dropped."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    rows = cells(tuples)
    if tuples.isStreaming:
        rows = rows.withWatermark("ts", late)
    return rows.groupBy(w.alias("w"), "attr", "val").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "attr", "val", "n")


def session_summaries(tuples: DataFrame, gap: str = "30 minutes", late: str = "2 hours") -> DataFrame:
    """(user_id, start, n, types): events and different event types of each session of a user."""
    rows = tuples.withWatermark("ts", late) if tuples.isStreaming else tuples
    # A set of event types, which are few: the same exact number in a batch and in a stream.
    per = rows.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"), F.size(F.collect_set("event_type")).cast("long").alias("types"))
    return per.select("user_id", F.col("w.start").alias("start"), "n", "types")


def distinct_events(tuples: DataFrame, late: str = "2 hours") -> DataFrame:
    return tuples.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"]) if tuples.isStreaming else tuples.dropDuplicates(["event_id"])


def context_stream(tuples: DataFrame, within: str = "1 hour", late: str = "2 hours") -> DataFrame:
    """(event_id, event_type, before): each event with the types of the user's events up to `within` before it."""
    a = tuples.select("event_id", "user_id", "ts", "event_type")
    b = tuples.select(F.col("user_id").alias("u"), F.col("ts").alias("before_ts"), F.col("event_type").alias("before"))
    if tuples.isStreaming:
        a, b = a.withWatermark("ts", late), b.withWatermark("before_ts", late)
    return a.join(b, F.expr(f"user_id = u AND before_ts < ts AND before_ts >= ts - INTERVAL {within}")).select("event_id", "event_type", "before")


def assign_stream(tuples: DataFrame, model, k: int | None = None) -> DataFrame:
    """Phase 3 of a static model on a stream; append mode."""
    return model.transform(tuples.withColumnRenamed("event_id", "tid"), ATTRS, k)


def summarize_stream(tuples: DataFrame, path: str, space: int | str = "256KB", branching: int = 4, entry_bytes: int = 4096, partitions: int = 8):
    """A writer of one bounded global model: each batch's tree leaves are folded into the stored leaves. Identical tuples of
    a batch go in once, with their weight, and blocks of them at a time.

    The leaves of batch b are in path/b, made from those of the batch before, so a replayed batch writes the same again.
    """
    nodes = node_budget(parse_space(space), entry_bytes, branching)

    def on_batch(df: DataFrame, batch_id: int) -> None:
        spark = df.sparkSession
        dealt = collapse_identical(qualify(df.withColumnRenamed("event_id", "tid"), ATTRS)).select(F.col("cid").alias("tid"), "vids", "w").repartition(partitions, F.xxhash64("tid"))
        own = local_trees(dealt.sortWithinPartitions("tid"), branching, 0.0, nodes, block=True)
        rows = own.select("part", "leaf", "vids", "mass", "w")
        if batch_id:
            rows = rows.unionByName(spark.read.schema(LEAVES).parquet(f"{path}/{batch_id - 1}").select(F.lit(-1).alias("part"), "leaf", "vids", "mass", "w"))
        folded = local_trees(rows.coalesce(1).sortWithinPartitions("part", "leaf").select("vids", "mass", "w"), branching, 0.0, nodes)
        folded.write.mode("overwrite").parquet(f"{path}/{batch_id}")

    return tuples.writeStream.foreachBatch(on_batch)


def summarize_keyed(tuples: DataFrame, key: str = "user_id", leaves: int = 8, idle_ms: int | None = None) -> DataFrame:
    """(key, n, leaves): a small tree for each key, kept in state as its leaves; bounded for each key. With idle_ms the model of
    a key that saw nothing for so long is forgotten (processing time; such a query never ends by itself, not with availableNow either). Without, the state grows with the number of
    keys."""
    from infoclust.operators.tree import SummaryTree

    def update(k: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        held = state.get if state.exists else ([], [], [])
        tree = SummaryTree(4, 0.0, max(1, leaves // 4))
        for w, v, m in zip(*held):
            tree.insert(list(v), list(m), w)
        for f in frames:
            for values in f["vids"]:
                tree.insert(list(values), [1.0 / len(values)] * len(values), 1.0)
        own = tree.leaves()
        if idle_ms:
            state.setTimeoutDuration(idle_ms)
        state.update(([x[0] for x in own], [x[1] for x in own], [x[2] for x in own]))
        yield pd.DataFrame({key: [k[0]], "n": [sum(x[0] for x in own)], "leaves": [len(own)]})

    rows = qualify(tuples.withColumnRenamed("event_id", "tid").withColumn("label", F.col(key).cast("string")), ATTRS).withColumn(key, F.col("label").cast("long"))
    return rows.groupBy(key).applyInPandasWithState(update, f"{key} long, n double, leaves int", "w array<double>, vids array<array<bigint>>, mass array<array<double>>", "update", "ProcessingTimeTimeout" if idle_ms else "NoTimeout")


def window_drift(summaries: DataFrame) -> DataFrame:
    """(start, loss): information lost by merging a window's summary with the one before, in bits a tuple of both."""
    from infoclust.functions import xlog2x

    m = len(ATTRS)
    size = summaries.groupBy("start").agg((F.sum("n") / m).alias("w")).withColumn("before", F.lag("start").over(Window.orderBy("start"))).withColumn("wb", F.lag("w").over(Window.orderBy("start")))
    cost = lambda a, b: xlog2x(a + b) - xlog2x(a) - xlog2x(b)
    now, then = summaries.select("start", "attr", "val", (F.col("n") / m).alias("a")), summaries.select(F.col("start").alias("before"), "attr", "val", (F.col("n") / m).alias("b"))
    pairs = size.where("before is not null")
    shared = pairs.join(now, "start").join(then, ["before", "attr", "val"]).groupBy("start").agg(F.sum(cost(F.col("a"), F.col("b"))).alias("s"))
    return pairs.join(shared, "start", "left").select("start", ((cost(F.col("w"), F.col("wb")) - F.coalesce("s", F.lit(0.0))) / (F.col("w") + F.col("wb"))).alias("loss"))


def late_report(query) -> int:
    """Rows that the watermark dropped so far."""
    return sum(int(s.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for s in p.get("stateOperators", []))
