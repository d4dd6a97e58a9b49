"""Exact length histogram: documents by encoded length, and what suffix sums over it answer for every context limit."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import sliced, vocabulary, written
from .token_ids import encoder

BLOCK = 64


def lengths(docs: DataFrame, text: str = "text", model: str | None = None) -> DataFrame:
    """(n_tokens) of each document's whole text; null and empty texts have 0. Only the text column is read."""
    model = model or vocabulary("byte_bpe_50k.json")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = encoder(model)
        for batch in sliced(batches, "text", 8 << 20):
            yield pa.RecordBatch.from_arrays([pa.array(encode.counts(batch.column("text")), pa.int64())], ["n_tokens"])

    return docs.select(F.col(text).alias("text")).mapInArrow(kernel, "n_tokens long")


def histogram(docs: DataFrame, text: str = "text", model: str | None = None) -> DataFrame:
    """(n_tokens, n_docs), one row for each length that occurs; rows combine before the shuffle."""
    return lengths(docs, text, model).groupBy("n_tokens").agg(F.count("*").alias("n_docs"))


def with_suffix_sums(hist: DataFrame) -> DataFrame:
    """Adds docs_ge, tokens_ge (of documents at least so long), docs_le, and tokens_within (all documents cut to n_tokens).

    The histogram is written first, so that documents are encoded once. Sums run within blocks of BLOCK lengths and then
    over blocks, so that no window holds all lengths. An empty histogram stays empty.
    """
    hist = written(hist.withColumn("block", F.floor(F.col("n_tokens") / BLOCK)), "histogram")
    above = Window.orderBy(F.desc("block")).rowsBetween(Window.unboundedPreceding, -1)
    zero = lambda x: F.coalesce(x, F.lit(0).cast("long"))
    blocks = hist.groupBy("block").agg(F.sum("n_docs").alias("d"), F.sum(F.col("n_docs") * F.col("n_tokens")).alias("t"))
    all_docs = Window.orderBy(F.desc("block")).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    blocks = blocks.select("block", zero(F.sum("d").over(above)).alias("d_above"), zero(F.sum("t").over(above)).alias("t_above"), F.sum("d").over(all_docs).alias("d_all"), F.sum("t").over(all_docs).alias("t_all"))
    own = Window.partitionBy("block").orderBy(F.desc("n_tokens"))
    return (
        hist.join(blocks, "block")
        .withColumn("docs_ge", F.sum("n_docs").over(own) + F.col("d_above"))
        .withColumn("tokens_ge", F.sum(F.col("n_docs") * F.col("n_tokens")).over(own) + F.col("t_above"))
        .select("n_tokens", "n_docs", "docs_ge", "tokens_ge", (F.col("d_all") - F.col("docs_ge") + F.col("n_docs")).alias("docs_le"), (F.col("t_all") - F.col("tokens_ge") + F.col("n_tokens") * F.col("docs_ge")).alias("tokens_within"))
    )


def truncated_totals(hist: DataFrame, limits: list[int]) -> DataFrame:
    """(context, tokens, docs_cut) for each limit: tokens of all documents cut to it, and documents longer than it."""
    return hist.sparkSession.createDataFrame([(x,) for x in limits], "context long").join(hist, on=F.lit(True), how="left").groupBy("context").agg(
        F.coalesce(F.sum(F.least("n_tokens", "context") * F.col("n_docs")), F.lit(0)).alias("tokens"), F.coalesce(F.sum(F.when(F.col("n_tokens") > F.col("context"), F.col("n_docs"))), F.lit(0)).alias("docs_cut")
    )


def quantiles(sums: DataFrame, shares: list[float]) -> DataFrame:
    """(share, n_tokens): the least length that at least this share of documents doesn't exceed, from with_suffix_sums()."""
    wanted = sums.sparkSession.createDataFrame([(float(x),) for x in shares], "share double")
    n = F.col("docs_le") + F.col("docs_ge") - F.col("n_docs")
    return wanted.join(sums, F.col("docs_le") >= F.col("share") * n).groupBy("share").agg(F.min("n_tokens").alias("n_tokens"))


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The histogram of all documents under the byte-level vocabulary, with its suffix sums."""
    return with_suffix_sums(histogram(spark.read.parquet(f"{sf_dir}/documents.parquet")))
