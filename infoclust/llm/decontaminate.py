"""Benchmark decontamination with DataFrame functions only.

Test items are short and documents long, so the items are sketched, by size partition: an item with n shingles in
[2^c, 2^(c+1)) keeps its m least shingle hashes (a bottom-m MinHash under one hash order), where m is one more than the
shingles that an item of the partition's greatest size may miss. A document that holds PERCENT of an item's shingles
thus holds one of its m at least: the search loses nothing, and a document's size doesn't enter. Candidates are verified
on whole sets.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import written

WORDS, PERCENT = 5, 80
#: Sketches and ids travel to every executor up to so many rows; beyond, they are joined by a shuffle.
BROADCAST_ROWS = 1_000_000


def words(text: Column) -> Column:
    """Runs of letters and digits of the lower-cased text."""
    return F.array_remove(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), "")


def shingles(rows: DataFrame, key: str) -> DataFrame:
    """(key, h): hash of every WORDS-word shingle; shorter texts give one, texts without words none. Not distinct."""
    rows = rows.select(key, words(F.col("text")).alias("w")).where(F.size("w") > 0)
    rows = rows.select(key, "w", F.explode(F.sequence(F.lit(0), F.greatest(F.size("w") - WORDS, F.lit(0)))).alias("i"))
    return rows.select(key, F.xxhash64(*[F.get("w", F.col("i") + k) for k in range(WORDS)]).alias("h"))


def sized(side: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(side) if rows <= BROADCAST_ROWS else side


def contained(docs: DataFrame, items: DataFrame) -> DataFrame:
    """(doc_id, item_id, n, c): items of which a document holds PERCENT of the n distinct shingles or more, c of them.

    docs (doc_id, text), items (item_id, text). Null and empty texts hold and give nothing; equal items count each;
    rows with one doc_id count as one document. An item of fewer words than a shingle is found only in a document that
    is just these words.
    """
    of_items = written(shingles(items, "item_id").distinct(), "items")
    sizes = of_items.groupBy("item_id").agg(F.count("*").alias("n"), F.array_sort(F.collect_list("h")).alias("hs"))
    upper = F.pow(F.lit(2), F.floor(F.log2("n")) + 1) - 1
    m = F.least(F.floor(upper * (100 - PERCENT) / 100) + 1, F.col("n")).cast("int")
    sketch = written(sizes.select("item_id", "n", F.explode(F.slice("hs", F.lit(1), m)).alias("h")), "sketch")
    n_sketch, n_items = sketch.count(), of_items.count()
    marks = sketch.select("h").distinct()
    hits = shingles(docs, "doc_id").join(sized(marks, n_sketch), "h").distinct()
    candidates = written(hits.join(sized(sketch, n_sketch), "h").select("doc_id", "item_id", "n").distinct(), "candidates")
    ids = candidates.select("doc_id").distinct()
    some = docs.join(sized(ids, candidates.count()), "doc_id", "left_semi")
    near = of_items.join(F.broadcast(candidates.select("item_id").distinct()) if n_items <= BROADCAST_ROWS else candidates.select("item_id").distinct(), "item_id", "left_semi")
    found = shingles(some, "doc_id").join(sized(near, n_items), "h").distinct()
    counted = found.groupBy("doc_id", "item_id").agg(F.count("*").alias("c"))
    return counted.join(candidates, ["doc_id", "item_id"]).where(100 * F.col("c") >= PERCENT * F.col("n"))


def contaminated(docs: DataFrame, items: DataFrame) -> DataFrame:
    """(doc_id, n_items, item_ids ascending, max_containment), one row for each document that holds an item."""
    found = contained(docs, items)
    return found.groupBy("doc_id").agg(F.count("*").alias("n_items"), F.sort_array(F.collect_list("item_id")).alias("item_ids"), F.max(F.col("c") / F.col("n")).alias("max_containment"))


def report(docs: DataFrame, items: DataFrame) -> DataFrame:
    """(doc_id, n_items, item_ids, max_containment, contaminated), a row for each document."""
    docs, items = docs.select("doc_id", "text"), items.select("item_id", "text")
    found = written(contaminated(docs, items), "contaminated")
    out = docs.select("doc_id").join(found, "doc_id", "left")
    return out.select("doc_id", F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"), F.coalesce("item_ids", F.array().cast("array<long>")).alias("item_ids"), F.coalesce("max_containment", F.lit(0.0)).alias("max_containment"), F.col("n_items").isNotNull().alias("contaminated"))


def clean(docs: DataFrame, items: DataFrame) -> DataFrame:
    """docs without those that hold an item; all columns stay, rows with a null id stay."""
    found = written(contaminated(docs.select("doc_id", "text"), items.select("item_id", "text")).select("doc_id"), "contaminated")
    return docs.join(sized(found, found.count()), "doc_id", "left_anti").select(docs.columns)


def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All items against all documents."""
    return report(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


OP3_SQL = r"""
WITH d AS (SELECT doc_id, [x FOR x IN string_split_regex(lower(text), '[^\p{L}\p{N}]+') IF x <> ''] AS w FROM documents),
b AS (SELECT item_id, [x FOR x IN string_split_regex(lower(text), '[^\p{L}\p{N}]+') IF x <> ''] AS w FROM benchmark),
ds AS (SELECT DISTINCT doc_id, unnest([array_to_string(w[i:i + 4], ' ') FOR i IN range(1, greatest(len(w) - 4, 1) + 1)]) AS s FROM d WHERE len(w) > 0),
bs AS (SELECT DISTINCT item_id, unnest([array_to_string(w[i:i + 4], ' ') FOR i IN range(1, greatest(len(w) - 4, 1) + 1)]) AS s FROM b WHERE len(w) > 0),
n AS (SELECT item_id, count(*) AS n FROM bs GROUP BY item_id),
c AS (SELECT doc_id, item_id, count(*) AS c FROM ds JOIN bs USING (s) GROUP BY doc_id, item_id),
f AS (SELECT doc_id, CAST(count(*) AS BIGINT) AS n_items, list(item_id ORDER BY item_id) AS item_ids, max(c / n) AS max_containment
  FROM c JOIN n USING (item_id) WHERE 100 * c >= 80 * n GROUP BY doc_id)
SELECT doc_id, coalesce(n_items, 0) AS n_items, coalesce(item_ids, CAST([] AS BIGINT[])) AS item_ids, coalesce(max_containment, 0.0) AS max_containment, n_items IS NOT NULL AS contaminated
FROM documents LEFT JOIN f USING (doc_id)
"""
