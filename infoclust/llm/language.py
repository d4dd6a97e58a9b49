"""Language identification: multinomial naive Bayes over hashed character n-grams.

Training counts n-grams of a bounded sample of labelled texts; the log-probability matrix (2^BITS rows, one column a
language) is broadcast; scoring sums the rows of a batch's n-grams in numpy. Texts are lower-cased, all
1- to ORDERS-grams of code points of the whole text count.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import sliced

BITS, ORDERS = 16, 3
LETTER = re.compile(r"[^\W\d_]")
UNKNOWN = "und"
#: Bound of the training sample: about so many texts of each language.
SAMPLE = 2000
#: The matrix has 256 KB a language and goes to every executor; more languages than this are refused, none is dropped.
MOST_LANGUAGES = 1000
#: Code points that are hashed at a time; a longer text goes through in parts, whose sums add up.
PART = 1 << 18


def parted(texts: list[str], part: int | None = None) -> Iterator[tuple[list[int], list[str], list[int]]]:
    """(text numbers, strings, code points whose n-grams start there) in groups of about `part` code points. A part of a
    long text is followed by the ORDERS - 1 code points that its last n-grams need."""
    part = part or PART
    owners, strings, own, size = [], [], [], 0
    for k, text in enumerate(texts):
        for begin in range(0, len(text), part):
            n = min(part, len(text) - begin)
            owners.append(k)
            strings.append(text[begin : begin + n + ORDERS - 1])
            own.append(n)
            size += n
            if size >= part:
                yield owners, strings, own
                owners, strings, own, size = [], [], [], 0
    if owners:
        yield owners, strings, own


def ngrams(texts: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Row numbers of all n-grams of texts and the text each belongs to, a group of parted() at a time."""
    for owners, strings, own in parted(texts):
        points = np.frombuffer("".join(strings).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
        sizes = np.fromiter(map(len, strings), np.int64, len(strings))
        piece = np.repeat(np.arange(len(strings)), sizes)
        inside = np.arange(len(points)) - np.repeat(np.cumsum(sizes) - sizes, sizes) < np.array(own)[piece]
        rows, of, rolled = [], [], points * np.uint64(0x9E3779B97F4A7C15)
        for n in range(1, ORDERS + 1):
            if n > 1:
                rolled = rolled[:-1] * np.uint64(0xD6E8FEB86659FD93) + points[n - 1 :] if len(rolled) > 1 else rolled[:0]
            whole = inside[: len(rolled)] & (piece[: len(rolled)] == piece[n - 1 : n - 1 + len(rolled)])
            h = (rolled ^ (rolled >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
            rows.append((h >> np.uint64(64 - BITS)).astype(np.int32)[whole])
            of.append(np.array(owners)[piece[: len(rolled)][whole]])
        yield np.concatenate(rows), np.concatenate(of)


def sample(docs: DataFrame, sizes: dict[str, int], most: int = SAMPLE) -> DataFrame:
    """About `most` rows of each language by a hash of id and text: shares are set from exact counts, so it is the same
    sample however the rows are dealt out."""
    if not sizes:
        return docs.limit(0)
    share = F.create_map(*[F.lit(x) for name, n in sizes.items() for x in (name, min(1.0, most / n))])
    return docs.where(F.pmod(F.xxhash64(F.lit(17), "id", "text"), F.lit(1 << 30)) < F.element_at(share, F.col("lang")) * (1 << 30))


def train(labelled: DataFrame, most: int = SAMPLE) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(languages in order, log-probability matrix float32, log priors) of (id, text, lang).

    Priors are the languages' shares of all labelled texts; n-gram counts of the sample are smoothed by one half. Counts
    are summed by (lang, row): at most 2^BITS rows for each of at most MOST_LANGUAGES languages come to the driver.
    """
    sizes = {r["lang"]: r["n"] for r in labelled.groupBy("lang").agg(F.count("*").alias("n")).orderBy("lang").limit(MOST_LANGUAGES + 1).collect()}
    if len(sizes) > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches, "text", 1 << 20):
            langs = batch.column("lang").to_pylist()
            names = sorted(set(langs))
            number = np.array([names.index(x) for x in langs])
            counts = np.zeros(len(names) << BITS, np.int64)
            for rows, owner in ngrams([x.lower() for x in batch.column("text").to_pylist()]):
                counts += np.bincount(number[owner].astype(np.int64) << BITS | rows, minlength=len(counts))
            some = np.flatnonzero(counts)
            yield pa.RecordBatch.from_arrays([pa.array(np.array(names)[some >> BITS].tolist(), pa.string()), pa.array((some & ((1 << BITS) - 1)).astype(np.int32)), pa.array(counts[some])], ["lang", "row", "n"])

    sums = sample(labelled, sizes, most).mapInArrow(kernel, "lang string, row int, n long").groupBy("lang", "row").agg(F.sum("n").alias("n")).toArrow()
    names = list(sizes)
    counts = np.full((1 << BITS, len(names)), 0.5)
    number = {x: k for k, x in enumerate(names)}
    counts[sums.column("row").to_numpy(), [number[x] for x in sums.column("lang").to_pylist()]] += sums.column("n").to_numpy()
    shares = np.array(list(sizes.values()), float)
    return names, (np.log(counts) - np.log(counts.sum(0))).astype(np.float32), np.log(shares / shares.sum())


def predict(docs: DataFrame, model: tuple[list[str], np.ndarray, np.ndarray]) -> DataFrame:
    """docs (with a column text) plus lang_pred and score, the posterior of the predicted language (0 to 1); columns of
    these names are replaced.

    Null texts and texts without a letter are `und` with score 0, and so is everything if no language was learned.
    Ties go to the first language in order.
    """
    docs = docs.drop("lang_pred", "score")
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, matrix, priors = shared.value
        for batch in sliced(batches, "text", 1 << 20):
            texts = [x.lower() if x else "" for x in batch.column("text").to_pylist()]
            lettered = np.array([bool(LETTER.search(x)) for x in texts]) & bool(names)
            best, score = np.zeros(len(texts), np.int64), np.zeros(len(texts))
            if lettered.any():
                sums = np.tile(priors, (len(texts), 1))
                for rows, owner in ngrams(texts):
                    for k in range(len(names)):
                        sums[:, k] += np.bincount(owner, matrix[:, k][rows], len(texts))
                best = sums.argmax(1)
                score = 1 / np.exp(sums - sums.max(1, keepdims=True)).sum(1)
            pred = [names[k] if ok else UNKNOWN for k, ok in zip(best.tolist(), lettered.tolist())]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(pred, pa.string()), pa.array(np.where(lettered, score, 0.0))], [*batch.schema.names, "lang_pred", "score"])

    return docs.mapInArrow(kernel, T.StructType([*docs.schema, T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())]))


def held_out(key: str) -> Column:
    """Whether a document is kept out of training: by crc32 of its id."""
    return F.pmod(F.crc32(F.col(key).cast("string")), F.lit(4)) == 2


def _learnt(own: DataFrame) -> DataFrame:
    """own (id, held_out, text, lang, ...) without lang, with lang_pred and score; learns from its labelled rows that
    aren't held out."""
    model = train(own.where("not held_out and lang is not null and text is not null").select("id", "text", "lang"))
    return predict(own.drop("lang"), model)


def _own(key: str, text: str, lang: str) -> list[Column]:
    return [F.col(key).alias("id"), F.coalesce(held_out(key), F.lit(False)).alias("held_out"), F.col(text).alias("text"), F.col(lang).alias("lang")]


def identify(docs: DataFrame, key: str = "doc_id", text: str = "text", lang: str = "lang") -> DataFrame:
    """(doc_id, held_out, lang_pred, score) of each row; learns only from labelled rows that aren't held out.

    A row without a doc_id isn't held out. Other columns aren't read.
    """
    return _learnt(docs.select(*_own(key, text, lang))).select(F.col("id").alias(key), "held_out", "lang_pred", "score")


def confident(docs: DataFrame, least: float, key: str = "doc_id", text: str = "text", lang: str = "lang") -> DataFrame:
    """The rows of docs, with all their columns, whose text has a letter and a language with a posterior of `least`."""
    others = F.struct(*[c for c in docs.columns if c != text]).alias("row")
    told = _learnt(docs.select(*_own(key, text, lang), others)).where((F.col("lang_pred") != UNKNOWN) & (F.col("score") >= least))
    return told.select([F.col("text").alias(c) if c == text else F.col("row").getField(c).alias(c) for c in docs.columns])


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents."""
    return identify(spark.read.parquet(f"{sf_dir}/documents.parquet"))
