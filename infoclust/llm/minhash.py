"""Near duplicates by MinHash: universal hash minima, banding, signature verification, exact verification, stars.

1. One scan gives each text its shingle set, BANDS x ROWS minima and band keys. Equal sets become one class, named by a
   64-bit sum over the set; from here on only classes are compared.
2. Classes with an equal band form a bucket. Every member is compared with the bucket's least class only, its pivot:
   candidates grow with the number of members, whatever a bucket's size, and a pivot's candidates are dealt out in pieces
   of about PIECE, each with its own copy of the pivot. Signatures, then whole sets, decide; links give components.
3. Buckets of three or more that still hold several components are finished exactly: every member outside the bucket's
   largest component meets every member, in blocks of about BLOCK by BLOCK classes or BYTES of sets. In a block signatures
   tell which members may have a partner in another component; only these bring their sets, and a block returns a spanning
   set of links and never its pairs. So no link between components that share a bucket is lost, and no task gathers an
   unbounded bucket.

A pair at the threshold shares no band with probability (1 - s^ROWS)^BANDS: 2e-8 at .85, 3e-6 at .8. Shingles and sets go
by 64-bit hashes.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import components, dropped, joined, mixed, sliced, written
from .shingles import sets

BANDS, ROWS, BLOCK, PIECE, BYTES = 24, 4, 256, 64, 16 << 20
_RNG = np.random.default_rng(977)
A = _RNG.integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
B = _RNG.integers(0, 1 << 63, BANDS * ROWS, dtype=np.uint64)
#: At most so many classes are broadcast to fetch their sets; beyond, sets are shuffled to them.
BROADCAST_IDS = 2_000_000


def minima(own: np.ndarray) -> np.ndarray:
    """The least value of each hash function over a set, 64 bits each."""
    least = np.full(len(A), np.iinfo(np.uint64).max, np.uint64)
    for begin in range(0, len(own), 512):
        np.minimum(least, (A[:, None] * own[None, begin : begin + 512] + B[:, None]).min(1), out=least)
    return least


SIGNED = "id long, h long, n int, x long, y long, bands array<long>, sig binary, members binary"


def signatures(docs: DataFrame, k: int) -> DataFrame:
    """SIGNED rows of (id, h, text): x and y name the set, sig has 16 bits of each minimum, members the sorted set."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shift = mixed(np.arange(BANDS, dtype=np.uint64) + np.uint64(1))
        for batch in sliced(batches, "text", 512 << 10):
            own = sets(batch.column("text"), k)
            n = np.fromiter(map(len, own), np.int32, len(own))
            x = np.array([mixed(x).sum() if len(x) else 0 for x in own], np.uint64).view(np.int64)
            y = np.array([mixed(x ^ np.uint64(0x5851F42D4C957F2D)).sum() if len(x) else 0 for x in own], np.uint64).view(np.int64)
            least = np.stack([minima(x) if len(x) else np.zeros(len(A), np.uint64) for x in own])
            bands = np.broadcast_to(shift, (len(own), BANDS)).copy()
            for r in range(ROWS):
                bands = mixed(bands + least[:, r::ROWS])
            bands = bands.view(np.int64)
            low = (least >> np.uint64(40)).astype("<u2")
            yield pa.RecordBatch.from_arrays(
                [batch.column("id"), batch.column("h"), pa.array(n), pa.array(x), pa.array(y), pa.ListArray.from_arrays(pa.array(np.arange(0, bands.size + 1, BANDS, dtype=np.int32)), pa.array(bands.ravel())), pa.array([x.tobytes() for x in low], pa.binary()), pa.array([x.astype("<u8").tobytes() for x in own], pa.binary())],
                [c.split()[0] for c in SIGNED.split(", ")],
            )

    return docs.mapInArrow(kernel, SIGNED)


def least_agreement(percent: int) -> float:
    """The share of equal minima, five standard deviations below the threshold, that a pair must show to go on."""
    s = percent / 100
    return s - 5 * (s * (1 - s) / len(A)) ** 0.5


def agree(percent: int) -> Callable[[bytes, bytes], bool]:
    least = least_agreement(percent)
    return lambda p, q: float((np.frombuffer(p, "<u2") == np.frombuffer(q, "<u2")).mean()) >= least


def similar(percent: int) -> Callable[[bytes, bytes], bool]:
    def test(p: bytes, q: bytes) -> bool:
        small, large = sorted((np.frombuffer(p, "<u8"), np.frombuffer(q, "<u8")), key=len)
        if not len(small) or 100 * len(small) < percent * len(large):
            return False
        both = int((large[np.minimum(np.searchsorted(large, small), len(large) - 1)] == small).sum())
        return 100 * both >= percent * (len(small) + len(large) - both)

    return test


def held_against(pairs: DataFrame, payload: DataFrame, test: Callable[[bytes, bytes], bool]) -> DataFrame:
    """Those of pairs (a, b, piece) whose payloads (x, p) pass the test; each piece of a pivot b has its payload once.
    Up to BROADCAST_IDS pairs go to the payloads, which then move once, to their pieces."""
    few = F.broadcast if pairs.count() <= BROADCAST_IDS else lambda rows: rows
    pivots = payload.withColumnRenamed("x", "b").join(few(pairs.select("b", "piece").distinct()), "b").select("b", "piece", F.col("b").alias("a"), F.lit(0).alias("o"), "p")
    rows = payload.withColumnRenamed("x", "a").join(few(pairs), "a").select("b", "piece", "a", F.lit(1).alias("o"), "p").unionByName(pivots)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pivot = b""
        for batch in sliced(batches, "p", 1 << 20):
            good = []
            for o, p in zip(batch.column("o").to_pylist(), batch.column("p").to_pylist()):
                if o == 0:
                    pivot = p
                good.append(o == 1 and test(pivot, p))
            yield batch.select(["a", "b", "piece"]).filter(pa.array(good, pa.bool_()))

    return rows.repartition("b", "piece").sortWithinPartitions("b", "piece", "o").mapInArrow(kernel, "a long, b long, piece int")


def blocks_of(rows: DataFrame, columns: list[str], act: Callable[[dict], list[tuple]], schema: str) -> DataFrame:
    """act on the rows of each block (band, i, j): a dict of lists by column in, tuples out."""
    kinds = [pa.int64() if x.split()[1] == "long" else pa.int32() if x.split()[1] == "int" else pa.bool_() for x in schema.split(", ")]
    names = [x.split()[0] for x in schema.split(", ")]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held = None, {}

        def done() -> pa.RecordBatch:
            found = act(key, {c: [r[k] for r in held.values()] for k, c in enumerate(columns)}) if len(held) > 1 else []
            return pa.RecordBatch.from_arrays([pa.array([x[k] for x in found], t) for k, t in enumerate(kinds)], names)

        for batch in sliced(batches, columns[-1], 1 << 20):
            for band, i, j, *row in zip(*(batch.column(x).to_pylist() for x in ("band", "i", "j", *columns))):
                if (band, i, j) != key:
                    if held:
                        yield done()
                    key, held = (band, i, j), {}
                if row[0] not in held or row[2]:  # a class that stands on both sides counts as one of the rest
                    held[row[0]] = row
        if held:
            yield done()

    return rows.repartition("band", "i", "j").sortWithinPartitions("band", "i", "j").mapInArrow(kernel, schema)


def hopeful(rows: DataFrame, percent: int) -> DataFrame:
    """(band, i, j, x, comp, rest) of those of a block whose signature agrees with one of the rest, in another component."""
    least = least_agreement(percent)

    def act(key: tuple, block: dict) -> list[tuple]:
        sig = np.frombuffer(b"".join(block["sig"]), "<u2").reshape(-1, len(A))
        comp, rest = np.array(block["comp"]), np.array(block["rest"])
        named = np.zeros(len(sig), bool)
        for r in np.flatnonzero(rest):
            met = ((sig == sig[r]).mean(1) >= least) & (comp != comp[r])
            named |= met
            named[r] |= met.any()
        return [(*key, block["x"][q], block["comp"][q], block["rest"][q]) for q in np.flatnonzero(named)]

    return blocks_of(rows, ["x", "comp", "rest", "sig"], act, "band long, i int, j int, x long, comp long, rest boolean")


def spanning(rows: DataFrame, percent: int) -> DataFrame:
    """Links (a, b) that join components within blocks: rows (band, i, j, x, comp, rest, p) with whole sets."""

    def act(key: tuple, block: dict) -> list[tuple]:
        ids, own = block["x"], [np.frombuffer(p, "<u8") for p in block["p"]]
        sizes = np.fromiter(map(len, own), np.int64, len(own))
        flat, codes = np.unique(np.concatenate(own), return_inverse=True)
        starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
        comps = np.array(block["comp"])
        mark = np.zeros(len(flat), bool)
        links = []
        for r in np.flatnonzero(np.array(block["rest"])):
            mine = codes[starts[r] : starts[r] + sizes[r]]
            mark[mine] = True
            both = np.add.reduceat(mark[codes], starts, dtype=np.int64)
            mark[mine] = False
            good = np.flatnonzero((100 * both >= percent * (sizes + sizes[r] - both)) & (comps != comps[r]))
            _, first = np.unique(comps[good], return_index=True)
            links += [(ids[r], ids[x]) for x in good[first]]
            for x in good[first]:  # one component from now on
                comps[comps == comps[x]] = comps[r]
        return links

    return blocks_of(rows, ["x", "comp", "rest", "p"], act, "a long, b long")


def members_of(table: DataFrame, classes: DataFrame, wanted: DataFrame) -> DataFrame:
    """(x, p): the whole set of each wanted class (x), one row each, written."""
    needed = classes.select("x", "row").join(sized(wanted), "x", "left_semi")
    return written(table.select("x", "row", F.col("members").alias("p")).join(sized(needed), ["x", "row"]).select("x", "p"), "members")


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_shingles, component_id, kept), a row for each row of docs.

    Links join texts with 100 * intersection >= percent * union of their sets of distinct k-word shingles; component_id
    is the least doc_id reachable. Texts that are null or without words have an empty set and are alone. Repeated rows
    get a row each. Rows that share a doc_id but not the text are judged each by its own text. Other columns aren't
    read. A document whose key is null is alone, with a null component, and kept.
    """
    return _told(docs.select(F.col(key).cast("long").alias("id"), F.col(text).cast("string").alias("text")), k, percent).drop("h").withColumnRenamed("id", key)


def _told(docs: DataFrame, k: int, percent: int) -> DataFrame:
    """(id, h, n_shingles, component_id, kept) of (id, text); h is a hash of the text, null for null."""
    # Rows are numbered as they are written: a number names one row, also where rows repeat, so sets needn't be shuffled to drop copies.
    table = written(signatures(docs.select("id", hashed(F.col("text")).alias("h"), "text"), k).withColumn("row", F.monotonically_increasing_id()), "signatures")
    own = written(table.select("id", "h", F.col("n").cast("long").alias("n_shingles"), "x", "y"), "own")
    # The row with the least id of each class, combined before the shuffle.
    classes = table.where("n > 0 and id is not null").groupBy("x", "y").agg(F.count("*").alias("c"), F.min(F.struct("id", "row", "n", "sig", "bands")).alias("r"))
    classes = written(classes.select("x", "y", "c", F.col("r.id").alias("rep"), "r.row", "r.n", "r.sig", "r.bands"), "classes")
    sig = classes.select("x", F.col("sig").alias("p"))
    bands = written(classes.select("x", F.explode("bands").alias("band")), "bands")
    buckets = written(bands.groupBy("band").agg(F.min("x").alias("pivot"), F.count("*").alias("c")).where("c > 1"), "buckets")
    crowd = written(joined(bands, buckets, ["band"]), "crowd")
    dropped(bands, buckets)
    pairs = crowd.where("x <> pivot").groupBy(F.col("x").alias("a"), F.col("pivot").alias("b")).agg(F.max("c").alias("c"))
    pairs = written(pairs.select("a", "b", F.pmod(F.xxhash64("a"), F.ceil(F.col("c") / PIECE)).cast("int").alias("piece")), "pairs")
    candidates = written(held_against(pairs, sig, agree(percent)), "candidates")
    dropped(pairs)
    whole = members_of(table, classes, candidates.select(F.explode(F.array("a", "b")).alias("x")).distinct())
    links = written(held_against(candidates, whole, similar(percent)).select("a", "b"), "links")
    dropped(whole, candidates)
    first = components(links)
    # Buckets that still hold several components.
    several = crowd.where("c > 2").select("band", "x").join(first.withColumnRenamed("id", "x"), "x", "left").select("band", "x", F.coalesce("component", "x").alias("comp"))
    several = written(several.join(classes.select("x", "n"), "x"), "several")
    dropped(crowd, first)
    counted = several.groupBy("band", "comp").agg(F.count("*").alias("c"), F.sum("n").alias("n")).groupBy("band").agg(F.sum("c").alias("c"), F.sum("n").alias("n"), F.count("*").alias("comps"), F.max(F.struct("c", "comp", "n")).alias("top"))
    parts = lambda c, n: F.greatest(F.ceil(c / BLOCK), F.ceil(8 * n / BYTES)).cast("int")
    blocks = counted.where("comps > 1").select("band", "c", F.col("top.comp").alias("top"), parts(F.col("c"), F.col("n")).alias("na"), parts(F.col("c") - F.col("top.c"), F.col("n") - F.col("top.n")).alias("nr"))
    blocks = written(blocks, "blocks")
    open_ = written(joined(several, blocks, ["band"]).select("band", "x", "comp", "na", "nr", (F.col("comp") != F.col("top")).alias("rest")).join(sig, "x"), "open")
    dropped(several, blocks)
    place = lambda n: F.pmod(F.xxhash64("x"), n).cast("int")
    upto = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    one = (F.col("na") == 1) & (F.col("nr") == 1)
    kept = ["x", "comp", "rest", F.col("p").alias("sig")]
    in_all = open_.select("band", place(F.col("na")).alias("i"), upto("nr").alias("j"), "x", "comp", (F.col("rest") & one).alias("rest"), F.col("p").alias("sig"))
    in_rest = open_.where(F.col("rest") & ~one).select("band", upto("na").alias("i"), place(F.col("nr")).alias("j"), *kept)
    some = written(hopeful(in_all.unionByName(in_rest), percent), "hopeful")
    whole = members_of(table, classes, some.select("x").distinct())
    more = written(spanning(whole.join(sized(some), "x"), percent), "spanning")
    final = components(links.unionByName(more))
    dropped(table, open_, some, whole, more, links)
    # Components go by class so far; the least id of any class in one names it.
    named = classes.select("x", "y", "c", "rep").join(final.withColumnRenamed("id", "x"), "x", "left").select("x", "y", "c", "rep", F.coalesce("component", "x").alias("component"))
    named = written(named, "named")
    least = written(named.groupBy("component").agg(F.min("rep").alias("least"), F.count("*").alias("n")), "least")
    named = written(joined(named, least, ["component"], "n").select("x", "y", "c", "least"), "told")
    full = F.col("id").isNotNull() & (F.col("n_shingles") > 0)
    met = joined(own.where(full), named, ["x", "y"]).select("id", "h", "n_shingles", F.col("least").alias("component_id"), (F.col("id") == F.col("least")).alias("kept"))
    alone = own.where("id is null or n_shingles = 0").select("id", "h", "n_shingles", F.col("id").alias("component_id"), F.lit(True).alias("kept"))
    return met.unionByName(alone)


def hashed(text: Column) -> Column:
    """A hash of the text; 0 for null."""
    return F.when(text.isNull(), F.lit(0).cast("long")).otherwise(F.xxhash64(text))


def deduplicated(docs: DataFrame, k: int = 5, percent: int = 80, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows of docs but those whose text has a near duplicate, or a chain of them, to a lesser doc_id.

    Of rows equal in doc_id and text one stays. Rows without words stay, and so do all rows without a doc_id. Rows that
    share a doc_id are judged each by its own text.
    """
    told = written(_told(docs.select(F.col(key).cast("long").alias("id"), F.col(text).cast("string").alias("text")), k, percent), "told")
    at = ["id", "h"]
    gone = told.where("not kept").select(at).distinct()
    rows = docs.select(F.struct("*").alias("row"), F.col(key).cast("long").alias("id"), hashed(F.col(text).cast("string")).alias("h"))
    rows = rows.join(sized(gone), at, "left_anti")
    twice = written(told.where("id is not null and kept").groupBy(at).agg(F.count("*").alias("c")).where("c > 1").select(at), "twice")
    if twice.isEmpty():
        return rows.select("row.*")
    once = rows.join(sized(twice), at, "left_semi").dropDuplicates(at)
    return rows.join(sized(twice), at, "left_anti").select("row.*").unionByName(once.select("row.*"))


def sized(few: DataFrame) -> DataFrame:
    """few for a broadcast if it has at most BROADCAST_IDS rows."""
    return F.broadcast(few) if few.count() <= BROADCAST_IDS else few


def op6_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents: three-word shingles, links at .85."""
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet"), k=3, percent=85)


OP6_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents
), s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) >= 3 THEN [ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] FOR i IN range(1, len(ws) - 1)] ELSE [array_to_string(ws, ' ')] END) AS sh
  FROM w WHERE len(ws) > 0
), n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), p AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id <> b.doc_id GROUP BY ALL
), l AS (
  SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 85 * (x.n + y.n - c)
), r AS (
  SELECT doc_id, doc_id AS m FROM documents UNION SELECT l.b, r.m FROM r JOIN l ON l.a = r.doc_id
), c AS (SELECT doc_id, min(m) AS component_id FROM r GROUP BY doc_id)
SELECT c.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, component_id, c.doc_id = component_id AS kept FROM c LEFT JOIN n ON n.doc_id = c.doc_id
"""
