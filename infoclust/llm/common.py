"""What the corpus operators share: scratch tables, Arrow text buffers, cached chunk encoding, components."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

# Tasks are the parallel unit; a thread pool in each Python worker would only take memory.
os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")


def vocabulary(name: str) -> str:
    """Path of a public vocabulary file; every operator that needs one takes another path as its parameter `model`."""
    from infoclust import _tokenizer_assets

    return _tokenizer_assets.path(name)


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# --- scratch tables -------------------------------------------------------------------------------------------


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share (spark.checkpoint.dir); a temporary one only where none is set and all is one process."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="infoclust-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def written(df: DataFrame, name: str) -> DataFrame:
    """Cut lineage: write df as Parquet into the shared folder and read it back."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    back = spark.read.schema(df.schema).parquet(path)
    back._scratch_path = path
    return back


def dropped(*tables: DataFrame) -> None:
    """Delete the files of tables made by written(), which nothing may read any more."""
    for df in tables:
        spark, path = df.sparkSession, df._scratch_path
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


#: A key that holds more than this share of the rows is hot, so there are at most 1 / HOT_SHARE hot keys in any data.
HOT_SHARE = 1 / 5000


def joined(rows: DataFrame, side: DataFrame, keys: list[str], count: str = "c") -> DataFrame:
    """Inner join of rows with side, which has one row a key and, in `count`, how many rows hold the key at most.

    side's rows of hot keys go to every executor (at most 1 / HOT_SHARE of them), so that the rows of a hot key stay where
    they are; all others meet by a shuffle. Both inputs are read twice and should be written tables.
    """
    total, top = side.agg(F.sum(count), F.max(count)).first()
    hot = F.col(count) > (total or 0) * HOT_SHARE
    if not total or top <= total * HOT_SHARE:
        return rows.join(side, keys)
    few = F.broadcast(side.where(hot))
    return rows.join(few, keys).unionByName(rows.join(F.broadcast(side.where(hot).select(keys)), keys, "left_anti").join(side.where(~hot), keys))


# --- Arrow text -----------------------------------------------------------------------------------------------


def utf8(column) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts one after another, and their n + 1 offsets; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1] if offsets else np.zeros(1, np.int64)
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    data = np.frombuffer(data, np.uint8)[offsets[0] : offsets[-1]] if data is not None and data.size else np.zeros(0, np.uint8)
    return data, offsets - offsets[0]


def sliced(batches: Iterator[pa.RecordBatch], column: str, most: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of at most `most` bytes of text (or one text), so that kernels need bounded memory."""
    for batch in batches:
        if not batch.num_rows:
            continue
        sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
        ends = np.cumsum(sizes)
        begin = 0
        while begin < len(sizes):
            base = ends[begin - 1] if begin else 0
            end = max(begin + 1, int(np.searchsorted(ends, base + most, "right")))
            yield batch.slice(begin, end - begin)
            begin = end


def ragged(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Indices starts[i] .. starts[i] + lengths[i] - 1, one run after another."""
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    ends = np.cumsum(lengths)
    return np.repeat(starts - (ends - lengths), lengths) + np.arange(total)


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijective mix of 64-bit words (xor-shift-multiply rounds), so that all bits depend on all bits."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


# --- chunk encoding -------------------------------------------------------------------------------------------

SAFE_SPACE = re.compile(r"(?<=[^\s\u180e]) (?=[^\s\u180e])")
#: White space other than single spaces and line ends, or at the ends of a text, or side by side (for RE2).
ODD_SPACE = r"[\t\r\v\f\x1c-\x1f\x{85}\x{a0}\x{1680}\x{180e}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}\x02]|  |\n | \n|\n\n\n|\n\n\z|\A[ \n]| \z"
INNER = re.compile(r"(?<=[^\W_])(?=[.,;:!?\n])|(?<=[.,;:!?])(?=\n)|(?<=[.,;:!?]\n)(?=[^\W_])|(?<=[^\W_]\n)(?=[^\W_])")


def chunks(text: str) -> list[str]:
    """Cut before every space that stands between two non-spaces.

    A byte-level BPE whose pre-tokenizer attaches one leading space to a word never has a token across such a place,
    so the ids of a text are the ids of its chunks, one after another.
    """
    parts = SAFE_SPACE.split(text)
    return [parts[0], *[" " + x for x in parts[1:]]]


def pieces(chunk: str) -> list[str]:
    """Cut a chunk further where letters, punctuation and single line ends meet; no token crosses these places either."""
    return [chunk] if chunk[1:].isalpha() else INNER.split(chunk)


class ChunkEncoder:
    """Ids of texts by way of their distinct chunks; each distinct chunk is encoded once while it is in the cache.

    encode_new(list of chunks) returns (ids of all, one after another; number of ids of each). The cache is emptied
    beyond `limit` chunks, so memory is bounded whatever the corpus holds.
    """

    def __init__(self, encode_new: Callable, limit: int = 800_000, odd: str = ODD_SPACE, split: Callable[[str], list[str]] = chunks):
        self.encode_new, self.limit, self.odd, self.split = encode_new, limit, odd, split
        self.clear()

    def clear(self) -> None:
        self.known: dict[str, int] = {}
        self.ids = np.zeros(1 << 16, np.uint32)
        self.ends = np.zeros(1 << 14, np.int64)  # ends[k]: end of chunk k - 1 in ids

    def grow(self, new: list[str]) -> None:
        flat, lengths = self.encode_new(new)
        n, base = len(self.known), self.ends[len(self.known)]
        ends = base + np.cumsum(lengths)
        while n + len(new) + 1 > len(self.ends):
            self.ends = np.concatenate([self.ends, np.zeros_like(self.ends)])
        need = int(ends[-1])
        if need > len(self.ids):
            self.ids = np.concatenate([self.ids, np.zeros(max(need, len(self.ids)), np.uint32)])
        self.ids[base:need] = flat
        self.ends[n + 1 : n + 1 + len(new)] = ends
        self.known.update(zip(new, range(n, n + len(new))))

    def rows_of(self, some: list[str]) -> np.ndarray:
        """Number of each chunk in the cache, after encoding those that aren't there."""
        if len(self.known) > self.limit:
            self.clear()
        known = self.known
        if new := [x for x in dict.fromkeys(some) if x not in known]:
            self.grow(new)
        return np.fromiter(map(known.__getitem__, some), np.int64, len(some))

    def rows(self, column) -> tuple[np.ndarray, np.ndarray]:
        """The chunk number of each chunk of each text of an Arrow column, and the n + 1 offsets of the texts in them.

        Texts with plain spacing are cut and reduced to distinct words by Arrow, single line ends apart (\\x02 marks what
        follows one); those that match `odd` go through split().
        """
        column = pc.fill_null(column.cast(pa.large_string()), "")
        odd = pc.match_substring_regex(column, self.odd).to_numpy(zero_copy_only=False)
        full = pc.greater(pc.binary_length(column), 0).to_numpy(zero_copy_only=False)
        lists = pc.split_pattern(pc.replace_substring(pc.if_else(pa.array(odd), "", column), "\n", " \n \x02"), " ")
        offsets = np.asarray(lists.offsets, np.int64)
        words = lists.values.dictionary_encode()
        codes = words.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        some = [" " + x if x[:1] not in ("\n", "\x02") else x.removeprefix("\x02") for x in words.dictionary.to_pylist()]
        plain = np.flatnonzero(full & ~odd)
        first = lists.values.take(pa.array(offsets[plain])).to_pylist()
        codes[offsets[plain]] = len(some) + np.arange(len(plain))
        some += first
        starts, lengths = offsets[:-1].copy(), np.where(full, np.diff(offsets), 0)
        for k in np.flatnonzero(odd):
            own = self.split(column[int(k)].as_py())
            starts[k], lengths[k] = len(codes), len(own)
            codes = np.concatenate([codes, len(some) + np.arange(len(own))])
            some += own
        used = np.zeros(len(some), bool)
        at = codes[ragged(starts, lengths)]
        used[at] = True
        rows = np.zeros(len(some), np.int64)
        rows[used] = self.rows_of([x for x, u in zip(some, used.tolist()) if u])
        return rows[at], np.concatenate([[0], np.cumsum(lengths)])

    def counts(self, column) -> np.ndarray:
        """Number of ids of each text."""
        rows, bounds = self.rows(column)
        sums = np.concatenate([[0], np.cumsum(np.diff(self.ends)[rows])])
        return sums[bounds[1:]] - sums[bounds[:-1]]

    def taken(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the given chunks one after another, and their n + 1 offsets."""
        lengths = self.ends[rows + 1] - self.ends[rows]
        return self.ids[ragged(self.ends[rows], lengths)], np.concatenate([[0], np.cumsum(lengths)])

    def encode(self, column) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one after another, and their n + 1 offsets."""
        rows, bounds = self.rows(column)
        ids, ends = self.taken(rows)
        return ids, ends[bounds]


# --- connected components -------------------------------------------------------------------------------------


def components(links: DataFrame, a: str = "a", b: str = "b", most: int = 40) -> DataFrame:
    """(id, component) of every id in links (a, b): component is the least id reachable; alternating large and small star.

    Each star takes the least neighbour by a grouped minimum (combined before the shuffle) and joins it back; the minimum of
    a node with very many neighbours is broadcast, so that no node's neighbours are gathered in one task. Every round is
    written to the shared folder. Self-links name isolated ids and come back as their own component.
    """
    edges = written(links.select(F.greatest(a, b).alias("u"), F.least(a, b).alias("v")).distinct(), "links")
    nodes = edges.select("u").union(edges.select("v")).distinct().withColumnRenamed("u", "id")
    first, edges = edges, written(edges.where("u <> v"), "stars")
    before = None
    for _ in range(most):
        # Large star: larger neighbours of x move to the least of x and its neighbours.
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = written(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"), F.count("*").alias("c")), "least")
        large = joined(edges.select(F.col("v").alias("u"), F.col("u").alias("w")), least, ["u"]).select(F.col("w").alias("u"), F.col("m").alias("v")).distinct()
        large = written(large, "large")
        # Small star: x and its smaller neighbours move to the least of them.
        low = written(large.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("c")), "low")
        small = joined(large, low, ["u"]).select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        now = written(small, "stars")
        state = tuple(now.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        dropped(least, large, low, edges)
        edges = now
        if state == before:
            break
        before = state
    else:
        raise RuntimeError(f"components did not settle in {most} rounds")
    found = written(nodes.join(edges.select(F.col("u").alias("id"), F.col("v").alias("m")), "id", "left").select("id", F.coalesce("m", "id").alias("component")), "components")
    dropped(first, edges)
    return found
