"""Token ids as binary shards with a minimal perfect hash index from document key to place.

File format: a Parquet dataset with one row per shard; ``payload`` holds the raw little-endian ids of its documents in
key order (16 bits each if the vocabulary allows, else 32), ``ends`` the 64-bit end of each document in ids, ``seeds``,
``slots`` and ``prints`` the index. Shards are written by Spark's committer, so a lost executor repeats only its shards.

A key is found in constant time: bucket -> seed -> slot -> stored fingerprint -> ordinal. Documents with equal keys are
one run in key order; the index names the first and its number of rows. Null keys come first and aren't indexed.
"""

from __future__ import annotations

import json
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import ChunkEncoder, mixed, pieces, shared_dir, sliced, vocabulary

SHARD = "part int, seq int, first long, last long, n_docs long, n_null long, n_tokens long, width int, keys binary, ends binary, payload binary, keys_n long, seeds binary, slots binary, prints binary"
#: Places of so many shards at most travel to every executor (24 bytes each); beyond, payloads are shuffled to them.
BROADCAST_SHARDS = 1_000_000
_ENCODERS: dict[str, ChunkEncoder] = {}


def splits_at_spaces(path: str) -> bool:
    """Whether the vocabulary is a byte-level BPE that splits texts by the usual pattern and changes nothing before."""
    with open(path, encoding="utf-8") as f:
        told = json.load(f)
    before = told.get("pre_tokenizer") or {}
    return told["model"].get("type", "BPE") == "BPE" and told.get("normalizer") is None and before.get("type") == "ByteLevel" and not before.get("add_prefix_space") and before.get("use_regex", True)


def _flat(ids: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    return np.concatenate(ids) if ids else np.zeros(0, np.uint32), np.fromiter(map(len, ids), np.int64, len(ids))


def encoder(path: str) -> ChunkEncoder:
    """One cached encoder for each vocabulary file and Python worker: chunks by way of their pieces.

    Texts are cut only for vocabularies of which splits_at_spaces() holds; others encode whole texts.

    Pieces that start with one space, or hold letters only, are encoded many at a time in one string (the latter with
    line ends between them, which are tokens of their own there) and cut apart again by the bytes of their tokens.
    """
    if path not in _ENCODERS:
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(path)
        if not splits_at_spaces(path):  # whole texts, one by one
            whole = lambda new: _flat([np.array(x.ids, np.uint32) for x in tokenizer.encode_batch(new, add_special_tokens=False)])
            _ENCODERS[path] = ChunkEncoder(whole, 0, odd=r"(?s)\A", split=lambda text: [text])
            return _ENCODERS[path]
        names = tokenizer.get_vocab(with_added_tokens=True)
        width = np.zeros(max(names.values()) + 1, np.int64)
        for name, i in names.items():
            width[i] = len(name)  # one character of a byte-level token is one byte
        added = [x.content for x in tokenizer.get_added_tokens_decoder().values()]
        alone = re.compile("|".join(map(re.escape, added))) if added else None

        def one_by_one(new: list[str]) -> list[np.ndarray]:
            return [np.array(x.ids, np.uint32) for x in tokenizer.encode_batch_fast(new, add_special_tokens=False)]

        def together(new: list[str], between: str) -> list[np.ndarray]:
            into: list[np.ndarray] = []
            for begin in range(0, len(new), 512):
                some = new[begin : begin + 512]
                joined = between.join(some)
                if "\u180e" in joined or alone and alone.search(joined):
                    into += one_by_one(some)
                    continue
                ids = np.array(tokenizer.encode_batch_fast([joined], add_special_tokens=False)[0].ids, np.uint32)
                sizes = np.fromiter((len(x.encode()) for x in some), np.int64, len(some))
                ends = np.cumsum(sizes + len(between)) - len(between)
                cut = np.searchsorted(np.cumsum(width[ids]), ends) + 1
                begins = [0, *(cut[:-1] + len(between)).tolist()]
                into += [ids[x:y] for x, y in zip(begins, cut.tolist())]
            return into

        def encode_new(new: list[str]):
            kinds = [0 if x.isalpha() else 1 if x[:1] == " " and x[1:2].isalpha() and not x[-1].isspace() else 2 for x in new]
            found: dict[str, np.ndarray] = {}
            for kind, encode in enumerate((lambda some: together(some, "\n"), lambda some: together(some, ""), one_by_one)):
                some = [x for x, k in zip(new, kinds) if k == kind]
                found.update(zip(some, encode(some)))
            ids = [found[x] for x in new]
            return np.concatenate(ids), np.fromiter(map(len, ids), np.int64, len(ids))

        inner = ChunkEncoder(encode_new, 400_000)

        def by_pieces(new: list[str]):
            own = list(map(pieces, new))
            ids, offsets = inner.taken(inner.rows_of([y for x in own for y in x]))
            return ids, np.diff(offsets[np.concatenate([[0], np.cumsum(list(map(len, own)))])])

        _ENCODERS[path] = ChunkEncoder(by_pieces, 1_200_000)
    return _ENCODERS[path]


# --- minimal perfect hash -------------------------------------------------------------------------------------


def _hashed(keys: np.ndarray, seed) -> np.ndarray:
    return mixed(keys.view(np.uint64) + np.uint64(0x9E3779B97F4A7C15) * (np.atleast_1d(seed).astype(np.uint64) + np.uint64(1)))


def mph_build(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(seed of each bucket, slot -> position in keys) for distinct int64 keys: buckets placed from large to small.

    A bucket tries seeds until its keys fall into free slots; there are as many slots as keys.
    """
    n = len(keys)
    seeds, slots = np.zeros(max(1, (n + 3) // 4), np.uint32), np.full(n, -1, np.int32)
    if not n:
        return seeds[:0], slots
    bucket = (_hashed(keys, 0) % np.uint64(len(seeds))).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    sizes = np.bincount(bucket, minlength=len(seeds))
    starts = np.concatenate([[0], np.cumsum(sizes)])
    free = np.ones(n, bool)
    single = []
    for b in np.argsort(-sizes, kind="stable"):
        if not sizes[b]:
            break
        rows = order[starts[b] : starts[b + 1]]
        if len(rows) == 1:
            single.append((b, rows[0]))
            continue
        seed = 1
        while True:
            tries = np.arange(seed, seed + 64)
            at = (_hashed(np.broadcast_to(keys[rows], (64, len(rows))).copy(), tries[:, None]) % np.uint64(n)).astype(np.int64)
            good = free[at].all(1)
            if len(rows) > 1:
                ordered = np.sort(at, 1)
                good &= (ordered[:, 1:] != ordered[:, :-1]).all(1)
            if good.any():
                k = int(good.argmax())
                seeds[b], slots[at[k]] = seed + k, rows
                free[at[k]] = False
                break
            seed += 64
    # A lone key takes any free slot; its seed's top bit says that the rest is the slot itself.
    if single:
        left = np.flatnonzero(free)
        for (b, row), slot in zip(single, left):
            seeds[b], slots[slot] = np.uint32(1 << 31) | np.uint32(slot), row
    return seeds, slots


def mph_find(keys: np.ndarray, seeds: np.ndarray, n: int) -> np.ndarray:
    """Slot of each key; a key that was not indexed also gets a slot, and its fingerprint will differ."""
    seed = seeds[(_hashed(keys, 0) % np.uint64(len(seeds))).astype(np.int64)]
    lone = seed >> np.uint32(31) == 1
    return np.where(lone, (seed & np.uint32((1 << 31) - 1)).astype(np.int64), (_hashed(keys, np.where(lone, 0, seed)) % np.uint64(n)).astype(np.int64)) % n


def fingerprints(keys: np.ndarray) -> np.ndarray:
    return (_hashed(keys, 977) >> np.uint64(32)).astype(np.uint32)


# --- writing and reading --------------------------------------------------------------------------------------


def _shard(part: int, seq: int, keys: pa.Array, ids: np.ndarray, ends: np.ndarray, wide: bool) -> dict:
    n_null = keys.null_count
    values = keys.drop_null().to_numpy(zero_copy_only=False).astype(np.int64)
    distinct, at = np.unique(values, return_index=True)
    seeds, slots = mph_build(distinct)
    return {
        "part": part, "seq": seq, "first": int(values[0]) if len(values) else None, "last": int(values[-1]) if len(values) else None,
        "n_docs": len(keys), "n_null": n_null, "n_tokens": len(ids), "width": 4 if wide else 2,
        "keys": values.astype("<i8").tobytes(), "ends": np.ascontiguousarray(ends, "<i8").tobytes(), "payload": ids.astype("<u4" if wide else "<u2").tobytes(), "keys_n": len(distinct),
        "seeds": seeds.astype("<u4").tobytes(), "slots": (at[slots] + n_null).astype("<i4").tobytes(), "prints": fingerprints(distinct[slots]).astype("<u4").tobytes(),
    }


def write_ids(docs: DataFrame, path: str, key: str = "doc_id", text: str = "text", model: str | None = None, end_id: int = 2, shard_bytes: int = 8 << 20, partitions: int | None = None) -> None:
    """Encode whole texts (null: empty), append end_id to each and write shards in ascending key order to `path`.

    One range shuffle of (key, text) puts keys in order; each partition encodes and writes shards of about shard_bytes
    of text. Only these two columns are read, so extra columns don't matter. Equal keys keep text order.
    """
    spark = docs.sparkSession
    model = model or vocabulary("byte_bpe_50k.json")
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    from pyspark import TaskContext

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, encode = TaskContext.get().partitionId(), encoder(model)
        schema = pa.schema([("part", pa.int32()), ("seq", pa.int32()), ("first", pa.int64()), ("last", pa.int64()), ("n_docs", pa.int64()), ("n_null", pa.int64()), ("n_tokens", pa.int64()), ("width", pa.int32()), ("keys", pa.binary()), ("ends", pa.binary()), ("payload", pa.binary()), ("keys_n", pa.int64()), ("seeds", pa.binary()), ("slots", pa.binary()), ("prints", pa.binary())])
        for seq, batch in enumerate(sliced(batches, "text", shard_bytes)):
            flat, offsets = encode.encode(batch.column("text"))
            lengths = np.diff(offsets)
            ends = np.cumsum(lengths + 1)
            ids = np.full(int(ends[-1]), end_id, np.uint32)
            ids[ragged_places(lengths)] = flat
            wide = bool(len(ids)) and int(ids.max()) >= 1 << 16
            yield pa.RecordBatch.from_pylist([_shard(part, seq, batch.column("key"), ids, ends, wide)], schema=schema)

    ordered = docs.select(F.col(key).cast("long").alias("key"), F.col(text).alias("text")).repartitionByRange(n, "key").sortWithinPartitions("key", "text")
    ordered.mapInArrow(kernel, SHARD).write.mode("overwrite").option("compression", "zstd").parquet(path)


def ragged_places(lengths: np.ndarray) -> np.ndarray:
    """Where the ids of documents go when each document gets one more place at its end."""
    return np.arange(int(lengths.sum())) + np.repeat(np.arange(len(lengths)), lengths)


def shard_starts(shards: DataFrame) -> DataFrame:
    """(part, seq, base): ids before each shard; sums within a partition first, then over partitions only."""
    sizes = shards.select("part", "seq", "n_tokens")
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    within = Window.partitionBy("part").orderBy("seq").rowsBetween(Window.unboundedPreceding, -1)
    parts = sizes.groupBy("part").agg(F.sum("n_tokens").alias("n")).select("part", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("above"))
    return sizes.withColumn("inner", F.coalesce(F.sum("n_tokens").over(within), F.lit(0))).join(parts, "part").select("part", "seq", (F.col("above") + F.col("inner")).alias("base"))


def _open(row: dict) -> tuple[np.ndarray, ...]:
    """keys, ends, ids, seeds, slots, prints of a shard."""
    return tuple(np.frombuffer(row[name], kind) for name, kind in (("keys", "<i8"), ("ends", "<i8"), ("payload", f"<u{row['width']}"), ("seeds", "<u4"), ("slots", "<i4"), ("prints", "<u4")))


def probe(row: dict, keys: np.ndarray) -> np.ndarray:
    """Ordinal of each key in the shard, or -1: bucket, seed, slot, fingerprint, ordinal."""
    _, _, _, seeds, slots, prints = _open(row)
    if not len(slots):
        return np.full(len(keys), -1)
    slot = mph_find(keys, seeds, len(slots))
    return np.where(prints[slot] == fingerprints(keys), slots[slot], -1)


def read_digest(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, start, n_tokens, ids_crc32) of every document, read back from the shards.

    The shard's keys are asked in an order of their own (by a mix of their bits): bucket, seed, slot and fingerprint give
    the place of each, and its ids are cut from the payload there; rows of one key follow the row that the index names.
    start counts the ids of all documents before, over all shards.
    """
    shards = spark.read.schema(SHARD).parquet(path)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                keys, ends, ids, *_ = _open(row)
                begins = np.concatenate([[0], ends[:-1]])
                n_null = row["n_null"]
                run = np.arange(len(keys)) - np.searchsorted(keys, keys)  # keys are in order
                order = np.argsort(mixed(keys.view(np.uint64)), kind="stable")
                keys, run = keys[order], run[order]
                at = probe(row, keys)
                if (at < 0).any():
                    raise RuntimeError("a key of the shard is not in its index")
                places = np.concatenate([np.arange(n_null), at + run])
                sums = [zlib.crc32(ids[begins[k] : ends[k]].astype("<u4").tobytes()) for k in places]
                doc_id = pa.array([None] * n_null + keys.tolist(), pa.int64())
                yield pa.RecordBatch.from_arrays([doc_id, pa.array(row["base"] + begins[places]), pa.array((ends - begins)[places]), pa.array(sums, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    starts = shard_starts(shards)
    few = shards.select("part").count() <= BROADCAST_SHARDS
    return shards.join(F.broadcast(starts) if few else starts, ["part", "seq"]).mapInArrow(kernel, "doc_id long, start long, n_tokens long, ids_crc32 long")


def lookup(spark: SparkSession, path: str, keys: DataFrame, key: str = "doc_id") -> DataFrame:
    """(key, ids array<long>) of the given keys; a key that was not written gives no row (but for a 32-bit fingerprint clash inside its range).

    Keys meet the shards whose key range holds them: the ranges are joined per partition of the writer, whose bounds
    are as many as its partitions.
    """
    from bisect import bisect_left

    shards = spark.read.schema(SHARD).parquet(path)
    bounds = sorted((r["last"], r["part"]) for r in shards.groupBy("part").agg(F.max("last").alias("last")).where("last is not null").collect())
    lasts, parts = [x[0] for x in bounds], [x[1] for x in bounds]

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            wanted = [k for k in batch.column(0).to_pylist() if k is not None and lasts and k <= lasts[-1]]
            # A key equal to a part's last may go on in the next part.
            rows = [(k, parts[j]) for k in wanted for j in range(bisect_left(lasts, k), min(len(parts), bisect_left(lasts, k) + 1))]
            yield pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int32())], ["key", "part"])

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                wanted = np.array([row["wanted"]], np.int64)
                at = int(probe(row, wanted)[0])
                keys, ends, ids, *_ = _open(row)
                if at >= 0:
                    k = at
                    while k < row["n_docs"] and (k == at or keys[k - row["n_null"]] == wanted[0]):
                        yield pa.RecordBatch.from_arrays([pa.array(wanted), pa.array([ids[ends[k - 1] if k else 0 : ends[k]].astype(np.int64)], pa.list_(pa.int64()))], ["key", "ids"])
                        k += 1

    placed = keys.select(F.col(key).cast("long").alias("key")).mapInArrow(place, "key long, part int").withColumnRenamed("key", "wanted")
    return shards.join(placed, "part").where("wanted between first and last").mapInArrow(cut, "key long, ids array<long>")


def op10_token_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents written as shards of the byte-level vocabulary, then read back; see write_ids and read_digest."""
    import uuid

    path = f"{shared_dir(spark)}/token-ids-{uuid.uuid4().hex}"
    write_ids(spark.read.parquet(f"{sf_dir}/documents.parquet"), path)
    return read_digest(spark, path)
