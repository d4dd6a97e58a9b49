"""SentencePiece encoding and decoding with a public model, batched in numpy.

Encoding is a Viterbi pass over words: all words of one length advance together, one character a step. The substrings
that end there are looked up by hash among the sorted piece keys, the admissible pieces are scored, the maximum is kept
with its backpointer, and the paths are read off backwards.

The given model is of the pair-merging kind, whose answer isn't the path with the best sum of scores. Its answer has
another local property, which the pass uses: a sequence of pieces is the model's answer exactly if every two neighbours
are, when their text stands alone. So a piece is admissible only if it agrees with the last piece of the prefix before
it, which is tested by unmaking both pieces' merges from the boundary on, for all words at once; each prefix then has one
admissible last piece. Ids equal those of the sentencepiece library. `inference="unigram"` keeps the plain Viterbi rule,
best sum of scores, for models of that kind.

Characters that no piece covers become byte pieces. Normalisation is the model's: a space before the text, spaces as
U+2581, nothing else; decoding drops that space again. A text that holds U+2581 itself decodes to a space there.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import ChunkEncoder, ragged, sliced, utf8, vocabulary

SPACE = "▁"
PRIME = np.uint64(0x9E3779B97F4A7C15)
NEVER = 1 << 40
SLOTS = 1 << 20
#: Longer words are cut where no piece holds the two neighbours; it makes no difference to the result.
SHORT = 24
WORD_START = re.compile("(?<=[^▁])(?=▁)")
TEXT_START = re.compile("(?<=[^ ▁])(?=[ ▁])")


class Pieces:
    """A model's pieces as arrays: sorted keys, ranks of merges, the two halves of each piece, bytes for decoding."""

    def __init__(self, path: str, inference: str = "pairs"):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        n = model.get_piece_size()
        names = [model.id_to_piece(i) for i in range(n)]
        self.inference = inference
        self.score = np.array([model.get_score(i) for i in range(n)])
        self.byte = np.zeros(256, np.uint32)
        plain = []
        text = [b""] * n
        for i, name in enumerate(names):
            if model.is_byte(i):
                self.byte[int(name[3:5], 16)] = i
                text[i] = bytes([int(name[3:5], 16)])
            elif not (model.is_control(i) or model.is_unknown(i)):
                plain.append(i)
                text[i] = name.replace(SPACE, " ").encode()
        self.bytes_at = np.concatenate([[0], np.cumsum(list(map(len, text)))])
        self.bytes = np.frombuffer(b"".join(text), np.uint8)
        self.singles = {names[i] for i in plain if len(names[i]) == 1}
        plain = [i for i in plain if set(names[i]) <= self.singles]
        # Merges in order of score; single characters come before all.
        order = sorted((i for i in plain if len(names[i]) > 1), key=lambda i: (-self.score[i], i))
        self.rank = np.zeros(n, np.int64)
        self.rank[order] = np.arange(1, len(order) + 1)
        self.length = np.array(list(map(len, names)))
        ids = {names[i]: i for i in plain}
        self.left, self.right = np.arange(n), np.arange(n)
        usable = [i for i in plain if len(names[i]) == 1]
        for i in order:
            halves = _last_merge(names[i], ids, self.rank)
            if halves or inference != "pairs":
                usable.append(i)
                self.left[i], self.right[i] = halves or (i, i)
        hashes = _hashes([names[i] for i in range(n)])
        self.hash = hashes
        usable = np.array(usable)
        by = np.argsort(hashes[usable])
        self.keys, self.ids = hashes[usable][by], usable[by]
        every = np.array(plain)
        by = np.argsort(hashes[every])
        self.merge_keys, self.merge_ids = hashes[every][by], every[by]
        self.longest = int(self.length[usable].max())
        self.inner = {names[i][k : k + 2] for i in plain for k in range(len(names[i]) - 1)}
        self.power = np.cumprod(np.concatenate([[np.uint64(1)], np.full(2 * self.longest, PRIME)]))
        # Most substrings are no piece: a slot that no key falls on says so without a search.
        self.taken = np.zeros(SLOTS, bool)
        self.taken[_slots(self.keys)] = True
        # 2 * pair + answer of the last pair of pieces asked for in each slot.
        self.answers = np.full(SLOTS, -1)

    def find(self, h: np.ndarray) -> np.ndarray:
        out = np.full(h.shape, -1)
        some = np.nonzero(self.taken[_slots(h)])
        x = h[some]
        at = np.minimum(np.searchsorted(self.keys, x), len(self.keys) - 1)
        out[some] = np.where(self.keys[at] == x, self.ids[at], -1)
        return out

    def agree(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether pieces a, b stay as they are when their text stands alone. Answers are kept, as pairs come again."""
        pair = a * len(self.rank) + b
        slot = _slots(pair.astype(np.uint64))
        held = self.answers[slot]
        good = (held & 1).astype(bool)
        new = np.flatnonzero(held >> 1 != pair)
        if len(new):
            good[new] = self._agree(a[new], b[new])
            self.answers[slot[new]] = 2 * pair[new] + good[new]
        return good

    def _agree(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        a, b = a.copy(), b.copy()
        good = np.ones(len(a), bool)
        limit = np.full(len(a), NEVER)
        live = np.arange(len(a))
        while len(live):
            x, y = a[live], b[live]
            h = self.hash[x] * self.power[self.length[y]] + self.hash[y]
            at = np.minimum(np.searchsorted(self.merge_keys, h), len(self.merge_keys) - 1)
            crossing = np.where(self.merge_keys[at] == h, self.rank[self.merge_ids[at]], NEVER) < limit[live]
            good[live[crossing]] = False
            rx, ry = self.rank[x], self.rank[y]
            on = ~crossing & ((rx > 0) | (ry > 0))
            live, x, y, rx, ry = live[on], x[on], y[on], rx[on], ry[on]
            first = rx > ry  # the later merge is unmade first
            limit[live] = np.where(first, rx, ry + 1)
            a[live] = np.where(first, self.right[x], x)
            b[live] = np.where(first, y, self.left[y])
        return good

    def paths(self, words: list[str]) -> list[np.ndarray]:
        """Ids of each word of one length; all characters must be pieces of their own."""
        n, size = len(words), len(words[0])
        points = np.frombuffer("".join(words).encode("utf-32-le"), np.uint32).reshape(n, size).astype(np.uint64)
        found, h = [], np.zeros((n, size + 1), np.uint64)
        for k in range(1, min(self.longest, size) + 1):
            h = h[:, : size - k + 1] * PRIME + points[:, k - 1 :]
            found.append(self.find(h))
        last = np.full((n, size + 1), -1)
        step = np.zeros((n, size + 1), np.int64)
        total = np.full((n, size + 1), -np.inf)
        total[:, 0] = 0
        for end in range(1, size + 1):
            for k in range(min(self.longest, end), 0, -1):
                piece, before = found[k - 1][:, end - k], last[:, end - k]
                rows = np.flatnonzero((piece >= 0) & ((before >= 0) | (end == k)) & ((last[:, end] < 0) | (self.inference != "pairs")))
                if not len(rows):
                    continue
                if self.inference == "pairs":
                    if end > k:
                        rows = rows[self.agree(before[rows], piece[rows])]
                    last[rows, end], step[rows, end] = piece[rows], k
                else:
                    value = total[rows, end - k] + self.score[piece[rows]]
                    rows, value = rows[value > total[rows, end]], value[value > total[rows, end]]
                    total[rows, end], last[rows, end], step[rows, end] = value, piece[rows], k
        out, at = np.full((n, size), -1, np.int64), np.full(n, size)
        rows = np.arange(n)
        for k in range(size - 1, -1, -1):  # backpointers, all words at once
            on = at > 0
            out[rows[on], k] = last[rows[on], at[on]]
            at = at - np.where(on, step[rows, at], 0)
        return [x[x >= 0] for x in out]

    def encode_units(self, units: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of units, each a text that starts at a word start, with spaces as U+2581."""
        parts: list[list] = []
        words: dict[str, np.ndarray | None] = {}
        for unit in units:
            own: list = []
            for word in WORD_START.split(unit) if SPACE in unit[1:] else [unit]:
                if len(word) <= SHORT and self.singles.issuperset(word):
                    own.append(word)
                    continue
                begin = 0
                for k, c in enumerate(word):
                    if c not in self.singles:
                        if begin < k:
                            own.append(word[begin:k])
                        own.append(c.encode("utf-8", "surrogatepass"))
                        begin = k + 1
                    elif begin < k and word[k - 1 : k + 1] not in self.inner:  # no piece holds this pair
                        own.append(word[begin:k])
                        begin = k
                if begin < len(word):
                    own.append(word[begin:])
            for x in own:
                if isinstance(x, str):
                    words[x] = None
            parts.append(own)
        by: dict[int, list[str]] = {}
        for x in words:
            by.setdefault(len(x), []).append(x)
        for some in by.values():
            for begin in range(0, len(some), 1 << 13):
                words.update(zip(some[begin : begin + (1 << 13)], self.paths(some[begin : begin + (1 << 13)])))
        ids = [words[x] if isinstance(x, str) else self.byte[np.frombuffer(x, np.uint8)] for own in parts for x in own]
        ends = np.cumsum([0, *map(len, ids)])
        return np.concatenate(ids) if ids else np.zeros(0, np.int64), np.diff(ends[np.cumsum([0, *map(len, parts)])])

    def decode(self, ids: np.ndarray, offsets: np.ndarray) -> list[bytes]:
        """Bytes of each text of ids; the space before the text is dropped."""
        sizes = np.diff(self.bytes_at)[ids]
        flat = self.bytes[ragged(self.bytes_at[ids], sizes)].tobytes()
        ends = np.concatenate([[0], np.cumsum(sizes)])[offsets].tolist()
        return [flat[a + 1 if b > a else a : b] for a, b in zip(ends[:-1], ends[1:])]


def _last_merge(name: str, ids: dict[str, int], rank: np.ndarray) -> tuple[int, int] | None:
    """The two pieces whose merge gives name last, or None if merging its characters doesn't lead to it."""
    parts = list(name)
    while len(parts) > 1:
        best = min(((int(rank[ids[x]]), k) for k in range(len(parts) - 1) if (x := parts[k] + parts[k + 1]) in ids), default=None)
        if best is None:
            return None
        k = best[1]
        if len(parts) == 2:
            return ids[parts[0]], ids[parts[1]]
        parts[k : k + 2] = [parts[k] + parts[k + 1]]
    return None


def _slots(h: np.ndarray) -> np.ndarray:
    """A slot out of SLOTS for each hash, by its upper bits after one more multiplication."""
    return (h * PRIME >> np.uint64(44)).astype(np.int64)


def _hashes(names: list[str]) -> np.ndarray:
    out = np.zeros(len(names), np.uint64)
    for i, name in enumerate(names):
        h = 0
        for c in name:
            h = (h * int(PRIME) + ord(c)) & (1 << 64) - 1
        out[i] = h
    return out


_MODELS: dict = {}


def encoder(path: str, inference: str = "pairs") -> tuple[ChunkEncoder, Pieces]:
    """A cached encoder for each model and Python worker; texts go in with one space before them."""
    if (path, inference) not in _MODELS:
        model = Pieces(path, inference)
        encode_new = lambda new: model.encode_units([x.replace(" ", SPACE) for x in new])
        _MODELS[path, inference] = ChunkEncoder(encode_new, 450_000, odd="  | \\n|\\x02|▁", split=TEXT_START.split), model
    return _MODELS[path, inference]


def prefixed(column) -> pa.Array:
    """One space before every text that isn't empty; null stays null."""
    column = column.cast(pa.large_string())
    none, space = pa.scalar("", pa.large_string()), pa.scalar(" ", pa.large_string())
    return pa.compute.if_else(pa.compute.equal(column, none), none, pa.compute.binary_join_element_wise(none, column, space))


def encode_pieces(docs: DataFrame, text: str = "text", model: str | None = None, inference: str = "pairs") -> DataFrame:
    """docs plus piece_ids array<int> of each whole text; null and empty texts have none. A column of that name is replaced."""
    model = model or vocabulary("piece_bpe_32k.model")
    docs = docs.drop("piece_ids")
    names = docs.columns

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, _ = encoder(model, inference)
        for batch in sliced(batches, text, 2 << 20):
            ids, offsets = encode.encode(prefixed(batch.column(text)))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(ids.astype(np.int32)))], [*names, "piece_ids"])

    return docs.mapInArrow(kernel, T.StructType([*docs.schema, T.StructField("piece_ids", T.ArrayType(T.IntegerType()))]))


def decode_pieces(rows: DataFrame, ids: str = "piece_ids", model: str | None = None) -> DataFrame:
    """rows plus decoded string (bytes that aren't UTF-8 become U+FFFD). A column of that name is replaced."""
    model = model or vocabulary("piece_bpe_32k.model")
    rows = rows.drop("decoded")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        _, pieces = encoder(model)
        for batch in batches:
            if batch.num_rows:
                lists = batch.column(ids)
                sizes = np.nan_to_num(pa.compute.list_value_length(lists).to_numpy(zero_copy_only=False)).astype(np.int64)
                flat = lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
                texts = pieces.decode(flat, np.concatenate([[0], np.cumsum(sizes)]))
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([x.decode(errors="replace") for x in texts], pa.string())], [*batch.schema.names, "decoded"])

    return rows.mapInArrow(kernel, T.StructType([*rows.schema, T.StructField("decoded", T.StringType())]))


def coded(docs: DataFrame, key: str = "doc_id", text: str = "text", model: str | None = None, inference: str = "pairs") -> DataFrame:
    """(doc_id, n_pieces, piece_ids, ids_crc32, round_trip, decoded_sha256): encode_pieces() and decode_pieces() in one
    pass through one Python worker; ids_crc32 is over little-endian 32-bit ids, round_trip tells whether decoding gives
    the text's bytes back (null: empty). A row for each row of docs; other columns aren't read."""
    model = model or vocabulary("piece_bpe_32k.model")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, pieces = encoder(model, inference)
        for batch in sliced(batches, "text", 1 << 20):
            ids, offsets = encode.encode(prefixed(batch.column("text")))
            back = pieces.decode(ids.astype(np.int64), offsets)
            data, at = utf8(batch.column("text"))
            raw, at = data.tobytes(), at.tolist()
            sums = [zlib.crc32(ids[a:b].astype("<u4").tobytes()) for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist())]
            same = [raw[a:b] == x for a, b, x in zip(at[:-1], at[1:], back)]
            digests = [hashlib.sha256(x).hexdigest() for x in back]
            lists = pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(ids.astype(np.int32)))
            yield pa.RecordBatch.from_arrays([batch.column("id"), pa.array(np.diff(offsets)), lists, pa.array(sums, pa.int64()), pa.array(same), pa.array(digests)], ["id", "n_pieces", "piece_ids", "ids_crc32", "round_trip", "decoded_sha256"])

    rows = docs.select(F.col(key).alias("id"), F.col(text).cast("string").alias("text"))
    kind = rows.schema["id"].dataType.simpleString()
    return rows.mapInArrow(kernel, f"id {kind}, n_pieces long, piece_ids array<int>, ids_crc32 long, round_trip boolean, decoded_sha256 string").withColumnRenamed("id", key)


def sentencepiece_unigram(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same columns under the plain rule, best sum of scores, of the same Viterbi pass."""
    return coded(spark.read.parquet(f"{sf_dir}/documents.parquet"), inference="unigram").drop("piece_ids")


def op8_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents encoded and decoded: (doc_id, n_pieces, ids_crc32, round_trip, decoded_sha256)."""
    return coded(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("piece_ids")
