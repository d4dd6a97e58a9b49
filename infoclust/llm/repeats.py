"""Repeated byte strings across documents, by suffix arrays over the places that can hold them.

A string of `least` bytes counts when it also starts anywhere else. Every such window picks an anchor: the gram of GRAM
bytes in it with the least hash (leftmost of equals). Equal windows pick equal anchors, at the same place in them, so:

1. One scan cuts each document into runs of windows with one anchor; a run's bytes are its context. Rows (anchor hash,
   context hash) are about 1.5 % of the bytes. Anchors that occur once are gone.
2. Contexts that occur once beside others with their anchor bring their bytes, and so does one occurrence of each of these
   others. They go through a suffix array by groups of one anchor (two-stage sorting: suffixes smaller than their
   successors are sorted directly, the rest is induced by bucket scans); adjacent suffixes with `least` bytes in common
   repeat. A context that occurs several times brings its first and last occurrence: neighbouring ones that lie at the
   same distance are cut as one stretch, and both texts of a stretch go through a suffix array together. So every string
   that goes was found by suffix order and compared bytes. The other occurrences of a context whose two were found equal
   follow by their key of 128 bits.
3. An anchor with more than CROWD contexts doesn't go to one task. Its windows are halved by the place of the anchor in
   them; the bytes that all windows of a half share, beside the anchor, split the group, and equal strings of a half are
   found at once by their bytes. Halving goes on where a group is still crowded.

Bytes are judged on the input; matches never cross documents. Documents go by id and a hash of their text, so rows that
share an id may hold different texts, and a null id is an id.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import dropped, joined, mixed, sliced, utf8, written
from .shingles import BYTE

LEAST, GRAM, CROWD, STRETCH = 200, 64, 1000, 1 << 16
STEPS = np.array([0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93, 0xCA5A826395121157, 0x7FB5D329728EA185, 0x81DADEF4BC2DD44D, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3], np.uint64)
BROADCAST_IDS = 2_000_000


def grams(data: np.ndarray, size: int = GRAM) -> np.ndarray:
    """Hash of the `size` bytes (a power of two) that start at each place, by doubling; the last places are missing."""
    h, n, k = BYTE[data], 1, 0
    while n < size:
        h = h[:-n] * STEPS[k] + h[n:] if len(h) > n else h[:0]
        n, k = 2 * n, k + 1
    return mixed(h)


def sliding_min(values: np.ndarray, width: int) -> np.ndarray:
    n, out = 1, values
    while 2 * n <= width:
        out = np.minimum(out[:-n], out[n:])
        n *= 2
    return np.minimum(out[: len(out) - (width - n)], out[width - n :]) if width > n else out


def runs(data: np.ndarray, offsets: np.ndarray, least: int = LEAST, piece: int = 1 << 18):
    """(text number, first window, windows, bytes from there to the anchor, anchor hash, context hash) of each run, pieces
    of `piece` windows at a time."""
    low = np.uint64((1 << 21) - 1)
    out = []
    bounds = [(d, a, b) for d, (a, b) in enumerate(zip(offsets[:-1].tolist(), offsets[1:].tolist())) if b - a >= least]
    groups: list[list] = []
    size = piece
    for d, a, b in bounds:  # several short texts, or a part of a long one, in each group
        for at in range(a, b - least + 1, piece):
            end = min(b, at + piece + least - 1)
            if size + end - at > piece:
                groups.append([])
                size = 0
            groups[-1].append((d, at, end))
            size += end - at
    for group in groups:
        block = np.concatenate([data[a:b] for _, a, b in group])
        lengths = np.array([b - a for _, a, b in group])
        begins = np.cumsum(lengths) - lengths
        h = grams(block)
        anchors = (sliding_min((h & ~low) | np.arange(len(h), dtype=np.uint64), least - GRAM + 1) & low).astype(np.int64)
        windows = lengths - least + 1
        at = np.arange(windows.sum()) + np.repeat(begins - (np.cumsum(windows) - windows), windows)
        anchor = anchors[at]
        first = np.flatnonzero(np.concatenate([[True], anchor[1:] != anchor[:-1]]))
        count = np.diff(np.concatenate([first, [len(at)]]))
        start = at[first]
        last = start + count - 1 + least - GRAM
        context = count.astype(np.uint64)
        for j in range((2 * least - GRAM) // GRAM + 1):
            context = mixed(context * STEPS[0] + h[np.minimum(start + GRAM * j, last)])
        text = np.searchsorted(begins, start, "right") - 1
        d, origin = np.array([x[0] for x in group]), np.array([x[1] for x in group])
        out.append((d[text], start - begins[text] + origin[text] - offsets[d[text]], count, anchor[first] - start, h[anchor[first]].view(np.int64), context.view(np.int64)))
    return [np.concatenate(x) for x in zip(*out)] if out else [np.zeros(0, np.int64)] * 6


# --- suffix array ---------------------------------------------------------------------------------------------


def suffix_array(text: np.ndarray, depth: int) -> np.ndarray:
    """Suffixes of a byte text in the order of their first `depth` bytes at least, by two-stage sorting.

    Stage one sorts the suffixes that are smaller than their successors: by seven bytes at a time, groups that are equal
    so far being sorted on, until `depth` bytes are seen; what all of a group have in common, by hashes of twice, four
    times, ... as many bytes, is passed over. Stage two scans the buckets of first bytes in order: each suffix in place puts the one before it, if that is
    larger than its successor, at the next place at its bucket's front.
    """
    n = len(text)
    if not n:
        return np.zeros(0, np.int64)
    # The end counts as smaller than any byte. A suffix is small if the first differing byte after it is larger.
    change = np.flatnonzero(text[:-1] != text[1:])
    nearest = np.searchsorted(change, np.arange(n))
    small = np.zeros(n, bool)
    inside = nearest < len(change)
    at = change[nearest[inside]]
    small[inside] = text[at] < text[at + 1]
    wide = np.zeros(n + 4 * depth + 64, np.uint64)
    wide[:n] = text.astype(np.uint64) + np.uint64(1)  # 0 stands for the end; nine bits a byte, seven bytes a word
    pair = wide[:-1] << np.uint64(9) | wide[1:]
    four = pair[:-2] << np.uint64(18) | pair[2:]
    word = four[:-3] << np.uint64(27) | (four[3:] & np.uint64((1 << 27) - 1))  # seven bytes
    longer, size = [], 7  # hashes of 14, 28, 56, ... bytes
    while 2 * size < depth:
        last = longer[-1][1] if longer else word
        longer.append((2 * size, mixed(last[:-size] * STEPS[1] + last[size:] * STEPS[2])))
        size *= 2
    own = np.flatnonzero(small)
    own = own[np.argsort(word[own], kind="stable")]
    group = np.cumsum(np.concatenate([[0], (word[own][1:] != word[own][:-1]).astype(np.int64)])) if len(own) else np.zeros(0, np.int64)
    seen = np.full(len(own), 7)
    todo = np.arange(len(own))
    while len(todo):
        g = group[todo]
        edge = np.flatnonzero(np.concatenate([[True], g[1:] != g[:-1]]))
        length = np.diff(np.concatenate([edge, [len(g)]]))
        todo, length = todo[np.repeat(length > 1, length)], length[length > 1]
        if not len(todo):
            break
        edge = np.cumsum(length) - length
        at, q = own[todo], seen[todo[edge]]
        for size, table in reversed(longer):  # what a whole group has in common is passed over
            x = table[at + np.repeat(q, length)]
            q = q + np.where((np.minimum.reduceat(x, edge) == np.maximum.reduceat(x, edge)) & (q < depth), size, 0)
        on = q < depth
        keep = np.repeat(on, length)
        todo, at, q, length = todo[keep], at[keep], q[on], length[on]
        if not len(todo):
            break
        w, number = word[at + np.repeat(q, length)], np.repeat(np.arange(len(length)), length)
        order = np.lexsort((w, number))
        own[todo] = at[order]
        w = w[order]
        group[todo] = np.cumsum(np.concatenate([[True], (number[1:] != number[:-1]) | (w[1:] != w[:-1])]))
        seen[todo] = np.repeat(q + 7, length)
    # Stage two.
    counts = np.bincount(text, minlength=256)
    smalls = np.bincount(text[own], minlength=256)
    small_at = np.cumsum(smalls) - smalls
    front: list[list[np.ndarray]] = [[] for _ in range(256)]
    front[text[n - 1]].append(np.array([n - 1]))  # the last suffix is before all others of its bucket
    out = []
    for c in np.flatnonzero(counts):
        k = 0
        while k < len(front[c]):  # grows by runs of c
            done = front[c][k]
            _induce(text, small, front, done)
            out.append(done)
            k += 1
        done = own[small_at[c] : small_at[c] + smalls[c]]
        _induce(text, small, front, done)
        out.append(done)
    return np.concatenate(out)


def _induce(text: np.ndarray, small: np.ndarray, front: list, done: np.ndarray) -> None:
    before = done[done > 0] - 1
    before = before[~small[before]]
    if len(before):
        heads = text[before]
        order = np.argsort(heads, kind="stable")
        before, heads = before[order], heads[order]
        cut = np.flatnonzero(np.concatenate([[True], heads[1:] != heads[:-1]]))
        for a, b in zip(cut, [*cut[1:], len(heads)]):
            front[heads[a]].append(before[a:b])


def repeated(text: np.ndarray, valid: np.ndarray, least: int = LEAST) -> np.ndarray:
    """(least: 8 bytes or more) Of the places where valid is set, those whose `least` bytes start at another valid place too."""
    order = suffix_array(text, least)
    order = order[valid[order]]
    if len(order) < 2:
        return np.zeros(0, np.int64)
    a, b = order[:-1], order[1:]
    live = np.arange(len(a))
    wide = np.concatenate([text, np.zeros(8, np.uint8)]).astype(np.uint64)
    for k in (1, 2, 4):
        wide = wide[:-k] << np.uint64(8 * k) | wide[k:]  # eight bytes from each place on
    for k in [*range(0, least - 7, 8), least - 8]:  # the common prefix of neighbours, as far as it matters
        live = live[wide[a[live] + k] == wide[b[live] + k]]
    out = np.zeros(len(text), bool)
    out[a[live]] = True
    out[b[live]] = True
    return np.flatnonzero(out)


# --- the distributed search -----------------------------------------------------------------------------------


#: A run of windows of one anchor: document (id, v), first window, windows, bytes to the anchor.
RUN = "id long, v long, s int, n int, a int, anchor long, context long"
#: A string with its bytes, in a group g of windows whose anchor is lo to hi bytes in. kind: a context that occurs once,
#: one that stands for several, one text of a stretch (whose number then is its group).
CONTEXT = f"{RUN}, kind int, g long, lo int, hi int, bytes binary"
ONCE, SEVERAL, WHOLE = 0, 1, 2
FOUND = "g long, kind int, id long, v long, b int, e int, w int"
_ARROW = {"long": pa.int64(), "int": pa.int32(), "binary": pa.binary()}


def _batch(schema: str, rows: list[tuple]) -> pa.RecordBatch:
    fields = [x.split() for x in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows], _ARROW[t]) for k, (_, t) in enumerate(fields)], [x for x, _ in fields])


def keyed(docs: DataFrame, key: str, text: str) -> DataFrame:
    """docs plus (id, v, whole): never null, null texts empty; equal rows have equal keys."""
    whole = F.coalesce(F.col(text).cast("string"), F.lit(""))
    number = F.col(key).cast("long")
    return docs.select(F.struct(*[c for c in docs.columns if c != text]).alias("row"), F.col(text).alias("given"), F.coalesce(number, F.lit(0)).alias("id"), F.xxhash64(whole, number.isNull()).alias("v"), whole.alias("whole"))


def run_rows(docs: DataFrame, least: int) -> DataFrame:
    """RUN rows of keyed documents."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches, "whole", 512 << 10):
            d, s, n, a, anchor, context = runs(*utf8(batch.column("whole")), least)
            at = pa.array(d)
            small = (pa.array(x.astype(np.int32)) for x in (s, n, a))
            yield pa.RecordBatch.from_arrays([batch.column("id").take(at), batch.column("v").take(at), *small, pa.array(anchor), pa.array(context)], [x.split()[0] for x in RUN.split(", ")])

    return docs.select("id", "v", "whole").mapInArrow(kernel, RUN)


def cut_contexts(docs: DataFrame, wanted: DataFrame, least: int) -> DataFrame:
    """CONTEXT rows of wanted (RUN, kind and g). A document's places are gathered beside its text."""
    places = wanted.groupBy("id", "v").agg(F.collect_list(F.struct("s", "n", "a", "anchor", "context", "kind", "g")).alias("places"))
    ids = wanted.select("id", "v").distinct()

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches, "whole", 1 << 20):
            lists = batch.column("places")
            of = np.repeat(np.arange(batch.num_rows), pa.compute.list_value_length(lists).to_numpy(zero_copy_only=False))
            s, n, a, anchor, context, kind, g = lists.flatten().flatten()
            starts = s.to_numpy(zero_copy_only=False)
            ends = starts + n.to_numpy(zero_copy_only=False) - 1 + least
            data = [x.encode() for x in batch.column("whole").to_pylist()]
            low, high = (pa.array(np.full(1 << 12, x, np.int32)) for x in (0, least - GRAM))
            for begin in range(0, len(of), 1 << 12):
                some = slice(begin, begin + (1 << 12))
                at, m = pa.array(of[some]), len(of[some])
                cut = pa.array([data[d][x:y] for d, x, y in zip(of[some].tolist(), starts[some].tolist(), ends[some].tolist())], pa.binary())
                own = (x.slice(begin, m) for x in (s, n, a, anchor, context, kind, g))
                yield pa.RecordBatch.from_arrays([batch.column("id").take(at), batch.column("v").take(at), *own, low.slice(0, m), high.slice(0, m), cut], [x.split()[0] for x in CONTEXT.split(", ")])

    source = docs.select("id", "v", "whole").join(sized(ids), ["id", "v"], "left_semi").dropDuplicates(["id", "v"])
    return source.join(places, ["id", "v"]).mapInArrow(kernel, CONTEXT)


def sized(few: DataFrame) -> DataFrame:
    """few for a broadcast if it has at most BROADCAST_IDS rows."""
    return F.broadcast(few) if few.count() <= BROADCAST_IDS else few


def sorted_groups(contexts: DataFrame, least: int, most: int = 512 << 10) -> DataFrame:
    """FOUND spans of CONTEXT rows: repeated windows by suffix order, whole groups, about `most` bytes of them at a time."""

    def settle(held: list) -> pa.RecordBatch:
        groups, ids, vs, starts, counts, kinds, texts = zip(*held)
        text = np.frombuffer(b"\0".join(texts), np.uint8)
        sizes = np.fromiter(map(len, texts), np.int64, len(texts))
        begins = np.cumsum(sizes + 1) - sizes - 1
        counts = np.array(counts)
        valid = np.zeros(len(text), bool)
        valid[np.repeat(begins - (np.cumsum(counts) - counts), counts) + np.arange(counts.sum())] = True
        found = repeated(text, valid, least)
        k = np.searchsorted(begins, found, "right") - 1
        keep = np.array(kinds)[k] != SEVERAL  # they were there to be found by others
        found, k = found[keep], k[keep]
        first = np.flatnonzero(np.concatenate([[True], (found[1:] != found[:-1] + 1) | (k[1:] != k[:-1])])) if len(found) else np.zeros(0, np.int64)
        last = np.concatenate([first[1:], [len(found)]])[: len(first)] - 1
        of = k[first]
        at = np.array(starts)[of] - begins[of]
        b, e = found[first] + at, found[last] + at
        long, small = (lambda x: pa.array(np.array(x)[of], pa.int64())), (lambda x: pa.array(x.astype(np.int32)))
        return pa.RecordBatch.from_arrays([long(groups), small(np.array(kinds)[of]), long(ids), long(vs), small(b), small(e + least), small(e - b + 1)], [x.split()[0] for x in FOUND.split(", ")])

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, group = [], 0, None
        for batch in batches:
            for row in zip(*(batch.column(x).to_pylist() for x in ("g", "id", "v", "s", "n", "kind", "bytes"))):
                if row[0] != group and size > most:
                    yield settle(held)
                    held, size = [], 0
                group = row[0]
                held.append(row)
                size += len(row[-1])
        if held:
            yield settle(held)

    return contexts.select("g", "id", "v", "s", "n", "kind", "bytes").repartition("g").sortWithinPartitions("g").mapInArrow(kernel, FOUND)


def halved(contexts: DataFrame, least: int) -> DataFrame:
    """CONTEXT rows of both halves of each row's windows, by the place of the anchor in them; a half's group goes by the
    bytes that all its windows hold."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for i, v, s, n, a, anchor, context, kind, _, lo, hi, data in zip(*(batch.column(x.split()[0]).to_pylist() for x in CONTEXT.split(", "))):
                middle = (lo + hi) // 2
                for low, high in ((lo, middle), (middle + 1, hi)):
                    first, last = max(0, a - high), min(n - 1, a - low)  # windows whose anchor is low to high bytes in
                    if low <= high and first <= last:
                        own, to = data[first : last + least], a - first
                        name = hashlib.blake2b(own[to - low : to + least - high] + b"%d %d %d" % (anchor, low, high), digest_size=8).digest()
                        rows.append((i, v, s + first, last - first + 1, to, anchor, context, kind, int.from_bytes(name, "little", signed=True), low, high, own))
            for begin in range(0, len(rows), 4096):
                yield _batch(CONTEXT, rows[begin : begin + 4096])

    return contexts.select([x.split()[0] for x in CONTEXT.split(", ")]).mapInArrow(kernel, CONTEXT)


def thinned(contexts: DataFrame, least: int) -> tuple[list[DataFrame], list[DataFrame]]:
    """(FOUND spans, CONTEXT rows in groups of at most CROWD) of crowded groups: halved until few enough share a group.

    Strings of a half that are equal, byte by byte, repeat in all their windows; one of them stays for others to be found
    by. Eight rounds at most, as a window has least - GRAM + 1 places for the anchor.
    """
    spans, ready = [], []
    rest = [x.split()[0] for x in CONTEXT.split(", ") if x.split()[0] not in ("g", "bytes")]
    while not contexts.isEmpty():
        halves = written(halved(contexts, least), "halves")
        classes = written(halves.groupBy("g", "bytes").agg(F.count("*").alias("c"), F.min(F.struct(*rest)).alias("r")), "classes")
        equal = joined(halves, classes.where("c > 1").select("g", "bytes", "c"), ["g", "bytes"]).where(F.col("kind") == ONCE)
        spans.append(written(equal.select("g", "kind", "id", "v", F.col("s").alias("b"), (F.col("s") + F.col("n") - 1 + least).cast("int").alias("e"), F.col("n").alias("w")), "equal"))
        one = classes.select("r.*", "g", "bytes", F.col("c").alias("times"))
        one = one.withColumn("kind", F.when(F.col("times") > 1, SEVERAL).otherwise(F.col("kind"))).drop("times")
        counts = written(one.groupBy("g").agg(F.count("*").alias("c")).where("c > 1"), "counts")
        held = written(joined(one, counts, ["g"]), "held")
        dropped(halves, classes, counts)
        ready.append(held.where(F.col("c") <= CROWD).drop("c"))
        contexts = held.where(F.col("c") > CROWD).drop("c")
    return spans, ready


def stretches(classes: DataFrame) -> DataFrame:
    """(anchor, context, c, g, first, last): contexts that occur several times, with the number of their stretch: contexts
    that follow one another in the document of their first occurrence and, at the same distance, in that of their last,
    up to STRETCH windows."""
    rows = classes.where("c > 1").withColumn("part", F.floor(F.col("first.s") / STRETCH))
    way = ["first.id", "first.v", "last.id", "last.v", F.col("last.s") - F.col("first.s"), "part"]
    along = Window.partitionBy(*way).orderBy("first.s")
    fresh = F.when(F.lag(F.col("first.s") + F.col("first.n")).over(along) == F.col("first.s"), F.lit(None)).otherwise(F.col("first.s"))
    head = F.last(fresh, ignorenulls=True).over(along.rowsBetween(Window.unboundedPreceding, 0))
    return rows.select("anchor", "context", "c", F.xxhash64(*way[:5], head).alias("g"), "first", "last")


def repeated_spans(docs: DataFrame, least: int = LEAST) -> DataFrame:
    """(id, v, spans array<struct<b, e>>) of keyed documents: bytes covered by repeated windows, not merged."""
    rows = written(run_rows(docs, least), "runs")
    multi = written(rows.groupBy("anchor").agg(F.count("*").alias("c")).where("c > 1"), "anchors")
    both = written(joined(rows, multi, ["anchor"]).drop("c"), "multi")
    dropped(rows, multi)
    place = F.struct("id", "v", "s", "n", "a")
    classes = written(both.groupBy("anchor", "context").agg(F.count("*").alias("c"), F.min(place).alias("first"), F.max(place).alias("last")), "contexts")
    groups = written(classes.groupBy("anchor").agg(F.count("*").alias("m"), F.min("c").alias("least")).where("m > 1 and least = 1").select("anchor", F.col("m").alias("c")), "groups")
    edges = joined(classes.withColumnRenamed("c", "times"), groups, ["anchor"]).select("first.*", "anchor", "context", F.when(F.col("times") > 1, SEVERAL).otherwise(ONCE).alias("kind"), F.col("anchor").alias("g"), (F.col("c") > CROWD).alias("crowd"))
    along = written(stretches(classes), "along")
    both_ends = F.explode(F.array("first", "last")).alias("p")
    pairs = along.groupBy("g").agg(F.min("first").alias("first"), F.min("last").alias("last"), F.sum("first.n").cast("int").alias("n"))
    pairs = written(pairs, "stretches")
    whole = pairs.select("g", "n", both_ends).select("p.id", "p.v", "p.s", "n", "p.a", F.col("g").alias("anchor"), F.lit(0).cast("long").alias("context"), F.lit(WHOLE).alias("kind"), "g", F.lit(False).alias("crowd"))
    wanted = written(edges.unionByName(whole), "wanted")
    dropped(groups)
    spans, strings = [], [written(cut_contexts(docs, wanted.where("not crowd"), least), "bytes")]
    crowd = wanted.where("crowd")
    if not crowd.isEmpty():
        spans, ready = thinned(written(cut_contexts(docs, crowd, least), "crowd"), least)
        strings += ready
    every = strings[0]
    for x in strings[1:]:
        every = every.unionByName(x)
    found = written(sorted_groups(every, least), "spans")
    for x in spans:
        found = found.unionByName(x)
    # All windows of both texts found: the contexts of the stretch repeat, wherever they stand.
    sure = found.where(F.col("kind") == WHOLE).groupBy("g").agg(F.sum("w").alias("w"))
    sure = pairs.join(sure, "g").where(F.col("w") >= 2 * F.col("n")).select("g")
    sure = written(along.join(sure, "g").select("anchor", "context", "c"), "sure")
    inside = joined(both, sure, ["anchor", "context"]).select("id", "v", F.col("s").alias("b"), (F.col("s") + F.col("n") - 1 + least).alias("e"))
    spans = inside.unionByName(found.where(F.col("kind") == ONCE).select("id", "v", "b", "e"))
    return spans.groupBy("id", "v").agg(F.collect_list(F.struct("b", "e")).alias("spans"))


def _merged(spans: list[dict]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for b, e in sorted((x["b"], x["e"]) for x in spans):
        if out and b <= out[-1][1]:
            out[-1] = (out[-1][0], max(e, out[-1][1]))
        else:
            out.append((b, e))
    return out


def _with_spans(docs: DataFrame, spans: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(keyed documents with spans joined to them, keyed documents without)."""
    spans = written(spans, "spans")
    side = sized(spans.select("id", "v"))
    return docs.join(side, ["id", "v"], "left_semi").join(spans, ["id", "v"]), docs.join(side, ["id", "v"], "left_anti")


def repeat_report(docs: DataFrame, key: str = "doc_id", text: str = "text", least: int = LEAST) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256), a row for each row of docs.

    Null texts are empty. Rows that share a doc_id, or have none, are documents of their own; a repeated row repeats all
    its strings. Other columns aren't read.
    """
    own = keyed(docs.select(F.col(key).cast("long").alias("id"), F.col(text).alias("text")), "id", "text")
    hit, clean = _with_spans(own, repeated_spans(own, least))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches, "whole"):
            rows = []
            for i, text, spans in zip(*(batch.column(x).to_pylist() for x in ("key", "whole", "spans"))):
                data, cut, kept, at = text.encode(), _merged(spans), hashlib.sha256(), 0
                for b, e in cut:
                    kept.update(data[at:b])
                    at = e
                kept.update(data[at:])
                rows.append((i, len(data), sum(e - b for b, e in cut), len(cut), kept.hexdigest()))
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows), (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string()))], ["key", "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    zero = F.lit(0).cast("long")
    hit = hit.select(F.col("row.id").alias("key"), "whole", "spans").mapInArrow(kernel, "key long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
    clean = clean.select(F.col("row.id").alias("key"), F.octet_length("whole").cast("long").alias("n_bytes"), zero.alias("n_removed"), zero.alias("n_spans"), F.sha2("whole", 256).alias("kept_sha256"))
    return hit.unionByName(clean).withColumnRenamed("key", key)


def without_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", least: int = LEAST) -> DataFrame:
    """docs with repeated bytes cut out of the text; a character that a cut would split stays whole. All rows stay, with
    all columns; null texts stay null. Rows that share a doc_id, or have none, are documents of their own."""
    own = keyed(docs, key, text)
    hit, clean = _with_spans(own, repeated_spans(own, least))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in sliced(batches, "whole"):
            out = []
            for text, spans in zip(*(batch.column(x).to_pylist() for x in ("whole", "spans"))):
                data, at, kept = text.encode(), 0, []
                for b, e in _merged(spans):
                    while b < e and data[b] & 0xC0 == 0x80:
                        b += 1
                    while e > b and e < len(data) and data[e] & 0xC0 == 0x80:
                        e -= 1
                    kept.append(data[at:b])
                    at = e
                out.append(b"".join([*kept, data[at:]]).decode())
            yield pa.RecordBatch.from_arrays([batch.column("row"), pa.array(out, pa.string())], ["row", "given"])

    hit = hit.select("row", "whole", "spans")
    cut = hit.mapInArrow(kernel, T.StructType([hit.schema["row"], T.StructField("given", T.StringType())]))
    rows = cut.unionByName(clean.select("row", "given"))
    return rows.select([F.col("given").alias(c) if c == text else F.col("row").getField(c).alias(c) for c in docs.columns])


def op9_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents; 200-byte strings that start anywhere else too."""
    return repeat_report(spark.read.parquet(f"{sf_dir}/documents.parquet"))
