"""Operators on small tables: SQL and brute force, and nulls, empty and long texts, ties, repeated rows, empty tables, clashing columns."""

import hashlib
import re
import zlib

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from infoclust.llm import chat, decontaminate, language, lattice, minhash, pieces, queries, repeats, token_counts, token_ids, warc
from infoclust.llm.common import components, vocabulary

SF = "/root/testdata/sf0.001"
PASSAGE = "".join(chr(97 + i * 7 % 26) + (" " if i % 5 == 4 else "") for i in range(330))
CLASH = {"id": 1, "n": 2, "bands": 3, "spans": 4, "sig": 5, "w": 6, "h": 7, "label": 8, "cut": 9, "e": 10}


@pytest.fixture(scope="module")
def odd(spark):
    long = " ".join(f"word{i % 997}" for i in range(60_000))
    rows = [
        (0, None, None), (1, "", "en"), (2, " \n\t ", "en"), (3, "one", "en"), (4, "one", None), (5, "ONE two", "en"),
        (6, PASSAGE + " first tail of its own", "en"), (7, "another head " + PASSAGE, "fr"), (8, "mitten " + PASSAGE + " Ende é", "de"),
        (9, long, "en"), (10, long + " more", "en"), (11, "é" * 300, "fr"), (12, "12345 !!! ???", "en"), (13, "one", "en"), (13, "one", "en"),
        (14, "the <|endoftext|> a  b \u2581 c", "en"), (15, "x" * 5000, "en"),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("source", F.lit("s")).withColumn("n_chars", F.length("text").cast("long"))
    for name, value in CLASH.items():
        df = df.withColumn(name, F.lit(value))
    return df.repartition(3)


@pytest.fixture(scope="module")
def none(odd):
    return odd.limit(0)


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in ("documents", "embeddings", "pages", "benchmark", "conversations"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", list(queries.ORACLES))
def test_equals_sql(spark, con, name):
    df = queries.QUERIES[name](spark, SF)
    want = con.sql(queries.ORACLES[name])
    clean = lambda v: round(v, 9) if isinstance(v, float) else v
    rows = lambda found, names: sorted((tuple(clean(r[names.index(n)]) for n in sorted(names)) for r in found), key=repr)
    assert rows([tuple(r) for r in df.collect()], df.columns) == rows(want.fetchall(), want.columns)


def removed(docs: dict[int, bytes], least: int = 200) -> dict[int, bytearray]:
    seen: dict[bytes, int] = {}
    for x in docs.values():
        for i in range(len(x) - least + 1):
            seen[x[i : i + least]] = seen.get(x[i : i + least], 0) + 1
    out = {}
    for k, x in docs.items():
        cover = out[k] = bytearray(len(x))
        for i in range(len(x) - least + 1):
            if seen[x[i : i + least]] > 1:
                cover[i : i + least] = b"\1" * least
    return out


def check_repeats(got, docs):
    for k, cover in removed(docs).items():
        kept = bytes(b for b, c in zip(docs[k], cover) if not c)
        runs = len(re.findall(rb"\x01+", bytes(cover)))
        assert got[k] == (len(docs[k]), sum(cover), runs, hashlib.sha256(kept).hexdigest()), k


def test_repeats_whole_table(spark):
    docs = {r["doc_id"]: (r["text"] or "").encode() for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    check_repeats({r[0]: tuple(r)[1:] for r in repeats.op9_repeats(spark, SF).collect()}, docs)


@pytest.mark.parametrize("crowd", [1000, 1])
def test_repeats_odd(spark, odd, none, crowd, monkeypatch):
    monkeypatch.setattr(repeats, "CROWD", crowd)
    rng = np.random.default_rng(5)
    noise = lambda n: "".join(chr(97 + x) for x in rng.integers(0, 26, n))
    common = noise(300)
    rows = [(20 + i, noise(rng.integers(1, 90)) + common[rng.integers(0, 60) :] + noise(150)) for i in range(30)]
    rows += [(60, common), (60, noise(250)), (None, common + "x"), (None, None), (None, noise(220)), (61, common), (61, common)]
    some = odd.select("doc_id", "text").unionByName(spark.createDataFrame(rows, "doc_id long, text string"))
    docs = {k: (r["text"] or "").encode() for k, r in enumerate(some.collect())}
    cover = removed(docs)
    ids = [r["doc_id"] for r in some.collect()]
    want = sorted((repr(i), len(docs[k]), sum(cover[k]), len(re.findall(rb"\x01+", bytes(cover[k]))), hashlib.sha256(bytes(b for b, c in zip(docs[k], cover[k]) if not c)).hexdigest()) for k, i in enumerate(ids))
    assert sorted((repr(r[0]), *tuple(r)[1:]) for r in repeats.repeat_report(some).collect()) == want
    wide = odd.withColumn("v", F.lit(3)).withColumn("row", F.lit(1)).withColumn("given", F.lit("x"))
    cut = repeats.without_repeats(wide)
    assert cut.columns == wide.columns and cut.count() == odd.count() and cut.schema["n_chars"] == wide.schema["n_chars"]
    assert PASSAGE not in "".join(r["text"] or "" for r in cut.collect())
    assert repeats.repeat_report(none).count() == 0 and repeats.without_repeats(none).count() == 0


def brute_links(rows, k, percent):
    found = {}
    for i, text in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
        found[i] = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())
    comp = {i: i for i in found}

    def root(x):
        while comp[x] != x:
            x = comp[x]
        return x

    for a in found:
        for b in found:
            if a < b and (both := len(found[a] & found[b])) and 100 * both >= percent * len(found[a] | found[b]):
                x, y = sorted((root(a), root(b)))
                comp[y] = x
    return {i: (len(found[i]), root(i), root(i) == i) for i in found}


@pytest.mark.parametrize("block", [1024, 2])
def test_near_duplicates(spark, odd, none, block, monkeypatch):
    monkeypatch.setattr(minhash, "BLOCK", block)
    rng = np.random.default_rng(3)
    base = [f"w{i}" for i in range(120)]
    rows = [(100 + i, " ".join("x%d" % rng.integers(1e6) if rng.random() < 0.02 else w for w in base)) for i in range(40)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").unionByName(odd.select("doc_id", "text"))
    got = minhash.near_duplicates(docs, 3, 85).collect()
    want = brute_links([(r["doc_id"], r["text"]) for r in docs.collect()], 3, 85)
    assert len(got) == docs.count() and all(tuple(r)[1:] == want[r[0]] for r in got)
    assert minhash.near_duplicates(none).count() == 0


def test_payloads_of_few_pairs_move_once(spark, monkeypatch):
    payload = spark.createDataFrame([(i, bytes([i // 4] * 8)) for i in range(12)], "x long, p binary").coalesce(1)
    pairs = spark.createDataFrame([(i, i - i % 4, i % 2) for i in range(12) if i % 4] + [(4, 0, 1)], "a long, b long, piece int").coalesce(1)
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        found = []
        for most in (100, 0):  # few pairs, and more than are broadcast
            monkeypatch.setattr(minhash, "BROADCAST_IDS", most)
            rows = minhash.held_against(pairs, payload, lambda p, q: p == q)
            found.append((rows._jdf.queryExecution().optimizedPlan().toString().count("strategy=broadcast"), sorted(map(tuple, rows.collect()))))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)
    assert found[0][0] >= 2 and found[1][0] == 0
    assert found[0][1] == found[1][1] == sorted((i, i - i % 4, i % 2) for i in range(12) if i % 4)


def test_components(spark):
    edges = [(i, i + 1) for i in range(50)] + [(100, 101), (102, 101), (300, 300)]
    got = {r[0]: r[1] for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(51)} | {100: 100, 101: 100, 102: 100, 300: 300}
    assert components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_language(spark, odd, none):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    got = language.op4_language_id(spark, SF).join(docs.select("doc_id", "lang"), "doc_id").collect()
    out = [r for r in got if r["held_out"]]
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) and 0 <= r["score"] <= 1 for r in got)
    assert sum(r["lang"] == r["lang_pred"] for r in out) / len(out) >= 0.95
    wide = odd.withColumn("score", F.lit(2)).withColumn("lang_pred", F.lit("zz")).withColumn("row", F.lit(3))
    told = {r["doc_id"]: r for r in language.identify(wide).collect()}
    sure = language.confident(wide.unionByName(wide.where("doc_id = 6").withColumn("doc_id", F.lit(None).cast("long"))), 0.5)
    assert sure.columns == wide.columns and {r["doc_id"] for r in sure.collect()} >= {None, 6, 9}
    assert len(told) == 16 and {k for k, r in told.items() if r["lang_pred"] == "und"} == {0, 1, 2, 12} and told[0]["score"] == 0
    assert language.identify(none).count() == 0
    assert {r["lang_pred"] for r in language.identify(odd.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


def test_language_against_plain_counts(spark, monkeypatch):
    """The whole small table by a naive Bayes of its own: dictionaries of n-grams, no hashing, no matrix."""
    from collections import Counter
    from math import log

    docs = [r for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    grams = lambda t: Counter(t[i : i + n] for n in (1, 2, 3) for i in range(len(t) - n + 1))
    counts, n = {}, Counter()
    for r in docs:
        if r["lang"] is not None and r["text"] is not None and zlib.crc32(str(r["doc_id"]).encode()) % 4 != 2:
            counts.setdefault(r["lang"], Counter()).update(grams(r["text"].lower()))
            n[r["lang"]] += 1
    totals = {k: sum(c.values()) + 0.5 * (1 << language.BITS) for k, c in counts.items()}
    want = {}
    for r in docs:
        text = (r["text"] or "").lower()
        own = grams(text)
        score = {k: log(n[k] / sum(n.values())) + sum(x * log((counts[k][g] + 0.5) / totals[k]) for g, x in own.items()) for k in counts}
        want[r["doc_id"]] = max(sorted(score), key=score.get) if re.search(r"[^\W\d_]", text) else "und"
    monkeypatch.setattr(language, "PART", 1000)  # long texts in parts
    got = {r["doc_id"]: r["lang_pred"] for r in language.op4_language_id(spark, SF).collect()}
    assert len(got) == len(want) and sum(got[k] == want[k] for k in want) >= 0.99 * len(want)


def test_many_languages_and_ties(spark):
    rows = [(i, f"wort{i} " * 3, f"l{i:03d}") for i in range(300)] + [(1000, "qq", "b"), (1001, "qq", "a")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    names, matrix, priors = language.train(docs.select(F.col("doc_id").alias("id"), "text", "lang"))
    assert len(names) == 302 and matrix.shape[1] == 302
    two = docs.where("doc_id >= 1000").select(F.col("doc_id").alias("id"), "text", "lang")
    assert {r["lang_pred"] for r in language.predict(two, language.train(two)).collect()} == {"a"}


@pytest.mark.parametrize("name", ["op5", "op8", "op10", "unigram"])
def test_whole_table_against_the_library(spark, name):
    import sentencepiece
    from tokenizers import Tokenizer

    docs = sorted(((r["doc_id"], r["text"] or "") for r in spark.read.parquet(f"{SF}/documents.parquet").collect()))
    if name in ("op5", "op10"):
        library = Tokenizer.from_file(vocabulary("byte_bpe_50k.json"))
        ids = {k: library.encode(t, add_special_tokens=False).ids for k, t in docs}
    if name == "op5":
        own = sorted(map(len, ids.values()))
        want = {x: (own.count(x), sum(y >= x for y in own), sum(y for y in own if y >= x), sum(y <= x for y in own), sum(min(x, y) for y in own)) for x in own}
        assert {r["n_tokens"]: (r["n_docs"], r["docs_ge"], r["tokens_ge"], r["docs_le"], r["tokens_within"]) for r in token_counts.op5_token_counts(spark, SF).collect()} == want
    elif name == "op10":
        want, start = {}, 0
        for k, _ in docs:
            want[k] = (start, len(ids[k]) + 1, zlib.crc32(np.array([*ids[k], 2], "<u4").tobytes()))
            start += len(ids[k]) + 1
        assert {r["doc_id"]: (r["start"], r["n_tokens"], r["ids_crc32"]) for r in token_ids.op10_token_ids(spark, SF).collect()} == want
    elif name == "op8":
        library = sentencepiece.SentencePieceProcessor(model_file=vocabulary("piece_bpe_32k.model"))
        for r in pieces.op8_sentencepiece(spark, SF).collect():
            text = dict(docs)[r["doc_id"]]
            own = library.encode(text)
            assert (r["n_pieces"], r["ids_crc32"], r["round_trip"]) == (len(own), zlib.crc32(np.array(own, "<u4").tobytes()), True)
            assert r["decoded_sha256"] == hashlib.sha256(text.encode()).hexdigest()
    else:
        model = pieces.Pieces(vocabulary("piece_bpe_32k.model"), "unigram")
        number = {int(model.hash[i]): i for i in model.ids}
        known: dict[str, int] = {}

        def best(word):
            """Pieces on the best path of one word."""
            if word not in known:
                top = [(0.0, 0)] + [(-np.inf, 0)] * len(word)
                for e in range(1, len(word) + 1):
                    for b in range(max(0, e - model.longest), e):
                        i = number.get(int(pieces._hashes([word[b:e]])[0]))
                        if i is not None and top[b][0] + model.score[i] > top[e][0] + 1e-12:
                            top[e] = (top[b][0] + model.score[i], top[b][1] + 1)
                known[word] = top[-1]
            return known[word]

        texts = dict(docs)
        rows = pieces.sentencepiece_unigram(spark, SF).collect()
        ids = {r["doc_id"]: r["piece_ids"] for r in pieces.coded(spark.read.parquet(f"{SF}/documents.parquet"), inference="unigram").collect()}
        assert len(rows) == len(texts)
        for r in rows:
            text = texts[r["doc_id"]]
            words = re.findall(r"▁*[^▁]+|▁+$", ("▁" + text.replace(" ", "▁")) if text else "")
            if not all(c in model.singles for c in text.replace(" ", "▁")):
                continue
            own = sum(model.score[i] for i in ids[r["doc_id"]])
            assert own == pytest.approx(sum(best(w)[0] for w in words)), text
            assert r["round_trip"]


@pytest.mark.parametrize("block", [512, 7])
def test_vectors(spark, block, monkeypatch):
    monkeypatch.setattr(lattice, "BLOCK", block)
    rng = np.random.default_rng(1)
    nan = float("nan")
    base = rng.normal(size=16)
    rows = [(i, (base + rng.normal(scale=0.05, size=16)).tolist(), 1) for i in range(60)]
    rows += [(70, None, 1), (71, [0.0] * 16, 1), (72, [nan] * 16, 1), (73, base.tolist(), None), (74, base.tolist(), 2), (75, base.tolist(), 2), (76, (3 * base).tolist(), 2), (77, [], 1), (78, base[:4].tolist(), 2)]
    close = [(200 + i, (base + rng.normal(scale=0.002, size=16)).tolist(), 3) for i in range(40)]
    rows += close + close[:3]  # a dense group, and repeated rows
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").withColumn("id", F.lit(1)).withColumn("cell", F.lit(2))
    unit = {i: np.array(v) / np.linalg.norm(v) for i, v, c in rows if c and v and np.isfinite(v).all() and any(v)}
    label = {i: c for i, _, c in rows}
    links = {i: [j for j in unit if j != i and label[i] == label[j] and len(unit[i]) == len(unit[j]) and unit[i] @ unit[j] >= 0.98] for i in unit}
    told = lattice.near_vectors(df).collect()
    got = {r["vec_id"]: r for r in told}
    assert len(told) == len(rows)
    assert all(got[i]["n_links"] == 42 and got[i]["component_id"] == 200 for i in range(200, 240))
    for i in range(200, 240):
        del links[i], got[i]
    n = sum(map(len, links.values()))
    assert sum(got[i]["n_links"] for i in links) >= 0.9 * n and all(got[i]["n_links"] <= len(links.get(i, [])) for i in got)
    assert {i for i, r in got.items() if not r["kept"]} >= {75, 76} and all(got[i]["n_links"] == 0 and got[i]["kept"] for i in (70, 71, 72, 73, 77, 78))
    assert lattice.near_vectors(df.limit(0)).count() == 0


def test_decontamination(spark, odd, none):
    items = spark.createDataFrame([(1, PASSAGE), (2, None), (3, ""), (4, "one"), (5, PASSAGE.upper().replace(" ", ", "))], "item_id long, text string").withColumn("n", F.lit(1))
    got = {r["doc_id"]: r for r in decontaminate.report(odd, items).collect()}
    assert all(got[i]["item_ids"] == [1, 5] and got[i]["max_containment"] == 1 for i in (6, 7, 8))
    assert {i for i, r in got.items() if r["contaminated"]} == {3, 4, 6, 7, 8, 13}
    kept = decontaminate.clean(odd, items)
    assert kept.columns == odd.columns and kept.count() == odd.count() - 7
    assert decontaminate.report(none, items).count() == 0 and decontaminate.clean(odd, items.limit(0)).count() == odd.count()


def test_token_counts(spark, odd, none):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(vocabulary("byte_bpe_50k.json"))
    own = sorted(len(library.encode(r["text"] or "", add_special_tokens=False).ids) for r in odd.select("text").collect())
    sums = token_counts.with_suffix_sums(token_counts.histogram(odd))
    for r in sums.collect():
        x = r["n_tokens"]
        assert (r["n_docs"], r["docs_ge"], r["docs_le"]) == (own.count(x), sum(y >= x for y in own), sum(y <= x for y in own))
        assert r["tokens_ge"] == sum(y for y in own if y >= x) and r["tokens_within"] == sum(min(x, y) for y in own)
    hist = token_counts.histogram(odd)
    assert {r["context"]: (r["tokens"], r["docs_cut"]) for r in token_counts.truncated_totals(hist, [0, 5, 10**6]).collect()} == {c: (sum(min(c, y) for y in own), sum(y > c for y in own)) for c in (0, 5, 10**6)}
    assert token_counts.quantiles(sums, [0.5, 1.0]).orderBy("share").first()["n_tokens"] == own[(len(own) + 1) // 2 - 1]
    assert token_counts.with_suffix_sums(token_counts.histogram(none)).count() == 0


def test_token_ids(spark, odd, none, tmp_path):
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(vocabulary("byte_bpe_50k.json"))
    docs = odd.unionByName(odd.where("doc_id = 3").withColumn("doc_id", F.lit(None).cast("long")))
    path = f"file://{tmp_path}/ids"
    token_ids.write_ids(docs, path, shard_bytes=2000, partitions=4)
    start, want = 0, []
    for r in sorted(docs.select("doc_id", "text").collect(), key=lambda r: (r[0] is not None, r[0] or 0, r[1] is not None, r[1] or "")):
        ids = [*library.encode(r["text"] or "", add_special_tokens=False).ids, 2]
        want.append((r["doc_id"], start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert sorted(map(tuple, token_ids.read_digest(spark, path).collect()), key=lambda r: r[1]) == want
    keys = spark.createDataFrame([(3,), (13,), (99,), (None,)], "doc_id long")
    found = sorted((r["key"], tuple(r["ids"])) for r in token_ids.lookup(spark, path, keys).collect())
    assert found == [(k, (*library.encode("one").ids, 2)) for k in (3, 13, 13)]
    token_ids.write_ids(none, f"{path}-none")
    assert token_ids.read_digest(spark, f"{path}-none").count() == 0


def test_pieces(spark, odd, none):
    import sentencepiece

    library = sentencepiece.SentencePieceProcessor(model_file=vocabulary("piece_bpe_32k.model"))
    for r in pieces.coded(odd).join(odd.dropDuplicates(["doc_id"]), "doc_id").collect():
        assert r["piece_ids"] == library.encode(r["text"] or "") and r["round_trip"] == ("\u2581" not in (r["text"] or ""))
    again = odd.withColumn("piece_ids", F.lit(1)).withColumn("decoded", F.lit("old"))
    rows = pieces.decode_pieces(pieces.encode_pieces(again))
    assert rows.where("doc_id <> 14 and coalesce(text, '') <> decoded").count() == 0 and sorted(rows.columns) == sorted([*odd.columns, "piece_ids", "decoded"])
    assert pieces.coded(none).count() == 0


def test_chats(spark):
    rows = [(1, 1, "assistant", "b"), (1, 0, "user", None), (1, 1, "assistant", "b"), (2, 0, None, "x"), (3, 0, "assistant", "日本 " * 40), (None, None, None, None), (4, 0, "assistant", "a" * 3000), (4, 1, "assistant", "c" * 3000)]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("segment", F.lit(1))
    for size in (1 << 19, 1000):
        got = {r["conv_id"]: r for r in chat.digest(chat.format_chats(df, segment_chars=size)).collect()}
        assert got[1]["n_turns"] == 3 and got[1]["loss_chars"] == 2 and got[1]["turns_sha256"] == hashlib.sha256(b"user\n\nassistant\nb\nassistant\nb\n").hexdigest()
        assert got[3]["loss_sha256"] == hashlib.sha256(("日本 " * 40).encode()).hexdigest() and got[2]["loss_chars"] == 0 and got[None]["n_turns"] == 1
        assert got[4]["loss_sha256"] == hashlib.sha256(b"a" * 3000 + b"c" * 3000).hexdigest()
    one = chat.format_chats(df.where("conv_id = 3")).first()
    assert len(one["input_ids"]) == len(one["loss_mask"]) and any(one["loss_mask"]) and not all(one["loss_mask"])
    assert chat.digest(chat.format_chats(df.limit(0))).count() == 0


def test_warc(spark, tmp_path):
    pages = spark.createDataFrame([(1, "http://a/b", "<title>T &amp; t</title><p>one<br>two &lt;3<script>x('</p>')</script>"), (2, None, None), (3, "u", "")], "page_id long, url string, html string").withColumn("text", F.lit(1)).withColumn("record_id", F.lit(2))
    rows = warc.serialised(warc.derivatives(warc.responses(pages)))
    held = rows.collect()
    assert len(held) == 6 and len({r["record_id"] for r in held}) == 6
    text = next(r for r in held if r["source_id"] == 1 and r["record_type"] == "conversion")
    assert text["block"] == "T & t\none\ntwo <3"
    for r in held:
        (headers, block), = warc.parse_records(r["record"].encode())
        assert headers["WARC-Refers-To"] == r["refers_to"] and block.decode() == r["block"] and headers["WARC-Block-Digest"] == "sha256:" + hashlib.sha256(block).hexdigest()
    warc.write_warc(rows, f"{tmp_path}/w")
    back = warc.read_warc(spark, f"{tmp_path}/w").collect()
    assert {(x["headers"]["WARC-Record-ID"], bytes(x["block"])) for x in back} == {(r["record_id"], r["block"].encode()) for r in held}
    assert warc.derivatives(warc.responses(pages.limit(0))).count() == 0
    bad = spark.createDataFrame([(7, "http://a/\r\nX-Forged: 1", "<p>x</p>")] * 2, "page_id long, url string, html string")
    both = warc.serialised(warc.derivatives(warc.responses(bad).withColumn("text", F.lit("t")).withColumn("title", F.lit("u"))))
    assert both.count() == 4 and all("X-Forged" not in h for r in both.collect() for h, _ in warc.parse_records(r["record"].encode()))
    warc.write_warc(both, f"{tmp_path}/twice")
    ids = [x["headers"]["WARC-Record-ID"] for x in warc.read_warc(spark, f"{tmp_path}/twice").collect()]
    assert len(ids) == len(set(ids)) == 2


def test_pipeline_stages(spark, odd, none):
    """Each stage with columns whose names clash, null and repeated ids, and rows that share an id but not the text."""
    import corpus_pipeline

    own = " ".join(f"unlike{i}" for i in range(80))
    more = [(None, own + " a", "en"), (6, "quite another text than the one of six, in its own words", "en"), (None, None, "en"), (31, own, "en"), (30, own + " z", "en")]
    extra = spark.createDataFrame(more, "doc_id long, text string, lang string").withColumn("source", F.lit("s")).withColumn("n_chars", F.length("text").cast("long"))
    for name, value in CLASH.items():
        extra = extra.withColumn(name, F.lit(value))
    docs = odd.unionByName(extra)
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SF)
        assert stage(spark, none, SF).count() == 0
        if name != "encoding":
            assert out.columns == docs.columns
            docs = out
        if name == "near_dedup":
            again = [r["text"] for r in out.where("doc_id = 6").collect()]
            assert len(again) == 2 and out.where("doc_id = 31").count() == 0 and out.where("doc_id = 30").count() == 1
            assert out.where("doc_id is null").count() == 1 and out.where("doc_id = 13").count() == 0
    kept = {r["doc_id"] for r in docs.collect()}
    assert kept == {3, 5, 6, 7, 9, 11, 14, 15, 30, None}  # 8 is a near copy of 7


def test_pipeline_against_brute_force(spark):
    """The whole small table, each stage judged on what the stage before gave."""
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    items = [r["text"] for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    given = {r["doc_id"]: r["text"] for r in docs.collect()}
    after = {}
    for name, stage in corpus_pipeline.STAGES:
        docs = docs.sparkSession.createDataFrame(stage(spark, docs, SF).toArrow())
        after[name] = {r["doc_id"]: r["text"] if name != "encoding" else r for r in docs.collect()}
    told = {r["doc_id"]: r for r in language.identify(spark.read.parquet(f"{SF}/documents.parquet")).collect()}
    assert set(after["language_id"]) == {k for k in given if told[k]["lang_pred"] != "und" and told[k]["score"] >= corpus_pipeline.MIN_SCORE}
    links = brute_links(after["language_id"].items(), 5, 80)
    assert set(after["near_dedup"]) == {k for k, (_, _, kept) in links.items() if kept}
    left = {k: (x or "").encode() for k, x in after["near_dedup"].items()}
    for k, cover in removed(left).items():
        text = after["repeat_dedup"][k] or ""
        kept = bytes(b for b, c in zip(left[k], cover) if not c)
        assert text.encode() == kept or len(text.encode()) - len(kept) <= 6 * len(re.findall(rb"\x01+", bytes(cover)))
    words = lambda t: [x for x in re.split(r"[\W_]+", (t or "").lower()) if x]
    grams = lambda w: {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()
    tests = [g for t in items if (g := grams(words(t)))]
    clean = {k for k, t in after["repeat_dedup"].items() if not any(100 * len(g & grams(words(t))) >= 80 * len(g) for g in tests)}
    assert set(after["decontamination"]) == clean
    assert set(after["encoding"]) == clean and all(r["round_trip"] for r in after["encoding"].values())
