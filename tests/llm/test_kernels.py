"""Kernels against brute force: suffix arrays, runs, lattice points, Viterbi, perfect hashes, chunk encoding, masks."""

import random

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from infoclust.llm import chat, lattice, pieces, repeats, token_ids
from infoclust.llm.common import vocabulary

ALPHABET = ["a", "b", " ", "  ", "\n", "\n\n", "\n\n\n", "\t", "'s", "1", "é", "日", "\u180e", "\x1c", "\x85", "!", "<s>", "<|endoftext|>", " the", "\u200b", "\U0001f600", "\r\n", "ing", "th", "   ", "\x02", "\x00", "aaaa"]
texts = st.lists(st.sampled_from(ALPHABET), max_size=12).map("".join)


@pytest.fixture(scope="module")
def bpe():
    from tokenizers import Tokenizer

    path = vocabulary("byte_bpe_50k.json")
    return Tokenizer.from_file(path), token_ids.encoder(path)


@settings(max_examples=60, deadline=None)
@given(some=st.lists(texts, min_size=1, max_size=20))
def test_chunks_give_the_library_s_ids(bpe, some):
    library, ours = bpe
    ids, offsets = ours.encode(pa.array(some))
    for k, x in enumerate(some):
        assert ids[offsets[k] : offsets[k + 1]].tolist() == library.encode(x, add_special_tokens=False).ids
    assert ours.counts(pa.array(some)).tolist() == np.diff(offsets).tolist()


@pytest.fixture(scope="module")
def spm():
    import sentencepiece

    path = vocabulary("piece_bpe_32k.model")
    return sentencepiece.SentencePieceProcessor(model_file=path), *pieces.encoder(path)


@settings(max_examples=60, deadline=None)
@given(some=st.lists(texts, min_size=1, max_size=20))
def test_pieces_are_the_library_s_and_decode(spm, some):
    library, ours, model = spm
    ids, offsets = ours.encode(pieces.prefixed(pa.array(some)))
    for k, x in enumerate(some):
        assert ids[offsets[k] : offsets[k + 1]].tolist() == library.encode(x)
    assert model.decode(ids.astype(np.int64), offsets) == [x.encode() for x in some]


def test_unigram_rule_is_the_best_path():
    model = pieces.Pieces(vocabulary("piece_bpe_32k.model"), "unigram")
    ids = {int(model.hash[i]): i for i in range(len(model.hash))}

    def best(word):
        top = [0.0] + [-np.inf] * len(word)
        for e in range(1, len(word) + 1):
            for b in range(max(0, e - 16), e):
                i = ids.get(int(pieces._hashes([word[b:e]])[0]))
                if i is not None and i >= 259:
                    top[e] = max(top[e], top[b] + model.score[i])
        return top[-1]

    for word in ("▁the", "▁hello", "▁tokens", "banana"):
        assert sum(model.score[model.paths([word])[0]]) == pytest.approx(best(word))


@settings(max_examples=150, deadline=None)
@given(st.one_of(st.binary(min_size=1, max_size=60), st.lists(st.sampled_from([0, 1, 255]), min_size=1, max_size=60).map(bytes)))
def test_suffix_array(data):
    assert repeats.suffix_array(np.frombuffer(data, np.uint8), 200).tolist() == sorted(range(len(data)), key=lambda i: data[i:])


def test_runs_cover_every_window_once():
    r = random.Random(5)
    docs = [bytes(r.choice(b"ab") for _ in range(r.choice([0, 10, 199, 200, 201, 900]))) for _ in range(12)] + [b"q" * 700]
    data, offsets = np.frombuffer(b"".join(docs), np.uint8), np.cumsum([0, *map(len, docs)])
    for piece in (1 << 20, 150):
        d, s, n, *_ = repeats.runs(data, offsets, 200, piece)
        got = sorted((int(a), int(b) + j) for a, b, m in zip(d, s, n) for j in range(m))
        assert got == [(k, i) for k, x in enumerate(docs) for i in range(len(x) - 199)]


def test_lattice_points_are_the_nearest():
    rng = np.random.default_rng(2)
    assert len(lattice.ROOTS) == 240 and (np.square(lattice.ROOTS).sum(1) == 8).all()
    x = rng.normal(0, 2, (300, 8))
    home = lattice.nearest(x)
    near = (home[:, None] + np.concatenate([np.zeros((1, 8), int), lattice.ROOTS])[None]) / 2
    d = np.square(x[:, None] - near).sum(2)
    assert (d.argmin(1) == 0).all()  # no neighbour of the point is nearer
    assert (home % 2 == home[:, :1] % 2).all() and ((home.sum(1) // 2) % 2 == 0).all()


@pytest.mark.parametrize("n", [0, 1, 2, 7, 500])
def test_perfect_hash(n):
    keys = np.unique(np.random.default_rng(n).integers(-(1 << 60), 1 << 60, n))
    seeds, slots = token_ids.mph_build(keys)
    assert sorted(slots.tolist()) == list(range(len(keys)))
    if n:
        assert (slots[token_ids.mph_find(keys, seeds, len(keys))] == np.arange(len(keys))).all()


said = st.text(alphabet=st.sampled_from(list("\\<>/turn \n#:é日")), max_size=20)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.tuples(st.one_of(st.sampled_from(["user", "assistant"]), said), said), max_size=5))
def test_template_is_reversible(turns):
    formatted, spans = chat.render(turns)
    assert chat.parse(formatted) == turns
    assert [chat.unescape(formatted[a:b]) for a, b, _ in spans] == [t for _, t in turns]


def test_intersection_clips_and_gives_each_character_once():
    begins, ends = np.array([0, 2, 5, 5, 6, 9]), np.array([2, 5, 6, 6, 9, 12])
    token, turn, b, e = chat.intersect(begins, ends, [(1, 4), (5, 10)])
    kept = b < e
    assert list(zip(turn[kept], b[kept], e[kept])) == [(0, 1, 2), (0, 2, 4), (1, 5, 6), (1, 6, 9), (1, 9, 10)]


def test_pairs_of_pieces_are_judged_once(monkeypatch):
    from infoclust.llm import pieces
    from infoclust.llm.common import vocabulary

    model = pieces.Pieces(vocabulary("piece_bpe_32k.model"))
    rng = np.random.default_rng(5)
    a, b = rng.choice(model.ids, (2, 5000))
    want = model._agree(a, b)
    asked, judge = [], model._agree
    monkeypatch.setattr(model, "_agree", lambda x, y: asked.append(len(x)) or judge(x, y))
    assert (model.agree(a, b) == want).all() and (model.agree(a, b) == want).all()
    assert asked[0] == 5000 and sum(asked[1:]) < 200  # but for pairs that share a slot
    monkeypatch.setattr(model, "answers", np.full(pieces.SLOTS, -1))
    monkeypatch.setattr(pieces, "_slots", lambda h: np.zeros(h.shape, np.int64))  # all in one slot
    assert (model.agree(a, b) == want).all() and (model.agree(a[::-1], b[::-1]) == want[::-1]).all()


def test_runs_of_two_megabytes_need_little_memory():
    import tracemalloc

    data = np.random.default_rng(1).integers(97, 123, 2 << 20).astype(np.uint8)
    offsets = np.arange(0, len(data) + 1, 1 << 14)
    tracemalloc.start()
    found = repeats.runs(data, offsets)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 40 << 20
    for x, y in zip(found, repeats.runs(data, offsets, piece=1 << 20)):
        assert (x == y).all()
