"""Hash kernels, the memoised encoder, wavelet matrices, shard files."""

import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from progression.llm import kernel as K
from progression.llm import tokens as T

texts = st.lists(st.one_of(st.none(), st.text(alphabet="ab Z9\n\t é漢'., 　<|>", max_size=40)), min_size=1, max_size=8)


@settings(max_examples=60, deadline=None)
@given(texts)
def test_words_equal_regular_expression(rows):
    for at, to, data, offsets in K.chunks(pa.array(rows, pa.string())):
        hashes, starts, ends, first = K.words(data, offsets, K.SPACE_WORDS)
        seen = {}
        for k in range(at, to):
            raw = (rows[k] or "").encode()
            own = re.findall(rb"[^\x20\x09-\x0d]+", raw)
            assert first[k - at + 1] - first[k - at] == len(own)
            for w, h in zip(own, hashes[first[k - at] : first[k - at + 1]].tolist(), strict=True):
                assert seen.setdefault(w.lower() if w.isascii() else re.sub(rb"[A-Z]", lambda m: m[0].lower(), w), h) == h
        assert len(set(seen.values())) == len(seen)


def test_grams_stay_inside_rows():
    (_, _, data, offsets), = K.chunks(pa.array(["a b c", "a b", "", "x a b c"]))
    hashes, _, _, first = K.words(data, offsets, K.SPACE_WORDS)
    runs, bounds = K.grams(hashes, first, 3)
    assert np.diff(bounds).tolist() == [1, 0, 0, 2]
    assert runs[0] == runs[2]


def test_packing_round_trips():
    x = np.sort(np.random.default_rng(0).integers(0, 2**63, 1000, dtype=np.uint64))
    assert np.array_equal(K.ungaps(K.gaps(x), 1000), x) and K.pack(x[:0]) == b""
    assert np.array_equal(K.unpack(K.pack(x.astype(np.uint32)), np.uint32, 1000), x.astype(np.uint32))


@pytest.fixture(scope="module")
def encoder():
    return T.PieceEncoder(T.vocabulary_path(), most=40)


@pytest.fixture(scope="module")
def plain():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(T.vocabulary_path())
    t.encode_special_tokens = True
    return t


@settings(max_examples=150, deadline=None)
@given(texts)
def test_encoder_equals_whole_texts(encoder, plain, rows):
    for at, to, data, offsets in K.chunks(pa.array(rows, pa.string())):
        ids, counts = encoder.encode(data, offsets)
        want = [[*e.ids, T.END_ID] for e in plain.encode_batch([x or "" for x in rows[at:to]], add_special_tokens=False)]
        assert counts.tolist() == [len(w) for w in want]
        assert ids.tolist() == sum(want, [])


@pytest.fixture(scope="module")
def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(T.vocabulary_path())


marks = st.lists(st.sampled_from(["<|endoftext|>", "<|endof", "text|>", " ", "a", " two", "\n", "é", ">", "<"]), max_size=9).map("".join)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.one_of(st.none(), marks), min_size=1, max_size=8))
def test_encoder_equals_unmodified_tokenizer(encoder, library, rows):
    for at, to, data, offsets in K.chunks(pa.array([*rows, "one <|endoftext|> two", "<|endof", "text|>"])):
        ids, counts = encoder.encode(data, offsets)
        want = [[*library.encode(x or "", add_special_tokens=False).ids, T.END_ID] for x in [*rows, "one <|endoftext|> two", "<|endof", "text|>"][at:to]]
        assert counts.tolist() == [len(w) for w in want]
        assert ids.tolist() == sum(want, [])


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 300), max_size=200))
def test_wavelet_matrix(values):
    ids = np.array(values, np.uint16)
    w = T.WaveletMatrix.of(ids, 9)
    assert np.array_equal(w.decode(), ids)
    for at in range(0, len(ids), 7):
        assert w.access(at) == ids[at]
    for v in set(values[:5]) | {301, 999}:
        where = np.flatnonzero(ids == v).tolist()
        assert w.locate(v) == where and w.count(v) == len(where) and w.select(v, len(where)) == -1
        assert w.rank(v, len(ids) // 2) == int((ids[: len(ids) // 2] == v).sum())


def test_shard_file_round_trip():
    ids = np.arange(500, dtype=np.uint16)
    blob = T.to_bytes(3, 1, np.array([5, 9]), np.array([True, False]), np.array([200, 300]), ids, 16)
    assert T.header(blob) == (3, 1, 500, 2, 16)
    shard = T.ShardReader(blob + b"\n")
    assert shard.doc_ids.tolist() == [5, 9] and shard.known.tolist() == [True, False] and shard.counts.tolist() == [200, 300]
    assert np.array_equal(shard.decode(), ids)
    with pytest.raises(ValueError):
        T.ShardReader(b"x" * len(blob))


@pytest.mark.parametrize("n", [0, 1, 1023, 1024, 1025, (1 << 19) + 3, (1 << 20) + 1000])
def test_file_answers_without_inflating_all(n):
    rng = np.random.default_rng(n)
    ids = np.minimum(rng.geometric(0.01, n), 500).astype(np.uint16)
    ids[: n // 2 : 97] = 2
    blob = T.to_bytes(0, 0, np.array([1]), np.array([True]), np.array([n]), ids, 16)
    shard = T.ShardReader(blob)
    assert shard.inflated == 0 and shard.count(77) == int((ids == 77).sum())
    for at in rng.integers(0, n, 20).tolist() if n else []:
        assert shard.access(at) == ids[at] and shard.rank(2, at) == int((ids[:at] == 2).sum())
    where = np.flatnonzero(ids == 2)
    for k in range(0, len(where), max(1, len(where) // 15)):
        assert shard.select(2, k) == where[k]
    assert shard.select(2, len(where)) == -1
    at = np.sort(rng.integers(0, n + 1, 50))
    assert shard.counts_before(2, at).tolist() == [int((ids[:x] == 2).sum()) for x in at]
    if n > 1 << 20:
        fresh = T.ShardReader(blob)
        fresh.access(5)
        assert fresh.inflated <= 16 < 3 * 16
    assert np.array_equal(shard.decode(), ids)


def test_corpus_round_trip(spark, make, plain):
    rows = [(7, "a longer text with words"), (2, None), (5, ""), (3, "é 漢字\n\n x"), (None, "no id"), (7, "same id"), (1, "word " * 30_000)]
    got = T.encode_corpus(make(rows, {"part": "'clash'", "start": "1"})).collect()
    assert len(got) == len(rows)
    order = sorted(got, key=lambda r: r.start)
    assert [r.doc_id for r in order] == [None, 1, 2, 3, 5, 7, 7]
    at = 0
    for r in order:
        assert r.start == at
        at += r.n_tokens
    want = {(i, zlib.crc32(np.array([*plain.encode(t or "", add_special_tokens=False).ids, 2], "<u4").tobytes())) for i, t, *_ in rows}
    assert {(r.doc_id, r.ids_crc32) for r in got} == want
    assert all(r.n_end_ids >= 1 for r in got) and {r.doc_id: r.n_end_ids for r in got}[2] == 1
    assert T.encode_corpus(make(rows).limit(0)).count() == 0
