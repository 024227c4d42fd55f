"""Token store, byte-level BPE and packing against the tokenizers and tiktoken libraries."""

import base64
import heapq
import random
import zlib

import numpy as np
from veilspark import _tokenizer_assets as P
import pytest
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from veilspark.llm.bpe import RankBpe, decode_documents, encode_documents, round_trip_digest
from veilspark.llm.common import CachedTokenizer
from veilspark.llm.packing import pack
from veilspark.llm.token_store import canonical_codes, code_lengths, decode_block, decode_table, digests, encode_block, read_store, write_store

JSON, RANKS = P.path("byte_bpe_50k.json"), P.path("byte_bpe_50k.tiktoken")
ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(RANKS, "rb"))}
encoding = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
library = Tokenizer.from_file(JSON)
library.encode_special_tokens = True
own_bpe = RankBpe(RANKS, P.PATTERN, most=500)
own_cached = CachedTokenizer(JSON, P.PATTERN, most=200)

TEXT = st.text(st.sampled_from("aabbcdeéü漢🙂  \n\n\t.,'s!#1٣  _-"), max_size=60)


@settings(max_examples=300, deadline=None)
@given(st.lists(TEXT, max_size=6))
def test_encoders_equal_the_libraries(texts):
    assert [np.frombuffer(b, "<u4").tolist() for b in own_bpe.encode_batch(texts)] == [encoding.encode_ordinary(t) for t in texts]
    assert [np.frombuffer(b, own_cached.kind).tolist() for b in own_cached.encode_batch(texts)] == [e.ids for e in library.encode_batch(texts, add_special_tokens=False)]
    assert [own_bpe.decode(encoding.encode_ordinary(t)) for t in texts] == [t.encode() for t in texts]


def test_special_strings_and_long_pieces():
    for t in ("<|endoftext|>", "a" * 3000, " " * 700 + "x", "ab" * 900, "don't I'LL we've"):
        assert np.frombuffer(own_bpe.encode_batch([t])[0], "<u4").tolist() == encoding.encode_ordinary(t)
        assert np.frombuffer(own_cached.encode_batch([t])[0], own_cached.kind).tolist() == library.encode(t, add_special_tokens=False).ids


@pytest.mark.parametrize(("n", "bits"), [(1, 16), (2, 16), (5, 3), (300, 9), (300, 16), (5000, 13)])
def test_code_lengths(n, bits):
    rng = np.random.default_rng(n)
    counts = np.concatenate([rng.integers(1, 10_000, n), [0, 0]])
    lengths = code_lengths(counts, bits)
    used = lengths[lengths > 0].astype(float)
    assert lengths.max() <= bits and (lengths > 0).sum() == n and (2**-used).sum() <= 1
    heap = [int(c) for c in counts if c]
    heapq.heapify(heap)
    best = 0
    while len(heap) > 1:
        both = heapq.heappop(heap) + heapq.heappop(heap)
        best += both
        heapq.heappush(heap, both)
    cost = int((counts * lengths).sum())
    assert cost >= best
    if bits == 16 and n > 1:
        assert cost == best or lengths.max() == bits


def test_length_limit_is_optimal_on_small_alphabets():
    from itertools import product

    r = random.Random(2)
    for _ in range(20):
        counts = np.array([r.randint(1, 60) for _ in range(5)])
        best = min(sum(c * x for c, x in zip(counts, xs, strict=True)) for xs in product((1, 2, 3), repeat=5) if sum(2.0**-x for x in xs) <= 1)
        assert int((counts * code_lengths(counts, 3)).sum()) == best


def test_blocks_round_trip_and_damage_is_seen():
    rng = np.random.default_rng(1)
    counts = np.append(rng.integers(1, 100, 50), 0)
    lengths = code_lengths(counts)
    table = decode_table(lengths)
    for n in (0, 1, 255, 256, 257, 5000):
        ids = rng.integers(0, 50, n)
        payload, marks = encode_block(ids, canonical_codes(lengths), lengths)
        assert (decode_block(payload, n, marks, table) == ids).all()
    with pytest.raises(ValueError):
        encode_block(np.array([50]), canonical_codes(lengths), lengths)
    with pytest.raises(ValueError):
        code_lengths(np.ones(9, np.int64), 3)


def expected(rows):
    out, start = [], 0
    for d, t in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        out.append((d, start, len(ids), zlib.crc32(ids.tobytes())))
        start += len(ids)
    return out


@pytest.mark.parametrize("which", ["docs", "odd", "none"])
def test_store(spark, request, which):
    df = request.getfixturevalue(which)
    path = write_store(df, JSON, P.PATTERN, block_tokens=3000)
    got = [tuple(r) for r in read_store(spark, path, digests).collect()]
    rows = [(r.doc_id, r.text) for r in df.collect()]
    key = lambda r: (r[0] is not None, r[0] or 0, r[1])
    assert sorted(got, key=key) == expected(rows)
    blocks = spark.read.parquet(f"{path}/blocks") if rows else None
    if blocks is not None:
        firsts = [(r.part, r.first_token) for r in blocks.select("part", "first_token").collect()]
        assert [f for _, f in sorted(firsts)] == sorted(f for _, f in firsts)


@pytest.mark.parametrize("which", ["docs", "odd", "none"])
def test_bpe_round_trip(request, which):
    import hashlib

    df = request.getfixturevalue(which)
    got = sorted((tuple(r) for r in round_trip_digest(df, RANKS, P.PATTERN).collect()), key=str)
    want = []
    for r in df.collect():
        ids = encoding.encode_ordinary(r.text or "")
        want.append((r.doc_id, len(ids), hashlib.sha256(" ".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((r.text or "").encode()).hexdigest()))
    assert got == sorted(want, key=str)


def test_encode_then_decode(docs):
    coded = encode_documents(docs, RANKS, P.PATTERN)
    back = {r.doc_id: bytes(r.data) for r in decode_documents(coded, RANKS, P.PATTERN).collect()}
    assert back == {r.doc_id: (r.text or "").encode() for r in docs.collect()}


@pytest.mark.parametrize("which", ["docs", "odd", "none"])
@pytest.mark.parametrize("fan_in", [2, 32])
def test_packing(request, which, fan_in):
    df = request.getfixturevalue(which).repartition(5)
    capacity = 128
    got = [r.asDict() for r in pack(df, JSON, P.PATTERN, capacity=capacity, open_windows=6, fan_in=fan_in).collect()]
    want = {}
    for r in df.collect():
        want.setdefault(r.doc_id, []).append([*library.encode(r.text or "", add_special_tokens=False).ids, 0])
    for d, copies in want.items():
        pieces = sorted((p["start"], p["length"]) for p in got if p["doc_id"] == d)
        assert sum(n for _, n in pieces) == sum(map(len, copies))
        if len(copies) == 1:
            at = 0
            for s, n in pieces:
                assert s == at
                at += n
            for p in (p for p in got if p["doc_id"] == d):
                ids = np.array(copies[0][p["start"] : p["start"] + p["length"]], "<u4")
                assert zlib.crc32(ids.tobytes()) == p["ids_crc32"] and p["doc_tokens"] == len(copies[0])
    windows = {}
    for p in got:
        windows.setdefault(p["sequence_id"], []).append((p["offset"], p["length"]))
    for parts in windows.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= capacity
    if got:
        total = sum(p["length"] for p in got)
        assert len(windows) * capacity <= 1.15 * total + 6 * capacity
