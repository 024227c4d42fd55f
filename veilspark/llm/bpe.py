"""Byte-level BPE by a vocabulary of ranks: encoding with a segment tree over byte positions, decoding by table.

A tree's leaf at a live byte position holds the rank of the pair that starts there (none: infinity), its inner nodes the
leftmost least rank below; so the root is the next merge, and a merge changes three leaves and the nodes above them. Trees
of pieces of like length are rows of one array, and one step merges in every row that still has a pair.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from .common import PieceCache, rows_of, worker_cache

#: Array cells that the trees of one batch may take.
BATCH_CELLS = 1 << 20
SLICE = 512


class RankBpe:
    """Encodes and decodes by a file of lines `base64(token) rank`."""

    def __init__(self, path: str, pattern: str, most: int = 500_000):
        with open(path, "rb") as f:
            self.ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        self.matches = regex.compile(pattern).findall
        self.token = {r: t for t, r in self.ranks.items()}
        self.shift = np.int64(max(self.token).bit_length())
        pairs = {}
        for t, r in self.ranks.items():
            for cut in range(1, len(t)):
                a, b = self.ranks.get(t[:cut]), self.ranks.get(t[cut:])
                if a is not None and b is not None:
                    pairs[a << int(self.shift) | b] = r
        keys = np.fromiter(pairs, np.int64, len(pairs))
        order = np.argsort(keys)
        self.pair_keys = np.append(keys[order], np.iinfo(np.int64).max)
        self.pair_ranks = np.append(np.fromiter(pairs.values(), np.int64, len(pairs))[order], 0)
        self.byte_ids = np.array([self.ranks[bytes([b])] for b in range(256)], np.int64)
        self.known = PieceCache(most)
        self.digits = {r: str(r) for r in self.token}

    def _pair_rank(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        key = left << self.shift | right
        at = np.searchsorted(self.pair_keys, key)
        return self.pair_ranks[at], self.pair_keys[at] == key

    def _merge_rows(self, pieces: list[bytes], width: int) -> list[np.ndarray]:
        n, size = len(pieces), np.array([len(p) for p in pieces])
        none = np.iinfo(np.int64).max
        col = np.arange(width)
        filled = col < size[:, None]
        ids = np.zeros((n, width + 1), np.int64)
        ids[:, :width][filled] = self.byte_ids[np.frombuffer(b"".join(pieces), np.uint8)]
        live = filled.copy()
        after = np.broadcast_to(np.arange(1, width + 2), (n, width + 1)).copy()  # the next live position; size: none
        before = np.broadcast_to(np.arange(-1, width), (n, width + 1)).copy()
        tree = np.full((n, 2 * width), none)
        r, c = np.nonzero(col < size[:, None] - 1)
        rank, found = self._pair_rank(ids[r, c], ids[r, c + 1])
        tree[r[found], width + c[found]] = rank[found] * width + c[found]
        level = width
        while level > 1:
            half = level // 2
            tree[:, half:level] = np.minimum(tree[:, level : 2 * level : 2], tree[:, level + 1 : 2 * level : 2])
            level = half
        rows = np.nonzero(tree[:, 1] != none)[0]
        while rows.size:
            top = tree[rows, 1]
            at = top % width
            gone = after[rows, at]
            ids[rows, at] = top // width
            nxt = after[rows, gone]
            after[rows, at] = nxt
            live[rows, gone] = False
            has_next = nxt < size[rows]
            before[rows, np.minimum(nxt, width)] = at
            leaf = np.full(rows.size, none)
            rank, found = self._pair_rank(ids[rows, at], ids[rows, np.minimum(nxt, width)])
            ok = found & has_next
            leaf[ok] = rank[ok] * width + at[ok]
            prev = before[rows, at]
            has_prev = prev >= 0
            rank, found = self._pair_rank(ids[rows, prev], ids[rows, at])
            ok = found & has_prev
            leaf_prev = np.full(rows.size, none)
            leaf_prev[ok] = rank[ok] * width + prev[ok]
            tree[rows, width + at] = leaf
            tree[rows, width + gone] = none
            tree[rows[has_prev], width + prev[has_prev]] = leaf_prev[has_prev]
            rr = np.concatenate([rows, rows, rows[has_prev]])
            node = np.concatenate([at, gone, prev[has_prev]]) + width
            span = width
            while span > 1:
                node = node >> 1
                tree[rr, node] = np.minimum(tree[rr, 2 * node], tree[rr, 2 * node + 1])
                span >>= 1
            rows = rows[tree[rows, 1] != none]
        return np.split(ids[:, :width][live].astype("<u4"), np.cumsum(live.sum(1))[:-1])

    def merge(self, pieces: list[bytes]) -> list[bytes]:
        """The ids of each piece, as little-endian unsigned 32-bit integers; no match of the pattern is sought in them."""
        out: list[bytes] = [b""] * len(pieces)
        classes: dict[int, list[int]] = {}
        for i, p in enumerate(pieces):
            whole = self.ranks.get(p)
            if whole is not None:
                out[i] = whole.to_bytes(4, "little")
            elif p:
                classes.setdefault(max(4, 1 << (len(p) - 1).bit_length()), []).append(i)
        for width, members in classes.items():
            most = max(1, BATCH_CELLS // width)
            for k in range(0, len(members), most):
                part = members[k : k + most]
                for i, ids in zip(part, self._merge_rows([pieces[i] for i in part], width), strict=True):
                    out[i] = ids.tobytes()
        return out

    def encode_batch(self, texts: list[str | None]) -> list[bytes]:
        self.known.trim()
        known = self.known
        found = [self.matches(t) if t else [] for t in texts]
        new = list({p for f in found for p in f if p not in known})
        if new:
            known.update(zip(new, self.merge([p.encode("utf-8") for p in new]), strict=True))
        return [b"".join(map(known.__getitem__, f)) for f in found]

    def decode(self, ids: list[int]) -> bytes:
        return b"".join(map(self.token.__getitem__, ids))


def bpe_for(path: str, pattern: str) -> RankBpe:
    return worker_cache(("ranks", path, pattern), lambda: RankBpe(path, pattern))


def encode_documents(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, ids array<int> of each whole text. A null or empty text has no ids; a null doc_id and repeated rows stay."""
    kind = pa.schema([("doc_id", pa.int64()), ("ids", pa.list_(pa.int32()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = bpe_for(path, pattern)
        for ids, texts in rows_of(batches, "doc_id", "text", size=SLICE):
            raw = own.encode_batch(texts)
            flat = np.frombuffer(b"".join(raw), "<i4")
            ends = np.cumsum([0, *(len(b) // 4 for b in raw)]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.ListArray.from_arrays(pa.array(ends), pa.array(flat))], schema=kind)

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, ids array<int>")


def decode_documents(coded: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, data binary of coded (doc_id, ids array<int>). Null ids give null; an id outside the vocabulary raises KeyError."""
    kind = pa.schema([("doc_id", pa.int64()), ("data", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = bpe_for(path, pattern)
        for ids, lists in rows_of(batches, "doc_id", "ids", size=SLICE):
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array([None if x is None else own.decode(x) for x in lists], pa.binary())], schema=kind)

    return coded.select("doc_id", "ids").mapInArrow(run, "doc_id long, data binary")


def round_trip_digest(docs: DataFrame, path: str, pattern: str) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256 of each whole text, encoded and decoded in one pass over the rows.

    A null text counts as empty: no ids, the digests of nothing. An empty table gives an empty result. Columns other than
    doc_id and text are not looked at.
    """
    kind = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("ids_sha256", pa.string()), ("decoded_sha256", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = bpe_for(path, pattern)
        digits = own.digits.__getitem__
        sha = hashlib.sha256
        for ids, texts in rows_of(batches, "doc_id", "text", size=SLICE):
            n, coded, plain = [], [], []
            for raw in own.encode_batch(texts):
                tokens = np.frombuffer(raw, "<u4").tolist()
                n.append(len(tokens))
                coded.append(sha(" ".join(map(digits, tokens)).encode()).hexdigest())
                plain.append(sha(own.decode(tokens)).hexdigest())
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(n, pa.int64()), pa.array(coded), pa.array(plain)], schema=kind)

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string")
