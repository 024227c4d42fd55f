"""Ranges of documents that ask the whole corpus about fingerprints, without a row for each fingerprint.

Documents are dealt to chunks: ranges of doc_id of some megabytes of text each, so that chunk numbers follow document order.
A chunk sends each bucket of fingerprints one sorted binary array; the bucket's task sees all chunks' arrays and answers each
with one binary array of its own. However often a fingerprint comes in a chunk, it is sent once; so a text or passage that a
third of all documents share costs a bucket one entry a chunk. All of it is one plan, in which the chunks' texts are shuffled
once and that shuffle is read again by each later step.

Messages are chunks times buckets. Where that would be more than `MOST_DIRECT`, they go by relays: a chunk sends one message to
each of about the square root of all buckets at a time, and groups of chunks are put together before a bucket gets them; so there
are about n^1.5 messages for n chunks, and answers go back the same way.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass
from math import isqrt

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import drop_worker_cache

CHUNK_BYTES = 4 << 20
#: Chunks of larger tables get larger, up to this: there are about `FEW_CHUNKS` until then.
MOST_CHUNK_BYTES, FEW_CHUNKS = 32 << 20, 1 << 14
#: Bytes of messages that a bucket is meant to get.
BUCKET_BYTES = 8 << 20
#: Messages that go straight from chunks to buckets.
MOST_DIRECT = 1 << 22
#: Bounds that are looked up by nested conditions in the JVM; more go to Python.
MOST_NATIVE = 64
#: Ranges of doc_id whose bytes are summed, for each chunk, before ranges are put together to chunks.
FINE = 8

MESSAGE = "target int, chunk int, kind int, data binary"
MESSAGE_KIND = pa.schema([("target", pa.int32()), ("chunk", pa.int32()), ("kind", pa.int32()), ("data", pa.binary())])
ASK, STATE, REPLY = 0, 1, 2
_LEAST = np.iinfo(np.int64).min


@dataclass(frozen=True)
class Route:
    """How chunks and buckets reach each other: `span` buckets to a message, `group` chunks to a relay; 1 and 0 without relays."""

    chunks: int
    buckets: int
    span: int = 1
    group: int = 0

    @staticmethod
    def between(chunks: int, buckets: int) -> Route:
        if chunks * buckets <= MOST_DIRECT:
            return Route(chunks, buckets)
        return Route(chunks, buckets, isqrt(buckets - 1) + 1, isqrt(chunks - 1) + 1)

    def asks(self, chunk: int, arrays: Iterable[tuple[int, bytes]]) -> list[tuple[int, int, int, bytes]]:
        """Messages of a chunk from (bucket, array)."""
        if not self.group:
            return [(b, chunk, ASK, data) for b, data in arrays]
        out: dict[int, list[tuple[int, bytes]]] = {}
        for b, data in arrays:
            out.setdefault(b // self.span, []).append((b, data))
        return [(s, chunk, ASK, _parcel(part)) for s, part in out.items()]

    def replies(self, table: pa.Table) -> dict[int, bytes]:
        """bucket: answer, from the messages to a chunk."""
        rows = zip(table.column("target").to_pylist(), table.column("kind").to_pylist(), table.column("data").to_pylist(), strict=True)
        found = [(t, d) for t, k, d in rows if k == REPLY]
        return dict(found) if not self.group else {b: x for _, d in found for b, x in _opened(d)}


def _parcel(parts: list[tuple[int, bytes]]) -> bytes:
    """(number, bytes) pairs in one array of bytes."""
    head = np.array([len(parts), *(n for n, _ in parts), *(len(d) for _, d in parts)], "<i8")
    return head.tobytes() + b"".join(d for _, d in parts)


def _opened(data: bytes) -> list[tuple[int, bytes]]:
    n = int(np.frombuffer(data, "<i8", 1)[0])
    numbers, sizes = np.frombuffer(data, "<i8", 2 * n, 8).reshape(2, n).tolist()
    at = 8 + 16 * n
    out = []
    for number, size in zip(numbers, sizes, strict=True):
        out.append((number, data[at : at + size]))
        at += size
    return out


def text_order(doc_id: int | None, text: bytes) -> tuple:
    """Documents come by id, null ids first; those of one id by a checksum of their text, then by the text."""
    return doc_id is not None, doc_id or 0, zlib.crc32(text), text


def _lookup(bounds: np.ndarray) -> Callable[[np.ndarray, np.ndarray], np.ndarray]:
    """The chunk of (id, share between 0 and 1): an id that is several bounds has the chunks between them, by the share."""

    def find(ids: np.ndarray, share: np.ndarray) -> np.ndarray:
        low, high = np.searchsorted(bounds, ids, side="left"), np.searchsorted(bounds, ids, side="right")
        hot = high - low > 1
        return np.where(hot, low + np.floor(share * (high - low + 1)).astype(np.int64), low).astype(np.int32)

    return find


def _share(text: str = "text") -> Column:
    return F.coalesce(F.crc32(F.col(text).cast("binary")), F.lit(0)) / float(1 << 32)


def _chunk_of(rows: DataFrame, bounds: np.ndarray, id_column: str, share: str) -> Column:
    ids = F.coalesce(F.col(id_column), F.lit(_LEAST))
    unique, first, times = np.unique(bounds, return_index=True, return_counts=True)
    if len(unique) < MOST_NATIVE:
        limits, firsts, widths = unique.tolist(), [*first.tolist(), len(bounds)], times.tolist()

        def chosen(low: int, high: int) -> Column:
            if low == high:
                if low == len(limits) or widths[low] == 1:
                    return F.lit(firsts[low])
                spread = firsts[low] + F.floor(F.col(share) * (widths[low] + 1))
                return F.when(ids == limits[low], spread).otherwise(F.lit(firsts[low])).cast("int")
            mid = (low + high) // 2
            return F.when(ids <= limits[mid], chosen(low, mid)).otherwise(chosen(mid + 1, high))

        return chosen(0, len(limits))
    find = _lookup(bounds)

    @F.arrow_udf("int")
    def chunk_of(columns: Iterator[tuple[pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        drop_worker_cache()
        for column, at in columns:
            yield pa.array(find(column.to_numpy(zero_copy_only=False), at.to_numpy(zero_copy_only=False)))

    return chunk_of(ids, F.col(share))


def in_chunks(docs: DataFrame, chunk_bytes: int = CHUNK_BYTES, columns: tuple[str, ...] = ("doc_id", "text"), most_bytes: int = MOST_CHUNK_BYTES) -> tuple[DataFrame, int]:
    """`docs` with a column chunk that rises with doc_id (null: first), and the number of chunks.

    Bytes are summed over fine ranges of doc_id, and ranges are put together to chunks of about `chunk_bytes`; small tables get a
    chunk for each core. Rows of an id that is larger than a chunk are dealt by a checksum of their text. Chunks
    of large tables are larger, up to `most_bytes`.
    """
    rows = docs.select(*columns)
    cores = docs.sparkSession.sparkContext.defaultParallelism
    sized = rows.select(F.coalesce(F.col("doc_id"), F.lit(_LEAST)).alias("i"), F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("b"), _share().alias("s"))
    n_rows, total = sized.agg(F.count("*"), F.coalesce(F.sum("b"), F.lit(0))).first()
    size = max(chunk_bytes, min(most_bytes, total // FEW_CHUNKS))
    n = max(1, -(-total // size), min(2 * cores, n_rows // 64))
    if n == 1:
        return rows.withColumn("chunk", F.lit(0)), 1
    fine = FINE * n
    found = sized.agg(F.percentile_approx("i", [i / fine for i in range(1, fine)], max(10_000, 4 * fine))).first()[0]
    bounds = np.array(found, np.int64)
    each = sized.withColumn("c", _chunk_of(sized, bounds, "i", "s")).groupBy("c").agg(F.sum(F.col("b") + 64).alias("b")).collect()  # one short row a fine range
    weight = np.zeros(fine, np.int64)
    for r in each:
        weight[r.c] = r.b
    ends = np.cumsum(weight)
    cut = np.unique(np.searchsorted(ends, ends[-1] * np.arange(1, n) // n, side="left"))
    bounds = bounds[cut[cut < len(bounds)]]
    keyed = rows.withColumn("veil_share", _share())
    return keyed.withColumn("chunk", _chunk_of(keyed, bounds, "doc_id", "veil_share")).drop("veil_share"), len(bounds) + 1


def route_for(rows: DataFrame, n_chunks: int, chunk_bytes: int, asked: float) -> Route:
    """A route for chunks that send `asked` bytes for each byte of text."""
    cores = rows.sparkSession.sparkContext.defaultParallelism
    return Route.between(n_chunks, max(1, min(n_chunks, max(2 * cores, int(n_chunks * chunk_bytes * asked / BUCKET_BYTES) + 1))))


def pack_words(values: np.ndarray, width: int) -> bytes:
    """The low `width` bytes of unsigned 64-bit integers."""
    return np.ascontiguousarray(values.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]).tobytes()


def unpack_words(data: bytes, width: int) -> np.ndarray:
    raw = np.frombuffer(data, np.uint8).reshape(-1, width)
    out = np.zeros((len(raw), 8), np.uint8)
    out[:, :width] = raw
    return out.view("<u8").reshape(-1)


def mixed(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit integers that spreads every bit."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    return x ^ (x >> np.uint64(32))


def by_bucket(bucket: np.ndarray, value: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The order by (bucket, value), the buckets there are, and where each begins in that order (with the end)."""
    order = np.lexsort((value, bucket))
    kept, starts = np.unique(bucket[order], return_index=True)
    return order, kept, np.append(starts, len(order))


def messages(rows: list[tuple[int, int, int, bytes]]) -> pa.Table:
    cols = list(zip(*rows, strict=True)) if rows else [[], [], [], []]
    return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(cols, MESSAGE_KIND, strict=True)], schema=MESSAGE_KIND)


def _rows(table: pa.Table) -> list[tuple[int, int, int, bytes]]:
    return sorted(zip(*(table.column(n).to_pylist() for n in ("target", "chunk", "kind", "data")), strict=True), key=lambda r: r[:2])


def answered(sent: DataFrame, answer: Callable[[list[int], list[bytes]], list[bytes]], route: Route) -> DataFrame:
    """Rows of kind ASK go to their bucket, which answers each chunk; rows of kind STATE (target: -1 - chunk) come back as they are.

    `answer` gets a bucket's chunks, ascending, with their arrays, and gives an answer for each. Answers have the bucket as
    target and the kind REPLY; Route.asks and Route.replies pack and unpack both.
    """
    relayed = route.group > 0

    def gather(key: tuple, table: pa.Table) -> pa.Table:
        """To a relay: the arrays of a group of chunks for each of some buckets."""
        drop_worker_cache()
        out, parts = [], {}
        for target, chunk, kind, data in _rows(table):
            if kind == STATE:
                out.append((target, chunk, kind, data))
                continue
            for b, x in _opened(data):
                parts.setdefault(b, []).append((chunk, x))
        return messages(out + [(b, chunks[0][0] // route.group, ASK, _parcel(chunks)) for b, chunks in parts.items()])

    def at_bucket(key: tuple, table: pa.Table) -> pa.Table:
        drop_worker_cache()
        rows = _rows(table)
        out = [r for r in rows if r[2] == STATE]
        asked = [r for r in rows if r[2] == ASK]
        if not asked:
            return messages(out)
        if not relayed:
            return messages(out + [(r[0], r[1], REPLY, d) for r, d in zip(asked, answer([r[1] for r in asked], [r[3] for r in asked]), strict=True)])
        chunks = sorted(x for r in asked for x in _opened(r[3]))
        by_group: dict[int, list[tuple[int, bytes]]] = {}
        for (c, _), d in zip(chunks, answer([c for c, _ in chunks], [d for _, d in chunks]), strict=True):
            by_group.setdefault(c // route.group, []).append((c, d))
        return messages(out + [(asked[0][0], g, REPLY, _parcel(part)) for g, part in by_group.items()])

    def scatter(key: tuple, table: pa.Table) -> pa.Table:
        """From a relay: for each chunk of a group what some buckets answer."""
        drop_worker_cache()
        out, parts = [], {}
        for target, chunk, kind, data in _rows(table):
            if kind == STATE:
                out.append((target, chunk, kind, data))
                continue
            for c, x in _opened(data):
                parts.setdefault(c, []).append((target, x))
        return messages(out + [(part[0][0] // route.span, c, REPLY, _parcel(part)) for c, part in parts.items()])

    if not relayed:
        return sent.groupBy("target").applyInArrow(at_bucket, MESSAGE)
    state = F.col("kind") == STATE
    met = sent.groupBy("target", F.when(state, F.lit(-1)).otherwise(F.floor(F.col("chunk") / route.group))).applyInArrow(gather, MESSAGE)
    told = met.groupBy("target").applyInArrow(at_bucket, MESSAGE)
    return told.groupBy(F.when(state, F.col("target")).otherwise(F.floor(F.col("target") / route.span)), F.when(state, F.lit(-1)).otherwise(F.col("chunk"))).applyInArrow(scatter, MESSAGE)
