"""A store of token ids: canonical length-limited Huffman codes from global counts, in blocks that decode by themselves.

The store is a folder of Parquet files that hold binary blocks, in ascending doc_id order, so any file system that Spark
reaches can keep it and a lost executor's blocks are written anew. `blocks/` has one row a block:

    part               the range of doc_ids, a folder each
    first_token        ids in all blocks before it, so also the order of the blocks
    n_tokens           ids in it
    doc_ids, doc_tokens   its documents and how many ids each has
    payload            the codes, most significant bit first, in bytes
    checkpoints        bit offset of every `CHECKPOINT`-th id, from 0

`code/` has one row: the length of each id's code (0: unused). Canonical codes follow from the lengths: shorter first, then
smaller ids. Decoding looks `MAX_BITS` bits ahead into a table of (id, length), for all checkpoints of a block at once.
"""

from __future__ import annotations

import uuid
import zlib
from bisect import bisect_right
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import drop_worker_cache, free_shuffles, rows_of, shared_folder, tokenizer_for, written
from .exchange import in_chunks

MAX_BITS = 16
BLOCK_TOKENS = 1 << 17
CHECKPOINT = 128
#: Ids that are coded at a time: arrays of this size stay in a core's cache.
STEP = 1 << 14
#: Bytes of text that a range of doc_ids is cut for.
RANGE_BYTES = 24 << 20
#: Ranges of large tables are larger, up to this: they are streamed, no task holds one.
MOST_RANGE_BYTES = 512 << 20


def code_lengths(counts: np.ndarray, max_bits: int = MAX_BITS) -> np.ndarray:
    """Lengths of an optimal prefix code with no length over `max_bits`, by packages and merges; 0 where the count is 0.

    One used id gets one bit; no used id gives all zeros. More than 2**max_bits used ids raise ValueError.
    """
    used = np.nonzero(counts)[0]
    lengths = np.zeros(len(counts), np.uint8)
    if used.size > 1 << max_bits:
        raise ValueError(f"{used.size} ids don't fit codes of {max_bits} bits")
    if used.size <= 1:
        lengths[used] = 1
        return lengths
    used = used[np.lexsort((used, counts[used]))]
    weight = counts[used].astype(np.float64)
    n = used.size
    levels, now = [], weight
    for _ in range(max_bits - 1):
        pairs = now[: now.size // 2 * 2].reshape(-1, 2).sum(1)
        merged = np.concatenate([weight, pairs])
        order = np.argsort(merged, kind="stable")
        levels.append(order < n)
        now = merged[order]
    take = 2 * n - 2  # of the last list; each package taken there takes two of the list before
    for is_leaf in reversed(levels):
        leaves = int(is_leaf[:take].sum())
        lengths[used[:leaves]] += 1
        take = 2 * (take - leaves)
    lengths[used[:take]] += 1
    return lengths


def canonical_codes(lengths: np.ndarray) -> np.ndarray:
    order = np.lexsort((np.arange(len(lengths)), lengths))
    order = order[lengths[order] > 0]
    codes, code, last = np.zeros(len(lengths), np.uint64), 0, 0
    for s in order.tolist():
        code <<= int(lengths[s]) - last
        last = int(lengths[s])
        codes[s] = code
        code += 1
    return codes


def decode_table(lengths: np.ndarray, max_bits: int = MAX_BITS) -> np.ndarray:
    """For each value of `max_bits` bits the id whose code begins it, times 32, plus that code's length (0: no code does)."""
    order = np.lexsort((np.arange(len(lengths)), lengths))
    order = order[lengths[order] > 0]
    spans = 1 << (max_bits - lengths[order].astype(np.int64))
    out = np.zeros(1 << max_bits, np.uint32)
    filled = np.repeat(order.astype(np.uint32) << 5 | lengths[order], spans)
    out[: filled.size] = filled
    return out


def encode_block(ids: np.ndarray, codes: np.ndarray, lengths: np.ndarray, checkpoint: int = CHECKPOINT) -> tuple[bytes, np.ndarray]:
    """The codes of `ids` as bytes, and the bit offset of every `checkpoint`-th one."""
    total = int(lengths[ids].sum(dtype=np.int64))
    if total >= 1 << 31:
        raise ValueError("a block holds less than 2**31 bits")
    out, base, marks = np.zeros(total // 32 + 2, np.uint64), 0, []
    for at in range(0, ids.size, STEP):
        part = ids[at : at + STEP]
        size = lengths[part]
        if not size.all():
            raise ValueError("an id has no code")
        ends = np.cumsum(size, dtype=np.int32) + np.int32(base)
        starts = ends - size
        marks.append(starts[-at % checkpoint :: checkpoint])
        word, shift = starts >> 5, (64 - (starts & 31) - size).astype(np.uint64)  # each code lies in two 32-bit words at most
        value = codes[part] << shift
        first = np.nonzero(np.diff(word, prepend=-1))[0]
        both = np.add.reduceat(value, first)  # codes in a word don't overlap
        out[word[first]] |= both >> np.uint64(32)
        out[word[first] + 1] |= both & np.uint64(0xFFFFFFFF)
        base = int(ends[-1])
    return out.astype(">u4").tobytes()[: (total + 7) // 8], np.concatenate(marks) if marks else np.zeros(0, np.int32)


def decode_block(payload: bytes, n_tokens: int, checkpoints: np.ndarray, table: np.ndarray, checkpoint: int = CHECKPOINT, max_bits: int = MAX_BITS) -> np.ndarray:
    """All ids of a block; the runs between checkpoints are decoded side by side."""
    if not n_tokens:
        return np.zeros(0, np.uint32)
    raw = np.frombuffer(payload + bytes(8), np.uint8).astype(np.uint32)
    window = raw[:-3] << 24 | raw[1:-2] << 16 | raw[2:-1] << 8 | raw[3:]  # the 32 bits from each byte on
    at = np.array(checkpoints, np.uint32)
    out = np.zeros((checkpoint, at.size), np.uint32)
    tail = n_tokens - (at.size - 1) * checkpoint
    room, mask, seven, low = np.uint32(32 - max_bits), np.uint32((1 << max_bits) - 1), np.uint32(7), np.uint32(31)
    for k in range(checkpoint):
        if k == tail:
            at = at[:-1]
            if not at.size:
                break
        found = table[(window[at >> 3] >> (room - (at & seven))) & mask]
        out[k, : at.size] = found
        at = at + (found & low)
    ids = out.T.reshape(-1)[:n_tokens]
    if not (ids & low).all():
        raise ValueError("damaged block: no code fits")
    return ids >> np.uint32(5)


_RAW = "doc_id long, tokens binary, counts binary, part int, start long, token_count long"
_RAW_KIND = pa.schema([("doc_id", pa.int64()), ("tokens", pa.binary()), ("counts", pa.binary()), ("part", pa.int32()), ("start", pa.int64()), ("token_count", pa.int64())])
_BLOCK = "part int, first_token long, n_tokens long, doc_ids array<long>, doc_tokens array<long>, payload binary, checkpoints array<int>"
_BLOCK_KIND = pa.schema([("part", pa.int32()), ("first_token", pa.int64()), ("n_tokens", pa.int64()), ("doc_ids", pa.list_(pa.int64())), ("doc_tokens", pa.list_(pa.int64())), ("payload", pa.binary()), ("checkpoints", pa.list_(pa.int32()))])


def _tokenize(tokenizer: str, pattern: str, end_id: int):
    """Rows of ids in the order of the partition; a last row has how often each id came and how many there were."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = tokenizer_for(tokenizer, pattern)
        end_bytes = np.array([end_id], own.kind).tobytes()
        counts = np.zeros(end_id + 1, np.int64)
        wide, now, total = own.kind.itemsize, None, 0

        def ended() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.nulls(1, pa.int64()), pa.nulls(1, pa.binary()), pa.array([counts.astype("<i8").tobytes()], pa.binary()), pa.array([now], pa.int32()), pa.nulls(1, pa.int64()), pa.array([total], pa.int64())], schema=_RAW_KIND)

        for ids, parts, texts in rows_of(batches, "doc_id", "chunk", "text"):
            at = 0
            while at < len(ids):
                end = bisect_right(parts, parts[at], at)
                if parts[at] != now:
                    if now is not None:
                        yield ended()
                    now, total, counts = parts[at], 0, np.zeros(end_id + 1, np.int64)
                raw = [b + end_bytes for b in own.encode_batch(texts[at:end])]
                some = np.bincount(np.frombuffer(b"".join(raw), own.kind), minlength=len(counts))
                some[: len(counts)] += counts
                counts, n = some, len(raw)
                ends = total + np.cumsum([len(b) // wide for b in raw])
                starts, total = np.append(total, ends[:-1]), int(ends[-1])
                yield pa.RecordBatch.from_arrays([pa.array(ids[at:end], pa.int64()), pa.array(raw, pa.binary()), pa.nulls(n, pa.binary()), pa.array([now] * n, pa.int32()), pa.array(starts, pa.int64()), pa.nulls(n, pa.int64())], schema=_RAW_KIND)
                at = end
        if now is not None:
            yield ended()

    return run


def _add_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total = np.zeros(0, np.int64)
    for (blobs,) in rows_of(batches, "counts", size=16):
        for b in blobs:
            more = np.frombuffer(b, "<i8")
            if len(more) > len(total):
                total = np.append(total, np.zeros(len(more) - len(total), np.int64))
            total[: len(more)] += more
    used = np.nonzero(total)[0]
    yield pa.RecordBatch.from_arrays([pa.array(used, pa.int64()), pa.array(total[used], pa.int64())], names=["id", "n"])


def _encode(lengths: np.ndarray, bases: dict[int, int], kind: str, block_tokens: int):
    codes = canonical_codes(lengths)

    wide = np.dtype(kind).itemsize

    def block(part: int, first: int, ids: list, raw: list[bytes]) -> pa.RecordBatch:
        tokens = np.frombuffer(b"".join(raw), kind)
        payload, checkpoints = encode_block(tokens, codes, lengths)
        return pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([bases[part] + first], pa.int64()), pa.array([tokens.size], pa.int64()), pa.array([ids], pa.list_(pa.int64())), pa.array([[len(b) // wide for b in raw]], pa.list_(pa.int64())), pa.array([payload], pa.binary()), pa.array([checkpoints], pa.list_(pa.int32()))], schema=_BLOCK_KIND)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drop_worker_cache()
        part, first, ids, raw, size = None, 0, [], [], 0
        for doc_ids, parts, starts, tokens in rows_of(batches, "doc_id", "part", "start", "tokens"):
            for d, p, start, t in zip(doc_ids, parts, starts, tokens, strict=True):
                if part is not None and (p != part or start != first + size or size >= block_tokens):
                    yield block(part, first, ids, raw)
                    ids, raw, size = [], [], 0
                if not size:
                    part, first = p, start
                ids.append(d)
                raw.append(t)
                size += len(t) // wide
        if size:
            yield block(part, first, ids, raw)

    return run


def write_store(docs: DataFrame, tokenizer: str, pattern: str, end_id: int = 0, path: str | None = None, block_tokens: int = BLOCK_TOKENS) -> str:
    """Encode every whole text of `docs` (doc_id, text), append `end_id` to each, write the store; returns its path.

    A null or empty text has the end id only. Null doc_ids come first. Repeated rows are stored as often as they come. An
    empty table gives a store without blocks. Columns other than doc_id and text are not looked at. The counts, code lengths
    and token totals that reach the driver are bounded by the vocabulary and by the number of ranges of doc_ids.
    """
    spark = docs.sparkSession
    path = path or f"{shared_folder(spark)}/token-store-{uuid.uuid4().hex}"
    rows = docs.select("doc_id", "text")
    rows, ranges = in_chunks(rows, RANGE_BYTES, most_bytes=MOST_RANGE_BYTES)
    in_order = rows.repartitionById(ranges, "chunk").sortWithinPartitions("chunk", "doc_id")  # a range is a partition: no two meet by hash
    raw = written(in_order.mapInArrow(_tokenize(tokenizer, pattern, end_id), _RAW), "ids", {"parquet.compression.codec.zstd.level": "1"})
    del in_order
    free_shuffles(spark)
    ends = raw.where("token_count is not null")
    found = ends.select("counts").mapInArrow(_add_counts, "id long, n long").groupBy("id").agg(F.sum("n").alias("n")).toPandas()
    counts = np.zeros(int(found["id"].max()) + 1 if len(found) else 1, np.int64)
    counts[found["id"].to_numpy(np.int64)] = found["n"].to_numpy(np.int64)
    lengths = code_lengths(counts)
    totals = {r.part: r.token_count for r in ends.select("part", "token_count").collect()}
    bases, before = {}, 0
    for part in sorted(totals):
        bases[part], before = before, before + totals[part]
    kind = tokenizer_for(tokenizer, pattern).kind.str
    coded = raw.where("token_count is null").select("doc_id", "part", "start", "tokens").mapInArrow(_encode(lengths, bases, kind, block_tokens), _BLOCK)
    coded.write.option("compression", "uncompressed").partitionBy("part").parquet(f"{path}/blocks")
    spark.createDataFrame([(lengths.tobytes(),)], "lengths binary").coalesce(1).write.parquet(f"{path}/code")
    return path


def read_store(spark: SparkSession, path: str, each) -> DataFrame:
    """`each(doc_id, start, tokens)` gives a row of values for every document; see `digests` for one. Returns doc_id, start, n_tokens, ids_crc32."""
    lengths = np.frombuffer(spark.read.parquet(f"{path}/code").first()[0], np.uint8)
    kind = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drop_worker_cache()
        table = decode_table(lengths)
        for first, n, doc_ids, doc_tokens, payload, checkpoints in rows_of(batches, "first_token", "n_tokens", "doc_ids", "doc_tokens", "payload", "checkpoints", size=1):
            ids = decode_block(payload[0], n[0], np.array(checkpoints[0], np.uint32), table)
            ends = np.cumsum(doc_tokens[0])
            out = [each(d, first[0] + e - t, ids[e - t : e]) for d, t, e in zip(doc_ids[0], doc_tokens[0], ends.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True), kind, strict=True)], schema=kind)

    blocks = spark.read.schema(_BLOCK).parquet(f"{path}/blocks").drop("part")
    return blocks.mapInArrow(run, "doc_id long, start long, n_tokens long, ids_crc32 long")


def digests(doc_id: int | None, start: int, tokens: np.ndarray) -> tuple:
    return doc_id, start, tokens.size, zlib.crc32(tokens.astype("<u4").tobytes())
