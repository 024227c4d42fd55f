"""Bounded-space online packing of tokenized documents into windows of a fixed number of tokens.

Each partition keeps at most `open_windows` windows open. A piece goes into the fullest window that still takes it (best
fit). If none does and as many are open as may be, the fullest one is emitted; first it is topped up with the head of the
piece, where both parts of that cut are at least `least_cut` tokens long. What partitions leave open is merged by the same
rule in groups of `fan_in` partitions, then of groups, until one group is left: only (window, fill) pairs move for that, so
no task ever holds more than fan_in * open_windows of them.
"""

from __future__ import annotations

import zlib
from bisect import bisect_right, insort
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import rows_of, tokenizer_for, written

CAPACITY = 1024
OPEN_WINDOWS = 64
LEAST_CUT = 16
FAN_IN = 32

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, window long, offset long, part int, fill int"
_PIECES = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("doc_tokens", pa.int64()), ("window", pa.int64()), ("offset", pa.int64()), ("part", pa.int32()), ("fill", pa.int32())])


class OpenWindows:
    """Windows that still take something. `put` returns (window, offset) of the piece and the windows that closed."""

    def __init__(self, capacity: int, most: int, first_id: int = 0):
        self.capacity, self.most, self.next_id = capacity, most, first_id
        self.fills: list[tuple[int, int]] = []  # (fill, window), ascending

    def best(self, length: int) -> int:
        """The place of the fullest window with room for `length`, or -1."""
        return bisect_right(self.fills, (self.capacity - length, 1 << 62)) - 1

    def room_of_fullest(self) -> int:
        return self.capacity - self.fills[-1][0] if len(self.fills) == self.most else 0

    def put(self, length: int) -> tuple[int, int, list[int]]:
        closed = []
        at = self.best(length)
        if at >= 0:
            fill, window = self.fills.pop(at)
        else:
            if len(self.fills) == self.most:
                closed.append(self.fills.pop()[1])
            fill, window = 0, self.next_id
            self.next_id += 1
        if fill + length == self.capacity:
            closed.append(window)
        else:
            insort(self.fills, (fill + length, window))
        return window, fill, closed


def cut_and_place(lengths: Iterable[int], windows: OpenWindows, least_cut: int) -> Iterator[list[tuple[int, int, int, int, list[int]]]]:
    """For each document's token count the pieces (start, length, window, offset, windows that closed)."""
    for total in lengths:
        start, out = 0, []
        while start < total:
            length = min(total - start, windows.capacity)
            if length < windows.capacity and windows.best(length) < 0:
                room = windows.room_of_fullest()
                if room >= least_cut and length - room >= least_cut:
                    length = room
            out.append((start, length, *windows.put(length)))
            start += length
        yield out


def tokens_of(tokenizer: str, pattern: str, end_id: int):
    """A function from texts to (ids with the end id as bytes, kind of integer)."""

    def encode(texts: list[str | None]) -> tuple[list[bytes], np.dtype]:
        own = tokenizer_for(tokenizer, pattern)
        end = np.array([end_id], own.kind).tobytes()
        return [b + end for b in own.encode_batch(texts)], own.kind

    return encode


def _pack_partition(encode, capacity: int, most: int, least_cut: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part = TaskContext.get().partitionId()
        windows = OpenWindows(capacity, most, part << 36)
        held: dict[int, list[tuple]] = {}
        done: list[tuple] = []

        def flush(rows: list[tuple]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True), _PIECES, strict=True)], schema=_PIECES)

        for ids, texts in rows_of(batches, "doc_id", "text"):
            coded, kind = encode(texts)
            wide = kind.itemsize
            placed = cut_and_place((len(b) // wide for b in coded), windows, least_cut)
            for doc_id, raw, pieces in zip(ids, coded, placed, strict=True):
                total = len(raw) // wide
                for start, length, window, offset, closed in pieces:
                    crc = zlib.crc32(np.frombuffer(raw, kind, length, start * wide).astype("<u4").tobytes())
                    held.setdefault(window, []).append((doc_id, start, length, crc, total, window, offset, part, -1))
                    for w in closed:
                        done += held.pop(w)
            if len(done) > 10_000:
                yield flush(done)
                done = []
        for fill, w in windows.fills:
            done += [(*r[:-1], fill) for r in held.pop(w)]
        if done:
            yield flush(done)

    return run


_MERGED = "id long, fill int, closed boolean, part int, members array<struct<window:long,base:int>>"


def _merge_group(capacity: int, most: int, fan_in: int, level: int):
    kind = pa.schema([("id", pa.int64()), ("fill", pa.int32()), ("closed", pa.bool_()), ("part", pa.int32()), ("members", pa.list_(pa.struct([("window", pa.int64()), ("base", pa.int32())])))])

    def run(table: pa.Table) -> pa.Table:
        rows = sorted(table.to_pylist(), key=lambda r: (-r["fill"], r["id"]))
        part = rows[0]["part"] // fan_in
        windows = OpenWindows(capacity, most, (level << 58) | (part << 36))
        held: dict[int, list[dict]] = {}
        out = []
        for r in rows:
            w, offset, closed = windows.put(r["fill"])
            held.setdefault(w, []).extend({"window": m["window"], "base": m["base"] + offset} for m in r["members"])
            out += [{"id": c, "fill": 0, "closed": True, "part": part, "members": held.pop(c)} for c in closed]
        out += [{"id": w, "fill": fill, "closed": False, "part": part, "members": held.pop(w)} for fill, w in windows.fills]
        return pa.Table.from_pylist(out, schema=kind)

    return run


def pack(docs: DataFrame, tokenizer: str, pattern: str, capacity: int = CAPACITY, open_windows: int = OPEN_WINDOWS, least_cut: int = LEAST_CUT, end_id: int = 0, fan_in: int = FAN_IN) -> DataFrame:
    """Pack every document of `docs` (doc_id, text); a row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    A null text counts as empty: one token, the end id. A null doc_id stays null. Repeated rows are documents of their
    own. An empty table gives an empty result. Columns other than doc_id and text are not looked at.
    """
    encode = tokens_of(tokenizer, pattern, end_id)
    pieces = written(docs.select("doc_id", "text").mapInArrow(_pack_partition(encode, capacity, open_windows, least_cut), PIECES), "packed")
    left = pieces.where("fill >= 0")
    parts = left.agg(F.max("part")).first()[0]
    level_rows = left.groupBy("window", "part").agg(F.max("fill").alias("fill")).select(F.col("window").alias("id"), "fill", F.lit(False).alias("closed"), "part", F.array(F.struct("window", F.lit(0).alias("base"))).alias("members"))
    ended, level, groups = None, 0, (parts or 0) + 1
    while True:
        level += 1
        merged = level_rows.groupBy((F.col("part") / F.lit(fan_in)).cast("int").alias("group_")).applyInArrow(_merge_group(capacity, open_windows, fan_in, level), _MERGED)
        merged = written(merged, "merged")
        groups = -(-groups // fan_in)
        last = groups <= 1
        over = merged if last else merged.where("closed")
        ended = over if ended is None else ended.unionByName(over)
        if last:
            break
        level_rows = merged.where(~F.col("closed"))
    moved = ended.select("id", F.explode("members").alias("m")).select(F.col("m.window").alias("window"), F.col("id").alias("sequence_id"), F.col("m.base").alias("base"))
    kept = pieces.where("fill < 0").withColumn("sequence_id", F.col("window"))
    late = left.join(moved, "window").withColumn("offset", F.col("offset") + F.col("base"))
    cols = ["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset"]
    return kept.select(cols).unionByName(late.select(cols))
