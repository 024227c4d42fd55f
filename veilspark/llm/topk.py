"""Exact top-k inner products by the threshold algorithm over sorted lists, a list for each dimension.

Rows and queries are cut into blocks of bounded size, and every pair of a query block and a row block is one row of a join
on the pair's key, so that no task holds more than one of each. In a row block every dimension has its rows in order of the
component. A query goes down all lists at once, from the end that its own component favours; a row met for the first time is
scored in full; no row further down can score more than the sum of the products at the present depth, so the query is over
once that bound is below its kth score. Blocks give their k best, and a ranked window merges those.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

ROW_BLOCK = 4096
QUERY_BLOCK = 512
#: Depth by which the lists are gone down at a time, at first.
STRIDE = 32

_BLOCK = "block long, width int, n int, ids binary, vectors binary"


class SortedLists:
    """The rows of a block by each dimension; integer vectors whose products stay exact in 64 bits."""

    def __init__(self, ids: np.ndarray, vectors: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids, self.vectors = ids[order], vectors[order]
        self.order = np.argsort(self.vectors, axis=0, kind="stable")  # ascending, a column for each dimension
        self.sorted = np.take_along_axis(self.vectors, self.order, 0)

    def best(self, query: np.ndarray, query_id: int, k: int) -> list[tuple[int, int]]:
        """The k best (score, id), ties to the smaller id, without the query's own id."""
        n, width = self.vectors.shape
        use = np.nonzero(query)[0]
        up = query[use] > 0
        seen = self.ids == query_id
        top_scores, top_ids = np.zeros(0, np.int64), np.zeros(0, np.int64)
        depth, stride = 0, STRIDE
        while depth < n:
            last = min(n, depth + stride)
            down = np.arange(depth, last)
            at = np.where(up, (n - 1 - down)[:, None], down[:, None]) if use.size else None
            if at is None:
                new = np.nonzero(~seen)[0]
                last = n
            else:
                met = np.zeros(n, bool)
                met[self.order[at, use]] = True
                new = np.nonzero(met & ~seen)[0]
            seen[new] = True
            if new.size:
                scores = np.concatenate([top_scores, self.vectors[new] @ query])
                ids = np.concatenate([top_ids, self.ids[new]])
                keep = np.lexsort((ids, -scores))[:k]
                top_scores, top_ids = scores[keep], ids[keep]
            depth, stride = last, stride * 2
            if depth < n and len(top_scores) == k:
                bound = int((self.sorted[np.where(up, n - 1 - depth, depth), use] * query[use]).sum())
                if bound < top_scores[-1] or seen.all():
                    break
        return list(zip(top_scores.tolist(), top_ids.tolist(), strict=True))


def _blocks(rows: DataFrame, size: int, label: str) -> DataFrame:
    """Binary blocks of at most `size` vectors of one width; the rows of a partition fill blocks in their order."""
    kind = pa.schema([("block", pa.int64()), ("width", pa.int32()), ("n", pa.int32()), ("ids", pa.binary()), ("vectors", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        number = TaskContext.get().partitionId() << 33
        held: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}

        def flush(width: int, parts: list) -> pa.RecordBatch:
            nonlocal number
            ids, vectors = np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
            number += 1
            return pa.RecordBatch.from_arrays([pa.array([number - 1], pa.int64()), pa.array([width], pa.int32()), pa.array([len(ids)], pa.int32()), pa.array([ids.astype("<i8").tobytes()], pa.binary()), pa.array([vectors.astype("<i8").tobytes()], pa.binary())], schema=kind)

        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            lists = batch.column(1)
            widths = np.asarray(lists.value_lengths())
            flat = np.asarray(lists.flatten())
            ends = np.cumsum(widths)
            for width in np.unique(widths).tolist():
                rows_here = np.nonzero(widths == width)[0]
                vectors = flat[(ends[rows_here] - width)[:, None] + np.arange(width)]
                for at in range(0, len(rows_here), size):
                    part = (ids[rows_here[at : at + size]], vectors[at : at + size])
                    mine = held.setdefault(width, [])
                    have = sum(len(p[0]) for p in mine)
                    if have + len(part[0]) > size:
                        yield flush(width, mine)
                        mine = held[width] = []
                    mine.append(part)
        for width, parts in held.items():
            if parts:
                yield flush(width, parts)

    return rows.select("vec_id", "v_").mapInArrow(run, _BLOCK).select(*[F.col(c).alias(f"{label}_{c}") for c in ("block", "width", "n", "ids", "vectors")])


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 5, id_column: str = "vec_id", vector_column: str = "v", row_block: int = ROW_BLOCK, query_block: int = QUERY_BLOCK) -> DataFrame:
    """query_id, rank (from 1), vec_id, score: the k best inner products of each query against all rows but those of its id.

    Vectors are array<long>; a product's sum must fit 64 bits. Queries meet rows of their own width only. A null id, a null
    vector or one with a null takes no part; repeated ids are rows of their own; empty tables give an empty result.
    """
    ready = lambda df: df.select(F.col(id_column).alias("vec_id"), F.col(vector_column).alias("v_")).where("vec_id is not null and v_ is not null and not exists(v_, x -> x is null)")
    rows, asked = _blocks(ready(vectors), row_block, "r"), _blocks(ready(queries), query_block, "q")
    # every pair of blocks of one width, by block numbers alone; each pair then takes its two blocks by equal keys
    pairs = rows.select("r_block", F.col("r_width").alias("w")).join(asked.select("q_block", F.col("q_width").alias("w")), "w").drop("w")
    pairs = pairs.join(rows, "r_block").join(asked, "q_block")

    kind = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, lists = None, None
        for batch in batches:
            for r in (batch.slice(i, 1).to_pylist()[0] for i in range(batch.num_rows)):
                width = r["r_width"]
                if r["r_block"] != last:
                    last = r["r_block"]
                    lists = SortedLists(np.frombuffer(r["r_ids"], "<i8"), np.frombuffer(r["r_vectors"], "<i8").reshape(-1, width))
                ids, asked_v = np.frombuffer(r["q_ids"], "<i8"), np.frombuffer(r["q_vectors"], "<i8").reshape(-1, width)
                out = [(int(i), v, s) for i, q in zip(ids, asked_v, strict=True) for s, v in lists.best(q, i, k)]
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)], schema=kind)

    spread = pairs.repartition(F.xxhash64("r_block", "q_block")).sortWithinPartitions("r_block", "q_block")
    found = spread.mapInArrow(run, "query_id long, vec_id long, score long")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def quantized(embeddings: DataFrame, scale: int = 256, id_column: str = "vec_id", vector_column: str = "embedding") -> DataFrame:
    """vec_id, v: floor(scale * x) of each component; rows that are null or hold a null or non-finite component go."""
    x = F.col(vector_column)
    finite = ~F.exists(x, lambda c: c.isNull() | F.isnan(c.cast("double")) | (F.abs(c.cast("double")) == float("inf")))
    rows = embeddings.select(F.col(id_column).alias("vec_id"), x.alias(vector_column)).where(x.isNotNull() & finite)
    return rows.select("vec_id", F.transform(x, lambda c: F.floor(c.cast("double") * scale)).alias("v"))
