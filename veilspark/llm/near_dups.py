"""Near-duplicate classes: improved consistent weighted sampling over TF-IDF shingles, banded, verified by weighted Jaccard.

A shingle is five words in a row (a shorter text is one shingle); its weight in a text is its count there times an inverse
document frequency, 1 + `IDF_RANGE` * ln(N / df) / ln(N): shared boilerplate weighs less, and the range is narrow so that a
similarity of 0.8 means much the same in a group of thousands of copies as between two. Document frequencies count all
documents, copies included; fingerprints of shingles are counted in buckets (exchange.py), 40 bits in each.

Shingles of one document only can meet nothing, so they are one element with their summed weight; a text whose other shingles
weigh less than the threshold's share of all has no partner and goes no further. The others are sampled, and samples in bands
are keys of buckets. Buckets link by stars: each text to the one that meets most others in all its buckets, then, by components,
to that of the components next to its own in the bucket, until a round finds no link (`ROUNDS` at most). What these cheap rounds
leave is tried whole: in buckets that still hold several components every pair of texts of different ones, in tiles. Links are
verified by the weighted Jaccard similarity of all shingles, and components are classes.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from veilspark.operators.components import components

from .common import drop_worker_cache, free_shuffles, written
from .exchange import answered, by_bucket, in_chunks, messages, mixed, pack_words, route_for, unpack_words

WORDS = 5
THRESHOLD = 0.8
BANDS, ROWS = 20, 4
IDF_RANGE = 0.1
ROUNDS = 4
WIDTH = 5  # bytes of a shingle's fingerprint in its bucket
CHUNK_BYTES = 5 << 19
#: Pairs whose samples agree less than this are not verified: for a similarity of 0.8 and 80 samples, under one in a million.
LEAST_AGREEMENT = 0.55
#: A tile compares two blocks of a bucket; a block has about so many texts and bytes of shingles.
TILE_TEXTS, TILE_BYTES = 1024, 4 << 20
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_BASE = np.uint64(0x9E3779B97F4A7C15)
SLICE_BYTES = 1 << 18


def _powers(n: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return np.cumprod(np.concatenate([[np.uint64(1)], np.full(max(0, n - 1), _BASE)]))


def word_hashes(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A hash of each word (bytes between white space) and where it starts."""
    gap = _SPACE[data]
    starts = np.nonzero(~gap & np.concatenate([[True], gap[:-1]]))[0]
    if not starts.size:
        return np.zeros(0, np.uint64), starts
    size = np.diff(np.append(starts, data.size))
    offset = np.arange(data.size - starts[0]) - np.repeat(starts - starts[0], size)
    with np.errstate(over="ignore"):
        value = (data[starts[0] :].astype(np.uint64) + np.uint64(1)) * _powers(int(size.max()))[offset]
        value[gap[starts[0] :]] = 0
        return mixed(np.add.reduceat(value, starts - starts[0])), starts


def shingles(texts: list[bytes], words: int = WORDS) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text number, hash, count) of the distinct shingles of each text, by text, then hash."""
    out = []
    at = 0
    while at < len(texts):
        end, size = at, 0
        while end < len(texts) and (end == at or size + len(texts[end]) <= SLICE_BYTES):
            size += len(texts[end]) + 1
            end += 1
        part = texts[at:end]
        hashes, starts = word_hashes(np.frombuffer(b"\n".join(part), np.uint8))
        bounds = np.cumsum([len(t) + 1 for t in part])
        owner = np.searchsorted(bounds, starts, side="right")
        n = np.bincount(owner, minlength=len(part))
        with np.errstate(over="ignore"):
            long_enough = max(0, hashes.size - words + 1)
            value = np.zeros(long_enough, np.uint64)
            for k in range(words):
                value = value * _BASE + hashes[k : k + long_enough]
            whole = owner[:long_enough] == owner[words - 1 :] if long_enough else np.zeros(0, bool)
            few = np.nonzero((n > 0) & (n < words))[0]
            first = np.cumsum(n) - n
            short = []
            for i in few.tolist():
                v = np.uint64(n[i])
                for h in hashes[first[i] : first[i] + n[i]]:
                    v = v * _BASE + h
                short.append(v)
        own = np.concatenate([owner[:long_enough][whole], few])
        val = mixed(np.concatenate([value[whole], np.array(short, np.uint64)]))
        order = np.lexsort((val, own))
        own, val = own[order], val[order]
        new = np.concatenate([[True], (own[1:] != own[:-1]) | (val[1:] != val[:-1])]) if own.size else np.zeros(0, bool)
        place = np.nonzero(new)[0]
        out.append((own[place] + at, val[place], np.diff(np.append(place, own.size))))
        at = end
    if not out:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.int64)
    return tuple(np.concatenate(c) for c in zip(*out, strict=True))


class Texts:
    """The distinct texts of a chunk, their first document and how many have each."""

    def __init__(self, table: pa.Table):
        first: dict[bytes, int] = {}
        self.copies: dict[bytes, int] = {}
        rows = zip(table.column("doc_id").to_pylist(), table.column("text").to_pylist(), strict=True)
        for i, t in rows:
            if t is not None and i is not None:
                b = t.encode("utf-8", "surrogatepass")
                self.copies[b] = self.copies.get(b, 0) + 1
                first[b] = min(first.get(b, i), i)
        self.texts = sorted(first, key=first.__getitem__)
        self.ids = [first[t] for t in self.texts]
        self.owner, self.value, self.count = shingles(self.texts)
        n = np.array([self.copies[t] for t in self.texts], np.int64)
        self.distinct, self.place = np.unique(self.value, return_inverse=True)
        self.documents = np.bincount(self.place, n[self.owner], self.distinct.size).astype(np.int64) if self.value.size else np.zeros(0, np.int64)


def _keys(values: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    return ((values >> np.uint64(40)) % np.uint64(buckets)).astype(np.int32), values & np.uint64((1 << 8 * WIDTH) - 1)


def _frame(*arrays: np.ndarray) -> bytes:
    return np.array([len(a) for a in arrays], "<i8").tobytes() + b"".join(a.astype("<i4").tobytes() for a in arrays)


def _unframe(data: bytes, n: int) -> tuple[list[np.ndarray], bytes]:
    sizes = np.frombuffer(data, "<i8", n)
    out, at = [], 8 * n
    for s in sizes.tolist():
        out.append(np.frombuffer(data, "<i4", s, at))
        at += 4 * s
    return out, data[at:]


def _frequencies(chunks: list[int], arrays: list[bytes]) -> list[bytes]:
    """For each chunk which of its fingerprints have two documents or more, and how many."""
    values, counts = [], []
    for a in arrays:
        (where, n), rest = _unframe(a, 2)
        v = unpack_words(rest, WIDTH)
        c = np.ones(v.size, np.int64)
        c[where] = n
        values.append(v)
        counts.append(c)
    _, group = np.unique(np.concatenate(values), return_inverse=True)
    total = np.bincount(group, np.concatenate(counts)).astype(np.int64)[group]
    out = []
    for t in np.split(total, np.cumsum([v.size for v in values])[:-1]):
        many = np.nonzero(t > 1)[0]
        out.append(_frame(many, np.minimum(t[many], np.iinfo(np.int32).max)))
    return out


def samples(elements: np.ndarray, weights: np.ndarray, n: int) -> np.ndarray:
    """`n` consistent weighted samples of a weighted set: for each a hash of the chosen element and its quantized weight."""
    best = np.full(n, np.inf, np.float32)
    out = np.zeros(n, np.uint64)
    logs = np.log(weights.astype(np.float32))[:, None]
    seeds = mixed(np.arange(1, n + 1, dtype=np.uint64) * _BASE)
    step = max(1, (1 << 17) // n)
    unit = np.float32(2.0**-32)
    with np.errstate(over="ignore"):
        for s in range(0, elements.size, step):
            x = mixed(elements[s : s + step, None] ^ seeds)
            y = mixed(x + _BASE)
            z = mixed(y + _BASE)
            high = lambda v: ((v >> np.uint64(32)).astype(np.float32) + np.float32(0.5)) * unit
            low = lambda v: ((v & np.uint64(0xFFFFFFFF)).astype(np.float32) + np.float32(0.5)) * unit
            r = -np.log(high(x) * low(x))
            c = -np.log(high(y) * low(y))
            beta = high(z)
            t = np.floor(logs[s : s + step] / r + beta)
            a = np.log(c) - r * (t - beta) - r
            at = a.argmin(0)
            cols = np.arange(n)
            value = a[at, cols]
            better = value < best
            best = np.where(better, value, best)
            chosen = mixed(elements[s : s + step][at] + t[at, cols].astype(np.int64).astype(np.uint64) * _BASE)
            out = np.where(better, chosen, out)
    return out


_CANDIDATE = "doc_id long, text_key binary, weight double, samples array<int>, bands array<long>, elements binary, weights binary"
_CANDIDATE_KIND = pa.schema([("doc_id", pa.int64()), ("text_key", pa.binary()), ("weight", pa.float64()), ("samples", pa.list_(pa.int32())), ("bands", pa.list_(pa.int64())), ("elements", pa.binary()), ("weights", pa.binary())])


def text_key(text) -> object:
    """Column: 16 bytes that tell texts apart."""
    return F.unhex(F.md5(text.cast("binary")))


def candidates(docs: DataFrame, threshold: float = THRESHOLD, bands: int = BANDS, rows: int = ROWS, idf_range: float = IDF_RANGE, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """The texts that can have a partner, one row for each and chunk, with samples, band keys and shared shingles."""
    spread, n_chunks = in_chunks(docs, chunk_bytes)
    total = max(2, docs.count())
    route = route_for(docs, n_chunks, chunk_bytes, 1.2)
    buckets = route.buckets
    idf = lambda df: 1 + idf_range * np.log(total / np.minimum(df, total)) / math.log(total)

    def ask(key: tuple, table: pa.Table) -> pa.Table:
        drop_worker_cache()
        own = Texts(table)
        bucket, value = _keys(own.distinct, buckets)
        order, kept, starts = by_bucket(bucket, value)
        out = []
        for b, s, e in zip(kept.tolist(), starts[:-1].tolist(), starts[1:].tolist(), strict=True):
            n = own.documents[order[s:e]]
            many = np.nonzero(n > 1)[0]
            out.append((b, _frame(many, n[many]) + pack_words(value[order[s:e]], WIDTH)))
        return messages(route.asks(key[0].as_py(), out))

    def sample(key: tuple, table: pa.Table, told: pa.Table) -> pa.Table:
        drop_worker_cache()
        own = Texts(table) if table.num_rows else None
        if own is None or not own.value.size:
            return _CANDIDATE_KIND.empty_table()
        replies = route.replies(told)
        order, kept, starts = by_bucket(*_keys(own.distinct, buckets))
        df = np.ones(own.distinct.size, np.int64)
        for b, s in zip(kept.tolist(), starts[:-1].tolist(), strict=True):
            (where, n), _ = _unframe(replies[b], 2)
            df[order[s + where]] = n
        df = df[own.place]
        weight = own.count * idf(df)
        shared = df > 1
        n = len(own.texts)
        whole = np.bincount(own.owner, weight, n)
        common = np.bincount(own.owner[shared], weight[shared], n)
        ends = np.cumsum(np.bincount(own.owner, minlength=n))
        out: list[list] = [[] for _ in _CANDIDATE_KIND]
        for i in np.nonzero((whole > 0) & (common >= (threshold - 1e-9) * whole))[0].tolist():
            s, e = (ends[i - 1] if i else 0), ends[i]
            use = np.nonzero(shared[s:e])[0] + s
            h, w = own.value[use], weight[use].astype(np.float32)
            digest = hashlib.md5(own.texts[i]).digest()
            alone = whole[i] - common[i]
            if alone > 1e-9:
                drawn = samples(np.append(h, np.frombuffer(digest, "<u8")[:1]), np.append(w, alone).astype(np.float32), bands * rows)
            else:
                drawn = samples(h, w, bands * rows)
            with np.errstate(over="ignore"):
                keys = drawn.reshape(bands, rows)
                band = np.arange(1, bands + 1, dtype=np.uint64)
                for k in range(rows):
                    band = mixed(band * _BASE + keys[:, k])
            row = (own.ids[i], digest, float(whole[i]), drawn.astype(np.uint32).view(np.int32).tolist(), band.view(np.int64).tolist(), pack_words(h, WIDTH + 1), w.tobytes())
            for c, v in zip(out, row, strict=True):
                c.append(v)
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(out, _CANDIDATE_KIND, strict=True)], schema=_CANDIDATE_KIND)

    by_chunk = spread.groupBy("chunk")
    told = answered(by_chunk.applyInArrow(ask, "target int, chunk int, kind int, data binary"), _frequencies, route)
    return by_chunk.cogroup(told.groupBy("chunk")).applyInArrow(sample, _CANDIDATE)


@F.arrow_udf(T.DoubleType())
def _similarity(ea: pa.Array, wa: pa.Array, ta: pa.Array, eb: pa.Array, wb: pa.Array, tb: pa.Array) -> pa.Array:
    out = []
    for xa, va, sa, xb, vb, sb in zip(*(c.to_pylist() for c in (ea, wa, ta, eb, wb, tb)), strict=True):
        _, i, j = np.intersect1d(unpack_words(xa, WIDTH + 1), unpack_words(xb, WIDTH + 1), assume_unique=False, return_indices=True)
        both = float(np.minimum(np.frombuffer(va, np.float32)[i], np.frombuffer(vb, np.float32)[j]).sum(dtype=np.float64))
        out.append(both / (sa + sb - both))
    return pa.array(out, pa.float64())


_similarity = _similarity.asNondeterministic()  # or Spark has it worked out once for the filter and again for the column, by more workers


def _verified(pairs: DataFrame, texts: DataFrame, threshold: float) -> DataFrame:
    """The pairs (a, b) whose samples and then whose shingles say that they are alike."""
    light = texts.select("doc_id", "samples")
    near = pairs.join(light.select(F.col("doc_id").alias("a"), F.col("samples").alias("sa_")), "a").join(light.select(F.col("doc_id").alias("b"), F.col("samples").alias("sb_")), "b")
    agree = F.aggregate(F.zip_with("sa_", "sb_", lambda x, y: (x == y).cast("int")), F.lit(0), lambda s, x: s + x)
    near = near.where(agree >= F.size("sa_") * LEAST_AGREEMENT).select("a", "b")
    full = texts.select("doc_id", "elements", "weights", "weight")
    side = lambda n: full.select(F.col("doc_id").alias(n), *[F.col(c).alias(f"{n}_{c}") for c in ("elements", "weights", "weight")])
    both = near.join(side("a"), "a").join(side("b"), "b")
    alike = _similarity("a_elements", "a_weights", "a_weight", "b_elements", "b_weights", "b_weight")
    return both.select("a", "b", alike.alias("similarity")).where(F.col("similarity") >= threshold - 1e-6)


def _crossing(split: DataFrame, texts: DataFrame, bands: int, threshold: float) -> DataFrame:
    """a, b: links that join all components which any pair of a bucket's texts joins, as many as texts of a tile at most.

    `split` has doc_id, band and comp of the buckets with several components. A bucket is dealt to blocks by hashes; tile i, j has
    two of them. All its pairs of different components are compared by samples; those that agree are verified there and then,
    but for pairs that links found before them have joined: so no list of pairs leaves a tile.
    """
    sized = split.join(texts.select("doc_id", F.octet_length("elements").alias("bytes")), "doc_id")
    sized = sized.groupBy("band").agg(F.count("*").alias("n"), F.sum("bytes").alias("bytes")).where("n > 2")  # the first round tried both of two
    blocks = F.ceil(F.greatest(F.col("n") / TILE_TEXTS, F.col("bytes") / TILE_BYTES)).cast("int").alias("blocks")
    dealt = split.join(sized.select("band", blocks), "band").select("doc_id", "band", "comp", F.pmod(F.xxhash64("doc_id"), F.col("blocks")).cast("int").alias("own"), F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    full = texts.select("doc_id", "samples", "bands", "elements", "weights", "weight")
    rows = dealt.join(full, "doc_id").select("band", F.least("own", "other").alias("i"), F.greatest("own", "other").alias("j"), "own", "doc_id", "comp", "samples", (F.array_position("bands", F.col("band")) - 1).cast("int").alias("number"), "elements", "weights", "weight")
    kind = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("similarity", pa.float64())])

    def compare(key: tuple, table: pa.Table) -> pa.Table:
        if table.num_rows >= TILE_TEXTS:
            drop_worker_cache()  # not for each of many small tiles: it takes longer than they do
        i, j = key[1].as_py(), key[2].as_py()
        own, ids, comp, number, total = (table.column(c).to_numpy() for c in ("own", "doc_id", "comp", "number", "weight"))
        drawn = table.column("samples").combine_chunks().flatten().to_numpy().reshape(len(ids), -1)
        left, right = np.nonzero(own == i)[0], np.nonzero(own == j)[0]
        agree = np.zeros((left.size, right.size), np.int16)
        for c in range(drawn.shape[1]):
            agree += drawn[left, c][:, None] == drawn[right, c]
        good = (agree >= drawn.shape[1] * LEAST_AGREEMENT) & (comp[left][:, None] != comp[right])
        if i == j:
            good = np.triu(good)
        x, y = np.nonzero(good)
        if not x.size:
            return kind.empty_table()
        closest = np.argsort(-agree[x, y], kind="stable")  # likely links first: they spare others
        x, y = left[x[closest]], right[y[closest]]
        keep = []
        for s in range(0, x.size, 1 << 16):
            same = (drawn[x[s : s + (1 << 16)]] == drawn[y[s : s + (1 << 16)]]).reshape(-1, bands, drawn.shape[1] // bands).all(2)
            keep.append(same.argmax(1) == number[x[s : s + (1 << 16)]])  # the first band that they share names them
        keep = np.concatenate(keep)
        x, y = x[keep], y[keep]
        needed = np.unique(np.concatenate([x, y]))
        elements, weights = table.column("elements"), table.column("weights")
        words = [unpack_words(elements[k].as_py(), WIDTH + 1) for k in needed.tolist()]
        amounts = [np.frombuffer(weights[k].as_py(), np.float32) for k in needed.tolist()]
        known, place = np.unique(np.concatenate(words) if words else np.zeros(0, np.uint64), return_inverse=True)
        places = np.split(place, np.cumsum([w.size for w in words])[:-1]) if words else []
        x, y = np.searchsorted(needed, x).tolist(), np.searchsorted(needed, y).tolist()
        total, ids, comp = total[needed], ids[needed], comp[needed].tolist()
        root: dict[int, int] = {}

        def find(c: int) -> int:
            while c in root:
                c = root[c]
            return c

        out = []
        row, at = np.zeros(known.size, np.float32), -1
        for p, q in zip(x, y, strict=True):
            u, v = find(comp[p]), find(comp[q])
            if u == v:
                continue
            if p != at:
                if at >= 0:
                    row[places[at]] = 0
                row[places[p]], at = amounts[p], p
            both = float(np.minimum(row[places[q]], amounts[q]).sum(dtype=np.float64))
            alike = both / (total[p] + total[q] - both)
            if alike >= threshold - 1e-6:
                root[max(u, v)] = min(u, v)
                out.append((int(min(ids[p], ids[q])), int(max(ids[p], ids[q])), float(alike)))
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True) if out else ([], [], []), kind, strict=True)], schema=kind)

    return rows.groupBy("band", "i", "j").applyInArrow(compare, "a long, b long, similarity double")


def near_duplicates(docs: DataFrame, threshold: float = THRESHOLD, bands: int = BANDS, rows: int = ROWS, rounds: int = ROUNDS, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """doc_id, class_id, class_size, n_links of each document: the class is the smallest doc_id of documents linked to it.

    n_links counts the links of a document's text to other texts that were tried and verified. Equal texts are of one class. A null text is
    nobody's copy; empty texts and texts without a word equal only their like. A null doc_id has no class (null). Rows that
    repeat a doc_id give one row each; their texts join as if they were documents of that id. An empty table gives an empty
    result. Columns other than doc_id and text are not looked at.
    """
    spark = docs.sparkSession
    found = written(candidates(docs.select("doc_id", "text"), threshold, bands, rows, chunk_bytes=chunk_bytes), "candidates")
    free_shuffles(spark)
    keep = lambda df, label: written(df, label)
    keyed = keep(docs.select("doc_id", text_key(F.col("text")).alias("text_key")), "keys")
    first = keyed.where("doc_id is not null and text_key is not null").groupBy("text_key").agg(F.min("doc_id").alias("first"))
    chosen = found.join(first.select(F.col("first").alias("doc_id"), F.col("text_key").alias("k_")), "doc_id").where("k_ = text_key").drop("k_")
    texts = keep(chosen, "texts")
    keys = texts.select("doc_id", F.explode("bands").alias("band"))
    met = keys.join(keys.groupBy("band").agg(F.count("*").alias("n")).where("n > 1"), "band")
    # a text that meets many others is in the middle of its group: the original rather than one of its edited copies
    middle = met.groupBy("doc_id").agg(F.sum(F.col("n") - 1).alias("meetings"))
    met = keep(met.join(middle, "doc_id").select("doc_id", "band", "meetings"), "met")
    head = F.max(F.struct("meetings", (-F.col("doc_id")).alias("low")))
    links, comp, tried = None, None, None

    def label() -> DataFrame:
        return met.join(comp.select(F.col("node").alias("doc_id"), "comp"), "doc_id", "left").withColumn("comp", F.coalesce("comp", "doc_id"))

    def join_up() -> DataFrame:
        return keep(components(links.select(F.col("a").alias("src"), F.col("b").alias("dst")), keep), "comp")

    for turn in range(rounds):
        if turn == 0:
            lead = met.groupBy("band").agg(head.alias("h")).select("band", (-F.col("h.low")).alias("a"))
            pairs = met.join(lead, "band").select("a", F.col("doc_id").alias("b"))
        else:
            labelled = keep(label(), "labelled")
            heads = labelled.groupBy("band", "comp").agg(head.alias("h")).withColumn("head", -F.col("h.low"))
            # a bucket that is one component by now has no link to give any more
            several = heads.groupBy("band").agg(F.count("*").alias("n")).where("n > 1").select("band")
            labelled = labelled.join(several, "band", "left_semi")
            met = keep(labelled.select("doc_id", "band", "meetings"), "met")
            order = Window.partitionBy("band").orderBy("h")
            after = heads.select("band", "comp", F.lead("head").over(order).alias("a"))
            before = heads.select("band", "comp", F.lag("head").over(order).alias("a"))
            pairs = labelled.join(after.unionByName(before).where("a is not null"), ["band", "comp"]).select("a", F.col("doc_id").alias("b"))
        pairs = pairs.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
        if tried is not None:
            pairs = pairs.join(tried, ["a", "b"], "left_anti")
        pairs = keep(pairs, "pairs")
        new = keep(_verified(pairs, texts, threshold), "links")
        tried = pairs if tried is None else tried.unionByName(pairs)
        fresh = new.isEmpty()
        if turn and fresh:
            break
        links = new if links is None else links.unionByName(new)
        comp = join_up()
    split = keep(label(), "labelled")
    several = split.groupBy("band").agg(F.min("comp").alias("low"), F.max("comp").alias("high")).where("low < high").select("band")
    new = keep(_crossing(split.join(several, "band", "left_semi"), texts, bands, threshold), "links")
    if not new.isEmpty():
        links = links.unionByName(new)
        comp = join_up()
    degree = links.select(F.explode(F.array("a", "b")).alias("first")).groupBy("first").agg(F.count("*").alias("n_links"))
    classes = first.join(comp.select(F.col("node").alias("first"), "comp"), "first", "left").join(degree, "first", "left")
    classes = classes.select("text_key", F.coalesce("comp", "first").alias("class_id"), F.coalesce("n_links", F.lit(0)).alias("n_links"))
    labelled = keyed.join(classes, "text_key", "left").select("doc_id", F.when(F.col("doc_id").isNotNull(), F.coalesce("class_id", "doc_id")).alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))
    labelled = keep(labelled, "classes")
    size = labelled.groupBy("class_id").agg(F.count("*").alias("class_size"))
    return labelled.join(size, "class_id", "left").select("doc_id", "class_id", F.coalesce("class_size", F.lit(1)).cast("long").alias("class_size"), "n_links")


def one_of_each(docs: DataFrame, **options) -> DataFrame:
    """The rows of `docs`, all columns, without those whose class has a document of a smaller id.

    Of rows that repeat a doc_id with one text, one stays.
    """
    classes = near_duplicates(docs, **options)
    gone = classes.where("class_id < doc_id").select("doc_id").distinct()
    left = docs.join(gone, "doc_id", "left_anti").select(docs.columns)
    same = docs.where("doc_id is not null and text is not null").groupBy("doc_id", text_key(F.col("text")).alias("k_")).agg(F.count("*").alias("n_"))
    twice = written(same.where("n_ > 1").select(F.col("doc_id").alias("veil_id"), "k_"), "repeated-rows")
    if twice.isEmpty():
        return left
    again = (F.col("doc_id") == F.col("veil_id")) & (text_key(F.col("text")) == F.col("k_"))
    return left.join(twice, again, "left_anti").unionByName(left.join(twice, again, "left_semi").dropDuplicates(["doc_id", "text"]))
