"""Removal of repeated byte strings by longest-previous-factor arrays, exact over the whole corpus.

A byte goes if a string of `length` bytes that covers it also starts earlier: in a document with a smaller id, or earlier in
the same one. Three steps, each over chunks of documents (exchange.py):

1. Every window of `length` bytes names the least hash among its strings of 36 bytes (for a length of 100); neighbours that name one hash are a
   group. Equal windows name equal hashes, so a window whose hash is named at one place only, in the whole corpus, repeats
   nowhere. Chunks ask who else names a hash, and whether an earlier chunk has the whole group: most repeats end here.
2. Of the windows left over, the chunk's longest-previous-factor array is made: suffixes in order, for each the nearest one on
   either side that begins earlier, and the longer of the two common prefixes. A window whose factor reaches `length` came
   before in the chunk. The others ask whether an earlier chunk has them, by a 64-bit fingerprint in a bucket that a second
   hash picks.
3. Windows found earlier in the chunk or in earlier chunks cover the bytes that go.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import drop_worker_cache
from .exchange import CHUNK_BYTES, MESSAGE, STATE, Route, answered, by_bucket, in_chunks, messages, mixed, pack_words, route_for, text_order, unpack_words

LENGTH = 100
SLICE_BYTES = 1 << 19
VALUE_WIDTH = 4  # bytes of a named hash in its bucket: false meetings only leave windows over for step 2
CONTENT_WIDTH = 7  # bytes of a group's content among those with its named hash
_LOW = np.uint64((1 << 8 * VALUE_WIDTH) - 1)
_BASES = (np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F))


def gram_hashes(data: np.ndarray, size: int, base: np.uint64) -> np.ndarray:
    """A hash of the `size` bytes from each position on; strings of doubled lengths are put together."""
    with np.errstate(over="ignore"):
        now = mixed(data.astype(np.uint64) + base)
        out, at, done, power = None, 1, 0, base
        rest = size
        while rest:
            if rest & 1:
                part = now[done:]
                out = part if out is None else out[: part.size] * (power * power + base) + part[: out.size]
                done += at
            rest >>= 1
            if rest:
                now = now[:-at] * power + now[at:] if now.size > at else now[:0]
                power = power * power + np.uint64(2)
                at *= 2
        return out[: max(0, data.size - size + 1)]


def sliding(values: np.ndarray, width: int, pick) -> np.ndarray:
    """`pick` (minimum or maximum) over each `width` neighbours, from the left one on."""
    span = 1
    while span * 2 <= width:
        values = pick(values[:-span], values[span:])
        span *= 2
    return values if span == width else pick(values[: values.size - (width - span)], values[width - span :])


class Groups:
    """Groups of windows in order: first window, number, hash, content; `asks` are the first of each (hash, content) in the chunk."""

    def __init__(self, first: np.ndarray, size: np.ndarray, value: np.ndarray, content: np.ndarray, named: np.ndarray):
        self.first, self.size, self.value, self.content = first, size, value, content
        values, places = np.unique(named, return_counts=True)  # a group may name its hash at two places
        order = np.lexsort((np.arange(value.size), content, value))
        new = np.ones(value.size, bool)
        new[1:] = (value[order][1:] != value[order][:-1]) | (content[order][1:] != content[order][:-1])
        self.asks = order[new]  # by value, then content
        self.asked_by = np.zeros(value.size, np.int64)
        self.asked_by[order] = np.cumsum(new) - 1
        self.met_here = np.ones(value.size, bool)
        self.met_here[self.asks] = False
        self.twice_here = places[np.searchsorted(values, value)] > 1 if value.size else np.zeros(0, bool)

    def keys(self, buckets: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The order of the asking groups by bucket, the buckets and where each begins; within a bucket by (fingerprint, content)."""
        value = self.value[self.asks]
        bucket = ((value >> np.uint64(41)) % np.uint64(buckets)).astype(np.int32)
        order = np.lexsort((self.content[self.asks], value & _LOW, bucket))
        kept, starts = np.unique(bucket[order], return_index=True)
        return order, kept, np.append(starts, order.size)


class Chunk:
    """The documents of a chunk in order, as one array of bytes; later copies of a document in it are known as such."""

    def __init__(self, table: pa.Table, length: int):
        ids = table.column("doc_id").to_pylist()
        texts = [(t or "").encode("utf-8", "surrogatepass") for t in table.column("text").to_pylist()]
        order = sorted(range(len(ids)), key=lambda i: text_order(ids[i], texts[i]))
        self.order = order
        self.ids = [ids[i] for i in order]
        self.texts = [texts[i] for i in order]
        self.length = length
        sizes = np.array([len(t) for t in self.texts], np.int64)
        self.ends = np.cumsum(sizes)
        self.starts = self.ends - sizes
        met: set[bytes] = set()
        self.copies = np.zeros(len(order), bool)
        for i, t in enumerate(self.texts):
            if len(t) >= length:
                self.copies[i] = t in met
                met.add(t)
        self.data = np.frombuffer(b"".join(self.texts), np.uint8)

    def slices(self):
        """(first byte, bytes, whether each byte begins a window inside its document) over the documents that can have windows."""
        part: list[int] = []
        size = 0
        for i, t in enumerate(self.texts):
            if len(t) >= self.length and not self.copies[i]:
                if part and (part[-1] != i - 1 or size + len(t) > SLICE_BYTES):
                    yield self._slice(part)
                    part, size = [], 0
                part.append(i)
                size += len(t)
        if part:
            yield self._slice(part)

    def _slice(self, part: list[int]):
        at, end = int(self.starts[part[0]]), int(self.ends[part[-1]])
        edge = np.zeros(end - at + 1, np.int8)
        np.add.at(edge, self.starts[part] - at, 1)
        np.add.at(edge, self.ends[part] - at - self.length + 1, -1)
        return at, self.data[at:end], np.cumsum(edge[:-1]) > 0

    def groups(self) -> Groups:
        """Neighbouring windows that name one hash; a group's first and last window meet, so they hold all of it."""
        gram = max(1, self.length * 9 // 25)
        span = self.length - gram + 1
        inside = [*range(0, self.length - gram, gram), self.length - gram]
        parts = []
        with np.errstate(over="ignore"):
            for at, data, begins in self.slices():
                grams = gram_hashes(data, gram, _BASES[0])
                order = mixed(grams) >> np.uint64(1)
                least = sliding(order, span, np.minimum)
                begins = begins[: least.size]
                least[~begins] = 0
                padded = np.concatenate([np.zeros(span - 1, np.uint64), least, np.zeros(span - 1, np.uint64)])
                named = order[order == sliding(padded, span, np.maximum)[: order.size]]
                change = np.nonzero(np.concatenate([[True], least[1:] != least[:-1]]))[0]
                size = np.diff(np.append(change, least.size))
                use = begins[change]
                first, size = change[use], size[use]
                if size.size and size.max() > span:  # a text that repeats with a short period
                    n = -(-size // span)
                    k = np.arange(int(n.sum())) - np.repeat(np.cumsum(n) - n, n)
                    first, size = np.repeat(first, n) + k * span, np.minimum(span, np.repeat(size, n) - k * span)
                content = size.astype(np.uint64)
                for end in (first, first + size - 1):  # the first and the last window hold every byte of the group
                    for k in inside:
                        content = mixed(content * _BASES[1] + grams[end + k])
                parts.append((first + at, size, least[first], content, named))
        columns = [np.concatenate(c) for c in zip(*parts, strict=True)] if parts else [np.zeros(0, np.int64)] * 2 + [np.zeros(0, np.uint64)] * 3
        return Groups(*columns)

    def gathered(self, positions: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The bytes that windows at these ascending positions cover, runs apart from each other, and the windows' places there."""
        gap = np.diff(positions, prepend=positions[:1]) > self.length
        runs = np.cumsum(gap)
        first = np.concatenate([[0], np.nonzero(gap)[0]])
        begin = positions[first]
        end = np.append(positions[first[1:] - 1], positions[-1]) + self.length
        size = end - begin
        base = np.cumsum(size) - size
        place = positions - begin[runs] + base[runs]
        index = np.repeat(begin - base, size) + np.arange(int(size.sum()))
        return self.data[index], place


def _ranked(key: np.ndarray) -> np.ndarray:
    """The rank of each key among the distinct ones."""
    order = np.argsort(key)
    ranked = key[order]
    new = np.cumsum(np.concatenate([[0], (ranked[1:] != ranked[:-1]).astype(np.int32)]), dtype=np.int32)
    out = np.empty(key.size, np.int32)
    out[order] = new
    return out


def smaller_neighbours(positions: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each place of an order the last place before, and the first one after it, that has a smaller position (-1 and n: none).

    A place that has a larger position hands on its own candidate: all between are larger still. Places jump at once, so
    that candidates at twice the distance are known after each round.
    """
    n = positions.size
    padded = np.append(positions, -1).astype(positions.dtype)  # the end of either side is smaller than all
    before, after = np.arange(-1, n - 1, dtype=np.int32), np.arange(1, n + 1, dtype=np.int32)
    for near in (before, after):
        todo = np.nonzero(padded[near] > positions)[0]
        while todo.size:
            near[todo] = near[near[todo]]
            todo = todo[padded[near[todo]] > positions[todo]]
    return before, after


def longest_previous(data: np.ndarray, most: int, place: np.ndarray | None = None) -> np.ndarray:
    """The longest-previous-factor array: how long a string, of `most` bytes at most, is at each position and at an earlier one, too.

    With ascending `place`, only strings that begin there count, and the array is theirs.

    Suffixes are put in order by ranks of 8, 16, 32 ... bytes, until `most` are compared; equal ones by position. The longest
    earlier match of a suffix is with the nearest one on either side that begins earlier; common prefixes follow from the ranks.
    """
    n = data.size
    if not n:
        return np.zeros(0, np.int32)
    padded = np.concatenate([data, np.zeros(8, np.uint8)])
    key = np.zeros(n, np.uint64)
    for k in range(8):
        key = key << np.uint64(8) | padded[k : k + n]
    ranks, span = [(8, _ranked(key))], 8
    while span < most:
        key = ranks[-1][1].astype(np.int64) << 32
        key[: n - span] |= ranks[-1][1][span:] + 1  # an end sorts before any byte
        ranks.append((2 * span, _ranked(key)))
        span *= 2
    del key
    place = np.arange(n) if place is None else place
    order = place[np.argsort(ranks[-1][1][place], kind="stable")].astype(np.int32)
    out = np.zeros(n, np.int32)
    for near in smaller_neighbours(order):
        has = (near >= 0) & (near < order.size)
        i, j = order[has], order[near[has]]
        common = np.zeros(i.size, np.int32)
        for size, rank in reversed(ranks):  # the end of the data can't be mistaken for its last bytes: longer strings don't fit
            x, y = i + common, j + common
            fits = np.maximum(x, y) + size <= n
            equal = fits & (rank[np.minimum(x, n - 1)] == rank[np.minimum(y, n - 1)])
            common[equal] += size
        for _ in range(7):
            x, y = i + common, j + common
            equal = (np.maximum(x, y) < n) & (common < most)
            equal &= data[np.minimum(x, n - 1)] == data[np.minimum(y, n - 1)]
            if not equal.any():
                break
            common[equal] += 1
        out[i] = np.maximum(out[i], np.minimum(common, most))
    return out[place]


def _runs(positions: np.ndarray) -> np.ndarray:
    """(first, last) of runs of consecutive positions."""
    if not positions.size:
        return np.zeros((0, 2), np.int64)
    cut = np.nonzero(np.diff(positions) != 1)[0]
    return np.stack([positions[np.append(0, cut + 1)], positions[np.append(cut, positions.size - 1)]], 1)


def _spread(runs: np.ndarray) -> np.ndarray:
    size = runs[:, 1] - runs[:, 0] + 1
    ends = np.cumsum(size)
    return np.repeat(runs[:, 0] - (ends - size), size) + np.arange(int(size.sum()))


def _window_keys(chunk: Chunk, positions: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    data, place = chunk.gathered(positions)
    value = mixed(gram_hashes(data, chunk.length, _BASES[0]))[place]
    bucket = (mixed(gram_hashes(data, chunk.length, _BASES[1]))[place] % np.uint64(buckets)).astype(np.int32)
    return bucket, value


def _groups_met(chunks: list[int], arrays: list[bytes]) -> list[bytes]:
    """Two bits for each group: more than one chunk names its hash; a chunk before this one has the whole group."""
    sizes = [len(a) // (VALUE_WIDTH + CONTENT_WIDTH) for a in arrays]
    value = np.concatenate([unpack_words(a[: n * VALUE_WIDTH], VALUE_WIDTH) for a, n in zip(arrays, sizes, strict=True)])
    content = np.concatenate([unpack_words(a[n * VALUE_WIDTH :], CONTENT_WIDTH) for a, n in zip(arrays, sizes, strict=True)])
    chunk = np.repeat(np.arange(len(sizes)), sizes)
    order = np.lexsort((chunk, content, value))
    v, c, k = value[order], content[order], chunk[order]
    same_value = np.concatenate([[False], v[1:] == v[:-1]])
    same_content = same_value & np.concatenate([[False], c[1:] == c[:-1]])
    earlier = np.zeros(order.size, bool)
    earlier[order] = same_content  # a chunk sends a content once, and equal ones come by chunk
    start = np.nonzero(~same_value)[0]
    several = np.zeros(order.size, bool)
    if order.size:
        many = np.maximum.reduceat(k, start) != np.minimum.reduceat(k, start)
        several[order] = np.repeat(many, np.diff(np.append(start, order.size)))
    ends = np.cumsum(sizes)[:-1]
    return [np.packbits(np.concatenate([x, y])).tobytes() for x, y in zip(np.split(several, ends), np.split(earlier, ends), strict=True)]


def _in_an_earlier_chunk(chunks: list[int], arrays: list[bytes]) -> list[bytes]:
    """A bit for each fingerprint: a chunk before this one has it."""
    values = [unpack_words(a, 8) for a in arrays]
    every = np.concatenate(values)
    _, first, group = np.unique(every, return_index=True, return_inverse=True)
    bits = np.split(first[group] != np.arange(every.size), np.cumsum([v.size for v in values])[:-1])
    return [np.packbits(b).tobytes() for b in bits]


def _state(table: pa.Table) -> bytes:
    """What the chunk sent to itself."""
    return next(d for k, d in zip(table.column("kind").to_pylist(), table.column("data").to_pylist(), strict=True) if k == STATE)


def _answers(order: np.ndarray, kept: np.ndarray, starts: np.ndarray, replies: dict[int, bytes]) -> np.ndarray:
    out = np.zeros(order.size, bool)
    for b, s, e in zip(kept.tolist(), starts[:-1].tolist(), starts[1:].tolist(), strict=True):
        out[order[s:e]] = np.unpackbits(np.frombuffer(replies[b], np.uint8), count=e - s).astype(bool)
    return out


def remove_repeats(docs: DataFrame, length: int = LENGTH, chunk_bytes: int = CHUNK_BYTES, keep_text: bool = True, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of each document, with `keep_text` its kept_text, and its columns `carry`.

    kept_text is what the bytes that stay say; bytes of a character that a cut went through go. A null text counts as empty. Documents with one id come in the order of their texts' checksums; a null id comes first. Repeated
    rows count as copies, the first stays. An empty table gives an empty
    result. Other columns are not looked at, nor may those in `carry` have the names of results.
    """
    rows, n_chunks = in_chunks(docs, chunk_bytes, ("doc_id", "text", *carry))
    route = route_for(docs, n_chunks, chunk_bytes, 0.6)
    buckets = route.buckets

    def ask_groups(key: tuple, table: pa.Table) -> pa.Table:
        drop_worker_cache()
        g = Chunk(table, length).groups()
        order, kept, starts = g.keys(buckets)
        value, content = g.value[g.asks][order], g.content[g.asks][order]
        return messages(route.asks(key[0].as_py(), [(b, pack_words(value[s:e], VALUE_WIDTH) + pack_words(content[s:e], CONTENT_WIDTH)) for b, s, e in zip(kept.tolist(), starts[:-1], starts[1:], strict=True)]))

    def ask_windows(key: tuple, table: pa.Table, told: pa.Table) -> pa.Table:
        drop_worker_cache()
        if not table.num_rows:
            return messages([])
        number = key[0].as_py()
        chunk = Chunk(table, length)
        g = chunk.groups()
        order, kept, starts = g.keys(buckets)
        replies = route.replies(told)
        several, earlier = np.zeros(order.size, bool), np.zeros(order.size, bool)
        for b, s, e in zip(kept.tolist(), starts[:-1].tolist(), starts[1:].tolist(), strict=True):
            bits = np.unpackbits(np.frombuffer(replies[b], np.uint8), count=2 * (e - s)).astype(bool)
            several[order[s:e]], earlier[order[s:e]] = bits[: e - s], bits[e - s :]
        gone = g.met_here | earlier[g.asked_by]
        left = ~gone & (several[g.asked_by] | g.twice_here)
        runs = lambda of: np.stack([g.first[of], g.first[of] + g.size[of] - 1], 1)
        positions = _spread(runs(left))
        out, new, old = [], positions, positions
        if positions.size:
            data, place = chunk.gathered(positions)
            mask = longest_previous(data, length, place) < length
            new, old = positions[mask], positions[~mask]
            bucket, value = _window_keys(chunk, new, buckets)
            order, kept, starts = by_bucket(bucket, value)
            out = route.asks(number, [(b, pack_words(value[order[s:e]], 8)) for b, s, e in zip(kept.tolist(), starts[:-1], starts[1:], strict=True)])
        state = [_runs(new), np.concatenate([_runs(old), runs(gone)])]
        out.append((-1 - number, number, STATE, np.array([len(state[0])], "<i8").tobytes() + b"".join(s.astype("<i8").tobytes() for s in state)))
        return messages(out)

    kind = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())] + [("kept_text", pa.string())] * keep_text)

    def cut(key: tuple, table: pa.Table, told: pa.Table) -> pa.Table:
        drop_worker_cache()
        more = table.select(list(carry))
        whole = pa.schema([*kind, *more.schema])
        if not table.num_rows:
            return whole.empty_table()
        chunk = Chunk(table, length)
        raw = np.frombuffer(_state(told), "<i8")
        runs = raw[1:].reshape(-1, 2)
        new, old = _spread(runs[: raw[0]]), runs[raw[0] :]
        gone = np.zeros(chunk.data.size + 1, np.int32)
        if new.size:
            found = _answers(*by_bucket(*_window_keys(chunk, new, buckets)), route.replies(told))
            old = np.concatenate([old, _runs(new[found])])
        np.add.at(gone, old[:, 0], 1)
        np.add.at(gone, old[:, 1] + length, -1)
        gone = np.cumsum(gone[:-1]) > 0
        out: list[list] = [[] for _ in kind]
        for i, text in enumerate(chunk.texts):
            s, e = chunk.starts[i], chunk.ends[i]
            mask = np.ones(e - s, bool) if chunk.copies[i] else gone[s:e]
            removed = int(mask.sum())
            kept = text if not removed else chunk.data[s:e][~mask].tobytes()
            spans = int((np.diff(mask.astype(np.int8), prepend=0) == 1).sum()) if removed else 0
            row = (chunk.ids[i], len(text), removed, spans, hashlib.sha256(kept).hexdigest(), *([kept.decode("utf-8", "ignore")] * keep_text))
            for c, v in zip(out, row, strict=True):
                c.append(v)
        arrays = [pa.array(c, f.type) for c, f in zip(out, kind, strict=True)]
        return pa.Table.from_arrays([*arrays, *more.take(pa.array(chunk.order)).columns], schema=whole)

    by_chunk = rows.groupBy("chunk")  # one shuffle for all three steps, so all of them see the carried columns
    first = answered(by_chunk.applyInArrow(ask_groups, MESSAGE), _groups_met, route)
    second = answered(by_chunk.cogroup(first.groupBy("chunk")).applyInArrow(ask_windows, MESSAGE), _in_an_earlier_chunk, route)
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept_text string" * keep_text
    schema += "".join(f", `{c}` {docs.schema[c].dataType.simpleString()}" for c in carry)
    return by_chunk.cogroup(second.groupBy("chunk")).applyInArrow(cut, schema)
