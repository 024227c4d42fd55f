"""What the operators share: written intermediate tables, Arrow batches in small slices, cached tokenizing."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

#: Texts that a worker holds as Python objects at a time.
SLICE_ROWS = 256

_own_folder: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder that the driver and all executors share: spark.checkpoint.dir, or a temporary one where that is unset (tests)."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if at:
        return at.rstrip("/")
    if not _own_folder:
        _own_folder.append(tempfile.mkdtemp(prefix="veilspark-"))
    return _own_folder[0]


def remove_folder(spark: SparkSession, path: str) -> None:
    jvm = spark._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def _remove_quietly(spark: SparkSession, path: str) -> None:
    try:
        if spark._jsc.sc().isStopped():
            return
        remove_folder(spark, path)
    except Exception:  # noqa: BLE001  the gateway may be gone at exit
        return


def written(df: DataFrame, label: str, options: dict[str, str] | None = None) -> DataFrame:
    """Write `df` to the shared folder and read it back: its lineage ends there, so a lost executor costs no more than a read."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").options(**(options or {})).parquet(path)
    atexit.register(_remove_quietly, spark, path)
    out = spark.read.schema(df.schema).parquet(path)
    out.veil_path = path
    return out


def free_shuffles(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of plans that are no longer held, now instead of at some later collection."""
    gc.collect()
    spark._jvm.System.gc()


def rows_of(batches: Iterable[pa.RecordBatch], *names: str, size: int = SLICE_ROWS) -> Iterator[tuple[list, ...]]:
    """The named columns of Arrow batches as lists, a slice of rows at a time."""
    for batch in batches:
        for at in range(0, batch.num_rows, size):
            part = batch.slice(at, size)
            yield tuple(part.column(part.schema.get_field_index(n)).to_pylist() for n in names)


#: ASCII characters that are neither letters, digits nor white space.
_MARKS = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"


class PieceCache(dict):
    """A dict that forgets the older half of its entries when it is full."""

    def __init__(self, most: int):
        super().__init__()
        self.most = most

    def trim(self) -> None:
        if len(self) > self.most:
            late = list(self.items())[len(self) // 2 :]
            self.clear()
            self.update(late)


class _Chunks(dict):
    """Ids of a space and the chunk, found out when first asked for. Two generations: what is asked for again outlives the older one."""

    def __init__(self, owner: CachedTokenizer, older: dict[str, bytes]):
        super().__init__()
        self.owner, self.older = owner, older

    def __missing__(self, chunk: str) -> bytes:
        ids = self.older.get(chunk)
        if ids is None:
            ids = self.owner._after_space(chunk)
        self[chunk] = ids
        return ids


class CachedTokenizer:
    """Ids of whole texts by the tokenizers library, each distinct piece encoded once while it is in the cache.

    The byte-level pre-tokenizer cuts a text into the matches of its pattern, and the library's model encodes each match
    by itself. A match holds a space only in front or in a run of white space; so where no two spaces follow each other,
    a text can be cut before every space, and the ids of those chunks are cached, too.
    """

    def __init__(self, path: str, pattern: str, most: int = 500_000):
        from tokenizers import Tokenizer

        inner = Tokenizer.from_file(path)
        self.model = inner.model
        self.model._clear_cache()
        self.matches = regex.compile(pattern).findall
        self.kind = np.dtype("<u2" if inner.get_vocab_size() <= 1 << 16 else "<u4")
        self.bytes_of = [np.array([i], self.kind).tobytes() for i in range(inner.get_vocab_size())]
        self.to_letters = _byte_letters()
        self.space = self.to_letters[ord(" ")]
        self.pieces = PieceCache(most // 4)
        self.most, self.chunks = most // 2, _Chunks(self, {})

    def _ids(self, letters: str) -> bytes:
        return b"".join([self.bytes_of[t.id] for t in self.model.tokenize(letters)])

    def _piece(self, piece: str) -> bytes:
        ids = self.pieces.get(piece)
        if ids is None:
            ids = self.pieces[piece] = self._ids(piece.encode("utf-8").decode("latin-1").translate(self.to_letters))
        return ids

    def _by_pieces(self, text: str) -> bytes:
        return b"".join(map(self._piece, self.matches(text)))

    def _after_space(self, chunk: str) -> bytes:
        """The ids of a space and `chunk`; a word of letters is one match, marks behind it another, a line end between words one more."""
        if chunk.isalpha():
            if chunk.isascii():
                return self._ids(self.space + chunk)
            return self._ids(self.space + chunk.encode("utf-8").decode("latin-1").translate(self.to_letters))
        word = chunk.rstrip(_MARKS)
        if word.isalpha():
            return self.chunks[word] + self._piece(chunk[len(word) :])
        before, line, after = chunk.partition("\n")
        if line and after.isalpha() and before.rstrip(_MARKS).isalpha():
            return self.chunks[before] + self._piece("\n") + self._piece(after)
        return self._by_pieces(" " + chunk)

    def encode(self, text: str | None) -> bytes:
        """The ids of a text, as little-endian integers of `kind`."""
        if not text:
            return b""
        if "  " in text:
            return self._by_pieces(text)
        first, *rest = text.split(" ")
        return self._by_pieces(first) + b"".join(map(self.chunks.__getitem__, rest))

    def encode_batch(self, texts: list[str | None]) -> list[bytes]:
        self.pieces.trim()
        if len(self.chunks) > self.most:
            self.chunks.older = {}
            self.chunks = _Chunks(self, self.chunks)
        return list(map(self.encode, texts))


def _byte_letters() -> dict[int, str]:
    """The letter that stands for each byte in byte-level vocabularies: printable bytes for themselves, the others from 256 on."""
    shown = {*range(33, 127), *range(161, 173), *range(174, 256)}
    hidden = [b for b in range(256) if b not in shown]
    return {b: chr(256 + hidden.index(b)) if b not in shown else chr(b) for b in range(256)}


_held: dict[object, object] = {}


def worker_cache(key: object, make: Callable[[], object]) -> object:
    """What `make` gives, kept from task to task in this worker process until something else is asked for.

    Workers are used again by later stages, so only one operator's cache is held at a time.
    """
    if key not in _held:
        drop_worker_cache()
        _held[key] = make()
    return _held[key]


def drop_worker_cache() -> None:
    """Give back to the system what this worker process holds or has freed: later stages run in the same processes."""
    _held.clear()
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only where the C library has it
        ctypes.CDLL(None).malloc_trim(0)


def tokenizer_for(path: str, pattern: str) -> CachedTokenizer:
    return worker_cache(("tokenizer", path, pattern), lambda: CachedTokenizer(path, pattern))
