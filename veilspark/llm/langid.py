"""Language identification by unigram pieces, summed over all segmentations.

Each language has a probability for every piece of a fixed public byte-level vocabulary (pieces of up to `LONGEST` bytes;
single bytes make every text possible). A word's score in a language is the sum over all ways to cut it into pieces, by the
forward algorithm; words are cut at white space and keep one space in front. A text's score is the sum over its words of the
log scores; the posterior over languages, with equal priors, is the prediction. Piece probabilities come from expectation
maximization: forward and backward sums give the expected count of each piece.

Words are scored in batches: one array step a byte position, over all words of a batch and all languages. Each worker keeps
the scores of words it has met.
"""

from __future__ import annotations

import base64
import uuid
from collections import Counter
from collections.abc import Collection, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import PieceCache, drop_worker_cache, rows_of, worker_cache

LONGEST = 12
#: Documents for each language that training reads at most, those with the smallest hashes of their ids.
TRAIN_DOCUMENTS = 400
#: Distinct words of those documents, the most frequent ones of each language.
TRAIN_WORDS = 20_000
ROUNDS = 4
SMOOTHING = 0.01
UNDETERMINED = "und"
_MULT = np.uint64(0x9E3779B97F4A7C15)


class PieceIndex:
    """Finds vocabulary pieces at every byte position of many words at once."""

    def __init__(self, path: str, longest: int = LONGEST):
        with open(path, "rb") as f:
            tokens = [base64.b64decode(line.split()[0]) for line in f if line.strip()]
        self.pieces = sorted({t for t in tokens if 0 < len(t) <= longest}, key=lambda t: (len(t), t))
        self.longest = longest
        self.by_length = []
        for n in range(1, longest + 1):
            ids = [i for i, t in enumerate(self.pieces) if len(t) == n]
            keys = np.zeros(len(ids), np.uint64)
            for k in range(n):
                keys = keys * _MULT + np.array([self.pieces[i][k] + 1 for i in ids], np.uint64)
            order = np.argsort(keys)
            if len(set(keys.tolist())) < len(ids):
                raise ValueError("two pieces have one key")
            self.by_length.append((np.append(keys[order], np.uint64(2**64 - 1)), np.append(np.array(ids, np.int32)[order], -1)))

    def ends(self, chars: np.ndarray) -> Iterator[tuple[int, np.ndarray]]:
        """For each length n the piece (or -1) that starts at each position of a (words, width) array; 0 is padding."""
        keys = np.zeros(chars.shape, np.uint64)
        wide = chars.astype(np.uint64)
        for n in range(1, min(self.longest, chars.shape[1]) + 1):
            m = chars.shape[1] - n + 1
            keys = keys[:, :m] * _MULT + wide[:, n - 1 : n - 1 + m]
            known, ids = self.by_length[n - 1]
            at = np.searchsorted(known, keys)
            yield n, np.where((known[at] == keys) & (wide[:, n - 1 : n - 1 + m] > 0), ids[at], -1)


def _padded(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    size = np.array([len(w) for w in words])
    chars = np.zeros((len(words), int(size.max())), np.uint16)
    chars[np.arange(chars.shape[1]) < size[:, None]] = np.frombuffer(b"".join(words), np.uint8).astype(np.uint16) + 1
    return chars, size


def forward(index: PieceIndex, words: list[bytes], probs: np.ndarray) -> np.ndarray:
    """Log of the summed probability of all segmentations, for each word and language. `probs`: (pieces + 1, languages), a last row of zeros."""
    chars, size = _padded(words)
    n, width = chars.shape
    found = list(index.ends(chars))
    scaled = np.zeros((n, width + 1, probs.shape[1]))
    scaled[:, 0] = 1
    scale = np.zeros((n, probs.shape[1]))  # log of what the whole row was multiplied by
    for end in range(1, width + 1):
        now = scaled[:, end]
        for length, ids in found[:end]:
            now += scaled[:, end - length] * probs[ids[:, end - length]]
        if end % 16 == 0:  # before numbers get too small; the last `longest` positions are all that later ones use
            low = max(0, end - index.longest)
            top = scaled[:, low : end + 1].max(1)
            top = np.where((top > 0) & (size[:, None] > end), top, 1.0)
            scaled[:, low : end + 1] /= top[:, None]
            scale += np.log(top)
    return np.log(scaled[np.arange(n), size]) + scale


def expected_counts(index: PieceIndex, words: list[bytes], weight: np.ndarray, probs: np.ndarray) -> np.ndarray:
    """Expected uses of each piece over all segmentations of the words, one language: `probs` (pieces + 1,)."""
    chars, size = _padded(words)
    n, width = chars.shape
    found = list(index.ends(chars))
    ahead, back = np.zeros((n, width + 1)), np.zeros((n, width + 1))
    ahead[:, 0] = 1
    back[np.arange(n), size] = 1
    for end in range(1, width + 1):
        for length, ids in found[:end]:
            ahead[:, end] += ahead[:, end - length] * probs[ids[:, end - length]]
    for start in range(width - 1, -1, -1):
        for length, ids in found:
            if start + length <= width:
                back[:, start] += probs[ids[:, start]] * back[:, start + length]
    total = ahead[np.arange(n), size]
    share = np.where(total > 0, weight / np.where(total > 0, total, 1), 0)
    counts = np.zeros(len(probs))
    for length, ids in found:
        m = ids.shape[1]
        use = ahead[:, :m] * probs[ids] * back[:, length : length + m] * share[:, None]
        hit = ids >= 0
        counts += np.bincount(ids[hit], use[hit], len(probs))
    return counts


@dataclass
class LanguageModel:
    languages: list[str]
    probs: np.ndarray
    vocabulary: str


def words_in(text: str) -> list[str]:
    return text.lower().split()


def _batches(words: list[bytes], most_cells: int = 1 << 17) -> Iterator[list[int]]:
    """Indexes of words of like length, so many that their padded array stays small."""
    order = sorted(range(len(words)), key=lambda i: len(words[i]))
    part: list[int] = []
    for i in order:
        if part and (len(part) + 1) * (len(words[i]) + 1) > most_cells:
            yield part
            part = []
        part.append(i)
    if part:
        yield part


_TALLY = pa.schema([("lang", pa.string()), ("word", pa.string()), ("n", pa.int64())])


def _tally(longest_word: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        drop_worker_cache()
        for langs, texts in rows_of(batches, "lang", "text", size=64):
            found: Counter[tuple[str, str]] = Counter()
            for lang, text in zip(langs, texts, strict=True):
                found.update((lang, w) for w in words_in(text) if len(w.encode("utf-8", "surrogatepass")) < longest_word)
            rows = [(lang, w, n) for (lang, w), n in found.items()]
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*rows, strict=True) if rows else ([], [], []), _TALLY, strict=True)], schema=_TALLY)

    return run


def train(labelled: DataFrame, vocabulary: str, documents: int = TRAIN_DOCUMENTS, most_words: int = TRAIN_WORDS, rounds: int = ROUNDS, longest_word: int = 48) -> LanguageModel:
    """Fit a model on (doc_id, text, lang) rows with text and lang; the driver holds `most_words` words and counts a language.

    `documents` rows of each language teach. They are chosen by ids alone; then their texts are read, for all languages in one
    pass, and their words counted where they are read. Rows without text or lang are left out; a language needs no more than
    one row. No rows at all raise ValueError. Words over `longest_word` bytes don't teach; every word is scored.
    """
    rows = labelled.select("doc_id", "text", "lang").where("text is not null and lang is not null")
    first = Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id")  # limited before the shuffle, too
    picked = rows.select("doc_id", "lang").withColumn("n_", F.row_number().over(first)).where(F.col("n_") <= documents)
    picked = [(r.doc_id, r.lang) for r in picked.select("doc_id", "lang").distinct().collect()]
    if not picked:
        raise ValueError("no labelled text")
    names = sorted({lang for _, lang in picked})
    chosen = rows.sparkSession.createDataFrame(picked, "p_id long, p_lang string")
    taught = rows.join(F.broadcast(chosen), F.col("doc_id").eqNullSafe(F.col("p_id")) & (F.col("lang") == F.col("p_lang"))).select("lang", "text")
    tally = taught.mapInArrow(_tally(longest_word), "lang string, word string, n long").groupBy("lang", "word").agg(F.sum("n").alias("n"))
    common = tally.withColumn("i_", F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word"))).where(F.col("i_") <= most_words)
    by_lang: dict[str, list[tuple[int, str]]] = {}
    for r in common.select("lang", "word", "n").collect():
        by_lang.setdefault(r.lang, []).append((r.n, r.word))
    index = PieceIndex(vocabulary)
    probs = np.zeros((len(index.pieces) + 1, len(names)))
    for j, name in enumerate(names):
        pairs = [(b" " + w.encode("utf-8", "surrogatepass"), n) for n, w in sorted(by_lang.get(name, ()), key=lambda x: (-x[0], x[1]))]
        words, weight = [w for w, _ in pairs], np.array([n for _, n in pairs], float)
        p = np.array([0.1 ** len(t) for t in index.pieces] + [0.0])
        p /= p.sum()
        for _ in range(rounds):
            counts = np.full(len(p), SMOOTHING)
            for part in _batches(words):
                counts += expected_counts(index, [words[i] for i in part], weight[part], p)
            counts[-1] = 0
            p = counts / counts.sum()
        probs[:, j] = p
    return LanguageModel(names, probs, vocabulary)


class Scorer:
    def __init__(self, model: LanguageModel, most: int = 200_000):
        self.model, self.index = model, PieceIndex(model.vocabulary)
        self.known = PieceCache(most)

    def scores(self, texts: list[str]) -> np.ndarray:
        """Sum over a text's words of the log scores: (texts, languages)."""
        self.known.trim()
        known = self.known
        split = [words_in(t) for t in texts]
        new = list({w for words in split for w in words if w not in known})
        if new:
            coded = [b" " + w.encode("utf-8", "surrogatepass") for w in new]
            for part in _batches(coded):
                rows = forward(self.index, [coded[i] for i in part], self.model.probs).astype(np.float32)
                known.update((new[i], r.tobytes()) for i, r in zip(part, rows, strict=True))
        langs = len(self.model.languages)
        get = known.__getitem__
        return np.array([np.frombuffer(b"".join(map(get, words)), np.float32).reshape(-1, langs).sum(0, dtype=np.float64) for words in split]).reshape(-1, langs)


def label_column(spark: SparkSession, model: LanguageModel, text: Column) -> Column:
    """struct<lang_pred, score> of a text column; only that column goes to Python."""
    sent = spark.sparkContext.broadcast(model)  # pieces x languages: bounded by the vocabulary
    key = uuid.uuid4().hex

    @F.arrow_udf("struct<lang_pred:string,score:double>")
    def label(columns: Iterator[pa.Array]) -> Iterator[pa.Array]:
        own = worker_cache(key, lambda: Scorer(sent.value))
        names = own.model.languages
        for column in columns:
            lang, score = [], []
            for at in range(0, len(column), 256):
                texts = column.slice(at, 256).to_pylist()
                lettered = [bool(t) and any(map(str.isalpha, t)) for t in texts]
                logs = own.scores([t for t, ok in zip(texts, lettered, strict=True) if ok])
                best = logs.argmax(1)
                post = 1 / np.exp(np.maximum(logs - logs.max(1, keepdims=True), -700)).sum(1) if len(logs) else []
                found = iter(zip(best, post, strict=True))
                for ok in lettered:
                    b, p = next(found) if ok else (-1, 0.0)
                    lang.append(names[b] if ok else UNDETERMINED)
                    score.append(float(p))
            yield pa.StructArray.from_arrays([pa.array(lang, pa.string()), pa.array(score, pa.float64())], ["lang_pred", "score"])

    return label(text)


def predict(docs: DataFrame, model: LanguageModel) -> DataFrame:
    """doc_id, lang_pred, score (posterior of lang_pred) of each whole text.

    A text that is null or has no letter is `und` with score 0. Null doc_ids and repeated rows stay; an empty table gives
    an empty result. Columns other than doc_id and text are not looked at.
    """
    found = docs.select("doc_id", label_column(docs.sparkSession, model, F.col("text")).alias("found_"))
    return found.select("doc_id", "found_.lang_pred", "found_.score")


def keep_labelled(docs: DataFrame, model: LanguageModel, least_score: float = 0.0, languages: Collection[str] | None = None) -> DataFrame:
    """The rows of `docs`, all columns, whose text is in one of `languages` (any learned one) with at least `least_score`; `und` goes."""
    found = docs.withColumn("veil_found_", label_column(docs.sparkSession, model, F.col("text")))
    pred = F.col("veil_found_.lang_pred")
    wanted = pred != UNDETERMINED if languages is None else pred.isin(*languages)
    return found.where(wanted & (F.col("veil_found_.score") >= least_score)).drop("veil_found_")


def held_out(doc_id: Column) -> Column:
    """Whether a document is never learned from: crc32 of its id as text leaves 2 when divided by 4."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))
