"""Line deduplication by pairwise alignment of overlapping documents.

A line's key is a 128-bit hash of its bytes without ASCII white space at its ends; blank lines have none. A line is rare if it has
`LEAST_WORDS` words and two to `RARE_TEXTS` distinct texts have it: a number of its own, which doesn't move with the table. Any
two texts that share a rare line are a pair, so a line makes a bounded number of them. A pair is aligned by patience diff: rare
lines that come once in either text are the anchors, and the longest run of them that rises in both is aligned.

A block is what grows from there over equal neighbours, and is found by runs, for all pairs at once: from each line on, and back
from each line, the shortest run of two lines or more with `LEAST_WORDS` words (blank lines aside). Every line of a block of two
lines or more lies in such a run. A run that an earlier text has, however many have it, goes from the later one; so blocks go
whose lines are all frequent, too. A single line that is not rare stays. A copy of an earlier text goes whole.
"""

from __future__ import annotations

from bisect import bisect_left
from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import drop_worker_cache, rows_of, written

RARE_TEXTS = 10
LEAST_WORDS = 5
#: Runs that hold this share of all are known to every task, so that no task gets one's rows: there are 20,000 of them at most.
HOT_RUNS = 20_000
_WORD = r"[^\x20\x09-\x0D]"

_ANCHOR = pa.struct([("line", pa.binary()), ("place", pa.int32())])
_RUN = pa.struct([("run", pa.binary()), ("places", pa.list_(pa.int32()))])
_KIND = pa.schema([("doc_id", pa.int64()), ("text_key", pa.binary()), ("lines", pa.list_(_ANCHOR)), ("runs", pa.list_(_RUN))])
_SCHEMA = "doc_id long, text_key binary, lines array<struct<line: binary, place: int>>, runs array<struct<run: binary, places: array<int>>>"


def line_key(line: bytes) -> bytes:
    return xxhash.xxh3_128_digest(line)


def lines_of(text: str) -> list[tuple[int, bytes, int]]:
    """(place, key, words up to LEAST_WORDS) of the lines that are not blank."""
    out = []
    for k, line in enumerate(text.encode("utf-8", "surrogatepass").split(b"\n")):
        line = line.strip()
        if line:
            out.append((k, line_key(line), len(line.split(None, LEAST_WORDS - 1))))
    return out


def anchors_of(lines: list[tuple[int, bytes, int]]) -> dict[bytes, int]:
    """The place of each line with enough words; -1 where it comes more than once."""
    found: dict[bytes, int] = {}
    for place, key, words in lines:
        if words >= LEAST_WORDS:
            found[key] = -1 if key in found else place
    return found


def runs_of(lines: list[tuple[int, bytes, int]]) -> dict[bytes, set[int]]:
    """The places of the lines in each run."""
    found: dict[bytes, set[int]] = {}
    n = len(lines)
    for i in range(n):
        for step in (1, -1):
            total, j = lines[i][2], i + step
            while 0 <= j < n:
                total += lines[j][2]
                if total >= LEAST_WORDS:
                    part = lines[i : j + 1] if step > 0 else lines[j : i + 1]
                    found.setdefault(xxhash.xxh3_128_digest(b"".join([x[1] for x in part])), set()).update(x[0] for x in part)
                    break
                j += step
    return found


def _split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    drop_worker_cache()
    for ids, keys, texts in rows_of(batches, "doc_id", "text_key", "text", size=64):
        out: list[list] = [[] for _ in _KIND]
        for i, key, t in zip(ids, keys, texts, strict=True):
            lines = lines_of(t)
            row = (i, key, [{"line": k, "place": p} for k, p in anchors_of(lines).items()], [{"run": r, "places": sorted(p)} for r, p in runs_of(lines).items()])
            for c, v in zip(out, row, strict=True):
                c.append(v)
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(out, _KIND, strict=True)], schema=_KIND)


def rising(values: list[int]) -> list[int]:
    """Indexes of a longest strictly rising run of `values`, by piles."""
    tops: list[int] = []
    at: list[int] = []
    back = [-1] * len(values)
    for i, v in enumerate(values):
        k = bisect_left(tops, v)
        if k == len(tops):
            tops.append(v)
            at.append(i)
        else:
            tops[k], at[k] = v, i
        back[i] = at[k - 1] if k else -1
    out, i = [], at[-1] if at else -1
    while i >= 0:
        out.append(i)
        i = back[i]
    return out[::-1]


def aligned(anchors: list[tuple[int, int]]) -> list[int]:
    """Places in the later text of the aligned ones of `anchors`: (place in the later text, place in the first)."""
    ordered = sorted(anchors)
    return [ordered[i][0] for i in rising([q for _, q in ordered])]


def _align(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kind = pa.schema([("doc_id", pa.int64()), ("text_key", pa.binary()), ("gone", pa.list_(pa.int32()))])
    for b, key, anchors in rows_of(rows, "doc_id", "text_key", "anchors"):
        out = [aligned([(x["later"], x["first"]) for x in a]) for a in anchors]
        yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip((b, key, out), kind, strict=True)], schema=kind)


def repeated_lines(docs: DataFrame, rare_texts: int = RARE_TEXTS) -> DataFrame:
    """doc_id, text_key, gone (places of lines that go, from 0, ascending), copy (whether an earlier document has the same text).

    One row for each document that loses lines. Rows of one doc_id with other texts are documents of their own, of which none is
    earlier than the other.
    """
    keyed = docs.where("doc_id is not null and text is not null").select("doc_id", F.unhex(F.md5(F.col("text").cast("binary"))).alias("text_key"), "text")
    every = written(keyed.mapInArrow(_split, _SCHEMA), "lines")
    # copies of a text fold into their first document
    lead = every.groupBy("text_key").agg(F.min("doc_id").alias("doc_id"))
    both = ["doc_id", "text_key"]
    copies = every.select(*both).join(lead, both, "left_anti").distinct()
    firsts = written(every.dropDuplicates(both).join(lead, both, "left_semi"), "line-texts")

    # no more rows of a line than decide whether it is rare go to one task: Spark applies such a limit before the shuffle, too
    lines = firsts.select(*both, F.explode("lines").alias("l")).select(*both, "l.line", "l.place")
    order = Window.partitionBy("line").orderBy(*both)
    few = lines.withColumn("n", F.row_number().over(order)).where(F.col("n") <= rare_texts + 1)
    holders = few.groupBy("line").agg(F.sort_array(F.collect_list(F.struct(*both, "place"))).alias("h")).where((F.size("h") > 1) & (F.size("h") <= rare_texts))
    once = holders.select(F.filter("h", lambda x: x["place"] >= 0).alias("h")).where(F.size("h") > 1)
    seconds = once.select("h", F.explode("h").alias("b"))
    pairs = seconds.select("b", F.explode(F.filter("h", lambda a: a["doc_id"] < F.col("b")["doc_id"])).alias("a"))
    pairs = pairs.groupBy("b.doc_id", "b.text_key", F.col("a.doc_id").alias("first"), F.col("a.text_key").alias("first_key")).agg(F.collect_list(F.struct(F.col("b.place").alias("later"), F.col("a.place").alias("first"))).alias("anchors"))
    alone = pairs.where(F.size("anchors") == 1).select(*both, F.array(F.col("anchors")[0]["later"]).alias("gone"))
    more = pairs.where(F.size("anchors") > 1).select(*both, "anchors").mapInArrow(_align, "doc_id long, text_key binary, gone array<int>")

    runs = firsts.select(*both, F.explode("runs").alias("r")).select(*both, "r.run", F.col("r.places").alias("gone"))
    held = written(runs.groupBy("run").agg(F.min("doc_id").alias("first_doc"), F.max("doc_id").alias("last_doc"), F.count("*").alias("n")).where("first_doc < last_doc"), "held-runs")
    total = held.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]
    hot = F.col("n") > max(1_000, total // HOT_RUNS)
    known = F.broadcast(held.where(hot).select("run", "first_doc"))
    marked = runs.join(known, "run", "left")
    later = marked.where("first_doc < doc_id").select(*both, "gone")
    rest = marked.where("first_doc is null").drop("first_doc").join(held.where(~hot).select("run", "first_doc"), "run").where("first_doc < doc_id").select(*both, "gone")
    gone = alone.unionByName(more).unionByName(later).unionByName(rest).withColumn("copy", F.lit(False))
    gone = gone.unionByName(copies.select(*both, F.array().cast("array<int>").alias("gone"), F.lit(True).alias("copy")))
    return gone.groupBy(*both).agg(F.array_sort(F.array_distinct(F.flatten(F.collect_list("gone")))).alias("gone"), F.max("copy").alias("copy"))


def _stays(text: Column, gone: Column) -> Column:
    """`text` without the lines at the places `gone` (ascending)."""
    lines = F.split(text, "\n")
    left = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), gone)
    return F.array_join(F.transform(left, lambda i: F.get(lines, i)), "\n")


def drop_repeated_lines(docs: DataFrame, rare_texts: int = RARE_TEXTS) -> DataFrame:
    """The rows of `docs`, all columns, with aligned blocks cut from the later text; adds n_lines and n_removed.

    Lines are counted without blank ones (ASCII white space only). A copy of an earlier document's text, with a line in it,
    becomes empty; repeated rows of one doc_id are one document and all stay. A null text stays null with no lines; rows with a
    null doc_id are left as they are and are nobody's pair. An empty table gives an empty result. Columns of `docs` named n_lines, n_removed or starting with veil_ are replaced.
    """
    found = repeated_lines(docs.select("doc_id", "text"), rare_texts).select(F.col("doc_id").alias("veil_id"), F.col("text_key").alias("veil_key"), F.col("gone").alias("veil_gone"), F.col("copy").alias("veil_copy"))
    taken = [c for c in docs.columns if c in ("n_lines", "n_removed") or c.startswith("veil_")]
    rows = docs.drop(*taken)
    columns = rows.columns
    rows = rows.join(found, (F.col("doc_id") == F.col("veil_id")) & (F.unhex(F.md5(F.col("text").cast("binary"))) == F.col("veil_key")), "left")
    text, gone, copy = F.col("text"), F.col("veil_gone"), F.coalesce("veil_copy", F.lit(False))
    n = F.size(F.filter(F.split(text, "\n"), lambda x: x.rlike(_WORD)))
    kept = F.when(copy & (n > 0), F.lit("")).when(gone.isNotNull() & ~copy, _stays(text, gone)).otherwise(text)
    lost = F.when(copy, n).when(gone.isNotNull(), F.size("veil_gone")).otherwise(F.lit(0))
    return rows.select(*[kept.alias("text") if c == "text" else F.col(c) for c in columns], F.when(text.isNull(), 0).otherwise(n).cast("long").alias("n_lines"), F.when(text.isNull(), 0).otherwise(lost).cast("long").alias("n_removed"))
