"""Near duplicates, repeated spans and lines against brute force."""

import hashlib
import math
import random
import re
from collections import Counter

import numpy as np
import pytest

from veilspark.llm import exchange, near_dups
from veilspark.llm.exchange import text_order
from veilspark.llm.lines import RARE_TEXTS, aligned, drop_repeated_lines, lines_of, rising, runs_of
from veilspark.llm.near_dups import near_duplicates, one_of_each, samples, shingles
from veilspark.llm.repeats import longest_previous, remove_repeats, smaller_neighbours


def brute_repeats(rows, length):
    seen, out = set(), []
    for d, t in sorted(rows, key=lambda r: text_order(r[0], (r[1] or "").encode())):
        b = (t or "").encode()
        gone = bytearray(len(b))
        for p in range(len(b) - length + 1):
            w = b[p : p + length]
            if w in seen:
                gone[p : p + length] = b"\1" * length
            seen.add(w)
        spans = sum(1 for i in range(len(b)) if gone[i] and (i == 0 or not gone[i - 1]))
        out.append((d, len(b), sum(gone), spans, hashlib.sha256(bytes(x for x, g in zip(b, gone, strict=True) if not g)).hexdigest()))
    return sorted(out, key=str)


def passages(seed, n=120):
    r = random.Random(seed)
    letters = "abcdé "
    shared = ["".join(r.choice(letters) for _ in range(400)) for _ in range(4)]
    rows = []
    for i in range(n):
        t = "".join(r.choice(letters) for _ in range(r.randint(0, 300)))
        for _ in range(r.randint(0, 3)):
            s = r.randint(0, 300)
            t += r.choice(shared)[s : s + r.randint(1, 300)] + r.choice(["", "x"])
        if rows and r.random() < 0.15:
            t = r.choice(rows)[1]
        if r.random() < 0.05:
            t = r.choice(["a", "abc"]) * r.randint(50, 200)
        rows.append((i, t))
    return rows


@pytest.mark.parametrize(("length", "chunk_bytes"), [(100, 5000), (100, 1 << 22), (20, 4000), (9, 4000)])
def test_repeats_equal_brute_force(spark, length, chunk_bytes):
    rows = passages(length + chunk_bytes)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = [tuple(r) for r in remove_repeats(df, length, chunk_bytes, keep_text=False).collect()]
    assert sorted(got, key=str) == brute_repeats(rows, length)


def test_relays_change_nothing(spark, monkeypatch):
    monkeypatch.setattr(exchange, "MOST_DIRECT", 4)
    monkeypatch.setattr(exchange, "BUCKET_BYTES", 2000)
    rows = passages(7)
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted((tuple(r) for r in remove_repeats(df, 100, 2000, keep_text=False).collect()), key=str) == brute_repeats(rows, 100)
    rows = copies(4)
    assert {r.doc_id: r.class_id for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), chunk_bytes=2000).collect()} == brute_classes(rows)


@pytest.mark.parametrize("hot", [None, 5])
@pytest.mark.parametrize("native", [True, False])
def test_a_hot_id_is_split(spark, monkeypatch, hot, native):
    if not native:
        monkeypatch.setattr(exchange, "MOST_NATIVE", 0)
    r = random.Random(2)
    rows = [(hot if i % 3 == 0 else i, "".join(r.choice("abcd") for _ in range(60)) + "the same passage in every second text, of a hundred bytes and more, so that it has to go from all but one" * (i % 2)) for i in range(300)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    chunked, n = exchange.in_chunks(df, 2000)
    spread = chunked.where("doc_id <=> " + ("null" if hot is None else str(hot))).select("chunk").distinct().count()
    assert n > 10 and spread > n // 5
    assert sorted((tuple(x) for x in remove_repeats(df, 100, 2000, keep_text=False).collect()), key=str) == brute_repeats(rows, 100)


@pytest.mark.parametrize("which", ["odd", "none"])
def test_repeats_in_odd_tables(request, which):
    df = request.getfixturevalue(which)
    rows = [(r.doc_id, r.text) for r in df.collect()]
    got = [tuple(r)[:5] for r in remove_repeats(df, 100).collect()]
    assert sorted(got, key=str) == brute_repeats(rows, 100)


@pytest.mark.parametrize("native", [True, False])
def test_chunks_follow_ids(spark, monkeypatch, native):
    if not native:
        monkeypatch.setattr(exchange, "MOST_NATIVE", 0)
    df = spark.createDataFrame([(None if i == 7 else i * 3 - 50, "x" * 100) for i in range(200)], "doc_id long, text string")
    chunked, n = exchange.in_chunks(df, 1000)
    rows = sorted(((r.doc_id is not None, r.doc_id or 0), r.chunk) for r in chunked.collect())
    assert n > 5 and rows[0][1] == 0 and max(c for _, c in rows) == n - 1
    assert all(a[1] <= b[1] for a, b in zip(rows, rows[1:], strict=False))


def test_longest_previous_factors_equal_brute_force():
    r = np.random.default_rng(3)
    for most in (8, 20, 33, 100):
        data = r.integers(97, 99, 500).astype(np.uint8)
        data[300:450] = data[100:250]
        text = data.tobytes()
        want = [next((k for k in range(min(most, len(text) - p), 0, -1) if text.find(text[p : p + k], 0, p + k - 1) >= 0), 0) for p in range(len(text))]
        assert longest_previous(data, most).tolist() == want
    assert longest_previous(np.full(300, 97, np.uint8), 50).tolist() == [0, *[min(50, 300 - p) for p in range(1, 300)]]
    assert longest_previous(np.zeros(0, np.uint8), 9).size == 0


def test_nearest_smaller_positions():
    r = np.random.default_rng(8)
    for n in (1, 2, 7, 60):
        p = r.permutation(n).astype(np.int32)
        before, after = smaller_neighbours(p)
        for i in range(n):
            assert before[i] == max((j for j in range(i) if p[j] < p[i]), default=-1)
            assert after[i] == min((j for j in range(i + 1, n) if p[j] < p[i]), default=n)


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t or "")


def bag(t):
    w = words(t)
    return Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else Counter([tuple(w)] if w else [])


def brute_classes(rows, threshold=0.8):
    bags = {d: bag(t) for d, t in rows}
    n, df = max(2, len(rows)), Counter(s for b in bags.values() for s in b)
    idf = lambda s: 1 + near_dups.IDF_RANGE * math.log(n / min(df[s], n)) / math.log(n)
    total = {d: sum(c * idf(s) for s, c in b.items()) for d, b in bags.items()}
    root = {d: d for d, _ in rows}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    texts = dict(rows)
    ids = sorted(bags)
    for i, a in enumerate(ids):
        for b in ids[i + 1 :]:
            alike = texts[a] is not None and texts[a] == texts[b]
            if not alike and bags[a] and bags[b]:
                both = sum(min(c, bags[b][s]) * idf(s) for s, c in bags[a].items() if s in bags[b])
                alike = both / (total[a] + total[b] - both) >= threshold
            if alike:
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {d: find(d) for d in ids}


def copies(seed):
    """Exact and near copies of a few texts, passages that many texts share, and texts of their own."""
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(r.randint(2, 7)))
    passage = [word() for _ in range(60)]
    rows = []
    for g in range(12):
        base = [word() for _ in range(r.choice([3, 30, 120, 400]))]
        for _ in range(r.choice([1, 2, 3, 25])):
            t = list(base)
            for _ in range(r.choice([0, 0, 1, 1, 2, max(1, len(t) // 8)])):
                t[r.randrange(len(t))] = word()
            if r.random() < 0.2:
                t += passage
            rows.append((len(rows) * 3 + g % 2, " ".join(t)))
    return list({d: (d, t) for d, t in rows}.values())


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_classes_equal_brute_force(spark, seed):
    rows = copies(seed)
    got = {r.doc_id: r.class_id for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), chunk_bytes=4000).collect()}
    assert got == brute_classes(rows)


def test_edited_copies_meet_at_their_original(spark):
    """Sixty copies that are like the original and not like each other, with the original late among them."""
    r = random.Random(11)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(6))
    base = [word() for _ in range(300)]
    rows = []
    for i in range(60):
        t = list(base)
        for _ in range(5):
            t[r.randrange(300)] = word()
        rows.append((i, " ".join(t)))
    rows.insert(40, (1000, " ".join(base)))
    got = {x.doc_id: x.class_id for x in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), chunk_bytes=20_000).collect()}
    assert got == brute_classes(rows) and set(got.values()) == {0}


def test_copies_inside_a_family_without_a_middle(spark, monkeypatch):
    """Texts of one template, less alike than the threshold, and one near copy of some: no text is in the middle of them.

    Bands of one sample make large buckets, and one cheap round must do: what it leaves is tried whole.
    """
    monkeypatch.setattr(near_dups, "TILE_TEXTS", 30, raising=False)
    r = random.Random(5)
    word = lambda: "".join(r.choice("abcdefgh") for _ in range(6))
    base = [word() for _ in range(300)]

    def edited(text, n):
        t = list(text)
        for p in r.sample(range(6, 294, 6), n):  # each edit changes five shingles
            t[p] = word()
        return t

    family = [edited(base, 6) for _ in range(120)]
    family += [edited(t, 5) for t in family[:30]]
    r.shuffle(family)
    rows = [(i, " ".join(t)) for i, t in enumerate(family)]
    got = {x.doc_id: x.class_id for x in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), rows=1, rounds=1, chunk_bytes=40_000).collect()}
    want = brute_classes(rows)
    assert len(set(want.values())) == 120 and got == want


def test_classes_of_the_given_documents(docs):
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    assert {r.doc_id: r.class_id for r in near_duplicates(docs).collect()} == brute_classes(rows)


def test_near_dups_in_odd_tables(odd, none):
    got = {(r.doc_id, r.class_id) for r in near_duplicates(odd).collect()}
    assert {(4, 4), (5, 4), (7, 7), (8, 7), (2, 2), (12, 12), (None, None)} <= got and len(got) == 13
    assert near_duplicates(none).count() == 0 and one_of_each(none).count() == 0
    kept = one_of_each(odd)
    assert kept.columns == odd.columns and sorted(str(r.doc_id) for r in kept.collect()) == sorted(map(str, [1, 2, 3, 4, None, 6, 7, 9, 10, 11, 12]))


def test_samples_agree_as_often_as_sets_do():
    r = np.random.default_rng(5)
    x = r.integers(1, 1 << 62, 300).astype(np.uint64)
    wa, wb = r.uniform(0.5, 3, 300).astype(np.float32), None
    wb = wa.copy()
    wb[:60] *= 0.1
    a, b = samples(x, wa, 2000), samples(x, wb, 2000)
    alike = np.minimum(wa, wb).sum() / np.maximum(wa, wb).sum()
    assert abs((a == b).mean() - alike) < 0.05


def test_shingle_counts():
    texts = [b"a b c d e f a b c d e", b"", b"one two", b" x\ty\nz  w v "]
    owner, _, count = shingles(texts)
    assert np.bincount(owner, count, 4).tolist() == [7, 0, 1, 1] and np.bincount(owner, minlength=4).tolist() == [6, 0, 1, 1]


def test_rising_runs():
    from itertools import combinations

    r = random.Random(4)
    for _ in range(100):
        v = [r.randint(0, 9) for _ in range(r.randint(0, 9))]
        run = [v[i] for i in rising(v)]
        assert all(x < y for x, y in zip(run, run[1:], strict=False))
        best = max((n for n in range(len(v) + 1) for c in combinations(v, n) if all(x < y for x, y in zip(c, c[1:], strict=False))), default=0)
        assert len(run) == best


def test_alignment_keeps_the_longest_rising_anchors():
    assert aligned([(5, 0), (1, 1), (2, 2), (3, 7)]) == [1, 2, 3]
    assert aligned([(0, 1), (1, 0)]) in ([0], [1])


def test_every_line_of_a_block_is_in_a_run():
    lines = lines_of("five words are in here\na\n\n b \nc\nd e\nf")
    assert [p for p, _, _ in lines] == [0, 1, 3, 4, 5, 6] and set().union(*runs_of(lines).values()) == {0, 1, 3, 4, 5, 6}
    assert runs_of(lines_of("one two\nthree four")) == {} and len(runs_of(lines_of("one two\nthree four five"))) == 1


def brute_lines(rows, rare_texts=RARE_TEXTS):
    """(doc_id, text that stays): all pairs of texts compared, earlier texts of other ids only."""
    lead = {}
    for d, t in sorted(rows):
        lead.setdefault(t, d)
    texts = sorted((d, t) for t, d in lead.items())
    split = {t: [(k, x) for k, x in enumerate(t.split("\n")) if x.strip(" \t\r\x0b\x0c")] for _, t in texts}
    n_words = lambda x: len(re.findall(r"[^\x20\x09-\x0D]+", x))
    key = lambda x: x.strip(" \t\r\x0b\x0c")
    have = Counter(k for t in split.values() for k in {key(x) for _, x in t})
    rare = {x for x, n in have.items() if 2 <= n <= rare_texts and n_words(x) >= 5}

    def runs(lines):
        for i in range(len(lines)):
            for j in range(i + 1, len(lines)):
                if sum(n_words(x) for _, x in lines[i : j + 1]) >= 5:
                    yield tuple(key(x) for _, x in lines[i : j + 1]), [k for k, _ in lines[i : j + 1]]
                    break
            for j in range(i - 1, -1, -1):
                if sum(n_words(x) for _, x in lines[j : i + 1]) >= 5:
                    yield tuple(key(x) for _, x in lines[j : i + 1]), [k for k, _ in lines[j : i + 1]]
                    break

    gone = {}
    for b, t in texts:
        out = gone.setdefault(t, set())
        before = [u for a, u in texts if a < b]
        earlier = {r for u in before for r, _ in runs(split[u])}
        out.update(k for r, ks in runs(split[t]) if r in earlier for k in ks)
        place = lambda u: {key(x): k for k, x in split[u] if sum(key(y) == key(x) for _, y in split[u]) == 1 and key(x) in rare}
        own = place(t)
        for u in before:
            other = place(u)
            out.update(aligned([(k, other[x]) for x, k in own.items() if x in other]))
    return sorted((d, ("" if split[t] else t) if lead[t] < d else "\n".join(x for k, x in enumerate(t.split("\n")) if k not in gone[t])) for d, t in rows)


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_lines_equal_brute_force(spark, seed):
    r = random.Random(seed)
    pool = [LINE.format(i) for i in range(30)] + [f"w{i} x" for i in range(6)] + ["", " ", "\u00a0", "a notice that every other text has"]
    rows = []
    for i in range(90):
        lines = [r.choice(pool) for _ in range(r.randint(0, 6))] + [f"own line of number {i} and {j} only" for j in range(r.randint(0, 3))]
        if rows and r.random() < 0.4:
            other = r.choice(rows)[1].split("\n")
            s = r.randrange(len(other))
            lines[r.randint(0, len(lines)) : 0] = other[s : s + r.randint(1, 5)]
        r.shuffle(lines) if r.random() < 0.3 else None
        rows.append((i * 2, r.choice(rows)[1] if rows and r.random() < 0.1 else "\n".join(lines)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for most in (3, RARE_TEXTS):
        assert sorted((x.doc_id, x.text) for x in drop_repeated_lines(df, most).collect()) == brute_lines(rows, most)


def test_lines_of_the_given_documents(docs):
    rows = [(r.doc_id, r.text or "") for r in docs.where("text is not null").collect()]
    assert sorted((x.doc_id, x.text) for x in drop_repeated_lines(docs.where("text is not null")).collect()) == brute_lines(rows)


def test_a_first_holder_with_the_line_twice_hides_nothing(spark):
    """Among few texts and among many: the table's size changes nothing."""
    line = LINE.format(1)
    for more in (5, 400):
        rows = [(1, line + "\nbetween\n" + line), (2, "second text\n" + line), (3, line + "\nthird text")] + [(10 + i, f"own text number {i} is like no other {i * 7}") for i in range(more)]
        got = {r.doc_id: r.n_removed for r in drop_repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect() if r.n_removed}
        assert got == {3: 1}


LINE = "line number {} of a longer text about nothing at all"


def test_lines_go_from_the_later_text(spark):
    a = [LINE.format(i) for i in range(6)]
    rows = [(1, "\n".join(a)), (2, "\n".join(["own start here it is", *a[2:5], "own end"])), (3, "\n".join(a)), (4, "nothing shared with any other text"), (5, "\n".join([a[0], "", "between", a[1]]))]
    got = {r.doc_id: (r.text, r.n_lines, r.n_removed) for r in drop_repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {1: (rows[0][1], 6, 0), 2: ("own start here it is\nown end", 5, 3), 3: ("", 6, 6), 4: (rows[3][1], 1, 0), 5: ("\nbetween", 3, 2)}


def test_common_lines_pair_nobody(spark):
    rows = [(i, f"the very same notice under every text\nown text number {i} is like no other {i * 7}") for i in range(300)]
    assert drop_repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).where("n_removed > 0").isEmpty()


def test_blocks_of_frequent_lines_go(spark):
    """A third of the rows are edited copies: every shared line is in a third of the texts."""
    block = [LINE.format(i) for i in range(6)]
    rows = [(i, "\n".join([f"edition {i} of this text came out on day {i}", *block])) for i in range(60)]
    rows += [(i, f"own text number {i} is like no other text {i * 7}") for i in range(60, 180)]
    got = {r.doc_id: r.n_removed for r in drop_repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {i: 6 if 0 < i < 60 else 0 for i in range(180)}


@pytest.mark.parametrize("first", [lambda x: x + x, lambda x: x[::-1]])
def test_later_holders_meet(spark, first):
    """The first holder has the lines twice or in another order; the later two share them as a block."""
    block = [LINE.format(i) for i in range(4)]
    rows = [(1, "\n".join(first(block))), (2, "\n".join(["the second text has this", *block])), (3, "\n".join(["the third text has that", *block]))]
    got = {r.doc_id: r.text for r in drop_repeated_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got[1] == rows[0][1] and got[3] == "the third text has that"


def test_lines_in_odd_tables(odd, none):
    out = drop_repeated_lines(odd)
    assert set(out.columns) == {*odd.columns, "n_lines"} and out.count() == odd.count()
    got = {r.doc_id: r for r in out.collect()}
    assert got[5].text == "" and got[5].n_removed == 1 and got[4].n_removed == 0 and got[2].text is None and got[2].n_lines == 0
    assert got[None].n_removed == 0 and got[8].text == ""
    assert drop_repeated_lines(none).count() == 0


def test_links_are_verified_once(spark):
    """A similarity that Spark works out for the filter and again for the column takes another Python worker for each."""
    row = (1, b"k", 1.0, [1], [1], b"", b"")
    texts = spark.createDataFrame([row], near_dups._CANDIDATE)
    plan = near_dups._verified(spark.createDataFrame([(1, 1)], "a long, b long"), texts, 0.8)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("ArrowEvalPython") == 1
