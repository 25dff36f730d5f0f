"""Line templates and decontamination against plain versions."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from recurra.llm import decontaminate as d
from recurra.llm import line_templates as lt

WORDS = ["élan", "çava", "über", *(f"{a}{b}{c}" for a in "bcdfgklm" for b in "aeiou" for c in "nrst")]


def line(r, n):
    return " ".join(r.choice(WORDS) for _ in range(n))


def corpus(seed=3):
    r = random.Random(seed)
    boiler, passage = "all rights reserved by the makers of this page", line(r, 60)
    docs = []
    for i in range(60):
        lines = [line(r, r.randint(6, 30)) for _ in range(r.randint(3, 8))]
        if i % 3 == 0:
            lines.insert(r.randrange(len(lines)), boiler)
        if i % 4 == 0:
            lines.append(passage)
        if i % 5 == 0:
            lines.insert(0, f"page {r.randint(1, 999)} printed at {r.randint(10, 23)}:00 by the night shift crew")
        if i % 6 == 0:
            lines.append(f"this copy was licensed to {r.choice(WORDS)} {r.choice(WORDS)} under terms that nobody has ever read in full")
        docs.append((i, "\n".join(lines)))
    base = docs[1][1]
    for i in range(100, 140):  # copies and near copies keep their own lines
        words = base.split(" ")
        if i > 120:
            words[r.randrange(len(words))] = "edited"
        docs.append((i, " ".join(words)))
    return docs, boiler, passage


def test_recurring_templates_go(spark):
    docs, boiler, passage = corpus()
    extra = [(200, None), (201, ""), (202, "\n\n"), (203, "yes"), (204, boiler), (200, None)]
    df = spark.createDataFrame([(*x, "k", "clash") for x in docs + extra], "doc_id long, text string, lang string, template string")
    got = {r.doc_id: r for r in lt.drop_lines(df, keep=("lang",)).collect()}
    assert len(got) == len(docs) + 5 and got[200].text is None and got[201].text == "" and got[203].text == "yes" and got[204].text == ""
    for i, text in docs:
        lines = text.split("\n")
        keep = [x for x in lines if x not in (boiler, passage) and not x.startswith("page ") and not x.startswith("this copy was")]
        assert got[i].text == "\n".join(keep), i
        assert (got[i].n_lines, got[i].n_dropped, got[i].lang) == (len(lines), len(lines) - len(keep), "k")
    assert lt.drop_lines(df.limit(0)).collect() == []


@pytest.mark.parametrize("edits", [0, 1])
def test_a_large_copy_group_counts_once(spark, edits):
    r = random.Random(17)
    licence = "this text may be used under the terms of the common licence"
    own = [line(r, 20) for _ in range(5)]
    docs = []
    for i in range(300):  # copies, exact or near, of one text that holds the line
        lines = [x.split() for x in own]
        for _ in range(edits):
            lines[r.randrange(5)][r.randrange(20)] = f"edit{r.choice(WORDS)}"
        docs.append((i, "\n".join([licence, *(" ".join(x) for x in lines)])))
    docs += [(i, "\n".join([line(r, 20), licence, line(r, 20)])) for i in range(300, 400)]
    docs += [(i, "\n".join([own[0], line(r, 30)])) for i in range(400, 403)]  # too few besides the copies
    got = {x.doc_id: x.text for x in lt.drop_lines(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
    assert got == {i: "\n".join(x for x in text.split("\n") if x != licence) for i, text in docs}


def plain_templates(texts, documents=5, share=0.5, constants=5, lead=3, least=4):
    """Lines, by their masked tokens, that some template of enough documents holds: the tree in plain Python."""
    import collections

    held = collections.defaultdict(set)  # distinct masked line: documents
    for i, text in enumerate(texts):
        for row in text.split("\n"):
            tokens = tuple(None if any("0" <= c <= "9" for c in w) else w for w in row.split())
            if len(tokens) >= least:
                held[tokens].add(i)
    leaves = collections.defaultdict(set)
    paths = lambda t: [(len(t), k, tuple(None if j == k - 1 else x for j, x in enumerate(t[:lead]))) for k in range(lead + 1)]
    for t, docs in held.items():
        for leaf in paths(t):
            leaves[leaf] |= docs
    used = {}
    for t in held:
        own, *open_ = paths(t)
        met = len(leaves[own]) if len(leaves[own]) >= documents else 0
        used[t] = ([own] if met else []) + [x for x in open_ if len(leaves[x]) >= documents and len(leaves[x]) > met]
    count = collections.Counter()
    for t, docs in held.items():
        if len(t) > constants:
            for leaf in used[t]:
                for at, w in enumerate(t):
                    count[leaf, at, w] += len(docs)
    support, of = collections.Counter(), collections.defaultdict(set)
    for t, docs in held.items():
        found = {("line", t)} if paths(t)[0] in used[t] else set()
        for leaf in used[t] if len(t) > constants else ():
            order = sorted((at for at, w in enumerate(t) if w is not None and count[leaf, at, w] >= documents), key=lambda at: (count[leaf, at, t[at]], at))
            while len(order) >= max(constants, share * len(t)):
                found.add((leaf, tuple((at, t[at]) for at in sorted(order))))
                order = order[1:]
        for x in found:
            support[x] += len(docs)
            of[t].add(x)
    return {t for t in held if any(support[x] >= documents for x in of[t])}


def test_templates_as_the_plain_tree(spark):
    r = random.Random(31)
    fields = [w.strip() for w in line(r, 9).split()]
    texts = []
    for i in range(150):
        rows = [line(r, r.randint(3, 12)) for _ in range(3)]
        pick = lambda n=9: r.choice(fields[:n])
        rows += [f"invoice for the item {pick()} sent by carrier {pick()} from depot {pick()}"] * (i % 4 == 0)
        rows += [f"terms apply for user {pick()} today"] * (i % 5 == 0)
        rows += [f"{pick()} has left the room at {i} o'clock sharp"] * (i % 6 == 0)
        rows += [f"the {pick(2)} of {pick(3)} has gone to {pick(2)} again and again"] * (i % 7 == 0)
        rows += [f"a rare one {pick()} of its own kind"] * (i % 60 == 0)
        rows += ["the very same line for all"] * (i % 8 == 0)
        r.shuffle(rows)
        texts.append("\n".join(rows))
    rows = spark.createDataFrame(list(enumerate(texts)), "doc long, text string")
    lines = rows.mapInArrow(lt._lines(3, 4), lt._LINES).cache()
    found = {x.key for x in lt.templates(lines, documents=5, share=0.5, constants=5).collect()}
    got = {(x.doc, x.line) for x in lines.collect() if x.key in found}
    want = plain_templates(texts)
    masked = lambda row: tuple(None if any("0" <= c <= "9" for c in w) else w for w in row.split())
    assert got == {(i, k) for i, text in enumerate(texts) for k, row in enumerate(text.split("\n")) if masked(row) in want}
    dropped = {x.doc_id: x for x in lt.drop_lines(rows.withColumnRenamed("doc", "doc_id")).collect()}
    starts = ("invoice for", "terms apply", "the very")
    for i, text in enumerate(texts):
        left = dropped[i].text.split("\n")
        assert not [x for x in left if x.startswith(starts) or "has left the room" in x or "has gone to" in x], left
        assert [x for x in text.split("\n") if x.startswith("a rare one")] == [x for x in left if x.startswith("a rare one")]


def test_records_of_one_line(spark):
    r = random.Random(23)
    docs = [(i, f"job {r.randint(1, 999)} for {r.choice(WORDS)} ended {i} with code {r.randint(1, 9)} on host {r.randint(1, 99)}") for i in range(40)]
    copies, words = [], line(r, 60).split()
    for i in range(100, 140):  # near copies of one line: no records
        at = r.randrange(60)
        copies.append((i, " ".join([*words[:at], "edited", *words[at + 1 :]])))
    got = {x.doc_id: x.text for x in lt.drop_lines(spark.createDataFrame(docs + copies, "doc_id long, text string")).collect()}
    assert got == {i: "" for i, _ in docs} | dict(copies)


def test_long_text(spark):
    df = spark.createDataFrame([(1, "a b c d e f\n" * 50_000), (2, "x" * 300_000)], "doc_id long, text string")
    assert {r.doc_id: r.n_dropped for r in lt.drop_lines(df).collect()} == {1: 0, 2: 0}


def brute_scores(items, passage):
    import math

    docs = [t.lower().split() for _, t in items]
    usual = sum(map(len, docs)) / len(docs)
    df = {}
    for w in docs:
        for t in set(w):
            df[t] = df.get(t, 0) + 1

    def weight(w, t):
        idf = math.log(1 + (len(docs) - df[t] + 0.5) / (df[t] + 0.5))
        return idf * w.count(t) * 2.2 / (w.count(t) + 1.2 * (0.25 + 0.75 * len(w) / usual))

    asked = set(passage.lower().split())
    return {k: sum(weight(w, t) for t in set(w) & asked) / sum(weight(w, t) for t in set(w)) for k, w in enumerate(docs)}


@pytest.mark.parametrize("block", [1, 3, 16])
def test_block_max_wand_finds_all(block):
    r = random.Random(block)
    items = [(i, line(r, r.randint(4, 40))) for i in range(70)]
    index = d.Index(items, block=block)
    for least in (0.15, 0.3, 0.6):
        for _ in range(25):
            passage = line(r, r.randint(1, 60)) + " " + " ".join(r.choice(items)[1].split()[: r.randint(1, 30)])
            want = {k for k, s in brute_scores(items, passage).items() if s >= least}
            words = d._hashes(passage)
            terms = index.lookup(words)
            assert {k for k, _ in index.walk(np.unique(terms[terms >= 0]), least)} == want
            found = list(d.passages(index, terms, np.array([0]), np.array([0]), np.array([len(words)]), least))
            assert {k for _, hits in found for k, _ in hits} == want


def test_windows_cover():
    for n in range(60):
        row, first, last = d.windows(np.array([0, n, 3]), 10)
        own = [(a, b) for k, a, b in zip(row, first, last, strict=True) if k == 1]
        assert all(any(a <= i and min(i + 5, n) <= b for a, b in own) for i in range(n))


def test_leaks(spark):
    r = random.Random(9)
    items = [(i, f"{line(r, 20)}. {line(r, r.choice([2, 8]))}.") for i in range(40)] + [(40, "two words"), (41, None), (42, ""), (43, " ")]
    docs = []
    for i in range(80):
        text = line(r, r.choice([5, 60, 400]))
        if i % 4 == 0:
            words = text.split()
            at = r.randrange(len(words))
            text = " ".join(words[:at] + ["***" + items[i // 4][1].upper().replace(" ", "\n") + "$$$"] + words[at:])
        if i % 4 == 1:
            text += " " + items[i // 4][1].split(".")[0]  # the question without its answer
        docs.append((i, text))
    docs += [(500, None), (501, ""), (502, items[39][1]), (None, items[38][1]), (503, "z " * 100_000 + items[37][1])]
    df = spark.createDataFrame(docs, "doc_id long, text string").withColumn("item_id", F.lit("x")).withColumn("score", F.lit(1))
    tests = spark.createDataFrame(items, "item_id long, text string")
    want = {(i, i // 4) for i in range(0, 80, 4)} | {(502, 39), (None, 38), (503, 37)}
    got = d.leaks(df, tests).collect()
    assert {(x.doc_id, x.item_id) for x in got} == want and len(got) == len(want)
    assert {(x.doc_id, x.item_id) for x in d.leaks(df, tests, shard=400).collect()} >= {w for w in want if w[0] != None}
    assert d.leaks(df, tests.limit(0)).collect() == [] and d.leaks(df.limit(0), tests).collect() == []


def test_shards_of_the_index_change_nothing(spark):
    r = random.Random(23)
    items = [(i, f"{line(r, r.choice([8, 20, 60]))}. {line(r, 6)}.") for i in range(30)]
    docs = []
    for i in range(120):  # parts of items, so that scores lie on both sides of the threshold
        words = items[i % 30][1].split()
        keep = r.sample(range(len(words)), len(words) * r.choice([4, 5, 6, 9]) // 10)
        docs.append((i, " ".join([line(r, 30), *(words[k] for k in sorted(keep)), line(r, 30)])))
    df, tests = spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")
    one, many = (sorted(map(tuple, d.leaks(df, tests, score=0.7, overlap=0.0, shard=n).collect())) for n in (1 << 20, 900))
    assert one == many and len(one) > 10
    assert d.without_leaks(df, tests, score=0.7, overlap=0.0, shard=900).count() == 120 - len({x[0] for x in one})


def test_answers_with_an_edited_word(spark):
    r = random.Random(12)
    items = [(i, f"{line(r, 180)}. {line(r, 20)}.") for i in range(12)]
    docs = []
    for i, (_, text) in enumerate(items):
        words = text.split()
        at = len(words) - 10
        docs.append((i, " ".join([*words[:at], "edited", *words[at + 1 :]] if i % 3 == 0 else [*words[:at], *words[at + 1 :]] if i % 3 == 1 else [*words[:-20], *line(r, 20).split()])))
    docs += [docs[0], (None, docs[1][1])]
    got = d.leaks(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame(items, "item_id long, text string")).collect()
    want = [(i, i) for i in range(12) if i % 3 < 2] + [(0, 0), (None, 1)]
    assert sorted(((x.doc_id, x.item_id) for x in got), key=str) == sorted(want, key=str)


def test_aligned():
    a = lambda x, y: d.aligned(np.array(x, np.uint64), np.array(y, np.uint64))
    assert a([9, 1, 2, 3, 4, 9], [1, 2, 3, 4]) == 1 and a([1, 2, 9, 4], [1, 2, 3, 4]) == 0.75 and a([1, 2, 4], [1, 2, 3, 4]) == 0.75
    assert a([1, 2, 9, 3, 4], [1, 2, 3, 4]) == 1 and a([], [1]) == 0 and a([1], []) == 1 and a([4, 3, 2, 1], [1, 2, 3, 4]) <= 0.5


def test_tables_of_leaves_do_not_depend_on_batches():
    import pyarrow as pa

    r = random.Random(31)
    rows = sorted((r.choice([-5, 3, 7, 11]), r.randrange(2), k) for k in range(60))
    tokens = [np.array([r.randrange(6) for _ in range(r.randint(1, 9))], np.uint16).tobytes() for _ in rows]
    batch = pa.RecordBatch.from_arrays([pa.array([x[0] for x in rows]), pa.array([x[1] for x in rows], pa.int32()), pa.array([2] * 60, pa.int32()), pa.array([x[2] for x in rows]), pa.array([x[2] % 3 + 1 for x in rows]), pa.array(tokens, pa.binary())], ["leaf", "part", "parts", "key", "n", "tokens"])
    want: dict = {}
    for (leaf, part, k), t in zip(rows, tokens, strict=True):
        own = want.setdefault((leaf, part), {})
        for at, code in enumerate(np.frombuffer(t, np.uint16).tolist()):
            own[at << 16 | code] = own.get(at << 16 | code, 0) + k % 3 + 1
    plain = [(leaf, sorted(own.items())) for (leaf, _), own in sorted(want.items())]
    for size in (1, 7, 60):
        parts = [batch.slice(k, size) for k in range(0, 60, size)]
        made = pa.Table.from_batches(list(lt._count(iter(parts)))).to_pylist()
        numbers = lambda x, kind: np.frombuffer(x, kind).tolist()
        assert [(m["leaf"], list(zip(numbers(m["places"], np.uint64), numbers(m["held"], np.int64), strict=True))) for m in made] == plain
        tables = pa.Table.from_pylist(made).select(["leaf", "parts", "places", "held"]).to_batches()
        added = pa.Table.from_batches(list(lt._add(5)(iter([t.slice(k, size) for t in tables for k in range(0, t.num_rows, size)])))).to_pylist()
        assert [m["leaf"] for m in added] == sorted({x[0] for x in rows})
        for m in added:
            both = {}
            for leaf, own in plain:
                for place, n in own if leaf == m["leaf"] else []:
                    both[place] = both.get(place, 0) + n
            assert dict(zip(numbers(m["places"], np.uint64), numbers(m["held"], np.int64), strict=True)) == {p: n for p, n in both.items() if n >= 5 and p & 0xFFFF}


def test_no_tables_are_left_behind(spark):
    from pathlib import Path

    from recurra.llm.common import ensure_checkpoint_dir

    ensure_checkpoint_dir(spark)
    home = Path(spark.sparkContext.getCheckpointDir().removeprefix("file:"))
    before = set(home.glob("table-*"))
    docs, _, _ = corpus()
    assert lt.drop_lines(spark.createDataFrame(docs, "doc_id long, text string")).count() == len(docs)
    assert set(home.glob("table-*")) == before
