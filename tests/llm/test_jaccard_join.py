"""The Jaccard join against brute force."""

import random

import numpy as np
import pytest

from recurra.llm.jaccard_join import _band, jaccard_join, link_counts, windows


def brute(rows, size=5, percent=75):
    import re

    sets = []
    for _, text in rows:
        words = [re.sub("[A-Z]", lambda m: m[0].lower(), w) for w in re.split(r"[\x20\x09-\x0D]+", text or "") if w]
        sets.append({tuple(words[i : i + size]) for i in range(max(1, len(words) - size + 1))} if words else set())
    parent, links = list(range(len(rows))), [0] * len(rows)

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j]):
                links[i] += 1
                links[j] += 1
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    least = {}
    for i, (doc, _) in enumerate(rows):
        if doc is not None:
            least[find(i)] = min(least.get(find(i), doc), doc)
    return sorted(((doc, len(sets[i]), least.get(find(i)), links[i]) for i, (doc, _) in enumerate(rows)), key=str)


def corpus(seed, hot=0):
    r = random.Random(seed)
    words = [f"w{k}é" if k % 7 == 0 else f"W{k}" for k in range(300)]
    rows, texts = [], []
    shared = r.choices(words, k=40)
    for _ in range(60):
        text = r.choices(words, k=r.choice([1, 3, 4, 5, 6, 30, 80, 200]))
        if r.random() < 0.3:
            text = text + shared
        texts.append(text)
    for _ in range(120):
        text = list(r.choice(texts))
        for _ in range(r.randint(0, max(1, len(text) // 25))):
            text[r.randrange(len(text))] = r.choice(words)
        texts.append(text)
    base = r.choices(words, k=60)
    for _ in range(hot):
        text = list(base)
        for _ in range(r.randint(0, 2)):
            text[r.randrange(len(text))] = r.choice(words)
        texts.append(text)
    for i, text in enumerate(texts):
        rows.append((i * 3 + 1, r.choice([" ", "\t", "  ", "\n"]).join(text)))
    return rows + [(9001, None), (9002, ""), (9003, " \n\t "), (9004, None), (9005, "x"), (9006, "X"), (9007, rows[3][1])]


@pytest.mark.parametrize("seed,short,block,hot", [(1, 16, 4096, 40), (2, 2, 16, 60), (3, 3, 7, 0)])
def test_against_brute_force(spark, seed, short, block, hot):
    rows = corpus(seed, hot)
    random.Random(seed).shuffle(rows)
    got = jaccard_join(spark.createDataFrame(rows, "doc_id long, text string").repartition(5), short=short, block=block)
    assert sorted(map(tuple, got.collect()), key=str) == brute(rows)


def test_edges(spark):
    from pyspark.sql import functions as F

    none = spark.createDataFrame([], "doc_id long, text string")
    assert jaccard_join(none).collect() == []
    rows = spark.createDataFrame([(None, "a b c d e f"), (5, "a b c d e f"), (5, "A B C D E F"), (None, None)], "doc_id long, text string")
    rows = rows.withColumn("cid", F.lit("clash")).withColumn("n", F.lit(1))
    got = sorted((tuple(r) for r in jaccard_join(rows).collect()), key=str)
    assert got == sorted([(None, 2, 5, 2), (5, 2, 5, 2), (5, 2, 5, 2), (None, 0, None, 0)], key=str)
    long = spark.createDataFrame([(1, "q " * 300_000), (2, "z" * 500_000)], "doc_id long, text string")
    assert sorted(map(tuple, jaccard_join(long).collect())) == [(1, 1, 1, 0), (2, 1, 2, 0)]


@pytest.mark.parametrize("turn", [False, True])
def test_repeated_and_null_ids(spark, turn):
    """An id repeated with another text, or no id at all, loses no link, whatever the order of rows."""
    r = random.Random(9)
    rows = [(i % 7 if i % 3 else None, t) for i, (_, t) in enumerate(corpus(5, 20))]
    long = [f"v{k}" for k in range(100)]
    rows += [(1, " ".join(long)), (1, " ".join(r.sample(long, 100))), (2, " ".join(long[:99])), (None, " ".join(long[1:]))]
    rows = rows[::-1] if turn else rows
    got = jaccard_join(spark.createDataFrame(rows, "doc_id long, text string").repartition(3))
    assert sorted(map(tuple, got.collect()), key=str) == brute(rows)


def test_windows_skip_and_lose_nothing():
    """Every pair that may be linked is found, and most entries of a list are never looked at."""
    r = np.random.default_rng(4)
    n = r.integers(1, 400, 3000)
    pos = (r.random(3000) * (n - -(-75 * n // 100) + 1 + n // 20)).astype(np.int64)
    run = r.integers(0, 3, 3000)
    order = np.lexsort((pos, _band(n), run))
    run, n, pos = run[order], n[order], pos[order]
    left, right, seen = windows(run, n, pos, np.arange(3000), 75, 100)
    got = {(min(a, b), max(a, b)) for a, b in zip(left.tolist(), right.tolist(), strict=True)}
    x, y, p, q = n[:, None], n[None], pos[:, None], pos[None]
    need, small = -(-75 * (x + y) // 175), np.minimum(x, y)
    after = np.minimum(x - p, y - q)
    may = (run[:, None] == run[None]) & (np.minimum(p, q) + after >= need) & (after >= need - small // 20) & (100 * small >= 75 * np.maximum(x, y))
    want = {(int(a), int(b)) for a, b in zip(*np.nonzero(np.triu(may, 1)), strict=True)}
    assert got == want and len(left) == len(got)
    fitting = np.triu((run[:, None] == run[None]) & (100 * np.minimum(x, y) >= 75 * np.maximum(x, y)), 1).sum()
    assert seen < 0.75 * fitting and len(got) < 0.5 * fitting


def test_answers_derived_from_the_nearest_set():
    r = np.random.default_rng(5)
    bases = [r.choice(5000, 200, replace=False) for _ in range(3)]
    sets = []
    for k in range(120):
        own = bases[k % 3].copy()
        own[: k % 40] = r.choice(np.arange(5000, 9000), k % 40, replace=False)
        sets.append(np.unique(own).astype(np.uint64))
    weights = r.integers(1, 5, len(sets))
    links, root = link_counts(sets, weights, 75, 100)
    same = lambda a, b: 100 * len(np.intersect1d(a, b)) >= 75 * len(np.union1d(a, b))
    want = [sum(int(weights[j]) for j in range(len(sets)) if j != i and same(sets[i], sets[j])) for i in range(len(sets))]
    assert links.tolist() == want and len(set(root.tolist())) >= 3
