"""The classifier: statistics, growth and held-out accuracy."""

import zlib

import numpy as np
from pyspark.sql import functions as F

from recurra.llm import quality_trees as q
from recurra.llm.common import table

SF = "/root/testdata/sf0.01"


def area(y, s):
    order = np.argsort(s, kind="stable")
    ranks = np.empty(len(s))
    ranks[order] = np.arange(1, len(s) + 1)
    for v in np.unique(s):
        ranks[s == v] = ranks[s == v].mean()
    p = y.sum()
    return (ranks[y == 1].sum() - p * (p + 1) / 2) / (p * (len(y) - p))


def test_trees_learn_and_walk():
    r = np.random.default_rng(1)
    x = r.normal(size=(4000, 5))
    y = ((x[:, 0] > 0) ^ (x[:, 1] > 0.5)).astype(float)
    model = q.fit(x[:3000], y[:3000], trees=40)
    assert ((model.score(x[3000:]) > 0.5) == y[3000:]).mean() > 0.97
    # One row at a time, node by node, gives what the vectorised walk gives.
    for row in x[:20]:
        margin = model.base
        for f, c, v in zip(model.feature, model.cut, model.value, strict=True):
            node = 0
            while node < len(f):
                node = 2 * node + 1 + int(row[f[node]] > c[node])
            margin += v[node - len(f)]
        assert np.isclose(model.margin(row[None])[0], margin)
    assert q.fit(x[:0], y[:0]).score(x[:2]).tolist() == [0.5, 0.5]
    assert len(q.fit(x, np.ones(len(x))).score(x[:0])) == 0


def test_held_out_accuracy(spark):
    docs, labels = table(spark, SF, "documents"), table(spark, SF, "labels")
    got = {r.doc_id: r for r in q.score(docs, q.train(docs, labels)).collect()}
    assert len(got) == docs.count()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.3) for r in got.values())
    rows = [(r.quality, got[r.doc_id].score) for r in labels.collect() if got[r.doc_id].held_out]
    y, s = (np.array(v, float) for v in zip(*rows, strict=True))
    assert area(y, s) > 0.95


def test_edges(spark):
    rows = [(1, None, "a"), (2, "", "b"), (None, "x y z", "c"), (4, "é" * 200_000, "d"), (4, " \n ", "e")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, score string").withColumn("quality", F.lit("clash"))
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    model = q.train(docs, none)
    assert sorted((str(r.doc_id), r.score) for r in q.score(docs, model).collect()) == sorted((str(r[0]), 0.5) for r in rows)
    some = spark.createDataFrame([(1, 1, 0), (2, None, 0), (None, 1, 0), (4, 0, 0), (4, 1, 1)], "doc_id long, quality int, toxic int")
    assert q.score(docs, q.train(docs, some)).count() == len(rows)
    assert q.score(docs.limit(0), model).collect() == [] and q.accepted(docs, model).columns == docs.columns


def plain_statistics(text):
    """The statistics of one text without vectors."""
    import collections
    import math
    import re

    raw = text.encode()
    if not raw:
        return [0.0] * len(q.FEATURES)
    words = [w for w in re.split(rb"[\x20\x09-\x0D]+", raw) if w]
    fold = [bytes(b + 32 if 65 <= b <= 90 else b for b in w) for w in words]
    lines, share = raw.split(b"\n"), {b: c / len(raw) for b, c in collections.Counter(raw).items()}
    alike = lambda b: 48 <= b <= 57 or 65 <= b <= 90 or 97 <= b <= 122 or b >= 128
    upper = lambda b: 65 <= b <= 90
    mean = lambda values: sum(values) / len(values) if values else 0.0
    out = [math.log1p(len(raw)), math.log1p(len(words)), len(raw) / max(1, len(words)), mean([len(w) > 20 for w in words]), math.log1p(len(lines)), math.log1p(len(raw) / len(lines)), mean([len(x) < 30 for x in lines])]
    out += [sum(share.get(b, 0.0) for b in codes) for codes in q._KINDS.values()]
    out.append(-sum(v * math.log2(v) for v in share.values()))
    out += [len(set(fold)) / len(fold), max(collections.Counter(fold).values()) / len(fold), sum(a == b for a, b in zip(fold, fold[1:])) / len(fold)] if fold else [0.0] * 3
    out.append(len(set(b"\n".join([b"", x]) if k else x for k, x in enumerate(lines))) / len(lines) if len(lines) > 1 else 1.0)
    out += [mean([len(w) > 1 and not alike(w[-1]) and not alike(w[-2]) for w in words]), mean([len(w) > 1 and upper(w[0]) and upper(w[1]) for w in words])]
    return out


def test_statistics_as_plain():
    import pyarrow as pa

    from recurra.llm.common import text_buffer

    texts = ["", "a", " ", "Hello, World!! 12 | x\n\nHello, HELLO hello", "é ß 漢字 " * 7, "the the The\nx\nx\n", "a" * 50 + " b*& c% $$", "\n"]
    got = q.statistics(*text_buffer(pa.array(texts)))
    for row, text in zip(got, texts, strict=True):
        assert np.allclose(row, plain_statistics(text)), (text, dict(zip(q.FEATURES, zip(row, plain_statistics(text), strict=True), strict=True)))


def plain_split(x, y, bins=64, ridge=1.0, least=2.0):
    """The best first split of a logistic boost, by trying every cut of every column."""
    p = min(1 - 1e-3, max(1e-3, y.mean()))
    g, h, best = y - p, np.full(len(y), p * (1 - p)), (1e-9, None, None)
    for f in range(x.shape[1]):
        for cut in np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1])):
            low = x[:, f] <= cut
            if h[low].sum() < least or h[~low].sum() < least:
                continue
            gain = g[low].sum() ** 2 / (h[low].sum() + ridge) + g[~low].sum() ** 2 / (h[~low].sum() + ridge) - g.sum() ** 2 / (h.sum() + ridge)
            if gain > best[0] + 1e-12:
                best = (gain, f, cut)
    return best[1:]


def test_first_split_as_plain():
    r = np.random.default_rng(3)
    for _ in range(5):
        x = np.round(r.normal(size=(300, 4)), 1)
        y = (x[:, r.integers(4)] + r.normal(size=300) > 0.3).astype(float)
        model = q.fit(x, y, trees=1, depth=1)
        assert (model.feature[0, 0], model.cut[0, 0]) == plain_split(x, y)


def test_sample_bounds_rows(spark):
    """One labelled id on very many rows gives one row to the driver: the text of least hash."""
    docs = spark.createDataFrame([(1, f"text {i % 7}") for i in range(500)] + [(2, "other words")], "doc_id long, text string")
    labels = spark.createDataFrame([(1, 1), (2, 0)], "doc_id long, quality int")
    seen = []
    real = q.fit
    try:
        q.fit = lambda x, y, **how: seen.append(len(y)) or real(x, y, **how)
        q.train(docs, labels)
    finally:
        q.fit = real
    assert seen[0] <= 2
