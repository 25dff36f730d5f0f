"""Quality classifier: histogram gradient-boosted trees over statistics of whole texts.

Statistics come from byte histograms and word hashes of each text, computed slice by slice. Trees of fixed depth are grown on a
bounded, hash-ordered sample of labelled rows on the driver, from histograms of binned statistics, and flattened
into arrays; scoring walks all rows of a slice through a tree one level at a time with numpy indexing.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from recurra.llm.common import slices, span_hashes, text_buffer, word_spans
from recurra.shipping import ship

FEATURES = ("bytes", "words", "word_bytes", "long_words", "lines", "line_bytes", "short_lines", "letters", "upper", "digits", "spaces", "beyond_ascii", "stops", "commas", "marks", "bars", "bangs", "entropy", "distinct_words", "top_word", "repeats", "distinct_lines", "marked_words", "caps_words")

_KINDS = {
    "letters": [*range(65, 91), *range(97, 123)],
    "upper": [*range(65, 91)],
    "digits": [*range(48, 58)],
    "spaces": [9, 11, 12, 13, 32],
    "beyond_ascii": [*range(128, 256)],
    "stops": [46, 63],
    "commas": [44, 59, 58],
    "marks": [35, 36, 37, 38, 42, 64, 94, 126, 43, 61, 60, 62, 92, 95],
    "bars": [124],
    "bangs": [33],
}
_BY_KIND = np.zeros((256, len(_KINDS)))
for _k, _codes in enumerate(_KINDS.values()):
    _BY_KIND[_codes, _k] = 1
_LETTER = np.zeros(256, bool)
_LETTER[[*range(65, 91), *range(97, 123), *range(128, 256), *range(48, 58)]] = True
_UPPER = np.zeros(256, bool)
_UPPER[65:91] = True


def _shares(hashes: np.ndarray) -> tuple[float, float, float]:
    """Distinct and most frequent values, and repeats of the one before, as shares of all."""
    n = len(hashes)
    own = np.sort(hashes)
    heads = np.flatnonzero(np.concatenate(([True], own[1:] != own[:-1])))
    return len(heads) / n, float(np.diff(np.concatenate((heads, [n]))).max()) / n, float((hashes[1:] == hashes[:-1]).sum()) / n


def statistics(data: np.ndarray, bounds: np.ndarray) -> np.ndarray:
    """One row of ``FEATURES`` for each text; zeros for an empty one."""
    rows = len(bounds) - 1
    out = np.zeros((rows, len(FEATURES)))
    starts, ends, counts = word_spans(data, bounds)
    hashes = span_hashes(data, starts, ends)
    stops = np.cumsum(counts)
    # Words whose last two bytes are no letters or digits, and those that begin with two capitals.
    wide = ends - starts > 1
    marked = np.zeros(len(starts), bool)
    marked[wide] = ~_LETTER[data[ends[wide] - 1]] & ~_LETTER[data[ends[wide] - 2]]
    caps = np.zeros(len(starts), bool)
    caps[wide] = _UPPER[data[starts[wide]]] & _UPPER[data[starts[wide] + 1]]
    breaks = np.flatnonzero(data == 10)
    for row in range(rows):
        a, b = int(bounds[row]), int(bounds[row + 1])
        if a == b:
            continue
        size, histogram = b - a, np.bincount(data[a:b], minlength=256)
        share = histogram / size
        own = breaks[np.searchsorted(breaks, a) : np.searchsorted(breaks, b)]
        lines = np.concatenate(([a], own + 1)), np.concatenate((own, [b]))
        length = lines[1] - lines[0]
        out[row, :7] = np.log1p(size), np.log1p(counts[row]), size / max(1, counts[row]), 0, np.log1p(len(length)), np.log1p(size / len(length)), (length < 30).mean()
        out[row, 7:17] = share @ _BY_KIND
        out[row, 17] = -(share[share > 0] * np.log2(share[share > 0])).sum()
        if counts[row]:
            w = slice(int(stops[row] - counts[row]), int(stops[row]))
            out[row, 3] = ((ends[w] - starts[w]) > 20).mean()
            out[row, 18:21] = _shares(hashes[w])
            out[row, 22:] = marked[w].mean(), caps[w].mean()
        out[row, 21] = len(set(map(bytes, np.split(data[a:b], own - a)))) / len(length) if len(length) > 1 else 1.0
    return out


@dataclass
class Trees:
    """Trees of one depth in arrays: ``feature`` and ``cut`` by (tree, inner node), ``value`` by (tree, leaf)."""

    feature: np.ndarray
    cut: np.ndarray
    value: np.ndarray
    base: float

    def margin(self, x: np.ndarray) -> np.ndarray:
        rows, out = np.arange(len(x)), np.full(len(x), self.base)
        inner = self.feature.shape[1]
        for feature, cut, value in zip(self.feature, self.cut, self.value, strict=True):
            node = np.zeros(len(x), np.int64)
            while inner and node[:1].size and node[0] < inner:
                node = 2 * node + 1 + (x[rows, feature[node]] > cut[node])
            out += value[node - inner]
        return out

    def score(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.margin(x), -40, 40)))


def fit(x: np.ndarray, y: np.ndarray, *, trees: int = 80, depth: int = 4, rate: float = 0.15, bins: int = 64, ridge: float = 1.0, least: float = 2.0, weight: np.ndarray | None = None) -> Trees:
    """Boost ``trees`` trees on the logistic loss. A node without a gainful split sends all rows to its left."""
    inner = 2**depth - 1
    if not len(y):
        return Trees(np.zeros((0, inner), np.int64), np.zeros((0, inner)), np.zeros((0, inner + 1)), 0.0)
    weight = np.ones(len(y)) if weight is None else weight
    mean = min(1 - 1e-3, max(1e-3, float((weight * y).sum() / weight.sum())))
    base, width = float(np.log(mean / (1 - mean))), x.shape[1]
    edges = [np.unique(np.quantile(x[:, f], np.linspace(0, 1, bins + 1)[1:-1])) for f in range(width)]
    binned = np.stack([np.searchsorted(edges[f], x[:, f], "left") for f in range(width)], 1)
    flat = binned + np.arange(width) * bins
    feature, cut, value = np.zeros((trees, inner), np.int64), np.full((trees, inner), np.inf), np.zeros((trees, inner + 1))
    margin = np.full(len(y), base)
    for t in range(trees):
        p = 1 / (1 + np.exp(-margin))
        g, h = weight * (y - p), weight * p * (1 - p)
        node = np.zeros(len(y), np.int64)
        for level in range(depth):
            first, wide = 2**level - 1, 2**level
            key = ((node - first)[:, None] * (width * bins) + flat).ravel()
            shape = (wide, width, bins)
            sums = [np.cumsum(np.bincount(key, np.repeat(v, width), wide * width * bins).reshape(shape), axis=2) for v in (g, h)]
            (gl, hl), (ga, ha) = sums, (s[:, :, -1:] for s in sums)
            gain = gl**2 / (hl + ridge) + (ga - gl) ** 2 / (ha - hl + ridge) - ga**2 / (ha + ridge)
            gain[(hl < least) | (ha - hl < least)] = 0
            best = gain.reshape(wide, -1).argmax(axis=1)
            for k in range(wide):
                f, b = divmod(int(best[k]), bins)
                if gain[k, f, b] > 1e-9 and b < len(edges[f]):
                    feature[t, first + k], cut[t, first + k] = f, edges[f][b]
            node = 2 * node + 1 + (x[np.arange(len(y)), feature[t, node]] > cut[t, node])
        leaf = node - inner
        value[t] = rate * np.bincount(leaf, g, inner + 1) / (np.bincount(leaf, h, inner + 1) + ridge)
        margin += value[t, leaf]
    return Trees(feature, cut, value, base)


def held_out(doc_id: Column) -> Column:
    """Rows that no label is learned from: crc32 of the id's text is a multiple of 5."""
    return F.crc32(doc_id.cast("string")) % 5 == 0


def _measured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in slices(batches):
        x = statistics(*text_buffer(batch.column(batch.schema.get_field_index("text"))))
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([v.tobytes() for v in x], pa.binary())], ["doc_id", "quality", "x"])


def train(docs: DataFrame, labels: DataFrame, *, sample: int = 20_000, **how) -> Trees:
    """Fit on at most ``sample`` labelled documents that are not held out (those of least id hash; the only bound).

    Rows of one id and several labels count once, by their mean; null labels and ids are left out. Of documents that repeat an
    id the one whose text has the least hash counts, so ``sample`` also bounds the rows that the driver gets. Null text is empty.
    """
    ship(docs.sparkSession)
    clean = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("quality").cast("int").alias("quality")).where("doc_id IS NOT NULL AND quality IS NOT NULL")
    used = clean.where(~held_out(F.col("doc_id"))).groupBy("doc_id").agg((F.avg("quality") >= 0.5).cast("int").alias("quality"))
    used = used.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(F.broadcast(used), "doc_id")
    rows = rows.groupBy("doc_id", "quality").agg(F.min(F.struct(F.xxhash64("text"), "text")).alias("x")).select("doc_id", "quality", "x.text")
    table = rows.mapInArrow(_measured, "doc_id long, quality int, x binary").toArrow()
    ids, y = table.column("doc_id").to_numpy(), table.column("quality").to_numpy().astype(float)
    x = np.frombuffer(b"".join(table.column("x").to_pylist()), np.float64).reshape(len(ids), len(FEATURES))
    order = np.lexsort((*x.T, ids))
    return fit(x[order], y[order], **how)


def score(docs: DataFrame, model: Trees, limit: float = 0.3) -> DataFrame:
    """``doc_id, held_out, score, predicted`` of each row; null text is empty. Narrow: no shuffle."""
    ship(docs.sparkSession)
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sent.value.score(statistics(*text_buffer(batch.column(1)))))], ["doc_id", "score"])

    scored = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, score double")
    return scored.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= limit).cast("int").alias("predicted"))


def accepted(docs: DataFrame, model: Trees, limit: float = 0.3) -> DataFrame:
    """The rows of ``docs``, all columns, whose score is at least ``limit``."""
    ship(docs.sparkSession)
    sent, schema = docs.sparkSession.sparkContext.broadcast(model), docs.schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            good = sent.value.score(statistics(*text_buffer(batch.column(batch.schema.get_field_index("text"))))) >= limit
            yield batch.take(pa.array(np.flatnonzero(good)))

    return docs.mapInArrow(run, schema)
