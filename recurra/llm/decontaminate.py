"""Benchmark decontamination: BM25 over an inverted index of test items, searched by every passage with block-max WAND.

Weights are divided by each item's own score, so a score is the share of the item that a passage holds, and all items above
one threshold are wanted. Passages are windows of twice the longest item, half overlapping, so any copy of an item lies
whole in one. A slice's windows are first bounded together: by the terms' largest weights, then by their largest weights
in each block of items. The few that are left walk the posting lists one by one: a pivot is the first item that
the list maxima can lift over the threshold; where the block maxima at the pivot cannot, the walk skips to the end of the
nearest block. Hits are verified by the shares of the question's and the answer's five-word shingles that the passage holds.
Answers are short, and one edited word can void most shingles of a short text, so an answer also counts by the share of its
words that stand in the passage in its order, with at most one word more or less between.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_left
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.llm.common import MARKS, shingles, slices, span_hashes, text_buffer, word_spans
from recurra.shipping import ship

_K1, _B = 1.2, 0.75  # the usual constants of BM25


def split_item(text: str) -> tuple[str, str]:
    """Question and answer: the last sentence or line is the answer, where something stands before it."""
    parts = re.findall(r"\S.*?(?:[.?!](?=\s)|\n|$)", text.strip(), re.S)
    return ("".join(p + " " for p in parts[:-1]), parts[-1]) if len(parts) > 1 else (text, "")


def _hashes(text: str) -> np.ndarray:
    data = np.frombuffer(pc.utf8_lower(pa.scalar(text)).as_py().encode(), np.uint8)
    starts, ends, _ = word_spans(data, np.array([0, len(data)]), MARKS)
    return span_hashes(data, starts, ends)


def _shingle_set(text: str) -> np.ndarray:
    words = _hashes(text)
    return np.unique(shingles(words, np.array([len(words)]))[0])


@dataclass
class Whole:
    """What weights and windows need of all items together, so that they are the same however the items are dealt to shards."""

    items: int
    words: int
    longest: int
    terms: np.ndarray
    held: np.ndarray  # items that hold each term

    @staticmethod
    def of(texts: Iterable[list[np.ndarray]]) -> Whole:
        """From the word hashes of the items, list by list."""
        out = Whole(0, 0, 0, np.zeros(0, np.uint64), np.zeros(0, np.int64))
        for words in texts:
            own = [np.unique(w) for w in words]
            terms, which = np.unique(np.concatenate([out.terms, *own]), return_inverse=True)
            weight = np.concatenate([out.held, np.ones(sum(map(len, own)), np.int64)])
            size = [len(w) for w in words]
            out = Whole(out.items + len(words), out.words + sum(size), max([out.longest, *size]), terms, np.bincount(which.ravel(), weight, len(terms)).astype(np.int64))
        return out


class Index:
    """Posting lists in item order, cut into blocks with their largest weights. ``whole`` tells of the other shards' items, too."""

    def __init__(self, items: list[tuple[int, str]], block: int = 4, whole: Whole | None = None):
        self.ids = [i for i, _ in items]
        words = [_hashes(t) for _, t in items]
        self.parts = [tuple(_shingle_set(p) for p in split_item(t)) for _, t in items]
        self.answers = [_hashes(split_item(t)[1]) for _, t in items]
        whole = whole or Whole.of([words])
        self.longest = whole.longest
        length = np.array([len(w) for w in words], float)
        usual = max(1.0, whole.words / max(1, whole.items))
        rows = [np.unique(w, return_counts=True) for w in words]
        term = np.concatenate([r[0] for r in rows] or [np.zeros(0, np.uint64)])
        item = np.repeat(np.arange(len(rows)), [len(r[0]) for r in rows])
        often = np.concatenate([r[1] for r in rows] or [np.zeros(0)]).astype(float)
        self.terms, which, df = np.unique(term, return_inverse=True, return_counts=True)
        held = whole.held[np.searchsorted(whole.terms, self.terms)]
        idf = np.log(1 + (whole.items - held + 0.5) / (held + 0.5))
        weight = idf[which] * often * (_K1 + 1) / (often + _K1 * (1 - _B + _B * length[item] / usual))
        weight /= np.bincount(item, weight, len(rows))[item] if len(item) else 1.0
        order = np.lexsort((item, which))
        self.item, self.weight = item[order], weight[order]
        self.start = np.concatenate(([0], np.cumsum(df)))
        self.top = np.maximum.reduceat(self.weight, self.start[:-1]) if len(df) else np.zeros(0)
        # Blocks are ranges of ``block`` items: each (term, block) pair that occurs, its postings and its largest weight.
        self.block, self.blocks = block, -(-len(rows) // block)
        own = self.item // block
        new = np.flatnonzero(np.concatenate(([True], (own[1:] != own[:-1]) | (which[order][1:] != which[order][:-1])))) if len(own) else np.zeros(0, int)
        self.block_of, self.block_top = own[new], np.maximum.reduceat(self.weight, new) if len(new) else np.zeros(0)
        self.block_start = np.searchsorted(new, self.start)
        self.table = np.zeros(1 << 18, bool)
        self.table[(self.terms & np.uint64(len(self.table) - 1)).astype(np.int64)] = True

    def lookup(self, words: np.ndarray) -> np.ndarray:
        """Term number of each word, -1 for words of no item."""
        out = np.full(len(words), -1)
        may = np.flatnonzero(self.table[(words & np.uint64(len(self.table) - 1)).astype(np.int64)])
        at = np.minimum(np.searchsorted(self.terms, words[may]), max(0, len(self.terms) - 1))
        hit = self.terms[at] == words[may] if len(self.terms) else np.zeros(len(may), bool)
        out[may[hit]] = at[hit]
        return out

    def walk(self, terms: np.ndarray, least: float) -> list[tuple[int, float]]:
        """All items of at least this score for a set of terms, by block-max WAND."""
        lists = []
        for t in terms.tolist():
            a, b, c, d = int(self.start[t]), int(self.start[t + 1]), int(self.block_start[t]), int(self.block_start[t + 1])
            lists.append([0, self.item[a:b].tolist(), self.weight[a:b].tolist(), float(self.top[t]), self.block_of[c:d].tolist(), self.block_top[c:d].tolist()])
        out, slack = [], least - 1e-9
        while lists:
            lists.sort(key=lambda x: x[1][x[0]])
            bound, pivot = 0.0, None
            for x in lists:
                bound += x[3]
                if bound >= slack:
                    pivot = x[1][x[0]]
                    break
            if pivot is None:
                break
            block = pivot // self.block
            here = 0.0
            for x in lists:
                if x[1][x[0]] <= pivot:
                    k = bisect_left(x[4], block)
                    here += x[5][k] if k < len(x[4]) and x[4][k] == block else 0.0
            if here < slack:
                # Lists behind the pivot may begin within this block and would add to it: skip to the next of them at most.
                goal = min([(block + 1) * self.block, *(x[1][x[0]] for x in lists if x[1][x[0]] > pivot)])
            elif lists[0][1][lists[0][0]] == pivot:
                score = math.fsum(x[2][x[0]] for x in lists if x[1][x[0]] == pivot)
                if score >= slack:
                    out.append((pivot, score))
                goal = pivot + 1
            else:
                goal = pivot
            for x in lists:
                if x[1][x[0]] < goal:
                    x[0] = bisect_left(x[1], goal, x[0])
            lists = [x for x in lists if x[0] < len(x[1])]
        return out


def windows(counts: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, first and last word (exclusive, counted over all rows) of half-overlapping windows that cover each row."""
    step = width // 2
    number = np.where(counts > 0, np.maximum(1, -(-(counts - step) // step)), 0)
    row = np.repeat(np.arange(len(counts)), number)
    offset = np.cumsum(counts) - counts
    k = np.arange(len(row)) - np.repeat(np.cumsum(number) - number, number)
    first = offset[row] + k * step
    return row, first, np.minimum(first + width, offset[row] + counts[row])


def passages(index: Index, terms: np.ndarray, row: np.ndarray, first: np.ndarray, last: np.ndarray, least: float) -> Iterator[tuple[int, list[tuple[int, float]]]]:
    """Windows with hits, and their hits."""
    bound = np.concatenate(([0.0], np.cumsum(np.where(terms >= 0, index.top[terms], 0.0) if len(index.top) else np.zeros(len(terms)))))
    slack = least - 1e-6
    live = np.flatnonzero(bound[last] - bound[first] >= slack)
    for at in range(0, len(live), 4096):
        some = live[at : at + 4096]
        size = last[some] - first[some]
        word = np.repeat(first[some] - (np.cumsum(size) - size), size) + np.arange(size.sum())
        own = np.repeat(np.arange(len(some)), size)
        known = terms[word] >= 0
        pair = np.unique(own[known] * len(index.terms) + terms[word][known])
        own, term = np.divmod(pair, len(index.terms))
        # Bound each window in each block of items by the block's largest weights.
        a, n = index.block_start[term], index.block_start[term + 1] - index.block_start[term]
        entry = np.repeat(a - (np.cumsum(n) - n), n) + np.arange(n.sum())
        best = np.bincount(np.repeat(own, n) * index.blocks + index.block_of[entry], index.block_top[entry], len(some) * index.blocks)
        cuts = np.searchsorted(own, np.arange(len(some) + 1))
        for k in np.flatnonzero((best.reshape(len(some), -1) >= slack).any(axis=1)):
            if hits := index.walk(term[cuts[k] : cuts[k + 1]], least):
                yield int(some[k]), hits


def _search(sent, least: float, overlap: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = sent.value
        width = 2 * max(8, index.longest)
        for batch in slices(batches):
            data, bounds = text_buffer(pc.utf8_lower(batch.column(1)))
            starts, ends, counts = word_spans(data, bounds, MARKS)
            words = span_hashes(data, starts, ends)
            row, first, last = windows(counts, width)
            best: dict[tuple[int, int], tuple[float, float, float]] = {}
            for k, hits in passages(index, index.lookup(words), row, first, last, least):
                own = words[first[k] : last[k]]
                held = shingles(own, np.array([len(own)]))[0]
                for item, score in hits:
                    question, answer = (float(np.isin(p, _parts(own, held, p, index, item)).mean()) if len(p) else 1.0 for p in index.parts[item])
                    if question >= overlap > answer:
                        answer = max(answer, aligned(own, index.answers[item]))
                    if question >= overlap and answer >= overlap:
                        key = (int(row[k]), item)
                        best[key] = max(best.get(key, (0.0, 0.0, 0.0)), (score, question, answer))
            if best:
                rows = sorted(best)
                values = [best[r] for r in rows]
                yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array([r[0] for r in rows])), pa.array([index.ids[r[1]] for r in rows], pa.int64()), *(pa.array([v[k] for v in values], pa.float64()) for k in range(3))], ["doc_id", "item_id", "score", "question_overlap", "answer_overlap"])

    return run


def aligned(own: np.ndarray, part: np.ndarray) -> float:
    """Largest share of the words of ``part`` that stand in ``own`` in order, with at most one word more or less in one place."""
    n = len(part)
    if not n or not len(own):
        return float(not n)
    # One row for each place where the part may begin, before and beyond the ends as well.
    at = np.arange(-n, len(own) + 1)[:, None] + np.arange(n)[None]
    inside = (at >= 0) & (at < len(own))
    same = np.cumsum(inside & (own[np.where(inside, at, 0)] == part[None]), axis=1)
    best = int(same[:, -1].max())
    for one, other in ((same[:-1], same[1:]), (same[1:], same[:-1])):
        best = max(best, int((one + other[:, -1:] - other).max()))
    return best / n


def _parts(own: np.ndarray, held: np.ndarray, part: np.ndarray, index: Index, item: int) -> np.ndarray:
    """Shingles of the passage to compare with; for a part of fewer than five words its sequence at every place."""
    if len(part) > 1:
        return held
    runs = [held, *(shingles(np.concatenate([own[k : k + n] for k in range(len(own) - n + 1)]), np.full(len(own) - n + 1, n))[0] for n in range(1, 5) if len(own) >= n)]
    return np.concatenate(runs)


SCHEMA = "doc_id long, item_id long, score double, question_overlap double, answer_overlap double"


def leaks(docs: DataFrame, items: DataFrame, *, score: float = 0.5, overlap: float = 0.75, shard: int = 4_000_000) -> DataFrame:
    """Documents that hold test items: ``doc_id, item_id, score, question_overlap, answer_overlap``, a row for each pair.

    ``docs``: ``doc_id, text``; ``items``: ``item_id, text``. Words are runs of letters, digits
    and all beyond ASCII, lower-cased, so marks around a word do not hide it. ``score``: the least share of an item's BM25
    weight that one passage must hold; ``overlap``: the least share of the question's and of the answer's five-word shingles (or of
    the answer's words in order). Rows that repeat an id give a row each.
    Null or wordless texts and items match nothing. The index is sent to all tasks in shards of at most about ``shard``
    bytes of item texts (a longer item is a shard of its own); each shard is one narrow pass over the documents. Weights and windows come
    from the items of all shards, so results do not depend on ``shard``.
    """
    spark = docs.sparkSession
    ship(spark)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    out = None
    for index in _indexes(items, shard):
        found = rows.mapInArrow(_search(spark.sparkContext.broadcast(index), score, overlap), SCHEMA)
        out = found if out is None else out.union(found)
    return spark.createDataFrame([], SCHEMA) if out is None else out


def without_leaks(docs: DataFrame, items: DataFrame, *, score: float = 0.5, overlap: float = 0.75, shard: int = 4_000_000) -> DataFrame:
    """The rows of ``docs``, all columns, that hold none of the ``items``; each shard of the index is one narrow filter."""
    ship(docs.sparkSession)
    out = docs
    for index in _indexes(items, shard):
        sent, names = docs.sparkSession.sparkContext.broadcast(index), docs.columns

        def run(batches: Iterator[pa.RecordBatch], sent=sent, text=names.index("text")) -> Iterator[pa.RecordBatch]:
            find = _search(sent, score, overlap)
            for batch in batches:
                numbered = pa.RecordBatch.from_arrays([pa.array(np.arange(batch.num_rows)), batch.column(text)], ["doc_id", "text"])
                good = np.ones(batch.num_rows, bool)
                for hits in find(iter([numbered])):
                    good[hits.column(0).to_numpy()] = False
                yield batch.filter(pa.array(good))

        out = out.mapInArrow(run, docs.schema)
    return out


def _indexes(items: DataFrame, shard: int) -> Iterator[Index]:
    tests = items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).where("item_id IS NOT NULL AND text IS NOT NULL").distinct()
    total = tests.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    shards = -(-total // shard)

    def items_of(k: int) -> list[tuple[int, str]]:
        own = tests.where(F.pmod(F.xxhash64("item_id", "text"), F.lit(shards)) == k) if shards > 1 else tests
        return [(r.item_id, r.text) for r in own.orderBy("item_id", "text").toLocalIterator() if len(_hashes(r.text))]

    whole = Whole.of([_hashes(t) for _, t in items_of(k)] for k in range(shards)) if shards > 1 else None
    for k in range(shards):
        if held := items_of(k):
            yield Index(held, whole=whole)
