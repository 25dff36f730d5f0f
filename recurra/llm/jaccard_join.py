"""Exact self join of word-shingle sets by Jaccard similarity, with skipping at the index and at the answers.

Method
    1. One pass over the texts builds each document's set: its size, a 64-bit identity, and a parity bitmap of about as
       many bits as the set has members. Equal sets become one class, so a group of copies counts as one set from here.
       The same pass counts all shingles in a fixed number of hash cells (2^20, whatever the input).
    2. A second pass orders each set by (cell frequency class, hash), rarest first, and emits the prefix in which any
       partner must share a twentieth of the set. Prefixes travel as packed blocks, dealt by shingle hash. Each list is
       laid out in blocks of like set size, sorted by position within a block. Sets that share a member at positions p
       and q share at most min(p, q) members before it and no more after it than either has left, so an entry looks up
       only a window of positions in each block of fitting size and skips the rest unseen. Lists of up to ``short``
       entries count common members by pair; longer lists are handed on, each distinct one once.
    3. Pairs with too few common members are dropped, then those whose parity bitmaps already differ in too many bits:
       every differing bit is a differing member, so neither loses a link. The entries of a longer list are compared by
       bitmaps within it, at most ``block`` by ``block`` at a time, which gives a spanning forest of the pairs that are
       left. Both together form candidate clusters.
    4. The sets of a cluster meet, at most ``block`` by ``block`` at a time. The overlaps of a set with all others are
       derived from the answers of the nearest set that was looked up whole, if that is highly similar: only members in
       which the two differ are looked up. Every pair is decided by integers.

Links are never emitted pair by pair: each task gives every set its number of links and a spanning forest.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.llm.common import components, cut, drop, give_back, mix, rows_of, shingles, shuffle_partitions, slices, span_hashes, star_roots, text_buffer, word_spans
from recurra.shipping import ship

_CELL_BITS = 20
_PARTS = 64
#: Ratio of the set sizes at the two ends of a block of a list.
_STEP = 1.1
#: Sets of one task whose answers are kept for others to derive theirs from; beyond them sets are looked up whole.
_PIVOTS = 64


def _sets(batch: pa.RecordBatch, size: int) -> Iterator[tuple[int, np.ndarray]]:
    """Row number and sorted distinct shingle hashes of each text with words."""
    data, bounds = text_buffer(batch.column(batch.schema.get_field_index("text")))
    starts, ends, counts = word_spans(data, bounds)
    hashes, lengths = shingles(span_hashes(data, starts, ends), counts, size)
    stops = np.cumsum(lengths)
    for row in np.flatnonzero(lengths):
        own = np.sort(hashes[stops[row] - lengths[row] : stops[row]])
        yield int(row), own[np.concatenate(([True], own[1:] != own[:-1]))]


def _identity(members: np.ndarray) -> int:
    return int.from_bytes(hashlib.blake2b(members.tobytes(), digest_size=8).digest(), "little", signed=True)


def _parity(members: np.ndarray) -> bytes:
    bits = 1 << max(6, (len(members) - 1).bit_length())
    odd = np.bincount((members & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").tobytes()


def _describe(size: int):
    """Pass 1: kind 0 rows describe documents, kind 1 rows are this task's cell counts in ``_PARTS`` parts."""
    names = ["kind", "doc_id", "place", "n", "cid", "bitmap"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = np.zeros(1 << _CELL_BITS, np.int64)
        for batch in slices(batches):
            n, cid, bitmap = np.zeros(batch.num_rows, np.int64), np.zeros(batch.num_rows, np.int64), [b""] * batch.num_rows
            seen = []
            for row, own in _sets(batch, size):
                n[row], cid[row], bitmap[row] = len(own), _identity(own), _parity(own)
                seen.append(own)
            if seen:
                cells += np.bincount((np.concatenate(seen) >> np.uint64(64 - _CELL_BITS)).astype(np.int64), minlength=len(cells))
            doc_id, place = (batch.column(batch.schema.get_field_index(k)) for k in ("doc_id", "place"))
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(batch.num_rows, np.int32)), doc_id, place, pa.array(n), pa.array(cid), pa.array(bitmap, pa.binary())], names)
        if cells.any():
            # Few cells of one task hold more than a handful: packed, they are a small part of what they count.
            parts = [zlib.compress(np.minimum(x, 0xFFFFFFFF).astype(np.uint32).tobytes(), 1) for x in cells.reshape(_PARTS, -1)]
            own, none = pa.array(np.arange(_PARTS)), pa.nulls(_PARTS, pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(np.ones(_PARTS, np.int32)), none, none, none, own, pa.array(parts, pa.binary())], names)

    return run


def _add_parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    sums: dict[int, np.ndarray] = {}
    for batch in batches:
        for part, counts in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            sums[part] = sums.get(part, 0) + np.frombuffer(zlib.decompress(counts), np.uint32).astype(np.int64)
    if sums:
        yield pa.RecordBatch.from_arrays([pa.array(list(sums)), pa.array([x.tobytes() for x in sums.values()], pa.binary())], ["cid", "bitmap"])


def _classes(counts: np.ndarray) -> np.ndarray:
    """Frequency class of each cell: 0 up to four times the mean, then by powers of two."""
    mean = max(counts.mean(), 1.0)
    return np.minimum(np.floor(np.log2(1 + counts / (4 * mean))), 30).astype(np.uint8)


def _common(n):
    """Members that the prefixes of two linked sets share at least, by the smaller of the two."""
    return 1 + n // 20


_BLOB = "bucket int, tokens binary, owners binary"
_OWNER = np.dtype([("cid", "<i8"), ("n", "<i4"), ("k", "<i4")])
_TOKEN = np.dtype([("h", "<u8"), ("pos", "<i4")])


def _prefixes(size: int, classes, buckets: int, num: int, den: int, flush: int = 1 << 19):
    """Pass 2: the prefix of each distinct set of a task, packed by bucket."""

    def pack(parts: list[tuple[int, int, np.ndarray]]) -> pa.RecordBatch:
        k = np.array([len(p[2]) for p in parts])
        h = np.concatenate([p[2] for p in parts])
        pos = np.arange(len(h)) - np.repeat(np.cumsum(k) - k, k)
        owner = np.repeat(np.arange(len(parts)), k)
        bucket = (h % np.uint64(buckets)).astype(np.int64)
        order = np.lexsort((owner, bucket))
        h, pos, owner, bucket = h[order], pos[order], owner[order], bucket[order]
        tokens = np.empty(len(h), _TOKEN)
        tokens["h"], tokens["pos"] = h, pos
        turn = np.flatnonzero(np.concatenate(([True], (bucket[1:] != bucket[:-1]) | (owner[1:] != owner[:-1]))))
        owners = np.empty(len(turn), _OWNER)
        owners["cid"], owners["n"] = np.array([p[0] for p in parts])[owner[turn]], np.array([p[1] for p in parts])[owner[turn]]
        owners["k"] = np.diff(np.concatenate((turn, [len(h)])))
        own = bucket[turn]
        cuts = np.flatnonzero(np.concatenate(([True], own[1:] != own[:-1])))
        ends = np.concatenate((cuts[1:], [len(own)]))
        stops = np.concatenate((turn, [len(h)]))
        rows = [(int(own[a]), tokens[stops[a] : stops[b]].tobytes(), owners[a:b].tobytes()) for a, b in zip(cuts, ends, strict=True)]
        return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.binary()), pa.array([r[2] for r in rows], pa.binary())], ["bucket", "tokens", "owners"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by_cell = classes.value
        parts, held, seen = [], 0, set()
        for batch in slices(batches):
            for _, own in _sets(batch, size):
                cid, n = _identity(own), len(own)
                if cid in seen:
                    continue
                if len(seen) >= 1 << 18:  # repeats are dropped again where the lists meet
                    seen.clear()
                seen.add(cid)
                length = n - -(-num * n // den) + _common(n)
                cls = by_cell[(own >> np.uint64(64 - _CELL_BITS)).astype(np.int64)]
                first = own[np.argsort(cls, kind="stable")[:length]] if cls.any() else own[:length]
                parts.append((cid, n, first))
                held += length
                if held >= flush:
                    yield pack(parts)
                    parts, held = [], 0
        if parts:
            yield pack(parts)

    return run


_PAIR = "a long, b long, na long, nb long, common long"


def _grouped(left: np.ndarray, right: np.ndarray, n_left: np.ndarray, n_right: np.ndarray) -> list[np.ndarray]:
    """Distinct pairs, the smaller identity first, with their sizes and how often they occur."""
    turned = left > right
    a, b = np.where(turned, right, left), np.where(turned, left, right)
    na, nb = np.where(turned, n_right, n_left), np.where(turned, n_left, n_right)
    order = np.lexsort((b, a))
    a, b, na, nb = a[order], b[order], na[order], nb[order]
    heads = np.flatnonzero(np.concatenate(([True], (a[1:] != a[:-1]) | (b[1:] != b[:-1])))) if len(a) else np.zeros(0, int)
    return [a[heads], b[heads], na[heads], nb[heads], np.diff(np.concatenate((heads, [len(a)])))]


def _band(n: np.ndarray) -> np.ndarray:
    """Block of a list that sets of this size stand in."""
    return np.floor(np.log(np.maximum(n, 1)) / np.log(_STEP) + 1e-9).astype(np.int64)


def windows(run: np.ndarray, n: np.ndarray, pos: np.ndarray, ask: np.ndarray, num: int, den: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Pairs of entries of one list whose sizes and positions allow a link, each once, and how many entries were looked at.

    Entries are sorted by (``run``, block of size, ``pos``); only those in ``ask`` look for partners, in lists that are asked whole.
    A member at positions p and q of sets of n and m members leaves them min(p, q) + min(n - p, m - q) common ones at most, so
    with ``need`` of them q lies between p - (n - need) and p + (m - need). Of these only the first ``_common`` have to be
    met, behind each of which need - _common + 1 or more follow in both sets, itself included.
    """
    band = _band(n)
    bands = int(band.max(initial=0)) + 2
    span = int(pos.max(initial=0)) + 2
    place = (run * bands + band) * span + pos
    need = lambda x, y: -(-num * (x + y) // (num + den))
    left, right, seen = [], [], 0
    # Linked sets differ in size by den / num at most, which is this many blocks.
    for up in range(int(np.ceil(np.log(den / num) / np.log(_STEP) + 1e-9)) + 1):
        other = band[ask] + up
        # The least and largest size of a block, with room for rounding.
        floor = lambda k: np.maximum(np.floor(_STEP**k).astype(np.int64) - 1, 1)
        asks = (other < bands - 1) & (pos[ask] <= n[ask] - need(n[ask], floor(other)) + n[ask] // 20)
        i, other = ask[asks], other[asks]
        x, p, least, most = n[i], pos[i], floor(other), np.ceil(_STEP ** (other + 1)).astype(np.int64) + 1
        low = np.maximum(p - np.maximum(x - need(x, least), 0), 0)
        high = np.minimum(np.maximum(most - need(x, most), 0) + np.minimum(p, x // 20) + 1, span - 1)
        base = (run[i] * bands + other) * span
        begin = np.searchsorted(place, base + low, "left")
        end = np.searchsorted(place, base + high, "right")
        if not up:
            begin = i + 1
        count = np.maximum(end - begin, 0)
        seen += int(count.sum())
        a = np.repeat(i, count)
        b = np.repeat(begin - (np.cumsum(count) - count), count) + np.arange(len(a))
        x, y, p, q = n[a], n[b], pos[a], pos[b]
        after, small = np.minimum(x - p, y - q), np.minimum(x, y)
        fits = (den * small >= num * np.maximum(x, y)) & (np.minimum(p, q) + after >= need(x, y)) & (after > need(x, y) - _common(small))
        left.append(a[fits])
        right.append(b[fits])
    return np.concatenate(left), np.concatenate(right), seen


def _walk(tokens: np.ndarray, owners: np.ndarray, num: int, den: int, short: int) -> list[list[np.ndarray]]:
    """Pairs with their common members, and entries (list, set) of longer lists (these with common = -1), of one bucket."""
    cid, n = np.repeat(owners["cid"], owners["k"]), np.repeat(owners["n"], owners["k"]).astype(np.int64)
    h, pos = tokens["h"], tokens["pos"].astype(np.int64)
    order = np.argsort(h, kind="stable")
    same = h[order][1:] == h[order][:-1]
    keep = np.concatenate((same, [False])) | np.concatenate(([False], same)) if len(h) else np.zeros(0, bool)
    order = order[keep]
    band = _band(n)
    order = order[np.lexsort((cid[order], pos[order], band[order], h[order]))]
    h, cid, n, pos = h[order], cid[order], n[order], pos[order]
    # One set holds a member once, at one position, so repeats of an entry are neighbours.
    new = np.concatenate(([True], (h[1:] != h[:-1]) | (cid[1:] != cid[:-1]))) if len(h) else np.zeros(0, bool)
    h, cid, n, pos = h[new], cid[new], n[new], pos[new]
    if len(h) < 2:
        return []
    turn = np.flatnonzero(np.concatenate(([True], h[1:] != h[:-1])))
    length = np.diff(np.concatenate((turn, [len(h)])))
    run, size = np.repeat(np.arange(len(turn)), length), np.repeat(length, length)
    a, b, _ = windows(run, n, pos, np.flatnonzero((size > 1) & (size <= short)), num, den)
    named = np.add.reduceat(mix(cid.astype(np.uint64)), turn).astype(np.int64)  # by its members: equal lists are one
    long = np.flatnonzero(size > short)
    listed = [named[run[long]], cid[long], n[long], n[long], np.full(len(long), -1, np.int64)]
    return [_grouped(cid[a], cid[b], n[a], n[b]), listed]


def _meet(num: int, den: int, short: int):
    def give(bucket: list[tuple[bytes, bytes]]) -> Iterator[pa.RecordBatch]:
        for found in _walk(np.frombuffer(b"".join(t for t, _ in bucket), _TOKEN), np.frombuffer(b"".join(o for _, o in bucket), _OWNER), num, den, short):
            if len(found[0]):
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], ["a", "b", "na", "nb", "common"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held = None, []
        for batch in batches:
            for bucket, tokens, owners in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if bucket != at and held:
                    yield from give(held)
                    held = []
                at = bucket
                held.append((tokens, owners))
        if held:
            yield from give(held)
        give_back()

    return run


def _apart_at_most(x, y, num: int, den: int):
    """Members in which two linked sets of these sizes may differ: they share ceil(num (x + y) / (num + den))."""
    return x + y - 2 * -(-num * (x + y) // (num + den))


def _near_parity(num: int, den: int):
    """Keep pairs whose folded parity bitmaps do not differ in more bits than their sets may in members."""

    def fold(bits: np.ndarray, size: int) -> np.ndarray:
        while len(bits) > size:
            bits = bits[: len(bits) // 2] ^ bits[len(bits) // 2 :]
        return bits

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            na, nb, bits_a, bits_b = (batch.column(k).to_pylist() for k in range(2, 6))
            keep = []
            for x, y, p, q in zip(na, nb, bits_a, bits_b, strict=True):
                p, q = np.frombuffer(p, np.uint8), np.frombuffer(q, np.uint8)
                size = min(len(p), len(q))
                keep.append(int(np.bitwise_count(fold(p, size) ^ fold(q, size)).sum()) <= _apart_at_most(x, y, num, den))
            take = pa.array(np.flatnonzero(keep))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(take), batch.column(1).take(take)], ["a", "b"])

    return run


def near_roots(n: np.ndarray, bitmaps: list[bytes], num: int, den: int, group: np.ndarray | None = None) -> np.ndarray:
    """Smallest index reachable over pairs whose bitmaps may belong to linked sets; with ``group`` only pairs across groups."""
    sizes = np.array([len(b) for b in bitmaps])
    left, right = [], []
    for size in np.unique(sizes):
        own = np.flatnonzero(sizes == size)
        own = own[np.argsort(n[own], kind="stable")]
        bits = np.frombuffer(b"".join(bitmaps[i] for i in own), np.uint64).reshape(len(own), -1)
        double = np.flatnonzero(sizes == 2 * size)  # sizes of linked sets differ by a third: further bitmaps cannot match
        double = double[np.argsort(n[double], kind="stable")]
        halves = np.frombuffer(b"".join(bitmaps[i] for i in double), np.uint64).reshape(len(double), 2 * bits.shape[1])
        folded = halves[:, : bits.shape[1]] ^ halves[:, bits.shape[1] :]
        for t, i in enumerate(own):
            for others, rows, first in ((own, bits, t + 1), (double, folded, 0)):
                last = int(np.searchsorted(n[others] * num, den * n[i], "right"))
                if last > first:
                    j = others[first:last]
                    near = np.bitwise_count(rows[first:last] ^ bits[t]).sum(axis=1, dtype=np.int64) <= _apart_at_most(n[i], n[j], num, den)
                    if group is not None:
                        near &= group[j] != group[i]
                    left.append(np.full(int(near.sum()), i))
                    right.append(j[near])
    none = [np.zeros(0, np.int64)]
    return star_roots(len(n), np.concatenate(left + none), np.concatenate(right + none))


def _by_task(give):
    """Collect the rows of each (group, i, j) of a sorted partition and hand them to ``give``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, held = None, []
        for batch in batches:
            for group, i, j, *row in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if (group, i, j) != at and held:
                    yield give(held, at[1] != at[2])
                    held = []
                at = (group, i, j)
                held.append(row)
        if held:
            yield give(held, at[1] != at[2])
        give_back()

    return run


def _dealt(rows: DataFrame, by: str, columns: list[str]) -> DataFrame:
    """Rows with ``blocks`` of their group: block k meets every block j in task (min, max), so each pair meets once."""
    n = shuffle_partitions(rows.sparkSession)
    own = rows.withColumn("block", F.pmod(F.xxhash64("cid"), F.col("blocks")).cast("int")).withColumn("j", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    tasks = own.select(by, F.least("block", "j").alias("i"), F.greatest("block", "j").alias("j"), "cid", "block", *columns)
    return tasks.repartition(n, by, "i", "j").sortWithinPartitions(by, "i", "j")


def _lists(num: int, den: int):
    def give(rows: list[list], across: bool) -> pa.RecordBatch:
        cid, block = np.array([r[0] for r in rows]), np.array([r[1] for r in rows])
        root = near_roots(np.array([r[2] for r in rows], np.int64), [r[3] for r in rows], num, den, block if across else None)
        own = np.flatnonzero(root != np.arange(len(root)))
        return pa.RecordBatch.from_arrays([pa.array(cid[own]), pa.array(cid[root[own]])], ["a", "b"])

    return _by_task(give)


def _members(size: int):
    """Pass 3: the sets of the chosen rows, each class once in a task. A row of another set, whose hash is the same, is left out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        done: set[int] = set()
        for batch in slices(batches):
            cid = batch.column(batch.schema.get_field_index("cid")).to_pylist()
            rows, sets = [], []
            for row, own in _sets(batch, size):
                if cid[row] not in done and _identity(own) == cid[row]:
                    done.add(cid[row])
                    rows.append(row)
                    sets.append(own.tobytes())
            if rows:
                take = pa.array(rows)
                names = ["cid", "cluster", "blocks", "weight"]
                yield pa.RecordBatch.from_arrays([batch.column(batch.schema.get_field_index(k)).take(take) for k in names] + [pa.array(sets, pa.binary())], [*names, "members"])

    return run


def link_counts(sets: list[np.ndarray], weights: np.ndarray, num: int, den: int, split: int = 0) -> tuple[np.ndarray, np.ndarray]:
    """Weighted number of links and smallest linked index of each set; with ``split``, only links across that index.

    A set that is looked up whole is a pivot: its overlaps with all others also tell how far each is from it. The overlaps
    of a set near a pivot follow from the pivot's by the members in which the two differ.
    """
    n = np.array([len(s) for s in sets], np.int64)
    tokens, flat = np.unique(np.concatenate(sets), return_inverse=True)
    stops = np.cumsum(n)
    ids = [flat[stops[i] - n[i] : stops[i]] for i in range(len(sets))]
    order = np.argsort(flat, kind="stable")
    holder = np.repeat(np.arange(len(sets)), n)[order]
    heads = np.searchsorted(flat[order], np.arange(len(tokens) + 1))

    def held(which: np.ndarray) -> np.ndarray:
        lengths = heads[which + 1] - heads[which]
        at = np.repeat(heads[which] - (np.cumsum(lengths) - lengths), lengths) + np.arange(lengths.sum())
        return np.bincount(holder[at], minlength=len(sets))

    pivots: list[tuple[np.ndarray, np.ndarray]] = []  # members, overlaps
    apart, near = np.full(len(sets), np.iinfo(np.int64).max), np.full(len(sets), -1)
    links, left, right = np.zeros(len(sets), np.int64), [], []
    for i, own in enumerate(ids):
        if near[i] >= 0 and 2 * apart[i] < n[i]:
            known, answers = pivots[near[i]]
            overlap = answers + held(np.setdiff1d(own, known, assume_unique=True)) - held(np.setdiff1d(known, own, assume_unique=True))
        else:
            overlap = held(own)
            if len(pivots) < _PIVOTS:
                far = n + n[i] - 2 * overlap
                nearer = far < apart
                apart[nearer], near[nearer] = far[nearer], len(pivots)
                pivots.append((own, overlap))
        linked = (num + den) * overlap >= num * (n + n[i])
        linked[i] = False
        if split:
            linked[:split] &= i >= split
            linked[split:] &= i < split
        links[i] = weights[linked].sum()
        to = np.flatnonzero(linked[:i])
        left.append(np.full(len(to), i))
        right.append(to)
    return links, star_roots(len(sets), np.concatenate(left), np.concatenate(right))


def _decide(num: int, den: int):
    def give(rows: list[list], across: bool) -> pa.RecordBatch:
        rows = sorted({r[0]: r for r in rows}.values(), key=lambda r: (r[1], r[0]))  # block, then identity
        split = sum(r[1] == rows[0][1] for r in rows) if across else 0
        cid, weights = np.array([r[0] for r in rows]), np.array([r[2] for r in rows])
        if across and split == len(rows):
            links, root = np.zeros(len(rows), np.int64), np.arange(len(rows))
        else:
            links, root = link_counts([np.frombuffer(r[3], np.uint64) for r in rows], weights, num, den, split)
        return pa.RecordBatch.from_arrays([pa.array(cid), pa.array(cid[root]), pa.array(links)], ["cid", "to", "links"])

    return _by_task(give)


def jaccard_join(docs: DataFrame, *, size: int = 5, percent: int = 75, short: int = 16, block: int = 4096) -> DataFrame:
    """Documents with their set size, component and number of linked documents.

    ``docs``: ``doc_id`` (long) and ``text``. A set has the distinct ``size``-word shingles of the whole text, words
    being ``[^\\x20\\x09-\\x0D]+`` with A-Z lower-cased; a text of fewer words is one shingle; null or wordless texts are
    empty and linked with nothing. Two documents link when 100 x intersection >= percent x union (so equal sets do).
    Returns ``doc_id, n_shingles, component_id`` (smallest doc_id reachable by links, its own included; null ids are
    ignored where others exist) and ``n_links``. One row per input row; repeated rows are documents of their own, and so are
    rows that repeat an id with another text.
    ``short`` and ``block`` only steer the work. An empty table gives no rows.
    """
    spark, (num, den) = docs.sparkSession, (percent, 100)
    ship(spark)
    doc_id, text = F.col("doc_id").cast("long"), F.col("text").cast("string")
    # Rows are found again by id and text: an id may be null, or repeated with another text.
    docs = docs.select(doc_id.alias("doc_id"), F.xxhash64(doc_id, text).alias("place"), text.alias("text"))
    described = cut(docs.mapInArrow(_describe(size), "kind int, doc_id long, place long, n long, cid long, bitmap binary"))
    parts = described.where("kind = 1").select("cid", "bitmap").repartition(_PARTS, "cid").mapInArrow(_add_parts, "cid long, bitmap binary")
    counts = np.zeros((_PARTS, (1 << _CELL_BITS) // _PARTS), np.int64)
    for row in rows_of(parts):  # a fixed number of cells
        counts[row.cid] = np.frombuffer(row.bitmap, np.int64)
    classes = spark.sparkContext.broadcast(_classes(counts.ravel()))
    tokens = int(counts.sum()) * (den - num) // den
    buckets = max(shuffle_partitions(spark), tokens // 500_000 + 1)

    rows = described.where("kind = 0")
    own = rows.where("n > 0").groupBy("cid").agg(F.min("doc_id").alias("rep"), F.min("place").alias("place"), F.count(F.lit(1)).alias("weight"), F.first("bitmap").alias("bitmap"))
    blobs = docs.mapInArrow(_prefixes(size, classes, buckets, num, den), _BLOB)
    met = blobs.repartition(buckets, "bucket").sortWithinPartitions("bucket").mapInArrow(_meet(num, den, short), _PAIR)
    # A pair that meets in a longer list is compared there; any other has all its common members counted.
    sums = met.groupBy("a", "b").agg(F.min("na").alias("na"), F.min("nb").alias("nb"), F.sum("common").alias("common"))
    pairs = cut(sums.where((F.col("common") < 0) | (F.col("common") >= 1 + F.floor(F.least("na", "nb") / 20))))
    side = own.select("cid", "bitmap")
    tested = pairs.where("common > 0").join(side.select(F.col("cid").alias("a"), F.col("bitmap").alias("bits_a")), "a").join(side.select(F.col("cid").alias("b"), F.col("bitmap").alias("bits_b")), "b")
    near = tested.select("a", "b", "na", "nb", "bits_a", "bits_b").mapInArrow(_near_parity(num, den), "a long, b long")
    entries = pairs.where("common < 0").select(F.col("a").alias("list"), F.col("b").alias("cid"), F.col("na").alias("n"))
    long = cut(entries.groupBy("list").agg(F.ceil(F.count(F.lit(1)) / F.lit(block)).cast("int").alias("blocks")))
    hints = _dealt(entries.join(long, "list").join(side, "cid"), "list", ["n", "bitmap"]).mapInArrow(_lists(num, den), "a long, b long")
    clusters = components(near.union(hints), reduced=True)

    sizes = clusters.groupBy("root").agg(F.ceil(F.count(F.lit(1)) / F.lit(block)).cast("int").alias("blocks"))
    placed = clusters.join(sizes, "root").select(F.col("node").alias("cid"), F.col("root").alias("cluster"), "blocks")
    chosen = cut(placed.join(own.select("cid", "place", "weight"), "cid"))
    sets = docs.join(chosen, "place").select("cid", "cluster", "blocks", "weight", "text").mapInArrow(_members(size), "cid long, cluster long, blocks int, weight long, members binary")
    decided = cut(_dealt(sets, "cluster", ["weight", "members"]).mapInArrow(_decide(num, den), "cid long, to long, links long"))
    drop(pairs, long, chosen)
    linked = decided.groupBy("cid").agg(F.sum("links").alias("links"))
    roots = components(decided.select(F.col("cid").alias("a"), F.col("to").alias("b")), reduced=True).select(F.col("node").alias("cid"), "root")

    classed = own.select("cid", "rep", "weight").join(roots, "cid", "left").withColumn("root", F.coalesce("root", "cid"))
    least = classed.groupBy("root").agg(F.min("rep").alias("component_id"))
    named = classed.join(least, "root").join(linked, "cid", "left").select("cid", "component_id", (F.col("weight") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"))
    full = rows.where("n > 0").select("doc_id", "n", "cid").join(named, "cid").select("doc_id", F.col("n").alias("n_shingles"), "component_id", "n_links")
    empty = rows.where("n = 0").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"), F.lit(0).cast("long").alias("n_links"))
    return full.union(empty)


def first_of_group(docs: DataFrame, **how) -> DataFrame:
    """The rows of ``docs``, all columns, less all but the first of each component; rows are told apart by their place.

    ``docs`` must be read from files (or a checkpoint), so that the places of its rows are the same in every pass.
    """
    name = "row"
    while name in docs.columns:
        name += "_"
    numbered = docs.withColumn(name, F.monotonically_increasing_id())
    groups = jaccard_join(numbered.select(F.col(name).alias("doc_id"), "text"), **how)
    stay = groups.where("doc_id = component_id").select(F.col("doc_id").alias(name))
    return numbered.join(stay, name, "left_semi").drop(name)


SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS words FROM documents
), s AS (
  SELECT doc_id, unnest(list_distinct(CASE WHEN len(words) = 0 THEN [] WHEN len(words) < 5 THEN [array_to_string(words, ' ')]
    ELSE list_transform(range(1, len(words) - 3), lambda i: array_to_string(words[i:i + 4], ' ')) END)) AS x FROM w
), n AS (SELECT w.doc_id, count(s.x) AS n FROM w LEFT JOIN s USING (doc_id) GROUP BY w.doc_id),
met AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.x = b.x AND a.doc_id <> b.doc_id GROUP BY a.doc_id, b.doc_id),
link AS (SELECT a, b FROM met JOIN n p ON p.doc_id = a JOIN n q ON q.doc_id = b WHERE 100 * c >= 75 * (p.n + q.n - c)),
reach(doc, root) AS (SELECT doc_id, doc_id FROM n UNION SELECT l.b, r.root FROM reach r JOIN link l ON r.doc = l.a)
SELECT n.doc_id, n.n AS n_shingles, (SELECT min(root) FROM reach WHERE doc = n.doc_id) AS component_id, (SELECT count(*) FROM link WHERE a = n.doc_id) AS n_links FROM n
"""
