"""Line dedup by a log-template tree.

Every line walks down a tree of fixed depth: number of tokens, then its leading tokens (those with digits count as one
variable). Since a leading token can be a field, too, it also walks the paths that take one of them for anything. Leaves met
in too few documents are cut off before anything else is looked at. In a leaf each place counts its tokens by documents. A token
that too few documents have there is a variable field, and so the line becomes a template; from there it generalises
step by step, its rarest remaining token first, as long as most tokens stay. Fields of few values end in one template that way,
and since all lines of a leaf drop tokens in the same order, they meet in it. Counting merges in any order, and no leaf
is ever held by one task.

A template goes when it recurs in enough documents that are not
copies of each other: each occurrence carries six min-hashes of the rest of its document, and the most frequent value of each,
on average over the six, may be shared by no more than 65 % of the documents. Near copies agree in most of them; documents that
share some lines agree in few, even where one of those lines holds a common minimum. Where copies have a larger share, they
count once: a document that shares a min-hash with n others stands for one n-th of a group, and a template that enough groups
hold goes as well. So boilerplate is dropped everywhere, however often one of its documents was copied, and lines that only
copies of a document hold are left to the near-duplicate stage.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.llm.common import cut, drop, forget, mix, put, shingles, shuffle_partitions, slices, span_hashes, text_buffer, word_spans
from recurra.shipping import ship

_VARIABLE = np.uint64(0x2545F4914F6CDD1D)
_SEEDS = mix(np.arange(1, 7, dtype=np.uint64))
_LINES = "doc long, line int, key long, first boolean, leaves array<long>, opened int, tokens binary, sigs array<long>"


def _lines(lead: int, least: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            found = parse(*text_buffer(batch.column(1)), lead=lead, least=least)
            if len(found[0]):
                doc, line, key, first, leaves, opened, tokens, ends, sigs = found
                docs = batch.column(0).to_numpy()[doc]
                pack = lambda x: pa.ListArray.from_arrays(pa.array(np.arange(0, x.size + 1, x.shape[1]), pa.int32()), pa.array(x.ravel().astype(np.int64)))
                bits = pa.Array.from_buffers(pa.binary(), len(doc), [None, pa.py_buffer((2 * ends).astype(np.int32)), pa.py_buffer(tokens)])
                yield pa.RecordBatch.from_arrays([pa.array(docs), pa.array(line.astype(np.int32)), pa.array(key.astype(np.int64)), pa.array(first), pack(leaves), pa.array(opened.astype(np.int32)), bits, pack(sigs)], ["doc", "line", "key", "first", "leaves", "opened", "tokens", "sigs"])

    return run


def _opens(doc: np.ndarray, of: np.ndarray) -> np.ndarray:
    """Whether a value is met for the first time in its text."""
    order = np.lexsort((np.arange(len(doc)), of, doc))
    new = np.ones(len(doc), bool)
    new[order[1:]] = (of[order[1:]] != of[order[:-1]]) | (doc[order[1:]] != doc[order[:-1]])
    return new


def parse(data: np.ndarray, bounds: np.ndarray, *, lead: int = 3, least: int = 4) -> tuple[np.ndarray, ...]:
    """Of every line of ``least`` words or more: text, line number, key of the line (variables masked) and whether it is new in its
    text, the leaf of its leading tokens and those with one of them open, bits of the leaves that are new in its text, then tokens as
    16-bit codes (0: variable) with their ends, and min-hashes of the text's other lines (of the line itself, if there are none)."""
    starts, ends, counts = word_spans(data, bounds)
    none = np.zeros(0, np.int64)
    if not len(starts):
        return none, none, none, none.astype(bool), np.zeros((0, lead + 1), np.uint64), none, np.zeros(0, np.uint16), np.zeros(1, np.int64), np.zeros((0, len(_SEEDS)), np.uint64)
    exact = span_hashes(data, starts, ends)
    digits = np.concatenate(([0], np.cumsum((data >= 48) & (data <= 57))))
    variable = digits[ends] > digits[starts]
    masked = np.where(variable, _VARIABLE, exact)
    codes = np.where(variable, np.uint64(0), (exact >> np.uint64(48)) | np.uint64(1)).astype(np.uint16)
    breaks = np.concatenate(([0], np.cumsum(data == 10)))
    doc = np.repeat(np.arange(len(counts)), counts)
    number = breaks[starts] - breaks[bounds[doc]]
    head = np.flatnonzero(np.concatenate(([True], (doc[1:] != doc[:-1]) | (number[1:] != number[:-1]))))
    size = np.diff(np.concatenate((head, [len(starts)])))
    at = np.arange(len(starts)) - np.repeat(head, size)
    part = mix(masked ^ mix(at.astype(np.uint64)))
    length = mix(size.astype(np.uint64))
    front = np.add.reduceat(np.where(at < lead, part, np.uint64(0)), head)
    leaves = np.empty((len(head), lead + 1), np.uint64)
    leaves[:, 0] = mix(front ^ length)
    for k in range(lead):
        open_ = front - np.add.reduceat(np.where(at == k, part, np.uint64(0)), head)
        leaves[:, k + 1] = mix(open_ ^ length ^ np.uint64(k + 11))
    key = mix(np.add.reduceat(part, head) ^ leaves[:, 0])
    # Min-hash of each line's shingles, then of all other lines of its text.
    padded, long = np.zeros(len(starts), np.uint64), np.zeros(len(counts), np.int64)
    made, long = shingles(exact, counts)
    offset = np.cumsum(counts) - counts
    where = np.repeat(offset, long) + np.arange(len(made)) - np.repeat(np.cumsum(long) - long, long)
    line_doc = doc[head]
    sigs = np.zeros((len(head), len(_SEEDS)), np.uint64)
    turn = np.flatnonzero(np.concatenate(([True], line_doc[1:] != line_doc[:-1])))
    lines = np.diff(np.concatenate((turn, [len(head)])))
    owner = np.repeat(np.arange(len(turn)), lines)
    for s, seed in enumerate(_SEEDS):
        padded[:] = np.uint64(0xFFFFFFFFFFFFFFFF)
        padded[where] = mix(made ^ seed)
        low = np.minimum.reduceat(padded, head)
        best = np.minimum.reduceat(low, turn)
        own = low == best[owner]
        second = np.minimum.reduceat(np.where(own, np.uint64(0xFFFFFFFFFFFFFFFF), low), turn)
        # A text without other lines has no rest to compare: its own shingles tell copies from records of one template.
        sigs[:, s] = np.where(own & (second[owner] != np.uint64(0xFFFFFFFFFFFFFFFF)), second[owner], best[owner])
    keep = size >= least
    kept = np.repeat(keep, size)
    line_doc, number, key, leaves, sigs = line_doc[keep], number[head][keep], key[keep], leaves[keep], sigs[keep]
    opened = sum(_opens(line_doc, leaves[:, k]).astype(np.int64) << k for k in range(lead + 1))
    return line_doc, number, key, _opens(line_doc, key), leaves, opened, codes[kept], np.concatenate(([0], np.cumsum(size[keep]))), sigs


def _groups_of(batches: Iterator[pa.RecordBatch], keys: int, column: str) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """Slices of a sorted partition, bounded in rows and in bytes of ``column``, with the number of each row's group (rows that are
    equal in the first ``keys`` columns) and the first row of each group."""
    for big in slices(batches, column, 2 << 20):
        for at in range(0, big.num_rows, 1 << 15):  # numbers of groups take 16 bits
            batch = big.slice(at, 1 << 15)
            turn = np.zeros(batch.num_rows, bool)
            for k in range(keys):
                c = batch.column(k).to_numpy()
                turn[1:] |= c[1:] != c[:-1]
            turn[0] = True
            yield batch, np.cumsum(turn) - 1, np.flatnonzero(turn)


_PLACE = np.uint64((1 << 48) - 1)


def _of_group(group: np.ndarray, places: np.ndarray) -> np.ndarray:
    return (group.astype(np.uint64) << np.uint64(48)) | places


def _places(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Place and code of every token in one number, and the number of tokens of each line."""
    data, bounds = text_buffer(column)
    codes, size = np.frombuffer(data.tobytes(), np.uint16).astype(np.uint64), np.diff(bounds) // 2
    at = np.arange(len(codes)) - np.repeat(np.cumsum(size) - size, size)
    return (at.astype(np.uint64) << np.uint64(16)) | codes, size


def _numbers(column: pa.Array, kind: type) -> tuple[np.ndarray, np.ndarray]:
    """Packed numbers of all rows, and how many each row has."""
    data, bounds = text_buffer(column)
    return np.frombuffer(data.tobytes(), kind), np.diff(bounds) // 8


def _packed(numbers: np.ndarray, ends: np.ndarray) -> pa.Array:
    return pa.Array.from_buffers(pa.binary(), len(ends) - 1, [None, pa.py_buffer((8 * ends).astype(np.int32)), pa.py_buffer(numbers.tobytes())])


def _tables(slices_: Iterator[tuple[np.ndarray, ...]], least: int = 0) -> Iterator[pa.RecordBatch]:
    """Sums by place of each group in a sorted partition: of the tokens that ``least`` documents hold there, if it is given.

    Each slice: key columns of its groups (the leaf first, the parts last), the group of each number, places and what they hold."""
    keys, places, held = None, np.zeros(0, np.uint64), np.zeros(0, np.int64)

    def table(keys: np.ndarray, own: np.ndarray, sums: np.ndarray) -> pa.RecordBatch:
        if least:
            enough = (sums >= least) & (own & np.uint64(0xFFFF) > 0)
            own, sums = own[enough], sums[enough]
        ends = np.searchsorted(own, np.arange(len(keys) + 1).astype(np.uint64) << np.uint64(48))
        return pa.RecordBatch.from_arrays([pa.array(keys[:, 0]), pa.array(keys[:, -1].astype(np.int32)), _packed(own & _PLACE, ends), _packed(sums, ends)], ["leaf", "parts", "places", "held"])

    for new, group, more, weight in slices_:
        if keys is not None and (new[0] != keys[0]).any():
            new, group = np.concatenate((keys, new)), group + 1
        # The last group so far comes first: it may go on here.
        own, which = np.unique(np.concatenate((places, _of_group(group, more))), return_inverse=True)
        sums = np.bincount(which.ravel(), np.concatenate((held, weight)), len(own)).astype(np.int64)
        last = int(np.searchsorted(own, np.uint64(len(new) - 1) << np.uint64(48)))
        if len(new) > 1:
            yield table(new[:-1], own[:last], sums[:last])
        keys, places, held = new[-1:], own[last:] & _PLACE, sums[last:]
    if keys is not None:
        yield table(keys, places, held)


def _keys(batch: pa.RecordBatch, heads: np.ndarray, columns: int) -> np.ndarray:
    return np.stack([batch.column(k).to_numpy()[heads].astype(np.int64) for k in range(columns)], axis=1)


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """By leaf and part: how many documents hold a token at a place."""

    def held() -> Iterator[tuple[np.ndarray, ...]]:
        for batch, group, heads in _groups_of(batches, 3, "tokens"):
            places, size = _places(batch.column(5))
            yield _keys(batch, heads, 3), np.repeat(group, size), places, np.repeat(batch.column(4).to_numpy(), size)

    return _tables(held())


def _add(documents: int):
    """The tables of a leaf's parts as one, of the tokens that enough documents hold at their place."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def held() -> Iterator[tuple[np.ndarray, ...]]:
            for batch, group, heads in _groups_of(batches, 2, "places"):
                places, size = _numbers(batch.column(2), np.uint64)
                yield _keys(batch, heads, 2), np.repeat(group, size), places, _numbers(batch.column(3), np.int64)[0]

        return _tables(held(), documents)

    return run


def _generalise(share: float, most: int):
    """Templates of each line of a leaf, whose table comes first: rare tokens masked, then one more at a time, rarest first, while
    enough of them stay."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(0, np.uint64), np.zeros(0, np.int64)  # of the group that may go on
        for batch, group, heads in _groups_of(batches, 2, "tokens"):
            is_line = batch.column(2).to_numpy() != 0
            lines, tables = batch.filter(pa.array(is_line)), batch.filter(pa.array(~is_line))
            more, size = _numbers(tables.column(5), np.uint64)
            owner = np.repeat(group[~is_line], size)
            counts = _numbers(tables.column(6), np.int64)[0]
            places_of, held_of = _of_group(owner, more), counts
            if is_line[heads[0]]:  # its table came before
                places_of, held_of = np.concatenate((table[0], places_of)), np.concatenate((table[1], held_of))
            if tables.num_rows:
                last = len(more) - int(size[-1])
                table = more[last:], counts[last:]
            places, size = _places(lines.column(5))
            row = np.repeat(np.arange(len(size)), size)
            wanted = _of_group(group[is_line][row], places)
            found = np.minimum(np.searchsorted(places_of, wanted), max(0, len(places_of) - 1))
            held = np.where(places_of[found] == wanted, held_of[found], 0) if len(places_of) else np.zeros(len(wanted), np.int64)
            # Of each line the tokens that have a count, rarest first, and the sums of what stays with ever more of them gone.
            some = np.flatnonzero(held)
            some = some[np.lexsort((held[some], row[some]))]
            row = row[some]
            part = mix(places[some] ^ mix(lines.column(0).to_numpy().view(np.uint64))[row])
            n = np.bincount(row, minlength=len(size))
            ends = np.cumsum(n)
            sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(part)))
            step = np.arange(len(row)) - (ends - n)[row]
            good = n[row] - step >= np.maximum(most, share * size[row])
            left = (sums[ends[row]] - sums[:-1])[good]
            row, step = row[good], step[good]
            template = mix(left ^ size[row].astype(np.uint64)).view(np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(lines.column(3).to_numpy()[row]), pa.array(lines.column(4).to_numpy()[row]), pa.array(step.astype(np.int32)), pa.array(template)], ["key", "n", "step", "template"])

    return run


def templates(lines: DataFrame, *, documents: int, share: float, constants: int, part: int = 50_000, made: list[str] | None = None) -> DataFrame:
    """``key, template``: the templates of each distinct line that ``documents`` documents or more may hold, from the rows of ``parse``.

    The lines of a leaf are counted and generalised in parts of about ``part`` lines. ``made`` gets the path of the table that the result reads.
    """
    n_of = F.count(F.lit(1)).alias("n")
    tasks = shuffle_partitions(lines.sparkSession)
    opened = lines.select("opened", F.posexplode("leaves").alias("k", "leaf")).where(F.expr("shiftright(opened, k) & 1") == 1)
    leaves = cut(opened.groupBy("leaf").agg(n_of).where(F.col("n") >= documents))
    # Distinct lines from here on: copies of a line weigh as many as hold it.
    firsts = lines.where("first").select("key", F.posexplode("leaves").alias("k", "leaf"))
    placed = firsts.join(leaves.withColumnRenamed("n", "met"), "leaf").groupBy("key", "k", "leaf").agg(n_of, F.max("met").alias("met"))
    own = F.coalesce(F.max(F.when(F.col("k") == 0, F.col("met"))), F.lit(0)).alias("own")
    by_key = cut(placed.groupBy("key").agg(F.max("n").alias("n"), own, F.collect_list(F.struct("k", "leaf", "met")).alias("at")))  # lead + 1 leaves a line at most
    # A path with an open place adds nothing where it leads to no more documents than the path without.
    paths = by_key.select("key", "n", "own", F.explode("at").alias("x")).where("x.k = 0 OR x.met > own").select("key", "n", "x.leaf")
    coded = lines.where("first").join(by_key.select("key"), "key", "left_semi").groupBy("key").agg(F.first("tokens").alias("tokens"))
    early: list[str] = []
    placed = put(paths.join(coded.where(F.length("tokens") > 2 * constants), "key").select("leaf", "key", "n", "tokens"), early)
    sizes = placed.groupBy("leaf").agg(F.ceil(F.count(F.lit(1)) / part).cast("int").alias("parts"))
    dealt = placed.join(sizes, "leaf").select("leaf", F.pmod("key", F.col("parts")).cast("int").alias("part"), "parts", "key", "n", "tokens")
    table = "leaf long, parts int, places binary, held binary"
    counted = dealt.repartition(tasks, "leaf", "part").sortWithinPartitions("leaf", "part").mapInArrow(_count, table)
    summed = counted.repartition(tasks, "leaf").sortWithinPartitions("leaf").mapInArrow(_add(documents), table)
    none = lambda kind: F.lit(None).cast(kind)
    tables = summed.select("leaf", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.lit(0).alias("kind"), none("long"), none("long"), "places", "held")
    both = dealt.select("leaf", "part", F.lit(1).alias("kind"), "key", "n", "tokens", none("binary").alias("held")).union(tables)
    steps = both.repartition(tasks, "leaf", "part").sortWithinPartitions("leaf", "part", "kind").mapInArrow(_generalise(share, constants), "key long, n long, step int, template long")
    steps = put(steps.union(by_key.where("own > 0").select("key", "n", F.lit(-1), "key")), made)
    forget(lines.sparkSession, early)
    drop(leaves, by_key)
    support = cut(steps.groupBy("template").agg(F.sum("n").alias("support")).where(F.col("support") >= documents))
    # Of the templates of a line those that more lines meet in than in the one before.
    best = steps.join(support, "template").groupBy("key", "support").agg(F.min(F.struct("step", "template")).alias("x"))
    return best.select("key", F.col("x.template").alias("template")).distinct()


def recurring_lines(docs: DataFrame, *, lead: int = 3, least: int = 4, documents: int = 5, alike: float = 0.65, share: float = 0.5, constants: int = 5) -> DataFrame:
    """Lines that belong to recurring templates: ``doc`` (hash of id and text), ``line`` (from 0), ``template``."""
    ship(docs.sparkSession)
    rows = docs.select(_doc().alias("doc"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    made: list[str] = []
    lines = put(rows.mapInArrow(_lines(lead, least), _LINES), made)
    found = templates(lines, documents=documents, share=share, constants=constants, made=made)
    met = cut(lines.select("doc", "line", "key", "sigs").join(found, "key").select("doc", "line", "sigs", "template"))
    forget(docs.sparkSession, made)
    once = met.groupBy("template", "doc").agg(F.min("sigs").alias("sigs"))

    size = once.groupBy("template").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= documents)
    values = once.select("template", F.posexplode("sigs").alias("k", "sig")).groupBy("template", "k", "sig").agg(F.count(F.lit(1)).alias("n"))
    shares = values.groupBy("template", "k").agg(F.max("n").alias("most")).groupBy("template").agg(F.sum("most").alias("most"))
    judged = cut(size.join(shares, "template").select("template", (F.col("most") <= alike * len(_SEEDS) * F.col("n")).alias("bad")))
    copied = _groups(once.join(judged.where(~F.col("bad")), "template", "left_semi"), documents)
    bad = judged.where("bad").select("template").union(copied)
    return met.join(cut(bad.select("template")), "template").select("doc", "line", "template")


def _groups(once: DataFrame, documents: int) -> DataFrame:
    """Templates that ``documents`` groups of look-alike documents or more hold, each group counted once."""
    whole = cut(once.select("template", "sigs").distinct())
    enough = cut(whole.groupBy("template").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= documents).select("template"))
    each = whole.join(enough, "template", "left_semi").select("template", F.xxhash64("sigs").alias("text"), F.posexplode("sigs").alias("k", "sig"))
    # Written out, so that the join shuffles both sides and a value that many documents hold can be split.
    shared = cut(each.groupBy("template", "k", "sig").agg(F.count(F.lit(1)).alias("n")).where("n > 1"))
    alike = each.join(shared, ["template", "k", "sig"], "left").groupBy("template", "text").agg(F.max(F.coalesce("n", F.lit(1))).alias("n"))
    return alike.groupBy("template").agg(F.sum(1 / F.col("n")).alias("n")).where(F.col("n") > documents - 1e-6).select("template")


def _doc():
    return F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.coalesce(F.col("text").cast("string"), F.lit("")))


def _strip(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        names = batch.schema.names
        text, drop = batch.column(names.index("text")).to_pylist(), batch.column(names.index("drop")).to_pylist()
        n_lines, n_dropped, out = [], [], []
        for t, d in zip(text, drop, strict=True):
            lines, gone = (t or "").split("\n"), set(d or ())
            n_lines.append(len(lines) if t else 0)
            n_dropped.append(len(gone))
            out.append(t if not gone else "\n".join(x for k, x in enumerate(lines) if k not in gone))
        keep = [k for k, name in enumerate(names) if name not in ("text", "drop")]
        yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in keep), pa.array(out, pa.string()), pa.array(n_lines, pa.int64()), pa.array(n_dropped, pa.int64())], [*(names[k] for k in keep), "text", "n_lines", "n_dropped"])


def drop_lines(docs: DataFrame, *, keep: tuple[str, ...] = (), lead: int = 3, least: int = 4, documents: int = 5, alike: float = 0.65, share: float = 0.5, constants: int = 5) -> DataFrame:
    """``doc_id``, the columns named in ``keep``, ``text`` without its recurring lines, ``n_lines`` and ``n_dropped``.

    ``docs``: ``doc_id`` and ``text``. Lines end at ``\\n``; lines of fewer than ``least`` words always stay, and a text whose lines all
    go becomes empty. A template recurs when it is met in ``documents`` documents or more, of which no more than the share ``alike``
    look like copies of one another, or in ``documents`` groups of such copies or more (see above). Of a template with fields ``share`` of the tokens and ``constants`` of
    them at least are fixed; ``lead`` tokens lead to a leaf. Null text stays null. One row per input row; rows that repeat id and
    text count once and fare alike.
    """
    gone = recurring_lines(docs, lead=lead, least=least, documents=documents, alike=alike, share=share, constants=constants).groupBy("doc").agg(F.collect_set("line").alias("drop"))
    rows = docs.select(_doc().alias("doc"), "doc_id", *keep, F.col("text").cast("string").alias("text"))
    joined = rows.join(cut(gone), "doc", "left").drop("doc")
    others = [f"`{f.name}` {f.dataType.simpleString()}" for f in joined.schema if f.name not in ("text", "drop")]
    return joined.mapInArrow(_strip, ", ".join([*others, "text string", "n_lines long", "n_dropped long"]))
