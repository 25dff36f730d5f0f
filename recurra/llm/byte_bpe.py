"""Byte-level BPE encoding and decoding with DuckDB queries inside each partition.

Texts are cut by the tokenizer's pattern; every distinct piece that a worker has not met lately goes to a recursive query.
There a piece is rows (position, token): each step joins neighbours with the merge table and contracts each piece's pair of
least rank, the leftmost of equal ones, until no piece has a pair left. Decoding joins token ids with the vocabulary and
aggregates the bytes in order.

A step of the first recursion contracts one pair of each piece. Pieces of more than ``SHORT`` bytes (runs of letters or marks
without a break) would need very many such steps, so theirs contract all places of the pair of least rank at once: from
the left, without overlaps, and only the leftmost where a new token could make a pair of a still lower rank with a neighbour,
which would come before the next place. So both make the same contractions in the same order.
"""

from __future__ import annotations

import base64
import gc
import re
import threading
from collections.abc import Iterator
from contextlib import contextmanager

import duckdb
import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from recurra.llm.common import give_back, slices
from recurra.shipping import ship

SHORT = 64
_KEPT = 250_000
_BATCH = 4 << 20
#: Bytes of long pieces contracted together, tokens that the steps of one recursion may keep, and ids decoded together.
_LONG_BATCH = 1 << 17
_STEP_TOKENS = 1 << 22
_DECODED = 1 << 21

_ENCODE = """
WITH RECURSIVE steps(word, tokens, live) AS (
  SELECT word, tokens, true FROM pieces
  UNION ALL
  SELECT * FROM (
    WITH rows AS (
      SELECT word, unnest(tokens) AS token, unnest(tokens[2:]) AS next, generate_subscripts(tokens, 1) AS pos FROM steps WHERE live
    ), best AS (
      SELECT word, min((made::BIGINT << 32) + pos) AS best FROM rows JOIN merges ON one = token AND two = next GROUP BY word
    )
    SELECT s.word, CASE WHEN best IS NULL THEN tokens
        ELSE tokens[:(best & 4294967295) - 1] || [(best >> 32)::INTEGER] || tokens[(best & 4294967295) + 2:] END, best IS NOT NULL
    FROM steps s LEFT JOIN best USING (word) WHERE s.live
  )
)
SELECT tokens FROM steps WHERE NOT live ORDER BY word
"""
#: The same with all places of a step at once. ``early``: merges of a lower rank than one of their parts. After ``most`` steps the
#: rows that are still live come back as they are, so that what the recursion keeps stays small.
_ENCODE_LONG = """
WITH RECURSIVE steps(word, tokens, live, step) AS (
  SELECT word, tokens, true, 0 FROM pieces
  UNION ALL
  SELECT * FROM (
    WITH now AS (SELECT * FROM steps WHERE live AND step < {most}),
    rows AS (SELECT word, unnest(tokens) AS token, unnest(tokens[2:]) AS next, generate_subscripts(tokens, 1) AS pos FROM now),
    met AS (SELECT word, pos, made FROM rows JOIN merges ON one = token AND two = next),
    best AS (SELECT word, min(made) AS made FROM met GROUP BY word),
    runs AS (SELECT word, pos, made, pos - row_number() OVER (PARTITION BY word ORDER BY pos) AS run FROM met JOIN best USING (word, made)),
    places AS (SELECT word, pos, made FROM (SELECT *, row_number() OVER (PARTITION BY word, run ORDER BY pos) AS k FROM runs) WHERE k % 2 = 1),
    near AS (SELECT p.*, n.tokens[p.pos - 1] AS before, n.tokens[p.pos + 2] AS after FROM places p JOIN now n USING (word)),
    hasty AS (
      SELECT word FROM near JOIN early e ON e.two = near.made AND e.one IN (before, near.made) AND e.made < near.made
      UNION SELECT word FROM near JOIN early e ON e.one = near.made AND e.two = after AND e.made < near.made
    ),
    firsts AS (SELECT word, min(pos) AS pos FROM places WHERE word IN (SELECT word FROM hasty) GROUP BY word),
    taken AS (
      SELECT word, pos, made FROM places WHERE word NOT IN (SELECT word FROM hasty)
      UNION ALL SELECT word, pos, made FROM places JOIN firsts USING (word, pos)
    ),
    made AS (
      SELECT r.word, list(coalesce(t.made, r.token) ORDER BY r.pos) AS tokens
      FROM rows r LEFT JOIN taken t ON t.word = r.word AND t.pos = r.pos LEFT JOIN taken b ON b.word = r.word AND b.pos = r.pos - 1
      WHERE b.pos IS NULL GROUP BY r.word
    )
    SELECT word, coalesce(made.tokens, n.tokens), best.made IS NOT NULL, n.step + 1 FROM now n LEFT JOIN best USING (word) LEFT JOIN made USING (word)
  )
)
SELECT word, tokens, live FROM steps WHERE NOT live OR step = {most} ORDER BY word
"""
_DECODE = "SELECT doc, string_agg(hex, '' ORDER BY pos) AS hex FROM ids JOIN vocabulary USING (token) GROUP BY doc"


def load_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as lines:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}


class Codec:
    """Encoder and decoder of one worker: a DuckDB connection with the tables, and the pieces met lately."""

    def __init__(self, ranks: dict[bytes, int], pattern: str, short: int = SHORT, kept: int = _KEPT):
        self.ranks, self.pattern, self.short, self.kept = ranks, regex.compile(pattern), short, kept
        self.by_space = pattern == default_vocabulary()[1]
        self.new: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}
        self.bytes = np.array([ranks[bytes([b])] for b in range(256)], np.int32)
        self.db = duckdb.connect(config={"threads": 1, "memory_limit": "512MB", "temp_directory": "", "preserve_insertion_order": False})
        cuts = [(ranks.get(t[:k]), ranks.get(t[k:]), made) for t, made in ranks.items() for k in range(1, len(t))]
        one, two, made = zip(*(c for c in cuts if c[0] is not None and c[1] is not None), strict=True)
        self._table("merges", {"one": pa.array(one, pa.int32()), "two": pa.array(two, pa.int32()), "made": pa.array(made, pa.int32())})
        self.db.execute("CREATE TABLE early AS SELECT * FROM merges WHERE made < one OR made < two")
        self._table("vocabulary", {"token": pa.array(list(ranks.values()), pa.int32()), "hex": [t.hex() for t in ranks]})

    def _table(self, name: str, columns: dict) -> None:
        self.db.register("source", pa.table(columns))
        self.db.execute(f"CREATE TABLE {name} AS SELECT * FROM source")
        self.db.unregister("source")

    def _contract(self, pieces: list[list[int]], most: int) -> list[list[int]]:
        """Tokens of long pieces, from those of their bytes."""
        out, todo = list(pieces), np.arange(len(pieces))
        while len(todo):
            self.db.register("pieces", pa.table({"word": todo.astype(np.int32), "tokens": pa.array([out[k] for k in todo], pa.list_(pa.int32()))}))
            found = self.db.sql(_ENCODE_LONG.format(most=most)).to_arrow_table()
            self.db.unregister("pieces")
            for k, tokens in zip(found.column("word").to_pylist(), found.column("tokens").to_pylist(), strict=True):
                out[k] = tokens
            todo = found.column("word").to_numpy()[found.column("live").to_numpy()]
        return out

    def _learn(self, pieces: set[str]) -> dict[str, bytes]:
        """Token ids, as packed little-endian 32-bit integers, of pieces not met lately."""
        out: dict[str, bytes] = {}
        ask: list[tuple[str, bytes]] = []
        long: list[tuple[str, bytes]] = []
        for p in pieces:
            raw = p.encode()
            if (whole := self.ranks.get(raw)) is not None:
                out[p] = whole.to_bytes(4, "little")
            else:
                (long if len(raw) > self.short else ask).append((p, raw))
        while long:
            part = [long.pop()]
            size = len(part[0][1])
            while long and size + len(long[-1][1]) <= _LONG_BATCH:
                part.append(long.pop())
                size += len(part[-1][1])
            for (p, _), tokens in zip(part, self._contract([self.bytes[np.frombuffer(raw, np.uint8)] for _, raw in part], max(4, min(64, _STEP_TOKENS // size))), strict=True):
                out[p] = np.array(tokens, "<u4").tobytes()
        ask.sort(key=lambda x: len(x[1]))
        for at in range(0, len(ask), 40_000):
            part = ask[at : at + 40_000]
            ends = np.cumsum([0, *(len(raw) for _, raw in part)]).astype(np.int32)
            flat = np.frombuffer(b"".join([raw for _, raw in part]), np.uint8)
            self.db.register("pieces", pa.table({"word": np.arange(len(part), dtype=np.int32), "tokens": pa.ListArray.from_arrays(pa.array(ends), pa.array(self.bytes[flat]))}))
            found = self.db.sql(_ENCODE).to_arrow_table().column("tokens").combine_chunks()
            self.db.unregister("pieces")
            ids, ends = found.flatten().to_numpy(zero_copy_only=False).astype("<u4").tobytes(), [0, *(np.cumsum(found.value_lengths().to_numpy()) * 4).tolist()]
            for k, (p, _) in enumerate(part):
                out[p] = ids[ends[k] : ends[k + 1]]
        return out

    def _runs(self, text: str) -> list[str]:
        """Cut before each space that a non-space follows. The default pattern never joins across these places."""
        if "\0" not in text and re.search(r" (?!\S)", text) is None:
            return text.replace(" ", "\0 ").split("\0")
        return re.split(r"(?=(?<!^) \S)", text)

    def encode(self, texts: list[str]) -> list[bytes]:
        """Packed ids of each text."""
        if len(self.new) > self.kept:
            self.old, self.new = self.new, {}
        # Runs are remembered whole; only for the default pattern is it known where texts can be cut into them.
        cut = [self._runs(t) if self.by_space else [m[0] for m in self.pattern.finditer(t)] for t in texts]
        new, old = self.new, self.old
        wanted = set().union(*cut).difference(new)
        for r in wanted.intersection(old):
            new[r] = old[r]
        wanted.difference_update(new)
        found = self.pattern.findall
        missing = {r: found(r) if self.by_space else [r] for r in wanted}
        # Pieces that are runs themselves are learnt under the same name; the others are needed for this batch only or kept, too.
        unknown = set().union(*missing.values()).difference(new)
        for p in unknown.intersection(old):
            new[p] = old[p]
        unknown.difference_update(new)
        new.update(self._learn(unknown))
        for r, pieces in missing.items():
            if len(pieces) != 1:
                new[r] = b"".join([new[p] for p in pieces])
        known = new.__getitem__
        return [b"".join(map(known, runs)) for runs in cut]

    def decode(self, ids: list[bytes]) -> list[bytes]:
        """Bytes of each row of packed ids. An id outside the vocabulary is an error."""
        n = np.array([len(x) // 4 for x in ids])
        flat = np.frombuffer(b"".join(ids), "<u4").astype(np.int32)
        out = [b""] * len(ids)
        if len(flat):
            if flat.min() < 0 or flat.max() >= len(self.ranks):
                raise ValueError("a token id is not in the vocabulary")
            self.db.register("ids", pa.table({"doc": np.repeat(np.arange(len(ids), dtype=np.int32), n), "pos": np.arange(len(flat), dtype=np.int32), "token": flat}))
            found = self.db.sql(_DECODE).to_arrow_table()
            self.db.unregister("ids")
            for doc, text in zip(found.column("doc").to_pylist(), found.column("hex").to_pylist(), strict=True):
                out[doc] = bytes.fromhex(text)
        return out


_codecs = threading.local()


@contextmanager
def _codec(path: str, pattern: str, kept: int, hold: bool) -> Iterator[Codec]:
    """One codec per worker and vocabulary; workers serve many tasks, and give its memory back between them unless ``hold``."""
    made = getattr(_codecs, "made", None)
    if made is None or made[0] != (path, pattern, kept):
        _codecs.made = made = ((path, pattern, kept), Codec(load_ranks(path), pattern, kept=kept))
    try:
        yield made[1]
    finally:
        if not hold:
            made[1].db.close()
            _codecs.made = made = None
            gc.collect()
        give_back()


def default_vocabulary() -> tuple[str, str]:
    """File and pattern of the public 50k byte-level vocabulary."""
    from recurra import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def encode(docs: DataFrame, path: str | None = None, pattern: str | None = None, *, kept: int = _KEPT, batch: int = _BATCH, hold: bool = True) -> DataFrame:
    """``doc_id, n_tokens, ids`` of each row: ids packed as little-endian unsigned 32-bit integers.

    ``docs``: ``doc_id`` and ``text`` (null: empty, no ids). No special tokens; their strings are ordinary text. ``path`` names a
    rank file that the executors can read; the default is the installed public vocabulary. Narrow: no shuffle. ``kept`` (pieces
    remembered), ``batch`` (bytes of text at a time) and ``hold`` (keep both between tasks) trade a worker's memory for time.
    """
    return _coded(docs, path, pattern, kept, batch, hold, False)


def round_trip(docs: DataFrame, path: str | None = None, pattern: str | None = None, *, kept: int = _KEPT, batch: int = _BATCH, hold: bool = True) -> DataFrame:
    """``decode(encode(docs))`` with both steps in one worker, which then holds one set of tables for both."""
    return _coded(docs, path, pattern, kept, batch, hold, True)


def _coded(docs: DataFrame, path: str | None, pattern: str | None, kept: int, batch_bytes: int, hold: bool, back: bool) -> DataFrame:
    where, how = default_vocabulary()
    where, how = path or where, pattern or how
    names = ["doc_id", "n_tokens", "ids", *(["decoded"] if back else [])]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with _codec(where, how, kept, hold) as codec:
            for batch in slices(batches, limit=batch_bytes):
                ids = codec.encode([t or "" for t in batch.column(1).to_pylist()])
                columns = [batch.column(0), pa.array([len(x) // 4 for x in ids], pa.int64()), pa.array(ids, pa.binary())]
                if back:
                    columns.append(pa.array(_decoded(codec, ids), pa.binary()))
                yield pa.RecordBatch.from_arrays(columns, names)

    kinds = {"doc_id": "long", "n_tokens": "long", "ids": "binary", "decoded": "binary"}
    ship(docs.sparkSession)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return rows.mapInArrow(run, ", ".join(f"{n} {kinds[n]}" for n in names))


def decode(encoded: DataFrame, path: str | None = None, pattern: str | None = None, *, hold: bool = True) -> DataFrame:
    """The rows of ``encode`` with ``decoded``, the bytes that the ids stand for. Null ids: empty."""
    where, how = default_vocabulary()
    where, how = path or where, pattern or how

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with _codec(where, how, _KEPT, hold) as codec:
            for batch in batches:
                back = _decoded(codec, [x or b"" for x in batch.column(2).to_pylist()])
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(back, pa.binary())], ["doc_id", "n_tokens", "ids", "decoded"])

    ship(encoded.sparkSession)
    return encoded.select("doc_id", "n_tokens", "ids").mapInArrow(run, "doc_id long, n_tokens long, ids binary, decoded binary")


def _decoded(codec: Codec, ids: list[bytes]) -> list[bytes]:
    """Decode some rows at a time, longer ones in parts: few aggregations, bounded memory."""
    parts = [(row, x[k : k + _DECODED]) for row, x in enumerate(ids) for k in range(0, max(1, len(x)), _DECODED)]
    out: list[list[bytes]] = [[] for _ in ids]
    at = 0
    while at < len(parts):
        end, size = at, 0
        while end < len(parts) and (end == at or size + len(parts[end][1]) <= _DECODED):
            size += len(parts[end][1])
            end += 1
        for (row, _), text in zip(parts[at:end], codec.decode([x for _, x in parts[at:end]]), strict=True):
            out[row].append(text)
        at = end
    return [b"".join(x) for x in out]


def digests(decoded: DataFrame) -> DataFrame:
    return decoded.select("doc_id", "n_tokens", F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))
