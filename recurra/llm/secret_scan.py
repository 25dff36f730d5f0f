"""Secrets, told apart from copied examples by how many owners and repositories hold them. DataFrame expressions only.

Every candidate value is hashed and counted over the whole corpus by distinct repositories and owners. A value that several
owners hold is an example that was copied around, and so is one that a single owner has in many repositories, where equal
texts count once; one that a single owner holds in few of them and that looks random, not like a placeholder, is live. That
goes for the values of the base patterns as well. Their spans always stand; beyond them, other key-like strings become spans
where they are live.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from recurra.llm.common import cut
from recurra.llm.native_spans import listed, number, spans, within

#: Kinds in order: three base patterns, then what the method adds. Fixed values.
KINDS = ("assign", "access", "hex", "key")
ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
#: Looking for the least length only gives the same spans as looking at every run: a shorter run holds none.
ACCESS, HEX = r"AKIA[A-Z0-9]{16,}+", r"(?<![0-9a-f])[0-9a-f]{24,}+"
#: Where none of these words is, nothing is assigned.
_NAMES = r"[pP](?i:assw)|[sS](?i:ecret)|[tT](?i:oken)|[aA](?i:pi_?key)"
#: Key-like strings: whole runs of 20 to 200 key characters. Looking back where a run begins keeps long runs linear.
KEY = r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{20,200}+(?![A-Za-z0-9+/_=-])"
#: What placeholders say; fixed values.
PLACEHOLDER = r"(?i)example|sample|dummy|placeholder|changeme|your|test|xxx|1234|abcd"


def base_spans(text: Column) -> Column:
    """Leftmost non-overlapping matches per kind: a value of 6 or more, keys of 20 or more, runs of 24 or more."""
    yes = lambda v: F.lit(True)
    assign = within(text, F.rlike(text, F.lit(_NAMES)), spans(text, ASSIGN, 0, lambda v: F.char_length(v) >= 6, group=1))
    access = within(text, F.contains(text, F.lit("AKIA")), spans(text, ACCESS, 1, yes))
    return F.concat(assign, access, within(text, F.rlike(text, F.lit(HEX)), spans(text, HEX, 2, yes)))


def live_looking(value: Column) -> Column:
    """Looks random: letters and digits, at least eight different characters, no words of placeholders."""
    mixed = F.rlike(value, F.lit("[0-9]")) & F.rlike(value, F.lit("[A-Za-z]"))
    return mixed & (F.size(F.array_distinct(F.split(value, ""))) >= 8) & ~F.rlike(value, F.lit(PLACEHOLDER))


def key_like(value: Column) -> Column:
    """At least three digits and three other characters, of eight kinds."""
    digits = F.char_length(F.translate(value, "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz+/_=-", ""))
    distinct = F.size(F.array_distinct(F.split(value, "")))
    return (digits >= 3) & (digits < F.char_length(value) - 2) & (distinct >= 8)


def scan(docs: DataFrame, *, owner: str = "source", repository: str = "doc_id", owners: int = 1, repositories: int = 5) -> DataFrame:
    """Spans of secrets by row: ``doc_id, base, spans, n_live, n_example, held``.

    ``docs``: ``doc_id``, ``text`` (null: empty), ``owner`` and ``repository`` (null counts as one of them). ``base`` and ``spans`` are arrays of
    ``(kind, start, end)`` with kinds as in ``KINDS``, positions in code points, ends exclusive. ``spans`` holds ``base`` and, as
    ``key``, live candidates; key-like strings that overlap a base span are none. Live are values that look so and that at most ``owners`` owners and
    ``repositories`` repositories hold (equal texts count as one repository, near copies by themselves); all others are examples. ``n_live``
    and ``n_example`` count the distinct candidate values of the row, base ones included, by verdict, and ``held`` has
    ``(start, end, kind, owners, repositories, live)`` of every candidate. One row per input row, repeated rows as well; an empty table gives none.
    """
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = docs.select(F.monotonically_increasing_id().alias("row"), "doc_id", F.coalesce(F.col(owner).cast("string"), F.lit("")).alias("owner"), F.xxhash64(F.coalesce(F.col(repository).cast("string"), F.lit(""))).alias("repository"), F.xxhash64(text).alias("copy"), text.alias("text"))
    found = rows.select("row", "doc_id", "owner", "repository", "copy", base_spans(F.col("text")).alias("base"), within(F.col("text"), F.rlike("text", F.lit(KEY)), spans(F.col("text"), KEY, 3, key_like)).alias("more"))
    hashed = lambda a: F.transform(a, lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end"), F.xxhash64(s["value"]).alias("hash"), live_looking(s["value"]).alias("looks")))
    free = F.filter("more", lambda k: ~F.exists("base", lambda b: (b["start"] < k["end"]) & (k["start"] < b["end"])))
    found = found.withColumn("more", free)
    staged = cut(found.select("row", "doc_id", "owner", "repository", "copy", hashed(F.col("base")).alias("base"), hashed(F.col("more")).alias("more")))

    candidates = staged.select("row", "owner", "repository", "copy", F.explode(F.concat("base", "more")).alias("s")).select("row", "owner", "repository", "copy", "s.*")
    # Distinct first, each with a combine before its shuffle; then counts by value.
    by_owner = candidates.select("hash", "owner").distinct().groupBy("hash").agg(F.count(F.lit(1)).alias("n_owners"))
    texts = candidates.groupBy("hash", "copy").agg(F.min("repository").alias("repository"))
    by_repository = texts.select("hash", "repository").distinct().groupBy("hash").agg(F.count(F.lit(1)).alias("n_repositories"))
    # Written out, so that the join below shuffles both sides and a value that many rows hold can be split.
    frequency = cut(by_owner.join(by_repository, "hash"))
    live = F.col("looks") & (F.col("n_owners") <= owners) & (F.col("n_repositories") <= repositories)
    judged = candidates.select("row", "kind", "start", "end", "hash", "looks").join(frequency, "hash").withColumn("live", live)
    span = F.struct("kind", "start", "end")
    by_row = judged.groupBy("row").agg(
        F.array_sort(F.collect_list(F.when((F.col("kind") == 3) & F.col("live"), span))).alias("keys"),
        F.size(F.collect_set(F.when(F.col("live"), F.col("hash")))).cast("long").alias("n_live"),
        F.size(F.collect_set(F.when(~F.col("live"), F.col("hash")))).cast("long").alias("n_example"),
        F.array_sort(F.collect_list(F.struct("start", "end", "kind", F.col("n_owners").alias("owners"), F.col("n_repositories").alias("repositories"), "live"))).alias("held"),
    )
    plain = F.transform("base", lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end")))
    joined = staged.select("row", "doc_id", plain.alias("base")).join(by_row, "row", "left")
    added = F.coalesce("keys", F.array().cast("array<struct<kind:int,start:long,end:long>>"))
    zero = lambda c: F.coalesce(F.col(c), F.lit(0).cast("long")).alias(c)
    none = F.array().cast("array<struct<start:long,end:long,kind:int,owners:long,repositories:long,live:boolean>>")
    return joined.select("doc_id", "base", F.concat("base", added).alias("spans"), zero("n_live"), zero("n_example"), F.coalesce("held", none).alias("held"))


def digests(scanned: DataFrame) -> DataFrame:
    counts = [number(F.col("base"), k).alias(f"n_{KINDS[k]}") for k in range(3)]
    return scanned.select("doc_id", *counts, F.sha2(listed(F.col("base"), KINDS), 256).alias("base_sha256"), listed(F.col("spans"), KINDS).alias("spans"), "n_live", "n_example")


_ASSIGN_SQL = """([Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["'']?\\x20*[:=]\\x20*["'']?([A-Za-z0-9+/_.=-]+)"""


def _raw(kind: int, pattern: str, group: int) -> str:
    return f"SELECT doc_id, owner, text, {kind} AS kind, regexp_split_to_array(text, '{pattern}') AS g, regexp_extract_all(text, '{pattern}') AS m, regexp_extract_all(text, '{pattern}', {group}) AS v FROM t"


#: DuckDB: the same by plain joins, for ids that are not repeated.
SQL = f"""
WITH t AS (SELECT doc_id, coalesce(source, '') AS owner, coalesce(text, '') AS text FROM documents),
raw AS ({_raw(0, _ASSIGN_SQL, 2)} UNION ALL {_raw(1, "AKIA[A-Z0-9]+", 0)} UNION ALL {_raw(2, "[0-9a-f]+", 0)} UNION ALL {_raw(3, "[A-Za-z0-9+/_=-]+", 0)}),
lengths AS (SELECT doc_id, owner, text, kind, m, v, list_transform(g, lambda x: length(x)) AS lg, list_transform(m, lambda x: length(x)) AS lm FROM raw),
wanted AS (
  SELECT * FROM (SELECT doc_id, owner, text, kind, m[i] AS m, v[i] AS v, i, lg, lm FROM (SELECT *, unnest(range(1, len(m) + 1)) AS i FROM lengths))
  WHERE CASE kind WHEN 0 THEN length(v) >= 6 WHEN 1 THEN length(v) >= 20 WHEN 2 THEN length(v) >= 24
    ELSE length(v) BETWEEN 20 AND 200 AND length(regexp_replace(v, '[^0-9]', '', 'g')) >= 3 AND length(regexp_replace(v, '[^0-9]', '', 'g')) < length(v) - 2
      AND len(list_distinct(string_split(v, ''))) >= 8 END
), every AS (
  SELECT doc_id, owner, text, kind, v, s, s + length(m) AS e FROM (SELECT *, list_sum(lg[1:i]) + coalesce(list_sum(lm[1:i - 1]), 0) AS s FROM wanted)
), cand AS (
  SELECT * FROM every k WHERE kind < 3 OR NOT EXISTS (SELECT 1 FROM every b WHERE b.kind < 3 AND b.doc_id = k.doc_id AND b.s < k.e AND k.s < b.e)
), freq AS (SELECT v, count(DISTINCT owner) <= 1 AND count(DISTINCT text) <= 5 AND regexp_matches(v, '[0-9]') AND regexp_matches(v, '[A-Za-z]')
  AND len(list_distinct(string_split(v, ''))) >= 8 AND NOT regexp_matches(v, '(?i)example|sample|dummy|placeholder|changeme|your|test|xxx|1234|abcd') AS live FROM cand GROUP BY v),
j AS (SELECT cand.doc_id, cand.kind, cand.v, cand.s, cand.e, live FROM cand JOIN freq USING (v)),
kept AS (SELECT * FROM j WHERE kind < 3 OR live),
named AS (SELECT *, ['assign', 'access', 'hex', 'key'][kind + 1] || ':' || s || ':' || e AS span FROM kept),
spans AS (SELECT doc_id, count(*) FILTER (kind = 0) AS n_assign, count(*) FILTER (kind = 1) AS n_access, count(*) FILTER (kind = 2) AS n_hex,
  string_agg(span, ',' ORDER BY s, kind) FILTER (kind < 3) AS base, string_agg(span, ',' ORDER BY s, kind) AS spans FROM named GROUP BY doc_id),
verdicts AS (SELECT doc_id, count(DISTINCT v) FILTER (live) AS n_live, count(DISTINCT v) FILTER (NOT live) AS n_example FROM j GROUP BY doc_id)
SELECT t.doc_id, coalesce(n_assign, 0) AS n_assign, coalesce(n_access, 0) AS n_access, coalesce(n_hex, 0) AS n_hex, sha256(coalesce(base, '')) AS base_sha256,
  coalesce(spans, '') AS spans, coalesce(n_live, 0) AS n_live, coalesce(n_example, 0) AS n_example
FROM t LEFT JOIN spans USING (doc_id) LEFT JOIN verdicts USING (doc_id)
"""
