"""Personal data: wide candidate generators, boosted trees over format and context, calibrated thresholds.

Base patterns with their checks (address parts, check digit, number of digits) always stand. Beside them generators propose
overlapping candidates that need not pass a check: wide ones, and narrow ones within them, so that a number is also proposed
where a base match runs on into its neighbours and fails. A candidate of the corpus is a good example if it is a base span of its
family, a bad one if it meets none, and none at all if it meets one in part; its features are format and context only, never the
check. All features have a few levels, so the corpus is summed into combinations of levels, from which trees are grown; they
become one CASE expression, so scoring stays in the JVM. Thresholds per family are the least scores that are precise enough
on held-out documents. DataFrame expressions only.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from recurra.llm.common import cut
from recurra.llm.native_spans import SPAN, listed, number, spans, within
from recurra.llm.quality_trees import Trees, fit

#: Base kinds in order, then what the method adds, by family; fixed values.
KINDS = ("email", "ip", "card", "phone", "likely_email", "likely_ip", "likely_card", "likely_phone")
#: Looking back only at the end of the last match or where a run begins leaves the matches as they are and long runs linear;
#: possessive repetition takes no stack for each turn.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
#: Generators: anything around an at sign; dotted numbers; digits with single marks between; digits with marks after plus or parenthesis.
WIDE = (
    r"(?:\G|(?<![^\x20\x09-\x0D@]))[^\x20\x09-\x0D@]++@[^\x20\x09-\x0D@]++",
    r"[0-9]++(?:\.[0-9]++){2,}+",
    r"[0-9](?:[\x20.-]?[0-9]){8,}+",
    r"[+(][0-9](?:[\x20().-]{0,2}[0-9]){6,}+",
)
#: (family, pattern): an address of four parts, digits in one run or in fours, a country with three, three and four digits.
NARROW = (
    (1, r"(?<![0-9.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?![0-9.])"),
    (2, r"(?<![0-9])[0-9]{13,19}+(?![0-9])"),
    (2, r"(?<![0-9])[0-9]{4}(?:[\x20-][0-9]{4}){3}(?![0-9])"),
    (3, r"\+[0-9]{1,3}[\x20.-]?\(?[0-9]{3}\)?[\x20.-]?[0-9]{3}[\x20.-]?[0-9]{4}(?![0-9])"),
)
_DIGITS = "0123456789"


def _digits(value: Column) -> Column:
    return F.translate(value, " ().-+", "")


def luhn(digits: Column) -> Column:
    """The check digit holds: every second digit from the right counts double, less nine beyond nine."""
    each = F.transform(F.split(F.reverse(digits), ""), lambda d: d.cast("int"))
    total = F.aggregate(F.transform(each, lambda d, i: F.when(i % 2 == 0, d).otherwise(d * 2 - F.when(d > 4, 9).otherwise(0))), F.lit(0), lambda a, d: a + F.coalesce(d, F.lit(0)))
    return total % 10 == 0


def address_parts(value: Column) -> Column:
    """Every part is at most 255, however many zeros lead."""
    lead = lambda p: F.regexp_replace(p, "^0+", "")
    return F.forall(F.split(value, r"\."), lambda p: (F.char_length(lead(p)) <= 3) & (F.coalesce(F.substring(lead(p), 1, 3).cast("int"), F.lit(0)) <= 255))


def base_spans(text: Column) -> Column:
    yes = lambda v: F.lit(True)
    n = lambda v: F.char_length(_digits(v))
    return F.concat(
        within(text, F.contains(text, F.lit("@")), spans(text, EMAIL, 0, yes)),
        within(text, F.contains(text, F.lit(".")), spans(text, IP, 1, address_parts)),
        spans(text, CARD, 2, lambda v: n(v).between(16, 19) & luhn(_digits(v))),
        within(text, F.contains(text, F.lit("+")), spans(text, PHONE, 3, lambda v: n(v).between(8, 15))),
    )


def candidates(text: Column) -> Column:
    """Overlapping proposals of four families, none of which needs to pass a check."""
    yes = lambda v: F.lit(True)
    at, plus = F.contains(text, F.lit("@")), F.contains(text, F.lit("+"))
    wide = [within(text, at if k == 0 else F.rlike(text, F.lit(p)), spans(text, p, k, yes)) for k, p in enumerate(WIDE)]
    narrow = [within(text, plus if k == 3 else F.rlike(text, F.lit(p)), spans(text, p, k, yes)) for k, p in NARROW]
    return F.array_distinct(F.concat(*wide, *narrow))


FEATURES = ("family", "length", "digits", "marks", "letters", "dots", "plus", "before", "after", "cue", "first")
_CUES = r"(?i)(mail|call|tel|phone|mobile|fax|contact|card|visa|pay|ip|host|addr|server)[^A-Za-z]{0,3}$"


def _features(text: Column, s: Column) -> Column:
    """A small integer for each of ``FEATURES``."""
    value = s["value"]
    level = lambda c, *cuts: sum(((c >= k).cast("int") for k in cuts), F.lit(0))
    digits = F.char_length(value) - F.char_length(F.translate(value, _DIGITS, ""))
    dots = F.char_length(value) - F.char_length(F.translate(value, ".", ""))
    marks = F.char_length(value) - F.char_length(F.translate(value, " ()-", ""))
    near = F.substring(text, F.greatest(F.lit(1), (s["start"] - 11).cast("int")), F.least(F.lit(12), s["start"].cast("int")))
    before, after = F.substring(text, s["start"].cast("int"), F.lit(1)), F.substring(text, (s["end"] + 1).cast("int"), F.lit(1))
    side = lambda c, out: F.when(out | (c == ""), 0).when(c.rlike(r"^[\x20\x09-\x0D]"), 1).when(c.rlike("^[0-9]"), 2).when(c.rlike(r"^\p{L}"), 3).otherwise(4)
    return F.array(
        s["kind"],
        level(F.char_length(value), 10, 13, 16, 17, 20, 24),
        level(digits, 1, 4, 9, 12, 15, 16, 17, 20),
        level(marks, 1, 2, 3, 4, 6),
        F.rlike(value, F.lit(r"\p{L}")).cast("int"),
        level(dots, 1, 2, 3, 4),
        F.startswith(value, F.lit("+")).cast("int"),
        side(before, s["start"] == 0),
        side(after, F.lit(False)),
        F.rlike(F.when(s["start"] > 0, near).otherwise(F.lit("")), F.lit(_CUES)).cast("int"),
        F.when(s["kind"] == 2, F.coalesce(F.substring(value, 1, 1).cast("int"), F.lit(0)) + 1).otherwise(0),
    )


def as_column(model: Trees, x: list[Column]) -> Column:
    """The trees' margin as one expression."""

    def walk(t: int, node: int, inner: int) -> Column:
        if node >= inner:
            return F.lit(float(model.value[t, node - inner]))
        if not np.isfinite(model.cut[t, node]):
            return walk(t, 2 * node + 1, inner)
        return F.when(x[model.feature[t, node]] > float(model.cut[t, node]), walk(t, 2 * node + 2, inner)).otherwise(walk(t, 2 * node + 1, inner))

    total = F.lit(float(model.base))
    for t in range(len(model.value)):
        total = total + walk(t, 0, model.feature.shape[1])
    return total


_BUCKETS = 2000


def learn(staged: DataFrame, *, trees: int = 24, depth: int = 3, precision: float = 0.95, sample: int = 50_000) -> tuple[Trees, dict[int, float]]:
    """Trees from the ``sample`` most frequent combinations of levels, and thresholds for each family from all held-out candidates.

    A threshold is the least score from which on the share of good ones, less a doubt that shrinks with their number, (good + 1)
    / (all + 2), is ``precision`` or more. A family for which there is none gets no threshold. Both tables that reach the driver are bounded.
    """
    rows = staged.select("fold", F.explode("candidates").alias("c")).select("fold", "c.x", "c.label").where("label IS NOT NULL")
    good, bad = F.sum("label").alias("good"), F.sum(1 - F.col("label")).alias("bad")
    table = rows.where("fold > 0").groupBy("x").agg(good, bad).orderBy(F.desc(F.col("good") + F.col("bad")), "x").limit(sample).collect()
    x = np.array([list(r.x) for r in table for _ in (0, 1)], float).reshape(-1, len(FEATURES))
    y, w = np.array([k for _ in table for k in (1.0, 0.0)]), np.array([float(n) for r in table for n in (r.good, r.bad)])
    model = fit(x[w > 0], y[w > 0], trees=trees, depth=depth, bins=16, weight=w[w > 0])
    held = rows.where("fold = 0").groupBy(F.col("x")[0].alias("family"), _bucket(score_of(model, F.col("x"))).alias("bucket")).agg(good, bad).collect()
    limits = {}
    for family in range(4):
        own = sorted(((r.bucket, r.good, r.bad) for r in held if r.family == family), reverse=True)
        hits = all_ = 0
        for bucket, n, m in own:
            hits, all_ = hits + n, all_ + n + m
            if hits + 1 >= precision * (all_ + 2):
                limits[family] = bucket
    return model, limits


def score_of(model: Trees, x: Column) -> Column:
    return 1 / (1 + F.exp(-as_column(model, [x[k] for k in range(len(FEATURES))])))


def _bucket(score: Column) -> Column:
    return F.floor(score * _BUCKETS).cast("int")


def scan(docs: DataFrame, **how) -> DataFrame:
    """Spans of personal data by row: ``doc_id, base, spans``.

    ``docs``: ``doc_id`` and ``text`` (null: empty). Arrays of ``(kind, start, end)`` with kinds as in ``KINDS``, positions in code points, ends
    exclusive. ``spans`` holds ``base`` and the candidates above their family's threshold that overlap neither a base
    span nor a chosen candidate of a higher score. One row per input row, repeated rows as well; an empty table gives none.
    """
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    fold = F.pmod(F.xxhash64(F.col("text")), F.lit(5)) > 0  # copies fall into one fold
    rows = docs.select(F.monotonically_increasing_id().alias("row"), "doc_id", text.alias("text"))
    found = rows.select("row", "doc_id", "text", fold.cast("int").alias("fold"), base_spans(F.col("text")).alias("base"), candidates(F.col("text")).alias("wide"))
    same = lambda c: F.exists("base", lambda b: (b["kind"] == c["kind"]) & (b["start"] == c["start"]) & (b["end"] == c["end"]))
    meets = lambda c: F.exists("base", lambda b: (b["kind"] == c["kind"]) & (b["start"] < c["end"]) & (c["start"] < b["end"]))
    free = lambda c: ~F.exists("base", lambda b: (b["start"] < c["end"]) & (c["start"] < b["end"]))
    described = F.transform("wide", lambda c: F.struct(c["kind"].alias("kind"), c["start"].alias("start"), c["end"].alias("end"), _features(F.col("text"), c).alias("x"), F.when(same(c), 1).when(meets(c), None).otherwise(0).alias("label"), free(c).alias("free")))
    plain = F.transform("base", lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end")))
    staged = cut(found.select("row", "doc_id", "fold", plain.alias("base"), described.alias("candidates")))

    model, limits = learn(staged, **how)
    rest = staged.select("row", F.explode(F.filter("candidates", lambda c: c["free"])).alias("c"))
    limit = F.lit(_BUCKETS + 1)
    for family, least in limits.items():
        limit = F.when(F.col("kind") == family, F.lit(least)).otherwise(limit)
    chosen = rest.select("row", "c.kind", "c.start", "c.end", score_of(model, F.col("c.x")).alias("score")).where(_bucket(F.col("score")) >= limit)
    by_row = chosen.groupBy("row").agg(F.collect_list(F.struct((-F.col("score")).alias("cost"), "kind", "start", "end")).alias("chosen"))
    better = lambda a, b: F.struct(a["cost"], a["kind"], a["start"], a["end"]) < F.struct(b["cost"], b["kind"], b["start"], b["end"])
    best = F.filter("chosen", lambda c: ~F.exists("chosen", lambda d: (d["start"] < c["end"]) & (c["start"] < d["end"]) & better(d, c)))
    added = F.transform(best, lambda c: F.struct((c["kind"] + 4).alias("kind"), c["start"].alias("start"), c["end"].alias("end")))
    none = F.array().cast("array<struct<kind:int,start:long,end:long>>")
    joined = staged.select("row", "doc_id", "base").join(by_row, "row", "left")
    return joined.select("doc_id", "base", F.concat("base", F.coalesce(added, none)).alias("spans"))


def digests(scanned: DataFrame) -> DataFrame:
    counts = [number(F.col("base"), k).alias(f"n_{KINDS[k]}") for k in range(4)]
    return scanned.select("doc_id", *counts, F.sha2(listed(F.col("base"), KINDS, by_kind=True), 256).alias("base_sha256"), listed(F.col("spans"), KINDS, by_kind=True).alias("spans"))
