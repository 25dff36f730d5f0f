"""Chat formatting, URL reputation and exact search against plain versions."""

import hashlib
import math
import random

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from recurra.llm import chat_format as chat
from recurra.llm import cover_tree, url_reputation

PIECES = st.lists(st.sampled_from(["<|", "<\\|", "<\\\\|", "<", "|", "\\", "im_end|>", "<|im_end|>", "<|im_start|>", "\n", "é", "😀", "a", " ", "user"]), max_size=8).map("".join)


@settings(max_examples=200, deadline=None)
@given(st.lists(st.tuples(PIECES, PIECES), max_size=5))
def test_template_round_trip(turns):
    out, found, rewritten = chat.spans(turns, chat.marked)
    assert chat.read_back(out) == turns and rewritten is None
    assert [chat.unescape(out[s[2] : s[3]]) for s in found] == [t for _, t in turns]
    assert "".join(out[s[0] : s[1]] for s in found) == out


def test_rewriting_template():
    def last_only(turns):
        return "".join(f"[{r}:{t if k == len(turns) - 1 or r != 'thought' else ''}]" for k, (r, t) in enumerate(turns))

    turns = [("user", "hi"), ("thought", "hmm"), ("assistant", "yes")]
    out, found, rewritten = chat.spans(turns, last_only)
    assert rewritten == 2 and out == "[user:hi][thought:][assistant:yes]"
    assert [out[s[2] : s[3]] for s in found] == ["hi", "", "yes"]


def test_format_chats(spark):
    r = random.Random(4)
    rows = [(c, t, r.choice(["user", "assistant", "system", None]), r.choice([None, "", "a<|im_end|>b", "x" * 50_000, "é\n😀<"])) for c in range(40) for t in range(r.randint(1, 6))]
    rows += [(None, 1, "user", "n"), (7, None, "assistant", "first"), (9, 0, "user", "tie"), (9, 0, "assistant", "tie")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").withColumn("formatted", F.lit(1))
    got = {x.conv_id: x for x in chat.digests(chat.format_chats(df)).collect()}
    groups = {}
    for c, t, role, text in rows:
        groups.setdefault(c, []).append((-1 if t is None else t, role is not None, role or "", text is not None, text or ""))
    assert set(got) == set(groups)
    for c, turns in groups.items():
        turns.sort()
        x = got[c]
        said = "".join(t[4] for t in turns if t[2] == "assistant")
        assert x.n_turns == len(turns) and x.loss_chars == len(said) and not x.rewrites_history
        assert x.turns_sha256 == hashlib.sha256("".join(f"{t[2]}\n{t[4]}\n" for t in turns).encode()).hexdigest()
        assert x.loss_sha256 == hashlib.sha256(said.encode()).hexdigest()
    assert chat.digests(chat.format_chats(df.limit(0))).collect() == []


def test_urls(spark):
    urls = ["http://A.Example.com/en/7x?q", "https://x.com/en/", "x.com/en/", None, "", "ftp://net/de/#f", "http://m.example.net/de/81", "http://notexample.net/de/8", "http://org?x/es/", "http://a.org/es/é", "http://ÉX.org/fr", "a://b://c", "http://example.com/en/6", "http://"]
    rows = [(i, u, "<p>ok") for i, u in enumerate(urls)] + [(99, "http://x.com/en/", None)]
    got = {x.page_id: x for x in url_reputation.filter_urls(spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("host", F.lit(1)), url_reputation.junk_outcome(F.col("html"))).collect()}
    want = {0: ("a.example.com", "/en/7x", "example.com/en/7", "allow"), 1: ("x.com", "/en/", "com/en/", "block"), 2: ("", "", None, "allow"), 3: ("", "", None, "allow"), 4: ("", "", None, "allow"), 5: ("net", "/de/", "net/de/", "allow"), 6: ("m.example.net", "/de/81", "example.net/de/8", "block"), 7: ("notexample.net", "/de/8", "net/de/", "allow"), 8: ("org", "", None, "allow"), 9: ("a.org", "/es/é", "org/es/", "block"), 10: ("Éx.org", "/fr", None, "allow"), 11: ("b:", "//c", None, "allow"), 12: ("example.com", "/en/6", "com/en/", "block"), 13: ("", "", None, "allow"), 99: ("x.com", "/en/", "com/en/", "block")}
    assert {k: (x.host, x.path, x.rule, x.verdict) for k, x in got.items()} == want
    empty = spark.createDataFrame([], "page_id long, url string, html string")
    assert url_reputation.filter_urls(empty, url_reputation.junk_outcome(F.col("html"))).collect() == []


def test_posterior_blocks(spark):
    """Hosts well above the usual rate are blocked, new and small ones beside them are not; suffixes of two labels count."""
    rows = [(f"http://h{h}.d{h % 4}.co.uk/p{k}", int(k % 10 == 0)) for h in range(12) for k in range(60)]
    rows += [(f"http://bad.d1.co.uk/p{k}", int(k % 10 != 0)) for k in range(60)] + [("http://new.d1.co.uk/", 1), ("http://long" + "x" * 50_000 + ".d2.co.uk/" + "y" * 50_000, None)]
    rows += rows[:5]
    df = spark.createDataFrame([(i, u, b) for i, (u, b) in enumerate(rows)], "page_id long, url string, bad int")
    got = url_reputation.filter_urls(df, F.col("bad")).collect()
    assert len(got) == len(rows) and {x.host for x in got if x.verdict == "block"} == {"bad.d1.co.uk"}
    assert url_reputation.filter_urls(df, F.col("bad"), times=9.0).where("verdict = 'block'").count() == 0


def test_reputation_shrinks(spark):
    r = random.Random(1)
    rows = []
    for d in range(12):
        rate = r.random()
        for h in range(r.randint(1, 5)):
            rows += [(f"h{h}.d{d}.{'com' if d % 2 else 'net'}", int(r.random() < rate)) for _ in range(r.randint(1, 60))]
    rows += [("new.d1.com", None)]
    got = {x.host: x for x in url_reputation.host_reputation(spark.createDataFrame(rows, "host string, bad int")).collect()}

    def tally(key, of):
        out = {}
        for h, (n, b) in of.items():
            a = out.setdefault(key(h), [0, 0])
            a[0] += n
            a[1] += b
        return out

    hosts = {}
    for h, b in rows:
        a = hosts.setdefault(h, [0, 0])
        if b is not None:
            a[0] += 1
            a[1] += b
    domains = tally(lambda h: ".".join(h.split(".")[-2:]), hosts)
    tops = tally(lambda d: d.split(".")[-1], domains)
    n, b = sum(x[0] for x in tops.values()), sum(x[1] for x in tops.values())

    def level(of, up):
        p = {k: min(1 - 1e-6, max(1e-6, up(k))) for k in of}
        spread = sum((b - n * p[k]) ** 2 / (p[k] * (1 - p[k])) for k, (n, b) in of.items())
        twos = sum(n * (n - 1) for n, _ in of.values())
        rho = (spread - sum(n for n, _ in of.values())) / twos if twos else 0
        m = min(1000.0, max(1.0, 1 / max(rho, 1e-9) - 1))
        return {k: (b + m * up(k)) / (n + m) for k, (n, b) in of.items()}

    top = level(tops, lambda k: (b + 1) / (n + 2))
    domain = level(domains, lambda d: top[d.split(".")[-1]])
    host = level(hosts, lambda h: domain[".".join(h.split(".")[-2:])])
    assert set(got) == set(host) and all(math.isclose(got[h].rate, host[h], rel_tol=1e-9) for h in host)
    assert got["new.d1.com"].n == 0 and all(x.low <= x.rate <= x.high for x in got.values())


def plain_top(rows, k=5, every=50):
    out = []
    ok = [(i, [math.floor(256 * float(np.float32(x))) for x in v]) for i, v in rows if i is not None and v and all(x is not None and math.isfinite(x) for x in v)]
    for q, v in {i: v for i, v in reversed(ok) if i % every == 0}.items():
        best = sorted((-sum(a * b for a, b in zip(v, w)), i) for i, w in ok if i != q and len(w) == len(v))[:k]
        out += [(q, r + 1, i, -s) for r, (s, i) in enumerate(best)]
    return sorted(out)


def test_top_k(spark):
    r = np.random.default_rng(2)
    rows = [(i, r.normal(size=8).astype(np.float32).tolist()) for i in range(900)]
    rows += [(i, rows[3][1]) for i in range(900, 1100)] + [(i, [0.0] * 8) for i in range(1100, 1200)]
    rows += [(1200, None), (1201, [1.0] * 7 + [None]), (1250, [float("nan")] * 8), (1300, [float("inf")] * 8), (1350, []), (None, [1.0] * 8), (1400, [1.0, 2.0]), (-50, [1e4] * 8), (-1, [2e4] * 8), (1401, [3.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("rank", F.lit("x"))
    for block in (8192, 100):
        assert sorted(map(tuple, cover_tree.top_k(df, block=block).collect())) == plain_top(rows)
    assert cover_tree.top_k(df.limit(0)).collect() == []
    assert cover_tree.top_k(df.where("vec_id = 50")).collect() == []


def clustered(r, n, dim=16, groups=40, spread=20):
    centres = r.integers(-2000, 2000, (groups, dim))
    return (centres[r.integers(0, groups, n)] + r.integers(-spread, spread, (n, dim))).astype(np.float64)


def test_cover_tree_invariants():
    """Nesting, covering, separation; every point in one leaf."""
    points = clustered(np.random.default_rng(7), 2500)
    tree = cover_tree.CoverTree(points)
    assert sorted(tree.order.tolist()) == list(range(2500)) and max(map(len, tree.children)) > 1
    apart = lambda x, y: np.sqrt(((x - y) ** 2).sum(axis=-1))
    inner = 0
    for node, below in enumerate(tree.children):
        low, high = tree.range[node]
        own = points[tree.order[low:high]]
        assert apart(own, tree.centres[node]).max() <= tree.radii[node] + 1e-9
        if not below:
            continue
        inner += 1
        assert tree.heads[below[0]] == tree.heads[node]
        assert [tree.range[c] for c in below][0][0] == low and sum(b - a for a, b in (tree.range[c] for c in below)) == high - low
        reach = tree.radii[node] / tree.base
        assert all(tree.radii[c] <= reach + 1e-9 for c in below)
        centres = tree.centres[below]
        gaps = apart(centres[:, None], centres[None])[~np.eye(len(below), dtype=bool)]
        assert gaps.min() > reach
    assert inner > 10


def test_dual_search_prunes_exactly():
    r = np.random.default_rng(3)
    points = clustered(r, 3000)
    queries = points[::100] + 1
    found, scores, scored = cover_tree.dual_search(np.arange(30) + 10_000, queries, np.arange(3000), points, 5)
    exact = queries @ points.T
    for i in range(30):
        order = np.lexsort((np.arange(3000), -exact[i]))[:5]
        assert found[i].tolist() == order.tolist() and scores[i].tolist() == exact[i][order].tolist()
    assert scored < 0.25 * exact.size
    floors = np.sort(exact, axis=1)[:, -5].astype(np.int64)
    again, _, fewer = cover_tree.dual_search(np.arange(30) + 10_000, queries, np.arange(3000), points, 5, floors)
    assert again.tolist() == found.tolist() and fewer <= scored


def test_cells_prune_exactly(spark):
    """Clustered rows in many cells and blocks; repeated ids, equal vectors, a query id of several rows."""
    r = np.random.default_rng(8)
    rows = [(int(i), v.tolist()) for i, v in enumerate(clustered(r, 6000, dim=6, groups=30) / 256)]
    rows += [(50, rows[50][1])] * 7 + [(51 + k, rows[50][1]) for k in range(12)] + [(7003, rows[50][1])] * 9
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").repartition(4)
    want = plain_top(rows)
    assert sorted(map(tuple, cover_tree.top_k(df, block=300, group=16).collect())) == want
