"""The pipeline's stages, one after the other, against plain versions."""

import hashlib

import numpy as np
import tiktoken

import corpus_pipeline as p
from recurra.llm import byte_bpe, quality_trees
from recurra.llm.common import table
from tests.llm.test_jaccard_join import brute

SF = "/root/testdata/sf0.001"


def test_stages(spark, tmp_path):
    docs = table(spark, SF, "documents")
    shapes = []
    for k, (name, stage) in enumerate(p.STAGES):
        before = {r.doc_id: r for r in docs.collect()}
        stage(spark, docs, SF).write.parquet(str(tmp_path / name))
        docs = spark.read.parquet(str(tmp_path / name))
        after = {r.doc_id: r for r in docs.collect()}
        shapes.append(len(after))
        assert set(after) <= set(before) and len(after) == docs.count()
        if k < 4:
            assert tuple(docs.columns) == p.COLUMNS
        if name == "quality":
            scores = {r.doc_id: r.score for r in quality_trees.score(table(spark, SF, "documents"), quality_trees.train(table(spark, SF, "documents"), table(spark, SF, "labels"))).collect()}
            assert set(after) == {i for i, s in scores.items() if s >= 0.3}
        if name == "line_dedup":
            for i, r in after.items():
                lines = iter(before[i].text.split("\n"))
                assert all(x in lines for x in r.text.split("\n")) and r.n_chars == len(r.text)
        if name == "near_duplicates":
            groups = brute([(i, r.text) for i, r in before.items()])
            assert len(after) == len({g[2] for g in groups}) and len({g[2] for g in groups if g[0] in after}) == len(after)
        if name == "decontamination":
            items = [r.text.lower().split() for r in table(spark, SF, "benchmark").collect()]
            whole = {i for i, r in before.items() if any(" ".join(t) in " ".join(r.text.lower().split()) for t in items)}
            assert not whole & set(after) and len(before) - len(after) <= len(whole) + 2
        if name == "tokens":
            path, pattern = byte_bpe.default_vocabulary()
            reference = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=byte_bpe.load_ranks(path), special_tokens={})
            for i, r in after.items():
                ids = reference.encode_ordinary(before[i].text)
                assert r.n_tokens == len(ids) and np.frombuffer(r.ids, "<u4").tolist() == ids
                assert r.decoded_sha256 == hashlib.sha256(before[i].text.encode()).hexdigest()
    assert shapes == sorted(shapes, reverse=True) and shapes[-1] > 0.5 * shapes[0]


def test_edges(spark):
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    rows = [(1, None, None, None, None), (1, None, None, None, None), (None, "a b c d e f", "en", "s", 11), (2, "", "en", "s", 0), (3, "A b c d e f", "en", None, 11)]
    docs = spark.createDataFrame(rows, schema).coalesce(1)
    assert p.line_dedup(spark, docs, SF).count() == len(rows)
    assert p.near_duplicates(spark, docs, SF).count() == 4
    assert p.decontamination(spark, docs, SF).count() == len(rows)
    assert p.tokens(spark, docs, SF).count() == len(rows)
    for _, stage in p.STAGES:
        assert stage(spark, docs.limit(0), SF).count() == 0


def test_odd_rows(spark, tmp_path):
    """Null in any column, repeated rows and ids, very long texts and clashing columns go through every stage."""
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    some = [tuple(r[c] for c in p.COLUMNS) for r in table(spark, SF, "documents").limit(40).collect()]
    odd = [(None, None, None, None, None), (None, None, None, None, None), (some[0][0], "another text of the same id, and not a short one", None, "s", 1), some[1], some[1], (9001, "", "en", "s", 0), (9002, " \n\t ", "en", "s", 4), (9003, "word " * 60_000, "en", "s", 300_000), (9004, "z" * 200_000, "en", None, 200_000)]
    clash = ("doc", "drop", "line", "template", "score", "quality", "place", "cid", "n", "row", "item_id", "ids", "n_tokens", "decoded")
    docs = spark.createDataFrame(some + odd, schema)
    for c in clash:
        docs = docs.selectExpr("*", f"'x' AS `{c}`")
    docs.coalesce(1).write.parquet(str(tmp_path / "docs"))
    docs = spark.read.parquet(str(tmp_path / "docs"))
    for name, stage in p.STAGES:
        got = stage(spark, docs, SF)
        rows = got.collect()
        if name != "tokens":
            assert tuple(got.columns) == p.COLUMNS
        kept = [(r.doc_id, r.text) for r in rows] if name != "tokens" else []
        if name == "tokens":
            assert len(rows) == len(some) + len(odd) and sum(r.n_tokens == 0 for r in rows) == 3
        if name == "quality":
            # Equal rows fare alike, and each text by itself.
            assert kept.count((some[1][0], some[1][1])) in (0, 3) and kept.count((None, None)) in (0, 2)
        if name == "line_dedup":
            assert kept.count((None, None)) == 2 and (9001, "") in kept and (9004, "z" * 200_000) in kept
        if name == "near_duplicates":
            groups = {g[2] for g in brute([(k, r[1]) for k, r in enumerate(some + odd)])}
            assert len(rows) == len(groups) and kept.count((None, None)) == 2
        if name == "decontamination":
            assert kept.count((None, None)) == 2 and kept.count((some[1][0], some[1][1])) in (0, 3)


def test_no_files_stay(spark):
    """Shuffles go as soon as what they led to is written, whether or not the driver collects its garbage, and so do the rounds of
    components."""
    import os
    import time
    from urllib.parse import urlparse

    from pyspark.sql import functions as F

    from recurra.llm.common import components, cut, ensure_checkpoint_dir, put, rows_of

    ensure_checkpoint_dir(spark)
    home = urlparse(spark.sparkContext.getCheckpointDir()).path

    def shuffles():
        files = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllFiles().mkString("\n")
        return {x for x in map(os.path.basename, files.split("\n")) if x.startswith("shuffle_")}

    def rounds():
        return {x for x in os.listdir(home) if x.startswith("rdd-")}

    def counted():
        return spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count()

    files, held = shuffles(), []
    for act in (cut, put, rows_of):
        df = counted()
        held.append((df, act(df)))  # referenced, so garbage collection frees none of it
    end = time.time() + 20
    while shuffles() - files and time.time() < end:
        time.sleep(0.1)
    assert not shuffles() - files
    assert sorted(tuple(r) for r in held[0][1].collect()) == sorted(tuple(r) for r in held[1][1].collect()) == sorted(tuple(r) for r in held[2][1])
    assert held[0][0].count() == 7  # what is wanted again is computed again
    folders = rounds()
    found = components(spark.range(300).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b")))
    assert len(rounds() - folders) == 1
    assert {(r.node, r.root) for r in found.collect()} == {(i, 0) for i in range(301)}
