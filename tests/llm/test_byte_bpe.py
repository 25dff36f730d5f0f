"""The tokenizer against the tiktoken library."""

import hashlib
import random

import numpy as np
import pytest
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from recurra.llm import byte_bpe

PATH, PATTERN = byte_bpe.default_vocabulary()
RANKS = byte_bpe.load_ranks(PATH)
REFERENCE = tiktoken.Encoding("own", pat_str=PATTERN, mergeable_ranks=RANKS, special_tokens={})
CODEC = byte_bpe.Codec(RANKS, PATTERN, short=6, kept=500)


def same(texts):
    got = CODEC.encode(texts)
    assert [np.frombuffer(x, "<u4").tolist() for x in got] == [REFERENCE.encode_ordinary(t) for t in texts]
    assert CODEC.decode(got) == [t.encode() for t in texts]


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(st.sampled_from("aAeéß  \n\t  \u001c\u0085'stveml19²!?<|>😀漢"), max_size=60), max_size=4))
def test_as_the_library(texts):
    same(texts)


def test_words_and_long_pieces():
    r = random.Random(5)
    words = ["the", "tion", "ndble", "éaux", "Ungeheit", "don't", "<|endoftext|>", "12345", "...", "\n\n", "   ", ""]
    same([" ".join(r.choice(words) + r.choice(words) for _ in range(300)) for _ in range(20)])
    same(["z" * 3000, "=" * 5000, "ab" * 700 + "é" * 500, " " * 4000 + "x", "\n" * 999, ""])
    same(["".join(r.choice("etaoinsh") for _ in range(r.randint(30, 400))) for _ in range(60)])


def test_both_recursions_alike():
    """Contracting all places of a step at once gives what one contraction a step gives."""
    r = random.Random(6)
    pieces = {"".join(r.choice(kind) for _ in range(r.randint(2, 60))) for kind in ("ab", "estin", "=-", "éè漢", "0123456789") for _ in range(200)}
    one, all_ = (byte_bpe.Codec(RANKS, PATTERN, short=n)._learn(pieces) for n in (1000, 1))
    assert one == all_


def test_another_pattern():
    """Texts are cut at spaces only for the pattern that never joins across them."""
    pattern = r"[^\s]+ [^\s]+|\S+|\s+"
    codec, library = byte_bpe.Codec(RANKS, pattern), tiktoken.Encoding("other", pat_str=pattern, mergeable_ranks=RANKS, special_tokens={})
    texts = ["one two three four", " a  b c", "", "x " * 50]
    assert [np.frombuffer(x, "<u4").tolist() for x in codec.encode(texts)] == [library.encode_ordinary(t) for t in texts]


def test_frame(spark):
    rows = [(1, "Hello  world\n"), (2, None), (3, ""), (3, ""), (None, "x"), (5, "é" * 100_000)]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("ids", F.lit(1)).withColumn("n_tokens", F.lit("x"))
    got = byte_bpe.digests(byte_bpe.round_trip(df)).collect()
    assert sorted(map(str, byte_bpe.digests(byte_bpe.decode(byte_bpe.encode(df))).collect())) == sorted(map(str, got))
    want = []
    for doc, text in rows:
        ids = REFERENCE.encode_ordinary(text or "")
        want.append((doc, len(ids), hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest(), hashlib.sha256((text or "").encode()).hexdigest()))
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, want))
    assert byte_bpe.encode(df.limit(0)).collect() == []


def test_unknown_id():
    with pytest.raises(ValueError):
        CODEC.decode([np.array([60_000], "<u4").tobytes()])
