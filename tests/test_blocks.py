"""Pairs compared by blocks: edited copies by what they changed, as if each were a set of its own."""

import random

from pyspark.sql import functions as F

from arbora.sources import blocks, generators, similarity
from arbora.sources.blocks import near_pairs
from arbora.sources.near import near_candidates
from arbora.sources.similarity import _hashed, jaccard_edges_exact


def _records(seed, n):
    r = random.Random(seed)
    out = []
    for i in range(n):
        words = [f"{r.choice('abc')}w{int(60 ** r.random())}" for _ in range(r.choice((1, 2, 5, 13, 16, 20, 45)))]
        if i % 3 == 2:
            words = list(out[-1][1])
            words[r.randrange(len(words))] = r.choice(("w1", "aw1", "new"))
        out.append((i * 3 + 1, words))
    return out


def test_copies_as_sets_of_their_own(spark):
    r = spark.createDataFrame(_records(3, 120), "item long, words array<string>")
    for last in (F.lit(9), generators.zipf_size(F.col("item")) - 1):
        c = generators.copies_of(r, last).select("item", F.col("words").alias("tokens"))
        for limit in (400_000, 200_000):
            want = sorted(tuple(x) for x in similarity.jaccard_edges_exact(c, limit).collect())
            assert sorted(tuple(x) for x in similarity.copied_edges(r, last, limit).collect()) == want and len(want) > 20


def test_a_set_moves_once_for_a_block(spark, monkeypatch):
    rows = [(i, [f"w{j}" for j in range(30)] + [f"x{i}"]) for i in range(40)]
    sets = _hashed(spark.createDataFrame(rows, "item long, tokens array<string>"))
    met = spark.createDataFrame([(i, j) for i in range(40) for j in range(i + 1, 40)], "item long, item2 long")
    assert blocks.blocks(met).select("block").distinct().count() == 1
    monkeypatch.setattr(blocks, "PAIRS", 50)  # a large group is cut
    assert blocks.blocks(met).select("block").distinct().count() > 4
    found = near_pairs(met, sets, 400_000).collect()
    assert sorted((x["lo"], x["hi"]) for x in found) == sorted((i, j) for i in range(40) for j in range(i + 1, 40))
    assert {x["d"] for x in found} == {1_000_000 * 2 // 32}


def test_sets_that_share_rare_words_only_are_no_candidates(spark):
    rows = [(i, [f"rare{j}" for j in range(60)] + [f"w{j}" for j in range(60 * i, 60 * i + 60)]) for i in range(30)]
    sets = _hashed(spark.createDataFrame(rows, "item long, tokens array<string>"))
    assert near_candidates(sets, 600_000).count() < 200  # of 435 pairs, all at 666,666


def test_parities_never_exceed_the_tokens_apart(spark):
    base = [f"w{i}" for i in range(400)]
    rows = [(i, base[: 400 - 4 * i] + [f"y{i}-{j}" for j in range(i)]) for i in range(40)]
    sets = spark.createDataFrame(rows, "item long, tokens array<string>")
    met = {tuple(x) for x in near_candidates(_hashed(sets), 300_000).collect()}
    assert {(x["lo"], x["hi"]) for x in jaccard_edges_exact(sets, 300_000).collect()} <= met
