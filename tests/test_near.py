"""Candidates of the Jaccard join: none is lost, and few are more than the pairs themselves."""

import random

from pyspark.sql import functions as F

from arbora.sources import similarity as sim
from arbora.sources.near import near_candidates


def _sets(seed, n):
    r = random.Random(seed)
    out = {}
    for i in range(n):
        # every third one is an edited copy; words of rank k are drawn as often as 1 / k
        own = {f"w{int(2000 ** r.random())}" for _ in range(r.choice((1, 3, 8, 40, 120)))} if i % 3 or not i else set(out[r.choice(sorted(out))])
        for _ in range(r.randint(0, 4)):
            own.discard(r.choice(sorted(own))) if len(own) > 1 and r.random() < 0.5 else own.add(f"x{r.randint(0, 50)}")
        out[i * 7 - 300] = own
    return out


def _brute(sets, limit):
    d = lambda a, b: 1_000_000 * (len(a) + len(b) - 2 * len(a & b)) // len(a | b)
    return sorted((x, y, d(sets[x], sets[y])) for x in sets for y in sets if x < y and d(sets[x], sets[y]) <= limit)


def test_no_near_pair_is_lost_and_few_are_checked(spark):
    sets = _sets(5, 400)
    t = spark.createDataFrame([(k, sorted(v)) for k, v in sets.items()], "item long, tokens array<string>")
    for limit in (400_000, 200_000):
        want = _brute(sets, limit)
        assert sorted(tuple(r) for r in sim.jaccard_edges(t, limit).collect()) == want and want
        met = near_candidates(t.select("item", F.lit(0).alias("s"), F.transform("tokens", lambda w: F.xxhash64(w)).alias("h")), limit)
        assert len(want) <= met.count() < 4 * len(want) + 100
