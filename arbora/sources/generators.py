"""Records and graphs made by rule, so that both Spark and SQL can make the same ones.

Edited copies: copy k >= 1 of record `item` with words w0..w(n-1) changes the words at
(7 item + 3 k) mod n and (11 item + k k) mod n; an even item + k appends 'q' and k, an odd one
drops the first character ('z' if none is left).  New items are item * 10 + k.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Cumulative shares of 100003 for group sizes 1 to 9, the rest is 10: exponent 3, cut at 10 (fixed values).
ZIPF_STEPS = (83500, 93900, 97000, 98300, 99000, 99400, 99650, 99800, 99900)


def _places(n: Column, item: Column, k: Column) -> tuple[Column, Column]:
    return F.pmod(7 * item + 3 * k, n), F.pmod(11 * item + k * k, n)


def _changed(w: Column, item: Column, k: Column) -> Column:
    dropped = F.when(F.length(w) > 1, F.substring(w, 2, 1_000_000)).otherwise(F.lit("z"))
    return F.when(F.pmod(item + k, F.lit(2)) == 0, F.concat(w, F.lit("q"), k.cast("string"))).otherwise(dropped)


def edited(words: Column, item: Column, k: Column) -> Column:
    p, q = _places(F.size(words), item, k)
    return F.transform(words, lambda w, i: F.when((k > 0) & ((i == p) | (i == q)), _changed(w, item, k)).otherwise(w))


def changes(records: DataFrame) -> DataFrame:
    """item, h, gone, more of (item, words, last, h: hashes of the distinct words): two hashes for each copy, 0 for none.

    A copy lacks a changed word that stands nowhere else, unless the other change makes it anew.
    """
    item, n, zero = F.col("item"), F.size("words"), F.lit(0).cast("long")
    k = F.when(F.col("last") > 0, F.sequence(F.lit(1).cast("long"), F.col("last"))).otherwise(F.array().cast("array<bigint>"))

    def touched(k):
        p, q = _places(n, item, k)
        a, b = (F.element_at("words", x.cast("int") + 1) for x in (p, q))
        new = lambda w: F.xxhash64(_changed(w, item, k))
        return F.struct((p == q).alias("one"), F.xxhash64(a).alias("a"), F.xxhash64(b).alias("b"), new(a).alias("x"), new(b).alias("y"))

    t = records.select("item", "h", F.transform("words", lambda w: F.xxhash64(w)).alias("all"), F.transform(k, touched).alias("t"))
    t = t.select("item", "h", "t", "all", F.array_distinct(F.flatten(F.transform("t", lambda c: F.array(c["a"], c["b"])))).alias("old"))
    # where the words that any copy changes stand
    t = t.select("item", "h", "t", F.filter("all", lambda w: F.array_contains("old", w)).alias("at"), F.array_intersect(F.flatten(F.transform("t", lambda c: F.array(c["x"], c["y"]))), "h").alias("had"))

    def lost(c, w):
        left = F.size(F.filter("at", lambda x: x == w)) - F.when(~c["one"] & (c["a"] == c["b"]), 2).otherwise(1)
        return F.when((left == 0) & (w != c["x"]) & (w != c["y"]), w).otherwise(zero)

    def gained(w):
        return F.when(F.array_contains("had", w), zero).otherwise(w)

    gone = F.transform("t", lambda c: F.array(lost(c, c["a"]), F.when(c["a"] == c["b"], zero).otherwise(lost(c, c["b"]))))
    more = F.transform("t", lambda c: F.array(gained(c["x"]), F.when(c["x"] == c["y"], zero).otherwise(gained(c["y"]))))
    return t.select("item", "h", F.flatten(gone).alias("gone"), F.flatten(more).alias("more"))


def zipf_size(item: Column) -> Column:
    """Records of a group, the original included."""
    h = F.pmod(item * 7919 + 104729, F.lit(100003))
    out = F.when(h < ZIPF_STEPS[0], 1)
    for size, step in enumerate(ZIPF_STEPS[1:], 2):
        out = out.when(h < step, size)
    return out.otherwise(10)


def copies_of(records: DataFrame, last: Column) -> DataFrame:
    """item, origin, words: each record and `last` edited copies."""
    spread = records.select("item", "words", F.explode(F.sequence(F.lit(0).cast("long"), last.cast("long"))).alias("k"))
    changed = spread.select("item", "k", edited(F.col("words"), F.col("item"), F.col("k")).alias("words"))
    # a step of its own: the new item must not be seen inside the lambda
    return changed.select((F.col("item") * 10 + F.col("k")).alias("new"), F.col("item").alias("origin"), "words").withColumnRenamed("new", "item")


def perturb_uniform(records: DataFrame, copies: int = 9) -> DataFrame:
    """item, origin, words: each record and `copies` edited copies."""
    return copies_of(records, F.lit(copies))


def perturb_zipf(records: DataFrame) -> DataFrame:
    """item, origin, words: group sizes fall with the third power."""
    return copies_of(records, zipf_size(F.col("item")) - 1)


def take_groups(records: DataFrame, percent: int) -> DataFrame:
    return records.where(F.pmod("item", F.lit(100)) < percent)


def hub_spoke(spark: SparkSession, groups: int, spokes: int) -> DataFrame:
    """lo, hi, d of as many groups as asked for."""
    return hub_spoke_pairs(spark.range(groups).select((F.col("id") * 1000).alias("h")), spokes)


def hub_spoke_pairs(hubs: DataFrame, spokes: int) -> DataFrame:
    """lo, hi, d around the given hubs (h, apart by more than `spokes`): hub to spoke i at 30 + i, spoke to spoke at 60 (thousandths)."""
    i = hubs.select("h", F.explode(F.sequence(F.lit(0), F.lit(spokes))).alias("i"))
    pairs = i.select("h", "i", F.explode(F.sequence(F.col("i") + 1, F.lit(spokes + 1))).alias("j")).where(F.col("j") <= spokes)
    return pairs.select((F.col("h") + F.col("i")).alias("lo"), (F.col("h") + F.col("j")).alias("hi"), F.when(F.col("i") == 0, (30 + F.col("j")) * 1000).otherwise(60_000).cast("long").alias("d"))


def synthetic_people(records: DataFrame, item: str) -> DataFrame:
    """item, words: twelve words cut from hashes of the item."""
    word = lambda i: F.substring(F.md5(F.concat_ws("-", F.col(item).cast("string"), i.cast("string"))), 1, 8)
    return records.select(F.col(item).cast("long").alias("item"), F.transform(F.sequence(F.lit(0), F.lit(11)), word).alias("words"))


def union_records(a: DataFrame, b: DataFrame, offset: int) -> DataFrame:
    return a.unionByName(b.withColumn("item", F.col("item") + offset))


def record_text(*columns: str) -> Column:
    return F.concat_ws(" ", *columns)
