"""Edges of a cluster graph, linkages, nearest neighbours and the update of a round.

An edge row is (lo, hi, nlo, nhi, dsum, npair, dmin, dmax) with lo < hi: two cluster labels, the
clusters' sizes, and the sum, number, least and largest of the item distances stored between them.
Distances are integers in micro-units.  A pair that is not stored has the distance `delta`, which
no stored distance exceeds.  A label is the largest item of its cluster.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

EXACT = 2**53
STATE = ("dsum", "npair", "dmin", "dmax")


@dataclass(frozen=True)
class Linkage:
    """How the distance of two clusters follows from the item distances between them."""

    kind: str  # average, maximum or minimum
    delta: int

    @staticmethod
    def average(delta: int) -> Linkage:
        return Linkage("average", delta)

    @staticmethod
    def maximum(delta: int) -> Linkage:
        return Linkage("maximum", delta)

    @staticmethod
    def minimum(delta: int) -> Linkage:
        return Linkage("minimum", delta)

    def distance(self, n1: str = "nlo", n2: str = "nhi") -> Column:
        """Micro-units as a double; the average is one division of integers below 2**53."""
        pairs = F.col(n1) * F.col(n2)
        if self.kind == "average":
            return (F.col("dsum") + (pairs - F.col("npair")) * self.delta).cast("double") / pairs.cast("double")
        if self.kind == "maximum":
            return F.when(F.col("npair") < pairs, F.lit(self.delta)).otherwise(F.col("dmax")).cast("double")
        return F.col("dmin").cast("double")

    def value(self, n1: str = "nv", n2: str = "nu") -> Column:
        """What distance() divides by the pairs (average), or the distance itself, as a whole number."""
        pairs = F.col(n1) * F.col(n2)
        if self.kind == "average":
            return F.col("dsum") + (pairs - F.col("npair")) * self.delta
        if self.kind == "maximum":
            return F.when(F.col("npair") < pairs, F.lit(self.delta)).otherwise(F.col("dmax")).cast("long")
        return F.col("dmin")

    def weight(self) -> Column:
        """(distance, smaller label, larger label): structs compare field by field."""
        return F.named_struct(F.lit("dist"), self.distance(), F.lit("l1"), F.col("lo"), F.lit("l2"), F.col("hi"))


def item_edges(pairs: DataFrame) -> DataFrame:
    """Edge rows of single items from (lo, hi, d)."""
    one, d = F.lit(1).cast("long"), F.col("d").cast("long")
    return pairs.select(F.col("lo").cast("long").alias("lo"), F.col("hi").cast("long").alias("hi"), one.alias("nlo"), one.alias("nhi"), d.alias("dsum"), one.alias("npair"), d.alias("dmin"), d.alias("dmax"))


def validate(pairs: DataFrame, delta: int) -> None:
    """Raise on self loops, wrong order, null ends, negative or too large distances and repeats."""
    bad = pairs.agg(
        F.count_if(F.col("lo").isNull() | F.col("hi").isNull() | F.col("d").isNull()).alias("null end or distance"),
        F.count_if(F.col("lo") == F.col("hi")).alias("self loop"),
        F.count_if(F.col("lo") > F.col("hi")).alias("wrong order"),
        F.count_if(F.col("d") < 0).alias("negative distance"),
        F.count_if(F.isnan(F.col("d").cast("double"))).alias("not a number"),
        F.count_if(F.col("d") > delta).alias("distance above delta"),
    ).first()
    wrong = [f"{k}: {v}" for k, v in bad.asDict().items() if v]
    repeats = pairs.groupBy("lo", "hi").count().where("count > 1").count()
    if repeats:
        wrong.append(f"repeated pair: {repeats}")
    if wrong:
        raise ValueError("edges are not valid: " + ", ".join(wrong))


def directed(edges: DataFrame, linkage: Linkage) -> DataFrame:
    """v, u, nv, nu, w and the state, once from each end: one scan and an explode, no union."""
    rest = [F.col(c) for c in STATE]
    end = lambda v, u, nv, nu: F.named_struct(F.lit("v"), F.col(v), F.lit("u"), F.col(u), F.lit("nv"), F.col(nv), F.lit("nu"), F.col(nu))
    ends = F.array(end("lo", "hi", "nlo", "nhi"), end("hi", "lo", "nhi", "nlo"))
    return edges.select(F.explode(ends).alias("e"), linkage.weight().alias("w"), *rest).select("e.*", "w", *STATE)


def nearest(edges: DataFrame, linkage: Linkage) -> DataFrame:
    """v, u, w: the lightest edge of each cluster; partial minima before the shuffle."""
    best = directed(edges, linkage).groupBy("v").agg(F.min(F.struct("w", "u")).alias("b"))
    return best.select("v", "b.u", "b.w")


def nth_nearest(edges: DataFrame, linkage: Linkage, n: int) -> DataFrame:
    """v, u, w: the n-th lightest edge; clusters with fewer edges are absent."""
    from pyspark.sql import Window

    order = Window.partitionBy("v").orderBy("w")
    return directed(edges, linkage).withColumn("r", F.row_number().over(order)).where(F.col("r") == n).select("v", "u", "w")


def mutual_pairs(nn: DataFrame, theta: int) -> DataFrame:
    """lo, hi, w: pairs that are each other's nearest, not above theta; one shuffle of nn."""
    pairs = nn.where(F.col("w.dist") <= theta).groupBy(F.col("w.l1").alias("lo"), F.col("w.l2").alias("hi")).agg(F.count("*").alias("c"), F.min("w").alias("w"))
    return pairs.where("c = 2").select("lo", "hi", "w")


def hubs(nn: DataFrame, theta: int) -> DataFrame:
    """hub, mate, w: the smaller label of each mutual pair."""
    return mutual_pairs(nn, theta).select(F.col("lo").alias("hub"), F.col("hi").alias("mate"), "w")


def has_work(edges: DataFrame, linkage: Linkage, theta: int) -> bool:
    return not edges.where(linkage.distance() <= theta).isEmpty()


def pair_mapping(pairs: DataFrame, edges: DataFrame) -> DataFrame:
    """member, label, size for merged pairs; sizes come from the pair's own edge."""
    sized = pairs.select("lo", "hi").join(edges.select("lo", "hi", "nlo", "nhi"), ["lo", "hi"])
    return sized.select(F.explode(F.array("lo", "hi")).alias("member"), F.col("hi").alias("label"), (F.col("nlo") + F.col("nhi")).alias("size"))


def update_graph(edges: DataFrame, mapping: DataFrame) -> DataFrame:
    """Edges between the new clusters: both ends mapped, inner edges dropped, states combined.

    The label of a new cluster is one of its members, so an edge with neither end in the mapping
    meets no other one: it goes through as it is, and only the others are shuffled.
    """
    low = mapping.select(F.col("member").alias("lo"), F.col("label").alias("llo"), F.col("size").alias("slo"))
    high = mapping.select(F.col("member").alias("hi"), F.col("label").alias("lhi"), F.col("size").alias("shi"))
    moved = edges.join(low, "lo", "left").join(high, "hi", "left")
    touched = F.col("llo").isNotNull() | F.col("lhi").isNotNull()
    a, b = F.coalesce("llo", "lo"), F.coalesce("lhi", "hi")
    na, nb = F.coalesce("slo", "nlo"), F.coalesce("shi", "nhi")
    ends = moved.where(touched & (a != b)).select(F.least(a, b).alias("lo"), F.greatest(a, b).alias("hi"), F.when(a < b, na).otherwise(nb).alias("nlo"), F.when(a < b, nb).otherwise(na).alias("nhi"), *STATE)
    new = ends.groupBy("lo", "hi").agg(F.max("nlo").alias("nlo"), F.max("nhi").alias("nhi"), F.sum("dsum").alias("dsum"), F.sum("npair").alias("npair"), F.min("dmin").alias("dmin"), F.max("dmax").alias("dmax"))
    return moved.where(~touched).select("lo", "hi", "nlo", "nhi", *STATE).unionByName(new)


def relabel(membership: DataFrame, mapping: DataFrame) -> DataFrame:
    new = mapping.select(F.col("member").alias("label"), F.col("label").alias("to"))
    return membership.join(new, "label", "left").select("item", F.coalesce("to", "label").alias("label"))


def prune_dead(edges: DataFrame, linkage: Linkage, theta: int) -> DataFrame:
    """Without the edges of clusters that have no edge up to theta: they can never merge."""
    live = edges.where(linkage.distance() <= theta).select(F.explode(F.array("lo", "hi")).alias("v")).distinct()
    kept = edges.join(live.withColumnRenamed("v", "lo"), "lo", "left_semi")
    return kept.join(live.withColumnRenamed("v", "hi"), "hi", "left_semi")


def cluster_label(membership: DataFrame) -> DataFrame:
    """label, size with the label recomputed as the largest item."""
    return membership.groupBy("label").agg(F.max("item").alias("largest"), F.count("*").alias("size")).select(F.col("largest").alias("label"), "size")


def inequality_violations(edges: DataFrame, linkage: Linkage) -> DataFrame:
    """i, j, x for which merging i and j would come closer to x than both were (none for a valid linkage)."""
    d = directed(edges, linkage)
    left = d.select(F.col("u").alias("x"), F.col("v").alias("i"), F.col("nv").alias("ni"), F.col("nu").alias("nx"), *[F.col(c).alias(c + "_i") for c in STATE], F.col("w.dist").alias("di"))
    right = d.select(F.col("u").alias("x"), F.col("v").alias("j"), F.col("nv").alias("nj"), *[F.col(c).alias(c + "_j") for c in STATE], F.col("w.dist").alias("dj"))
    both = left.join(right, "x").where("i < j")
    merged = both.select(
        "i", "j", "x", "di", "dj", (F.col("ni") + F.col("nj")).alias("nlo"), F.col("nx").alias("nhi"), (F.col("dsum_i") + F.col("dsum_j")).alias("dsum"),
        (F.col("npair_i") + F.col("npair_j")).alias("npair"), F.least("dmin_i", "dmin_j").alias("dmin"), F.greatest("dmax_i", "dmax_j").alias("dmax"),
    )
    return merged.where(linkage.distance() < F.least("di", "dj")).select("i", "j", "x")


def triangle_violations(edges: DataFrame, linkage: Linkage) -> DataFrame:
    """a, b, c with d(a, c) > d(a, b) + d(b, c) over stored pairs; for small graphs."""
    d = directed(edges, linkage).select("v", "u", F.col("w.dist").alias("d"))
    ab = d.select(F.col("v").alias("a"), F.col("u").alias("b"), F.col("d").alias("d1"))
    bc = d.select(F.col("v").alias("b"), F.col("u").alias("c"), F.col("d").alias("d2"))
    ac = d.select(F.col("v").alias("a"), F.col("u").alias("c"), F.col("d").alias("d3"))
    return ab.join(bc, "b").where("a < c").join(ac, ["a", "c"]).where("d3 > d1 + d2 + 1").select("a", "b", "c")


def collapse_identical(records: DataFrame, item: str, keys: list[str]) -> DataFrame:
    """keys, item (the least) and size: one row for all records that agree in the keys."""
    return records.groupBy(*keys).agg(F.min(item).alias(item), F.count("*").alias("size"))
