"""Every query of the engine by name, and its DuckDB text where SQL can express it."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import components as C
from ..operators import graph as G
from ..operators import partition as P
from ..operators import sequential as S
from ..sources import similarity as sim
from ..sources.storage import materialise, read_table
from . import measures as M
from . import oracles as O
from . import rounds as R
from .near_clusters import cluster_near
from .workloads import WORKLOADS

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def _add(name: str, fn, sql: str | None = None) -> None:
    QUERIES[name] = fn
    if sql:
        ORACLES[name] = sql


def _edges(w):
    def run(spark, folder):
        return w.build(spark, folder)[1].select("lo", "hi", "d")

    return run


for _name in ("copurchase", "points", "documents", "titles", "links", "bipartite", "vectors", "triples", "uniform_documents", "zipf_documents", "uniform_documents_02", "uniform_conversations", "zipf_conversations", "uniform_benchmark", "zipf_benchmark", "uniform_parts", "zipf_parts", "uniform_people", "zipf_people", "addresses", "uniform_addresses", "zipf_addresses", "uniform_conversations_02", "uniform_benchmark_02", "uniform_parts_02", "uniform_people_02", "uniform_addresses_02", "spokes1", "spokes3", "spokes9"):
    _w = WORKLOADS[_name]
    _add(f"g_{_name}_edges", _edges(_w), O.graph(_w).split("\ne as")[0].rstrip(",") + " select lo::bigint as lo, hi::bigint as hi, d::bigint as d from pairs")


def _summary(w):
    return lambda s, d: sim.graph_summary(w.build(s, d)[1])


def _degrees(w):
    return lambda s, d: sim.degree_histogram(w.build(s, d)[1])


def _stage(w, fn):
    def run(spark, folder):
        _, edges = w.load(spark, folder)
        return fn(edges, w.linkage(), w)

    return run


def _flat(df, *more):
    return df.select(*more, F.col("w.dist").alias("dist"))


for _name in ("points", "copurchase"):
    _w = WORKLOADS[_name]
    _g = O.graph(_w)
    _kn, _kl = _w.caps
    _add(f"g_{_name}_summary", _summary(_w), _g + "select count(*) as edges, count(distinct d) as distances, (select count(distinct v) from dirs) as items from e")
    _add(f"g_{_name}_degrees", _degrees(_w), _g + "select degree, count(*) as items from (select v, count(*) as degree from dirs group by v) group by degree")
    _add(f"s_{_name}_directed", _stage(_w, lambda e, k, w: _flat(G.directed(e, k), "v", "u")), _g + "select v, u, dist from dirs")
    _add(f"s_{_name}_nearest", _stage(_w, lambda e, k, w: _flat(G.nearest(e, k), "v", "u")), _g + "select v, u, dist from nn")
    _add(f"s_{_name}_second_nearest", _stage(_w, lambda e, k, w: _flat(G.nth_nearest(e, k, 2), "v", "u")), _g + "select v, u, dist from ranked where r = 2")
    _add(f"s_{_name}_mutual", _stage(_w, lambda e, k, w: _flat(G.mutual_pairs(G.nearest(e, k), w.theta), "lo", "hi")), _g + "select lo, hi, dist from mutual")
    _add(f"s_{_name}_hubs", _stage(_w, lambda e, k, w: G.hubs(G.nearest(e, k), w.theta).select("hub", "mate")), _g + "select lo as hub, hi as mate from mutual")
    _add(f"s_{_name}_radii", _stage(_w, lambda e, k, w: P.radii(e, k)), _g + f"select v, 10 * coalesce(max(dist) filter (r = 2), {_w.delta}) as r from ranked where r <= 2 group by v")
    _radii = f"rad as (select v, 10 * coalesce(max(dist) filter (r = 2), {_w.delta}) as r from ranked where r <= 2 group by v)"
    _reach = f", {_radii}, hubr as (select h.lo as hub, greatest(own.r, coalesce(max(x.r + dirs.dist) filter (dirs.dist <= x.r), 0)) as r from mutual h join rad own on own.v = h.lo join dirs on dirs.v = h.lo join rad x on x.v = dirs.u group by h.lo, own.r)"
    _add(f"s_{_name}_hub_radii", _stage(_w, lambda e, k, w: P.hub_radii(e, k, w.theta)), _g + _reach + "select hub, r from hubr")
    _add(f"s_{_name}_radius_members", _stage(_w, lambda e, k, w: P.radius_partitions(e, k, w.theta).select("hub", "member")), _g + _reach + "select hub, hub as member from hubr union select hub, u from hubr join dirs on dirs.v = hub where dist <= hubr.r")
    _add(
        f"s_{_name}_capped_members",
        _stage(_w, lambda e, k, w: P.members(P.edge_lists(e, k, w.caps[1]), w.theta, w.caps[0])),
        _g + f"select lo as hub, lo as member from mutual union all select m.lo, ranked.u from mutual m join ranked on ranked.v = m.lo where r <= {min(_kn, _kl)}",
    )
    _add(
        f"s_{_name}_edge_lists",
        _stage(_w, lambda e, k, w: P.edge_lists(e, k, w.caps[1]).select("v", F.explode("nbrs").alias("e")).select("v", "e.u", "e.dist")),
        _g + f"select v, u, dist from ranked where r <= {_kl}",
    )
    _add(
        f"s_{_name}_far",
        _stage(_w, lambda e, k, w: P.edge_lists(e, k, w.caps[1]).select("v", F.col("far.dist").alias("dist"))),
        _g + f"select v, case when max(deg) > {_kl} then max(dist) filter (r = {_kl}) else {float(_w.delta)} end as dist from ranked group by v",
    )
    _add(
        f"s_{_name}_round1_mapping",
        _stage(_w, lambda e, k, w: G.pair_mapping(G.mutual_pairs(G.nearest(e, k), w.theta), e)),
        _g + "select lo as member, hi as label, 2::bigint as size from mutual union all select hi, hi, 2 from mutual",
    )
    _add(
        f"s_{_name}_round1_edges",
        _stage(_w, lambda e, k, w: G.update_graph(e, G.pair_mapping(G.mutual_pairs(G.nearest(e, k), w.theta), e)).select("lo", "hi", "nlo", "nhi", "dsum", "npair")),
        _g + """, map as (select lo as m, hi as t from mutual union all select hi, hi from mutual),
ends as (select coalesce(x.t, lo) as a, coalesce(y.t, hi) as b, case when x.t is null then 1 else 2 end as na, case when y.t is null then 1 else 2 end as nb, d from e left join map x on lo = x.m left join map y on hi = y.m)
select least(a, b) as lo, greatest(a, b) as hi, max(case when a < b then na else nb end)::bigint as nlo, max(case when a < b then nb else na end)::bigint as nhi, sum(d)::bigint as dsum, count(*) as npair from ends where a <> b group by 1, 2""",
    )
    _add(f"s_{_name}_dead_clusters", _stage(_w, lambda e, k, w: G.prune_dead(e, k, w.theta).select("lo", "hi")), _g + f", live as (select v from dirs group by v having min(dist) <= {_w.theta}) select lo, hi from e where lo in (from live) and hi in (from live)")
    _add(f"s_{_name}_components", _stage(_w, lambda e, k, w: C.components(e, k, w.theta)), O.components(_w).replace("select item, max(label) as label from reach group by item", "select item, max(label) as label from reach group by item having count(*) > 1"))


HUB_KINDS = ("capped", "radius", "random")


def _cluster(w, method: str, kind: str = "average", **options):
    # components of candidates were looked at before: those that are left are merged at once where their edges are few,
    # and edges of what cannot merge any more are not carried on
    whole = {"slow": 0, "prune": True} if w.candidates else {}

    def rounds(edges, items):
        k = w.linkage(kind)
        if method == "sequential":
            return S.cluster_sequential(edges, items, w.theta, k, **options)
        if method == "components":
            return C.cluster_components(edges, items, w.theta)
        if method == "mutual":
            return R.cluster_mutual_rounds(edges, items, w.theta, k, finish=S.FINISH_EDGES, **whole, **options).membership
        if method == "single":
            return R.cluster_one_merge_rounds(edges, items, w.theta, k, **options).membership
        return R.cluster_hub_rounds(edges, items, w.theta, k, kind=method, k_n=w.caps[0], k_l=w.caps[1], finish=S.FINISH_EDGES, **whole, **options).membership

    def run(spark, folder):
        if w.candidates:
            items, sets, met = w.candidates(spark, folder)
            return cluster_near(items, sets, met, w.theta, w.theta, w.linkage(kind), rounds)
        items, edges = w.load(spark, folder)
        # the rounds write their edges themselves, and drop them as they go
        return rounds(edges if method in ("mutual", "single") or method in HUB_KINDS else materialise(edges, "edges"), materialise(items, "items"))

    return run


for _name, _methods in {
    "points": ("sequential", "mutual", "capped", "radius", "random", "capped_maximum", "capped_minimum", "mutual_maximum", "components", "presplit", "pruned"),
    "copurchase": ("sequential", "mutual", "capped"),
    "documents": ("sequential", "mutual", "capped"),
    "vectors": ("sequential", "capped"),
    "uniform_documents": ("mutual", "capped", "sequential"),
    "zipf_documents": ("capped",),
    "uniform_documents_02": ("capped",),
    "titles": ("capped",),
    "links": ("capped",),
    "bipartite": ("capped",),
    "triples": ("capped",),
    "uniform_conversations": ("capped",),
    "zipf_conversations": ("capped",),
    "uniform_benchmark": ("capped",),
    "zipf_benchmark": ("capped",),
    "uniform_people": ("mutual", "capped"),
    "zipf_people": ("capped",),
    "uniform_parts": ("capped",),
    "zipf_parts": ("capped",),
    "addresses": ("capped",),
    "uniform_addresses": ("capped",),
    "zipf_addresses": ("capped",),
    "uniform_conversations_02": ("capped",),
    "uniform_benchmark_02": ("capped",),
    "uniform_parts_02": ("capped",),
    "uniform_people_02": ("capped",),
    "uniform_addresses_02": ("capped",),
    "spokes9": ("mutual", "capped"),
    "six_items": ("sequential", "mutual", "capped", "radius", "random", "single"),
}.items():
    _w = WORKLOADS[_name]
    for _m in _methods:
        _method, _, _kind = _m.partition("_")
        _options = {}
        if _method in ("presplit", "pruned"):
            _options, _method = {"presplit" if _method == "presplit" else "prune": True}, "capped"
        _kind = _kind or "average"
        _sql = O.components(_w) if _method == "components" else O.mutual_rounds(_w, _kind)
        _add(f"c_{_name}_{_m}", _cluster(_w, _method, _kind, **_options), _sql)


def _traces(w, spark, folder, methods=("mutual", "capped")):
    items, edges = w.load(spark, folder)
    edges, items = materialise(edges, "edges"), materialise(items, "items")
    out = []
    for m in methods:
        run = R.cluster_mutual_rounds(edges, items, w.theta, w.linkage()) if m == "mutual" else R.cluster_hub_rounds(edges, items, w.theta, w.linkage(), m, *w.caps, measure=True)
        out.append(run)
    return out


def _m_rounds(w):
    return lambda s, d: _traces(w, s, d, ("mutual",))[0].trace(s).select("round", "merges")


for _name in ("points", "copurchase", "spokes9"):
    _add(f"m_{_name}_mutual_rounds", _m_rounds(WORKLOADS[_name]), O.mutual_rounds(WORKLOADS[_name], "average", O.ROUND_COUNTS))


def _m_progress(s, d):
    mutual, hub = _traces(WORKLOADS["points"], s, d)
    return M.merge_progress(mutual.trace(s)).withColumn("method", F.lit("mutual")).unionByName(M.merge_progress(hub.trace(s)).withColumn("method", F.lit("hub")))


def _m_ratio(fn):
    def run(s, d):
        mutual, hub = _traces(WORKLOADS["points"], s, d)
        return fn(hub.trace(s), mutual.trace(s))

    return run


_add("m_merge_progress", _m_progress)
_add("m_round_ratio", _m_ratio(M.round_ratio))
_add("m_shuffle_ratio", _m_ratio(M.shuffle_ratio))
_add("m_speedup", _m_ratio(lambda hub, mutual: M.speedup(mutual, hub)))
_add("m_cost_model", _m_ratio(lambda hub, mutual: M.cost_model(hub, 1e8, 8, 1e-7)))
_add("m_partition_footprint", _stage(WORKLOADS["points"], lambda e, k, w: M.partition_stats(P.capped_partitions(e, k, w.theta, *w.caps))))
_add("m_partition_overlap", _stage(WORKLOADS["points"], lambda e, k, w: M.overlap(P.capped_partitions(e, k, w.theta, *w.caps))))
_g = O.graph(WORKLOADS["points"])
_w = WORKLOADS["points"]
_parts = f"parts as (select lo as hub, lo as member from mutual union all select m.lo, ranked.u from mutual m join ranked on ranked.v = m.lo where r <= {_w.caps[0]})"
ORACLES["m_partition_footprint"] = _g + f", {_parts}, lens as (select v, least(count(*), {_w.caps[1]}) as n from ranked group by v), per as (select hub, count(*) as members, sum(n)::bigint as entries from parts join lens on member = v group by hub) select count(*) as hubs, max(members) as most_members, sum(entries)::bigint as entries, max(entries) * 40 as largest_bytes from per"
ORACLES["m_partition_overlap"] = _g + f", parts as (select lo as hub, lo as member from mutual union all select m.lo, ranked.u from mutual m join ranked on ranked.v = m.lo where r <= {_w.caps[0]}) select count(*) as copies, count(distinct member) as clusters from parts"


def _m_same(s, d):
    w = WORKLOADS["points"]
    items, edges = w.load(s, d)
    edges, items = materialise(edges, "edges"), materialise(items, "items")
    a = S.cluster_sequential(edges, items, w.theta, w.linkage())
    return M.same_clustering(a, R.cluster_hub_rounds(edges, items, w.theta, w.linkage(), "capped", *w.caps).membership)


def _m_quality(s, d):
    w = WORKLOADS["uniform_documents"]
    m = _cluster(w, "capped")(s, d)
    return M.pair_quality(m, m.select("item", F.floor(F.col("item") / 10).cast("long").alias("label"))).select("tp", "found", "true_pairs")


_add("m_same_clustering", _m_same, "select 0::bigint as mismatches")
_add(
    "m_pair_quality",
    _m_quality,
    O.mutual_rounds(WORKLOADS["uniform_documents"], "average", """, mem as (select a as item, b as label, a // 10 as t from state where kind = 'm' and step = (select max(step) from state)),
cells as (select label, t, count(*) as n from mem group by 1, 2)
select (select sum(n * (n - 1) // 2)::bigint from cells) as tp, (select sum(n * (n - 1) // 2)::bigint from (select label, sum(n) as n from cells group by 1)) as found, (select sum(n * (n - 1) // 2)::bigint from (select t, sum(n) as n from cells group by 1)) as true_pairs"""),
)
_add("m_cluster_sizes", lambda s, d: M.size_histogram(_cluster(WORKLOADS["points"], "capped")(s, d)), O.mutual_rounds(WORKLOADS["points"], "average", ", mem as (select a, b from state where kind = 'm' and step = (select max(step) from state)) select size, count(*) as clusters from (select b, count(*) as size from mem group by b) group by size"))
_add("m_hub_spoke_expected", lambda s, d: M.hub_spoke_expected(read_table(s, d, "supplier"), "s_suppkey", 9), "select i::int as round, n * (11 - i) as clusters_in, n * (11 - i) * (10 - i) // 2 as edges_in, n as merges from range(1, 10) as t(i), (select count(distinct s_suppkey) as n from supplier)")


def _m_cut(s, d):
    w = WORKLOADS["points"]
    items, edges = w.load(s, d)
    return S.cut(materialise(S.dendrogram(edges, w.theta, w.linkage()), "dendrogram"), items, w.theta // 2)


from dataclasses import replace as _replace  # noqa: E402

_add("m_cut_dendrogram", _m_cut, O.mutual_rounds(_replace(WORKLOADS["points"], theta=WORKLOADS["points"].theta // 2)))
_add("d_inequality_violations", _stage(WORKLOADS["points"], lambda e, k, w: G.inequality_violations(e, k).agg(F.count("*").alias("violations"))), "select 0::bigint as violations")
_add("d_triangle_violations", _stage(WORKLOADS["points"], lambda e, k, w: G.triangle_violations(e, k).agg(F.count("*").alias("violations"))), "select 0::bigint as violations")

from . import theory as _theory  # noqa: E402
from . import experiments as _experiments  # noqa: E402
from . import surface as _surface  # noqa: E402

for _more in (_theory, _experiments, _surface):
    QUERIES |= _more.QUERIES
    ORACLES |= _more.ORACLES


def entry(spark, folder):
    return _cluster(WORKLOADS["points"], "capped")(spark, folder)
