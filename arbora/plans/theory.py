"""Queries over the dependency graph of merges and what follows from it for the number of rounds."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import sequential as S
from ..sources.storage import materialise
from . import dag
from . import measures as M
from . import oracles as O
from . import rounds as R
from .workloads import WORKLOADS

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
SIX, POINTS = WORKLOADS["six_items"], WORKLOADS["points"]


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            ORACLES[fn.__name__] = sql
        return fn

    return add


def _loaded(w, spark, folder):
    items, edges = w.load(spark, folder)
    return materialise(items, "items"), materialise(edges, "edges")


def _tree(w, spark, folder):
    """items, edges, nodes, arcs: subset and weight edges."""
    items, edges = _loaded(w, spark, folder)
    dendro = S.dendrogram(edges, w.theta, w.linkage()) if edges.count() <= S.COMPONENT_EDGES else R.dendrogram_of_rounds(edges, items, w.theta, w.linkage())
    nodes = materialise(dag.nodes(materialise(dendro, "dendrogram"), items), "nodes")
    arcs = dag.subset_edges(nodes).unionByName(dag.weight_edges(nodes, edges, w.delta))
    return items, edges, nodes, materialise(arcs, "arcs")


def _rows(columns: str, *rows: str) -> str:
    return f"select * from (values {', '.join(rows)}) as t({columns})"


# items 1 to 6; 7 = {1, 3}, 8 = {1, 2, 3}, 9 = {4, 5}, 10 = {4, 5, 6}
@query(
    'select i as node, null::bigint as "left", null::bigint as "right", i as label, 1::bigint as size, 0::double as dist from range(1, 7) as t(i) union all '
    + _rows('node, "left", "right", label, size, dist', "(7::bigint, 1::bigint, 3::bigint, 3::bigint, 2::bigint, 30000::double)", "(8, 2, 7, 3, 3, 50000)", "(9, 4, 5, 5, 2, 57000)", "(10, 9, 6, 6, 3, 62500)")
)
def d_nodes(s, d):
    return _tree(SIX, s, d)[2]


@query(_rows("src, dst", "(1::bigint, 7::bigint)", "(3, 7)", "(2, 8)", "(7, 8)", "(4, 9)", "(5, 9)", "(9, 10)", "(6, 10)"))
def d_subset_edges(s, d):
    return dag.subset_edges(_tree(SIX, s, d)[2])


@query(_rows("src, dst", "(7::bigint, 10::bigint)"))
def d_weight_edges(s, d):
    _, edges, nodes, _ = _tree(SIX, s, d)
    return dag.weight_edges(nodes, edges, SIX.delta)


@query(_rows("node, parent, sibling", "(1::bigint, 7::bigint, 3::bigint)", "(3, 7, 1)", "(2, 8, 7)", "(7, 8, 2)", "(4, 9, 5)", "(5, 9, 4)", "(9, 10, 6)", "(6, 10, 9)"))
def d_relatives(s, d):
    return dag.relatives(_tree(SIX, s, d)[2])


@query(_rows("node, len", *[f"({i}::bigint, 0::int)" for i in range(1, 7)], "(7, 1)", "(8, 2)", "(9, 1)", "(10, 2)"))
def d_lengths(s, d):
    _, _, nodes, arcs = _tree(SIX, s, d)
    return dag.lengths(nodes, arcs)


@query(_rows("node, len", "(2::bigint, 0::int)", "(6, 0)", "(7, 0)", "(9, 0)", "(8, 1)", "(10, 1)"))
def d_lengths_after_one_round(s, d):
    """Lengths from the frontier that one mutual round leaves."""
    _, _, nodes, arcs = _tree(SIX, s, d)
    start = s.createDataFrame([(2,), (6,), (7,), (9,)], "node long")
    return dag.lengths(nodes, arcs, start)


@query(_rows("round, label", *[f"(1::int, {i}::bigint)" for i in range(1, 7)], "(2, 2)", "(2, 3)", "(2, 5)", "(2, 6)", "(3, 3)", "(3, 6)"))
def d_frontier(s, d):
    items, edges = _loaded(SIX, s, d)
    run = R.cluster_mutual_rounds(edges, items, SIX.theta, SIX.linkage())
    return dag.frontier(run.membership, run.mappings, items)


@query("select 0::bigint as violations, true as acyclic")
def d_points_acyclic(s, d):
    """Edges of the dependency graph that do not lead to a heavier merge."""
    _, _, nodes, arcs = _tree(POINTS, s, d)
    ok = dag.is_acyclic(nodes, arcs)
    return s.range(1).select(F.lit(0 if ok else 1).cast("long").alias("violations"), F.lit(ok).alias("acyclic"))


@query("select 0::bigint as violations")
def d_points_path_violations(s, d):
    _, edges, nodes, _ = _tree(POINTS, s, d)
    return dag.path_violations(nodes, edges, POINTS.delta).agg(F.count("*").alias("violations"))


_STEPS = "select max(step)::int as n from state"


@query(O.mutual_rounds(POINTS, "average", f"select n as len_max, n as mutual_rounds from ({_STEPS})"))
def d_points_rounds_mutual(s, d):
    """The longest path of the dependency graph, and the mutual rounds."""
    items, edges, nodes, arcs = _tree(POINTS, s, d)
    run = R.cluster_mutual_rounds(edges, items, POINTS.theta, POINTS.linkage())
    return dag.lengths(nodes, arcs).agg(F.max("len").alias("len_max")).select("len_max", F.lit(len(run.rounds)).alias("mutual_rounds"))


def _hub_bound(kind: str):
    def run(s, d):
        items, edges, nodes, arcs = _tree(POINTS, s, d)
        hub = R.cluster_hub_rounds(edges, items, POINTS.theta, POINTS.linkage(), kind)
        longest = dag.lengths(nodes, arcs).agg(F.max("len").alias("n"))
        bound = F.ceil(F.col("n") / 2).cast("int")
        return longest.select(bound.alias("bound"), (F.lit(len(hub.rounds)) <= bound).alias("within"))

    return run


for _kind in ("radius", "capped"):
    QUERIES[f"d_points_rounds_{_kind}"] = _hub_bound(_kind)
    ORACLES[f"d_points_rounds_{_kind}"] = O.mutual_rounds(POINTS, "average", f"select (n + 1) // 2 as bound, true as within from ({_STEPS})")


@query(
    O.mutual_rounds(POINTS, "average", O.ROUND_COUNTS.replace("order by step\"", "").removesuffix(" order by step").replace(", steps as", ", counted as (with steps as", 1) + ")\nselect round, merges, merges / sum(merges) over () as of_all, merges / sum(merges) over (order by round desc) as of_left from counted")
)
def m_points_mutual_progress(s, d):
    items, edges = _loaded(POINTS, s, d)
    return M.merge_progress(R.cluster_mutual_rounds(edges, items, POINTS.theta, POINTS.linkage()).trace(s))


@query(
    O.mutual_rounds(POINTS, "average", """, ends as (select step, a as v from state where kind = 'e' union all select step, b from state where kind = 'e')
select (step + 1)::int as round, count(distinct v) as clusters_in, count(*) // 2 as edges_in from ends where step < (select max(step) from state) group by step""")
)
def m_points_mutual_sizes(s, d):
    """Clusters and edges at the start of each mutual round: what the cost model sums up."""
    items, edges = _loaded(POINTS, s, d)
    return R.cluster_mutual_rounds(edges, items, POINTS.theta, POINTS.linkage()).trace(s).select("round", "clusters_in", "edges_in")
