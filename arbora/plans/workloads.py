"""The experiment workloads on the given tables: items, pairs (lo, hi, d), delta and theta.

Each workload has a Spark builder and the same graph as DuckDB common table expressions
`items(item)` and `pairs(lo, hi, d)`.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.columns import char_ngrams, words
from ..operators.graph import Linkage, item_edges
from ..sources import generators as gen
from ..sources import similarity as sim
from ..sources.storage import read_table
from .fixtures import SIX_ITEMS

MICRO = 1_000_000
WORDS_SQL = "list_filter(regexp_split_to_array(lower(text), '[^\\p{L}\\p{N}]+'), lambda w: w <> '')"


@dataclass(frozen=True)
class Workload:
    name: str
    build: Callable[[SparkSession, str], tuple[DataFrame, DataFrame]]  # items, pairs
    sql: str
    delta: int
    theta: int
    caps: tuple[int, int] = (64, 64)
    #: items, sets and candidates, where pairs come from a Jaccard join up to theta
    candidates: Callable[[SparkSession, str], tuple[DataFrame, DataFrame, DataFrame]] | None = None

    def load(self, spark: SparkSession, folder: str) -> tuple[DataFrame, DataFrame]:
        """items, edges."""
        items, pairs = self.build(spark, folder)
        return items, item_edges(pairs)

    def linkage(self, kind: str = "average") -> Linkage:
        return Linkage(kind, self.delta)


def _copurchase(spark, folder):
    t = read_table(spark, folder, "lineitem")
    return t.select(F.col("l_partkey").cast("long").alias("item")).distinct(), sim.random_distances(sim.pairs_in_common(t, "l_orderkey", "l_partkey"))


COPURCHASE_SQL = """
items as (select distinct l_partkey::bigint as item from lineitem),
met as (select distinct a.l_partkey::bigint as lo, b.l_partkey::bigint as hi from lineitem a join lineitem b on a.l_orderkey = b.l_orderkey and a.l_partkey < b.l_partkey),
pairs as (select lo, hi, 1 + (lo * 7919 + hi * 104729 + lo * hi * 31) % 1000000 as d from met)"""


def _points(spark, folder):
    t = read_table(spark, folder, "part")
    p = t.groupBy(F.col("p_size").cast("long").alias("x"), F.round(F.col("p_retailprice") * 100).cast("long").alias("y")).agg(F.min("p_partkey").cast("long").alias("item")).select("item", "x", "y")
    square = 10_000 * (F.col("x") - F.col("x2")) * (F.col("x") - F.col("x2")) + (F.col("y") - F.col("y2")) * (F.col("y") - F.col("y2"))
    return p.select("item"), sim.euclid_edges_2d(p, (2, 200), square, 40_000, F.floor(10_000 * F.sqrt(square.cast("double"))))


POINTS_SQL = """
pts as (select min(p_partkey)::bigint as item, p_size::bigint as x, round(p_retailprice * 100)::bigint as y from part group by 2, 3),
items as (select item from pts),
met as (select a.item as lo, b.item as hi, 10000 * (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) as q from pts a join pts b on a.item < b.item and abs(a.x - b.x) <= 2 and abs(a.y - b.y) <= 200),
pairs as (select lo, hi, floor(10000 * sqrt(q::double))::bigint as d from met where q <= 40000)"""

JACCARD_SQL = """
tok as (select item, len(ws) as n, unnest(ws) as t from sets),
met as (select a.item as lo, b.item as hi, count(*) as i, max(a.n) as na, max(b.n) as nb from tok a join tok b on a.t = b.t and a.item < b.item and 1000000 * least(a.n, b.n) >= (1000000 - {limit}) * greatest(a.n, b.n) group by 1, 2),
pairs as (select lo, hi, (1000000 * (na + nb - 2 * i)) // (na + nb - i) as d from met where (1000000 * (na + nb - 2 * i)) // (na + nb - i) <= {limit})"""

#: The same pairs where common words are held by very many sets: only the rare words of a set meet.
PREFIX_SQL = """
tok as (select item, len(ws) as n, unnest(ws) as t from sets),
rare as (select t, count(*) as df from tok group by t),
ranked as (select item, n, t, row_number() over (partition by item order by df, t) as r from tok join rare using (t)),
prefix as (select * from ranked where r <= n - ceil(n * (1000000 - {limit}) / 1000000.0) + 1),
near as (select distinct a.item as lo, b.item as hi from prefix a join prefix b on a.t = b.t and a.item < b.item and 1000000 * least(a.n, b.n) >= (1000000 - {limit}) * greatest(a.n, b.n) and (1 + least(a.n - a.r, b.n - b.r)) * (2000000 - {limit}) >= (a.n + b.n) * (1000000 - {limit}) - 1000000),
met as (select lo, hi, len(list_intersect(x.ws, y.ws)) as i, len(x.ws) as na, len(y.ws) as nb from near join sets x on lo = x.item join sets y on hi = y.item),
pairs as (select lo, hi, (1000000 * (na + nb - 2 * i)) // (na + nb - i) as d from met where (1000000 * (na + nb - 2 * i)) // (na + nb - i) <= {limit})"""


def _documents(spark, folder, limit=400_000):
    t = read_table(spark, folder, "documents").select(F.col("doc_id").cast("long").alias("item"), words(F.col("text")).alias("tokens"))
    return t.select("item"), sim.jaccard_edges(t, limit)


DOCUMENTS_SQL = f"""
items as (select doc_id::bigint as item from documents),
sets as (select doc_id::bigint as item, list_distinct({WORDS_SQL}) as ws from documents),""" + JACCARD_SQL.format(limit=400_000)


def records(table: DataFrame, item, text: str = "text") -> DataFrame:
    """item, words: whole texts with at least one word; equal word lists are one item, the least."""
    t = table.select(item.cast("long").alias("item"), words(F.col(text)).alias("words")).where(F.size("words") > 0)
    return t.groupBy("words").agg(F.min("item").alias("item")).select("item", "words")


def _address_table(spark, folder) -> DataFrame:
    c, n, r = (read_table(spark, folder, x) for x in ("customer", "nation", "region"))
    t = c.join(n, c["c_nationkey"] == n["n_nationkey"]).join(r, n["n_regionkey"] == r["r_regionkey"])
    return t.select("c_custkey", F.concat_ws(" ", "c_name", "n_name", "r_name", "c_mktsegment").alias("text"))


ADDRESS_ROWS_SQL = "select c_custkey::bigint as item, concat_ws(' ', c_name, n_name, r_name, c_mktsegment) as text from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey"
RECORDS_SQL = """
raw as ({source}),
records as (select min(item) as item, ws from raw where len(ws) > 0 group by ws),"""
COPIES_SQL = """
many as (select item, ws, len(ws) as n, unnest(range(0, {last})) as k from records),
copies as (select item * 10 + k as item, item as origin, list_transform(ws, lambda w, i: case when k > 0 and (i - 1 = (7 * item + 3 * k) % n or i - 1 = (11 * item + k * k) % n)
  then case when (item + k) % 2 = 0 then w || 'q' || k when length(w) > 1 then substring(w, 2) else 'z' end else w end) as ws from many),
items as (select item from copies),
sets as (select item, list_distinct(ws) as ws from copies),"""
ZIPF_SQL = "case when (item * 7919 + 104729) % 100003 < 83500 then 1 when (item * 7919 + 104729) % 100003 < 93900 then 2 when (item * 7919 + 104729) % 100003 < 97000 then 3 when (item * 7919 + 104729) % 100003 < 98300 then 4 when (item * 7919 + 104729) % 100003 < 99000 then 5 when (item * 7919 + 104729) % 100003 < 99400 then 6 when (item * 7919 + 104729) % 100003 < 99650 then 7 when (item * 7919 + 104729) % 100003 < 99800 then 8 when (item * 7919 + 104729) % 100003 < 99900 then 9 else 10 end"

SOURCES: dict[str, tuple[Callable, str]] = {
    "documents": (lambda s, d: records(read_table(s, d, "documents"), F.col("doc_id")), f"select doc_id::bigint as item, {WORDS_SQL} as ws from documents"),
    "conversations": (lambda s, d: records(read_table(s, d, "conversations").where("role = 'user'"), F.col("conv_id") * 1000 + F.col("turn")), f"select (conv_id * 1000 + turn)::bigint as item, {WORDS_SQL} as ws from conversations where role = 'user'"),
    "benchmark": (lambda s, d: records(read_table(s, d, "benchmark"), F.col("item_id")), f"select item_id::bigint as item, {WORDS_SQL} as ws from benchmark"),
    "parts": (lambda s, d: records(read_table(s, d, "part").select("p_partkey", F.concat_ws(" ", "p_name", "p_brand", "p_type").alias("text")), F.col("p_partkey")), f"select item, {WORDS_SQL} as ws from (select p_partkey::bigint as item, concat_ws(' ', p_name, p_brand, p_type) as text from part)"),
    "addresses": (lambda s, d: records(_address_table(s, d), F.col("c_custkey")), f"select item, {WORDS_SQL} as ws from ({ADDRESS_ROWS_SQL})"),
    "people": (lambda s, d: gen.synthetic_people(read_table(s, d, "supplier"), "s_suppkey"), "select s_suppkey::bigint as item, list_transform(range(0, 12), lambda i: substring(md5(s_suppkey || '-' || i), 1, 8)) as ws from supplier"),
}


def copied(spark, folder, source: str, zipf: bool = False, copies: int = 9, percent: int = 100) -> DataFrame:
    records = gen.take_groups(SOURCES[source][0](spark, folder), percent)
    return gen.perturb_zipf(records) if zipf else gen.perturb_uniform(records, copies)


def _duplicates(source: str, zipf: bool, limit: int, of=sim.copied_edges):
    def build(spark, folder):
        records = SOURCES[source][0](spark, folder)
        last = gen.zipf_size(F.col("item")) - 1 if zipf else F.lit(9)
        items = records.select(F.explode(F.sequence(F.lit(0).cast("long"), last.cast("long"))).alias("k"), "item")
        found = of(records, last, limit)
        return items.select((F.col("item") * 10 + F.col("k")).alias("item")), *(found if isinstance(found, tuple) else (found,))

    return build


def _duplicates_sql(source: str, zipf: bool, limit: int) -> str:
    pairs = PREFIX_SQL if source == "documents" and not zipf else JACCARD_SQL
    return RECORDS_SQL.format(source=SOURCES[source][1]) + COPIES_SQL.format(last=ZIPF_SQL if zipf else 10) + pairs.format(limit=limit)


def _titles(spark, folder):
    a, b = SOURCES["documents"][0](spark, folder), SOURCES["benchmark"][0](spark, folder)
    both = gen.union_records(a, b, 1_000_000_000)
    return both.select("item"), sim.jaccard_edges(both.select("item", F.col("words").alias("tokens")), 400_000)


TITLES_SQL = f"""
raw as ({SOURCES['documents'][1]}), raw2 as ({SOURCES['benchmark'][1]}),
records as (select min(item) as item, ws from raw where len(ws) > 0 group by ws union all select min(item) + 1000000000, ws from raw2 where len(ws) > 0 group by ws),
items as (select item from records), sets as (select item, list_distinct(ws) as ws from records),""" + JACCARD_SQL.format(limit=400_000)


def _links(spark, folder):
    t = read_table(spark, folder, "pages").select(F.col("page_id").cast("long").alias("page"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), 1)).alias("to")).distinct()
    targets = t.groupBy("to").agg(F.min("page").alias("m")).select("to", F.conv(F.substring(F.md5("to"), 1, 11), 16, 10).cast("long").alias("h"))
    pairs = t.join(targets, "to").select(F.col("page").alias("lo"), (F.col("h") + 1_000_000_000).alias("hi")).distinct()
    return pairs.select(F.explode(F.array("lo", "hi")).alias("item")).distinct(), sim_hash(pairs)


def sim_hash(pairs: DataFrame) -> DataFrame:
    """Distances by rule for ids that may be too large to multiply."""
    return pairs.select("lo", "hi", (1 + (F.col("lo") * 7919 + (F.col("hi") % 1_000_003) * 104_729) % 1_000_000).alias("d"))


LINKS_SQL = """
hrefs as (select distinct page_id::bigint as page, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) as target from pages),
met as (select distinct page as lo, ('0x' || substring(md5(target), 1, 11))::bigint + 1000000000 as hi from hrefs),
items as (select lo as item from met union select hi from met),
pairs as (select lo, hi, 1 + (lo * 7919 + (hi % 1000003) * 104729) % 1000000 as d from met)"""


def _bipartite(spark, folder):
    o, line = read_table(spark, folder, "orders"), read_table(spark, folder, "lineitem")
    met = o.join(line, o["o_orderkey"] == line["l_orderkey"]).select(F.col("o_custkey").cast("long").alias("lo"), (F.col("l_suppkey") + 10_000_000).cast("long").alias("hi")).distinct()
    return met.select(F.explode(F.array("lo", "hi")).alias("item")).distinct(), sim_hash(met)


BIPARTITE_SQL = """
met as (select distinct o_custkey::bigint as lo, (l_suppkey + 10000000)::bigint as hi from orders join lineitem on o_orderkey = l_orderkey),
items as (select lo as item from met union select hi from met),
pairs as (select lo, hi, 1 + (lo * 7919 + (hi % 1000003) * 104729) % 1000000 as d from met)"""


def _vectors(spark, folder):
    t = read_table(spark, folder, "embeddings").select(F.col("vec_id").cast("long").alias("item"), F.transform("embedding", lambda x: F.floor(x.cast("double") * 10_000).cast("long")).alias("v"))
    pairs = sim.euclid_edges_vec(t, 1_200_000)
    return t.select("item"), pairs


VECTORS_SQL = """
vecs as (select vec_id::bigint as item, list_transform(embedding, lambda x: floor(x::double * 10000)::bigint) as v from embeddings),
items as (select item from vecs),
met as (select a.item as lo, b.item as hi, floor(100 * sqrt(list_sum(list_transform(list_zip(a.v, b.v), lambda p: (p[1] - p[2]) * (p[1] - p[2])))::double))::bigint as d from vecs a join vecs b on a.item < b.item),
pairs as (select lo, hi, d from met where d <= 1200000)"""


def _triples(spark, folder):
    t = read_table(spark, folder, "part").groupBy(F.concat_ws(" ", "p_name", "p_brand", "p_type").alias("text")).agg(F.min("p_partkey").cast("long").alias("item"))
    return t.select("item"), sim.jaccard_edges(t.select("item", words(F.col("text")).alias("tokens")), 400_000)


TRIPLES_SQL = f"""
recs as (select min(p_partkey)::bigint as item, concat_ws(' ', p_name, p_brand, p_type) as text from part group by 2),
items as (select item from recs), sets as (select item, list_distinct({WORDS_SQL}) as ws from recs),""" + JACCARD_SQL.format(limit=400_000)


def _address_grams(spark, folder):
    t = _address_table(spark, folder).groupBy("text").agg(F.min("c_custkey").cast("long").alias("item"))
    return t.select("item", char_ngrams(F.col("text"), 3).alias("tokens"))


def _addresses(spark, folder):
    t = _address_grams(spark, folder)
    return t.select("item"), sim.jaccard_edges(t, 200_000)


def _address_candidates(spark, folder):
    t = _address_grams(spark, folder)
    return t.select("item"), *sim.jaccard_candidates(t, 200_000)


ADDRESSES_SQL = f"""
recs as (select min(item) as item, text from ({ADDRESS_ROWS_SQL}) group by 2),
items as (select item from recs), sets as (select item, list_distinct(list_transform(range(1, length(text) - 1), lambda i: substring(text, i, 3))) as ws from recs),""" + JACCARD_SQL.format(limit=200_000)


def _spokes(du: int):
    def build(spark, folder):
        hubs = read_table(spark, folder, "supplier").select((F.col("s_suppkey").cast("long") * 1000).alias("h"))
        return hubs.select(F.explode(F.transform(F.sequence(F.lit(0), F.lit(du)), lambda i: F.col("h") + i)).alias("item")), gen.hub_spoke_pairs(hubs, du)

    return build


def _spokes_sql(du: int) -> str:
    return f"""
base as (select s_suppkey::bigint * 1000 as h from supplier),
items as (select h + i as item from base, unnest(range(0, {du + 1})) as u(i)),
pairs as (select h + i as lo, h + j as hi, case when i = 0 then (30 + j) * 1000 else 60000 end as d from base, unnest(range(0, {du + 1})) as u(i), unnest(range(0, {du + 1})) as x(j) where i < j)"""


def _six_items(spark, folder):
    pairs = spark.createDataFrame([(a, b, d * 1000) for (a, b), d in SIX_ITEMS.items()], "lo long, hi long, d long")
    return pairs.select(F.explode(F.array("lo", "hi")).alias("item")).distinct(), pairs


SIX_ITEMS_SQL = f"""
pairs as (select * from (values {', '.join(f'({a}::bigint, {b}::bigint, {d * 1000}::bigint)' for (a, b), d in SIX_ITEMS.items())}) as t(lo, hi, d)),
items as (select lo as item from pairs union select hi from pairs)"""


WORKLOADS: dict[str, Workload] = {
    w.name: w
    for w in (
        Workload("copurchase", _copurchase, COPURCHASE_SQL, MICRO, 300_000, (32, 32)),
        Workload("points", _points, POINTS_SQL, 4 * MICRO, MICRO, (16, 16)),
        Workload("documents", _documents, DOCUMENTS_SQL, MICRO, 400_000),
        Workload("titles", _titles, TITLES_SQL, MICRO, 400_000),
        Workload("links", _links, LINKS_SQL, MICRO, 600_000),
        Workload("bipartite", _bipartite, BIPARTITE_SQL, MICRO, 300_000, (32, 32)),
        Workload("vectors", _vectors, VECTORS_SQL, 2 * MICRO, 1_150_000),
        Workload("triples", _triples, TRIPLES_SQL, MICRO, 400_000),
        Workload("addresses", _addresses, ADDRESSES_SQL, MICRO, 200_000, candidates=_address_candidates),
        *(
            Workload(f"{kind}_{source}{suffix}", _duplicates(source, kind == "zipf", limit), _duplicates_sql(source, kind == "zipf", limit), MICRO, limit, candidates=_duplicates(source, kind == "zipf", limit, sim.copied_candidates))
            for source in SOURCES
            for kind, suffix, limit in (("uniform", "", 400_000), ("zipf", "", 400_000), ("uniform", "_02", 200_000))
        ),
        Workload("six_items", _six_items, SIX_ITEMS_SQL, 100_000, 80_000, (4, 4)),
        *(Workload(f"spokes{du}", _spokes(du), _spokes_sql(du), MICRO, 80_000) for du in (1, 3, 9)),
    )
}
