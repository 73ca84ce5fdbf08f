"""Queries against their DuckDB texts at the smallest scale."""

import datetime

import pytest

from arbora.plans import catalog

SF = "/root/testdata/sf0.001"
FAST = [q for q in catalog.ORACLES if q.startswith(("g_points", "g_links", "g_zipf_doc", "g_uniform_doc", "g_vectors", "s_points", "rel_join", "rel_agg", "rel_cube", "rel_sym", "win_", "fn_", "udf", "udtf", "sql_", "d_", "st_tumbling", "st_dedup", "m_hub", "m_points", "c_points_capped", "c_points_radius", "c_points_components", "c_documents_capped"))]


def norm(x):
    if isinstance(x, float):
        return float(f"{x:.9g}")
    if isinstance(x, datetime.datetime):
        return x.isoformat()
    return x


@pytest.mark.parametrize("name", FAST)
def test_query(spark, duck, name):
    df = catalog.QUERIES[name](spark, SF)
    columns = sorted(df.columns)
    mine = sorted((tuple(norm(r[c]) for c in columns) for r in df.collect()), key=repr)
    found = duck.sql(catalog.ORACLES[name])
    assert sorted(found.columns) == columns
    at = [found.columns.index(c) for c in columns]
    assert mine == sorted((tuple(norm(r[i]) for i in at) for r in found.fetchall()), key=repr)


def test_minhash_finds_most(spark):
    exact = {tuple(r) for r in catalog.QUERIES["g_jaccard_exact"](spark, SF).select("lo", "hi").collect()}
    some = {tuple(r) for r in catalog.QUERIES["g_minhash"](spark, SF).select("lo", "hi").collect()}
    assert some <= exact and len(some) * 3 >= len(exact)


def test_merge_progress(spark):
    rows = catalog.QUERIES["m_merge_progress"](spark, SF).collect()
    assert {r["method"] for r in rows} == {"mutual", "hub"}
    assert all(0 < r["of_left"] <= 1 for r in rows)
