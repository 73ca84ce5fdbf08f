"""DuckDB texts for the stages and results of a workload."""

from __future__ import annotations

from .workloads import Workload

#: Distance of an edge row e(lo, hi, nlo, nhi, s, p, mn, mx) by linkage.
DISTANCE = {
    "average": "(s + (nlo * nhi - p) * {delta})::double / (nlo * nhi)::double",
    "maximum": "(case when p < nlo * nhi then {delta} else mx end)::double",
    "minimum": "mn::double",
}


def graph(w: Workload) -> str:
    """with ..., e: item edges with distance; d: both directions."""
    return f"""with recursive {w.sql.strip()},
e as (select lo, hi, d::double as dist, d from pairs),
dirs as (select lo as v, hi as u, dist, lo, hi from e union all select hi, lo, dist, lo, hi from e),
ranked as (select *, row_number() over (partition by v order by dist, lo, hi) as r, count(*) over (partition by v) as deg from dirs),
nn as (select v, u, dist, lo, hi from ranked where r = 1),
mutual as (select lo, hi, min(dist) as dist from nn where dist <= {w.theta} group by lo, hi having count(*) = 2)
"""


def mutual_rounds(w: Workload, kind: str = "average", last: str | None = None) -> str:
    """Memberships after all mutual rounds, by a recursive table that holds edges and memberships."""
    dist = DISTANCE[kind].format(delta=w.delta)
    return f"""with recursive {w.sql.strip()},
state as (
  (select 0 as step, 'e' as kind, lo as a, hi as b, 1::bigint as nlo, 1::bigint as nhi, d::bigint as s, 1::bigint as p, d::bigint as mn, d::bigint as mx from pairs
   union all select 0, 'm', item, item, 1, 1, 0, 0, 0, 0 from items)
  union all
  (with cur as (select step, a as lo, b as hi, nlo, nhi, s, p, mn, mx, {dist} as dist from state where kind = 'e'),
   best as (select v, arg_min(struct_pack(lo := lo, hi := hi), struct_pack(d := dist, l := lo, h := hi)) as k, min(struct_pack(d := dist, l := lo, h := hi)) as w
            from (select lo as v, * from cur union all select hi as v, * from cur) group by v),
   pick as (select w.l as lo, w.h as hi from best where w.d <= {w.theta} group by 1, 2 having count(*) = 2),
   sized as (select pick.lo, pick.hi, nlo + nhi as n from pick join cur using (lo, hi)),
   map as (select lo as m, hi as t, n from sized union all select hi, hi, n from sized),
   ends as (select coalesce(x.t, lo) as a, coalesce(y.t, hi) as b, coalesce(x.n, nlo) as na, coalesce(y.n, nhi) as nb, s, p, mn, mx
            from cur left join map x on lo = x.m left join map y on hi = y.m),
   fresh as (select least(a, b) as a, greatest(a, b) as b, max(case when a < b then na else nb end) as nlo, max(case when a < b then nb else na end) as nhi, sum(s)::bigint as s, sum(p)::bigint as p, min(mn) as mn, max(mx) as mx
             from ends where a <> b group by 1, 2),
   now as (select max(step) + 1 as step from state)
   select now.step, 'e', a, b, nlo, nhi, s, p, mn, mx from fresh, now where exists (from pick)
   union all
   select now.step, 'm', a, coalesce(map.t, b), 1, 1, 0, 0, 0, 0 from now, (select a, b from state where kind = 'm') left join map on b = map.m where exists (from pick))
)
""" + (last or "select a as item, b as label from state where kind = 'm' and step = (select max(step) from state)")


def components(w: Workload) -> str:
    return f"""with recursive {w.sql.strip()},
near as (select lo as a, hi as b from pairs where d <= {w.theta} union all select hi, lo from pairs where d <= {w.theta}),
reach as (select item, item as label from items union select r.item, near.b from reach r join near on r.label = near.a)
select item, max(label) as label from reach group by item"""


ROUND_COUNTS = """, steps as (select step, count(distinct b) as clusters from state where kind = 'm' group by step)
select step::int as round, (lag(clusters) over (order by step) - clusters)::bigint as merges from steps qualify step > 0 order by step"""
