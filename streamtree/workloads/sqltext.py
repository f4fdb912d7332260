"""SQL pieces that the checks of several queries share."""

from __future__ import annotations

from ..functions.migration import mixed

LINES = "select l_suppkey as stream_id, row_number() over (partition by l_suppkey order by l_shipdate, l_orderkey, l_linenumber, l_partkey, l_extendedprice) - 1 as tick, cast(round(l_extendedprice * 100) as bigint) as v from lineitem"
EVENTS = "select user_id as stream_id, row_number() over (partition by user_id order by ts, event_id) - 1 as tick, cast(round(value * 100) as bigint) as v from events"


def walk(points: str) -> str:
    return f"select stream_id, tick, cast(sum(v - mean) over (partition by stream_id order by tick) as bigint) as v from (select *, cast(sum(v) over (partition by stream_id) as bigint) // count(*) over (partition by stream_id) as mean from ({points}))"


def windows(points: str, ws: int, updates: int | None = None) -> str:
    limit = f" and tick - {ws - 1} <= {updates}" if updates is not None else ""
    return f"select cast(tick - {ws - 1} as bigint) as update_no, stream_id, w from (select stream_id, tick, list(v) over (partition by stream_id order by tick rows between {ws - 1} preceding and current row) as w from ({points})) where len(w) = {ws}{limit}"


def erp(pairs: str, gap: int = 0, tag: str = "") -> str:
    """CTEs up to ``dist(pid, d)`` for ``pairs`` (pid, a, b): one row of the alignment table a step. ``tag`` ends the names, for several in one query."""
    return f"""pairs{tag} as ({pairs}),
base{tag} as (select pid, a, b, list_transform(range(0, len(b) + 1), lambda j: cast(coalesce(list_sum(list_transform(b[1:j], lambda x: abs(x - {gap}))), 0) as bigint)) as g from pairs{tag}),
table_rows{tag}(pid, i, r) as (
  select pid, 0, g from base{tag}
  union all
  select t.pid, t.i + 1, list_transform(range(0, len(b) + 1), lambda j: g[j + 1] + list_min(list_transform(range(0, j + 1), lambda k:
    least(r[k + 1] + abs(a[t.i + 1] - {gap}), case when k > 0 then r[k] + abs(a[t.i + 1] - b[k]) else 9000000000000000000 end) - g[k + 1])))
  from table_rows{tag} t join base{tag} using (pid) where t.i < len(a)),
dist{tag} as (select pid, cast(r[len(r)] as bigint) as d from table_rows{tag} join base{tag} using (pid) where i = len(a))"""


def root(ws: int = 20, pairs: int = 16, seed: int = 0) -> str:
    """CTEs up to ``best`` and ``members`` of the root over the first windows of the suppliers' walks."""
    objects = f"objects as (select stream_id, w from ({windows(walk(LINES), ws, 0)})),"
    ranked = f"ranked as (select *, row_number() over (order by {mixed(seed, 'cast(1 as bigint)', 'stream_id')}, stream_id) - 1 as r from objects),"
    cand = f"cand as (select cast(a.r // 2 as integer) as pair, a.stream_id as a_id, a.w as a, b.stream_id as b_id, b.w as b from ranked a join ranked b on b.r = a.r + 1 and a.r % 2 = 0 where a.r < {2 * pairs}),"
    sides = "select pair * 1000000 + stream_id * 2 + k as pid, w as a, case when k = 0 then cand.a else cand.b end as b from objects, cand, range(2) x(k)"
    return f"""{objects} {ranked} {cand} {erp(sides)},
dd as (select cast((pid // 1000000) as integer) as pair, (pid % 1000000) // 2 as stream_id, max(case when pid % 2 = 0 then d end) as d1, max(case when pid % 2 = 1 then d end) as d2 from dist group by 1, 2),
cuts as (select pair, cast(quantile_disc(d1 - d2, 0.5) as bigint) as cut from dd group by pair),
spreads as (select pair, cut, stddev_pop(abs(cut - (d1 - d2))) as spread from dd join cuts using (pair) group by pair, cut),
best as (select pair, cut, a_id, b_id, cand.a, cand.b from spreads join cand using (pair) order by round(spread, 6) desc, pair limit 1),
members as (select stream_id, d1, d2, cut, case when d1 - d2 <= cut then 1 else 2 end as side from dd join best using (pair))"""
