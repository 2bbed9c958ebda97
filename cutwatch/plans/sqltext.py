"""Common table expressions of the SQL twins, over the same constants as the Spark plans."""

from __future__ import annotations

from cutwatch.functions.hashing import slots_sql

G1 = """g1 as (select distinct o_custkey as src, nxt as dst from
  (select o_custkey, lead(o_custkey) over (partition by o_orderdate order by o_orderkey) as nxt from orders) where nxt is not null)"""
G2 = """g2 as (select distinct user_id as src, prev as dst from
  (select user_id, lag(user_id) over (order by ts, event_id) as prev from events) where prev is not null)"""
G3 = """g3 as (select distinct l_partkey as src, nxt as dst from
  (select l_partkey, lead(l_partkey) over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey) as nxt from lineitem) where nxt is not null)"""
G4 = """g4 as (select distinct o_custkey as src, l_suppkey + (select max(c_custkey) + 1 from customer) as dst
  from orders join lineitem on o_orderkey = l_orderkey)"""
G7 = """g7 as (select distinct cast(c_nationkey as bigint) as src, cast(s_nationkey as bigint) as dst from orders join lineitem on o_orderkey = l_orderkey
  join customer on c_custkey = o_custkey join supplier on s_suppkey = l_suppkey)"""

#: Members of hopping windows (24 hours, every hour) and of days, by event type; u is the user, r the rank.
HOURLY = """hm as (select event_type as topic, date_trunc('hour', ts) + (h + 1) * interval 1 hour as window_end, user_id as u, min(ts) as first_ts
  from events, range(24) t(h) group by all),
hr as (select *, row_number() over (partition by topic, window_end order by first_ts, u) as r from hm)"""
DAILY = """dm as (select event_type as topic, cast(date_trunc('day', ts) as timestamp) + interval 1 day as window_end, user_id as u, min(ts) as first_ts from events group by all),
dr as (select *, row_number() over (partition by topic, window_end order by first_ts, u) as r from dm)"""
BRAND = """br as (select p_brand as brand, p_partkey as u, row_number() over (partition by p_brand order by p_partkey) as r from part)"""


def equal(a: str, b: str, by: list[str]) -> str:
    return " and ".join(f"{a}.{c} = {b}.{c}" for c in by)


def cols(a: str, by: list[str]) -> str:
    return ", ".join(f"{a}.{c}" for c in by)


def firsts(ranked: str, by: list[str], m: int, seed: int = 42) -> str:
    b = ", ".join(by)
    return f"firsts as (select {b}, slot, min(r) as first from (select {b}, r, unnest({slots_sql('u', m, seed=seed)}) as slot from {ranked}) group by {b}, slot)"


def adjacency(g: str, ranked: str, by: list[str], m: int, seed: int = 42) -> str:
    """CTE ``ah`` (by, r, ahat): neighbours whose apparent rank is below the member's."""
    b = ", ".join(by)
    return f"""{firsts(ranked, by, m, seed)},
near as (select {cols('x', by)}, x.r, e.v from {ranked} x join (select src as u, dst as v from {g} where src <> dst union all select dst, src from {g} where src <> dst) e on x.u = e.u),
cand as (select distinct {b}, v from near),
bits as (select {b}, v, len(s) as want, unnest(s) as slot from (select {b}, v, {slots_sql('v', m, seed=seed)} as s from cand)),
seen as (select {cols('c', by)}, c.v, max(f.first) as rhat from bits c join firsts f on {equal('c', 'f', by)} and c.slot = f.slot group by {cols('c', by)}, c.v, c.want having count(*) = c.want),
ah as (select {cols('n', by)}, n.r, cast(count(*) as double) as ahat from near n join seen s on {equal('n', 's', by)} and n.v = s.v where s.rhat < n.r group by {cols('n', by)}, n.r)"""


def steps(g: str, ranked: str, by: list[str]) -> str:
    """CTE ``st`` (by, u, r, d, lp, a, ahat), after a CTE ``ah``."""
    b = ", ".join(by)
    return f"""deg as (select src as u, count(*) as d, max(case when src = dst then 1 else 0 end) as lp from {g} group by src),
ex as (select {cols('x', by)}, greatest(x.r, y.r) as r, count(*) as a from {ranked} x join {g} e on e.src = x.u and e.src <> e.dst join {ranked} y on y.u = e.dst and {equal('x', 'y', by)} group by {cols('x', by)}, greatest(x.r, y.r)),
st as (select {cols('x', by)}, x.u, x.r, coalesce(d, 0) as d, coalesce(lp, 0) as lp, coalesce(a, 0) as a, coalesce(ahat, 0.0) as ahat
  from {ranked} x left join deg on deg.u = x.u left join ex on {equal('x', 'ex', by)} and x.r = ex.r left join ah on {equal('x', 'ah', by)} and x.r = ah.r)"""


def series(by: list[str]) -> str:
    """CTE ``se``: ``st`` with running sums and both values."""
    b = ", ".join(by)
    w = f"over (partition by {b} order by r rows unbounded preceding)"
    return f"""se as (select *, ahat - a as delta, case when nf > 0 then no / nf end as phi, case when nf > 0 then eo / nf end as est from
  (select *, sum(d) {w} as nf, sum(d - lp - a) {w} as no, sum(d - lp - ahat) {w} as eo from st))"""


def whole(by: list[str], round_: int = 6) -> str:
    """Final select over ``st``: one row a set."""
    b = ", ".join(by)
    phi = lambda x: f"case when sum(d) > 0 then sum(d - lp - {x}) / sum(d) end"
    return f"select {b}, count(*) as n_members, round({phi('a')}, {round_}) as phi_exact, round({phi('ahat')}, {round_}) as phi_est from st group by {b}"


def exact(g: str, ranked: str, by: list[str], value: str = "phi_exact") -> str:
    """Final select: exact conductance of each set."""
    return f"""select {cols('n', by)}, n.n_members, round(case when o.nf > 0 then o.no / o.nf end, 6) as {value}
from (select {cols('x', by)}, count(distinct u) as n_members from {ranked} x group by {cols('x', by)}) n left join
  (select {cols('x', by)}, count(*) as nf, count(*) - count(y.u) as no from {ranked} x join {g} e on e.src = x.u left join {ranked} y on y.u = e.dst and {equal('x', 'y', by)} group by {cols('x', by)}) o
  on {equal('n', 'o', by)}"""


def fill(mode: str, g: str, ranked: str, by: list[str], m: int, k: int = 3) -> str:
    """CTE ``ah`` of the modes that count bits."""
    est = lambda x: f"({x}) / {k}.0" if mode == "fill_linear" else f"case when ({x}) >= {m} then {m}.0 else -({m} / {k}.0) * ln(1 - ({x}) / {m}.0) end"
    store = f"""{firsts(ranked, by, m)},
store as (select distinct u, dir, slot from (select src as u, 'out' as dir, unnest({slots_sql('dst', m)}) as slot from {g} where src <> dst
  union all select dst, 'in', unnest({slots_sql('src', m)}) from {g} where src <> dst)),
common as (select {cols('x', by)}, x.r, s.dir, count(*) as own, count(case when f.first < x.r then 1 end) as x from {ranked} x join store s on s.u = x.u
  left join firsts f on {equal('x', 'f', by)} and f.slot = s.slot group by {cols('x', by)}, x.r, s.dir)"""
    b = ", ".join(by)
    if mode != "inclusion":
        return f"{store}, ah as (select {b}, r, sum({est('x')}) as ahat from common group by {b}, r)"
    return f"""{store},
held as (select {cols('x', by)}, x.r, count(f.slot) as held from {ranked} x left join firsts f on {equal('x', 'f', by)} and f.first < x.r group by {cols('x', by)}, x.r),
ah as (select {cols('c', by)}, c.r, sum({est('held')} + {est('own')} - ({est('held + own - x')})) as ahat from common c join held h on {equal('c', 'h', by)} and c.r = h.r group by {cols('c', by)}, c.r)"""


def probes(g: str, everyone: str, m: int) -> str:
    """CTE ``pr`` (u, dir, v): vertices of ``everyone`` that test positive in u's filters."""
    return f"""store as (select distinct u, dir, slot from (select src as u, 'out' as dir, unnest({slots_sql('dst', m)}) as slot from {g} where src <> dst
  union all select dst, 'in', unnest({slots_sql('src', m)}) from {g} where src <> dst)),
pb as (select v, len(s) as want, unnest(s) as slot from (select v, {slots_sql('v', m)} as s from {everyone})),
pr as (select s.u, s.dir, p.v from pb p join store s on s.slot = p.slot group by s.u, s.dir, p.v, p.want having count(*) = p.want)"""


#: Activations by event type, and who enters (1) or leaves (-1) the window that ends at hour h, as islands of hours.
BY_TYPE = "act as (select event_type as topic, user_id as u, ts from events)"


def slide(g: str, act: str, m: int, bits: int = 2, sticky: bool = False, method: str = "sum", refresh: int = 0, k: int = 3) -> str:
    """CTEs up to ``sl`` (topic, h, n_members, est, next): the counting-filter triple folded change by change, each
    slot on its own, over the changes of ``act`` (topic, u, ts); ``next`` is the hour of the topic's next change."""
    top = (1 << bits) - 1
    pair = "((src + dst) * (src + dst + 1) // 2 + dst)"
    epoch = f"turn // {refresh}" if refresh else "0"
    fresh = f"turn % {refresh} = 0" if refresh else "false"
    sub = (lambda a, b: f"case when {a} >= {top} then {a} else greatest({a} - ({b}), 0) end") if sticky else (lambda a, b: f"greatest({a} - ({b}), 0)")
    add = lambda x: f"least({x}, {top})"
    plus = [add("si + pi + least(so, pt) + least(po, st)"), add("st - least(po, st) + pt - least(so, pt)"), add("so - least(so, pt) + po - least(po, st)")]
    less = [sub("si", "pi + least(si, pt) + least(si, po)"), add(f"{sub('st', 'pt - least(si, pt)')} + least(si, po)"), add(f"{sub('so', 'po - least(si, po)')} + least(si, pt)")]
    joined = [add("pi + e.i + least(po, e.t) + least(e.o, pt)"), add("pt - least(e.o, pt) + e.t - least(po, e.t)"), add("po - least(po, e.t) + e.o - least(e.o, pt)")]
    size = (lambda c: f"(sum(d{c}) {{w}}) / {k}.0") if method == "sum" else (lambda c: f"case when sum(x{c}) {{w}} >= {m} then {m}.0 else -({m} / {k}.0) * ln(1 - (sum(x{c}) {{w}}) / {m}.0) end")
    w = "over (partition by topic, ep order by h)"
    return f"""{act},
ho as (select distinct topic, u, cast(floor(epoch(ts) / 3600) as bigint) as h from act),
fo as (select *, case when h - lag(h) over w <= 24 then 0 else 1 end as fresh from ho window w as (partition by topic, u order by h)),
ru as (select topic, u, h, sum(fresh) over (partition by topic, u order by h) as run from fo),
isl as (select topic, u, min(h) + 1 as enter, max(h) + 25 as leave from ru group by topic, u, run),
mv as (select topic, enter as h, u, 1 as c from isl union all select topic, leave, u, -1 from isl),
hrs as (select topic, h, row_number() over (partition by topic order by h) as turn from (select distinct topic, h from mv)),
ch as (select mv.topic, {epoch} as ep, mv.h, u, c from mv join hrs on hrs.topic = mv.topic and hrs.h = mv.h where not ({fresh})
  union all select isl.topic, {epoch}, hrs.h, u, 1 from isl join hrs on hrs.topic = isl.topic and {fresh} and hrs.h >= enter and hrs.h < leave),
es as (select src, dst, unnest({slots_sql(pair, m)}) as slot from {g}),
vp as (select u, slot, least(count(case when p = 'i' then 1 end), {top}) as i, least(count(case when p = 't' then 1 end), {top}) as t, least(count(case when p = 'o' then 1 end), {top}) as o
  from (select src as u, slot, case when src = dst then 'i' else 'o' end as p from es union all select dst, slot, 't' from es where src <> dst) group by u, slot),
ev as (select topic, ep, slot, h, c, i, t, o, row_number() over (partition by topic, ep, slot order by h, c, ch.u) as k from ch join vp on vp.u = ch.u),
ends as (select topic, ep, slot, null as h, null as c, 0 as i, 0 as t, 0 as o, max(k) + 1 as k from ev group by topic, ep, slot),
ea as (select * from ev union all select * from ends),
fd as (
  select topic, ep, slot, k, cast(0 as bigint) as si, cast(0 as bigint) as st, cast(0 as bigint) as so, i as pi, t as pt, o as po, h as ph, c as pc, cast(null as bigint) as eh, cast(0 as bigint) as di, cast(0 as bigint) as do_, cast(0 as bigint) as xi, cast(0 as bigint) as xo from ev where k = 1
  union all
  select topic, ep, slot, k, case when shut then ni else si end, case when shut then nt else st end, case when shut then no else so end, ji, jt, jo, h, c, case when shut then ph end,
    ni - si, no - so, cast(ni > 0 as bigint) - cast(si > 0 as bigint), cast(no > 0 as bigint) - cast(so > 0 as bigint)
  from (select topic, ep, slot, k, h, c, ph, shut, si, st, so, case when pc > 0 then {plus[0]} else {less[0]} end as ni, case when pc > 0 then {plus[1]} else {less[1]} end as nt, case when pc > 0 then {plus[2]} else {less[2]} end as no,
      case when shut then i else {joined[0].replace('e.', '')} end as ji, case when shut then t else {joined[1].replace('e.', '')} end as jt, case when shut then o else {joined[2].replace('e.', '')} end as jo
    from (select e.*, f.si, f.st, f.so, f.pi, f.pt, f.po, f.ph, f.pc, e.h is distinct from f.ph or e.c is distinct from f.pc as shut
      from fd f join ea e on e.topic = f.topic and e.ep = f.ep and e.slot = f.slot and e.k = f.k + 1))),
gd as (select topic, ep, eh as h, sum(di) as di, sum(do_) as do_, sum(xi) as xi, sum(xo) as xo from fd where eh is not null group by all),
gn as (select topic, ep, h, sum(c) as n from ch group by all),
gr as (select gn.topic, gn.ep, gn.h, n, coalesce(di, 0) as di, coalesce(do_, 0) as do_, coalesce(xi, 0) as xi, coalesce(xo, 0) as xo from gn left join gd on gd.topic = gn.topic and gd.ep = gn.ep and gd.h = gn.h),
gs as (select topic, h, cast(sum(n) {w} as bigint) as n_members, {size('i').format(w=w)} as i, {size('o_' if method == 'sum' else 'o').format(w=w)} as o from gr),
sl as (select topic, h, n_members, case when n_members > 0 and o + i > 0 then o / (o + i) end as est, lead(h) over (partition by topic order by h) as next from gs)"""


def slid(more: str = "") -> str:
    """Final select over ``sl``: every hour with members."""
    return f"select topic, make_timestamp(x * 3600 * 1000000) as window_end, n_members, round(est, 6) as phi_est from (select *, unnest(range(h, coalesce(next, h + 1))) as x from sl where n_members > 0) {more}"
