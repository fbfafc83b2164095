"""Oracle SQL, written apart from the DataFrame plans: CTE texts that queries put together."""

from __future__ import annotations

SALES = """select row_number() over () as oid, l_orderkey * 8 + l_linenumber + 131 * l_partkey + 1009 * l_suppkey as seed,
  round(l_extendedprice * 100)::bigint as cents, (date_diff('day', date '1995-01-01', l_shipdate::date) + 1)::bigint as tick,
  r_name, cn.n_name, p_type, p_brand, c_mktsegment, sn.n_name as s_nation, l_shipdate
  from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation cn on c_nationkey = cn.n_nationkey
  join region on cn.n_regionkey = r_regionkey join part on l_partkey = p_partkey join supplier on l_suppkey = s_suppkey join nation sn on s_nationkey = sn.n_nationkey"""
ITEMS = """select row_number() over () as oid, l_orderkey * 8 + l_linenumber + 131 * l_partkey + 1009 * l_suppkey as seed,
  round(l_extendedprice * 100)::bigint as cents, (date_diff('day', date '1995-01-01', l_shipdate::date) + 1)::bigint as tick, p_type, p_brand,
  l_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate from lineitem join part on l_partkey = p_partkey"""
EVENTS = """select row_number() over () as oid, event_id as seed, round(value * 100)::bigint as cents,
  floor(epoch(ts - timestamp '2024-01-01') / 3600)::bigint + 1 as tick, event_type, regexp_extract(props, '[0-9]+')::bigint as k, k // 10 as k_bin, user_id % 12 as user_bin, ts, event_id from events"""


def alternatives(source: str, m: int = 10, step: int = 100) -> str:
    """CTEs src, alts(.., i, m, pw)."""
    return f"""src as ({source}),
raw as (select src.*, i, (cents * (90054 + 2 * (((seed % 100003) * (7919 * i + 31) + 104729 * i) % 10007))) // {100060 * step} as m,
        1 + ((seed % 99991) * (104729 * i + 17) + 7919 * i) % 9 as w from src, unnest(range(1, {m + 1})) as t(i)),
cum as (select *, sum(w) over (partition by oid order by i rows unbounded preceding)::bigint as cw, sum(w) over (partition by oid)::bigint as tw from raw),
alts as (select *, (1000 * cw) // tw - (1000 * (cw - w)) // tw as pw from cum)"""


def moments(source: str, m: int = 10, step: int = 100) -> str:
    """Adds moms(oid, em, vm) joined back as objs."""
    return alternatives(source, m, step) + """,
moms as (select oid, sum(pw * m)::bigint as em, (1000 * sum(pw * m * m) - sum(pw * m) * sum(pw * m))::bigint as vm from alts group by oid),
objs as (select * from src join moms using (oid))"""


def r(x: str, places: int = 6) -> str:
    return f"floor(({x}) * 1e{places} + 0.50037) / 1e{places}"


def sums(by: list[str], name: str = "sums", source: str = "objs", where: str = "") -> str:
    keys = "".join(f"{c}, " for c in by)
    group = f"group by {', '.join(by)}" if by else ""
    return f"""{name} as (select {keys}count(*) as n, min(tick) as t_lo, max(tick) as t_hi, sum(em)::hugeint as e0, sum(em::hugeint * tick)::hugeint as e1,
  sum(vm)::hugeint as v0, sum(vm::hugeint * tick)::hugeint as v1, sum(vm::hugeint * tick * tick)::hugeint as v2 from {source} {where} {group})"""


def lines(name: str = "lines", source: str = "sums", places: int = 6) -> str:
    """Sums to moments, rounded."""
    return f"""{name}_a as (select *, (t_hi - t_lo + 1)::double as t, e0::double / 1e3 as a0, (e1 - (t_lo - 1) * e0)::double / 1e3 as a1, v0::double / 1e6 as b0,
  (v1 - (t_lo - 1) * v0)::double / 1e6 as b1, (v2 - 2 * (t_lo - 1) * v1 + (t_lo - 1) * (t_lo - 1) * v0)::double / 1e6 as b2 from {source}),
{name}_b as (select *, case when t > 1 then 12e0 / (t * t * t - t) end as c, (t + 1e0) / 2e0 as h from {name}_a),
{name}_c as (select *, c * (a1 - h * a0) as x, c * c * greatest(b2 - 2e0 * h * b1 + h * h * b0, 0e0) as vx, c * (b1 - h * b0) as q from {name}_b where t > 1
  union all by name select *, null::double as x, null::double as vx, null::double as q from {name}_b where t <= 1),
{name} as (select * exclude (e0, e1, v0, v1, v2, t, a0, a1, b0, b1, b2, c, h, x, vx, q), {r('x', places)} as e_eta, {r('a0 / t - h * x', places)} as e_theta, {r('vx', places)} as v_eta,
  case when x is null then null else {r('greatest(b0 / (t * t) - 2e0 * h * q / t + h * h * vx, 0e0)', places)} end as v_theta, {r('q / t - h * vx', places)} as cov from {name}_c)"""


def sketch(source: str, by: list[str], places: int = 6, m: int = 10) -> str:
    return f"with {moments(source, m)}, {sums(by)}, {lines(places=places)} select * from lines"


BOUNDS = """case when e_eta is null then 0e0 when e_eta < {tau} then 0e0 when v_eta = 0 then 1e0 else (e_eta - {tau}) * (e_eta - {tau}) / (v_eta + (e_eta - {tau}) * (e_eta - {tau})) end as prob_low,
case when e_eta is null then 0e0 when e_eta >= {tau} then 1e0 when v_eta = 0 then 0e0 else v_eta / (v_eta + ({tau} - e_eta) * ({tau} - e_eta)) end as prob_high"""


def bounded(source: str, tau: float, tau_p: float, name: str = "judged") -> str:
    return f"""{name}_a as (select *, {BOUNDS.format(tau=f'{tau}::double')} from {source}),
{name} as (select *, case when prob_low > {tau_p} then 'accept' when prob_high <= {tau_p} then 'reject' else 'undecided' end as verdict from {name}_a)"""


# cells of few objects: three days of one type, k_bin and user_bin
SPAN = ["event_type", "k_bin", "user_bin", "span"]
SPANS = f"select *, (tick - 1) // 72 as span from ({EVENTS})"
# day ticks and coarse measures: cells of hundreds of objects whose slopes have few values
DAYS = f"select * replace ((tick - 1) // 24 + 1 as tick) from ({EVENTS})"


def ranked(source: str, cell: list[str], m: int = 3, step: int = 500) -> str:
    """CTEs ranked(.., cid, r): objects of a cell in order of arrival, and cells(cid, .., t_lo, t_hi, n)."""
    keys = ", ".join(cell)
    return f"""{alternatives(source, m, step)},
ranked as (select *, dense_rank() over (partition by {keys} order by event_id) as r, dense_rank() over (order by {keys}) as cid from alts),
cells as (select cid, {', '.join(f'any_value({c}) as {c}' for c in cell)}, min(tick) as t_lo, max(tick) as t_hi, max(r) as n from ranked group by cid)"""


def cell_pmf(cell: list[str] = SPAN, source: str = SPANS, m: int = 3, step: int = 500) -> str:
    """pmf: the distribution of (s0, s1) of each cell, by recursion over its objects; slopes: eta and theta of each."""
    keys = ", ".join(cell)
    return f"""recursive {ranked(source, cell, m, step)},
given as (select cid, r, tick, m, sum(pw) / 1e3 as w from ranked group by all),
walk(cid, r, s0, s1, p) as (
  select cid, 0::bigint, 0::bigint, 0::bigint, 1e0::double from cells
  union all
  select w.cid, w.r + 1, (w.s0 + a.m)::bigint, (w.s1 + a.tick * a.m)::bigint, sum(w.p * a.w)::double
  from walk w join given a on a.cid = w.cid and a.r = w.r + 1 group by 1, 2, 3, 4),
pmf as (select {keys}, t_lo, t_hi, s0, s1, p from walk join cells using (cid) where r = n),
sloped as (select *, t_hi - t_lo + 1 as t, 6e0 * (2 * (s1 - (t_lo - 1) * s0) - (t_hi - t_lo + 2) * s0) / ((t_hi - t_lo + 1) ** 3 - (t_hi - t_lo + 1)) as eta from pmf where t_hi > t_lo),
slopes as (select *, s0::double / t - eta * (t + 1) / 2e0 as theta from sloped)"""


def cell_slopes(cell: list[str], source: str, m: int, step: int) -> str:
    """slopes(.., z, p, eta): of the slope alone, one dimension."""
    keys = ", ".join(cell)
    return f"""recursive {ranked(source, cell, m, step)},
given as (select cid, r, ((2 * tick - t_lo - t_hi) * m)::bigint as z, sum(pw) / 1e3 as w from ranked join cells using (cid) group by all),
walk(cid, r, z, p) as (
  select cid, 0::bigint, 0::bigint, 1e0::double from cells
  union all
  select w.cid, w.r + 1, (w.z + a.z)::bigint, sum(w.p * a.w)::double from walk w join given a on a.cid = w.cid and a.r = w.r + 1 group by 1, 2, 3),
slopes as (select {keys}, z, p, 6e0 * z / ((t_hi - t_lo + 1) ** 3 - (t_hi - t_lo + 1)) as eta from walk join cells using (cid) where r = n and t_hi > t_lo)"""


def stepped(cell: list[str] = SPAN, source: str = SPANS, m: int = 3, step: int = 500) -> str:
    """lines(cid, eta, theta, p): slope and intercept rounded to integers after each object and each empty tick, by recursion over steps."""
    return f"""recursive {ranked(source, cell, m, step)},
given as (select cid, r, tick, m, sum(pw) / 1e3 as w from ranked group by all),
arrivals as (select *, lag(tick) over (partition by cid order by r) as before from (select distinct cid, r, tick, t_lo from given join cells using (cid))),
moves as (
  select cid, r, 0 as j, 'seed' as kind, 1 as t, 1 as k from arrivals where before is null
  union all select cid, r, 0, 'in', before - t_lo + 1, tick - t_lo + 1 from arrivals where before = tick
  union all select cid, r, j, case when j = tick - before then 'on' else 'gap' end, before - t_lo + j, null from arrivals, unnest(range(1, tick - before + 1)) as x(j) where before < tick),
numbered as (select *, row_number() over (partition by cid order by r, j) as pos from moves),
shifts as (
  select cid, pos, kind, case when kind = 'gap' then 0 else m end as m, case when kind = 'gap' then 1e0 else w end as w, t,
    case when kind = 'in' and t > 1 then 6e0 * (2 * k - t - 1) / (t * t * t - t) else 0e0 end as a, case when kind = 'in' and t > 1 then 2e0 * (2 * t - 3 * k + 1) / (t * (t - 1)) else 1e0 end as b
  from numbered join given using (cid, r) where kind <> 'gap' or m = (select min(g.m) from given g where g.cid = numbered.cid and g.r = numbered.r)),
walk(cid, pos, eta, theta, p) as (
  select cid, 0::bigint, 0e0, 0e0, 1e0 from cells
  union all
  select w.cid, w.pos + 1, floor(case when kind in ('seed', 'in') then w.eta + s.a * s.m + 0.5e0 else (s.t - 4)::double / (s.t + 2) * w.eta + -6e0 / ((s.t + 1) * (s.t + 2)) * w.theta + 6e0 / ((s.t + 1) * (s.t + 2)) * s.m + 0.5e0 end),
    floor(case when kind in ('seed', 'in') then w.theta + s.b * s.m + 0.5e0 else 2e0 * w.eta + (s.t + 3)::double / (s.t + 1) * w.theta + -2e0 / (s.t + 1) * s.m + 0.5e0 end), sum(w.p * s.w)::double
  from walk w join shifts s on s.cid = w.cid and s.pos = w.pos + 1 group by 1, 2, 3, 4),
lines as (select walk.cid, eta, theta, p from walk join (select cid, max(pos) as pos from numbered group by cid) using (cid, pos))"""
