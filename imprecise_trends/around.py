"""Registered queries around the methods: paths and their updates, cost and accuracy measures, relational and scalar operators."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from . import measures
from .catalog import ASKED, BRAND, CELL, SPAN, TAU_P, TAU_SALES, TAU_SPAN, _exact, _span_query, events, exact, lines, nine, query, sales, slope_pmf, span_events
from .functions import inject
from .functions.arith import rounded
from .operators import convolve, cube, exceptions, sketch, worlds
from .plans import fixtures, sql
from .sources import tables

_KEYS, _SPAN = ", ".join(CELL), ", ".join(SPAN)
LEVELS = {"place": ["r_name", "n_name"], "item": ["p_type", "p_brand"]}
LEVEL_PATH = [[], ["r_name"], ["r_name", "n_name"], ["r_name", "n_name", "p_type"], ["r_name", "n_name", "p_type", "p_brand"]]


def _path_sql(path, source):
    every = path[-1]
    return "with " + sql.moments(source) + ", " + ", ".join(f"{sql.sums(c, f's{k}')}, {sql.lines(f'l{k}', f's{k}')}" for k, c in enumerate(path)) + " " + " union all ".join(
        f"select '{'/'.join(c) or 'all'}' as cuboid, " + ", ".join(f"{x if x in c else 'null'} as {x}" for x in every) + f", n, t_lo, t_hi, e_eta, e_theta, v_eta, v_theta, cov from l{k}" for k, c in enumerate(path))


# --- paths
@query("path_hierarchy", _path_sql(LEVEL_PATH, sql.SALES))
def path_hierarchy(spark, d):
    """A path that drills one level of one dimension a step."""
    return sketch.finalize(cube.path_sketches(sales(spark, d), cube.on_levels(LEVEL_PATH, LEVELS), sketch.EXACT), 6)


@query("path_update", _path_sql(tables.EVENT_PATH, sql.EVENTS))
def path_update(spark, d):
    """The path's cells after three batches of arrivals; most of the last two are late."""
    objects = events(spark, d)
    batches = [objects.where(F.col("event_id") % 3 == k) for k in range(3)]
    cells = cube.path_sketches(batches[0], tables.EVENT_PATH, sketch.EXACT)
    for arriving in batches[1:]:
        cells = cube.update_path(cells, arriving, tables.EVENT_PATH, sketch.EXACT)
    return sketch.finalize(cells, 6)


@query("path_update_pmf", f"with {sql.cell_pmf()} select {_SPAN}, t_lo, t_hi, s0, s1, {sql.r('p', 9)} as p from pmf")
def path_update_pmf(spark, d):
    """The same with distributions; of the path's two cuboids the coarser one is shown, which every event is in."""
    objects = span_events(spark, d).withColumn("parity", F.col("event_id") % 2)
    path = [SPAN, [*SPAN, "parity"]]
    early, late = (objects.where(c) for c in ("event_id % 3 = 0", "event_id % 3 <> 0"))
    cells = cube.update_path(cube.path_pmfs(early, path), late, path, chunk=convolve.CHUNK).where(F.col("cuboid") == "/".join(SPAN))
    return nine(cells.select(*SPAN, "t_lo", "t_hi", F.inline(F.arrays_zip("s0", "s1", "p"))), "p")


# --- worked examples
query("fig1_cube", fixtures.CUBE_SQL)(lambda spark, d: fixtures.fig1(fixtures.readings(spark, d), fixtures.LEVELS))
query("seed_cases", fixtures.SEED_SQL)(fixtures.seed_cases)


# --- measures
@query("measure_space", f"""with {sql.ranked(sql.SPANS, SPAN)}, path as ({_path_sql(tables.EVENT_PATH, sql.EVENTS)}), points as (with {sql.cell_pmf()} select count(*) as n from pmf)
 select 'sketch' as kind, count(*) as entries, 40 * count(*) as bytes from path union all select 'additive', count(*), 64 * count(*) from path
 union all select 'pmf', n, 24 * n from points union all select 'worlds', sum(3 ** n)::bigint, 24 * sum(3 ** n)::bigint from cells""")
def measure_space(spark, d):
    """State of the sketches of the events path, and of distributions and worlds of cells of few objects."""
    path = cube.path_sketches(events(spark, d), tables.EVENT_PATH)
    objects = span_events(spark, d)
    parts = {"sketch": (path, None), "additive": (path, None), "pmf": (convolve.support(objects, SPAN), "points"), "worlds": (worlds.counted(objects, SPAN), "worlds")}
    out = None
    for kind, (cells, held) in parts.items():
        one = measures.space(cells, kind, held).select(F.lit(kind).alias("kind"), "entries", "bytes")
        out = one if out is None else out.unionByName(one)
    return out


@query("measure_path_cells", f"with s as ({_path_sql(tables.SALES_PATH, sql.SALES)}), e as ({_path_sql(tables.EVENT_PATH, sql.EVENTS)}) select cuboid, count(*) as cells from (select cuboid from s where cuboid <> 'all' union all select cuboid from e) group by cuboid")
def measure_path_cells(spark, d):
    s, e = cube.path_sketches(sales(spark, d), tables.SALES_PATH), cube.path_sketches(events(spark, d), tables.EVENT_PATH)
    return s.where("cuboid <> 'all'").select("cuboid").union(e.select("cuboid")).groupBy("cuboid").agg(F.count("*").alias("cells"))


_CELLS = f"with {sql.moments(sql.SALES)}, {sql.sums(CELL)}, {sql.lines()}"
_GRID = (0.1, 0.3, 0.5, 0.7, 0.9)


@query("measure_decided", _CELLS + ", " + ", ".join(sql.bounded("lines", TAU_SALES, p, f"j{int(100 * p)}") for p in _GRID) + " " + " union all ".join(f"select {p}::double as tau_p, {sql.r("avg(case when verdict <> 'undecided' then 1e0 else 0e0 end)")} as decided from j{int(100 * p)}" for p in _GRID))
def measure_decided(spark, d):
    """Share of cells that bounds decide, by probability threshold."""
    cells = lines(sales(spark, d), CELL)
    out = None
    for p in _GRID:
        one = measures.decided_share(exceptions.bounded(cells, TAU_SALES, p)).select(F.lit(p).alias("tau_p"), rounded(F.col("decided")).alias("decided"))
        out = one if out is None else out.unionByName(one)
    return out


@query("measure_worlds_equal", "select true as same")
def measure_worlds_equal(spark, d):
    """Largest difference of worlds and convolution, over all points of all cells."""
    gap = worlds.gaps(span_events(spark, d), SPAN, ["event_id"])
    return gap.agg(((F.max("max_abs") < 1e-12) & (F.sum("variation") < 1e-6)).alias("same"))


@query("measure_moments_agree", "select " + ", ".join(f"true as {c}" for c in sketch.MOMENTS))
def measure_moments_agree(spark, d):
    objects = span_events(spark, d)
    cells = sketch.finalize(sketch.additive(inject.nested_moments(objects), SPAN, sketch.EXACT))
    gaps = measures.moment_agreement(convolve.line_moments(objects, SPAN), cells, SPAN, sketch.MOMENTS, 1e-3)
    return gaps.select(*((F.col(c) < 1e-6).alias(c) for c in sketch.MOMENTS))


@query("measure_rounding_error", f"""with exact as (with {sql.moments(sql.SPANS, 3, 500)}, {sql.sums(SPAN)}, {sql.lines(places=9)} select {_SPAN}, e_eta, e_theta from lines where e_eta is not null),
 stepped as (with {sql.stepped()} select {', '.join(f'cells.{c}' for c in SPAN)}, sum(p * eta) as eta, sum(p * theta) as theta, sum(p) as mass from lines join cells using (cid) group by all)
 select count(*) as cells, {sql.r('max(abs(eta - e_eta))', 5)} as most_eta, {sql.r('max(abs(theta - e_theta))', 5)} as most_theta, {sql.r('avg(abs(eta - e_eta))', 5)} as mean_eta, {sql.r('max(abs(mass - 1))', 5)} as lost from stepped join exact using ({_SPAN})""")
def measure_rounding_error(spark, d):
    """What rounding after each object costs: its expected lines against the exact ones."""
    objects = span_events(spark, d)
    stepped = convolve.per_step(objects, SPAN, ["event_id"]).groupBy(*SPAN).agg(F.sum(F.col("p") * F.col("eta")).alias("eta"), F.sum(F.col("p") * F.col("theta")).alias("theta"), F.sum("p").alias("mass"))
    cells = sketch.finalize(sketch.additive(inject.nested_moments(objects), SPAN, sketch.EXACT)).where("e_eta is not null")
    eta, theta = F.abs(F.col("eta") - F.col("e_eta")), F.abs(F.col("theta") - F.col("e_theta"))
    r = lambda c, name: rounded(c, 5).alias(name)
    return stepped.join(cells, SPAN).agg(F.count("*").alias("cells"), r(F.max(eta), "most_eta"), r(F.max(theta), "most_theta"), r(F.avg(eta), "mean_eta"), r(F.max(F.abs(F.col("mass") - 1)), "lost"))


@query("measure_bound_violations", "select 0::bigint as violations")
def measure_bound_violations(spark, d):
    objects = span_events(spark, d)
    cells = sketch.finalize(sketch.additive(inject.nested_moments(objects), SPAN, sketch.EXACT))
    out = None
    for of, tau, direction, _ in ASKED.values():
        truth = convolve.tails(objects, SPAN, tau, direction, of)
        one = measures.bound_violations(exceptions.bounded(cells, tau, TAU_P, direction, of), truth, SPAN).select(*SPAN)
        out = one if out is None else out.union(one)
    return out.agg(F.count("*").alias("violations"))


@query("measure_answer_quality", f"""with truth as (with {sql.cell_pmf()}, t as (select {_SPAN}, sum(case when eta >= {TAU_SPAN} then p else 0e0 end) as prob from slopes group by all) select {_SPAN} from t where round(prob, 9) > {TAU_P}),
 bound as (with {sql.moments(sql.SPANS, 3, 500)}, {sql.sums(SPAN)}, {sql.lines(places=9)}, {sql.bounded('lines', TAU_SPAN, TAU_P)} select {_SPAN} from judged where verdict = 'accept'),
 hits as (select count(*)::double as n from bound join truth using ({_SPAN}))
 select 'pruned' as method, 1e0 as precision, 1e0 as recall union all select 'bounds', {sql.r('n / (select count(*) from bound)')}, {sql.r('n / (select count(*) from truth)')} from hits""")
def measure_answer_quality(spark, d):
    """Of the pruned query, and of what bounds alone accept."""
    truth = _exact(spark, d, "rise")
    cells = sketch.finalize(sketch.additive(inject.nested_moments(span_events(spark, d)), SPAN, sketch.EXACT), 9)
    found = {"pruned": _span_query(spark, d, "rise"), "bounds": exceptions.bounded(cells, TAU_SPAN, TAU_P).where("verdict = 'accept'")}
    return measures.answers_quality(found, truth, SPAN).select("method", rounded(F.col("precision")).alias("precision"), rounded(F.col("recall")).alias("recall"))


# --- sources and stores
@query("source_formats", "select kind, count(*) as n, sum(n_nationkey)::bigint as keys, count(distinct n_name) as names from nation, (values ('csv'), ('json'), ('orc'), ('parquet')) as k(kind) group by kind")
def source_formats(spark, d):
    """A table written in each format and read with its declared schema."""
    nation = tables.table(spark, d, "nation").select("n_nationkey", "n_name")
    folder, out = tables.scratch(spark), None
    for kind in ("csv", "json", "orc", "parquet"):
        nation.write.option("header", True).format(kind).save(f"{folder}/{kind}")
        one = tables.read_as(spark, f"{folder}/{kind}", kind, nation.schema).select(F.lit(kind).alias("kind"), "*")
        out = one if out is None else out.unionByName(one)
    return out.groupBy("kind").agg(F.count("*").alias("n"), F.sum("n_nationkey").cast("long").alias("keys"), F.count_distinct("n_name").alias("names"))


@query("cube_roundtrip", sql.sketch(sql.EVENTS, ["event_type", "k_bin"]))
def cube_roundtrip(spark, d):
    """The path's cells stored by cuboid, and one cuboid read back."""
    folder = f"{tables.scratch(spark)}/cube"
    cube.save(cube.path_sketches(events(spark, d), tables.EVENT_PATH, sketch.EXACT), folder)
    return sketch.finalize(cube.load(spark, folder, "event_type/k_bin").drop("cuboid", "user_bin"), 6)


# --- joins
@query("star_join", f"with src as ({sql.SALES}) select r_name, p_type, s_nation, count(*) as n, sum(cents)::bigint as cents from src group by all")
def star_join(spark, d):
    return tables.sales_objects(spark, d).groupBy("r_name", "p_type", "s_nation").agg(F.count("*").alias("n"), F.sum("cents").alias("cents"))


@query("join_smj", "select o_custkey, count(*) as items, max(l_partkey)::bigint as part from lineitem join orders on l_orderkey = o_orderkey group by o_custkey")
def join_smj(spark, d):
    """Fact with fact, by sort and merge."""
    items, orders = tables.table(spark, d, "lineitem").select("l_orderkey", "l_partkey"), tables.table(spark, d, "orders").select("o_orderkey", "o_custkey")
    return items.hint("merge").join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_custkey").agg(F.count("*").alias("items"), F.max("l_partkey").cast("long").alias("part"))


_HALVES = f"{sql.sums(['event_type', 'k_bin'], 's1', where='where tick <= 360')}, {sql.lines('l1', 's1')}, {sql.sums(['event_type', 'k_bin'], 's2', where='where tick > 360')}, {sql.lines('l2', 's2')}"


@query("join_shj", f"with {sql.moments(sql.EVENTS)}, {_HALVES} select event_type, k_bin, l1.e_eta as early, l2.e_eta as late from l1 join l2 using (event_type, k_bin)")
def join_shj(spark, d):
    """Cells of two periods, by a shuffled hash join."""
    by, objects = ["event_type", "k_bin"], events(spark, d)
    early, late = (lines(objects.where(c), by).select(*by, F.col("e_eta").alias(n)) for c, n in (("tick <= 360", "early"), ("tick > 360", "late")))
    return early.hint("shuffle_hash").join(late, by)


_E = tables.EVENT_PATH[-1]


@query("parent_child", f"with p as ({_path_sql(tables.EVENT_PATH, sql.EVENTS)}) select c.event_type, c.k_bin, c.user_bin, c.n, up.n as parent_n, c.e_eta, up.e_eta as parent_eta from p c join p up on c.event_type is not distinct from up.event_type and up.user_bin is null and case when c.user_bin is not null then c.k_bin is not distinct from up.k_bin and up.cuboid = 'event_type/k_bin' else up.k_bin is null and up.cuboid = 'event_type' end where c.cuboid in ('event_type/k_bin', 'event_type/k_bin/user_bin')")
def parent_child(spark, d):
    """Each cell with the cell above it on the path; rolled-up dimensions are null and meet null-safe."""
    cells = sketch.finalize(cube.path_sketches(events(spark, d), tables.EVENT_PATH, sketch.EXACT), 6)
    name = lambda c: "/".join(c)
    child = cells.where(F.col("cuboid").isin(*map(name, tables.EVENT_PATH[2:]))).withColumn("up", F.when(F.col("cuboid") == name(_E), name(_E[:2])).otherwise(name(_E[:1])))
    keys = [F.when(F.col("cuboid") == name(_E), F.col("k_bin")).alias("up_bin")]
    child = child.select("event_type", "k_bin", "user_bin", "n", "e_eta", "up", *keys)
    up = cells.select(F.col("cuboid").alias("c"), F.col("event_type").alias("e"), F.col("k_bin").alias("k"), F.col("n").alias("parent_n"), F.col("e_eta").alias("parent_eta"))
    return child.join(up, (F.col("up") == F.col("c")) & F.col("event_type").eqNullSafe(F.col("e")) & F.col("up_bin").eqNullSafe(F.col("k"))).select("event_type", "k_bin", "user_bin", "n", "parent_n", "e_eta", "parent_eta")


@query("slope_bands", f"{_CELLS}, bands as (select b, -2e0 + b * 0.25e0 as lo, -2e0 + b * 0.25e0 + 0.5e0 as hi from unnest(range(0, 16)) as x(b)) select b as band, count(*) as cells, sum(n)::bigint as objects from lines join bands on e_eta >= lo and e_eta < hi group by b")
def slope_bands(spark, d):
    """Range join of cells with overlapping slope bands: both sides by quarter, which makes it an equi join and a filter."""
    bands = spark.range(16).select(F.col("id").alias("band"), (-2.0 + F.col("id") * 0.25).alias("lo")).withColumn("hi", F.col("lo") + 0.5)
    bands = bands.withColumn("quarter", F.explode(F.sequence(F.floor(F.col("lo") / 0.25), F.floor(F.col("hi") / 0.25))))
    cells = lines(sales(spark, d), CELL).withColumn("quarter", F.floor(F.col("e_eta") / 0.25))
    return cells.join(bands, "quarter").where("e_eta >= lo and e_eta < hi").groupBy("band").agg(F.count("*").alias("cells"), F.sum("n").alias("objects"))


@query("interval_join", "select a.event_type, b.event_type as later_type, count(*) as pairs from events a join events b on a.user_id = b.user_id and b.ts > a.ts and b.ts <= a.ts + interval 2 hour group by all")
def interval_join(spark, d):
    """Events of one user within two hours after another: by user and two-hour slot, each event asked in its own and the next slot."""
    seconds = F.timestamp_diff("MICROSECOND", F.lit("2024-01-01 00:00:00").cast("timestamp_ntz"), F.col("ts").cast("timestamp_ntz"))
    e = tables.table(spark, d, "events").select("user_id", "event_type", seconds.alias("at"))
    two = 7_200_000_000
    first = e.withColumn("slot", F.explode(F.array(F.floor(F.col("at") / two), F.floor(F.col("at") / two) + 1)))
    later = e.select("user_id", F.col("event_type").alias("later_type"), F.col("at").alias("later"), F.floor(F.col("at") / two).alias("slot"))
    return first.join(later, ["user_id", "slot"]).where(f"later > at and later <= at + {two}").groupBy("event_type", "later_type").agg(F.count("*").alias("pairs"))


# --- windows
@query("session_sketch", f"""with {sql.moments(sql.EVENTS)}, marked as (select *, case when ts - lag(ts) over w <= interval 1800500 milliseconds then 0 else 1 end as new from objs window w as (partition by event_type order by ts, event_id)),
 numbered as (select *, sum(new) over (partition by event_type order by ts, event_id rows unbounded preceding) as s from marked), placed as (select *, min(ts) over (partition by event_type, s) as start from numbered),
 {sql.sums(['event_type', 'start'], source='placed')}, {sql.lines()} select event_type, floor(epoch(start - timestamp '2024-01-01'))::bigint as second, n, e_eta, v_eta from lines""")
def session_sketch(spark, d):
    """Sketches of sessions: events of a type with less than half an hour between them."""
    placed = events(spark, d).withColumn("w", F.session_window("ts", "1800 seconds 500 milliseconds"))
    start = F.timestamp_diff("SECOND", F.lit("2024-01-01 00:00:00").cast("timestamp"), F.col("w.start"))
    got = exact(placed, ["event_type", "w"]).withColumn("second", start).drop("w")
    return sketch.finalize(got, 6).select("event_type", "second", "n", "e_eta", "v_eta")


@query("slope_ntiles", f"{_CELLS} select {_KEYS}, ntile(4) over w as quarter, {sql.r('percent_rank() over w')} as share, first_value(e_eta) over (partition by r_name order by e_eta, {_KEYS}) as least from lines window w as (partition by r_name order by e_eta, {_KEYS})")
def slope_ntiles(spark, d):
    w = Window.partitionBy("r_name").orderBy("e_eta", *CELL)
    return lines(sales(spark, d), CELL).select(*CELL, F.ntile(4).over(w).cast("long").alias("quarter"), rounded(F.percent_rank().over(w)).alias("share"), F.first("e_eta").over(w).alias("least"))


# --- aggregates
@query("regression_family", "with x as (select event_type, value as y, (floor(epoch(ts - timestamp '2024-01-01') / 3600) + 1)::double as x from events) select event_type, regr_count(y, x)::bigint as n, " + ", ".join(f"{sql.r(e, 4)} as {n}" for e, n in (("covar_pop(y, x)", "covar"), ("corr(y, x)", "corr"), ("var_pop(y)", "var"), ("regr_r2(y, x)", "r2"), ("regr_avgx(y, x)", "avgx"))) + " from x group by event_type")
def regression_family(spark, d):
    y, x = F.col("cents") / 100.0, F.col("tick").cast("double")
    r = lambda c, n: rounded(c, 4).alias(n)
    return tables.event_objects(spark, d).groupBy("event_type").agg(F.regr_count(y, x).cast("long").alias("n"), r(F.covar_pop(y, x), "covar"), r(F.corr(y, x), "corr"), r(F.var_pop(y), "var"), r(F.regr_r2(y, x), "r2"), r(F.regr_avgx(y, x), "avgx"))


@query("approx_sizing", "select true as ticks_near, true as median_near")
def approx_sizing(spark, d):
    """Approximate distinct count and quantile, within their stated errors of the exact ones."""
    ticks = tables.sales_objects(spark, d).agg(F.approx_count_distinct("tick", 0.02).alias("a"), F.count_distinct("tick").alias("b"))
    cells = lines(sales(spark, d), BRAND).where("e_eta is not null")
    median = cells.agg(F.percentile_approx("e_eta", 0.5, 1000).alias("m")).crossJoin(cells.select("e_eta")).agg(F.avg((F.col("e_eta") <= F.col("m")).cast("double")).alias("share"))
    return ticks.crossJoin(median).select((F.abs(F.col("a") - F.col("b")) <= 0.08 * F.col("b")).alias("ticks_near"), F.col("share").between(0.495, 0.505).alias("median_near"))


@query("trend_unpivot", f"with {sql.moments(sql.SALES)}, {sql.sums(['r_name', 'c_mktsegment'])}, {sql.lines()} select r_name, lower(c_mktsegment) as segment, e_eta from lines")
def trend_unpivot(spark, d):
    names = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
    wide = lines(sales(spark, d), ["r_name", "c_mktsegment"]).groupBy("r_name").pivot("c_mktsegment", names).agg(F.max("e_eta"))
    return wide.select("r_name", *(F.col(n).alias(n.lower()) for n in names)).unpivot("r_name", [n.lower() for n in names], "segment", "e_eta").where("e_eta is not null")


# --- scalars
@query("project_ticks", "select event_id, floor(epoch(ts - timestamp '2024-01-01') / 3600)::bigint + 1 as hour, date_diff('day', date '2024-01-01', ts::date)::bigint + 1 as day, strftime(ts, '%Y-%m') as month from events")
def project_ticks(spark, d):
    ts = F.col("ts").cast("timestamp_ntz")
    first = F.lit("2024-01-01 00:00:00").cast("timestamp_ntz")
    return tables.table(spark, d, "events").select("event_id", (F.timestamp_diff("HOUR", first, ts) + 1).alias("hour"), (F.datediff(ts, F.lit("2024-01-01").cast("date")) + 1).cast("long").alias("day"), F.date_format(ts, "yyyy-MM").alias("month"))


@query("props_bins", "select event_type, regexp_extract(props, '[0-9]+')::bigint // 10 as bin, count(*) as n from events group by all")
def props_bins(spark, d):
    k = F.from_json("props", "k BIGINT")["k"]
    return tables.table(spark, d, "events").groupBy("event_type", F.floor(k / 10).alias("bin")).agg(F.count("*").alias("n"))


@query("cell_map", f"with src as ({sql.EVENTS}) select 'event_type=' || upper(event_type) || ',k_bin=' || k_bin as cell, 2::bigint as coordinates, count(*) as n from src group by all")
def cell_map(spark, d):
    """Cells by a map of their coordinates."""
    cells = tables.event_objects(spark, d).groupBy("event_type", "k_bin").agg(F.count("*").alias("n"))
    at = F.map_from_arrays(F.array(F.lit("event_type"), F.lit("k_bin")), F.array("event_type", F.col("k_bin").cast("string")))
    at = F.transform_values(at, lambda k, v: F.upper(v))
    text = F.array_join(F.transform(F.array_sort(F.map_entries(at)), lambda e: F.concat(e["key"], F.lit("="), e["value"])), ",")
    return cells.select(text.alias("cell"), F.size(F.map_keys(at)).cast("long").alias("coordinates"), "n")


# --- user functions
_Z = f"z as (select {_SPAN}, (2 * s1 - (t_lo + t_hi) * s0)::bigint as z, {sql.r('sum(p)', 9)} as p from pmf group by all)"


def slope_arrays(spark, d):
    points = F.array_sort(F.collect_list(F.struct("z", "p"))).alias("x")
    return slope_pmf(spark, d).groupBy(*SPAN).agg(points).select(*SPAN, F.col("x.z").alias("z"), F.col("x.p").alias("p"))


@query("pmf_udtf", f"with {sql.cell_pmf()}, {_Z} select {_SPAN}, z, {sql.r(f'sum(p) over (partition by {_SPAN} order by z)', 6)} as cdf from z")
def pmf_udtf(spark, d):
    """A table function that expands a distribution into its cumulative form."""
    spark.udtf.register("cumulative_pmf", F.udtf(measures.CumulativePmf, returnType="at: long, upto: double"))
    slope_arrays(spark, d).createOrReplaceTempView("slope_arrays")
    got = spark.sql(f"select {_SPAN}, c.at as z, c.upto from slope_arrays s, lateral cumulative_pmf(s.z, s.p) c")
    return got.select(*SPAN, "z", rounded(F.col("upto")).alias("cdf"))


@query("pmf_tail_udf", f"with {sql.cell_pmf()}, {_Z} select {_SPAN}, {sql.r('sum(case when z >= 0 then p else 0e0 end)')} as rising from z group by all")
def pmf_tail_udf(spark, d):
    """Tail probability of distributions held as arrays, by an Arrow function."""
    return slope_arrays(spark, d).select(*SPAN, rounded(measures.tail_of()(F.col("z"), F.col("p"), F.lit(0).cast("long"))).alias("rising"))
