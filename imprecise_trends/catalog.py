"""Registered queries of the trend methods and their oracle SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import inject, sqlfuncs
from .functions.arith import beyond, inside, rounded
from .operators import certain, convolve, cube, exceptions, fold, sketch, worlds
from .plans import sql
from .sources import tables

TAU_SALES, TAU_SPAN, TAU_DAY, TAU_THETA, TAU_P = 0.25, 0.5, 0.02, 20.0, 0.5
CELL = ["r_name", "p_type", "c_mktsegment"]
BRAND = [*CELL, "p_brand"]
_QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_ORACLE: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def keep(f):
        _QUERIES[name] = f
        if oracle:
            _ORACLE[name] = oracle
        return f

    return keep


def sales(spark, d, m: int = 10):
    return inject.with_moments(tables.sales_objects(spark, d), m)


def events(spark, d, m: int = 10):
    return inject.with_moments(tables.event_objects(spark, d), m)


def span_events(spark, d, m: int = 3):
    """All events with alternatives in steps of 5; span: three days, so that cells have few objects."""
    objects = tables.event_objects(spark, d).withColumn("span", F.floor((F.col("tick") - 1) / 72)).withColumn("hour", F.col("tick"))
    return inject.with_alternatives(objects, m, 500)


def day_events(spark, d, m: int = 3):
    """All events by day, with alternatives in steps of 20: slopes of few values, for cells of hundreds of objects."""
    objects = tables.event_objects(spark, d).withColumn("tick", F.floor((F.col("tick") - 1) / 24) + 1)
    return inject.with_alternatives(objects, m, 2000)


def exact(objects, by):
    return sketch.additive(objects, by, sketch.EXACT)


def lines(objects, by):
    return sketch.finalize(exact(objects, by), 6)


# --- uncertainty
def _inject(name, source, by, m):
    summed = f"select {by}, count(*) as n, sum(m)::bigint as sum_m, sum(pw)::bigint as sum_w, sum(pw * m)::bigint as sum_wm from alts group by {by}"

    @query(name, f"with {sql.alternatives({'sales': sql.ITEMS, 'events': sql.EVENTS}[source], m)} {summed}")
    def run(spark, d):
        base = tables.item_objects(spark, d) if source == "sales" else tables.event_objects(spark, d)
        # outer: an inner one has Spark infer a filter on the array, which is pushed to the scan and makes the alternatives several times
        flat = inject.checked(inject.with_alternatives(base, m)).select(by, F.inline_outer("inst"))
        return flat.groupBy(by).agg(F.count("*").alias("n"), F.sum("m").alias("sum_m"), F.sum("w").cast("long").alias("sum_w"), F.sum(F.col("m") * F.col("w")).alias("sum_wm"))


for _m in (5, 10, 15):
    _inject(f"inject_lineitem_m{_m}", "sales", "p_type", _m)
    _inject(f"inject_events_m{_m}", "events", "event_type", _m)


@query("measure_pmf", f"with {sql.alternatives(sql.EVENTS, 3, 500)} select event_id, m, sum(pw)::double / 1000e0 as p from alts group by event_id, m")
def measure_pmf(spark, d):
    return fold.measure_pmf(span_events(spark, d), ["event_id"])


def _shift(a, b):
    return f"select event_id, {sql.r(f'{a} * m', 9)} as d_eta, {sql.r(f'{b} * m', 9)} as d_theta, {sql.r('sum(pw) / 1e3', 9)} as p from placed group by all"


@query("shift_pmf", f"with {sql.alternatives(sql.EVENTS, 3, 500)}, placed as (select *, (tick - 1) % 24 + 1 as at_hour from alts) {_shift('6e0 * (2 * at_hour - 25) / 13800', '2e0 * (49 - 3 * at_hour) / 552')}")
def shift_pmf(spark, d):
    """Each event as shifts of the line of its day, 24 ticks."""
    k = (F.col("tick") - 1) % 24 + 1
    got = fold.shift_pmf(span_events(spark, d).withColumn("k", k), ["event_id"], F.lit(24), F.col("k"))
    return got.select("event_id", *(rounded(F.col(c), 9).alias(c) for c in ("d_eta", "d_theta", "p")))


@query("shift_pmf_beyond", f"with {sql.alternatives(sql.EVENTS, 3, 500)}, placed as (select * from alts) {_shift('6e0 / 650', '-2e0 / 25')}")
def shift_pmf_beyond(spark, d):
    """The same of events one tick past a window of 24 ticks."""
    got = fold.shift_pmf(span_events(spark, d), ["event_id"], F.lit(24))
    return got.select("event_id", *(rounded(F.col(c), 9).alias(c) for c in ("d_eta", "d_theta", "p")))


@query("jitter_sketch", f"""with {sql.alternatives(sql.EVENTS, 5)}, put as (select *, (k * (90054 + 2 * (((seed % 99989) * (7919 * i + 57) + 104729 * i) % 10007))) // 100060 // 10 as bin from alts),
 objs as (select oid, event_type, bin, tick, sum(pw * m)::bigint as em, (1000 * sum(pw * m * m) - sum(pw * m) * sum(pw * m))::bigint as vm from put group by all), {sql.sums(['event_type', 'bin'])}, {sql.lines()} select * from lines""")
def jitter_sketch(spark, d):
    """Readings that differ in k too: an event feeds each bin of k that some reading lies in."""
    objects = inject.nested_moments(inject.checked(inject.spread(tables.event_objects(spark, d), "k", 10, 5)))
    return lines(objects, ["event_type", "bin"])


@query("nested_moments", f"with {sql.moments(sql.EVENTS)} select event_id, em, vm from objs")
def nested_moments(spark, d):
    return inject.nested_moments(inject.with_alternatives(tables.event_objects(spark, d))).select("event_id", "em", "vm")


# --- certain lines
_HOUR = "floor(epoch(ts - timestamp '2024-01-01') / 3600) + 1"


@query("certain_line", f"select event_type, count(*) as n, {sql.r(f'regr_slope(value, {_HOUR})', 5)} as slope, {sql.r(f'regr_intercept(value, {_HOUR})', 4)} as intercept from events group by event_type")
def certain_line(spark, d):
    objects = tables.event_objects(spark, d).withColumn("value", F.col("cents") / 100.0)
    return certain.fit_line(objects, ["event_type"], "tick", "value").select("event_type", "n", rounded(F.col("slope"), 5).alias("slope"), rounded(F.col("intercept"), 4).alias("intercept"))


@query("certain_vs_expected", "select distinct event_type, true as same from events")
def certain_vs_expected(spark, d):
    objects = events(spark, d)
    fitted = certain.fit_line(certain.zero_filled(objects, ["event_type"]), ["event_type"], "tick", "y")
    same = (F.abs(F.col("slope") - F.col("e_eta")) < 1e-5) & (F.abs(F.col("intercept") - F.col("e_theta")) < 1e-3)
    return fitted.join(lines(objects, ["event_type"]), "event_type").select("event_type", same.alias("same"))


# --- sketches
for _name, _by in {"all": [], "region": CELL[:1], "region_type": CELL[:2], "region_type_segment": CELL, "path_finest": tables.SALES_PATH[-1], "brand": BRAND}.items():
    query(f"sketch_{_name}", sql.sketch(sql.SALES, _by))(lambda spark, d, by=_by: lines(sales(spark, d), by))
for _name, _by in {"type": ["event_type"], "type_bin": ["event_type", "k_bin"], "type_bin_user": ["event_type", "k_bin", "user_bin"]}.items():
    query(f"sketch_events_{_name}", sql.sketch(sql.EVENTS, _by))(lambda spark, d, by=_by: lines(events(spark, d), by))
for _m in (5, 15):
    query(f"sketch_events_m{_m}", sql.sketch(sql.EVENTS, ["event_type"], m=_m))(lambda spark, d, m=_m: lines(events(spark, d, m), ["event_type"]))


@query("sketch_fold_cell", sql.sketch(sql.EVENTS, ["event_type", "k_bin"], 4))
def sketch_fold_cell(spark, d):
    return sketch.fold_cell(events(spark, d), ["event_type", "k_bin"], ["event_id"], 4)


@query("sketch_fold_late", sql.sketch(sql.EVENTS, ["event_type", "k_bin"], 4))
def sketch_fold_late(spark, d):
    """Arrival out of order: most objects are late, some come before the window."""
    shuffled = events(spark, d).withColumn("arrival", F.col("event_id") * 7919 % 10007)
    return sketch.fold_cell(shuffled, ["event_type", "k_bin"], ["arrival", "event_id"], 4)


@query("running_sketch", f"""with {sql.moments(sql.EVENTS)}, framed as (select event_id, event_type, tick, count(*) over w as n, min(tick) over w as t_lo, max(tick) over w as t_hi, sum(em::hugeint) over w as e0, sum(em::hugeint * tick) over w as e1,
 sum(vm::hugeint) over w as v0, sum(vm::hugeint * tick) over w as v1, sum(vm::hugeint * tick * tick) over w as v2 from objs window w as (partition by event_type order by event_id rows unbounded preceding)),
 {sql.lines(source='framed')} select event_id, n, e_eta, v_eta from lines""")
def running_sketch(spark, d):
    return sketch.running(events(spark, d), ["event_type"], ["event_id"]).select("event_id", "n", "e_eta", "v_eta")


@query("moving_sketch", f"""with {sql.moments(sql.EVENTS)}, framed as (select event_id, event_type, tick, count(*) over w as n, min(tick) over w as t_lo, max(tick) over w as t_hi, sum(em::hugeint) over w as e0, sum(em::hugeint * tick) over w as e1,
 sum(vm::hugeint) over w as v0, sum(vm::hugeint * tick) over w as v1, sum(vm::hugeint * tick * tick) over w as v2 from objs window w as (partition by event_type order by tick range between 6 preceding and current row)),
 {sql.lines(source='framed')} select event_id, n, e_eta from lines""")
def moving_sketch(spark, d):
    return sketch.moving(events(spark, d), ["event_type"], 7).select("event_id", "n", "e_eta")


def _windowed(name, start, slide_hours):
    expand = f"select *, tick - 1 - (tick - 1) % {slide_hours} - back * {slide_hours} as w from objs, unnest(range(0, {24 // slide_hours})) as t(back)"

    @query(name, f"with {sql.moments(sql.EVENTS)}, placed as ({expand}), {sql.sums(['event_type', 'w'], source='placed')}, {sql.lines()} select event_type, w as {start}, n, e_eta, v_eta from lines")
    def run(spark, d):
        objects = events(spark, d).withColumn("w", F.window("ts", "24 hours", f"{slide_hours} hours"))
        objects = objects.withColumn("w", F.timestamp_diff("HOUR", F.lit("2024-01-01 00:00:00").cast("timestamp"), F.col("w.start")))
        return lines(objects, ["event_type", "w"]).select("event_type", F.col("w").alias(start), "n", "e_eta", "v_eta")


_windowed("tumbling_sketch", "hour", 24)
_windowed("sliding_sketch", "hour", 12)


# --- cuboids
_PATH_SQL = "with " + sql.moments(sql.SALES) + ", " + ", ".join(f"{sql.sums(c, f's{k}')}, {sql.lines(f'l{k}', f's{k}')}" for k, c in enumerate(tables.SALES_PATH)) + " " + " union all ".join(
    f"select '{'/'.join(c) or 'all'}' as cuboid, " + ", ".join(f"{x if x in c else 'null'} as {x}" for x in tables.SALES_PATH[-1]) + f", n, t_lo, t_hi, e_eta, e_theta, v_eta, v_theta, cov from l{k}" for k, c in enumerate(tables.SALES_PATH))


@query("path_sketch", _PATH_SQL)
def path_sketch(spark, d):
    return sketch.finalize(cube.path_sketches(sales(spark, d), tables.SALES_PATH, sketch.EXACT), 6)


@query("path_direct", _PATH_SQL)
def path_direct(spark, d):
    return sketch.finalize(cube.path_sketches(sales(spark, d), tables.SALES_PATH, sketch.EXACT, cascade=False), 6)


def _grouping(name, dims, sets, source, of):
    keys = ", ".join(dims)
    text = ", ".join(f"({', '.join(s)})" for s in sets)
    level = f"grouping({keys})::bigint"

    @query(name, f"""with {sql.moments(source)}, sums as (select {keys}, {level} as level, count(*) as n, min(tick) as t_lo, max(tick) as t_hi, sum(em)::hugeint as e0, sum(em::hugeint * tick)::hugeint as e1, sum(vm)::hugeint as v0,
 sum(vm::hugeint * tick)::hugeint as v1, sum(vm::hugeint * tick * tick)::hugeint as v2 from objs group by grouping sets ({text})), {sql.lines()} select * from lines""")
    def run(spark, d):
        return sketch.finalize(cube.grouped(of(spark, d), [list(s) for s in sets], dims, sketch.EXACT), 6)


_grouping("path_rollup", tables.SALES_PATH[-1], tables.SALES_PATH, sql.SALES, sales)
_grouping("cube_full", ["event_type", "k_bin", "user_bin"], [list(s) for s in cube.lattice(["event_type", "k_bin", "user_bin"])], sql.EVENTS, events)
_grouping("grouping_sets", CELL, [["r_name"], ["p_type"], ["c_mktsegment"]], sql.SALES, sales)


@query("cube_dense", f"""with {sql.moments(sql.SALES)}, {sql.sums(BRAND)}, {sql.lines()}, dom as (select * from (select distinct r_name from lines), (select distinct p_type from lines), (select distinct c_mktsegment from lines), (select distinct p_brand from lines))
 select dom.*, n, t_lo, t_hi, e_eta, e_theta, v_eta, v_theta, cov from dom left join lines using (r_name, p_type, c_mktsegment, p_brand)""")
def cube_dense(spark, d):
    return cube.dense(lines(sales(spark, d), BRAND), BRAND)


@query("rollup_equals_direct", sql.sketch(sql.SALES, CELL[:2]))
def rollup_equals_direct(spark, d):
    return sketch.finalize(sketch.roll_up(exact(sales(spark, d), BRAND), CELL[:2]), 6)


# --- distributions: over all events, in cells of few objects
_P = sql.r("p", 9)
SPAN = sql.SPAN
_SPAN = ", ".join(SPAN)


def span_pmf(spark, d, **options):
    return convolve.sum_pmf(span_events(spark, d), SPAN, **options)


def span_lines(spark, d):
    return convolve.to_lines(span_pmf(spark, d)).where("eta is not null")


def nine(df, *columns):
    return df.withColumns({c: rounded(F.col(c), 9) for c in columns})


_PMF_SQL = f"with {sql.cell_pmf()} select {_SPAN}, t_lo, t_hi, s0, s1, {_P} as p from pmf"


@query("worlds_small", _PMF_SQL)
def worlds_small(spark, d):
    return nine(worlds.distribution(worlds.enumerate_worlds(span_events(spark, d), SPAN, ["event_id"]), SPAN), "p")


query("line_pmf_small", _PMF_SQL)(lambda spark, d: nine(span_pmf(spark, d), "p"))
query("line_pmf_fft", _PMF_SQL)(lambda spark, d: nine(span_pmf(spark, d, kernel="fft"), "p"))


@query("worlds_sampled", "select distinct event_type, true as near from events")
def worlds_sampled(spark, d):
    """Monte Carlo control: the mean slope of 200 drawn worlds is within six standard errors of the sketch."""
    objects = span_events(spark, d)
    drawn = convolve.to_lines(worlds.sampled(objects, ["event_type"], "event_id", 200)).groupBy("event_type").agg(F.avg("eta").alias("mean"))
    cells = sketch.finalize(sketch.additive(inject.nested_moments(objects), ["event_type"], sketch.EXACT))
    return drawn.join(cells, "event_type").select("event_type", (F.abs(F.col("mean") - F.col("e_eta")) <= 6 * F.sqrt(F.col("v_eta") / 200)).alias("near"))


@query("pmf_rollup", _PMF_SQL)
def pmf_rollup(spark, d):
    """Distributions by parity of the event, merged to cells."""
    objects = span_events(spark, d).withColumn("parity", F.col("event_id") % 2)
    return nine(convolve.roll_up(convolve.sum_pmf(objects, [*SPAN, "parity"]), SPAN, ["parity"]), "p")


_TICK_SQL = f"with {sql.cell_pmf(['event_type', 'tick'], sql.EVENTS)}"


@query("tick_pmf", f"{_TICK_SQL} select event_type, t_lo as tick, s0 as s, {_P} as p from (select event_type, tick as t_lo, s0, p from pmf)")
def tick_pmf(spark, d):
    return nine(convolve.tick_pmf(span_events(spark, d), ["event_type"]), "p")


@query("line_pmf_tick", f"{_TICK_SQL} select event_type, tick as hour, s0, s1, {_P} as p from pmf")
def line_pmf_tick(spark, d):
    return nine(convolve.sum_pmf(span_events(spark, d), ["event_type", "hour"]), "p").drop("t_lo", "t_hi")


@query("slope_pmf", f"with {sql.cell_pmf()} select {_SPAN}, t_lo, t_hi, (2 * s1 - (t_lo + t_hi) * s0)::bigint as z, {sql.r('sum(p)', 9)} as p from pmf group by all")
def slope_pmf(spark, d):
    return nine(convolve.slope_pmf(span_events(spark, d), SPAN), "p")


_Z = f"z as (select {_SPAN}, (2 * s1 - (t_lo + t_hi) * s0)::bigint as z, {sql.r('sum(p)', 9)} as p from pmf group by all)"


@query("slope_cdf", f"with {sql.cell_pmf()}, {_Z} select {_SPAN}, z, {sql.r(f'sum(p) over (partition by {_SPAN} order by z)', 6)} as cdf from z")
def slope_cdf(spark, d):
    upto = Window.partitionBy(*SPAN).orderBy("z").rowsBetween(Window.unboundedPreceding, 0)
    return slope_pmf(spark, d).select(*SPAN, "z", rounded(F.sum("p").over(upto)).alias("cdf"))


@query("pmf_trim", f"with {sql.cell_pmf()}, {_Z}, least as (select *, sum(p) over (partition by {_SPAN} order by p, z rows unbounded preceding) as lost from z) select {_SPAN}, z, p from least where lost > 1e-2")
def pmf_trim(spark, d):
    return convolve.trimmed(slope_pmf(spark, d), SPAN, "z", 1e-2).drop("t_lo", "t_hi")


@query("pmf_moments", f"with {sql.moments(sql.SPANS, 3, 500)}, {sql.sums(SPAN)}, {sql.lines(places=4)} select {_SPAN}, e_eta, e_theta, v_eta, v_theta, cov from lines where e_eta is not null")
def pmf_moments(spark, d):
    return fold.moments(span_lines(spark, d), SPAN).withColumns({c: rounded(F.col(c), 4) for c in sketch.MOMENTS})


@query("pmf_binned", f"with {sql.cell_pmf()}, b as (select {_SPAN}, floor(eta / 0.5e0 + 0.5e0) * 0.5e0 as eta, floor(theta / 50e0 + 0.5e0) * 50e0 as theta, p from slopes) select {_SPAN}, eta, theta, {sql.r('sum(p)', 9)} as p from b group by all")
def pmf_binned(spark, d):
    return nine(convolve.binned_lines(span_events(spark, d), SPAN, 0.5, 50.0), "p")


@query("pmf_roundtrip", f"with {sql.cell_pmf()} select {_SPAN}, {sql.r('eta')} as eta, {sql.r('theta')} as theta, {_P} as p from slopes")
def pmf_roundtrip(spark, d):
    pmf = span_lines(spark, d).select(*SPAN, "eta", "theta", "p")
    return fold.from_array(fold.to_array(pmf, SPAN), SPAN).select(*SPAN, rounded(F.col("eta")).alias("eta"), rounded(F.col("theta")).alias("theta"), rounded(F.col("p"), 9).alias("p"))


@query("line_pmf_rounded", f"with {sql.stepped()} select {', '.join(f'cells.{c}' for c in SPAN)}, n, eta + 0e0 as eta, theta + 0e0 as theta, {_P} as p from lines join cells using (cid)")
def line_pmf_rounded(spark, d):
    got = convolve.per_step(span_events(spark, d), SPAN, ["event_id"])
    return nine(got, "p").withColumns({c: F.col(c) + 0.0 for c in ("eta", "theta")})


@query("sketch_order4", f"""with {sql.alternatives(sql.EVENTS, 5, 500)}, mu as (select oid, sum(pw * m) / 1e3 as mu from alts group by oid),
 central as (select oid, event_type, k_bin, tick, mu, sum(pw * (m - mu) ** 2) / 1e3 as c2, sum(pw * (m - mu) ** 3) / 1e3 as c3, sum(pw * (m - mu) ** 4) / 1e3 as c4 from alts join mu using (oid) group by all),
 win as (select event_type, k_bin, min(tick) as lo, max(tick) as hi, hi - lo + 1 as t from central group by all),
 x as (select event_type, k_bin, 12e0 * (tick - (lo + hi) / 2e0) / (t * t * t - t) as c, mu, c2, c3, c4 from central join win using (event_type, k_bin)),
 s as (select event_type, k_bin, count(*) as n, sum(c * mu) as k1, sum(c ** 2 * c2) as k2, sum(c ** 3 * c3) as k3, sum(c ** 4 * (c4 - 3 * c2 * c2)) as k4 from x group by all)
 select event_type, k_bin, n, {sql.r('k1')} as mean, {sql.r('k3 / k2 ** 1.5', 5)} as skew, {sql.r('k4 / k2 ** 2', 5)} as kurtosis from s""")
def sketch_order4(spark, d):
    """Skewness and excess kurtosis of the slope from cumulants of order 3 and 4."""
    objects = inject.with_alternatives(tables.event_objects(spark, d), 5, 500)
    got = sketch.cumulants(objects, ["event_type", "k_bin"])
    return got.select("event_type", "k_bin", "n", rounded(F.col("k1")).alias("mean"), rounded(F.col("k3") / F.pow("k2", F.lit(1.5)), 5).alias("skew"), rounded(F.col("k4") / F.pow("k2", F.lit(2)), 5).alias("kurtosis"))


_BIN = ["event_type", "k_bin"]
_DAY_TRUTH = f"with {sql.cell_slopes(_BIN, sql.DAYS, 3, 2000)}, t as (select event_type, k_bin, sum(case when eta >= {TAU_DAY} then p else 0e0 end) as prob from slopes group by all)"


@query("slope_bracket", f"{_DAY_TRUTH} select event_type, k_bin, {sql.r('prob')} as prob, true as enclosed from t")
def slope_bracket(spark, d):
    """Cells of hundreds of objects: the exact tail, and whether brackets of few bins and of many enclose it."""
    objects = day_events(spark, d)
    truth = convolve.tails(objects, _BIN, TAU_DAY)
    few, many = (convolve.slope_bracket(objects, _BIN, F.lit(TAU_DAY), n, max_bins=n).select(*_BIN, F.col("p_low").alias(f"low{n}"), F.col("p_high").alias(f"high{n}")) for n in (64, 4096))
    inside_ = [F.col("prob").between(F.col(f"low{n}") - 1e-9, F.col(f"high{n}") + 1e-9) for n in (64, 4096)]
    return truth.join(few, _BIN).join(many, _BIN).select(*_BIN, rounded(F.col("prob")).alias("prob"), (inside_[0] & inside_[1]).alias("enclosed"))


# --- exceptions
def judged(spark, d, tau=TAU_SALES, tau_p=TAU_P, direction="rise"):
    return exceptions.bounded(lines(sales(spark, d), CELL), tau, tau_p, direction)


_CELLS = f"with {sql.moments(sql.SALES)}, {sql.sums(CELL)}, {sql.lines()}"
_JUDGED = f"{_CELLS}, {sql.bounded('lines', TAU_SALES, TAU_P)}"
_KEYS = ", ".join(CELL)


@query("peq_bounds", f"{_JUDGED} select {_KEYS}, {sql.r('prob_low', 9)} as prob_low, {sql.r('prob_high', 9)} as prob_high from judged")
def peq_bounds(spark, d):
    return judged(spark, d).select(*CELL, rounded(F.col("prob_low"), 9).alias("prob_low"), rounded(F.col("prob_high"), 9).alias("prob_high"))


for _p in (10, 30, 50, 70, 90):
    query(f"peq_verdict_p{_p}", f"{_CELLS}, {sql.bounded('lines', TAU_SALES, _p / 100)} select verdict, count(*) as cells from judged group by verdict")(
        lambda spark, d, p=_p: judged(spark, d, tau_p=p / 100).groupBy("verdict").agg(F.count("*").alias("cells")))


@query("peq_fall", f"{_CELLS}, neg as (select * replace (-e_eta as e_eta) from lines), {sql.bounded('neg', 0.25, TAU_P)} select {_KEYS}, verdict from judged")
def peq_fall(spark, d):
    return judged(spark, d, -TAU_SALES, direction="fall").select(*CELL, "verdict")


def _tail_sql(hit, tau_p=None, ctes=None, cell=SPAN, shown=True):
    keys = ", ".join(cell)
    where = f" where round(prob, 9) > {tau_p}" if tau_p is not None else ""
    prob = f", {sql.r('prob', 9)} as prob" if shown else ""
    return f"with {ctes or sql.cell_pmf()}, t as (select {keys}, sum(case when {hit} then p else 0e0 end) as prob from slopes group by all) select {keys}{prob} from t{where}"


#: what may be asked of a cell: column, tau, direction, and its SQL
ASKED = {"rise": ("eta", TAU_SPAN, "rise", f"eta >= {TAU_SPAN}"), "fall": ("eta", -TAU_SPAN, "fall", f"eta <= -{TAU_SPAN}"), "either": ("eta", TAU_SPAN, "either", f"abs(eta) >= {TAU_SPAN}"),
         "between": ("eta", (-TAU_SPAN, TAU_SPAN), "between", f"eta between -{TAU_SPAN} and {TAU_SPAN}"), "theta": ("theta", TAU_THETA, "rise", f"theta >= {TAU_THETA}")}


def _exact(spark, d, name):
    of, tau, direction, _ = ASKED[name]
    return exceptions.above(convolve.tails(span_events(spark, d), SPAN, tau, direction, of), TAU_P)


def _span_query(spark, d, name, prune=True):
    of, tau, direction, _ = ASKED[name]
    objects = span_events(spark, d)
    cells = sketch.finalize(exact(inject.nested_moments(objects), SPAN))
    return exceptions.query(cells, objects, SPAN, tau, TAU_P, prune, direction=direction, of=of).select(*SPAN)


for _name, (_of, _tau, _direction, _hit) in ASKED.items():
    query("peq_exact" if _name == "rise" else f"peq_exact_{_name}", _tail_sql(_hit, TAU_P))(lambda spark, d, n=_name: nine(_exact(spark, d, n), "prob"))
    query("peq_pruned" if _name == "rise" else f"peq_pruned_{_name}", _tail_sql(_hit, TAU_P, shown=False))(lambda spark, d, n=_name: _span_query(spark, d, n))
query("peq_unpruned", _tail_sql(ASKED["rise"][3], TAU_P, shown=False))(lambda spark, d: _span_query(spark, d, "rise", False))
for _name in ("either", "between"):
    query(f"peq_{_name}", _tail_sql(ASKED[_name][3]))(lambda spark, d, n=_name: nine(convolve.tails(span_events(spark, d), SPAN, ASKED[n][1], n), "prob"))


def _day_query(spark, d, direction="rise", bins=64):
    """Cells of hundreds of objects, of which bounds leave some undecided; few bins at first, so that brackets must widen."""
    objects = day_events(spark, d)
    cells = sketch.finalize(exact(inject.nested_moments(objects), _BIN))
    tau = TAU_DAY if direction == "rise" else -TAU_DAY
    return exceptions.query(cells, objects, _BIN, tau, TAU_P, refine="bracket", bins=bins, direction=direction)


query("peq_bracket", _tail_sql(f"eta >= {TAU_DAY}", TAU_P, sql.cell_slopes(_BIN, sql.DAYS, 3, 2000), _BIN, False))(lambda spark, d: _day_query(spark, d).select(*_BIN))
query("peq_bracket_fall", _tail_sql(f"eta <= -{TAU_DAY}", TAU_P, sql.cell_slopes(_BIN, sql.DAYS, 3, 2000), _BIN, False))(lambda spark, d: _day_query(spark, d, "fall").select(*_BIN))


@query("normal_band", f"{_DAY_TRUTH} select event_type, k_bin, true as enclosed from t")
def normal_band(spark, d):
    objects = day_events(spark, d)
    truth = convolve.tails(objects, _BIN, TAU_DAY)
    return exceptions.normal_band(objects, _BIN, TAU_DAY).join(truth, _BIN).select(*_BIN, (F.abs(F.col("p_mid") - F.col("prob")) <= F.col("radius") + 1e-9).alias("enclosed"))


@query("split_estimate", f"{_DAY_TRUTH} select event_type, k_bin, true as near from t")
def split_estimate(spark, d):
    """The uncertified estimate, of 512 bins, is within 0.02 of the exact tail."""
    objects = day_events(spark, d)
    truth = convolve.tails(objects, _BIN, TAU_DAY)
    return convolve.slope_bracket(objects, _BIN, F.lit(TAU_DAY), 512, True, max_bins=512).join(truth, _BIN).select(*_BIN, (F.abs(F.col("p_low") - F.col("prob")) <= 0.02).alias("near"))


@query("peq_drill", f"{_JUDGED}, below as (select objs.* from objs join judged using ({_KEYS}) where verdict = 'accept'), {sql.sums(BRAND, 'fine', 'below')}, {sql.lines('fl', 'fine')}, {sql.bounded('fl', TAU_SALES, TAU_P, 'fj')} select {', '.join(BRAND)}, verdict from fj")
def peq_drill(spark, d):
    objects = sales(spark, d)
    top = exceptions.bounded(lines(objects, CELL), TAU_SALES, TAU_P).where("verdict = 'accept'")
    return exceptions.drill(top, objects, CELL, BRAND, exact, lambda c: sketch.finalize(c, 6), TAU_SALES, TAU_P).select(*BRAND, "verdict")


@query("topk_exceptions", f"{_CELLS} select {_KEYS}, e_eta from lines order by e_eta desc nulls last, {_KEYS} limit 10")
def topk_exceptions(spark, d):
    return lines(sales(spark, d), CELL).select(*CELL, "e_eta").orderBy(F.desc_nulls_last("e_eta"), *CELL).limit(10)


def _halves(op, spark, d):
    objects = sales(spark, d)
    early, late = (exceptions.bounded(lines(objects.where(c), CELL[:2]), TAU_SALES, TAU_P).where("verdict <> 'reject'").select(*CELL[:2]) for c in ("tick <= 1250", "tick > 1250"))
    return late.exceptAll(early) if op == "new" else late.intersect(early)


for _op, _set in (("new", "except"), ("persistent", "intersect")):
    query(f"set_{_op}_exceptions" if _op == "new" else "set_persistent", f"""with {sql.moments(sql.SALES)}, {sql.sums(CELL[:2], 's1', where='where tick <= 1250')}, {sql.lines('l1', 's1')}, {sql.bounded('l1', TAU_SALES, TAU_P, 'j1')}, {sql.sums(CELL[:2], 's2', where='where tick > 1250')}, {sql.lines('l2', 's2')}, {sql.bounded('l2', TAU_SALES, TAU_P, 'j2')}
 select r_name, p_type from j2 where verdict <> 'reject' {_set} select r_name, p_type from j1 where verdict <> 'reject'""")(lambda spark, d, op=_op: _halves(op, spark, d))


# --- around the methods
@query("undecided_objects", f"{_JUDGED} select count(*) as objects from objs join judged using ({_KEYS}) where verdict = 'undecided'")
def undecided_objects(spark, d):
    objects = sales(spark, d)
    cells = exceptions.bounded(lines(objects, CELL), TAU_SALES, TAU_P).where("verdict = 'undecided'").select(*CELL)
    return objects.join(cells, CELL, "left_semi").agg(F.count("*").alias("objects"))


@query("calm_cells", f"{_JUDGED} select {_KEYS}, n from judged where verdict <> 'accept'")
def calm_cells(spark, d):
    every = lines(sales(spark, d), CELL)
    loud = exceptions.bounded(every, TAU_SALES, TAU_P).where("verdict = 'accept'").select(*CELL)
    return every.join(loud, CELL, "left_anti").select(*CELL, "n")


@query("threshold_grid", f"{_CELLS}, grid as (select unnest([-0.5, 0.0, 0.25, 0.5]::double[]) as tau) select tau, count(*) as cells from lines join grid on e_eta >= tau group by tau")
def threshold_grid(spark, d):
    grid = F.explode(F.array(*(F.lit(x) for x in (-0.5, 0.0, 0.25, 0.5)))).alias("tau")
    return lines(sales(spark, d), CELL).select("e_eta", grid).where("e_eta >= tau").groupBy("tau").agg(F.count("*").alias("cells"))


@query("trend_pivot", f"with {sql.moments(sql.SALES)}, {sql.sums(['r_name', 'c_mktsegment'])}, {sql.lines()} select r_name, " + ", ".join(f"max(case when c_mktsegment = '{s}' then e_eta end) as {s.lower()}" for s in ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")) + " from lines group by r_name")
def trend_pivot(spark, d):
    names = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
    got = lines(sales(spark, d), ["r_name", "c_mktsegment"]).groupBy("r_name").pivot("c_mktsegment", names).agg(F.max("e_eta"))
    return got.select("r_name", *(F.col(n).alias(n.lower()) for n in names))


@query("slope_quantiles", f"{_CELLS} select {', '.join(sql.r(f'quantile_cont(e_eta, {q})', 5) + f' as q{int(q * 100):02d}' for q in (0.05, 0.25, 0.5, 0.75, 0.95))} from lines")
def slope_quantiles(spark, d):
    cells = lines(sales(spark, d), CELL)
    return cells.agg(*(rounded(F.percentile("e_eta", F.lit(q)), 5).alias(f"q{int(q * 100):02d}") for q in (0.05, 0.25, 0.5, 0.75, 0.95)))


@query("slice_dice", f"with {sql.moments(sql.SALES + " where l_shipdate >= timestamp '1998-01-01' and l_shipdate < timestamp '1999-01-01' and r_name in ('ASIA', 'EUROPE')")}, {sql.sums(['p_type'])}, {sql.lines()} select * from lines")
def slice_dice(spark, d):
    part = sales(spark, d).where("l_shipdate >= timestamp_ntz'1998-01-01' and l_shipdate < timestamp_ntz'1999-01-01' and r_name in ('ASIA', 'EUROPE')")
    return lines(part, ["p_type"])


@query("period_compare", f"""with {sql.moments(sql.SALES)}, {sql.sums(CELL, 's1', where='where tick <= 1250')}, {sql.lines('l1', 's1')}, {sql.sums(CELL, 's2', where='where tick > 1250')}, {sql.lines('l2', 's2')}
 select {_KEYS}, l1.e_eta as early, l2.e_eta as late, l1.n as n_early, l2.n as n_late from l1 full outer join l2 using ({_KEYS})""")
def period_compare(spark, d):
    objects = sales(spark, d)
    early, late = (lines(objects.where(c), CELL).select(*CELL, F.col("e_eta").alias(n), F.col("n").alias(f"n_{n}")) for c, n in (("tick <= 1250", "early"), ("tick > 1250", "late")))
    return early.hint("shuffle_hash").join(late, CELL, "full_outer")


@query("slope_change", f"with {sql.moments(sql.EVENTS)}, days as (select *, (tick - 1) // 24 as day from objs), {sql.sums(['event_type', 'day'], source='days')}, {sql.lines()} select event_type, day, e_eta, {sql.r('e_eta - lag(e_eta) over (partition by event_type order by day)')} as change from lines")
def slope_change(spark, d):
    daily = lines(events(spark, d).withColumn("day", F.floor((F.col("tick") - 1) / 24)), ["event_type", "day"])
    return daily.select("event_type", "day", "e_eta", rounded(F.col("e_eta") - F.lag("e_eta").over(Window.partitionBy("event_type").orderBy("day"))).alias("change"))


@query("dense_ticks", f"with {sql.moments('select * replace (dense_rank() over (partition by event_type, k_bin, user_bin order by tick) as tick) from (' + sql.EVENTS + ')')}, {sql.sums(['event_type', 'k_bin', 'user_bin'])}, {sql.lines()} select * from lines")
def dense_ticks(spark, d):
    by = ["event_type", "k_bin", "user_bin"]
    objects = tables.event_objects(spark, d).withColumn("tick", F.dense_rank().over(Window.partitionBy(*by).orderBy("tick")).cast("long"))
    return lines(inject.with_moments(objects), by)


@query("asof_trend", f"with {sql.moments(sql.EVENTS)}, days as (select *, (tick - 1) // 24 as day from objs), {sql.sums(['event_type', 'day'], source='days')}, {sql.lines()} select event_id, (select e_eta from lines l where l.event_type = o.event_type and l.day < (o.tick - 1) // 24 order by day desc limit 1) as trend from objs o")
def asof_trend(spark, d):
    """The trend of the last finished day at each event: union, and the last value before."""
    objects = events(spark, d).withColumn("day", F.floor((F.col("tick") - 1) / 24))
    daily = lines(objects, ["event_type", "day"]).select("event_type", F.col("day").alias("at"), F.lit(1).alias("side"), F.lit(None).cast("long").alias("event_id"), F.struct("e_eta").alias("line"))
    asked = objects.select("event_type", F.col("day").alias("at"), F.lit(0).alias("side"), "event_id", F.lit(None).cast("struct<e_eta:double>").alias("line"))
    before = Window.partitionBy("event_type").orderBy("at", "side").rowsBetween(Window.unboundedPreceding, 0)
    return daily.unionByName(asked).withColumn("line", F.last("line", ignorenulls=True).over(before)).where("side = 0").select("event_id", F.col("line.e_eta").alias("trend"))


@query("cell_counts", f"with src as ({sql.SALES}) select r_name, p_type, count(*) as objects, count(distinct p_brand) as brands, count(distinct tick) as ticks from src group by 1, 2")
def cell_counts(spark, d):
    return tables.sales_objects(spark, d).groupBy("r_name", "p_type").agg(F.count("*").alias("objects"), F.count_distinct("p_brand").alias("brands"), F.count_distinct("tick").alias("ticks"))


@query("coefficients", f"""with src as ({sql.EVENTS}), placed as (select k + 1 as t, (tick - 1) % (k + 1) + 1 as k from src)
 select t, k, count(*) as n, case when t = 1 then 0e0 else 6e0 * (2 * k - t - 1) / (t * t * t - t) end as a, case when t = 1 then 1e0 else 2e0 * (2 * t - 3 * k + 1) / (t * (t - 1)) end as b, (t - 4)::double / (t + 2) as c1, (t + 3)::double / (t + 1) as d2 from placed group by t, k""")
def coefficients(spark, d):
    """What an event weighs in a window of as many ticks as its reading k tells, at its own tick there."""
    t = F.col("k") + 1
    at = tables.event_objects(spark, d).select(t.alias("t"), ((F.col("tick") - 1) % t + 1).alias("k")).groupBy("t", "k").agg(F.count("*").alias("n"))
    a, b = inside(F.col("t"), F.col("k"))
    c = beyond(F.col("t"))
    return at.select("t", "k", "n", a.alias("a"), b.alias("b"), c["c1"].alias("c1"), c["d2"].alias("d2"))


@query("sql_functions", f"{_JUDGED} select {_KEYS}, {sql.r('prob_high', 9)} as high, {sql.r('prob_low', 9)} as low from judged where e_eta is not null")
def sql_functions(spark, d):
    sqlfuncs.register(spark)
    lines(sales(spark, d), CELL).createOrReplaceTempView("trend_cells")
    return spark.sql(f"select {_KEYS}, slope_upper(e_eta, v_eta, {TAU_SALES}) as high, slope_lower(e_eta, v_eta, {TAU_SALES}) as low from trend_cells where e_eta is not null").select(*CELL, rounded(F.col("high"), 9).alias("high"), rounded(F.col("low"), 9).alias("low"))


@query("cell_labels", f"with src as ({sql.SALES}) select distinct upper(r_name) || '/' || split_part(p_type, ' ', 1) || '/' || lpad(c_mktsegment, 12, '_') as label from src")
def cell_labels(spark, d):
    return tables.sales_objects(spark, d).select(F.concat_ws("/", F.upper("r_name"), F.split("p_type", " ")[0], F.lpad("c_mktsegment", 12, "_")).alias("label")).distinct()


# --- worked updates: the lines of the examples, updated by each event
def _event_pmf(spark, d):
    return fold.measure_pmf(span_events(spark, d), ["event_id"])


def _from_line(pmf, eta: float, theta: float):
    """One certain line for each object that arrives."""
    return pmf.select("event_id").distinct().select("event_id", F.lit(eta).alias("eta"), F.lit(theta).alias("theta"), F.lit(1.0).alias("p"))


def _updated_sql(eta, theta):
    return f"with {sql.alternatives(sql.EVENTS, 3, 500)} select event_id, {sql.r(eta)} as eta, {sql.r(theta)} as theta, {sql.r('sum(pw) / 1e3')} as p from alts group by event_id, m"


def _shown(updated):
    return updated.select("event_id", *(rounded(F.col(c)).alias(c) for c in ("eta", "theta", "p")))


def _absorbed(spark, d):
    pmf = _event_pmf(spark, d)
    return fold.absorb(_from_line(pmf, 5.0, -5.0), pmf, ["event_id"], F.lit(3), F.lit(2))


@query("absorb_fig4", _updated_sql("5e0", "m / 3e0 - 5e0"))
def absorb_fig4(spark, d):
    """Each event at tick 2 of a window of 3 ticks whose line is (5, -5)."""
    return _shown(_absorbed(spark, d))


@query("extend_fig5", _updated_sql("m / 2e0 - 1e0", "(16e0 - 2e0 * m) / 3e0"))
def extend_fig5(spark, d):
    """Each event one tick past a window of 2 ticks whose line is (6, -4)."""
    pmf = _event_pmf(spark, d)
    return _shown(fold.extend(_from_line(pmf, 6.0, -4.0), pmf, ["event_id"], F.lit(2)))


@query("absorb_gather", f"with {sql.alternatives(sql.EVENTS, 3, 500)} select distinct event_id, m, true as explained from alts")
def absorb_gather(spark, d):
    """The inverse view: the measure that explains each line that an event made of (5, -5)."""
    got = fold.explaining_measure((F.lit(5.0), F.lit(-5.0)), (F.col("eta"), F.col("theta")), F.lit(3), F.lit(2))
    return _absorbed(spark, d).select("event_id", F.round(got).cast("long").alias("m"), got.isNotNull().alias("explained"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The sales path as sketches with the verdict of the exception query on each cell."""
    cells = sketch.finalize(cube.path_sketches(sales(spark, sf_dir), tables.SALES_PATH, sketch.EXACT), 6)
    return nine(exceptions.bounded(cells, TAU_SALES, TAU_P), "prob_low", "prob_high")


query("flagship_path", f"with cells as ({_PATH_SQL}), {sql.bounded('cells', TAU_SALES, TAU_P)} select * replace ({sql.r('prob_low', 9)} as prob_low, {sql.r('prob_high', 9)} as prob_high) from judged")(flagship)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_ORACLE)


from . import around  # noqa: E402, F401  registers its queries
