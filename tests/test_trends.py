import random
import time
from fractions import Fraction

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from imprecise_trends import catalog, measures
from imprecise_trends.functions import inject
from imprecise_trends.operators import convolve, cube, exceptions, fold, sketch, worlds
from imprecise_trends.sources import tables
from imprecise_trends.streaming import stream

SPAN = catalog.SPAN
TABLES = "region nation customer supplier part orders lineitem events".split()


def rows(df, places=4):
    def plain(v):
        if v is None:
            return "null"
        return f"{float(v):.{places}f}" if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v)

    cols = sorted(df.columns)
    return sorted(tuple(plain(r[c]) for c in cols) for r in (df.collect() if hasattr(df, "collect") else df))


@pytest.mark.parametrize("name", ["fig1_cube", "absorb_fig4", "extend_fig5", "absorb_gather", "sketch_region", "path_sketch", "cube_full", "worlds_small", "line_pmf_small", "slope_pmf", "line_pmf_rounded", "seed_cases", "peq_pruned", "peq_unpruned", "peq_exact_theta", "peq_bracket", "jitter_sketch", "path_update", "path_update_pmf", "pmf_udtf", "measure_space", "session_sketch", "peq_verdict_p50", "sketch_fold_late", "asof_trend"])
def test_against_sql(spark, small, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    got = catalog.queries()[name](spark, small)
    cur = con.execute(catalog.oracle_sql()[name])
    cols = [c[0] for c in cur.description]
    want = [dict(zip(cols, r, strict=True)) for r in cur.fetchall()]
    assert sorted(got.columns) == sorted(cols)

    def plain(v):
        return "null" if v is None or v != v else f"{float(v):.4f}" if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v)

    assert rows(got) == sorted(tuple(plain(r[c]) for c in sorted(cols)) for r in want)


def exact_line(points):
    n = len(points)
    mx, my = Fraction(sum(x for x, _ in points), n), Fraction(sum(y for _, y in points)) / n
    slope = sum((x - mx) * (y - my) for x, y in points) / sum((x - mx) ** 2 for x, _ in points)
    return slope, my - slope * mx


def test_fold_equals_least_squares():
    rng = random.Random(3)
    for _ in range(60):
        arrivals = [(rng.randint(1, 9), rng.randint(-20, 20)) for _ in range(rng.randint(2, 14))]
        lo, hi = min(k for k, _ in arrivals), max(k for k, _ in arrivals)
        if lo == hi:
            continue
        got = sketch._fold([k for k, _ in arrivals], [float(m) for _, m in arrivals], [0.0] * len(arrivals))
        totals = {k: 0 for k in range(lo, hi + 1)}
        for k, m in arrivals:
            totals[k] += m
        slope, intercept = exact_line([(k - lo + 1, v) for k, v in totals.items()])
        assert abs(got[0] - slope) < 1e-6 and abs(got[1] - intercept) < 1e-6


def test_moments_of_distribution_equal_sketch(spark, small):
    objects = catalog.span_events(spark, small)
    a = fold.moments(catalog.span_lines(spark, small), SPAN)
    b = sketch.finalize(sketch.additive(inject.nested_moments(objects), SPAN))
    assert max(v for v in measures.moment_agreement(a, b, SPAN, sketch.MOMENTS, 1e-3).first()) < 1e-5


def test_bounds_enclose_and_bracket_encloses(spark, small):
    objects = catalog.day_events(spark, small)
    by = ["event_type"]
    truth = exceptions.tail(exceptions.slopes(objects, by), by, 2.0)
    cells = sketch.finalize(sketch.additive(inject.nested_moments(objects), by))
    assert measures.bound_violations(exceptions.bounded(cells, 2.0, 0.5), truth, by).count() == 0
    for r in convolve.slope_bracket(objects, by, F.lit(2.0)).join(truth, by).collect():
        assert r["p_low"] - 1e-6 <= r["prob"] <= r["p_high"] + 1e-6
    for r in exceptions.normal_band(objects, by, 2.0).join(truth, by).collect():
        assert abs(r["p_mid"] - r["prob"]) <= r["radius"] + 1e-9


def test_bound_ties(spark):
    cells = spark.createDataFrame([(1.0, 0.0), (2.0, 0.0), (3.0, 0.0), (2.0, 1.0)], "e double, v double")
    got = cells.select(exceptions.lower_bound(F.col("e"), F.col("v"), 2.0), exceptions.upper_bound(F.col("e"), F.col("v"), 2.0)).collect()
    assert [tuple(r) for r in got] == [(0.0, 0.0), (1.0, 1.0), (1.0, 1.0), (0.0, 1.0)]


def test_kernels_agree(spark, small):
    a, b = (catalog.span_pmf(spark, small, kernel=k) for k in ("direct", "fft"))
    assert measures.largest_difference(a, b, [*SPAN, "s0", "s1"]).first()["max_abs"] < 1e-12
    rng = np.random.default_rng(1)
    x, y = (np.unique(rng.integers(0, 40, (200, 2)), axis=0) for _ in range(2))
    p, q = (10.0 ** -rng.integers(0, 30, len(z)) for z in (x, y))  # masses far below the noise of a transform
    direct, fft = convolve.product((x, p), (y, q)), convolve.fft_product((x, p), (y, q))
    assert (direct[0] == fft[0]).all() and np.allclose(direct[1], fft[1], atol=1e-12)


def test_worlds_refuse_large_cells(spark, small):
    objects = inject.with_alternatives(tables.event_objects(spark, small))
    with pytest.raises(Exception, match="too many possible worlds"):
        worlds.enumerate_worlds(objects, ["event_type"], ["event_id"]).count()


def test_weights_are_checked(spark):
    bad = spark.sql("SELECT array(named_struct('m', 1L, 'w', 400)) AS inst")
    with pytest.raises(Exception, match="weights add up"):
        inject.checked(bad).collect()


@pytest.mark.parametrize("name", ["inject_lineitem_m10", "inject_lineitem_m15"])
def test_alternatives_are_made_once(spark, small, name):
    plan = catalog.queries()[name](spark, small)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("div 10006000") == {"inject_lineitem_m10": 10, "inject_lineitem_m15": 15}[name]


def test_one_tick_gives_no_slope(spark):
    one = spark.createDataFrame([(5, 2000, 10)], "tick long, em long, vm long")
    r = sketch.finalize(sketch.additive(one, [])).first()
    assert r["e_eta"] is None and r["e_theta"] is None or r["e_theta"] == 2.0
    assert sketch.fold_cell(one.withColumn("c", F.lit(1)), ["c"], ["tick"]).first()["e_eta"] is None


def test_path_must_refine():
    with pytest.raises(ValueError, match="refine"):
        cube.validated([["a"], ["b"]])
    assert len(cube.paths(["a", "b", "c"])) == 6


def test_store_prunes_cuboids(spark, small, tmp_path):
    cells = cube.path_sketches(catalog.sales(spark, small), tables.SALES_PATH)
    cube.save(cells, str(tmp_path / "cube"))
    one = cube.load(spark, str(tmp_path / "cube"), "r_name")
    assert one.count() == 5
    assert "PartitionFilters: [isnotnull(cuboid" in one._jdf.queryExecution().executedPlan().toString()


def test_cascade_plan(spark, small):
    plan = sketch.additive(catalog.events(spark, small), ["event_type"])._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and "Python" not in plan and "Expand" not in plan


def test_stream_equals_batch(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    events.repartition(5).write.parquet(str(tmp_path / "in"))
    objects = inject.with_moments(tables.as_event_objects(stream.read(spark, str(tmp_path / "in"), events.schema, 1)))
    q = stream.sketches(objects, ["event_type"]).writeStream.outputMode("complete").format("memory").queryName("live").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    batch = sketch.additive(catalog.events(spark, small), ["event_type"])
    assert rows(spark.table("live")) == rows(batch)


def test_stream_state_holds_distributions(spark, small, tmp_path):
    objects = catalog.span_events(spark, small).withColumn("event_type", F.concat_ws("/", *SPAN)).select("event_type", "tick", "inst")
    objects.repartition(3).write.parquet(str(tmp_path / "in"))
    live = stream.line_pmfs(stream.read(spark, str(tmp_path / "in"), objects.schema, 1), ["event_type"], "event_type string")
    q = live.writeStream.outputMode("update").format("memory").queryName("pmfs").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    last = spark.table("pmfs").groupBy("event_type").agg(F.max_by("support", "n").alias("support"))
    want = convolve.sum_pmf(objects, ["event_type"]).groupBy("event_type").agg(F.count("*").alias("support"))
    assert rows(last) == rows(want)


def test_stream_drops_repeats(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    events.union(events.limit(100)).coalesce(1).write.parquet(str(tmp_path / "in"))
    objects = inject.with_moments(tables.as_event_objects(stream.read(spark, str(tmp_path / "in"), events.schema)))
    out = stream.sketches(stream.deduplicated(objects, "event_id", "60 days"), [])
    q = out.writeStream.outputMode("complete").format("memory").queryName("once").option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert spark.table("once").first()["n"] == events.count()


def given(spark, rows, keys="c int"):
    return spark.createDataFrame(rows, f"{keys}, tick long, inst array<struct<m: long, w: long>>")


def test_rounded_variant_takes_arrivals_in_any_order(spark):
    cases = {1: [(5, 10), (6, 20), (4, 0)], 2: [(3, 6), (1, 12), (2, 9)], 3: [(4, 8), (4, 8)], 4: [(1, 0), (5, 8)]}
    rows = [(c, k, [(m, 1000)]) for c, own in cases.items() for k, m in own]
    objects = given(spark, rows).coalesce(1).withColumn("at", F.monotonically_increasing_id())
    got = {r["c"]: (r["n"], r["eta"], r["theta"], r["p"]) for r in convolve.per_step(objects, ["c"], ["at"]).collect()}
    assert got[1] == (3, 10.0, -10.0, 1.0) and got[2] == (3, -3.0, 15.0, 1.0) and got[3] == (2, 0.0, 16.0, 1.0)
    assert got[4][0] == 2 and abs(got[4][1] - 1.6) <= 2


def test_null_cells_stay(spark):
    objects = given(spark, [(None, 1, [(1, 500), (2, 500)]), (None, 2, [(4, 1000)]), (1, 1, [(3, 1000)]), (1, 3, [(1, 400), (5, 600)])])
    by = ["c"]
    cells = sketch.finalize(sketch.additive(inject.nested_moments(objects), by))
    assert {r["c"] for r in convolve.slope_pmf(objects, by).collect()} == {None, 1}
    assert {r["c"] for r in convolve.sum_pmf(objects, by).collect()} == {None, 1}
    assert {r["c"] for r in exceptions.normal_band(objects, by, 0.0).collect()} == {None, 1}
    assert {r["c"] for r in exceptions.query(cells, objects, by, 1.5, 0.5, prune=False).collect()} == {None}
    assert {r["c"] for r in exceptions.query(cells, objects, by, 1.5, 0.5, refine="bracket").collect()} == {None}
    dense = cube.dense(cells, by, domains={"c": [1, 2]})
    assert {(r["c"], r["n"]) for r in dense.collect()} == {(1, 2), (2, None)}
    with pytest.raises(ValueError, match="dense"):
        cube.dense(cells, by, max_domain=1)
    for direction, tau in (("rise", 0.5), ("fall", 3.0), ("either", 2.0), ("between", (0.0, 3.0))):
        a, b = (rows(exceptions.query(cells, objects, by, tau, 0.5, prune, direction=direction).select("c")) for prune in (True, False))
        assert a == b
    with pytest.raises(ValueError, match="can't answer"):
        exceptions.query(cells, objects, by, 0.5, 0.5, refine="bracket", of="theta")
    none = objects.limit(0)
    assert convolve.slope_pmf(none, by).count() == convolve.slope_bracket(none, [], F.lit(0.0)).count() == convolve.per_step(none, by, ["tick"]).count() == 0


def test_few_bins_still_enclose(spark):
    rng = random.Random(4)
    objects = given(spark, [(1, k % 20, [(x, 500), (x + rng.randint(1, 9), 500)]) for k in range(40) for x in [rng.randint(-9, 9)]])
    for tau in (-0.3, -0.1, 0.0, 0.1, 0.3):
        truth = exceptions.tail(exceptions.slopes(objects, ["c"]), ["c"], tau).first()["prob"]
        low, high = convolve.slope_bracket(objects, ["c"], F.lit(tau), 16, max_bins=16).select("p_low", "p_high").first()
        assert low - 1e-9 <= truth <= high + 1e-9
        down = exceptions.tail(exceptions.slopes(objects, ["c"]), ["c"], tau, "fall").first()["prob"]
        low, high = convolve.slope_bracket(objects, ["c"], F.lit(tau), 64, max_bins=64, direction="fall").select("p_low", "p_high").first()
        assert low - 1e-9 <= down <= high + 1e-9


def test_lines_beyond_the_grid_are_kept_apart(spark):
    lines = spark.createDataFrame([(1, 2e10, 0.0, 0.5), (1, 3e10, 0.0, 0.5)], "cell int, eta double, theta double, p double")
    assert fold.skip(lines, ["cell"], 3, 1).count() == 2


def test_anchor_keeps_doubles_precise(spark):
    start = 1_700_000_000
    objects = spark.createDataFrame([(start + k, 1000 * (k * k % 17), 1_000_000 * (1 + k % 3)) for k in range(50)], "tick long, em long, vm long")
    a = sketch.finalize(sketch.additive(objects, [], anchor=start), anchor=start).first()
    b = sketch.finalize(sketch.additive(objects.withColumn("tick", F.col("tick") - start), [])).first()
    assert all(abs(a[c] - b[c]) <= 1e-9 * max(1, abs(b[c])) for c in sketch.MOMENTS)


def test_level_paths():
    levels = {"a": ["x", "y"], "b": ["z"]}
    assert len(cube.level_paths(levels)) == 3 and cube.on_levels([[], ["x"], ["x", "y"], ["x", "y", "z"]], levels)
    with pytest.raises(ValueError, match="single steps"):
        cube.on_levels([[], ["y"], ["x", "y"], ["x", "y", "z"]], levels)


def ran(frame, name, tmp_path, mode="update"):
    q = frame.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", str(tmp_path / name)).trigger(availableNow=True).start()
    q.awaitTermination(200)
    return q


def test_stream_updates_every_cuboid_of_a_path(spark, small, tmp_path):
    path = [["event_type"], ["event_type", "user_bin"]]
    objects = inject.with_alternatives(tables.event_objects(spark, small).where("event_id % 20 = 0"), 2, 20_000).select("event_type", "user_bin", "seed", "tick", "inst")
    objects.repartition(2).write.parquet(str(tmp_path / "in"))
    live = stream.path_pmfs(stream.read(spark, str(tmp_path / "in"), objects.schema, 1), path)
    ran(live, "paths", tmp_path)
    last = spark.table("paths").groupBy("cuboid", "event_type", "user_bin").agg(F.max_by("support", "n").alias("support"), F.max("n").alias("n"))
    want = cube.path_pmfs(objects, path).select("cuboid", "event_type", "user_bin", F.size("p").alias("support"))
    assert rows(last.drop("n")) == rows(want)
    assert last.groupBy("cuboid").agg(F.sum("n").alias("n")).select("n").distinct().first()["n"] == objects.count()
    rounded = stream.path_pmfs(stream.read(spark, str(tmp_path / "in"), objects.schema), path, "per_step")
    ran(rounded, "steps", tmp_path)
    assert spark.table("steps").groupBy("cuboid").agg(F.sum("n").alias("n")).select("n").distinct().first()["n"] == objects.count()


def test_stream_windows_sessions_and_late_events(spark, small, tmp_path):
    events = spark.read.parquet(f"{small}/events.parquet")
    first, second = events.where("event_id < 800"), events.where("event_id between 800 and 899")
    third = events.where("event_id >= 900").unionByName(events.where("event_id < 10"))  # a batch is held against the mark of the one before
    first.coalesce(1).write.parquet(str(tmp_path / "in"))
    read = lambda: inject.with_moments(tables.as_event_objects(stream.read(spark, str(tmp_path / "in"), events.schema, 1)))
    time.sleep(1.1)  # files come in order of their time
    second.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    time.sleep(1.1)
    third.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    live = ran(stream.windowed(read(), ["event_type"], "24 hours", "1 hour"), "windows", tmp_path)
    assert len([p for p in live.recentProgress if p["numInputRows"]]) == 3
    assert sum(s["numRowsDroppedByWatermark"] for p in live.recentProgress for s in p["stateOperators"]) > 0  # the ten events are behind the watermark
    batch = stream.windowed(catalog.events(spark, small), ["event_type"], "24 hours", "1 hour")
    shown = spark.table("windows").groupBy("window", "event_type").agg(F.max("n").alias("n"))
    assert batch.join(shown.withColumnRenamed("n", "live"), ["window", "event_type"]).where("n <> live").count() == 0
    sessions = stream.sessions(read(), ["event_type"], "30 minutes", "1 hour")
    ran(sessions, "sessions", tmp_path, "append")
    closed = spark.table("sessions").select("window", "event_type", "n")
    every = stream.sessions(catalog.events(spark, small), ["event_type"], "30 minutes", "1 hour").select("window", "event_type", "n")
    assert closed.count() > 100 and closed.exceptAll(every).count() <= 10
    told = []
    alerts = stream.alerts(stream.sketches(read(), ["event_type"]), 0.001, 0.5, lambda cells, n: told.append(cells.count())).option("checkpointLocation", str(tmp_path / "alerts")).trigger(availableNow=True).start()
    alerts.awaitTermination(200)
    assert told and all(n <= 5 for n in told)


def test_bracket_loses_no_open_cell(spark):
    """A cell that is exceptional by a little, and far too large for few bins: certified by more bins, else returned as open."""
    rng = random.Random(8)
    given = [(1, k % 60 + 1, rng.randint(-40, 40), rng.randint(-40, 40)) for k in range(800)]
    objects = spark.createDataFrame([(c, k, [(x, 500), (y, 500)]) for c, k, x, y in given], "c int, tick long, inst array<struct<m: long, w: long>>")
    cells = sketch.finalize(sketch.additive(inject.nested_moments(objects), ["c"]))
    e, v = cells.select("e_eta", "v_eta").first()
    tau = e - 0.05 * v**0.5
    low, pmf = 0, np.ones(1)  # of sum (2K - T - 1) M, one object after the other
    for _, k, x, y in given:
        a, b = sorted(((2 * k - 61) * x, (2 * k - 61) * y))
        low, pmf = low + a, (np.pad(pmf, (0, b - a)) + np.pad(pmf, (b - a, 0))) / 2
    truth = pmf[(low + np.arange(len(pmf))) * 6 / (60**3 - 60) >= tau].sum()
    assert truth > 0.51
    found = exceptions.query(cells, objects, ["c"], tau, 0.51, refine="bracket").first()
    assert found["decided_by"] == "bracket" and 0.51 < found["prob_low"] <= truth + 1e-8 and truth <= found["prob_high"] + 1e-8
    short = exceptions.query(cells, objects, ["c"], tau, 0.51, refine="bracket", bins=64, max_bins=256).first()
    assert short["decided_by"] in ("band", "estimate", "open") and short["prob_low"] <= truth <= short["prob_high"]
    assert convolve.slope_bracket(objects.drop("c"), [], F.lit(tau)).count() == 1


@pytest.mark.parametrize("kind", ["csv", "json", "orc", "parquet"])
def test_source_formats(spark, small, tmp_path, kind):
    orders = spark.read.parquet(f"{small}/orders.parquet").select("o_orderkey", "o_totalprice")
    w = orders.write.option("header", True)
    (w.csv if kind == "csv" else w.format(kind).save)(str(tmp_path / kind))
    assert tables.read_as(spark, str(tmp_path / kind), kind, orders.schema).agg(F.sum("o_orderkey")).first() == orders.agg(F.sum("o_orderkey")).first()


def test_exact_tails_of_wide_cells(spark):
    """A support of millions of points, which the product of sparse maps refuses, against one object after the other."""
    rng = random.Random(5)
    own = [(k, rng.randint(0, 99), 1000 + rng.randint(0, 99)) for k in range(1, 65)]
    objects = given(spark, [(1, k, [(x, 400), (y, 600)]) for k, x, y in own])
    low, pmf = 0, np.ones(1)
    for k, x, y in own:
        c = 2 * k - 65
        gap = abs(c) * (y - x)
        low += min(c * x, c * y)
        pmf = (0.4 if c > 0 else 0.6) * np.pad(pmf, (0, gap)) + (0.6 if c > 0 else 0.4) * np.pad(pmf, (gap, 0))
    eta = (low + np.arange(len(pmf))) * 6.0 / (64**3 - 64)
    for direction, tau, want in (("rise", 1.5, eta >= 1.5), ("fall", -2.0, eta <= -2.0), ("either", 3.0, abs(eta) >= 3.0), ("between", (-1.0, 4.0), (eta >= -1) & (eta <= 4))):
        assert abs(convolve.tails(objects, ["c"], tau, direction).first()["prob"] - pmf[want].sum()) < 1e-9
    cells = sketch.finalize(sketch.additive(inject.nested_moments(objects), ["c"]))
    for of, tau in (("eta", 0.5), ("theta", 600.0)):
        assert exceptions.query(cells, objects, ["c"], tau, 0.01, prune=False, of=of).count() <= 1


def test_tails_equal_those_of_whole_distributions(spark, small):
    objects, by = catalog.span_events(spark, small), ["event_type", "k_bin", "span"]
    for of, tau, direction, _ in catalog.ASKED.values():
        whole = exceptions.tail(exceptions.values(objects, by, of), by, tau, direction, of)
        assert rows(convolve.tails(objects, by, tau, direction, of), 9) == rows(whole, 9)


@pytest.mark.parametrize("name", ["absorb_fig4", "extend_fig5", "absorb_gather", "coefficients", "fig1_cube", "seed_cases"])
def test_updates_and_coefficients_read_events(spark, small, name):
    assert catalog.queries()[name](spark, small).inputFiles()[0].endswith("events.parquet")


def test_worked_examples(spark):
    from imprecise_trends.plans import fixtures

    want = lambda *lines: sorted((f"{e:.4f}", "0.5000", f"{t:.4f}") for e, t in lines)
    assert rows(fixtures.fig4(spark)) == want((5, -8 / 3), (5, -7 / 3))
    assert rows(fixtures.fig5(spark)) == want((2, 4 / 3), (5.5, -10 / 3))
    assert {tuple(r) for r in fixtures.gather(spark).collect()} == {(7, True), (8, True)}
    cube_of_four = duckdb.sql(fixtures.FIG1_SQL)
    want = [dict(zip(cube_of_four.columns, r, strict=True)) for r in cube_of_four.fetchall()]
    got = fixtures.fig1(fixtures.objects(spark), ["Level I", "Level II"])
    assert rows(got) == sorted(tuple("null" if r[c] is None else f"{r[c]:.4f}" if isinstance(r[c], float) else r[c] for c in sorted(r)) for r in want)


def test_answer_quality_makes_the_truth_once(spark):
    given = lambda *c: spark.createDataFrame([(x,) for x in c], "c int")
    got = measures.answers_quality({"a": given(1, 2, None), "b": given()}, given(1, None, 3, 4), ["c"]).collect()
    assert {(r["method"], r["precision"], r["recall"]) for r in got} == {("a", 2 / 3, 0.5), ("b", None, 0.0)}


def far_cell(spark):
    """Eighty objects at ticks from 1000 on, and their distribution one object after the other, over a box of its own."""
    rng = random.Random(6)
    own = [(1000 + k % 24, sorted(rng.sample(range(40), 2))) for k in range(80)]
    truth = {(0, 0): 1.0}
    for k, (x, y) in own[:12]:
        step = {}
        for (s0, s1), p in truth.items():
            for m, w in ((x, 0.4), (x + 1, 0.0), (x + 2, 0.6)):
                step[s0 + m, s1 + k * m] = step.get((s0 + m, s1 + k * m), 0.0) + p * w
        truth = step
    return [(k, x, y) for k, (x, y) in own], truth


@pytest.mark.parametrize("kernel", ["direct", "fft"])
def test_lattices_far_from_tick_0(spark, kernel):
    """The box of all sums, which would be far above the support without the lean of its points, is what must fit."""
    own, truth = far_cell(spark)
    few = given(spark, [(1, k, [(x, 400), (x + 1, 0), (x + 2, 600)]) for k, x, _ in own[:12]])
    got = {(r["s0"], r["s1"]): r["p"] for r in convolve.sum_pmf(few, ["c"], kernel=kernel, max_support=20_000).collect()}
    assert got.keys() == truth.keys() and max(abs(p - truth[k]) for k, p in got.items()) < 1e-12
    many = given(spark, [(1, k, [(x, 400), (x + 1, 600)]) for k, x, _ in own])
    whole = convolve.sum_pmf(many, ["c"], kernel=kernel, max_support=40_000).agg(F.sum("p"), F.count("*"), F.sum(F.col("p") * F.col("s0"))).first()
    assert abs(whole[0] - 1) < 1e-12 and 20_000 < whole[1] <= 40_000
    assert abs(whole[2] - sum(x + 0.6 for _, x, _ in own)) < 1e-6


def test_moments_where_lattices_are_made(spark):
    own, _ = far_cell(spark)
    many = given(spark, [(c, k, [(x, 400), (x + 1, 600)]) for c in (1, None) for k, x, _ in own] + [(2, 5, [(1, 400), (2, 600)])])
    cells = sketch.finalize(sketch.additive(inject.nested_moments(many), ["c"], sketch.EXACT))
    got = convolve.line_moments(many, ["c"], max_support=40_000)
    assert {r["c"] for r in got.collect()} == {1, None}  # one tick has no line
    assert max(measures.moment_agreement(got, cells, ["c"], sketch.MOMENTS, 1e-3).first()) < 1e-6


def test_lines_are_binned_where_they_are_made(spark, small):
    objects, by = catalog.span_events(spark, small), ["event_type", "k_bin", "span"]
    whole = convolve.to_lines(convolve.sum_pmf(objects, by)).where("eta is not null")
    assert rows(convolve.binned_lines(objects, by, 0.5, 50.0), 9) == rows(convolve.binned(whole, by, 0.5, 50.0), 9)
    own, _ = far_cell(spark)
    many = given(spark, [(1, k, [(x, 400), (x + 1, 600)]) for k, x, _ in own])
    assert abs(convolve.binned_lines(many, ["c"], 0.01, 1.0, max_support=40_000).agg(F.sum("p")).first()[0] - 1) < 1e-12


def test_updated_distributions_far_from_tick_0(spark):
    own, _ = far_cell(spark)
    many = given(spark, [(1, k, [(x, 400), (x + 1, 600)]) for k, x, _ in own])
    early, late = many.where("tick % 2 = 0"), many.where("tick % 2 = 1")
    fits = {"max_support": 40_000}
    got = cube.update_path(cube.path_pmfs(early, [[], ["c"]], **fits), late, [[], ["c"]], **fits, chunk=1000)
    assert got.agg(F.max(F.size("p"))).first()[0] == 1000
    flat = got.where("cuboid = 'c'").select(F.inline(F.arrays_zip("s0", "s1", "p")))
    want = convolve.sum_pmf(many, ["c"], **fits)
    assert measures.largest_difference(flat, want, ["s0", "s1"]).first()["max_abs"] < 1e-12
    assert flat.count() == want.count()


def test_worlds_by_blocks(spark):
    few = given(spark, [(c, 7_000 + k * k, [(-1, 300), (k, 300), (k, 150), (9, 250)][: 1 + k % 4] if k != 5 else None) for c in (1, None) for k in range(8)])
    few = few.withColumn("inst", F.transform("inst", lambda x: F.struct(x["m"].alias("m"), F.expr("cast(1000 / size(inst) as long)").alias("w"))))
    want = worlds.distribution(worlds.enumerate_worlds(few.where("inst is not null"), ["c"], ["tick"]), ["c"]).withColumn("c", F.coalesce("c", F.lit(0)))
    for most in (1, 9, 4_096):  # the last holds all worlds of a cell
        blocks = worlds.by_blocks(few, ["c"], ["tick"], most)
        held = {}
        for c, s0, s1, p in blocks.collect():
            part = (np.stack([s0, s1], axis=1), np.array(p))
            held[c] = convolve.product(held[c], part) if c in held else part
        assert (blocks.count() == 2) == (most == 4_096)
        got = spark.createDataFrame([(c or 0, *map(int, x), float(y)) for c, (z, p) in held.items() for x, y in zip(z, p, strict=True)], "c long, s0 long, s1 long, p double")
        assert got.count() == want.count() and measures.largest_difference(got, want, ["c", "s0", "s1"]).first()["max_abs"] < 1e-12
        assert worlds.gaps(few, ["c"], ["tick"], most).agg(F.max("max_abs"), F.count("*")).collect()[0] == pytest.approx((0, 2), abs=1e-12)


def test_worlds_equal_convolution_in_large_cells(spark):
    many = given(spark, [(c, 600 + k // 3, [(0, 300), (1 + k % 2, 300), (3, 400)]) for c in (1, 2) for k in range(45)])  # 3^45 worlds
    got = worlds.gaps(many, ["c"], ["tick"]).collect()
    assert len(got) == 2 and all(r["max_abs"] < 1e-12 and r["variation"] < 1e-9 for r in got)
    other = worlds.by_blocks(many.where("tick > 600"), ["c"], ["tick"])  # a difference shows
    least = convolve.by_lattice(many, ["c"], "n long", lambda lo, hi, z, p, blocks: [(len(blocks),)], beside=other).collect()
    assert {r["n"] for r in least} == {6}


def test_worlds_are_counted_and_not_made(spark):
    few = given(spark, [(c, k, [(0, 500), (1, 500)][: 1 + k % 2]) for c in (1, None) for k in range(6)])
    want = worlds.enumerate_worlds(few, ["c"], ["tick"]).groupBy("c").agg(F.count("*").alias("worlds"))
    assert rows(worlds.counted(few, ["c"])) == rows(want)
    wide = lambda n: given(spark, [(1, k, [(0, 300), (1, 300), (2, 400)]) for k in range(n)])
    assert worlds.counted(wide(39), ["c"]).first()["worlds"] == 3**39
    assert tuple(measures.space(worlds.counted(wide(35), ["c"]), "worlds", "worlds").first()) == (3**35, 24 * 3**35)
    with pytest.raises(Exception, match="64 bits"):
        worlds.counted(wide(40), ["c"]).collect()
    with pytest.raises(Exception, match="64 bits"):
        measures.space(worlds.counted(wide(39), ["c"]), "worlds", "worlds").collect()


def test_wide_fft_lattices_come_by_slabs(spark):
    """A cell whose points are above max_support is made by slabs of its box, and every point is there once."""
    own, _ = far_cell(spark)
    many = given(spark, [(c, k, [(x, 400), (x + 1, 0), (x + 4, 600)] if c == 1 else [(x, 400), (x + 1, 600)]) for c in (1, None) for k, x, _ in own])
    want = convolve.sum_pmf(many, ["c"], kernel="fft").withColumn("c", F.coalesce("c", F.lit(0)))
    got = convolve.sum_pmf(many, ["c"], kernel="fft", max_support=5_000).withColumn("c", F.coalesce("c", F.lit(0)))
    assert got.count() == want.count() > 100_000
    assert measures.largest_difference(got, want, ["c", "s0", "s1"]).first()["max_abs"] < 1e-12


def test_wide_lattices_hold_what_doubles_do_not(spark):
    """Points that are reached with masses below the range of doubles are rows too, above max_support as well as below it."""
    many = given(spark, [(1, 50 + k % 4, [(0, 1), (1, 499), (2, 500)]) for k in range(120)])  # the least likely point has 10^-360
    want, got = (convolve.sum_pmf(many, ["c"], max_support=n) for n in (4_000_000, 3_000))
    assert got.count() == want.count() > 30_000 and got.where("p = 0").count() > 0
    assert got.agg(F.min("s0"), F.max("s0"), F.min("s1"), F.max("s1")).first() == want.agg(F.min("s0"), F.max("s0"), F.min("s1"), F.max("s1")).first()
    assert measures.largest_difference(got, want, ["s0", "s1"]).first()["max_abs"] < 1e-12


def test_moments_of_wide_lattices(spark):
    """Above max_support moments are summed over all slabs."""
    own, _ = far_cell(spark)
    many = given(spark, [(c, k, [(x, 400), (x + 1, 600)]) for c in (1, None) for k, x, _ in own])
    cells = sketch.finalize(sketch.additive(inject.nested_moments(many), ["c"], sketch.EXACT)).withColumn("c", F.coalesce("c", F.lit(0)))
    got = convolve.line_moments(many, ["c"], max_support=5_000).withColumn("c", F.coalesce("c", F.lit(0)))
    assert got.count() == 2
    assert max(measures.moment_agreement(got, cells, ["c"], sketch.MOMENTS, 1e-3).first()) < 1e-6


def test_wide_lattices_are_binned_by_slabs(spark):
    """A bin that several slabs have points of is one row."""
    own, _ = far_cell(spark)
    many = given(spark, [(c, k, [(x, 400), (x + 1, 600)]) for c in (1, None) for k, x, _ in own])
    want = convolve.binned(convolve.to_lines(convolve.sum_pmf(many, ["c"])), ["c"], 0.01, 1.0)
    assert rows(convolve.binned_lines(many, ["c"], 0.01, 1.0, max_support=5_000), 9) == rows(want, 9)


def test_worlds_equal_convolution_by_slabs(spark):
    """Above max_support every slab is compared, and a difference in one of them shows."""
    many = given(spark, [(c, 600 + k // 3, [(0, 300), (1 + k % 2, 300), (3, 400)]) for c in (1, None) for k in range(45)])
    got = worlds.gaps(many, ["c"], ["tick"], max_support=6_000).collect()
    assert len(got) == 2 and all(r["max_abs"] < 1e-12 and r["variation"] < 1e-9 for r in got)
    ticks = {600 + k: (np.arange(7), np.full(7, 1 / 7)) for k in range(9)}
    blocks = [(np.stack([s, t * s], axis=1), p) for t, (s, p) in ticks.items()]
    found = list(worlds._slab_gaps(convolve.in_slabs(ticks, 2_000), blocks, 2_000))
    assert len(found) > 2 and max(x for x, _ in found) < 1e-12
    blocks[-1] = blocks[-1][0], np.array([1 / 7] * 5 + [0, 2 / 7])
    assert max(x for x, _ in worlds._slab_gaps(convolve.in_slabs(ticks, 2_000), blocks, 2_000)) > 1e-5
