"""Timings of the experiment workloads: one JSON line. BENCH_SF_DIR and BENCH_CPUS choose the tables and cores.

Each run stands alone: one that fails is reported under `failed` and the others go on; what does not start within
BENCH_SECONDS is listed under `skipped`. Runs of under ten seconds are repeated and their median counts.
Convolutions with rounding after each object take sales in units of 10,000 and events in units of 10, which gives
distributions of some thousand points; objects of a sweep over N are those of least hash, so that they spread over the whole time.
A sweep starts from objects with their alternatives in memory, as each method does; `_all`, paths and streams read files and inject too.
"""

from __future__ import annotations

import json
import os
import shutil
import statistics
import sys
import tempfile
import time
import traceback

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from imprecise_trends import measures
from imprecise_trends.functions import inject
from imprecise_trends.operators import convolve, cube, exceptions, sketch, worlds
from imprecise_trends.sources import tables
from imprecise_trends.streaming import stream

COARSE = {"sales": 1_000_000, "events": 1_000}
SWEEP = (10, 100, 1_000, 5_000, 10_000)
LONG = (5_000, 10_000)  # convolutions that are left to the end
GRID = (10, 30, 50, 70, 90)


class Bench:
    def __init__(self):
        self.sf_dir, cpus = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1"), os.environ.get("BENCH_CPUS", "8")
        self.spark = (SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
                      .config("spark.sql.session.timeZone", "UTC").getOrCreate())
        self.spark.sparkContext.setLogLevel("ERROR")
        self.ends = time.time() + float(os.environ.get("BENCH_SECONDS", "720"))
        self.took, self.more, self.failed, self.skipped = {}, {}, {}, []
        self.folder = tempfile.mkdtemp(prefix="bench-")

    def guarded(self, name, run):
        """The result of run(), or None where it failed or came too late."""
        if time.time() > self.ends:
            self.skipped.append(name)
            return None
        try:
            return run()
        except Exception as e:  # one run must not take the others with it
            self.failed[name] = f"{type(e).__name__}: {str(e)[:200]}"
            traceback.print_exc(limit=3, file=sys.stderr)
            return None

    def timed(self, name, make, repeat=True):
        def run():
            first = measures.timed(make)
            return first if first > 15 or not repeat else statistics.median(measures.timed(make) for _ in range(2))

        took = self.guarded(name, run)
        if took is not None:
            self.took[name] = round(took, 3)
            print(name, round(took, 3), file=sys.stderr, flush=True)

    def note(self, name, run):
        got = self.guarded(name, run)
        if got is not None:
            self.more[name] = got
            print(name, got, file=sys.stderr, flush=True)

    def held(self, df):
        """Rows kept in memory, so that a sweep times the method and not the scan."""
        df = df.cache()
        df.count()
        return df

    # --- aggregation by number of objects, number of alternatives, and space
    def samples(self, kind, objects):
        """Objects of a sweep with 10 alternatives, and 5,000 of them with 5 and 15."""
        def made(n, m):
            rows = objects.orderBy(F.xxhash64("seed"), "seed").limit(n)
            rows = self.spark.createDataFrame(rows.collect(), rows.schema).repartition(1 + n // 2_500)
            return self.held(inject.with_alternatives(rows, m, COARSE[kind]).select("seed", "tick", "inst"))

        return {(n, m): self.guarded(f"sample_{kind}_{n}_{m}", lambda n=n, m=m: made(n, m)) for n, m in [*((n, 10) for n in SWEEP), (5_000, 5), (5_000, 15), (1_000, 5), (1_000, 15)]}

    def stepped(self, objects):
        return convolve.per_step(objects, [], ["tick", "seed"])

    def sketched(self, objects):
        return sketch.finalize(sketch.additive(inject.nested_moments(objects), []))

    def aggregation(self, kind, objects, some):
        few = objects.orderBy(F.xxhash64("seed"), "seed").limit(5)
        self.timed(f"agg_{kind}_worlds_5", lambda: worlds.distribution(worlds.enumerate_worlds(inject.with_alternatives(few, 10, COARSE[kind]), [], ["seed"]), []))
        for n in SWEEP:
            self.timed(f"agg_{kind}_sketch_{n}", lambda n=n: self.sketched(some[n, 10]))
        self.timed(f"agg_{kind}_sketch_all", lambda: sketch.finalize(sketch.additive(inject.with_moments(objects), [])))
        for n in SWEEP:
            if n not in LONG:
                self.timed(f"agg_{kind}_convolution_{n}", lambda n=n: self.stepped(some[n, 10]))
        for m in (5, 15):
            self.timed(f"agg_{kind}_sketch_5000_m{m}", lambda m=m: self.sketched(some[5_000, m]))
            self.timed(f"agg_{kind}_convolution_1000_m{m}", lambda m=m: self.stepped(some[1_000, m]))
        self.timed(f"agg_{kind}_bracket_10000", lambda: convolve.slope_bracket(some[10_000, 10], [], F.lit(0.0), 1 << 14))
        for n in (100, 1_000):
            self.note(f"space_kb_{kind}_convolution_{n}", lambda n=n: round(measures.space(self.stepped(some[n, 10]), "pmf").first()["bytes"] / 1e3, 2))
        self.note(f"space_kb_{kind}_sketch_5000", lambda: measures.space(sketch.additive(inject.nested_moments(some[5_000, 10]), [])).first()["bytes"] / 1e3)

    def long(self, kind, some):
        """The space of 5,000 objects is that of the run whose time counts, so that it runs once."""
        def run(n):
            began = time.perf_counter()
            points = measures.space(self.stepped(some[n, 10]), "pmf").first()["bytes"]
            self.took[f"agg_{kind}_convolution_{n}"] = round(time.perf_counter() - began, 3)
            return round(points / 1e3, 2)

        for n in LONG:
            self.note(f"space_kb_{kind}_convolution_{n}", lambda n=n: run(n))

    # --- exception queries by thresholds, with and without pruning, and by phase
    def queries(self, kind, objects, by):
        path = f"{self.folder}/cube_{kind}"
        cells = sketch.finalize(sketch.additive(inject.with_moments(objects, 10, COARSE[kind]), by), 6)
        if self.guarded(f"cube_{kind}", lambda: cells.write.parquet(path) or True) is None:
            return
        stored = lambda: self.spark.read.parquet(path)
        given = self.held(inject.with_alternatives(objects, 10, COARSE[kind]).select(*by, "tick", "inst"))
        quantile = {q: stored().agg(F.percentile("e_eta", q / 100)).first()[0] for q in (5, 25, 50, 75, 95)}
        asked = lambda tau_p, q, prune=True: exceptions.query(stored(), given, by, quantile[q], tau_p / 100, prune, "bracket", 1 << 12)
        for q in (50, 75, 95):
            for p in GRID:
                self.timed(f"peq_{kind}_taup{p}_q{q}", lambda p=p, q=q: asked(p, q))
        for q in (5, 25):
            self.timed(f"peq_{kind}_taup50_q{q}", lambda q=q: asked(50, q))
        for q in (50, 95):
            self.timed(f"peq_{kind}_taup50_q{q}_unpruned", lambda q=q: asked(50, q, False), repeat=False)
        self.timed(f"phase_{kind}_retrieve", stored)
        self.timed(f"phase_{kind}_prune", lambda: exceptions.bounded(stored(), quantile[50], 0.5))
        judged = lambda: exceptions.bounded(stored(), quantile[50], 0.5).where("verdict = 'undecided'").select(*by)
        self.timed(f"phase_{kind}_refine", lambda: convolve.slope_bracket(given.join(judged(), by, "left_semi"), by, F.lit(quantile[50]), 1 << 12, tau_p=0.5))
        for q in quantile:
            self.note(f"decided_{kind}_q{q}", lambda q=q: round(measures.decided_share(exceptions.bounded(stored(), quantile[q], 0.5)).first()["decided"], 4))

    # --- streams: objects per second over a path
    def streamed(self, name, frame, mode):
        """Input rows per second of the batches' own time, from the query's progress."""
        q = (frame.writeStream.outputMode(mode).format("noop").option("checkpointLocation", f"{self.folder}/cp_{name}").trigger(availableNow=True).start())
        q.awaitTermination()
        done = [p for p in q.recentProgress if p["numInputRows"]]
        return round(sum(p["numInputRows"] for p in done) / (sum(p["durationMs"]["triggerExecution"] for p in done) / 1e3), 1)

    def streams(self, kind, objects, path, finer):
        every = list(dict.fromkeys([*path[-1], *(c for p in finer for c in p)]))
        large, small = f"{self.folder}/stream_{kind}", f"{self.folder}/few_{kind}"
        objects = objects.select("seed", "cents", "tick", *every)
        objects.repartition(4).write.parquet(large)
        objects.orderBy(F.xxhash64("seed"), "seed").limit(2_000).repartitionByRange(4, "tick").write.parquet(small)
        schema = self.spark.read.parquet(large).schema
        read = lambda where, files: stream.read(self.spark, where, schema, files)
        for n in range(1, len(path) + 1):
            self.note(f"tps_{kind}_sketch_path{n}", lambda n=n: self.streamed(f"{kind}{n}", stream.path(inject.with_moments(read(large, 1)), path[:n]), "update"))
            self.note(f"cells_{kind}_path{n}", lambda n=n: cube.on_path(objects, path[:n]).groupBy("cuboid", *path[n - 1]).count().count())
            self.note(f"tps_{kind}_convolution_path{n}", lambda n=n: self.streamed(f"pmf{kind}{n}", stream.path_pmfs(inject.with_alternatives(read(small, 1), 10, COARSE[kind]).drop("cents"), path[:n], "per_step"), "update"))
        for deepest in finer:
            self.note(f"tps_{kind}_sketch_by_{deepest[-1]}", lambda d=deepest: self.streamed(f"{kind}{d[-1]}", stream.path(inject.with_moments(read(large, 1)), [[], d]), "update"))
            self.note(f"cells_{kind}_by_{deepest[-1]}", lambda d=deepest: objects.groupBy(*d).count().count() + 1)

    def run(self):
        sales, events = tables.sales_objects(self.spark, self.sf_dir), tables.event_objects(self.spark, self.sf_dir)
        items = tables.item_objects(self.spark, self.sf_dir)
        day = events.withColumn("tick", F.floor((F.col("tick") - 1) / 24) + 1)
        month = sales.withColumn("tick", F.floor((F.col("tick") - 1) / 30) + 1)
        path = lambda objects, steps: sketch.finalize(cube.path_sketches(inject.with_moments(objects), steps))
        self.timed("path_sales_full", lambda: path(sales, tables.SALES_PATH))
        self.timed("path_events_full", lambda: path(events, tables.EVENT_PATH))
        self.note("rows_per_s_sales_path5", lambda: round(sales.count() / self.took["path_sales_full"]))
        self.note("rows_per_s_events_path4", lambda: round(events.count() / self.took["path_events_full"]))
        items, hours = items.select("seed", "cents", "tick"), events.select("seed", "cents", "tick")
        few = {"sales": self.samples("sales", items), "events": self.samples("events", hours)}
        self.aggregation("sales", items, few["sales"])
        self.queries("events", day, ["event_type", "k_bin"])
        self.streams("events", events, tables.EVENT_PATH, [["event_type"], ["event_type", "k_bin"], ["event_type", "k_bin", "user_bin"]])
        self.aggregation("events", hours, few["events"])
        for kind in ("sales", "events"):
            self.long(kind, few[kind])
        self.queries("sales", month, ["r_name", "p_type", "c_mktsegment"])
        self.streams("sales", sales, tables.SALES_PATH, [["r_name", "p_type"], ["r_name", "p_brand"], ["r_name", "p_type", "p_brand", "s_nation"]])


def main() -> None:
    bench = Bench()
    try:
        bench.run()
    except Exception as e:  # what was measured until then still counts
        bench.failed["run"] = f"{type(e).__name__}: {str(e)[:200]}"
        traceback.print_exc(limit=3, file=sys.stderr)
    finally:
        shutil.rmtree(bench.folder, ignore_errors=True)
    print(json.dumps({"metric": "total", "value": round(sum(bench.took.values()), 3), "unit": "sec", "queries": bench.took, "sf": os.path.basename(bench.sf_dir), "measured": bench.more, "failed": bench.failed, "skipped": bench.skipped}))


if __name__ == "__main__":
    main()
