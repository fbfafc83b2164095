"""The worked examples: literal inputs, and the same jobs on the events."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import inject
from ..functions.arith import rounded
from ..operators import convolve, cube, fold
from ..sources import tables
from . import sql

# Four objects of the example cube, one row per alternative.
OBJECTS = """VALUES ('o1', 1L, 'US', 'Level I', array(named_struct('m', 2L, 'w', 600), named_struct('m', 1L, 'w', 400))),
 ('o2', 2L, 'US', 'Level I', array(named_struct('m', 3L, 'w', 500), named_struct('m', 7L, 'w', 500))),
 ('o3', 1L, 'UK', 'Level I', array(named_struct('m', 2L, 'w', 500), named_struct('m', 3L, 'w', 500))),
 ('o4', 2L, 'UK', 'Level I', array(named_struct('m', 4L, 'w', 1000))) AS t(obj, tick, location, type, inst)"""
# The lines of each cuboid's cells.
US = "(1, 1, 0.3), (5, -3, 0.3), (2, -1, 0.2), (6, -5, 0.2)"
UK = "(2, 0, 0.5), (1, 2, 0.5)"
ALL = "(2, 3, 0.15), (3, 1, 0.25), (4, -1, 0.10), (6, -1, 0.15), (7, -3, 0.25), (8, -5, 0.10)"
CELLS = {("location/type", "US", "Level I"): US, ("location/type", "UK", "Level I"): UK, ("location", "US", None): US, ("location", "UK", None): UK, ("type", None, "Level I"): ALL, ("all", None, None): ALL}
_TEXT = lambda x: "null" if x is None else f"'{x}'"
FIG1_SQL = " union all ".join(f"select '{cuboid}' as cuboid, {_TEXT(place)} as location, {_TEXT(kind)} as type, eta::double as eta, theta::double as theta, p::double as p from (values {rows}) as t(eta, theta, p)" for (cuboid, place, kind), rows in CELLS.items()) + " union all select 'type', null, 'Level II', null, null, null"


def objects(spark: SparkSession) -> DataFrame:
    return spark.sql(f"SELECT * FROM {OBJECTS}")


def _shown(lines: DataFrame, *keys: str) -> DataFrame:
    return lines.select(*keys, rounded(F.col("eta")).alias("eta"), rounded(F.col("theta")).alias("theta"), rounded(F.col("p")).alias("p"))


# The cube of the events: five levels of k, of which no event has the last.
LEVELS = [f"Level {k}" for k in range(5)]
_OBJECT = ["location", "type", "tick"]


def readings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One object for each event type, level of k and ten days: what its events read within the level, in tens, are its alternatives, and their shares of 1000 the weights."""
    events = tables.event_objects(spark, sf_dir)
    level = F.concat(F.lit("Level "), F.floor(F.col("k") / 25).cast("string"))
    at = events.select(F.col("event_type").alias("location"), level.alias("type"), (F.floor((F.col("tick") - 1) / 240) + 1).alias("tick"), F.floor(F.col("k") % 25 / 10).alias("m"))
    counted = at.groupBy(*_OBJECT, "m").agg(F.count("*").alias("n"))
    own = Window.partitionBy(*_OBJECT)
    counted = counted.withColumn("upto", F.sum("n").over(own.orderBy("m"))).withColumn("every", F.sum("n").over(own))
    weighed = counted.select(*_OBJECT, "m", F.expr("1000 * upto div every - 1000 * (upto - n) div every").alias("w"))
    return weighed.groupBy(*_OBJECT).agg(F.array_sort(F.collect_list(F.struct("m", "w"))).alias("inst"))


_CUBOIDS = {"location/type": "location, type", "location": "location, null", "type": "null, type", "all": "null, null"}
CUBE_SQL = f"""with recursive src as ({sql.EVENTS}),
 counted as (select event_type as location, 'Level ' || (k // 25) as type, (tick - 1) // 240 + 1 as tick, (k % 25) // 10 as m, count(*) as n from src group by all),
 shared as (select *, sum(n) over (partition by location, type, tick order by m)::bigint as upto, sum(n) over (partition by location, type, tick)::bigint as every from counted),
 alts as (select *, ((1000 * upto) // every - (1000 * (upto - n)) // every) / 1e3 as w, dense_rank() over (order by location, type, tick) as oid from shared),
 placed(cuboid, location, type, oid, tick, m, w) as ({" union all ".join(f"select '{c}', {keys}, oid, tick, m, w from alts" for c, keys in _CUBOIDS.items())}),
 ranked as (select *, dense_rank() over (order by cuboid, location, type) as cid, dense_rank() over (partition by cuboid, location, type order by oid) as r from placed),
 cells as (select cid, cuboid, location, type, min(tick) as lo, max(tick) as hi, max(r) as n from ranked group by all),
 walk(cid, r, s0, s1, p) as (
  select cid, 0::bigint, 0::bigint, 0::bigint, 1e0::double from cells
  union all
  select w.cid, w.r + 1, (w.s0 + a.m)::bigint, (w.s1 + a.tick * a.m)::bigint, sum(w.p * a.w)::double from walk w join ranked a on a.cid = w.cid and a.r = w.r + 1 group by 1, 2, 3, 4),
 sloped as (select *, hi - lo + 1 as t, case when hi > lo then 6e0 * (2 * (s1 - (lo - 1) * s0) - (hi - lo + 2) * s0) / ((hi - lo + 1) ** 3 - (hi - lo + 1)) end as eta from walk join cells using (cid) where r = n),
 lines as (select cuboid, location, type, eta, s0::double / t - coalesce(eta, 0e0) * (t + 1) / 2e0 as theta, p from sloped)
 select cuboid, location, type, {sql.r("eta")} as eta, {sql.r("theta")} as theta, {sql.r("p")} as p from lines
 union all select 'type', null, level, null, null, null from (select unnest({LEVELS}) as level) where level not in (select type from alts)"""


def fig1(given: DataFrame, levels: list[str]) -> DataFrame:
    """Lines of every cell of the cube; a type that no object has is an empty cell with a null line."""
    fine = convolve.sum_arrays(given, ["location", "type"])
    out = None
    for cuboid in (["location", "type"], ["location"], ["type"], []):
        cells = convolve.multiplied(fine, cuboid, [c for c in ("location", "type") if c not in cuboid])
        cells = convolve.to_lines(cells.select(*cuboid, "t_lo", "t_hi", F.inline(F.arrays_zip("s0", "s1", "p"))))
        if cuboid == ["type"]:
            cells = cube.dense(cells, cuboid, domains={"type": levels})
        keys = [(F.col(c) if c in cuboid else F.lit(None).cast("string")).alias(c) for c in ("location", "type")]
        cells = _shown(cells.select(F.lit("/".join(cuboid) or "all").alias("cuboid"), *keys, "eta", "theta", "p"), "cuboid", "location", "type")
        out = cells if out is None else out.unionByName(cells)
    return out


# Cases of two objects: the ticks of the first and of the second, if any.
SEEDS = {"one object": (1, None), "one tick": (1, 1), "gap of three": (1, 5), "before the window": (3, 1), "next tick": (1, 2), "certain": (1, 2), "equal measures": (1, 2)}
_AT = [f"[{', '.join(str(given[o] or 'null') for given in SEEDS.values())}]" for o in (0, 1)]
SEED_SQL = f"""with {sql.alternatives(sql.EVENTS, 2, 500)},
 named as (select event_id, (event_id % 13 + 1) // 2 as c, event_id // 13 as cell, case when (event_id % 13 + 1) // 2 >= 5 then first_value(m) over (partition by oid order by i) else m end as m,
  case when (event_id % 13 + 1) // 2 = 5 then 1000 else pw end as w, i from alts),
 ranked as (select *, dense_rank() over (partition by c, cell order by event_id) - 1 as o from named where c <> 5 or i = 1),
 a as (select *, case when o = 0 then ({_AT[0]})[c + 1] else ({_AT[1]})[c + 1] end as tick from ranked),
 span as (select c, cell, min(tick) as lo, max(tick) as hi from a group by c, cell),
 worlds as (select x.c, x.cell, x.tick as t1, x.m as m1, y.tick as t2, coalesce(y.m, 0) as m2, x.w / 1e3 * coalesce(y.w, 1000) / 1e3 as p from a x left join a y on x.c = y.c and x.cell = y.cell and y.o = 1 where x.o = 0),
 totals as (select row_number() over () as w, * from worlds), ticks as (select w, c, cell, p, k - lo + 1 as k, case when t1 = k then m1 else 0 end + case when t2 = k then m2 else 0 end as y from totals join span using (c, cell), unnest(range(1, 10)) as u(k) where k between lo and hi),
 fits as (select w, c, cell, any_value(p) as p, count(*) as t, regr_slope(y, k) as eta, regr_intercept(y, k) as theta, max(y) as most from ticks group by w, c, cell)
 select ({list(SEEDS)})[c + 1] as case, cell, {sql.r("case when t = 1 then 0e0 else eta end")} as eta, {sql.r("case when t = 1 then most else theta end")} as theta, {sql.r("sum(p)")} as p from fits group by 1, 2, 3, 4"""


def seed_cases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """First objects, empty ticks on either side, one tick only, certain objects and equal measures, by the update operations.

    Of thirteen events in a row the first is a case of its own and the others are pairs, one a case; an event without the other of its pair is a first object.
    """
    key, names = ["case", "cell"], list(SEEDS)
    events = inject.with_alternatives(tables.event_objects(spark, sf_dir), 2, 500)
    case = F.get(F.array(*(F.lit(n) for n in names)), F.expr("int((event_id % 13 + 1) div 2)"))
    first = F.get("inst", F.lit(0))["m"]
    one = F.array(F.struct(first.alias("m"), F.lit(1000).cast("long").alias("w")))
    same = F.transform("inst", lambda x: F.struct(first.alias("m"), x["w"].cast("long").alias("w")))
    inst = F.when(F.col("case") == "certain", one).when(F.col("case") == "equal measures", same).otherwise(F.transform("inst", lambda x: F.struct(x["m"].alias("m"), x["w"].cast("long").alias("w"))))
    given = events.withColumn("case", case).select("case", F.expr("event_id div 13").alias("cell"), "event_id", inst.alias("inst"))
    cells = given.groupBy(*key).agg(F.array_sort(F.collect_list(F.struct("event_id", "inst"))).alias("own"))
    pmf = lambda own, o: fold.measure_pmf(own.select(*key, F.get("own", F.lit(o))["inst"].alias("inst")), key)
    out = fold.seed(pmf(cells.where("size(own) = 1"), 0), key)
    for at in dict.fromkeys(x for x in SEEDS.values() if x[1]):
        pairs = cells.where((F.size("own") == 2) & F.col("case").isin([n for n in names if SEEDS[n] == at]))
        found, arriving, gap = fold.seed(pmf(pairs, 0), key), pmf(pairs, 1), at[1] - at[0]
        if gap > 0:
            found = fold.extend(fold.skip(found, key, 1, gap - 1), arriving, key, F.lit(gap))
        else:
            found = fold.prepend(found, key, 1, -gap) if gap else found
            found = fold.absorb(found, arriving, key, F.lit(1 - gap), F.lit(1))
        out = out.unionByName(found)
    return _shown(out, *key)


def _line(spark: SparkSession, eta: float, theta: float) -> DataFrame:
    return spark.sql(f"SELECT 1 AS cell, {eta}D AS eta, {theta}D AS theta, 1D AS p")


def _pmf(spark: SparkSession, first: int, second: int) -> DataFrame:
    return spark.sql(f"SELECT 1 AS cell, m, 0.5D AS p FROM VALUES ({first}L), ({second}L) AS t(m)")


def fig4(spark: SparkSession) -> DataFrame:
    return _shown(fold.absorb(_line(spark, 5, -5), _pmf(spark, 7, 8), ["cell"], F.lit(3), F.lit(2)))


def fig5(spark: SparkSession) -> DataFrame:
    return _shown(fold.extend(_line(spark, 6, -4), _pmf(spark, 6, 13), ["cell"], F.lit(2)))


def gather(spark: SparkSession) -> DataFrame:
    """The inverse view: the measure that explains each new line."""
    new = fold.absorb(_line(spark, 5, -5), _pmf(spark, 7, 8), ["cell"], F.lit(3), F.lit(2))
    got = fold.explaining_measure((F.lit(5.0), F.lit(-5.0)), (F.col("eta"), F.col("theta")), F.lit(3), F.lit(2))
    return new.select(F.round(got).cast("int").alias("m"), got.isNotNull().alias("explained"))
