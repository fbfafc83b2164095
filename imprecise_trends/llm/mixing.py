"""Mixing sources to target weights by systematic sampling.

Each source's target is its weight's share of all words, stopped at `max_repeat` times its size; what
that leaves is shared again by weight. Within a source, documents stand in order of size class and
hash; a document's expected copies are target/size; with one random offset per source a document is
emitted once per integer that the running sum of expected copies crosses. Standing in order of size
makes the words taken follow the target closely.

The running sum needs no task that holds a source: ranks come from three levels, (source, size class),
(source, size class, hash bucket) and rows of one bucket; a class of n rows has about sqrt(n) buckets,
so neither a bucket nor the list of buckets grows faster than sqrt(n).

The mix itself is decided on ids, sources, sizes and a digest of each row; whole rows are shuffled once, by
that digest, to meet the decisions. Rows equal in all columns travel as one, with the sum of their copies.

Cases: a null text has size 0 and takes nothing. A null source is a source of its own, last. A source
without words has target 0. The hash is of the id, and of the text where the id is null, which keeps rows without an id apart;
ties are ordered by id, size and text, so only rows equal in all of these may swap places, which leaves the result as a bag
unchanged. An empty table gives an empty result. Columns of
any name pass through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, one_row_each

WORD = "[^\\x20\\x09-\\x0D]+"
MAX_REPEAT = 3
CHUNK = 1_000


def targets(sizes: DataFrame, max_repeat: int = MAX_REPEAT, weight: Column | None = None) -> DataFrame:
    """(source, source_size, target) from (source, source_size): water filling over the sources.

    A source stops at its cap if its cap per weight is at most the level that the words and weights
    not yet stopped give; in order of cap per weight these are a prefix, so one ordered pass finds them.
    The rows are one a source.
    """
    every = Window.partitionBy(F.lit(1))
    place = F.row_number().over(every.orderBy(F.asc_nulls_last("source")))
    cap = F.col("source_size") * max_repeat
    s = sizes.select("source", "source_size", cap.alias("cap"), place.alias("place"))
    s = s.withColumn("weight", weight if weight is not None else (F.col("place") - 1) % 3 + 1)
    s = s.withColumn("words", F.sum("source_size").over(every)).withColumn("weights", F.sum("weight").over(every))
    below = every.orderBy(F.col("cap") / F.col("weight"), "place").rowsBetween(Window.unboundedPreceding, -1)
    s = s.withColumn("cap_below", F.coalesce(F.sum("cap").over(below), F.lit(0))).withColumn("weight_below", F.coalesce(F.sum("weight").over(below), F.lit(0)))
    level = (F.col("words") - F.col("cap_below")) / (F.col("weights") - F.col("weight_below"))
    s = s.withColumn("level", level).withColumn("stopped", F.col("cap") <= F.col("level") * F.col("weight"))
    s = s.withColumn("shared", F.min(F.when(~F.col("stopped"), F.struct(F.col("cap") / F.col("weight"), "place", "level"))).over(every))
    return s.select("source", "source_size", F.when(F.col("stopped"), F.col("cap").cast("double")).otherwise(F.col("weight") * F.col("shared.level")).alias("target"))


def words(text_col: str) -> Column:
    return F.regexp_count(F.coalesce(F.col(text_col), F.lit("")), F.lit(WORD)).cast("long")


def _class(size: Column) -> Column:
    """Grows with the size: its bit length and leading bits."""
    bits = F.length(F.bin(size))
    return bits * 8 + F.expr("shiftright(size, greatest(length(bin(size)) - 3, 0))")


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", seed: str = "mix", max_repeat: int = MAX_REPEAT, weight: Column | None = None, size: Column | None = None, digest: Column | None = None) -> DataFrame:
    """(row, size, source_size, target, copies): each row of docs as a struct, with its copies in the mix.

    size and digest: of the text, where they are known already.
    """
    size = size if size is not None else words(text_col)
    digest = digest if digest is not None else F.md5(F.coalesce(F.col(text_col), F.lit("")))
    rows = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), F.col(id_col).alias("id"), F.col(source_col).alias("source"), size.alias("size"), digest.alias("digest"))
    rows = rows.withColumn("class", _class(F.col("size"))).withColumn("hash", F.md5(F.concat(F.lit(seed), F.coalesce(F.col("id").cast("string"), F.concat(F.lit("?"), "digest")))))
    classes = cut(rows.groupBy("source", "class").agg(F.count("*").alias("n"), F.sum("size").alias("words")))
    before = Window.partitionBy("source").orderBy("class").rowsBetween(Window.unboundedPreceding, -1)
    to = targets(classes.groupBy("source").agg(F.sum("words").alias("source_size")), max_repeat, weight)
    classes = (classes.withColumn("classes_before", F.coalesce(F.sum("n").over(before), F.lit(0)))
               .join(to.withColumnRenamed("source", "s"), F.col("source").eqNullSafe(F.col("s"))).drop("s")
               .withColumn("buckets", F.ceil(F.sqrt("n")).cast("long")).withColumnRenamed("class", "c").withColumnRenamed("source", "s"))
    unit = lambda hash_: F.conv(F.substring(hash_, 1, 8), 16, 10).cast("long") / F.lit(4294967296.0)
    classes = cut(classes)
    keyed = (rows.join(classes, F.col("source").eqNullSafe(F.col("s")) & (F.col("class") == F.col("c"))).drop("s", "c")
             .withColumn("bucket", F.floor(unit(F.col("hash")) * F.col("buckets"))))
    narrow = rows.select("source", "class", "hash").join(classes.select("s", "c", "buckets"), F.col("source").eqNullSafe(F.col("s")) & (F.col("class") == F.col("c"))).withColumn("bucket", F.floor(unit(F.col("hash")) * F.col("buckets")))
    buckets = cut(narrow.groupBy("source", "class", "bucket").agg(F.count("*").alias("in_bucket")))  # each plan stays small in the driver
    ahead = Window.partitionBy("source", "class").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    buckets = buckets.select(F.col("source").alias("s"), F.col("class").alias("c"), F.col("bucket").alias("b"), F.coalesce(F.sum("in_bucket").over(ahead), F.lit(0)).alias("buckets_before"))
    local = F.row_number().over(Window.partitionBy("source", "class", "bucket").orderBy("hash", F.asc_nulls_last("id"), "size", "digest"))
    placed = keyed.withColumn("local", local).join(buckets, F.col("source").eqNullSafe(F.col("s")) & (F.col("class") == F.col("c")) & (F.col("bucket") == F.col("b")))
    rank = F.col("classes_before") + F.col("buckets_before") + F.col("local")
    each = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    offset = unit(F.md5(F.concat(F.lit(seed + ":"), F.coalesce(F.col("source"), F.lit("")))))
    copies = F.floor(rank * each + offset) - F.floor((rank - 1) * each + offset)
    return placed.select("row", "size", "source_size", "target", F.least(copies, F.lit(max_repeat)).cast("int").alias("copies"))


def mixed(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", size: Column | None = None, **options) -> DataFrame:
    """The mix itself: each row of docs as often as it is taken, with its columns."""
    columns = [F.col(f"`{c}`") for c in docs.columns]
    key = F.md5(F.concat_ws("|", *(F.coalesce(F.md5(c.cast("string")), F.lit("-")) for c in columns))).alias("key")
    narrow = cut(docs.select(F.col(id_col).alias("id"), F.col(source_col).alias("source"), (size if size is not None else words(text_col)).alias("size"), key))
    decided = mix(narrow, "id", source_col="source", size=F.col("size"), digest=F.col("key"), **options).select("row.key", "copies")
    total = decided.groupBy("key").agg(F.sum("copies").alias("total")).where("total > 0")
    # copies in chunks, so that no row's list of copies is long
    chunk = F.explode(F.sequence(F.lit(0).cast("long"), F.col("total") - 1, F.lit(CHUNK).cast("long")))
    counts = cut(total.select("key", "total", chunk.alias("past")).select("key", F.least(F.col("total") - F.col("past"), F.lit(CHUNK)).alias("copies")))
    once = one_row_each(docs.select(F.struct(*columns).alias("row"), key), "key")
    return once.join(counts, "key").select("row", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies")))).select("row.*")


QUERY = "op2_systematic_source_mixing"
ORACLE = r"""
with rows as (
  select doc_id, source, md5(coalesce(text, '')) as digest, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::bigint as size from documents),
placed as (
  select *, length(bin(size)) * 8 + (size >> greatest(length(bin(size)) - 3, 0)) as class, md5('mix' || coalesce(doc_id::varchar, '?' || digest)) as hash from rows),
ranked as (
  select *, row_number() over (partition by source order by class, hash, doc_id nulls last, size, digest) as rank from placed),
sources as (
  select source, sum(size)::bigint as source_size, 3 * sum(size)::bigint as cap, row_number() over (order by source nulls last) as place from rows group by source),
weighed as (select *, (place - 1) % 3 + 1 as weight from sources),
below as (
  select *, coalesce(sum(cap) over w, 0)::bigint as cap_below, coalesce(sum(weight) over w, 0)::bigint as weight_below,
         (sum(source_size) over ())::bigint as words, (sum(weight) over ())::bigint as weights
  from weighed window w as (order by cap::double / weight, place rows between unbounded preceding and 1 preceding)),
levels as (select *, (words - cap_below)::double / (weights - weight_below) as level from below),
stops as (select *, cap <= level * weight as stopped from levels),
shared as (select arg_min(level, (cap::double / weight, place)) as level from stops where not stopped),
targets as (select source, source_size, case when stopped then cap::double else weight * (select level from shared) end as target from stops),
each as (select *, case when source_size > 0 then target / source_size else 0.0 end as r,
         ('0x' || substr(md5('mix:' || coalesce(source, '')), 1, 8))::bigint / 4294967296.0::double as u from targets)
select doc_id, size, source_size, target,
       least(floor(rank * r + u) - floor((rank - 1) * r + u), 3)::bigint * size as taken
from ranked join each on ranked.source is not distinct from each.source
"""


def query(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    sized = cut(docs.select("doc_id", "source", words("text").alias("size"), F.md5(F.coalesce("text", F.lit(""))).alias("digest")))
    return mix(sized, size=F.col("size"), digest=F.col("digest")).select("row.doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).cast("long").alias("taken"))
