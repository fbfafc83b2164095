"""MinHash near-dedup for weighted shingles.

Shingles are five words (runs of letters and digits, lower-cased); a shingle that stands c times weighs
1 + ln c. A document is sketched by exponential arrivals: each shingle sends points of a Poisson process
at the rate of its weight, each to a random register, and a register keeps the shingle of its earliest
point. Registers of two documents agree with their probability Jaccard similarity. Arrivals are made
in rounds, and a shingle stops once its next point is later than every register (early termination).

Banding (21 bands of 6 registers) finds candidates: a pair at 0.8 is missed with probability under 0.002.
Exact copies are first reduced to one representative. Candidates are verified by the exact probability
Jaccard similarity on their whole shingle sets, in two passes that never list the pairs of a bucket:

  1. every member of a bucket against the bucket's least member; what is linked forms components. Tasks stream
     through members sorted by that least one, and hold its set and a batch of theirs;
  2. buckets that still hold several components: members outside the bucket's largest component against
     all its members of other components, in blocks of bounded size, inside the tasks that hold the
     sets. Only links that join two components leave a task.

Pairs that are in one component already are not compared again, as it would change no class.

Cases: null texts are empty; texts without a word link with their exact copies only; texts of under
five words are one shingle. Null and repeated ids keep a row each; class_id is the least id of the class (null if all are). Long texts
are read whole. An empty table gives an empty result; other columns pass through `deduplicate`.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import FEW_EDGES, HEAVY, Scratch, components, cut, gathered, heavy_keys, join_skewed, one_row_each
from .texts import GOLDEN, MIX_A, MIX_B, mixed, words_of

WORDS, SIMILARITY = 5, 0.8
BANDS, ROWS = 21, 6
BLOCK, BLOCK_SHINGLES = 256, 1_000_000
NEARING = 4
TASKS = 20_000
ROWS_AT_ONCE = 256


def shingles(found: np.ndarray, words: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """Sorted hashes of the distinct shingles of a text, from the hashes of its words, and their counts."""
    if not len(found):
        return np.empty(0, dtype=np.uint64), np.empty(0, dtype=np.int64)
    h = found if len(found) >= words else np.concatenate([found, np.zeros(words - len(found), dtype=np.uint64)])
    n = len(h) - words + 1
    total = np.zeros(n, dtype=np.uint64)
    for k in range(words):
        total = mixed(total * MIX_B + h[k : k + n] + GOLDEN)
    return np.unique(total, return_counts=True)


def sketch(h: np.ndarray, weight: np.ndarray, registers: int = BANDS * ROWS) -> np.ndarray:
    """The shingle that holds each register."""
    first, holder = np.full(registers, np.inf), np.zeros(registers, dtype=np.uint64)
    clock, rounds, on, w, late = np.zeros(len(h)), 0, h, weight, np.inf
    while len(on):
        each = max(1, 1024 // len(on))  # points made at once
        step = np.arange(rounds + 1, rounds + each + 1, dtype=np.uint64)
        rounds += each
        r = mixed(on[:, None] + step[None, :] * GOLDEN)
        gap = -np.log1p(-((r >> np.uint64(11)).astype(np.float64) * 2.0**-53)) / w[:, None]
        t = clock[:, None] + (np.cumsum(gap, axis=1) if each > 1 else gap)
        clock = t[:, -1]
        at, of = np.nonzero(t < late)
        times = t[at, of]
        slot = (mixed(r[at, of] ^ MIX_A) % np.uint64(registers)).astype(np.int64)
        order = np.argsort(-times, kind="stable")  # of writes to one slot the last, earliest point stays
        slot, times, of_shingle = slot[order], times[order], on[at[order]]
        new_time, new_holder = np.full(registers, np.inf), np.zeros(registers, dtype=np.uint64)
        new_time[slot], new_holder[slot] = times, of_shingle
        better = new_time < first
        first[better], holder[better] = new_time[better], new_holder[better]
        late = first.max()
        go = clock < late
        on, w, clock = on[go], w[go], clock[go]
    return holder


def bands(holder: np.ndarray) -> np.ndarray:
    """One hash for each band of registers."""
    parts = holder.reshape(BANDS, ROWS)
    total = np.arange(1, BANDS + 1, dtype=np.uint64) * GOLDEN
    for k in range(ROWS):
        total = mixed(total * MIX_A + parts[:, k])
    return total.view(np.int64)


def weights(counts: np.ndarray) -> np.ndarray:
    return 1.0 + np.log(counts)


def probability_jaccard(ha: np.ndarray, ca: np.ndarray, hb: np.ndarray, cb: np.ndarray) -> float:
    """Exact probability Jaccard similarity of two weighted sets (sorted hashes, counts)."""
    if not len(ha) or not len(hb):
        return 0.0
    at = np.minimum(np.searchsorted(hb, ha), len(hb) - 1)
    shared = hb[at] == ha
    k = int(shared.sum())
    if ca.max() == 1 and cb.max() == 1:
        return k / (len(ha) + len(hb) - k)
    alone = np.ones(len(hb), dtype=bool)
    alone[at[shared]] = False
    x = np.concatenate([ca[shared], ca[~shared], np.zeros(int(alone.sum()), dtype=np.int64)])
    y = np.concatenate([cb[at[shared]], np.zeros(len(ha) - k, dtype=np.int64), cb[alone]])
    kinds, n = np.unique(np.stack([x, y]), axis=1, return_counts=True)  # few: pairs of counts
    wx, wy = (np.where(z > 0, weights(np.maximum(z, 1)), 0.0) for z in kinds)
    both = (wx > 0) & (wy > 0)
    per = np.maximum(wx[None, :] / wx[both][:, None], wy[None, :] / wy[both][:, None]) @ n
    return float((n[both] / per).sum())


def _slices(batches):
    for batch in batches:
        for at in range(0, batch.num_rows, ROWS_AT_ONCE):
            yield batch.slice(at, ROWS_AT_ONCE)


def _sketched(batches):
    import pyarrow as pa

    for batch in _slices(batches):
        sets = [shingles(found) for found in words_of(batch.column("text").to_pylist())]
        made = [bands(sketch(h, weights(c))) if len(h) else None for h, c in sets]
        yield pa.RecordBatch.from_arrays([batch.column("md5"), pa.array([len(h) for h, _ in sets], type=pa.int64()), pa.array(made, type=pa.list_(pa.int64()))], names=["md5", "n", "bands"])


def _sets(batches):
    import pyarrow as pa

    for batch in _slices(batches):
        sets = [shingles(found) for found in words_of(batch.column("text").to_pylist())]
        yield pa.RecordBatch.from_arrays([batch.column("nid"), pa.array([h.tobytes() for h, _ in sets], type=pa.binary()), pa.array([c.astype(np.uint32).tobytes() for _, c in sets], type=pa.binary())], names=["nid", "h", "c"])


def _unpacked(h: bytes, c: bytes) -> tuple[np.ndarray, np.ndarray]:
    return np.frombuffer(h, dtype=np.uint64), np.frombuffer(c, dtype=np.uint32).astype(np.int64)


def _with_pivot(batches):
    """Links of members with their pivots; rows come by pivot and part, the pivot itself first."""
    import pyarrow as pa

    own, of = None, None
    for batch in batches:
        out = []
        for pivot, nid, h, c in zip(batch.column("pivot").to_pylist(), batch.column("nid").to_pylist(), batch.column("h"), batch.column("c"), strict=True):
            one = _unpacked(h.as_buffer(), c.as_buffer())
            if nid == pivot:
                own, of = (one[0].copy(), one[1]), pivot
            elif of == pivot and probability_jaccard(*one, *own) >= SIMILARITY:
                out.append((nid, pivot))
        a, b = zip(*out, strict=True) if out else ((), ())
        yield pa.RecordBatch.from_arrays([pa.array(a, type=pa.int64()), pa.array(b, type=pa.int64())], names=["a", "b"])


def _between(group: pd.DataFrame) -> pd.DataFrame:
    """Links that join components, of the rows of two blocks: candidates share a band and aren't joined yet."""
    group = group.drop_duplicates(["nid", "side"]).reset_index(drop=True)
    sides = [group[group["side"] == k] for k in (0, 1)]
    sides = [sides[0], sides[0]] if not len(sides[1]) else sides
    root: dict[int, int] = {}

    def find(x: int) -> int:
        while (up := root.get(x, x)) != x:
            root[x] = root.get(up, up)
            x = up
        return x

    sets = {nid: (h, c) for nid, h, c in zip(group["nid"], group["h"], group["c"], strict=True)}
    comp = dict(zip(group["nid"], group["comp"], strict=True))
    left, right = sides
    others = np.stack(right["bands"].to_list())
    ids = right["nid"].to_numpy()
    out = []
    for a, own in zip(left["nid"], left["bands"], strict=True):
        for b in ids[(others == own[None, :]).any(axis=1)].tolist():
            x, y = find(comp[a]), find(comp[b])
            if x != y and probability_jaccard(*_unpacked(*sets[a]), *_unpacked(*sets[b])) >= SIMILARITY:
                root[max(x, y)] = min(x, y)
                out.append((int(a), int(b)))
    return pd.DataFrame(out, columns=["a", "b"], dtype="int64")


def _lifted(unsettled: DataFrame, reps: DataFrame, sets: DataFrame, heavy: DataFrame | None) -> DataFrame:
    """(a, b): links between components, of the members of buckets that hold several."""
    # documents near each other share blocks: the least id passes over buckets a few times
    near = cut(unsettled.select("bucket", "nid", F.col("nid").alias("near")))
    for _ in range(NEARING):
        least = near.groupBy("bucket").agg(F.min("near").alias("least"))
        of = join_skewed(near.select("bucket", "nid"), least, "bucket", heavy).groupBy("nid").agg(F.min("least").alias("near"))
        near = cut(near.select("bucket", "nid").join(of, "nid"))
    placed = unsettled.groupBy("nid", "comp").agg(F.max("minor").alias("minor")).join(near.select("nid", "near").distinct(), "nid")
    placed = placed.join(reps.select("nid", "n"), "nid")
    room = placed.groupBy("near", "minor").agg(F.ceil(F.greatest(F.count("*") / BLOCK, F.sum("n") / BLOCK_SHINGLES)).cast("long").alias("parts"))
    placed = cut(placed.join(room, ["near", "minor"]).withColumn("block", F.xxhash64("near", "minor", F.pmod(F.xxhash64("nid"), F.col("parts")))).select("nid", "comp", "minor", "block"))
    where = cut(unsettled.select("bucket", "nid").join(placed.select("nid", "minor", "block"), "nid").select("bucket", "block", "minor").distinct())
    meets = (where.where("minor").select("bucket", F.col("block").alias("x")).join(where.select("bucket", F.col("block").alias("y")), "bucket")
             .select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y")).distinct())
    meets = cut(meets.withColumn("pair", F.monotonically_increasing_id()))
    sides = meets.select("pair", F.col("x").alias("block"), F.lit(0).alias("side")).unionByName(meets.where("x <> y").select("pair", F.col("y").alias("block"), F.lit(1).alias("side")))
    full = placed.join(sides, "block").select("pair", "side", "nid", "comp").join(sets, "nid").join(reps.select("nid", "bands"), "nid")
    more = cut(full.groupBy("pair").applyInPandas(_between, "a long, b long"))
    comp_of = placed.select("nid", "comp")
    return more.join(comp_of.withColumnsRenamed({"nid": "a", "comp": "ca"}), "a").join(comp_of.withColumnsRenamed({"nid": "b", "comp": "cb"}), "b").select(F.col("ca").alias("a"), F.col("cb").alias("b"))


def classes(docs: DataFrame, scratch: Scratch, id_col: str = "doc_id", text_col: str = "text") -> tuple[DataFrame, DataFrame]:
    """(id, md5) of every row of docs, and (md5, nid, comp) of every distinct text: comp is its class. Read them before scratch is removed."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    stored = scratch.stored
    keyed = docs.select(F.col(id_col).alias("id"), F.md5(text).alias("md5"), text.alias("text"))
    made = stored(keyed.select("md5", "text").mapInArrow(_sketched, "md5 string, n long, bands array<long>").withColumn("nid", F.monotonically_increasing_id()))
    nodes = cut(made.groupBy("md5").agg(F.min("nid").alias("nid")))
    reps = stored(made.join(nodes.select("nid"), "nid", "left_semi"))

    member = reps.where("n > 0").select("nid", F.explode("bands").alias("bucket"))
    pivots = cut(member.groupBy("bucket").agg(F.min("nid").alias("pivot"), F.count("*").alias("size")).where("size > 1"))
    total = pivots.agg(F.sum("size")).first()[0] or 0
    heavy = gathered(pivots.where(F.col("size") * HEAVY > total).select("bucket"))
    in_bucket = stored(join_skewed(member, pivots.select("bucket", "pivot"), "bucket", heavy))  # only buckets with more than one member
    pairs = stored(in_bucket.where("nid <> pivot").select("nid", "pivot").distinct())

    # whole shingle sets of the candidates
    wanted = in_bucket.select("nid").distinct().join(nodes, "nid")
    texts = one_row_each(keyed.select("md5", "text"), "md5").join(wanted, "md5").select("nid", "text")  # one shuffle of texts
    sets = stored(texts.mapInArrow(_sets, "nid long, h binary, c binary"))

    # pass 1: with the pivot; many small stars share a task, a large star takes several
    n_pairs = pairs.count()
    sized = pairs.groupBy("pivot").agg(F.ceil(F.count("*") / BLOCK).alias("parts"))
    dealt = cut(join_skewed(pairs, sized, "pivot", gathered(heavy_keys(pairs, "pivot", n_pairs))).withColumn("part", F.pmod(F.xxhash64("nid"), F.col("parts"))).select("pivot", "part", "nid"))
    load = dealt.unionByName(dealt.select("pivot", "part", F.col("pivot").alias("nid")).distinct())
    placed = load.join(sets, "nid").repartition(min(n_pairs // BLOCK + 1, TASKS), "pivot", "part").sortWithinPartitions("pivot", "part", F.col("nid") != F.col("pivot"))
    star = cut(placed.mapInArrow(_with_pivot, "a long, b long"))
    joined = cut(components(star, few=FEW_EDGES))
    scratch.settle()

    # pass 2: buckets that hold several components
    in_comp = cut(in_bucket.select("bucket", "nid").join(joined.withColumnRenamed("node", "nid"), "nid", "left").withColumn("comp", F.coalesce("component", "nid")).drop("component"))
    per = in_comp.groupBy("bucket", "comp").agg(F.count("*").alias("n"))
    open_buckets = per.groupBy("bucket").agg(F.max(F.struct("n", "comp")).alias("top"), F.count("*").alias("comps")).where("comps > 1").select("bucket", F.col("top.comp").alias("top"))
    unsettled = cut(join_skewed(in_comp, open_buckets, "bucket", heavy).withColumn("minor", F.col("comp") != F.col("top")))
    named = nodes.join(joined.withColumnRenamed("node", "nid"), "nid", "left").select("md5", "nid", F.coalesce("component", "nid").alias("comp"))
    if not unsettled.isEmpty():
        merged = components(_lifted(unsettled, reps, sets, heavy), few=FEW_EDGES).withColumnsRenamed({"node": "comp", "component": "final"})
        named = named.join(merged, "comp", "left").select("md5", "nid", F.coalesce("final", "comp").alias("comp"))
    return keyed.select("id", "md5"), named


def annotate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, class_id, class_size, kept), one row per row of docs; class_id is the least doc_id of its class."""
    scratch = Scratch(docs.sparkSession)
    rows, named = classes(docs, scratch, id_col, text_col)
    named = cut(named.select("md5", "comp"))
    rows = cut(rows.select("id", "md5"))
    scratch.remove()
    n = rows.count()
    rows = cut(join_skewed(rows, named, "md5", gathered(heavy_keys(rows, "md5", n))).select("id", "comp"))
    group = cut(rows.groupBy("comp").agg(F.min("id").alias("class_id"), F.count("*").alias("class_size")))
    heavy = gathered(group.where(F.col("class_size") * HEAVY > n).select("comp"))
    return join_skewed(rows, group, "comp", heavy).select(F.col("id").alias(id_col), "class_id", "class_size", F.col("id").eqNullSafe(F.col("class_id")).alias("kept"))


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs that stay, one of each class (that of the least id), with all their columns."""
    scratch = Scratch(docs.sparkSession)
    rows, named = classes(docs, scratch, id_col, text_col)
    first = rows.groupBy("md5").agg(F.min(F.struct(F.col("id").isNull().alias("without"), "id")).alias("of"))
    place = F.struct("of.without", "of.id", "md5")
    winners = cut(first.join(named.select("md5", "comp"), "md5").groupBy("comp").agg(F.min(place).alias("first")).select("first.md5"))
    scratch.remove()
    row = F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row")
    given = docs.select(row, F.col(id_col).alias("id"), F.md5(F.coalesce(F.col(text_col), F.lit(""))).alias("md5"))
    # whole rows are shuffled once, the first of each text; of these the winners' texts stay
    rank = F.row_number().over(Window.partitionBy("md5").orderBy(F.asc_nulls_last("id")))
    return given.withColumn("rank", rank).where("rank = 1").join(winners, "md5", "left_semi").select("row.*")


QUERY = "op5_prob_minhash_near_dedup"


def query(spark, sf_dir):
    return annotate(spark.read.parquet(f"{sf_dir}/documents.parquet"))
