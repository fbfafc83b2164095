"""Helpers shared by the corpus operators: reading, lineage cuts, joins on skewed keys, connected components."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: A key with more than this part of the rows is met by a broadcast row instead of a shuffle; there are fewer such keys than this.
HEAVY = 1_024
#: Edges that are settled in the driver's memory (16 bytes each); more are settled by joins.
FEW_EDGES = 250_000


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor shares: `spark.checkpoint.dir`; a temporary one only where driver and executors are one process."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        found = "file://" + tempfile.mkdtemp(prefix="shared-")
        spark.conf.set("spark.checkpoint.dir", found)
    return found


def cut(df: DataFrame) -> DataFrame:
    """Cuts the lineage with a reliable checkpoint in the shared folder."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(shared_dir(df.sparkSession))
    return df.checkpoint(eager=True)


def stored(df: DataFrame) -> DataFrame:
    """Cuts the lineage with a Parquet table in the shared folder: compact, and read by column."""
    path = f"{shared_dir(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


class Scratch:
    """Tables and folders that go once a result no longer needs them."""

    def __init__(self, spark: SparkSession):
        self.spark, self.root = spark, f"{shared_dir(spark)}/scratch-{uuid.uuid4().hex}"

    def folder(self, name: str) -> str:
        return f"{self.root}/{name}"

    def stored(self, df: DataFrame) -> DataFrame:
        path = self.folder(f"table-{uuid.uuid4().hex}")
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def settle(self) -> None:
        """Shuffle files and broadcasts go, and the driver's heap shrinks, only once the driver collects its garbage: done between steps of many jobs."""
        self.spark.sparkContext._jvm.System.gc()

    def remove(self) -> None:
        self.settle()
        path = self.spark._jvm.org.apache.hadoop.fs.Path(self.root)
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


def ascii_lower(text) -> F.Column:
    """Lower-cases A-Z only; null counts as empty."""
    return F.translate(F.coalesce(text, F.lit("")), UPPER, LOWER)


def heavy_keys(rows: DataFrame, key: str, total: int) -> DataFrame:
    """(key) of fewer than HEAVY rows: the keys that hold more than total / HEAVY of the rows."""
    return rows.groupBy(key).agg(F.count("*").alias("_n")).where(F.col("_n") * HEAVY > total).select(key)


def gathered(keys: DataFrame) -> DataFrame | None:
    """Fewer than HEAVY keys as rows of the driver; None where there are none, so that `join_skewed` plans no second way for them."""
    found = keys.toArrow()
    return keys.sparkSession.createDataFrame(found, keys.schema) if found.num_rows else None


def join_skewed(rows: DataFrame, side: DataFrame, key: str, heavy: DataFrame | None, how: str = "inner") -> DataFrame:
    """rows joined with `side`, one row a key, without a shuffle for the keys in `heavy` (of `heavy_keys`, gathered).

    rows are read twice where there are such keys, so they should be cut too. how: inner or left.
    """
    if heavy is None:
        return rows.join(side, key, how)
    few = heavy.join(side, key, how)
    some = rows.join(F.broadcast(few), key)
    rest = rows.join(F.broadcast(heavy), key, "left_anti").join(side, key, how)
    return some.unionByName(rest)


def least_reachable(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, least node of the component of each) of an edge list: roots are hung below lesser ones until no edge has two."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    root = np.arange(len(nodes))
    while True:
        x, y = root[a], root[b]
        if (x == y).all():
            return nodes, nodes[root]
        np.minimum.at(root, np.maximum(x, y), np.minimum(x, y))
        while (root[root] != root).any():
            root = root[root]


def components(edges: DataFrame, a: str = "a", b: str = "b", max_rounds: int = 60, few: int = 0) -> DataFrame:
    """Connected components of an undirected edge list: (node, component), component = smallest node.

    Alternates the large-star and small-star steps of the published MapReduce algorithm; every step
    is a grouped minimum and a join, so no component is ever gathered in one place. Minima are partly
    aggregated before the shuffle; edges of hubs meet their minimum by broadcast, of fewer than HEAVY hubs. Nodes without an
    edge are not returned. Self loops and nulls are ignored. Unsettled after max_rounds, it raises rather
    than return split components. At most `few` edges of long nodes are settled at once in the driver
    instead, with the same result: rounds of jobs cost more than these edges.
    """
    e = edges.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u is not null and v is not null and u <> v")
    e = cut(e.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    state = F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")), F.count_distinct("u")
    if few and {t for _, t in e.dtypes} == {"bigint"} and e.count() <= few:
        import pyarrow as pa

        few = e.toArrow()
        nodes, least = least_reachable(*(few.column(c).to_numpy() for c in ("u", "v")))
        return e.sparkSession.createDataFrame(pa.table({"node": pa.array(nodes, type=pa.int64()), "component": pa.array(least, type=pa.int64())}))
    before = e.agg(*state).first()
    for _ in range(max_rounds):
        # large star: the upper end of each edge goes to the least neighbour of the lower end, or to that itself
        lows = e.groupBy(F.col("u").alias("v")).agg(F.min("v").alias("m"))
        large = join_skewed(e, lows, "v", gathered(heavy_keys(e, "v", before[0])), "left").select("u", F.coalesce("m", "v").alias("v")).distinct()
        # small star: neighbours below u, and u, go to the least of them
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        e = cut(small.unionByName(least.select("u", F.col("m").alias("v"))).distinct())
        now = e.agg(*state).first()
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components did not settle within {max_rounds} rounds")
    star = e.groupBy("u").agg(F.min("v").alias("component"))
    roots = star.select(F.col("component").alias("node")).distinct().select("node", F.col("node").alias("component"))
    return star.select(F.col("u").alias("node"), "component").unionByName(roots)


def one_row_each(df: DataFrame, *keys: str) -> DataFrame:
    """One row per key, chosen by rank so that Spark limits each group before it shuffles."""
    rank = F.row_number().over(Window.partitionBy(*keys).orderBy(*keys))
    return df.withColumn("_rank", rank).where("_rank = 1").drop("_rank")
