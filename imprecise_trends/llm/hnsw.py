"""Embedding near-dedup with hierarchical navigable small-world graphs.

Vectors are split into shards of bounded size; each shard gets a graph, written to the shared folder with its
vectors. Each pair of shards is a row that names two files, and is searched once: the vectors of one, in
blocks of queries, in the graph of the other (a shard's own vectors in its own graph, where each pair counts for the
later vector's search). So every two vectors meet once, and a link counts for both. A block's beam widens until an audit
passes: of some of its queries, all links are found by brute force, or the nearest pairs where links are few, and the beam doubles
until AUDIT_RECALL of them are reached; a query's own vector never counts. A query whose whole beam lies above the
threshold widens alone, until its beam reaches below. Links are verified by cosine in double precision, vectors being scaled by
their largest component first. A task returns one row for each linked vector, with its number of links there and one vector of
its component there, never the links themselves; components are made by distributed union.

Equal vectors are first reduced to one representative with a count, so a vector with many copies
needs no wide beam. Graph building and search work on many vectors at once with arrays.

Cases: null vectors, zero vectors and vectors with null or non-finite components link with nothing; they
are components of their own. Vectors of different lengths link with nothing of another length. Null ids count
last for component_id. Repeated rows link with one another. An empty table gives an empty result; other
columns, labels too, are ignored.
"""

from __future__ import annotations

import io
import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import HEAVY, Scratch, components, cut, heavy_keys, join_skewed

THRESHOLD = 0.95
# a shard holds at most SHARD_ROWS vectors; a table of fewer is still split into up to LEAST_SHARDS of LEAST_ROWS, for parallel work
SHARD_ROWS, SHARD_BYTES, LEAST_SHARDS, LEAST_ROWS = 65_536, 64 << 20, 6, 2_048
TASKS = 20_000
DEGREE, BUILD_BEAM, BEAM, UPPER = 10, 32, 12, 16
CHILDREN = 4  # links of the tree that keeps every point within reach
QUERIES, BATCH = 4_096, 512
AUDIT_QUERIES, AUDIT_PAIRS, AUDIT_RECALL = 256, 16, 0.99
NONE = np.float32(-2)


def search(vectors: np.ndarray, links: np.ndarray, queries: np.ndarray, entry: np.ndarray, beam: int) -> tuple[np.ndarray, np.ndarray]:
    """Best-first search of all queries at once: ids and similarities, best first; -1 fills the rows.

    entry: (queries, some) points to start from. In each step every query expands some of its best
    points that aren't expanded yet, more in wide beams; it ends when all in its beam are.
    """
    q, n = len(queries), len(links)
    beam = max(beam, entry.shape[1])
    seen = np.zeros((q, n), dtype=bool)
    row = np.arange(q)
    ids = np.full((q, beam), -1, dtype=np.int32)
    sims = np.full((q, beam), NONE, dtype=np.float32)
    done = np.zeros((q, beam), dtype=bool)
    e = entry.shape[1]
    entry = np.sort(entry, axis=1)[:, ::-1].copy()
    entry[:, 1:][entry[:, 1:] == entry[:, :-1]] = -1
    ids[:, :e] = entry
    sims[:, :e] = np.where(entry >= 0, np.einsum("qd,qed->qe", queries, vectors[np.maximum(entry, 0)]), NONE)
    r, c = np.nonzero(entry >= 0)
    seen[r, entry[r, c]] = True
    live = row
    while len(live):
        open_ = np.where(done[live] | (ids[live] < 0), NONE, sims[live])
        k = min(max(4, beam // 8), beam)
        pick = np.argpartition(-open_, k - 1, axis=1)[:, :k] if k < beam else np.tile(np.arange(beam), (len(live), 1))
        ok = np.take_along_axis(open_, pick, axis=1) > NONE
        keep = ok.any(axis=1)
        live, pick, ok = live[keep], pick[keep], ok[keep]
        if not len(live):
            break
        at, col = np.nonzero(ok)
        done[live[at], pick[at, col]] = True
        front = np.where(ok, np.take_along_axis(ids[live], pick, axis=1), -1)
        near = np.where(front[:, :, None] >= 0, links[np.maximum(front, 0)], -1).reshape(len(live), -1)
        near = np.sort(near, axis=1)
        near[:, 1:][near[:, 1:] == near[:, :-1]] = -1
        r, c = np.nonzero(near >= 0)
        p = near[r, c]
        fresh = ~seen[live[r], p]
        r, p = r[fresh], p[fresh]
        if not len(r):
            continue
        seen[live[r], p] = True
        s = np.einsum("nd,nd->n", queries[live[r]], vectors[p]).astype(np.float32)
        count = np.bincount(r, minlength=len(live))
        width = int(count.max())
        place = np.arange(len(r)) - np.repeat(np.cumsum(count) - count, count)
        new_ids, new_sims = np.full((len(live), width), -1, dtype=np.int32), np.full((len(live), width), NONE, dtype=np.float32)
        new_ids[r, place], new_sims[r, place] = p, s
        all_ids, all_sims = np.concatenate([ids[live], new_ids], axis=1), np.concatenate([sims[live], new_sims], axis=1)
        all_done = np.concatenate([done[live], np.zeros(new_ids.shape, dtype=bool)], axis=1)
        best = np.argpartition(-all_sims, beam - 1, axis=1)[:, :beam]
        ids[live], sims[live], done[live] = (np.take_along_axis(x, best, axis=1) for x in (all_ids, all_sims, all_done))
    order = np.argsort(-sims, axis=1, kind="stable")
    return np.take_along_axis(ids, order, axis=1), np.take_along_axis(sims, order, axis=1)


def selected(vectors: np.ndarray, ids: np.ndarray, sims: np.ndarray, degree: int) -> np.ndarray:
    """Neighbours of each row among its candidates: nearer to the row than to any chosen before, then filled up by nearness."""
    order = np.argsort(-sims, axis=1, kind="stable")
    ids, sims = np.take_along_axis(ids, order, axis=1), np.take_along_axis(sims, order, axis=1)
    v = vectors[np.maximum(ids, 0)]
    between = v @ v.transpose(0, 2, 1)
    rows, width = ids.shape
    chosen = np.zeros((rows, width), dtype=bool)
    for c in range(width):
        blocked = (chosen & (between[:, c, :] > sims[:, c, None])).any(axis=1)
        chosen[:, c] = (ids[:, c] >= 0) & ~blocked & (chosen.sum(axis=1) < degree)
    key = np.where(ids < 0, 3 * width, np.where(chosen, 0, width) + np.arange(width)[None, :])
    first = np.argsort(key, axis=1, kind="stable")[:, :degree]
    got = np.take_along_axis(ids, first, axis=1)
    return np.pad(got, ((0, 0), (0, degree - got.shape[1])), constant_values=-1) if got.shape[1] < degree else got


class Graph:
    """A graph of one shard. vectors: unit rows, the points of higher levels first."""

    def __init__(self, vectors: np.ndarray, links: list[np.ndarray]):
        self.vectors, self.links = vectors, links  # links of level 0 first

    @classmethod
    def built(cls, vectors: np.ndarray, degree: int = DEGREE) -> Graph:
        n = len(vectors)
        sizes = [n]
        while sizes[-1] > 4 * UPPER:
            sizes.append(max(1, sizes[-1] // UPPER))
        graph = cls(vectors, [])
        for level in range(len(sizes) - 1, -1, -1):  # points stand in random order: a level is a prefix
            graph.links.insert(0, graph._layer(sizes[level], degree * (2 if level == 0 else 1)))
        return graph

    def _layer(self, size: int, degree: int) -> np.ndarray:
        every = np.full((size, degree + CHILDREN), -1, dtype=np.int32)
        links, children, room = every[:, :degree], every[:, degree:], np.full(size, CHILDREN)
        spare = at = 0
        while at < size:
            end = min(size, at + max(64, min(at, BATCH)))
            new = self.vectors[at:end]
            own = new @ new.T
            np.fill_diagonal(own, NONE)
            k = min(2 * degree, end - at)
            mine = np.argpartition(-own, k - 1, axis=1)[:, :k]
            ids, sims = (mine + at).astype(np.int32), np.take_along_axis(own, mine, axis=1)
            ids = np.where(sims > NONE, ids, -1)
            if at:
                entry = self._entry(new)
                got, s = search(self.vectors[:at], every[:at], new, np.where(entry < at, entry, 0), BUILD_BEAM)
                ids, sims = np.concatenate([got, ids], axis=1), np.concatenate([s, sims], axis=1)
            links[at:end] = selected(self.vectors, ids, np.where(ids >= 0, sims, NONE), degree)
            self._back(links, np.arange(at, end), degree)
            best = np.take_along_axis(ids, np.argsort(-sims, axis=1, kind="stable"), axis=1).tolist()
            for i in range(max(at, 1), end):  # a tree over the points: each is a child of a near earlier one, so all can be reached
                while not room[spare]:
                    spare += 1
                up = next((c for c in best[i - at] if 0 <= c < i and room[c]), spare)
                children[up, CHILDREN - room[up]] = i
                room[up] -= 1
            at = end
        return every

    def _back(self, links: np.ndarray, new: np.ndarray, degree: int) -> None:
        """Links back to the new points; full rows choose again."""
        a = np.repeat(new, degree).astype(np.int32)
        b = links[new].ravel()
        a, b = a[b >= 0], b[b >= 0]
        if not len(a):
            return
        touched = np.unique(b)
        old = links[touched]
        src = np.concatenate([b, np.repeat(touched, degree)])
        dst = np.concatenate([a, old.ravel()])
        src, dst = src[dst >= 0], dst[dst >= 0]
        pair = np.unique(src.astype(np.int64) << 32 | dst)
        src, dst = (pair >> 32).astype(np.int32), (pair & 0xFFFFFFFF).astype(np.int32)
        s = np.einsum("nd,nd->n", self.vectors[src], self.vectors[dst])
        order = np.lexsort((-s, src))
        src, dst, s = src[order], dst[order], s[order]
        row = np.searchsorted(touched, src)
        count = np.bincount(row, minlength=len(touched))
        place = np.arange(len(row)) - np.repeat(np.cumsum(count) - count, count)
        near = place < 3 * degree
        row, place, dst, s = row[near], place[near], dst[near], s[near]
        width = int(place.max()) + 1
        ids, sims = np.full((len(touched), width), -1, dtype=np.int32), np.full((len(touched), width), NONE, dtype=np.float32)
        ids[row, place], sims[row, place] = dst, s
        for k in range(0, len(touched), 2 * BATCH):
            part = slice(k, k + 2 * BATCH)
            links[touched[part]] = selected(self.vectors, ids[part], sims[part], degree)

    def _entry(self, queries: np.ndarray, upper: list[np.ndarray] | None = None) -> np.ndarray:
        entry = np.zeros((len(queries), 1), dtype=np.int32)
        for links in reversed(self.links if upper is None else upper):
            entry = search(self.vectors[: len(links)], links, queries, entry, 4)[0][:, :4]
        return entry

    def nearest(self, queries: np.ndarray, beam: int, own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """own: a query's place in this graph, where it starts, or -1: it then starts from the upper levels."""
        entry = np.full((len(queries), 4), -1, dtype=np.int32)
        entry[:, 0] = own
        if (away := np.flatnonzero(own < 0)).size:
            got = self._entry(queries[away], self.links[1:])
            entry[away, : got.shape[1]] = got
        return search(self.vectors, self.links[0], queries, entry, min(beam, len(self.vectors)))

    def within(self, queries: np.ndarray, least: np.ndarray, beam: int, own: np.ndarray):
        """Yields (query, point) of similarity >= the query's least, some queries at a time; a query widens until its beam reaches below."""
        left = np.arange(len(queries))
        while len(left):
            again = [left[:0]]
            step = max(8, min(BATCH, (32 << 20) // max(1, beam * self.vectors.shape[1])))
            for k in range(0, len(left), step):
                part = left[k : k + step]
                ids, sims = self.nearest(queries[part], beam, own[part])
                near = (sims >= least[part, None]) & (ids >= 0)
                full = near.all(axis=1) & (beam < len(self.vectors))
                r, c = np.nonzero(near & ~full[:, None])
                if len(r):
                    yield part[r], ids[r, c]
                again.append(part[full])
            left, beam = np.concatenate(again), 2 * beam

    def audited(self, queries: np.ndarray, least: float, own: np.ndarray, beam: int = BEAM) -> tuple[int, int, int]:
        """The beam at which these queries' recall passes; how many points were to be found, and how many it finds.

        To be found are the points above `least`, or the AUDIT_PAIRS nearest pairs where those are fewer; a query's own point isn't among them.
        """
        exact = queries @ self.vectors.T
        at_home = np.flatnonzero(own >= 0)
        exact[at_home, own[at_home]] = NONE
        pairs = min(AUDIT_PAIRS, exact.size)
        lowest = np.float32(min(least, max(np.partition(exact, exact.size - pairs, axis=None)[exact.size - pairs], -1)) - 1e-6)
        some = np.flatnonzero((exact >= lowest).any(axis=1))
        queries, own, wanted = queries[some], own[some], exact[some] >= lowest
        total, lowest = int(wanted.sum()), np.full(len(some), lowest)
        while True:
            found = sum(int(wanted[r, p].sum()) for r, p in self.within(queries, lowest, beam, own))
            if found >= AUDIT_RECALL * total or beam >= len(self.vectors):
                return beam, total, found
            beam *= 2


def _matrix(column) -> np.ndarray:
    """Rows scaled by their largest component, which keeps squares within range."""
    x = np.stack([np.asarray(v, dtype=np.float64) for v in column])
    return x / np.abs(x).max(axis=1, keepdims=True)


def _unit(x: np.ndarray) -> np.ndarray:
    return (x / np.linalg.norm(x, axis=1, keepdims=True)).astype(np.float32)


class Union:
    """Components of numbered points, kept as a label for each, which is a point of the component."""

    def __init__(self, n: int):
        self.label = np.arange(n)

    def add(self, x: np.ndarray, y: np.ndarray) -> None:
        a, b = self.label[x], self.label[y]
        apart = a != b
        if not apart.any():
            return
        pairs = np.unique(np.stack([a[apart], b[apart]]), axis=1)
        up: dict[int, int] = {}

        def find(k: int) -> int:
            while (over := up.get(k, k)) != k:
                up[k] = up.get(over, over)
                k = over
            return k

        for i, j in pairs.T.tolist():
            i, j = find(i), find(j)
            if i != j:
                up[max(i, j)] = min(i, j)
        to = np.arange(len(self.label))
        for k in list(up):
            to[k] = find(k)
        self.label = to[self.label]


def compared(a: dict, b: dict, same: bool, threshold: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, tuple[int, int]]:
    """(nid, nid of one vector of its component, number of links, copies counted) of the linked vectors of two shards, and the audits' totals."""
    graph, n = b["graph"], len(a["nid"])
    size = n if same else n + len(b["nid"])
    shift = 0 if same else n
    count, union = np.zeros(size, dtype=np.int64), Union(size)
    norm_a, norm_b = np.linalg.norm(a["vectors"], axis=1), np.linalg.norm(b["vectors"], axis=1)
    least, wanted, found = np.float32(threshold - 1e-4), 0, 0
    for begin in range(0, n, QUERIES):
        rows = np.arange(begin, min(n, begin + QUERIES))
        unit = a["graph"].vectors[rows]
        own = rows.astype(np.int32) if same else np.full(len(rows), -1, dtype=np.int32)
        some = np.arange(0, len(rows), max(1, len(rows) // AUDIT_QUERIES))
        beam, w, f = graph.audited(unit[some], least, own[some])
        wanted, found = wanted + w, found + f
        for q, p in graph.within(unit, np.full(len(rows), least), beam, own):
            q = rows[q]
            if same:
                q, p = q[q > p], p[q > p]
            for k in range(0, len(q), 100_000):
                x, y = q[k : k + 100_000], p[k : k + 100_000]
                ok = np.einsum("nd,nd->n", a["vectors"][x], b["vectors"][y]) / (norm_a[x] * norm_b[y]) >= threshold
                x, y = x[ok], y[ok]
                count += np.bincount(x, weights=b["copies"][y], minlength=size).astype(np.int64)
                count += np.bincount(y + shift, weights=a["copies"][x], minlength=size).astype(np.int64)
                union.add(x, y + shift)
    nid = a["nid"] if same else np.concatenate([a["nid"], b["nid"]])
    linked = np.flatnonzero(count)
    return nid[linked], nid[union.label[linked]], count[linked], (wanted, found)


def links(vectors: DataFrame, threshold: float = THRESHOLD, scratch: Scratch | None = None) -> DataFrame:
    """(a, b, n): for each pair of shards and each vector linked in it, the number of its links there, copies counted, and a vector
    of its component there. vectors: (nid, embedding, dim, copies) with distinct embeddings."""
    spark = vectors.sparkSession
    scratch = scratch or Scratch(spark)
    folder = scratch.folder("graphs")
    counts = vectors.groupBy("dim").agg(F.count("*").alias("rows"))
    room = F.least(F.lit(SHARD_ROWS), F.greatest(F.lit(1024), F.floor(F.lit(SHARD_BYTES) / (4 * F.col("dim")))))
    shards = cut(counts.withColumn("shards", F.greatest(F.ceil(F.col("rows") / room), F.least(F.lit(LEAST_SHARDS), F.ceil(F.col("rows") / LEAST_ROWS))).cast("long")))
    dealt = vectors.join(shards, "dim").withColumn("hash", F.xxhash64("nid"))

    def build(key, group: pd.DataFrame) -> pd.DataFrame:
        from pyarrow import fs

        group = group.sort_values("hash")
        x = _matrix(group["embedding"])
        graph = Graph.built(_unit(x))
        store, root = fs.FileSystem.from_uri(folder)
        store.create_dir(root, recursive=True)
        name = f"{root}/{uuid.uuid4().hex}.npz"
        data = io.BytesIO()
        np.savez(data, vectors=x, nid=group["nid"].to_numpy(np.int64), copies=group["copies"].to_numpy(np.int64), **{f"links{k}": v for k, v in enumerate(graph.links)})
        with store.open_output_stream(name) as f:
            f.write(data.getbuffer())
        return pd.DataFrame({"dim": [key[0]], "shard": [key[1]], "file": [name]})

    n_shards = shards.agg(F.sum("shards")).first()[0] or 1
    placed = dealt.withColumn("shard", F.pmod("hash", F.col("shards"))).select("dim", "shard", "nid", "hash", "embedding", "copies")
    files = scratch.stored(placed.repartition(min(4 * n_shards, TASKS), "dim", "shard").groupBy("dim", "shard").applyInPandas(build, "dim int, shard long, file string"))

    def load(name: str) -> dict:
        from pyarrow import fs

        store, _ = fs.FileSystem.from_uri(folder)
        with store.open_input_stream(name) as f:
            data = np.load(io.BytesIO(f.read()))
        out = {k: data[k] for k in ("vectors", "nid", "copies")}
        return out | {"graph": Graph(_unit(out["vectors"]), [data[f"links{k}"] for k in range(len(data.files) - 3)])}

    def run(batches):
        held: dict[str, dict] = {}
        for batch in batches:
            for x, y in zip(batch["x"], batch["y"], strict=True):
                held = {name: held.get(name) or load(name) for name in (x, y)}
                nid, rep, n, (wanted, found) = compared(held[x], held[y], x == y, threshold)
                yield pd.DataFrame({"a": nid, "b": rep, "n": n, "wanted": 0, "found": 0})
                yield pd.DataFrame({"a": [None], "b": [None], "n": [0], "wanted": [wanted], "found": [found]}).astype({"a": "Int64", "b": "Int64"})

    one, other = files.select("dim", F.col("shard").alias("i"), F.col("file").alias("x")), files.select("dim", F.col("shard").alias("j"), F.col("file").alias("y"))
    pairs = one.join(other, "dim").where("i <= j").select("x", "y")
    tasks = min(n_shards * (n_shards + 1) // 2, TASKS)
    return pairs.repartition(tasks).mapInPandas(run, "a long, b long, n long, wanted long, found long")


def annotate(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", threshold: float = THRESHOLD) -> DataFrame:
    """(vec_id, n_links, component_id, kept), one row per row of vectors."""
    scratch = Scratch(vectors.sparkSession)
    v = F.col(vector_col).cast("array<double>")
    usable = v.isNotNull() & F.coalesce(F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))), F.lit(False)) & F.coalesce(F.exists(v, lambda x: x != 0), F.lit(False))
    rows = scratch.stored(vectors.select(F.col(id_col).alias("id"), F.when(usable, F.col(vector_col)).alias("embedding")).withColumn("key", F.sha2(F.col("embedding").cast("string"), 256)).withColumn("nid", F.monotonically_increasing_id()))
    distinct = cut(rows.where("key is not null").groupBy("key").agg(F.min("nid").alias("nid"), F.count("*").alias("copies")))
    nodes = rows.select("nid", "embedding").join(distinct.select("nid", "copies"), "nid").withColumn("dim", F.size("embedding"))
    found = cut(links(nodes, threshold, scratch))
    narrow = cut(rows.select("id", "key", "nid"))
    scratch.remove()
    linked = found.where("a is not null").groupBy(F.col("a").alias("nid")).agg(F.sum("n").alias("others"))
    comp = components(found.where("a is not null"))
    named = cut(distinct.join(linked, "nid", "left").join(comp.withColumnRenamed("node", "nid"), "nid", "left")
                .select("key", (F.coalesce("others", F.lit(0)) + F.col("copies") - 1).alias("n_links"), F.coalesce("component", "nid").alias("comp")))
    total = narrow.count()
    with_key = narrow.where("key is not null")
    met = join_skewed(with_key, named, "key", cut(heavy_keys(with_key, "key", total))).select("id", "n_links", "comp")
    alone = narrow.where("key is null").select("id", F.lit(0).alias("n_links"), F.col("nid").alias("comp"))
    every = cut(met.unionByName(alone))
    least = cut(every.groupBy("comp").agg(F.min("id").alias("component_id"), F.count("*").alias("size")))
    heavy = least.where(F.col("size") * HEAVY > total).select("comp")
    return join_skewed(every, least.drop("size"), "comp", heavy).select(F.col("id").alias(id_col), F.col("n_links").cast("long").alias("n_links"), "component_id", F.col("id").eqNullSafe(F.col("component_id")).alias("kept"))


QUERY = "op8_sharded_hnsw"


def query(spark, sf_dir):
    return annotate(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
