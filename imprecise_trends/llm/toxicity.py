"""Toxicity by nearest labelled examples: exact TF-IDF cosine over a block-max inverted index.

Examples are a bounded sample of labelled rows: the `max_examples`/2 of either label with the least hash. Every word of
theirs is a term of the index, and so are the four- and five-letter beginnings of words that tell the labels apart
(`LEAST_Z`); none is capped or dropped. A term's weight is (1 + ln tf) idf, times a relevance between FLOOR and 1 that
rises with the chi-square of its presence and the label among the examples: plain weights let the many ordinary words
of a text decide its neighbours. Document frequencies are counted over all documents. Equal texts among the examples count once.

The index holds the examples' unit vectors in blocks of similar ones, with postings and a maximum weight per block
and term. A query visits blocks in order of their upper bounds and stops once no bound reaches its
k-th best, so the k nearest are exact; `visited` and `asked` count blocks and queries. An example with the very text of the query is not its neighbour.
Votes weigh the squared cosine and undo the sample's label balance;
isotonic regression of left-one-out votes on labels calibrates the score. Texts without a known term,
and texts without a neighbour, get the examples' share of toxic ones among such. The neighbours are the evidence.

Bounds of what is gathered and broadcast: the terms of max_examples texts of at most MAX_TERMS distinct ones each, and their postings.
Cases: null texts count as empty and are scored as texts without terms; null labels are skipped, of
repeated labels of a doc_id the toxic one counts, and of rows that repeat a labelled doc_id the one of the least text digest;
without labels every score is 0. Rows repeat as they
are; empty tables give empty results; all columns of the documents pass through `scored`, whose own columns may not clash with them.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored
from .texts import words

MAX_EXAMPLES, LEAST_Z, FULL_Z, FLOOR = 2_048, 4.0, 7.0, 0.01
MAX_TERMS = 100_000
NEIGHBOURS, BLOCK = 15, 256
CUT_OFF = 0.3
BEGINNINGS = (4, 5)
ROWS_AT_ONCE = 256


def term_counts(texts: list, known: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text number, term, count) of the texts' terms, by text; words are odd, beginnings even; with `known` (sorted hashes), terms are places in it and others are left out."""
    held: list[tuple[np.ndarray, np.ndarray]] = []
    for text, whole, begun in words(texts, digits=False, beginnings=BEGINNINGS):
        for h in (whole | np.uint64(1), *(h & ~np.uint64(1) for h in begun)):
            on = h != 0
            if known is not None:
                at = np.minimum(np.searchsorted(known, h), max(len(known) - 1, 0))
                on &= known[at] == h if len(known) else False
                held.append((text[on], at[on].astype(np.uint64)))
            else:
                held.append((text[on], h[on]))
    if not held:
        return np.empty(0, int), np.empty(0, np.uint64), np.empty(0, int)
    text, term = (np.concatenate(x) for x in zip(*held, strict=True))
    order = np.lexsort((term, text))
    text, term = text[order], term[order]
    first = np.flatnonzero(np.concatenate([[True], (text[1:] != text[:-1]) | (term[1:] != term[:-1])])) if len(text) else np.empty(0, int)
    return text[first], term[first], np.diff(np.append(first, len(text)))


class BlockMaxIndex:
    """Unit sparse vectors in blocks of similar ones."""

    def __init__(self, vectors: list[tuple[np.ndarray, np.ndarray]], n_terms: int, block: int = BLOCK):
        frequency = np.zeros(n_terms, dtype=np.int64)
        for ids, _ in vectors:
            frequency[ids] += 1

        def likeness(i: int) -> tuple:  # the term that makes up much of the vector, else its most frequent ones
            ids, w = vectors[i]
            top = int(np.argmax(w))
            usual = ids[np.argsort(-frequency[ids], kind="stable")[:3]].tolist()
            return (int(ids[top]) if w[top] ** 2 >= 0.2 else -1, *usual)

        self.order = np.array(sorted(range(len(vectors)), key=lambda i: (likeness(i), i)), dtype=np.int64)
        self.block, self.n = block, -(-len(vectors) // block)
        self.most = np.zeros((n_terms, self.n), dtype=np.uint8)  # weights in 255ths, rounded up: bounds stay bounds
        self.lists = []  # of each block: first posting of each term, and the postings (place, weight)
        for b in range(self.n):
            own = [vectors[i] for i in self.order[b * block : (b + 1) * block]]
            ids = np.concatenate([v[0] for v in own])
            w = np.concatenate([v[1] for v in own])
            place = np.repeat(np.arange(len(own)), [len(v[0]) for v in own])
            np.maximum.at(self.most[:, b], ids, np.minimum(np.ceil(w * 255 + 1e-9), 255).astype(np.uint8))
            by = np.argsort(ids, kind="stable")
            terms, first = np.unique(ids[by], return_index=True)
            self.lists.append((terms.astype(np.int32), np.append(first, len(ids)).astype(np.int32), place[by].astype(np.int16), w[by]))
        self.visited = self.asked = 0

    def nearest(self, ids: np.ndarray, weights: np.ndarray, k: int, without: int = -1) -> list[tuple[float, int]]:
        """The k examples of greatest cosine, which is above 0: (cosine, example), ties by example."""
        bound = weights @ self.most[ids].astype(float) / 255
        sims, examples = np.empty(0), np.empty(0, dtype=np.int64)
        kth = 0.0
        self.asked += 1
        for b in np.argsort(-bound, kind="stable").tolist():
            if bound[b] <= 0 or bound[b] < kth - 1e-6:
                break
            self.visited += 1
            terms, first, place, w = self.lists[b]
            at = np.searchsorted(terms, ids)
            at[at == len(terms)] = 0
            hit = np.flatnonzero(terms[at] == ids)
            begin, n = first[at[hit]], first[at[hit] + 1] - first[at[hit]]
            posting = np.repeat(begin - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(int(n.sum())) if len(hit) else np.empty(0, int)
            own = np.bincount(place[posting], weights=np.repeat(weights[hit], n) * w[posting], minlength=1)
            near = np.flatnonzero(own > max(kth - 1e-9, 0))
            if not len(near):
                continue
            example = self.order[b * self.block + near]
            keep = example != without
            sims, examples = np.concatenate([sims, own[near][keep]]), np.concatenate([examples, example[keep]])
            if len(sims) > k:
                best = np.lexsort((examples, -sims))[:k]
                sims, examples = sims[best], examples[best]
            kth = float(sims.min()) if len(sims) == k else 0.0
        best = np.lexsort((examples, -sims))
        return list(zip(sims[best].tolist(), examples[best].tolist(), strict=True))


def isotonic(x: np.ndarray, y: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pooled adjacent violators: points of a rising function."""
    order = np.argsort(x, kind="stable")
    pools: list[list[float]] = []  # least x, greatest x, mean, weight
    for a, b, c in zip(x[order], y[order], w[order], strict=True):
        pools.append([a, a, b, c])
        while len(pools) > 1 and (pools[-2][2] >= pools[-1][2] or pools[-2][1] == pools[-1][0]):
            p, q = pools[-2:]
            pools[-2:] = [[p[0], q[1], (p[2] * p[3] + q[2] * q[3]) / (p[3] + q[3]), p[3] + q[3]]]
    return np.array([v for p in pools for v in p[:2]]), np.array([v for p in pools for v in (p[2], p[2])])


class Model:
    """Everything a worker needs; its size is bounded by the parameters. known: sorted hashes of the terms, factor: what their counts are multiplied by."""

    def __init__(self, known: np.ndarray, factor: np.ndarray, examples: list[tuple[object, bytes, np.ndarray, np.ndarray, int]], balance: tuple[float, float]):
        self.known, self.factor, self.balance = known, factor, balance
        made = [(doc, md5, self.vector(ids, n), y) for doc, md5, ids, n, y in examples]
        held = [x for x in made if len(x[2][0])]
        self.docs, self.labels = [x[0] for x in held], np.array([x[3] for x in held], dtype=int)
        self.own = {x[1]: i for i, x in enumerate(held)}
        vectors = [x[2] for x in held]
        self.index = BlockMaxIndex(vectors, max(1, len(known)))
        weight, toxic = np.array([balance[x[3]] for x in made]), np.array([x[3] for x in made], dtype=float)
        overall = float((weight * toxic).sum() / weight.sum()) if made else 0.0
        bare = np.array([not len(x[2][0]) for x in made], dtype=bool)
        self.bare = float(((weight * toxic)[bare].sum() + overall) / (weight[bare].sum() + 1)) if made else 0.0
        votes = [self.vote(self.index.nearest(*v, NEIGHBOURS, without=i)) for i, v in enumerate(vectors)]
        known_votes = np.array([v is not None for v in votes], dtype=bool)
        if known_votes.any():
            x = np.array([v for v in votes if v is not None])
            self.curve = isotonic(x, self.labels[known_votes].astype(float), np.array(balance)[self.labels[known_votes]])
        else:
            self.curve = (np.array([0.0, 1.0]), np.array([overall, overall]))

    def vector(self, ids: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        w = (1 + np.log(n)) * self.factor[ids] if len(ids) else np.zeros(0)
        return ids, w / np.linalg.norm(w) if len(ids) else w

    def vote(self, near: list[tuple[float, int]]) -> float | None:
        if not near:
            return None
        w = np.array([s * s * self.balance[self.labels[e]] for s, e in near])
        return float((w * self.labels[[e for _, e in near]]).sum() / w.sum())

    def scores(self, texts: list) -> Iterator[tuple[float, list[tuple[float, object]]]]:
        """Of each text, its score and neighbours."""
        text, term, n = term_counts(texts, self.known)
        ends = np.searchsorted(text, np.arange(len(texts) + 1))
        for k, t in enumerate(texts):
            own = slice(ends[k], ends[k + 1])
            near = []
            if own.start < own.stop and self.docs:
                digest = hashlib.md5(t.encode()).digest()
                near = self.index.nearest(*self.vector(term[own].astype(np.int64), n[own]), NEIGHBOURS, self.own.get(digest, -1))
            vote = self.vote(near)
            score = self.bare if vote is None else float(np.interp(vote, *self.curve))
            yield min(1.0, max(0.0, score)), [(s, self.docs[e]) for s, e in near]


def held_out(id_col: str = "doc_id"):
    return F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % 4 == 2


def relevance(t: np.ndarray, c: np.ndarray, nt: int, nc: int) -> np.ndarray:
    """Square root of the chi-square of a term's presence (t toxic, c clean examples hold it) and the label."""
    held = (t + c).astype(float)
    odd = t * (nc - c).astype(float) - c * (nt - t).astype(float)
    under = held * (nt + nc - held) * float(nt) * nc
    return np.sqrt(np.where(under > 0, (nt + nc) * odd * odd / np.maximum(under, 1), 0.0))


def fit(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", max_examples: int = MAX_EXAMPLES) -> Model:
    known = (labels.where(F.col(label_col).isNotNull() & F.col(id_col).isNotNull() & ~held_out(id_col))
             .groupBy(F.col(id_col).alias("id")).agg(F.max((F.col(label_col) != 0).cast("int")).alias("y")))
    totals = {r["y"]: r["n"] for r in known.groupBy("y").agg(F.count("*").alias("n")).collect()}
    part = [known.where(F.col("y") == y).orderBy(F.xxhash64("id"), "id").limit(max_examples // 2) for y in (0, 1)]
    chosen = F.broadcast(part[0].unionByName(part[1]))
    text = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    of_id = text.join(chosen, "id").withColumn("md5", F.md5("text")).groupBy("id").agg(F.min(F.struct("md5", "text")).alias("of"), F.max("y").alias("y"))
    once = of_id.groupBy(F.col("of.md5").alias("md5")).agg(F.max("of.text").alias("text"), F.max("y").alias("y"), F.min("id").alias("id"))
    sample = stored(once.repartition(24, "md5"))

    def terms(batches):
        for batch in batches:
            for at in range(0, len(batch), ROWS_AT_ONCE):
                some = batch.iloc[at : at + ROWS_AT_ONCE]
                of, term, n = term_counts(some["text"].tolist())
                ends = np.searchsorted(of, np.arange(len(some) + 1))
                cuts = [slice(a, b) for a, b in zip(ends, ends[1:], strict=False)]
                if any(x.stop - x.start > 3 * MAX_TERMS for x in cuts):
                    raise ValueError(f"a labelled text of more than {MAX_TERMS} distinct words")
                yield pd.DataFrame({"md5": some["md5"].to_numpy(), "y": some["y"].to_numpy(), "f": [term[x].tobytes() for x in cuts], "n": [n[x].astype(np.uint32).tobytes() for x in cuts]})

    rows = sample.select("md5", "y", "text").mapInPandas(terms, "md5 string, y int, f binary, n binary").join(sample.select("md5", "id"), "md5").toArrow().sort_by("md5")  # packed: 12 bytes a term
    columns = [rows.column(c) for c in ("id", "md5", "f", "n", "y")]
    examples = [(i.as_py(), bytes.fromhex(md5.as_py()), np.frombuffer(f.as_buffer(), dtype=np.uint64), np.frombuffer(n.as_buffer(), dtype=np.uint32), y.as_py()) for i, md5, f, n, y in zip(*columns, strict=True)]
    nt, nc = sum(y for *_, y in examples), sum(1 - y for *_, y in examples)
    every = np.unique(np.concatenate([x[2] for x in examples])) if examples else np.empty(0, dtype=np.uint64)
    held = [np.zeros(len(every), dtype=np.int64) for _ in (0, 1)]
    for _, _, f, _, y in examples:
        held[y][np.searchsorted(every, f)] += 1
    z = relevance(held[1], held[0], nt, nc) if nt and nc else np.zeros(len(every))

    # beginnings stay where they tell the labels apart; words all stay
    stay = (every & np.uint64(1) == 1) | (z >= LEAST_Z)
    known_terms, z = every[stay], z[stay]
    sent = docs.sparkSession.sparkContext.broadcast(known_terms)

    def document_counts(batches):
        vocabulary = sent.value
        total, n = np.zeros(len(vocabulary), dtype=np.int64), 0
        for batch in batches:
            n += len(batch)
            for at in range(0, len(batch), ROWS_AT_ONCE):
                _, term, _ = term_counts(batch["text"].iloc[at : at + ROWS_AT_ONCE].tolist(), vocabulary)
                total += np.bincount(term.astype(np.int64), minlength=len(vocabulary))
        seen = np.flatnonzero(total)
        yield pd.DataFrame({"i": np.concatenate([[-1], seen]), "n": np.concatenate([[n], total[seen]])})

    summed = text.select("text").mapInPandas(document_counts, "i int, n long").groupBy("i").agg(F.sum("n").alias("n")).toArrow()
    df = np.zeros(len(known_terms) + 1, dtype=np.int64)  # the last one: all documents
    df[summed.column("i").to_numpy()] = summed.column("n").to_numpy()
    idf = np.log((1 + df[-1]) / (1 + df[:-1])) + 1
    factor = idf * np.clip((z - LEAST_Z) / (FULL_Z - LEAST_Z), FLOOR, 1.0) if len(known_terms) else np.zeros(0)
    placed = []
    for doc, md5, f, n, y in examples:
        at = np.minimum(np.searchsorted(known_terms, f), max(len(known_terms) - 1, 0))
        on = known_terms[at] == f if len(known_terms) else np.zeros(len(f), dtype=bool)
        placed.append((doc, md5, at[on], n[on], y))
    balance = tuple(totals.get(y, 0) / max(1, min(totals.get(y, 0), max_examples // 2)) for y in (0, 1))
    return Model(known_terms, factor, placed, balance)


def scored(docs: DataFrame, model: Model, text_col: str = "text", score_col: str = "score", evidence_col: str | None = None) -> DataFrame:
    """docs with the score of each row's whole text and, on request, its neighbours (example id as text, similarity)."""
    clash = [c for c in (score_col, evidence_col) if c in docs.columns]
    if clash:
        raise ValueError(f"the documents have a column {clash[0]} already: name another")
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(texts):
        for batch in texts:
            got = [x for at in range(0, len(batch), ROWS_AT_ONCE) for x in sent.value.scores(batch.iloc[at : at + ROWS_AT_ONCE].tolist())]
            scores = [s for s, _ in got]
            yield pd.DataFrame({"score": scores, "evidence": [[{"example": str(e), "similarity": s} for s, e in near] for _, near in got]}) if evidence_col else pd.Series(scores, dtype=float)

    schema = "struct<score: double, evidence: array<struct<example: string, similarity: double>>>" if evidence_col else "double"
    run.__annotations__ = {"texts": Iterator[pd.Series], "return": Iterator[pd.DataFrame if evidence_col else pd.Series]}
    value = F.pandas_udf(run, schema)(F.coalesce(F.col(text_col), F.lit("")))
    if not evidence_col:
        return docs.withColumn(score_col, value)
    own = next(f"_{k}" for k in range(len(docs.columns) + 1) if f"_{k}" not in docs.columns)
    return docs.withColumn(own, value).withColumn(score_col, F.col(own)["score"]).withColumn(evidence_col, F.col(own)["evidence"]).drop(own)


QUERY = "op3_block_max_toxicity"


def query(spark, sf_dir):
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    model = fit(docs, labels)
    return scored(docs.select("doc_id", "text"), model).select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= CUT_OFF).cast("int").alias("predicted"))
