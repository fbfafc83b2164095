import base64
import hashlib
import random
import re
from collections import defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from imprecise_trends.llm import bpe, common, exact_dedup, hnsw, license_scan, mixing, personal_data, prob_minhash, texts, token_counts, toxicity, warc

DOCS = "doc_id long, text string, lang string, source string, n_chars long, size int, source_size int"
ROWS = [(1, None), (2, ""), (3, "Hello World"), (4, "hello world"), (4, "hello world"), (None, "hello world"), (5, "x " * 5000), (6, "a\nb <|endoftext|> c"), (7, "é" * 300), (None, None)]


@pytest.fixture
def docs(spark):
    return spark.createDataFrame([(i, t, "en" if i else None, None if i == 3 else "s" if i and i % 2 else "", None, 1, 2) for i, t in ROWS], DOCS)


@pytest.fixture
def empty(spark):
    return spark.createDataFrame([], DOCS)


def test_exact_dedup(docs, empty):
    got = {(r["doc_id"], r["text_sha256"]): r for r in exact_dedup.annotate(docs).collect()}
    hello = hashlib.sha256(b"hello world").hexdigest()
    assert got[3, hello]["keep_id"] == 4 and got[3, hello]["group_size"] == 4 and not got[3, hello]["kept"]
    assert exact_dedup.deduplicate(docs).count() == 5 and exact_dedup.deduplicate(docs).columns == docs.columns
    assert exact_dedup.annotate(empty).count() == 0


def test_mixing(docs, empty, spark):
    got = mixing.mix(docs).collect()
    assert len(got) == len(ROWS) and all(r["copies"] <= 3 for r in got)
    assert mixing.mix(empty).count() == 0
    many = spark.range(4000).selectExpr("id as doc_id", "repeat('w ', int(1 + id % 37)) as text", "concat('s', id % 3 * id % 2) as source")
    by = mixing.mix(many).groupBy("source_size", "target").agg(F.sum(F.col("copies") * F.col("size")).alias("taken")).collect()
    assert all(abs(r["taken"] - r["target"]) <= 0.02 * r["target"] + 40 for r in by)
    assert abs(sum(r["target"] for r in by) - sum(r["source_size"] for r in by)) < 1


def test_bpe_equals_library(docs, empty):
    from imprecise_trends import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rng = random.Random(1)
    texts = [t or "" for _, t in ROWS] + ["".join(rng.choice("aeinst  \n'ßé日.,0") for _ in range(200)) for _ in range(200)]
    coder = bpe.coder(bpe.read_vocabulary())
    for t, ids in zip(texts, coder.encode_many(texts), strict=True):
        want = library.encode(t, add_special_tokens=False).ids
        assert np.frombuffer(ids, dtype="<u4").tolist() == want and coder.decode(ids) == library.decode(want, skip_special_tokens=False)
    assert bpe.encode(docs).count() == len(ROWS) and bpe.encode(empty).count() == 0


def test_words_in_use_outlive_a_full_memo():
    data = bpe.read_vocabulary()
    small, whole = bpe.ByteBpe(data, memo_rows=4), bpe.coder(data)
    texts = [f"zzqx w{chr(97 + k)}yt" for k in range(12)]
    assert [small.encode(t) for t in texts] == [whole.encode(t) for t in texts]
    assert small.checked == 1 + len(texts)  # each word is learnt once, though three times as many as the memo holds
    assert max(map(len, (small.memo, small.older))) <= 4


def test_token_counts(docs):
    from imprecise_trends import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    text = "One line here\n\nand 日本 another\nlast"
    coder = bpe.coder(bpe.read_vocabulary())
    lengths = coder.token_len[np.frombuffer(coder.encode(text), dtype="<u4")]
    counts, _ = token_counts.attribute(lengths, token_counts.line_starts(text.encode()), len(text.encode()))
    want, starts = defaultdict(int), [0, *(m.end() for m in re.finditer("\n", text))]
    for a, _ in library.encode(text, add_special_tokens=False).offsets:
        want[max(k for k, s in enumerate(starts) if s <= a)] += 1
    assert counts.tolist() == [want[k] for k in range(len(starts))]
    for rule in ("last", "majority", "share"):
        assert abs(token_counts.attribute(lengths, token_counts.line_starts(text.encode()), len(text.encode()), rule)[0].sum() - len(lengths)) < 1e-9
    assert all(sum(r["section_tokens"]) == r["n_tokens"] for r in token_counts.count_tokens(docs).collect())


BIG = [2**60 + 1, 2**60 + 3, None, -(2**62) - 1]


def test_large_and_null_ids_stay_whole(spark, tmp_path):
    d = spark.createDataFrame([(i, f"text {k}") for k, i in enumerate(BIG)], "doc_id long, text string")
    for got in (bpe.encode(d), token_counts.count_tokens(d), token_counts.count_tokens(d, fields=["text", "doc_id"])):
        assert sorted(r["doc_id"] or 0 for r in got.collect()) == sorted(i or 0 for i in BIG)
    pages = spark.createDataFrame([(i, None, h) for i in BIG for h in ("same", "own" + str(i))], "page_id long, url string, html string")
    index = warc.write(pages, f"file://{tmp_path}/big")
    rows = warc.read(index, f"file://{tmp_path}/big").collect()
    assert len(rows) == 8 and sorted(r["page_id"] or 0 for r in rows) == sorted([i or 0 for i in BIG] * 2)
    first = min(i for i in BIG if i)
    assert sorted((r["page_id"] or 0, r["refers_to"]) for r in rows if r["record_type"] == "revisit") == sorted((i or 0, first) for i in BIG if i != first)


def test_warc_query_against_brute_force(spark, tmp_path):
    rng = random.Random(2)
    given = [(k, f"http://h/{k}", rng.choice([None, "", "a", "bé", "long " * 900])) for k in rng.sample(range(10**6), 300)]
    spark.createDataFrame(given, "page_id long, url string, html string").repartition(5).write.parquet(str(tmp_path / "pages.parquet"))
    least = {}
    for i, _, h in given:
        least[h or ""] = min(least.get(h or "", i), i)
    want = {}
    for i, _, h in given:
        data, first = (h or "").encode(), least[h or ""]
        want[i] = (len(data), base64.b32encode(hashlib.sha1(data).digest()).decode(), "response" if i == first else "revisit", None if i == first else first)
    assert {r["page_id"]: tuple(r)[1:] for r in warc.query(spark, str(tmp_path)).collect()} == want


def test_token_count_query_against_brute_force(spark, tmp_path):
    from imprecise_trends import _tokenizer_assets
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    rng = random.Random(9)
    texts = [None, "", "\n", "a\n\n\n b", "日本\n語 é", *("".join(rng.choice("ab cé\n日 .") for _ in range(rng.randint(1, 400))) for _ in range(60))]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    for r in token_counts.query(spark, str(tmp_path)).collect():
        data = (texts[r["doc_id"]] or "").encode()
        starts = [0, *(k + 1 for k, c in enumerate(data[:-1]) if c == 10)]
        lengths = [len(coder_bytes(library, i)) for i in library.encode(texts[r["doc_id"]] or "", add_special_tokens=False).ids]
        counts, at, crossing = [0] * len(starts), 0, 0
        for n in lengths:
            head, tail = (max(k for k, s in enumerate(starts) if s <= x) for x in (at, at + n - 1))
            counts[head] += 1
            crossing += head != tail
            at += n
        assert (r["n_tokens"], r["n_sections"], r["n_crossing"], r["section_starts"], r["section_tokens"]) == (len(lengths), len(starts), crossing, starts, counts)


def coder_bytes(library, token):
    return bpe.coder(bpe.read_vocabulary()).token_bytes[token]


def test_mix_does_not_depend_on_partitions(spark):
    rows = [(None if k % 3 else 7, "w " * (k % 41), "s" if k % 2 else None) for k in range(900)]
    d = spark.createDataFrame(rows, "doc_id long, text string, source string")
    bags = [sorted((str(r["row"]), r["size"], r["copies"]) for r in mixing.mix(d.repartition(n)).collect()) for n in (1, 7)]
    assert bags[0] == bags[1]


def test_warc_round_trip(spark, tmp_path):
    pages = spark.createDataFrame([(1, "http://a b/é", "<p>x</p>"), (2, None, "<p>x</p>"), (3, "u", None), (4, "u", ""), (5, "v", "long " * 9000)], "page_id long, url string, html string")
    index = warc.write(pages, f"file://{tmp_path}/w")
    got = {r["page_id"]: r for r in warc.read(index, f"file://{tmp_path}/w").collect()}
    assert [got[k]["record_type"] for k in (1, 2, 3, 4, 5)] == ["response", "revisit", "response", "revisit", "response"]
    assert got[2]["refers_to"] == 1 and got[2]["payload_bytes"] == 8 and bytes(got[5]["payload"]) == b"long " * 9000
    some = warc.read(index.where("page_id = 5"), f"file://{tmp_path}/w").collect()
    assert len(some) == 1
    assert warc.read(warc.write(pages.limit(0), f"file://{tmp_path}/e"), f"file://{tmp_path}/e").count() == 0


def test_licenses(spark, docs, empty):
    given = [(1, "cc by cc by nc. GENERAL public License\nfoo"), (2, "x\nReleased under the MIT License."), (3, "under the license"), (4, None)]
    got = {r["doc_id"]: r for r in license_scan.scan(spark.createDataFrame(given, "doc_id long, text string")).collect()}
    assert (got[1]["n_base"], got[1]["first_word"], got[1]["last_word"], got[1]["base_labels"]) == (3, 0, 5, "cc-by,gpl")
    assert got[2]["labels"] == "mit" and got[2]["first_word"] is None and got[3]["labels"] == "" and got[4]["n_words"] == 0
    assert license_scan.scan(docs).count() == len(ROWS) and license_scan.scan(empty).count() == 0


def test_license_windows(spark):
    mit, gpl = license_scan.TEMPLATES["mit"][1], license_scan.TEMPLATES["gpl-3.0"][1]
    far = (" " + " ".join(f"w{k}" for k in range(12)) + " ").join(mit.split())
    filler = " ".join(f"x{k}" for k in range(70))
    given = [(1, "\n# ".join(re.findall(r"(?:\S+ ?){1,8}", mit))), (2, f"{filler}\n{filler} " + gpl.replace(" it ", "\n * it ") + f"\n{filler}"), (3, far), (4, f"{filler} {mit} {filler}")]
    for shift in range(0, 100, 9):  # wherever block ends fall
        given.append((10 + shift, " ".join(["y"] * shift) + " " + mit.replace("charge", "charge\n")))
    got = {r["doc_id"]: r for r in license_scan.scan(spark.createDataFrame(given, "doc_id long, text string")).collect()}
    assert got[2]["base_labels"] == "gpl" and got[2]["labels"] == "gpl,gpl-3.0"
    assert got[3]["labels"] == "" and got[3]["score"] == 0
    assert all(got[k]["labels"] == "mit" and got[k]["score"] == 1 for k in got if k not in (2, 3))


def test_personal_data(spark, docs, empty):
    kinds = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}

    def luhn(d):
        return sum(int(c) if i % 2 == 0 else int(c) * 2 - 9 * (int(c) > 4) for i, c in enumerate(d[::-1])) % 10 == 0

    def good(k, v):
        d = re.sub("[^0-9]", "", v)
        return {"email": True, "ip": k == "ip" and all(int(x) <= 255 for x in v.split(".")), "card": 16 <= len(d) <= 19 and luhn(d), "phone": 8 <= len(d) <= 15}[k]

    rng = random.Random(5)
    parts = ["a@b.co", "x.y@m-1.example.com", "1.2.3.4", "256.1.1.1", "4111 1111 1111 1111", "4111-1111-1111-1112", "+1 (555) 555-0100", "+1-2", "日本", "é", " ", "call ", "@", ".", "7"]
    texts = ["".join(rng.choice(parts) for _ in range(12)) for _ in range(150)] + ["a" * 20000, "1" * 20000, None]
    got = {r["doc_id"]: r for r in personal_data.digest(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()}
    for i, t in enumerate(texts):
        spans = [f"{k}:{m.start()}:{m.end()}" for k, p in kinds.items() for m in re.finditer(p, t or "") if good(k, m[0])]
        assert got[i]["base_sha256"] == hashlib.sha256(",".join(spans).encode()).hexdigest(), t
        assert set(spans) <= set(got[i]["spans"].split(","))
    assert personal_data.digest(docs).count() == len(ROWS) and personal_data.digest(empty).count() == 0


def test_cards_written_digit_by_digit(spark):
    texts = ["pay " + sep.join("4111111111111111") + " now" for sep in (" ", "-", "")]
    got = personal_data.digest(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")).collect()
    assert {r["doc_id"]: r["n_card"] for r in got} == {0: 1, 1: 1, 2: 1}
    for r in got:
        span = f"card:4:{len(texts[r['doc_id']]) - 4}"
        assert span in r["spans"].split(",") and r["base_sha256"] == hashlib.sha256(span.encode()).hexdigest()


def test_few_edges_are_settled_without_rounds(spark):
    rng = random.Random(3)
    edges = spark.createDataFrame([(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(k, k + 1) for k in range(400, 460)], "a long, b long")
    few = common.components(edges, max_rounds=0, few=260).collect()
    assert sorted(few) == sorted(common.components(edges).collect())
    assert common.components(edges.where("false"), few=1).count() == 0


def test_skewed_joins_plan_no_second_way_without_heavy_keys(spark):
    rows = spark.range(5_000).select((F.col("id") % 2_500).alias("k"), "id")
    side = spark.range(2_000).select(F.col("id").alias("k"), (F.col("id") * 3).alias("v"))
    assert common.gathered(common.heavy_keys(rows, "k", 5_000)) is None
    plan = common.join_skewed(rows, side, "k", None)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join") == 1 and "Union" not in plan
    odd = rows.unionByName(spark.range(90).select(F.lit(7).cast("long").alias("k"), (F.col("id") + 9_000).alias("id"))).unionByName(spark.range(90).select(F.lit(2_400).cast("long").alias("k"), (F.col("id") + 9_900).alias("id")))
    heavy = common.gathered(common.heavy_keys(odd, "k", 5_180))
    assert {r["k"] for r in heavy.collect()} == {7, 2_400}
    for how in ("inner", "left"):
        assert sorted(map(tuple, common.join_skewed(odd, side, "k", heavy, how).select("id", F.coalesce("v", F.lit(-1))).collect())) == sorted(map(tuple, odd.join(side, "k", how).select("id", F.coalesce("v", F.lit(-1))).collect()))


def test_components(spark):
    rng = random.Random(2)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(k, k + 1) for k in range(400, 460)]
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in edges:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    got = {r["node"]: r["component"] for r in common.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: find(x) for x in got} and len(got) == len({x for e in edges if e[0] != e[1] for x in e})
    with pytest.raises(RuntimeError):
        common.components(spark.createDataFrame(edges, "a long, b long"), max_rounds=1)


def test_prob_minhash(spark, docs, empty):
    rng = random.Random(4)
    words = [f"w{k}" for k in range(500)]
    rows, n = [], 0
    for _ in range(30):
        base = [rng.choice(words) for _ in range(120)]
        for _ in range(rng.randint(1, 8)):
            copy = list(base)
            for _ in range(rng.randint(0, 4)):
                copy[rng.randrange(120)] = rng.choice(words)
            rows.append((n, " ".join(copy)))
            n += 1
    sets = dict(zip([i for i, _ in rows], map(prob_minhash.shingles, texts.words_of([t for _, t in rows])), strict=True))
    got = {r["doc_id"]: r["class_id"] for r in prob_minhash.annotate(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    linked = [(a, b) for a in sets for b in range(a) if prob_minhash.probability_jaccard(*sets[a], *sets[b]) >= 0.8]
    lost = sum(got[a] != got[b] for a, b in linked)
    assert lost <= 0.01 * len(linked)
    assert prob_minhash.annotate(docs).count() == len(ROWS) and prob_minhash.annotate(empty).count() == 0
    assert prob_minhash.deduplicate(docs).count() == 5 and prob_minhash.deduplicate(docs).columns == docs.columns


def test_sketch_estimates_similarity():
    rng = np.random.default_rng(1)
    h = rng.integers(1, 2**63, 400).astype(np.uint64)
    a, b = np.sort(h[:330]), np.sort(h[60:])
    ca, cb = rng.integers(1, 5, 330), rng.integers(1, 5, 340)
    same = np.mean(prob_minhash.sketch(a, prob_minhash.weights(ca), 4000) == prob_minhash.sketch(b, prob_minhash.weights(cb), 4000))
    assert abs(same - prob_minhash.probability_jaccard(a, ca, b, cb)) < 0.03


def brute_force(ids, v):
    """n_links and component of each vector by all pairs."""
    x = np.array(v, dtype=float)
    x /= np.abs(x).max(axis=1, keepdims=True)
    near = (x @ x.T) / (np.linalg.norm(x, axis=1)[:, None] * np.linalg.norm(x, axis=1)[None, :]) >= 0.95
    root = list(range(len(ids)))

    def find(k):
        while root[k] != k:
            root[k] = root[root[k]]
            k = root[k]
        return k

    for i, j in np.argwhere(near).tolist():
        root[find(i)] = find(j)
    least = {}
    for k, i in enumerate(ids):
        least[find(k)] = min(least.get(find(k), i), i)
    return {i: (int(near[k].sum()) - 1, least[find(k)]) for k, i in enumerate(ids)}


def test_hnsw(spark, monkeypatch):
    monkeypatch.setattr(hnsw, "LEAST_ROWS", 200)  # several shards
    rng = np.random.default_rng(3)
    centres = rng.normal(size=(60, 16))
    v = [(centres[k % 60] + rng.normal(scale=0.08, size=16) * (k % 3)).tolist() for k in range(900)]
    v += [v[5]] * 40 + [[1e200] * 16, [2e200] * 16, [3e-200, *[0.0] * 15], [1e-200, *[0.0] * 15]]  # copies, and squares out of range
    ids = [int(i) for i in rng.permutation(5 * len(v))[: len(v)]]
    want = brute_force(ids, v)
    odd = [None, [0.0] * 16, [float("nan")] * 16, [1.0] * 4]
    rows = [*zip(ids, v, strict=True), *((10_000 + k, x) for k, x in enumerate(odd)), (None, [5.0, 1.0])]
    got = hnsw.annotate(spark.createDataFrame([(i, x, 0) for i, x in rows], "vec_id long, embedding array<double>, label int")).collect()
    assert len(got) == len(rows)
    by = {r["vec_id"]: r for r in got}
    assert sum(by[i]["n_links"] for i in ids) >= 0.99 * sum(n for n, _ in want.values()) and all(by[i]["n_links"] <= want[i][0] for i in ids)
    assert sum(by[i]["component_id"] == want[i][1] for i in ids) >= 0.99 * len(ids)
    assert all(by[i]["kept"] == (by[i]["component_id"] == i) for i in ids)
    assert all(by[k]["n_links"] == 0 and by[k]["kept"] for k in (10_000, 10_001, 10_002, 10_003))
    assert hnsw.annotate(spark.createDataFrame([], "vec_id long, embedding array<float>, label int")).count() == 0


def test_block_max_is_exact():
    rng = np.random.default_rng(2)
    vectors = []
    for _ in range(500):
        ids = np.sort(rng.choice(40, rng.integers(1, 6), replace=False))
        w = rng.random(len(ids))
        vectors.append((ids, w / np.linalg.norm(w)))
    index = toxicity.BlockMaxIndex(vectors, 40, 16)
    full = np.zeros((500, 40))
    for i, (ids, w) in enumerate(vectors):
        full[i, ids] = w
    for ids, w in vectors[:60]:
        sims = full[:, ids] @ w
        near = index.nearest(ids, w, 10)
        assert np.allclose([s for s, _ in near], np.sort(sims[sims > 0])[::-1][:10])
    assert index.visited < index.asked * index.n


def test_toxicity(spark, docs, empty):
    rng = random.Random(6)
    rows = [(i, " ".join([rng.choice("the of and to a in is".split()) for _ in range(40)] + ([f"rare{i}"] if i % 3 else []) + (["scum", "moron"] if i % 5 == 0 else [])), int(i % 5 == 0)) for i in range(600)]
    d = spark.createDataFrame([(i, t) for i, t, _ in rows], "doc_id long, text string")
    labels = spark.createDataFrame([(i, y) for i, _, y in rows] + [(None, 1), (3, None)], "doc_id long, toxic int")
    model = toxicity.fit(d, labels)
    got = {r["doc_id"]: r for r in toxicity.scored(d, model, evidence_col="evidence").collect()}
    assert all((got[i]["score"] >= 0.3) == bool(y) for i, _, y in rows)
    # neighbours by brute force over every term of every example, the text itself left out
    inside = [k for k in range(600) if model.own.get(hashlib.md5(rows[k][1].encode()).digest()) is not None]
    assert len(inside) == len(model.docs) > 400 and any(f"rare{k}" in rows[k][1] for k in inside)
    full = np.zeros((600, len(model.known)))
    text, term, n = toxicity.term_counts([t for _, t, _ in rows], model.known)
    full[text, term.astype(int)] = (1 + np.log(n)) * model.factor[term.astype(int)]
    full /= np.linalg.norm(full, axis=1, keepdims=True)
    for i in range(0, 600, 7):
        sims = np.sort(full[[k for k in inside if k != i]] @ full[i])[::-1][: toxicity.NEIGHBOURS]
        assert np.allclose([e["similarity"] for e in got[i]["evidence"]], sims[sims > 0], atol=1e-9)
        assert str(i) not in {e["example"] for e in got[i]["evidence"]}
    none = toxicity.fit(docs, labels.limit(0))
    assert all(r["score"] == 0 for r in toxicity.scored(docs, none).collect())
    assert toxicity.scored(empty, none).count() == 0
    named = d.limit(3).selectExpr("concat('doc ', doc_id) as doc_id", "text", "1 as _0", "2 as _got")
    assert toxicity.scored(named, model, evidence_col="evidence").columns == [*named.columns, "score", "evidence"]
    with pytest.raises(ValueError, match="already"):
        toxicity.scored(d.withColumn("score", F.lit(1)), model)
    odd = spark.createDataFrame([("a", None, 1), ("b", "scum moron", 1), ("b", "scum moron", 1), (None, "the", 0)], "doc_id string, text string, y int")
    assert toxicity.scored(odd, toxicity.fit(odd, odd.selectExpr("doc_id", "y as toxic"))).count() == 4


def test_pipeline_stages(spark, small):
    import corpus_pipeline

    docs = spark.read.parquet(f"{small}/documents.parquet")
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        kept = common.stored(stage(spark, docs, small))
        if k < 4:
            assert kept.columns == docs.columns
        if k in (0, 1, 2):
            assert 0.5 * docs.count() < kept.count() <= docs.count() and kept.join(docs, "doc_id", "left_anti").count() == 0
        docs = kept


def test_pipeline_against_brute_force(spark, tmp_path):
    import duckdb
    from imprecise_trends import _tokenizer_assets
    from tokenizers import Tokenizer

    import corpus_pipeline

    rng = random.Random(12)
    usual = [f"word{k}" for k in range(300)]
    texts = []
    for k in range(140):
        own = [rng.choice(usual) for _ in range(60)]
        texts.append(" ".join(own + (["scum", "moron"] * 2 if k % 6 == 0 else [])))
        if k % 5 == 1:  # near copies, and a copy in capitals
            texts += [" ".join([*own[:59], f"last{j}"]) for j in range(3)] + [" ".join(own).upper()]
    rows = [(i, t, "en", f"s{i % 3}" if i % 7 else None, None) for i, t in enumerate([*texts, None, "", "short one"])] + [(None, "no id here", None, "s1", 3), (7, texts[7], "en", "s1", None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").withColumn("_score0", F.lit(1))
    spark.createDataFrame([(i, int("scum" in (t or ""))) for i, t, *_ in rows], "doc_id long, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    stages, sf = dict(corpus_pipeline.STAGES), str(tmp_path)

    def bag(df):
        return sorted((str(r["doc_id"]), str(r["text"]), str(r["source"])) for r in df.collect())

    kept = common.stored(stages["toxicity"](spark, docs, sf))
    assert kept.columns == docs.columns
    assert bag(kept) == sorted((str(i), str(t), str(s)) for i, t, _, s, _ in rows if "scum" not in (t or ""))

    groups = {}
    for r in kept.collect():
        groups.setdefault((r["text"] or "").translate(str.maketrans(common.UPPER, common.LOWER)), []).append(r)
    want = [max((r["doc_id"] is not None, r["doc_id"] or 0) for r in g) for g in groups.values()]
    once = common.stored(stages["exact dedup"](spark, kept, sf))
    assert sorted((r["doc_id"] is not None, r["doc_id"] or 0) for r in once.collect()) == sorted(want)

    given = once.collect()
    sets = list(map(prob_minhash.shingles, texts_of(given)))
    root = list(range(len(given)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for a in range(len(given)):
        for b in range(a):
            if prob_minhash.probability_jaccard(*sets[a], *sets[b]) >= 0.8:
                root[find(a)] = find(b)
    least = {}
    for k, r in enumerate(given):
        key = (r["doc_id"] is None, r["doc_id"] or 0)
        least[find(k)] = min(least.get(find(k), key), key)
    far = common.stored(stages["near dedup"](spark, once, sf))
    assert sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in far.collect()) == sorted(least.values())
    assert len(least) < len(given) - 20

    con = duckdb.connect()
    con.execute("create table documents as select * from (values " + ", ".join("(" + ", ".join("null" if v is None else str(v) if isinstance(v, int) else "'" + v + "'" for v in (r["doc_id"], r["text"], r["source"])) + ")" for r in far.collect()) + ") as t(doc_id, text, source)")
    taken = {i: (n, source, target) for i, n, source, target in con.execute(f"select doc_id, case when size > 0 then taken // size else 0 end, source_size, target from ({mixing.ORACLE})").fetchall()}
    mixed_docs = common.stored(stages["source mixing"](spark, far, sf))
    got = {}
    for r in mixed_docs.collect():
        got[r["doc_id"]] = got.get(r["doc_id"], 0) + 1
    per = lambda copies, source: sum(n * len((r["text"] or "").split()) for r in far.collect() if r["source"] == source for n in [copies.get(r["doc_id"], 0)])
    for source in (None, "s0", "s1", "s2"):  # ties in the order may fall otherwise, the words taken may not differ by more than a document or two
        assert abs(per(got, source) - per({i: n for i, (n, *_) in taken.items()}, source)) <= 130
    assert max(got.values()) <= 3 and mixed_docs.columns == docs.columns

    library = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    text_of = {r["doc_id"]: r["text"] or "" for r in far.collect()}
    for r in stages["encoding"](spark, mixed_docs, sf).collect():
        ids = library.encode(text_of[r["doc_id"]], add_special_tokens=False).ids
        assert r["n_tokens"] == len(ids) and r["ids_sha256"] == hashlib.sha256(np.array(ids, dtype="<u4").tobytes()).hexdigest()
    none = docs.limit(0)
    for name in ("exact dedup", "near dedup", "source mixing", "encoding"):
        assert stages[name](spark, none, sf).count() == 0


def texts_of(rows):
    return texts.words_of([r["text"] for r in rows])
