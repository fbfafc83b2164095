"""Personal data by weak supervision.

Candidate spans come from patterns: the base kinds (email, ip, card, phone), their matches that fail the
base checks, and further kinds (ssn, iban, tel). Six labelers vote on each span, for (2), against (1) or not
at all (0): strict form, checksum or range, gazetteer of domains, issuers and calling codes, words before
it, its borders, and its length. Expectation-maximisation over the counts of vote patterns (3^6 at most)
estimates each labeler's reliability; its posteriors are the soft labels of the final span classifier, a
naive Bayes model over span features that are not votes: kind, number of digits, neighbouring
characters and share of digits. A span is reported if the classifier's probability, together with the votes', is at least
one half; base spans that pass their own checks are always reported.

All of it is DataFrame functions: both models are one row each, read as scalar subqueries. Offsets are code
points. They come from the lengths of the gaps between matches, summed by a window over one document and kind.

Cases: a null text is empty and has no spans. Null and repeated ids keep a row each. Patterns avoid
backtracking that grows with a text, so texts of any length are read whole. An empty table gives an empty
result. Other columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

ROUNDS = 25


@dataclass(frozen=True)
class Kind:
    name: str
    pattern: str  # as Java's regex; possessive where the plain form can't give anything back
    hint: str  # a text without this has no match
    base: bool


# Patterns and their order.
KINDS = [
    Kind("email", r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++", "@", True),
    Kind("ip", r"(?:(?<![0-9])|\G)[0-9]++(?:\.[0-9]++){3}", "[0-9]\\.[0-9]", True),
    Kind("card", r"[0-9](?=(?:[ -]?[0-9]){15})[0-9]*+(?:[ -][0-9]++)*+", "[0-9][ -]?[0-9]", True),
    Kind("phone", r"\+[0-9][ ().0-9-]+[0-9]", "\\+[0-9]", True),
    Kind("ssn", r"(?<![0-9A-Za-z+ -])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])|(?<=[a-z:] )[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])", "[0-9]{3}-[0-9]{2}-", False),
    Kind("iban", r"(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![0-9A-Za-z])", "[A-Z]{2}[0-9]{2}", False),
    Kind("tel", r"(?<!\+[0-9]{1,3}[ .-]{0,1})(?<![0-9A-Za-z+(.-])\(?[0-9]{3}\)?[ .-][0-9]{3}[.-][0-9]{4}(?![0-9A-Za-z.-])", "[0-9]{3}[.-][0-9]{4}", False),
]
DOMAINS = ["com", "org", "net", "edu", "gov", "info", "io", "de", "fr", "es", "uk", "eu", "it", "nl", "ch", "at"]
CONTEXT = r"(?i)\b(e-?mail|mail|contact|call|phone|tel|fax|mobile|card|visa|iban|account|ip|host|address|ssn|social security|reach|write)\b[^a-z]*$"
AGAINST = r"(?i)(\b(version|isbn|order|invoice|sku|ref|build|no)\.?|#|=)\s*[\"']?$"
LABELERS = 6


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn(digits: Column) -> Column:
    """Whether a string of digits passes the Luhn check."""
    turned = F.split(F.reverse(digits), "")
    each = F.transform(turned, lambda d, i: F.when(i % 2 == 0, F.coalesce(d.try_cast("int"), F.lit(0))).otherwise(
        F.coalesce(d.try_cast("int"), F.lit(0)) * 2 - F.when(F.coalesce(d.try_cast("int"), F.lit(0)) > 4, 9).otherwise(0)))
    return F.aggregate(each, F.lit(0), lambda a, x: a + x) % 10 == 0


def small_octets(value: Column) -> Column:
    part = "0*(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])"
    return value.rlike(f"^{part}(?:\\.{part}){{3}}$")


def candidates(docs: DataFrame, id_col: str, text_col: str) -> tuple[DataFrame, DataFrame]:
    """(rid, id) of every row, and (rid, kind, kind_no, base, start, end, value, before, after) of every match."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    found = []
    for k in KINDS:
        hint = F.contains(text, F.lit(k.hint)) if k.hint == "@" else text.rlike(k.hint)
        matches = F.when(hint, F.regexp_extract_all(text, F.lit(k.pattern), F.lit(0))).otherwise(F.array().cast("array<string>"))
        found.append(matches.alias(f"m_{k.name}"))
    # matches first, gaps only where there is a match
    rows = docs.select(F.col(id_col).alias("id"), text.alias("text"), *found).withColumn("rid", F.monotonically_increasing_id())
    per_kind = []
    for k in KINDS:
        m = F.col(f"m_{k.name}")
        gaps = F.when(F.size(m) > 0, F.transform(F.split(F.col("text"), k.pattern, -1), lambda g: F.struct(F.length(g).alias("n"), F.right(g, F.lit(40)).alias("tail"), F.left(g, F.lit(1)).alias("head"))))
        per_kind.append(F.when(F.size(m) > 0, F.struct(m.alias("m"), gaps.alias("g"))).alias(k.name))
    narrow = cut(rows.select("rid", "id", *per_kind))
    spans = None
    for no, k in enumerate(KINDS):
        got = narrow.where(F.col(k.name).isNotNull()).select("rid", F.posexplode(F.arrays_zip(F.col(f"{k.name}.m").alias("value"), F.col(f"{k.name}.g").alias("gap"), F.slice(F.col(f"{k.name}.g"), F.lit(2), F.size(F.col(f"{k.name}.m"))).alias("next"))).alias("i", "x"))
        got = got.where("x.value is not null").select("rid", "i", F.lit(k.name).alias("kind"), F.lit(no).alias("kind_no"), F.lit(k.base).alias("base"), F.col("x.value").alias("value"), F.col("x.gap.n").alias("gap"), F.col("x.gap.tail").alias("before"), F.col("x.next.head").alias("after"))
        spans = got if spans is None else spans.unionByName(got)
    upto = Window.partitionBy("rid", "kind_no").orderBy("i").rowsBetween(Window.unboundedPreceding, 0)
    spans = spans.withColumn("end", F.sum(F.col("gap") + F.length("value")).over(upto)).withColumn("start", F.col("end") - F.length("value"))
    return narrow.select("rid", "id"), spans


def voted(spans: DataFrame) -> DataFrame:
    """Adds passes (the base checks) and votes (array of 0, 1, 2)."""
    v, kind, digits = F.col("value"), F.col("kind"), _digits(F.col("value"))
    n = F.length(digits)
    yes = lambda cond: F.when(cond, 2).otherwise(1)
    is_luhn = F.when((n >= 12) & (n <= 19), luhn(digits)).otherwise(F.lit(False))
    passes = (F.when(kind == "ip", small_octets(v)).when(kind == "card", n.between(16, 19) & is_luhn).when(kind == "phone", n.between(8, 15)).when(kind == "email", F.lit(True)).otherwise(F.lit(False)))
    strict = (F.when(kind == "email", yes(v.rlike(r"^[A-Za-z0-9][A-Za-z0-9._%+-]*@(?:[A-Za-z0-9-]+\.)+[A-Za-z]{2,}$"))).when(kind == "ssn", yes(~v.rlike("^(000|666|9)|-00-|-0000$")))
              .when(kind == "iban", yes(F.length(F.replace(v, F.lit(" "), F.lit(""))).between(15, 34))).when(kind == "tel", yes(~v.rlike(r"^\(?[01]"))).otherwise(yes(F.col("passes"))))
    checks = F.when(kind == "card", yes(is_luhn)).when(kind == "ip", yes(small_octets(v) & ~v.rlike("^(0|127|255)\\."))).otherwise(F.lit(0))
    gazetteer = (F.when(kind == "email", F.when(F.lower(F.regexp_extract(v, r"([A-Za-z0-9-]+)$", 1)).isin(DOMAINS), 2).otherwise(0))
                 .when(kind == "card", yes(digits.rlike("^(4|5[1-5]|2[2-7]|34|37|6011|65|35)"))).when(kind == "phone", F.when(v.rlike(r"^\+(1|7|3[0-9]|4[0-9]|5[1-8]|6[0-6]|8[1246]|9[0-58])"), 2).otherwise(0)).otherwise(F.lit(0)))
    context = F.when(F.col("before").rlike(AGAINST), 1).when(F.col("before").rlike(CONTEXT), 2).otherwise(0)
    borders = yes(~F.right(F.col("before"), F.lit(1)).rlike("[A-Za-z0-9]") & ~F.coalesce(F.col("after"), F.lit("")).rlike("[A-Za-z0-9]"))
    usual = F.when(kind == "email", yes(F.length(v).between(6, 64))).when(kind == "phone", yes(n.between(10, 13))).when(kind == "card", yes(n == 16)).when(kind == "ip", yes(F.length(v).between(7, 15))).otherwise(F.lit(0))
    spans = spans.withColumn("passes", F.col("base") & passes)
    votes = F.array(*(F.coalesce(x, F.lit(0)).cast("int") for x in (strict, checks, gazetteer, context, borders, usual)))
    features = F.array(
        F.concat(F.lit("kind="), kind), F.concat(F.lit("digits="), F.least(n, F.lit(20)).cast("string")),
        F.concat(F.lit("left="), _char(F.right(F.col("before"), F.lit(1)))), F.concat(F.lit("right="), _char(F.coalesce(F.col("after"), F.lit("")))),
        F.concat(F.lit("share="), F.floor(4 * n / F.length(v)).cast("string")))
    return spans.withColumn("votes", votes).withColumn("features", features)


def _char(c: Column) -> Column:
    return F.when(c == "", "none").when(c.rlike("[0-9]"), "digit").when(c.rlike("\\s"), "space").when(c.rlike("[A-Za-z]"), "letter").otherwise("other")


def reliabilities(spans: DataFrame, rounds: int = ROUNDS) -> DataFrame:
    """One row: prior, and for each labeler and vote the log of how much likelier it is for a true span.

    Expectation-maximisation over vote-pattern counts, at most 3^6 of them, inside one expression.
    """
    at = F.transform("votes", lambda v, i: i * 3 + v)
    patterns = spans.groupBy(at.alias("at")).agg(F.count("*").cast("double").alias("n"))
    patterns = patterns.agg(F.collect_list(F.struct("at", "n")).alias("patterns"))
    slots = F.sequence(F.lit(0), F.lit(3 * LABELERS - 1))
    start = F.struct(F.lit(0.7).alias("prior"), F.transform(slots, lambda s: F.when(s % 3 == 2, F.lit(1.0)).when(s % 3 == 1, F.lit(-1.0)).otherwise(F.lit(0.0))).alias("weight"))

    def posterior(model: Column, cells: Column) -> Column:
        lean = F.aggregate(cells, F.log(model["prior"] / (1 - model["prior"])), lambda a, s: a + F.get(model["weight"], s))
        return 1 / (1 + F.exp(-lean))

    def step(model: Column, _: Column) -> Column:
        soft = F.transform(F.col("patterns"), lambda p: F.struct(p["at"].alias("at"), (p["n"] * posterior(model, p["at"])).alias("true"), (p["n"] * (1 - posterior(model, p["at"]))).alias("false")))

        def maximised(e: Column) -> Column:
            total = lambda name: F.aggregate(e, F.lit(0.0), lambda a, p: a + p[name])
            held = lambda name, s: F.aggregate(e, F.lit(0.0), lambda a, p: a + F.when(F.array_contains(p["at"], s), p[name]).otherwise(0.0))
            t, f = total("true"), total("false")
            return F.struct(((t + 1) / (t + f + 2)).alias("prior"), F.transform(slots, lambda s: F.log((held("true", s) + 1) / (t + 3)) - F.log((held("false", s) + 1) / (f + 3))).alias("weight"))

        return F.get(F.transform(F.array(soft), maximised), F.lit(0))

    return patterns.select(F.aggregate(F.sequence(F.lit(1), F.lit(rounds)), start, step).alias("model"))


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", rounds: int = ROUNDS) -> tuple[DataFrame, DataFrame]:
    """(rid, id) of every row of docs, and the reported spans: rid, kind, kind_no, start, end, value, passes, probability."""
    rows, spans = candidates(docs, id_col, text_col)
    spans = cut(voted(spans))
    model = cut(reliabilities(spans, rounds)).scalar()
    lean = F.aggregate(F.transform("votes", lambda v, i: i * 3 + v), F.log(F.col("model.prior") / (1 - F.col("model.prior"))), lambda a, s: a + F.get(F.col("model.weight"), s))
    spans = spans.withColumn("model", model).withColumn("lean", lean).withColumn("soft", 1 / (1 + F.exp(-F.col("lean")))).drop("model")
    # the final classifier: naive Bayes over features, from the soft labels; its rows are the features' few values
    sums = spans.select("soft", F.explode("features").alias("feature")).groupBy("feature").agg(F.sum("soft").alias("t"), F.sum(1 - F.col("soft")).alias("f"))
    every = F.greatest(F.sum("soft"), F.lit(0.0)).alias("t"), F.sum(1 - F.col("soft")).alias("f")
    total = spans.agg(*every).select(F.struct("t", "f").alias("s"))
    weights = sums.withColumn("all", cut(total).scalar()).select("feature", (F.log((F.col("t") + 1) / (F.col("all.t") + 2)) - F.log((F.col("f") + 1) / (F.col("all.f") + 2))).alias("w"))
    table = cut(weights.agg(F.map_from_entries(F.collect_list(F.struct("feature", "w"))).alias("w"))).scalar()
    spans = spans.withColumn("table", table).withColumn("own", F.aggregate("features", F.col("lean"), lambda a, f: a + F.coalesce(F.element_at("table", f), F.lit(0.0))))
    spans = spans.withColumn("probability", 1 / (1 + F.exp(-F.col("own"))))
    return rows, spans.where("passes or probability >= 0.5").select("rid", "kind", "kind_no", "start", "end", "value", "passes", "probability")


def redact(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(rid, id, spans): the spans of each row that has some, in order of kind and start, for masking or review."""
    rows, spans = scan(docs, id_col, text_col)
    kept = spans.groupBy("rid").agg(F.array_sort(F.collect_list(F.struct("kind_no", "start", "end", "kind", "value", "probability"))).alias("spans"))
    return rows.join(kept, "rid")


def digest(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_email, n_ip, n_card, n_phone, base_sha256, spans), one row per row of docs."""
    rows, spans = scan(docs, id_col, text_col)
    kept = spans.groupBy("rid").agg(F.array_sort(F.collect_list(F.struct("kind_no", "start", "end", "kind", "passes"))).alias("all"))
    label = lambda x: F.concat_ws(":", x["kind"], x["start"].cast("string"), x["end"].cast("string"))
    every = F.coalesce(F.col("all"), F.array().cast("array<struct<kind_no:int,start:bigint,end:bigint,kind:string,passes:boolean>>"))
    passed = F.filter(every, lambda x: x["passes"])
    count = lambda kind: F.size(F.filter(passed, lambda x: x["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return rows.join(kept, "rid", "left").select(
        F.col("id").alias(id_col), *map(count, ("email", "ip", "card", "phone")),
        F.sha2(F.array_join(F.transform(passed, label), ","), 256).alias("base_sha256"),
        F.array_join(F.transform(every, label), ",").alias("spans"))


QUERY = "op6_weak_supervision_pii"


def query(spark, sf_dir):
    return digest(spark.read.parquet(f"{sf_dir}/documents.parquet"))
