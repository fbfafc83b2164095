"""License scan: phrase places, and an exact set-similarity join of text blocks with license templates.

A text matches a template if some window of its words, twice as many as the template has, holds at least
ceil(threshold x n) of the template's n distinct words. Windows run over line ends, so a wrapped notice is found,
and words that lie further apart on one line are not a notice. Blocks overlap so that each window lies whole in
one; those that hold enough words of no template at all are left out early. Before that, a text is looked at as a whole: a match
leaves out n - need words at most, so of any n - need + 1 words of a template it holds one, and a text without any of the longest
such words of some template is done. The join is exact: words are put in one global order, rarest first, by the
number of blocks left of the whole corpus that hold them; a matching block must share one of the template's
first n - need + 1 words, and must do so within its own prefix (prefix filter); it must have `need` words
at all (length filter); and the words from the shared one on must suffice on both sides (positional
filter). What passes is verified by the greatest overlap of its windows. Words in no template cannot add to an overlap, so
blocks are first reduced to template words, which bounds every broadcast by the templates.

All of it is DataFrame functions. Cases: a null text is empty: no words, places or labels, score 0. Null and
repeated ids keep a row each. Texts are read whole. An empty table gives an
empty result. Other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import ascii_lower, cut

THRESHOLD = 0.85
# Phrases of the base scan, and the wording of well-known license notices.
PHRASES = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}
TEMPLATES = {
    "mit": ["released under the mit license",
            "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"],
    "apache-2.0": ["licensed under the apache license version 2 0"],
    "bsd": ["redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"],
    "isc": ["permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted"],
    "gpl-3.0": ["this work is licensed under the gnu general public license version 3",
                "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license"],
    "mpl-2.0": ["this source code form is subject to the terms of the mozilla public license v 2 0"],
    "cc-by-nc": ["licensed under cc by nc 4 0"],
    "cc-by-sa": ["this work is licensed under a creative commons attribution sharealike 4 0 international license"],
}
SEPARATORS = "[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"
SPREAD = 2  # words of a window for each word of the template


def _need(n: int, threshold: float) -> int:
    return -int(-(n * threshold) // 1)


def _spaces(text: Column) -> Column:
    return F.length(text) - F.length(F.replace(text, F.lit(" "), F.lit("")))


def base_columns(low: Column) -> dict[str, Column]:
    """Word count, phrase places, first and last place and labels, from the lower-cased text."""
    joined = F.trim(F.regexp_replace(low, SEPARATORS, " "))
    padded = F.concat(F.lit(" "), joined, F.lit(" "))
    n_words = F.when(joined == "", F.lit(0)).otherwise(_spaces(joined) + 1).cast("long")
    count, first, last, labels = [], [], [], []
    for phrase, label in PHRASES.items():
        whole = f" {phrase} "
        has = F.contains(padded, F.lit(whole))
        count.append(F.when(has, F.regexp_count(padded, F.lit(f" {phrase}(?= )"))).otherwise(0))
        first.append(F.when(has, _spaces(F.substring(padded, F.lit(1), F.instr(padded, whole) - 1))))
        back = F.reverse(padded)
        after = _spaces(F.substring(back, F.lit(1), F.instr(back, whole[::-1]) - 1))
        last.append(F.when(has, n_words - after - len(phrase.split())))
        labels.append(F.when(has, F.lit(label)))
    return {"n_words": n_words, "n_base": sum(count[1:], count[0]).cast("long"), "first_word": F.least(*first).cast("long"), "last_word": F.greatest(*last).cast("long"), "base": F.array_compact(F.array(*labels))}


def template_rows(templates: dict[str, list[str]], threshold: float) -> list[tuple[str, list[str], int, int, int]]:
    rows = []
    for label, texts in templates.items():
        for t in texts:
            words = sorted(set(t.split()))
            rows.append((label, words, len(words), _need(len(words), threshold), SPREAD * len(t.split())))
    return rows


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", templates: dict[str, list[str]] | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score), one row per row of docs.

    score is the highest containment of a template in a window, and 1 where a base phrase stands.
    """
    spark = docs.sparkSession
    rows = template_rows(templates or TEMPLATES, threshold)
    known = sorted({w for r in rows for w in r[1]})
    fewest = min(r[3] for r in rows)
    low = ascii_lower(F.col(text_col))
    anchors = sorted({w for r in rows for w in sorted(r[1], key=lambda w: (-len(w), w))[: r[2] - r[3] + 1]})
    may_hold = low.rlike("(?:^|[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F])(?:" + "|".join(anchors) + ")(?:$|[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F])")
    stride = max(r[4] for r in rows)
    given = spark.range(1).select(F.explode(F.array(*(F.struct(F.lit(k).alias("tid"), F.lit(r[0]).alias("label"), F.array(*map(F.lit, r[1])).alias("words"), F.lit(r[2]).alias("n"), F.lit(r[3]).alias("need"), F.lit(r[4]).alias("wide")) for k, r in enumerate(rows)))).alias("t")).select("t.*")

    def bound(value: Column, f) -> Column:
        """f of a value that is worked out once."""
        return F.get(F.transform(F.array(value), f), F.lit(0))

    def chunks(words: Column) -> Column:
        """Template words and their places, by `stride` words of text."""
        def chunk(k: Column) -> Column:
            return F.filter(F.transform(F.slice(words, k * stride + 1, F.lit(stride)), lambda w, i: F.when(w.isin(known), F.struct((k * stride + i).alias("at"), w.alias("word")))), lambda x: x.isNotNull())

        return F.transform(F.sequence(F.lit(0), F.floor((F.size(words) - 1) / stride).cast("int")), chunk)

    def paired(parts: Column) -> Column:
        return F.transform(F.sequence(F.lit(0), F.greatest(F.size(parts) - 2, F.lit(0))), lambda k: F.when(k + 1 < F.size(parts), F.concat(F.get(parts, k), F.get(parts, k + 1))).otherwise(F.get(parts, k)))

    def enough(block: Column) -> Column:
        some = lambda held: F.size(held) >= fewest
        of_any = lambda held: F.exists(F.array(*(F.struct(F.array(*map(F.lit, r[1])).alias("words"), F.lit(r[3]).alias("need")) for r in rows)), lambda t: F.size(F.array_intersect(held, t["words"])) >= t["need"])
        return bound(F.array_distinct(block["word"]), lambda held: some(held) & of_any(held))

    text_words = F.split(F.trim(F.regexp_replace(low, SEPARATORS, " ")), " ")
    blocks = F.when(may_hold, F.filter(bound(bound(text_words, chunks), paired), enough))
    per_doc = cut(docs.select(F.col(id_col).alias("id"), *(c.alias(k) for k, c in base_columns(low).items()), blocks.alias("blocks")).withColumn("rid", F.monotonically_increasing_id()))
    held = per_doc.where(F.size("blocks") > 0).select("rid", F.posexplode("blocks").alias("block", "words"))

    # the global order of the template words: blocks of the whole corpus that hold them, rarest first
    counted = held.select(F.explode(F.array_distinct("words.word")).alias("word")).groupBy("word").agg(F.count("*").alias("n"))
    vocabulary = spark.range(1).select(F.explode(F.array(*map(F.lit, known))).alias("word"))
    order = vocabulary.join(counted, "word", "left").select("word", F.row_number().over(Window.partitionBy(F.lit(1)).orderBy(F.coalesce("n", F.lit(0)), "word")).alias("rank"))
    order = cut(order)  # as many rows as the templates have words

    place = F.row_number().over(Window.partitionBy("tid").orderBy("rank")) - 1
    prefixes = (given.withColumn("word", F.explode("words")).join(F.broadcast(order), "word").withColumn("i", place)
                .where("i <= n - need").select("tid", "word", "i", "n", "need"))

    of_block = Window.partitionBy("rid", "block")
    placed = (held.select("rid", "block", F.array_distinct("words.word").alias("words")).select("rid", "block", F.size("words").alias("held"), F.explode("words").alias("word")).join(F.broadcast(order), "word")
              .withColumn("j", F.row_number().over(of_block.orderBy("rank")) - 1))
    passing = (placed.join(F.broadcast(prefixes), "word")
               .where("held >= need and j <= held - need and least(n - i, held - j) >= need")
               .select("rid", "block", "tid").distinct())
    def greatest_overlap(inside: Column) -> Column:
        window = lambda x: F.filter(inside, lambda y: (y["at"] >= x["at"]) & (y["at"] < x["at"] + F.col("wide")))
        return F.array_max(F.transform(inside, lambda x: F.size(F.array_distinct(window(x)["word"]))))

    overlap = bound(F.filter("words", lambda x: F.array_contains("template", x["word"])), greatest_overlap)
    matched = (passing.join(held, ["rid", "block"]).join(F.broadcast(given.withColumnRenamed("words", "template")), "tid")
               .withColumn("overlap", overlap).where("overlap >= need")
               .groupBy("rid").agg(F.collect_set("label").alias("found"), F.max(F.col("overlap") / F.col("n")).alias("contained")))
    empty = F.array().cast("array<string>")
    return per_doc.join(matched, "rid", "left").select(
        F.col("id").alias(id_col), "n_words", "n_base", "first_word", "last_word",
        F.array_join(F.array_sort("base"), ",").alias("base_labels"),
        F.array_join(F.array_sort(F.array_union("base", F.coalesce("found", empty))), ",").alias("labels"),
        F.greatest(F.coalesce("contained", F.lit(0.0)), F.when(F.col("n_base") > 0, F.lit(1.0)).otherwise(0.0)).alias("score"))


QUERY = "op4_license_set_similarity"
_VALUES = ", ".join(f"({k}, '{r[0]}', {r[1]}, {r[2]}, {r[3]}, {r[4]})" for k, r in enumerate(template_rows(TEMPLATES, THRESHOLD)))
_PLACES = " union all ".join(
    f"select rid, '{label}' as label, i - 1 as place from words, unnest(range(1, n_words + 1)) as s(i) where " + " and ".join(f"w[i + {k}] = '{x}'" for k, x in enumerate(phrase.split())) for phrase, label in PHRASES.items())
ORACLE = rf"""
with docs as (
  select row_number() over () as rid, doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as low from documents),
words as (select rid, doc_id, low, regexp_extract_all(low, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w, len(w) as n_words from docs),
places as ({_PLACES}),
base as (select rid, count(*) as n_base, min(place) as first_word, max(place) as last_word, list(distinct label) as b from places group by rid),
templates(tid, label, t, n, need, wide) as (values {_VALUES}),
stands as (select rid, i as pos, w[i] as word from words, unnest(range(1, n_words + 1)) as x(i)),
held as (select rid, tid, label, n, need, wide, pos, word from stands join (select *, unnest(t) as word from templates) using (word)),
many as (select rid, tid from held group by rid, tid, need having count(distinct word) >= need),
near as (select held.* from held join many using (rid, tid)),
windows as (select a.rid, a.label, a.n, a.need, a.tid, a.pos, count(distinct b.word) as overlap from near a join near b on a.rid = b.rid and a.tid = b.tid and b.pos >= a.pos and b.pos < a.pos + a.wide group by all),
matched as (select rid, list(distinct label) as m, max(overlap / n) as contained from windows where overlap >= need group by rid)
select doc_id, n_words, coalesce(n_base, 0) as n_base, first_word, last_word,
       coalesce(array_to_string(list_sort(b), ','), '') as base_labels,
       coalesce(array_to_string(list_sort(list_distinct(list_concat(coalesce(b, []), coalesce(m, [])))), ','), '') as labels,
       greatest(coalesce(contained, 0.0), case when n_base > 0 then 1.0 else 0.0 end)::double as score
from words left join base using (rid) left join matched using (rid)
"""


def query(spark, sf_dir):
    return scan(spark.read.parquet(f"{sf_dir}/documents.parquet"))
