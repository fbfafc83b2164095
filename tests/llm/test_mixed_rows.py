def test_mixed_rows(spark):
    from collections import Counter
    from imprecise_trends.llm import mixing
    import pyspark.sql.functions as F
    rows = [(i % 50 if i % 7 else None, "w " * (i % 23), "s%d" % (i % 3 * i % 2)) for i in range(400)]
    d = spark.createDataFrame(rows + rows[:100], "doc_id long, text string, source string")
    want = Counter()
    for r in mixing.mix(d).collect():
        want[tuple(r["row"])] += r["copies"]
    got = Counter(tuple(r) for r in mixing.mixed(d).collect())
    sizes = lambda c: Counter({k: v for k, v in c.items() if v})
    assert sum(got.values()) == sum(want.values()) and set(got) <= set(rows), (sum(got.values()), sum(want.values()))
    assert max(got[k] / Counter(map(tuple, d.collect()))[k] for k in got) <= 3
    by = lambda c: Counter({s: sum(v for k, v in c.items() if k[2] == s) for s in {k[2] for k in c}})
    assert by(got) == by(want)
    assert Counter(tuple(r) for r in mixing.mixed(d).collect()) == got
