"""The pipeline for strings that no task holds, against the kernels."""

from strfac.operators import giant, local, native


def symbols(spark, s):
    return spark.createDataFrame([(i, ord(c)) for i, c in enumerate(s)], "i long, code long")


def test_giant_equals_kernels(spark):
    s = "abaababaaaaab"
    df = spark.createDataFrame([(0, s)], "str_id long, s string")
    want = {r.i: (r.overlap_len, r.src, r.disjoint_len) for r in native.to_long(local.arrays(df)).collect()}
    table = giant.reliable(giant.arrays(symbols(spark, s), block=4))
    assert {r.i: (r.overlap_len, r.src, r.disjoint_len) for r in table.collect()} == want
    parsed = giant.walk(table).collect()
    assert sorted((r.pos, r.len) for r in parsed) == sorted((r.pos, r.len) for r in local.factors(df).collect())


def test_smaller_neighbours(spark):
    import random

    rng = random.Random(3)
    sa = rng.sample(range(60), 60)
    ranks = spark.createDataFrame([(i, k) for k, i in enumerate(sa)], "i long, cls long")
    for block in (3, 7, 100):
        for r in giant.smaller_neighbours(ranks, block).collect():
            k = sa.index(r.i)
            before = next((x for x in reversed(sa[:k]) if x < r.i), None)
            after = next((x for x in sa[k + 1 :] if x < r.i), None)
            assert (r.before, r.after) == (before, after)


def test_documents_in_one_string(spark):
    docs = spark.createDataFrame([(5, "bé"), (2, "ab"), (3, None), (4, "")], "doc_id long, text string")
    rows = giant.from_documents(docs, "doc_id", "text").orderBy("i").collect()
    assert [tuple(r) for r in rows] == [(0, 97), (1, 98), (2, -3), (3, 98), (4, 0xE9), (5, -6)]
