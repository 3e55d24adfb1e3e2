"""Windows, joins and arrangements over positions and factors on small cases, and streams with late rows."""

import datetime as dt

import pytest

from strfac.functions import sql
from strfac.operators import local, longform, native
from strfac.plans import planner
from strfac.streaming import joins

TEXTS = ["abaababaabaab", "aaaaaaaa", "x", "", None, "abcabcabcd" * 3]


@pytest.fixture(scope="module")
def strings(spark):
    return spark.createDataFrame(list(enumerate(TEXTS)), "str_id long, s string")


def test_windows_of_nothing(spark):
    none = spark.createDataFrame([], "str_id long, k int, pos int, len int, src int, is_fresh boolean")
    ranks = spark.createDataFrame([], "str_id long, rank int, pos int")
    for df in (longform.number_factors(none), longform.edge_factors(none), longform.page(none, 0, 5), longform.length_map(none), longform.earlier_neighbours(ranks), longform.rank_neighbours(ranks)):
        assert df.count() == 0


def test_follow_asks_for_a_shared_source_once_a_share(strings):
    rows = native.to_long(local.arrays(strings))
    known = {(r.str_id, r.i): r.overlap_len for r in rows.collect()}
    found = longform.follow(rows, "overlap_len", salts=3).collect()
    assert len(found) == rows.where("src IS NOT NULL").count()
    assert all(known[r.str_id, r.src] == r.src_overlap_len for r in found)


def test_occurs_before(spark):
    row = spark.createDataFrame([("ababa", i) for i in range(5)], "s string, i int")
    found = row.select(*(longform.occurs_before("s", "i", 3, o).alias(str(o)) for o in (False, True))).collect()
    assert [tuple(r) for r in found] == [(False, False), (False, False), (False, True), (False, False), (False, False)]


def test_differences_sees_null_and_missing(spark):
    a = spark.createDataFrame([(1, 0, None), (1, 1, 3), (1, 2, 4), (1, 3, 5)], "str_id long, i int, src int")
    b = spark.createDataFrame([(1, 0, None), (1, 1, None), (1, 2, 4)], "str_id long, i int, src int")
    assert [tuple(r) for r in longform.differences(a, b, "src").collect()] == [(1, 4, 2)]


def test_sessions_over_blocks(spark):
    at = lambda h: dt.datetime(2024, 1, 1) + dt.timedelta(hours=h)
    rows = spark.createDataFrame([(1, k, at(h)) for k, h in enumerate([0, 20, 40, 60, 100])] + [(2, 9, at(40)), (None, 10, at(1))], "u long, e long, t timestamp")
    found = longform.in_session(rows, longform.sessions(rows, "u", "t", "1 day"), "u", "t").select("u", "e", "n_events").collect()
    assert sorted(map(tuple, found)) == [(1, 0, 4), (1, 1, 4), (1, 2, 4), (1, 3, 4), (1, 4, 1), (2, 9, 1)]


def test_choice(spark):
    rows = spark.createDataFrame([("a" * n,) for n in (10, 11, 40, 50)] + [(None,)], "s string")
    assert [r[0] for r in rows.select(planner.choice(1200)).collect()] == ["arrays", "direct", "direct", "giant", None]


def test_table_and_aggregate_functions(spark, strings):
    sql.register(spark)
    strings.createOrReplaceTempView("texts")
    found = spark.sql("SELECT str_id, f.pos, f.len FROM texts, LATERAL factor_table(s) f").collect()
    wanted = local.factors(strings.where("s IS NOT NULL")).select("str_id", "pos", "len").collect()
    assert sorted(found) == sorted(wanted)
    assert spark.sql("SELECT symbol_string(o, c) FROM VALUES (2, 'b'), (1, 'a'), (3, NULL) AS t(o, c)").first()[0] == "ab"


def test_late_rows_are_parsed_in_order(spark, tmp_path):
    at = lambda m: dt.datetime(2024, 1, 1) + dt.timedelta(minutes=m)
    text = "abaababaabaab"
    order = [1, 0, 3, 2, 5, 4, 7, 6, 9, 8, 11, 10, 12]
    schema = "u long, t timestamp, k long, sym string"
    batches = [[(1, at(k), k, text[k]) for k in order[a : a + 5]] for a in (0, 5, 10)]
    batches.append([(1, at(0), 99, "z"), (1, at(200), 100, "!"), (1, at(201), 101, None)])
    batches += [[(2, at(400 + k), 102 + k, "q")] for k in range(2)]
    source = str(tmp_path / "in")
    for b in batches:
        spark.createDataFrame(b, schema).coalesce(1).write.mode("append").parquet(source)
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(source)
    query = joins.run(joins.parse_in_order(stream, "u", "t", "k", "sym", "10 minutes"), "memory", "late", str(tmp_path / "cp"))
    query.awaitTermination(180)
    assert query.exception() is None
    found = [(r.pos, r.len) for r in spark.table("late").where("key = 1").orderBy("pos").collect()]
    wanted = [(r.pos, r.len) for r in local.factors(spark.createDataFrame([(1, text + "!")], "str_id long, s string")).orderBy("pos").collect()]
    assert found == wanted[: len(found)] and len(found) >= len(wanted) - 2


def test_joins_of_streams(spark, tmp_path):
    at = lambda m: dt.datetime(2024, 1, 1) + dt.timedelta(minutes=m)
    for name, rows in (("a", [(1, at(0)), (1, at(60)), (2, at(0))]), ("b", [(1, at(5)), (2, at(30))])):
        spark.createDataFrame(rows, "u long, t timestamp").coalesce(1).write.parquet(str(tmp_path / name))
    read = lambda name: spark.readStream.schema("u long, t timestamp").parquet(str(tmp_path / name))
    both = joins.join_streams(read("a"), read("b"), "u", "t", "t", "10 minutes", "10 minutes", "1 hour")
    joins.run(both, "memory", "both", str(tmp_path / "cp")).awaitTermination(120)
    assert [tuple(r) for r in spark.table("both").select("u", "t", "right_time").collect()] == [(1, at(0), at(5))]
    parsed = spark.readStream.schema("u long, t timestamp").parquet(str(tmp_path / "a")).withColumnRenamed("u", "key")
    named = joins.join_static(parsed, spark.createDataFrame([(1, "x")], "u long, name string"), "u")
    joins.run(named, "memory", "named", str(tmp_path / "cp2")).awaitTermination(120)
    assert sorted((r.key, r.name) for r in spark.table("named").collect()) == sorted([(1, "x"), (1, "x"), (2, None)], key=str)
