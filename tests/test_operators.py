"""Operators on small frames: nulls, empty strings, arms, streams, SQL functions."""

from pyspark.sql import functions as F

import __spark_entry__ as entry
from strfac.functions import kernels as K
from strfac.functions import sql
from strfac.operators import local, native
from strfac.plans import planner
from strfac.streaming import parse


def frame(spark, rows):
    return spark.createDataFrame(rows, "str_id long, s string")


ROWS = [(1, "abaababaabaab"), (2, None), (3, ""), (4, "é日é日é"), (5, "aaaaaaab"), (6, "aaaaaaab")]


def factors_of(df):
    return sorted(map(tuple, df.select("str_id", "k", "pos", "len").collect()))


def test_nulls_and_empty_strings(spark):
    df = frame(spark, ROWS)
    got = {r.str_id: r for r in local.arrays(df).collect()}
    assert got[2].n is None and got[2].overlap_len is None and got[3].overlap_len == [] and got[4].disjoint_len == [0, 0, 2, 2, 1]
    assert {r[0] for r in factors_of(local.factors(df))} == {1, 4, 5, 6}


def test_arms_agree_and_decode(spark):
    df = frame(spark, ROWS)
    want = factors_of(local.factors(df))
    for other in (local.direct(df), planner.factorize(df, array_symbols=9), planner.factorize_distinct(df), local.factors(df, builder="interval"), local.factors(df, disjoint="range_min")):
        assert factors_of(other) == want
    back = {r.str_id: r.s for r in local.decode(local.factors(df, "overlap")).collect()}
    assert back == {i: s for i, s in ROWS if s}
    assert native.agree(local.factors(df), local.factors(df)).isEmpty()


def test_fold_recursion_and_join_rule(spark):
    df = frame(spark, [r for r in ROWS if r[1]])
    arrays = local.arrays(df)
    want = factors_of(local.factors(df))
    assert factors_of(native.fold_factors(arrays)) == want
    assert factors_of(native.recursive_factors(df)) == want
    long = native.to_long(arrays)
    assert native.agree(native.shrink_columns(long).select("str_id", "i", "disjoint_len"), long.select("str_id", "i", "disjoint_len")).isEmpty()
    assert native.containing_factor(local.factors(df)).where("src_k IS NULL OR src_k >= k").isEmpty()


def test_closed_factors_are_a_prefix():
    text = "abaababaabaababbab"
    whole, _ = parse.close_factors(text + "#", 0)
    pos, seen = 0, []
    for n in range(1, len(text) + 1):
        found, pos = parse.close_factors(text[:n], pos)
        seen += found
    assert seen == whole[: len(seen)] and len(seen) >= len(whole) - 2


def test_stream_equals_batch(spark, tmp_path):
    rows = [(u, i, i, "abcab"[(i * (u + 1)) % 5]) for u in range(3) for i in range(60)]
    source = spark.createDataFrame(rows, "user long, at long, tie long, sym string")
    for lo in (0, 30):
        source.where(f"at >= {lo} AND at < {lo + 30}").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(source.schema).option("maxFilesPerTrigger", 1).option("latestFirst", "false").parquet(str(tmp_path / "in"))
    q = parse.parse(stream, "user", "at", "tie", "sym").writeStream.format("memory").queryName("closed").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).start()
    q.processAllAvailable()
    q.stop()
    got = {(r.key, r.pos): r.len for r in spark.table("closed").collect()}
    for u in range(3):
        text = "".join(r[3] for r in rows if r[0] == u)
        for pos, n, _ in parse.close_factors(text, 0)[0]:
            assert got[u, pos] == n


def test_sql_functions(spark):
    sql.register(spark)
    frame(spark, ROWS).createOrReplaceTempView("some_strings")
    got = {r.str_id: r for r in spark.sql("SELECT str_id, factor_count(s) AS n, decode_factors(disjoint_factors(s)) AS d, disjoint_len(s) AS l, size(mirrored_factors(s)) AS m FROM some_strings").collect()}
    assert got[1].n == 6 and got[1].d == "abaababaabaab" and got[2].d is None and got[5].l == [0, 1, 2, 3, 3, 2, 1, 0]


def test_registration():
    names, oracles = entry.queries(), entry.oracle_sql()
    assert set(oracles) <= set(names) and "factors_disjoint_docs" in names


def test_joins_on_the_long_form(spark):
    from strfac.operators import sharded

    df = frame(spark, [(1, "abaababaabaab" * 2), (2, "a" * 40), (3, "mississippi"), (4, "a" * 20 + "b")])
    want = native.to_long(local.arrays(df)).select("str_id", "i", "disjoint_len")
    right = native.to_long(local.arrays(df, links="rightmost"))
    for hops in (1, 30):
        got = sharded.shrink_iterative(right, hops).select("str_id", "i", F.col("disjoint_len").cast("int").alias("disjoint_len"))
        assert native.agree(want, got).isEmpty()
    left = native.to_long(local.arrays(df)).select("str_id", "i", "src")
    assert native.agree(left, sharded.leftmost_lifting(right)).isEmpty()


def test_certify_finds_every_kind_of_fault(spark):
    """A parse that is wrong anywhere must be counted: each single change to a right one."""
    df = frame(spark, [(1, "abaababaabaabxabaab"), (2, "aaaaaaab")])
    for kind, parse_ in (("disjoint", local.factors), ("overlap", lambda x: local.factors(x, "overlap")), ("mirrored", local.mirrored)):
        rows = [r.asDict() for r in parse_(df).collect()]
        wrong = lambda rows, kind=kind: sum(r.n_wrong for r in local.certify(spark.createDataFrame(rows, local.FACTORS), df, kind).collect())
        assert wrong(rows) == 0
        longest = max(range(len(rows)), key=lambda k: rows[k]["len"])
        fresh = next(k for k, r in enumerate(rows) if r["is_fresh"])
        for k, change in ((longest, {"len": rows[longest]["len"] - 1}), (longest, {"src": rows[longest]["src"] + 1}), (longest, {"pos": rows[longest]["pos"] + 1}), (fresh, {"literal": "?"}), (longest, {"src": None, "literal": "a", "is_fresh": True})):
            assert wrong([{**r, **change} if i == k else r for i, r in enumerate(rows)]) > 0, (kind, change)
        last = max(range(len(rows)), key=lambda k: (rows[k]["str_id"], rows[k]["k"]))
        assert wrong(rows[:last] + rows[last + 1 :]) > 0


def test_periods(spark):
    got = {(r.p, r.q): (r.g, r.holds) for r in native.common_periods(frame(spark, [(1, "abab" * 4)])).collect()}
    assert got[4, 6] == (2, True) and got[2, 8] == (2, True) and all(h for _, h in got.values())


def test_bounded_state_keeps_positions():
    from strfac.streaming.parse import close_factors

    text = "abcab" * 40
    pos, base, kept, seen = 0, 0, "", []
    for c in text:
        kept += c
        found, pos = close_factors(kept, pos)
        seen += [(base + p, n) for p, n, _ in found]
        if pos > 16:
            base, kept, pos = base + pos - 16, kept[pos - 16 :], 16
    assert [p for p, _ in seen] == sorted({p for p, _ in seen}) and all(a + n == b for (a, n), (b, _) in zip(seen, seen[1:]))


def test_certify_reads_on_over_batches(spark):
    """Strings whose factors come in several Arrow batches, repeated ids, factors without a string, and null ids."""
    df = frame(spark, [(1, "".join(chr(0x4E00 + k) for k in range(12_000))), (2, "abab"), (2, "abab"), (3, ""), (None, "ab")])
    rows = local.factors(df.where("str_id = 1")).unionByName(local.factors(frame(spark, [(2, "abab"), (7, "zz"), (None, "ab")])))
    assert sorted(local.certify(rows, df).collect(), key=str) == [(1, 12_000, 0), (2, 4, 0), (2, 4, 0), (None, 0, 1)]
    text = local.certify(rows, df)._jdf.queryExecution().optimizedPlan().toString()
    assert "collect_list" not in text  # no string's factors are gathered in a row


def test_arm_differences_are_those_of_the_rows(spark):
    df = frame(spark, [*ROWS, (7, "abcab" * 50), (8, "ab" * 30 + "ba" * 30)])
    others = {"interval": "P1", "fast": "P4", "unrepaired": "P3", "one_minimum": "P6", "two_minima": "P8", "direct": "P7"}
    assert local.arm_differences(df, "P5", others).isEmpty()
    plain = lambda x: x.select("str_id", "k", "pos", "len")
    wanted = native.agree(plain(local.factors(df)), plain(local.mirrored(df)))
    found = local.arm_differences(df, "P5", {**others, "turned": "P10"}).where("arm = 'turned'").drop("arm")
    assert sorted(found.collect()) == sorted(wanted.collect()) and not wanted.isEmpty()


def test_arm_factors_count_every_batch(spark):
    """Batches that begin with the same id all count, for each arm."""
    arms = [a for a in local.ARMS if a != "P10"]
    df = frame(spark, [(1, "abaababaabaab")]).unionByName(frame(spark, [(1, "aaaaaaab"), (2, "x")])).unionByName(frame(spark, [(3, None), (4, "")]))
    wanted = local.factors(df).count()
    found = local.arm_factors(df, arms).groupBy("arm").agg(F.sum("n_factors").alias("n")).collect()
    assert sorted((r.arm, r.n) for r in found) == [(a, wanted) for a in arms]


def test_arms_do_nothing_twice(monkeypatch):
    """One call of each builder and one walk for all arms; few lengths are tried for a symbol."""
    calls = dict.fromkeys(("interval_sweep", "neighbour_fast", "neighbour_lean", "walk"), 0)
    tried = []

    def counting(owner, name):
        plain = getattr(owner, name)

        def counted(*args):
            calls[name] += 1
            return plain(*args)

        monkeypatch.setattr(owner, name, counted)

    for name in calls:
        counting(K if name == "walk" else K.Batch, name)
    feasible = K.Batch.feasible
    monkeypatch.setattr(K.Batch, "feasible", lambda b, *args: (tried.append(len(args[-1])), feasible(b, *args))[1])
    strings = [" ".join(f"word{k * k % 97} and {k % 7}" for k in range(300)), "abcab" * 40]
    parses = dict(local._parses(strings, [a for a in local.ARMS if a != "P10"]))
    assert set(calls.values()) == {1} and len({tuple(p.length) for p in parses.values()}) == 1
    assert sum(tried) < 5 * sum(map(len, strings))  # by both baselines; about twice that without the neighbours' prefixes


def test_arm_counts_waits_for_no_broadcast(spark):
    """A broadcast fails after five minutes, which the arms may take."""
    found = entry.queries()["arm_counts"](spark, "/root/testdata/sf0.001")
    assert " Join " not in found._jdf.queryExecution().optimizedPlan().toString()
    rows = found.collect()
    assert len(rows) == 48 and all(len({r.n_factors for r in rows if r.workload == w}) == 1 for w in {r.workload for r in rows})


def test_recursion_beyond_the_limits_of_a_session(spark):
    """More rows and more steps than a session allows by default."""
    kept = {k: spark.conf.get(k) for k in ("spark.sql.cteRecursionLevelLimit", "spark.sql.cteRecursionRowLimit")}
    spark.conf.set("spark.sql.cteRecursionRowLimit", "1000")
    try:
        distinct = "".join(chr(0x4E00 + k) for k in range(110))
        df = frame(spark, [(k, "abcdefgh") for k in range(200)] + [(200, distinct)])
        assert factors_of(native.recursive_factors(df)) == factors_of(local.factors(df))
    finally:
        for k, v in kept.items():
            spark.conf.set(k, v)


def test_families_are_made_of_events(spark, tmp_path):
    """Runs and separated runs come from a table, with a string for each user, also for odd and single counts."""
    users = {1: 1, 2: 2, 3: 7, 4: 64, 5: 67}
    spark.createDataFrame([(u,) for u, n in users.items() for _ in range(n)], "user_id long").write.parquet(str(tmp_path / "events.parquet"))
    rows = lambda name: {tuple(r)[0]: tuple(r)[1:] for r in entry.queries()[name](spark, str(tmp_path)).collect()}
    half = lambda n: ((n + 1) // 2 - 1) * (n // 2 - 1)
    assert rows("run_hops") == {u: (max(0, n - 2), half(n), 0) for u, n in users.items()}
    assert rows("run_b_hops") == {u: (half(n), 0) for u, n in users.items()}
    many = {u: 1 + n % 64 for u, n in users.items()}
    assert rows("family_hops") == {u: ((m - 1) * m * (m + 1) // 6,) for u, m in many.items()}
    arrays = entry.queries()["run_arrays"](spark, str(tmp_path)).where("links = 'rightmost' AND str_id = 3").orderBy("i").collect()
    assert [(r.overlap_len, r.src, r.disjoint_len) for r in arrays] == [(0 if i == 0 else 7 - i, i - 1, min(i, 7 - i)) for i in range(7)]
    found = {u: 0 for u in users}
    for r in entry.queries()["family_arrays"](spark, str(tmp_path)).collect():
        found[r.str_id] += 1
    assert found == {u: m * (m + 3) // 2 for u, m in many.items()}
