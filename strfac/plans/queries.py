"""Registered queries: every method, variant, baseline and measure, over whole tables and whole texts.

Strings of order lines, events, orders and conversations are short enough for SQL by definition. Documents and pages
aren't: their arrays come as a digest per string, and their parses are certified factor by factor against the definition
(the greedy parse is unique), which SQL checks by the lengths of the texts.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strfac.functions import sql
from strfac.operators import local, longform, native, relational, sharded
from strfac.plans import planner
from strfac.sources import tables as T

Query = Callable[[SparkSession, str], DataFrame]

_LINES = ", ".join(T.LINE_ORDER)
#: The same strings in SQL.
STRINGS = {
    "docs": "SELECT doc_id AS str_id, text AS s FROM documents",
    "pages": "SELECT page_id AS str_id, html AS s FROM pages",
    "dna": f"SELECT l_suppkey AS str_id, string_agg(substr('ACGT', 1 + l_quantity::INT % 4, 1), '' ORDER BY {_LINES}) AS s FROM lineitem GROUP BY l_suppkey",
    "protein": f"SELECT l_suppkey AS str_id, string_agg(substr('ACDEFGHIKLMNPQRSTVWY', 1 + (l_partkey % 20)::INT, 1), '' ORDER BY {_LINES}) AS s FROM lineitem GROUP BY l_suppkey",
    "events": "SELECT user_id AS str_id, string_agg(substr(event_type, 1, 1), '' ORDER BY ts, event_id) AS s FROM events GROUP BY user_id",
    "orders": "SELECT o_custkey AS str_id, string_agg(o_orderstatus, '' ORDER BY o_orderdate, o_orderkey) AS s FROM orders GROUP BY o_custkey",
    "conversations": "SELECT conv_id AS str_id, string_agg(coalesce(text, ''), chr(10) ORDER BY turn) AS s FROM conversations GROUP BY conv_id",
}
SOURCES: dict[str, Callable] = {"docs": T.documents, "english": T.english, "pages": T.pages, "dna": T.nucleotides, "protein": T.residues, "events": T.user_events, "orders": T.order_status, "conversations": T.conversations}


def strings(name: str) -> Callable[[SparkSession, str], DataFrame]:
    """Whole strings; texts come with very unequal lengths, so they are dealt out by size."""

    def source(spark: SparkSession, d: str) -> DataFrame:
        rows = SOURCES[name](spark, d)
        return planner.route(rows, max(8, int(spark.conf.get("spark.sql.shuffle.partitions")))) if name in ("docs", "english", "pages") else rows

    return source


def _with(name: str, rest: str) -> str:
    return f"WITH RECURSIVE c AS ({STRINGS[name]}), {rest}"


#: Steps of the descent to the longest length, greatest first.
_STEPS = [1 << k for k in range(16, -1, -1)]


def _longest(past: str, start: str = "i") -> str:
    """Greatest l whose piece from ``start`` on occurs in ``past`` (an expression of the length #); what holds of a piece holds of its prefixes."""
    return f"list_reduce({_STEPS}, lambda l, b: CASE WHEN {start} + l + b <= length(s) AND contains({past.replace('#', '(l + b)')}, substr(s, {start} + 1, l + b)) THEN l + b ELSE l END, 0)"


def array_sql(name: str, which: str) -> str:
    past = "substr(s, 1, i)" if which == "disjoint" else "substr(s, 1, i + # - 1)"
    return _with(name, f"p AS (SELECT str_id, s, unnest(range(length(s))) AS i FROM c) SELECT str_id, i::INT AS i, {_longest(past)}::INT AS {which}_len FROM p")


def source_sql(name: str, end: str) -> str:
    return _with(
        name,
        f"""p AS (SELECT str_id, s, unnest(range(length(s))) AS i FROM c), a AS (SELECT str_id, s, i, {_longest("substr(s, 1, i + # - 1)")} AS n FROM p)
      SELECT str_id, i::INT AS i, CASE WHEN n > 0 THEN list_{end}(list_filter(range(0, i), lambda k: substr(s, k + 1, n) = substr(s, i + 1, n))) ELSE -1 END::INT AS src FROM a""",
    )


def parse_sql(name: str, kind: str = "disjoint", tail: str | None = None) -> str:
    past = {"disjoint": "substr(s, 1, pos)", "overlap": "substr(s, 1, pos + # - 1)", "mirrored": "reverse(substr(s, 1, pos))", "rtl": "substr(s, 1, pos)"}[kind]
    text = "reverse(s)" if kind == "rtl" else "s"
    tail = tail or "SELECT str_id, k::INT AS k, pos::INT AS pos, len::INT AS len FROM f"
    if kind == "rtl":
        tail = "SELECT str_id, k::INT AS k, (length(s) - pos - len)::INT AS pos, len::INT AS len FROM f"
    return _with(
        name,
        f"""f(str_id, s, k, pos, len) AS (
        SELECT str_id, {text} AS s, 0, 0, 1::BIGINT FROM c WHERE length(s) > 0
        UNION ALL SELECT str_id, s, k, pos, greatest(1, {_longest(past, "pos")}) FROM (SELECT str_id, s, k + 1 AS k, (pos + len)::INT AS pos FROM f WHERE pos + len < length(s)))
      {tail}""",
    )


def _column(name: str, column: str, **options) -> Query:
    # sources come with -1 for none, which compares alike in every engine
    return lambda spark, d: native.to_long(local.arrays(strings(name)(spark, d), **options)).select("str_id", "i", F.coalesce(column, F.lit(-1)).alias(column))


def _plain(df: DataFrame) -> DataFrame:
    return df.select("str_id", "k", "pos", "len")


def _factors(name: str, which: str = "disjoint", **options) -> Query:
    return lambda spark, d: _plain(local.factors(strings(name)(spark, d), which, **options))


def _workload(spark: SparkSession, d: str, name: str) -> DataFrame:
    return T.generated(spark, name, RUN_SIZES) if name in ("run", "run_b") else strings(name)(spark, d)


def _long(spark: SparkSession, d: str, links: str) -> DataFrame:
    return native.to_long(local.arrays(strings("events")(spark, d), links=links)).select("str_id", "i", "overlap_len", "src")


def _digest(name: str, column: str, **options) -> Query:
    """A row per string for arrays too long to be listed: sum, sum weighted by position, greatest."""

    def query(spark: SparkSession, d: str) -> DataFrame:
        rows = native.to_long(local.arrays(strings(name)(spark, d), **options))
        return rows.groupBy("str_id").agg(F.count("*").alias("n"), F.sum(column).alias("total"), F.sum((F.col("i") + 1).cast("long") * F.col(column)).alias("weighted"), F.max(column).alias("longest"))

    return query


def _certified(name: str, kind: str, parse: Callable[[DataFrame], DataFrame]) -> tuple[Query, str]:
    source = "text" if name == "docs" else "html"
    table, key = ("documents", "doc_id") if name == "docs" else ("pages", "page_id")

    def query(spark: SparkSession, d: str) -> DataFrame:
        whole = strings(name)(spark, d)
        return local.certify(parse(whole), whole, kind)

    return query, f"SELECT {key} AS str_id, length({source})::BIGINT AS n_symbols, 0::BIGINT AS n_wrong FROM {table} WHERE {source} <> ''"


RUN_SIZES = [16, 64, 256, 1024, 4096]


def _arm_counts(spark: SparkSession, d: str) -> DataFrame:
    """Factors of every arm on every workload; times and bytes are ``bench.py``'s."""
    arms = [a for a in local.ARMS if a != "P10"]
    workloads = ("english", "pages", "dna", "protein", "run", "run_b")
    # a row for each arm even where a workload has no strings; the counts aren't broadcast, as a broadcast has a limit of time
    out = spark.createDataFrame([(w, a, None) for w in workloads for a in arms], "workload string, arm string, n_factors long")
    for name in workloads:
        out = out.unionByName(local.arm_factors(_workload(spark, d, name), arms).select(F.lit(name).alias("workload"), "arm", "n_factors"))
    return out.groupBy("workload", "arm").agg(F.sum("n_factors").alias("n_factors"))


def _disagreements(spark: SparkSession, d: str) -> DataFrame:
    """Rows of whole-text parses in which arms differ; no rows are expected."""
    return local.arm_differences(strings("docs")(spark, d), "P5", {"interval": "P1", "fast": "P4", "unrepaired": "P3", "one_minimum": "P6", "two_minima": "P8", "direct": "P7"})


def _ratio_by_language(spark: SparkSession, d: str) -> DataFrame:
    docs = strings("docs")(spark, d)
    n = lambda which: local.factors(docs, which).groupBy("str_id").agg(F.count("*").alias(which))
    lang = T.table(spark, d, "documents").select(F.col("doc_id").alias("str_id"), "lang")
    return lang.join(n("disjoint"), "str_id").join(n("overlap"), "str_id").groupBy("lang").agg(F.sum("disjoint").alias("disjoint_factors"), F.sum("overlap").alias("overlap_factors"), F.count("*").alias("n_strings"))


def _ratio(spark: SparkSession, d: str) -> DataFrame:
    n = lambda which: local.factors(strings("dna")(spark, d), which).groupBy("str_id").agg(F.count("*").alias(f"{which}_factors"))
    return n("disjoint").join(n("overlap"), "str_id")


def _by_label(spark: SparkSession, d: str) -> DataFrame:
    parsed = native.stats(local.factors(strings("docs")(spark, d)))
    labels = T.table(spark, d, "labels").select(F.col("doc_id").alias("str_id"), "quality", "toxic")
    return labels.join(parsed, "str_id").groupBy("quality", "toxic").agg(F.count("*").alias("n_strings"), F.sum("n_factors").alias("n_factors"), F.sum("n_symbols").alias("n_symbols"), F.max("max_len").alias("max_len"))


def _customers(spark: SparkSession, d: str) -> DataFrame:
    meta = T.table(spark, d, "customer").select(F.col("c_custkey").alias("str_id"), F.col("c_mktsegment").alias("segment"), F.col("c_nationkey").alias("nation"))
    return local.factors(strings("orders")(spark, d)).join(meta, "str_id")


def _top(spark: SparkSession, d: str) -> DataFrame:
    return relational.topk_per_string(local.factors(strings("dna")(spark, d)), 3)


def _dictionary(spark: SparkSession, d: str) -> DataFrame:
    dna = strings("dna")(spark, d)
    return relational.dictionary(local.factors(dna), dna)


def _joinrule(spark: SparkSession, d: str) -> DataFrame:
    return native.shrink_columns(native.to_long(local.arrays(strings("dna")(spark, d)))).select("str_id", "i", "disjoint_len")


def _valid_sources(spark: SparkSession, d: str) -> DataFrame:
    dna = strings("dna")(spark, d)
    rows = native.to_long(local.arrays(dna)).join(dna, "str_id").where("disjoint_len > 0")
    good = F.expr("disjoint_src + disjoint_len <= i AND substring(s, disjoint_src + 1, disjoint_len) = substring(s, i + 1, disjoint_len)")
    return rows.agg(F.count("*").alias("n_copies"), F.count_if(good).alias("n_valid"))


def _decoded(spark: SparkSession, d: str) -> DataFrame:
    return local.decode(local.factors(T.documents(spark, d)))


def _sums(spark: SparkSession, d: str) -> DataFrame:
    return planner.factorize_distinct(planner.route(T.documents(spark, d), max(8, int(spark.conf.get("spark.sql.shuffle.partitions"))))).groupBy("str_id").agg(F.sum("len").alias("n_symbols"))


def _palindromes(spark: SparkSession, d: str) -> DataFrame:
    return local.gapped_palindromes(local.mirrored(strings("dna")(spark, d)), 3).select("str_id", "arm_len", "right_start")


def _hops(spark: SparkSession, d: str) -> DataFrame:
    return local.hop_counts(T.event_families(spark, d, "run")).select("str_id", "repair_hops", "shrink_hops_rightmost", "shrink_hops_leftmost")


def _run_b_hops(spark: SparkSession, d: str) -> DataFrame:
    return local.hop_counts(T.event_families(spark, d, "run_b")).select("str_id", "shrink_hops_rightmost", "shrink_hops_leftmost")


def _run_arrays(spark: SparkSession, d: str) -> DataFrame:
    """Runs with leftmost and with rightmost links."""
    rows = T.event_families(spark, d, "run")
    out = None
    for links in ("leftmost", "rightmost"):
        part = native.to_long(local.arrays(rows, links=links)).select("str_id", F.lit(links).alias("links"), "i", "overlap_len", F.coalesce("src", F.lit(-1)).alias("src"), "disjoint_len")
        out = part if out is None else out.unionByName(part)
    return out


def _family_hops(spark: SparkSession, d: str) -> DataFrame:
    """Links passed over by the repair when every position starts with its nearest earlier copy among runs."""
    return local.family_hops(T.event_families(spark, d, "separators"))


def _family(spark: SparkSession, d: str) -> DataFrame:
    return native.to_long(local.arrays(T.event_families(spark, d, "separators"))).select("str_id", "i", "overlap_len", F.coalesce("src", F.lit(-1)).alias("src"), "disjoint_len")


def _recursive(spark: SparkSession, d: str) -> DataFrame:
    return native.recursive_factors(strings("orders")(spark, d)).select("str_id", *(F.col(c).cast("int").alias(c) for c in ("k", "pos", "len")))


def _brute_lengths(spark: SparkSession, d: str) -> DataFrame:
    return native.brute_arrays(strings("events")(spark, d)).select("str_id", "i", F.col("disjoint_len").cast("int").alias("disjoint_len"))


def _fresh(spark: SparkSession, d: str) -> DataFrame:
    return local.factors(strings("docs")(spark, d)).groupBy("str_id").agg(F.count_if("is_fresh").alias("n_fresh"))


_RUNS = "SELECT user_id AS str_id, count(*) AS n FROM events GROUP BY user_id"
_MANY = f"SELECT user_id AS str_id, 1 + count(*) % {len(T.SEPARATORS)} AS m FROM events GROUP BY user_id"
#: None of these overlaps itself, so that SQL may count them by replacing.
_PATTERNS = ["th", "the", "en", "er", "zq"]
_SUFFIXES = "p AS (SELECT str_id, s, unnest(range(length(s))) AS i FROM c) SELECT str_id, (row_number() OVER (PARTITION BY str_id ORDER BY substr(s, i + 1) COLLATE \"binary\") - 1)::INT AS rank, "
_COPY = "contains(substr(s, 1, pos), substr(s, pos + 1, 1))"
_BOTH = f"""f(str_id, s, pos, len) AS (SELECT str_id, s, 0, 1::BIGINT FROM c WHERE length(s) > 0 UNION ALL SELECT str_id, s, pos, greatest(1, {_longest("substr(s, 1, pos)", "pos")}) FROM (SELECT str_id, s, (pos + len)::INT AS pos FROM f WHERE pos + len < length(s))),
        g(str_id, s, pos, len) AS (SELECT str_id, s, 0, 1::BIGINT FROM c WHERE length(s) > 0 UNION ALL SELECT str_id, s, pos, greatest(1, {_longest("substr(s, 1, pos + # - 1)", "pos")}) FROM (SELECT str_id, s, (pos + len)::INT AS pos FROM g WHERE pos + len < length(s))),
        u AS (SELECT str_id, count(*) AS n FROM f GROUP BY str_id), v AS (SELECT str_id, count(*) AS n FROM g GROUP BY str_id)
      SELECT str_id, u.n AS disjoint_factors, v.n AS overlap_factors FROM u JOIN v USING (str_id)"""
_RANKS = _SUFFIXES + "i::INT AS pos FROM p"
_SIX = "WINDOW w AS (PARTITION BY str_id ORDER BY rank ROWS BETWEEN 3 PRECEDING AND 2 FOLLOWING)"
_SESSIONS = """WITH a AS (SELECT user_id, event_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 1 DAY THEN 0 ELSE 1 END AS fresh FROM events WHERE user_id IS NOT NULL AND ts IS NOT NULL),
      b AS (SELECT user_id, event_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS g FROM a)
      SELECT user_id, event_id, count(*) OVER (PARTITION BY user_id, g) AS n_events FROM b"""


def _ranks(spark: SparkSession, d: str, name: str = "events") -> DataFrame:
    return local.suffix_index(strings(name)(spark, d))


def _in_session(spark: SparkSession, d: str) -> DataFrame:
    rows = T.table(spark, d, "events").select("user_id", "event_id", "ts")
    return longform.in_session(rows, longform.sessions(rows, "user_id", "ts", "1 day"), "user_id", "ts").select("user_id", "event_id", "n_events")


def _occurs(spark: SparkSession, d: str) -> DataFrame:
    rows = strings("events")(spark, d).select("str_id", "s", F.explode(F.expr("CASE WHEN length(s) > 0 THEN sequence(0, length(s) - 1) END")).alias("i"))
    return rows.select("str_id", "i", *(longform.occurs_before("s", "i", 3, overlap).alias(name) for name, overlap in (("disjoint", False), ("overlapping", True))))


def _builders_agree(spark: SparkSession, d: str) -> DataFrame:
    rows = lambda builder: native.to_long(local.arrays(strings("dna")(spark, d), builder=builder))
    return longform.differences(rows("neighbour_lean"), rows("interval"), "src")


def _choices(spark: SparkSession, d: str) -> DataFrame:
    return strings("docs")(spark, d).select("str_id", planner.choice(150_000).alias("method"))


def _lengths_from_map(spark: SparkSession, d: str) -> DataFrame:
    found = longform.length_map(local.factors(strings("dna")(spark, d)))
    return found.select("str_id", F.size("lengths").alias("n_lengths"), F.array_max(F.map_keys("lengths")).alias("longest"), F.coalesce(F.try_element_at("lengths", F.lit(1)), F.lit(0)).alias("n_single"))


def _factor_table(spark: SparkSession, d: str) -> DataFrame:
    return strings("orders")(spark, d).lateralJoin(sql.factor_table(F.col("s").outer())).select("str_id", "k", "pos", "len")


def _symbol_strings(spark: SparkSession, d: str) -> DataFrame:
    rows = T.table(spark, d, "orders")
    place = F.unix_timestamp(F.col("o_orderdate").cast("timestamp")) * 2**31 + F.col("o_orderkey")
    return rows.groupBy(F.col("o_custkey").alias("str_id")).agg(sql.symbol_string()(place, F.col("o_orderstatus")).alias("s"))


def _years(spark: SparkSession, d: str) -> DataFrame:
    """Parses of the strings that order states make by customer and year."""
    rows = T.table(spark, d, "orders").withColumn("of_year", F.col("o_custkey").cast("long") * 10_000 + F.year("o_orderdate"))
    found = native.stats(local.factors(T.symbol_strings(rows, "of_year", ["o_orderdate", "o_orderkey"], F.col("o_orderstatus"))))
    return found.groupBy((F.col("str_id") % 10_000).cast("int").alias("year")).agg(F.sum("n_factors").alias("n_factors"), F.sum("n_symbols").alias("n_symbols"))


_CUSTOMER = "f JOIN customer ON c_custkey = f.str_id"

_REGISTRY: dict[str, tuple[Query, str | None]] = {
    **{f"overlap_len_{n}": (_column(n, "overlap_len"), array_sql(n, "overlap")) for n in ("dna", "events", "orders")},
    **{f"disjoint_len_{n}": (_column(n, "disjoint_len"), array_sql(n, "disjoint")) for n in ("dna", "protein", "events", "orders")},
    **{f"{kind}_len_{n}": (_digest(n, f"{kind}_len"), None) for kind in ("overlap", "disjoint") for n in ("docs", "pages")},
    "disjoint_len_joinrule": (_joinrule, array_sql("dna", "disjoint")),
    "disjoint_len_inplace": (_column("dna", "disjoint_len", disjoint="shrink_inplace"), array_sql("dna", "disjoint")),
    "disjoint_len_nolinks_repair": (_column("dna", "disjoint_len", links="as_built"), array_sql("dna", "disjoint")),
    "disjoint_len_rightmost": (_column("dna", "disjoint_len", links="rightmost"), array_sql("dna", "disjoint")),
    "disjoint_len_range_min": (_column("dna", "disjoint_len", disjoint="range_min"), array_sql("dna", "disjoint")),
    "disjoint_len_range_min_two": (_column("dna", "disjoint_len", disjoint="range_min_two"), array_sql("dna", "disjoint")),
    "disjoint_len_iterated": (lambda s, d: sharded.shrink_iterative(_long(s, d, "rightmost"), 2).select("str_id", "i", F.col("disjoint_len").cast("int").alias("disjoint_len")), array_sql("events", "disjoint")),
    "leftmost_src_lifting_joins": (lambda s, d: sharded.leftmost_lifting(_long(s, d, "rightmost")).select("str_id", "i", F.coalesce("src", F.lit(-1)).alias("src")), source_sql("events", "min")),
    "brute_disjoint_len": (_brute_lengths, array_sql("events", "disjoint")),
    "overlap_len_interval": (_column("dna", "overlap_len", builder="interval"), array_sql("dna", "overlap")),
    "overlap_len_fast": (_column("dna", "overlap_len", builder="neighbour_fast"), array_sql("dna", "overlap")),
    "leftmost_src_lean": (_column("dna", "src"), source_sql("dna", "min")),
    "leftmost_src_fast": (_column("dna", "src", builder="neighbour_fast"), source_sql("dna", "min")),
    "leftmost_src_interval": (_column("dna", "src", builder="interval"), source_sql("dna", "min")),
    "rightmost_src": (_column("dna", "src", links="rightmost"), source_sql("dna", "max")),
    "disjoint_src_valid": (_valid_sources, _with("dna", f"p AS (SELECT str_id, s, unnest(range(length(s))) AS i FROM c), a AS (SELECT {_longest('substr(s, 1, i)')} AS n FROM p) SELECT count(*) AS n_copies, count(*) AS n_valid FROM a WHERE n > 0")),
    **{f"factors_disjoint_{n}": (_factors(n), parse_sql(n)) for n in ("dna", "protein", "events", "orders", "conversations")},
    "factors_disjoint_docs": _certified("docs", "disjoint", local.factors),
    "factors_disjoint_pages": _certified("pages", "disjoint", local.factors),
    "factors_overlap_docs": _certified("docs", "overlap", lambda x: local.factors(x, "overlap")),
    "factors_direct_docs": _certified("docs", "disjoint", local.direct),
    "factors_mirrored_docs": _certified("docs", "mirrored", local.mirrored),
    "factors_auto": _certified("docs", "disjoint", lambda x: planner.factorize(x, array_symbols=16_384)),
    "factors_disjoint_recursive": (_recursive, parse_sql("orders")),
    "factors_disjoint_fold": (lambda s, d: native.fold_factors(local.arrays(strings("dna")(s, d))), parse_sql("dna")),
    "factors_disjoint_brute": (lambda s, d: native.fold_factors(native.to_arrays(_brute_lengths(s, d))), parse_sql("events")),
    "factors_range_min": (_factors("dna", disjoint="range_min"), parse_sql("dna")),
    "factors_direct_dna": (lambda s, d: _plain(local.direct(strings("dna")(s, d))), parse_sql("dna")),
    "factors_direct_search": (lambda s, d: _plain(local.direct(strings("dna")(s, d), "search", "blocks")), parse_sql("dna")),
    "factors_direct_wavelet": (lambda s, d: _plain(local.direct(strings("protein")(s, d), "wavelet", "scan")), parse_sql("protein")),
    "factors_rtl": (lambda s, d: _plain(local.right_to_left(strings("dna")(s, d))), parse_sql("dna", "rtl")),
    "factors_overlap_dna": (_factors("dna", "overlap"), parse_sql("dna", "overlap")),
    "factors_overlap_fold": (lambda s, d: native.fold_factors(local.arrays(strings("dna")(s, d)), "overlap_len"), parse_sql("dna", "overlap")),
    "factors_mirrored_dna": (lambda s, d: _plain(local.mirrored(strings("dna")(s, d))), parse_sql("dna", "mirrored")),
    "gapped_palindromes": (_palindromes, parse_sql("dna", "mirrored", "SELECT str_id, len::INT AS arm_len, pos::INT AS right_start FROM f WHERE len >= 3")),
    "decode_roundtrip_full": (_decoded, "SELECT doc_id AS str_id, text AS s FROM documents WHERE text <> ''"),
    "factor_len_sum_full": (_sums, "SELECT doc_id AS str_id, length(text)::BIGINT AS n_symbols FROM documents WHERE text <> ''"),
    "fresh_flags_docs": (_fresh, _with("docs", "x AS (SELECT str_id, unnest(string_split(s, '')) AS ch FROM c WHERE s <> '') SELECT str_id, count(DISTINCT ch) AS n_fresh FROM x GROUP BY str_id")),
    "family_arrays": (
        # a letter with r to go in the k-th run copies min(r, k - 1) letters, whose earliest place is the run of that length
        _family,
        f"""WITH r AS (SELECT str_id, unnest(range(1, m + 1)) AS k FROM ({_MANY})), p AS (SELECT str_id, k, unnest(range(0, k + 1)) AS j FROM r),
      a AS (SELECT str_id, (k - 1) * (k + 2) // 2 + j AS i, CASE WHEN j < k THEN least(k - j, k - 1) ELSE 0 END AS n FROM p)
      SELECT str_id, i::INT AS i, n::INT AS overlap_len, (CASE WHEN n > 0 THEN (n - 1) * (n + 2) // 2 ELSE -1 END)::INT AS src, n::INT AS disjoint_len FROM a""",
    ),
    "run_hops": (_hops, f"SELECT str_id, greatest(0, n - 2) AS repair_hops, ((n + 1) // 2 - 1) * (n // 2 - 1) AS shrink_hops_rightmost, 0::BIGINT AS shrink_hops_leftmost FROM ({_RUNS})"),
    "run_b_hops": (_run_b_hops, f"SELECT str_id, ((n + 1) // 2 - 1) * (n // 2 - 1) AS shrink_hops_rightmost, 0::BIGINT AS shrink_hops_leftmost FROM ({_RUNS})"),
    "run_arrays": (_run_arrays, f"SELECT str_id, links, i::INT AS i, (CASE WHEN i > 0 THEN n - i ELSE 0 END)::INT AS overlap_len, (CASE WHEN i = 0 THEN -1 WHEN links = 'leftmost' THEN 0 ELSE i - 1 END)::INT AS src, least(i, n - i)::INT AS disjoint_len FROM (SELECT str_id, n, unnest(range(n)) AS i FROM ({_RUNS})), (SELECT unnest(['leftmost', 'rightmost']) AS links)"),
    "family_hops": (_family_hops, f"SELECT str_id, ((m - 1) * m * (m + 1) // 6)::BIGINT AS repair_hops FROM ({_MANY})"),
    "factor_stats": (lambda s, d: native.stats(local.factors(strings("dna")(s, d))), parse_sql("dna", tail=f"SELECT str_id, count(*) AS n_factors, sum(len)::BIGINT AS n_symbols, max(len)::INT AS max_len, count(*) FILTER (WHERE NOT {_COPY}) AS n_fresh FROM f GROUP BY str_id")),
    "moving_density": (
        lambda s, d: relational.moving_density(local.factors(strings("events")(s, d)), 20),
        parse_sql("events", tail="SELECT str_id, k::INT AS k, pos::INT AS pos, count(*) OVER (PARTITION BY str_id ORDER BY pos RANGE BETWEEN 19 PRECEDING AND CURRENT ROW) AS n_near FROM f"),
    ),
    "having_copy": (lambda s, d: relational.having_copy(strings("orders")(s, d), local.factors(strings("orders")(s, d)), 5).select("str_id"), parse_sql("orders", tail=f"SELECT DISTINCT str_id FROM f WHERE len >= 5 AND {_COPY}")),
    "lacking_copy": (lambda s, d: relational.having_copy(strings("orders")(s, d), local.factors(strings("orders")(s, d)), 5, True).select("str_id"), parse_sql("orders", tail=f"SELECT str_id FROM c WHERE str_id NOT IN (SELECT str_id FROM f WHERE len >= 5 AND {_COPY})")),
    "alphabet": (lambda s, d: native.alphabet(strings("docs")(s, d)), _with("docs", "x AS (SELECT str_id, unnest(string_split(s, '')) AS ch FROM c WHERE s <> ''), y AS (SELECT str_id, ch, count(*) AS n FROM x GROUP BY ALL) SELECT str_id, count(*) AS n_symbols, max(n) AS most FROM y GROUP BY str_id")),
    "common_periods": (
        lambda s, d: native.common_periods(strings("orders")(s, d)),
        _with("orders", """p AS (SELECT str_id, s, unnest(range(1, length(s) + 1)) AS p FROM c), q AS (SELECT str_id, s, p FROM p WHERE substr(s, p + 1) = substr(s, 1, length(s) - p))
      SELECT a.str_id, a.p::INT AS p, b.p::INT AS q, gcd(a.p, b.p)::INT AS g, true AS holds FROM q a JOIN q b ON a.str_id = b.str_id AND a.p < b.p WHERE a.p + b.p - gcd(a.p, b.p) <= length(a.s)"""),
    ),
    "parse_ratio": (_ratio, _with("dna", _BOTH)),
    "parse_ratio_by_lang": (_ratio_by_language, None),
    "density_by_label": (_by_label, None),
    **{
        f"density_{kind}": (
            lambda s, d, kind=kind: relational.density(_customers(s, d), ["segment", "nation"], kind),
            parse_sql("orders", tail=f"SELECT c_mktsegment AS segment, c_nationkey AS nation, count(*) AS n_factors, count(*) FILTER (WHERE NOT {_COPY}) AS n_fresh, grouping_id(c_mktsegment, c_nationkey)::INT AS level FROM {_CUSTOMER} GROUP BY {sql}"),
        )
        for kind, sql in (("rollup", "ROLLUP (c_mktsegment, c_nationkey)"), ("cube", "CUBE (c_mktsegment, c_nationkey)"), ("sets", "GROUPING SETS ((c_mktsegment), (c_nationkey))"))
    },
    "topk_factors": (_top, parse_sql("dna", tail=f"SELECT str_id, place::INT AS place, pos::INT AS pos, len::INT AS len FROM (SELECT *, row_number() OVER (PARTITION BY str_id ORDER BY len DESC, pos) AS place FROM f WHERE {_COPY}) WHERE place <= 3")),
    "topk_global": (lambda s, d: relational.topk_global(local.factors(strings("dna")(s, d)), 20), parse_sql("dna", tail=f"SELECT str_id, pos::INT AS pos, len::INT AS len FROM f WHERE {_COPY} ORDER BY len DESC, str_id, pos LIMIT 20")),
    "factor_dictionary": (_dictionary, parse_sql("dna", tail="SELECT substr(s, pos + 1, len) AS factor, count(*) AS n_uses FROM f GROUP BY 1")),
    "factor_lengths": (lambda s, d: relational.length_histogram(local.factors(strings("dna")(s, d))), parse_sql("dna", tail=f"SELECT CASE WHEN {_COPY} THEN len ELSE 0 END::INT AS copied, count(*) AS n_factors FROM f GROUP BY 1")),
    "factor_cover": (lambda s, d: relational.cover(native.positions(strings("events")(s, d)).select("str_id", "i"), local.factors(strings("events")(s, d))), parse_sql("events", tail="SELECT str_id, unnest(range(pos, pos + len))::INT AS i, k::INT AS k FROM f")),
    "factor_starts": (lambda s, d: relational.starts(local.factors(strings("dna")(s, d))), parse_sql("dna", tail="SELECT str_id, k::INT AS k, pos::BIGINT AS start FROM f")),
    "parse_common": (lambda s, d: relational.common(local.factors(strings("dna")(s, d)), local.factors(strings("dna")(s, d), "overlap")), _with("dna", _BOTH.split("u AS (")[0].rstrip().rstrip(",") + " SELECT str_id, pos::INT AS pos, len::INT AS len FROM f INTERSECT SELECT str_id, pos::INT, len::INT FROM g")),
    "shared_factors": (
        lambda s, d: relational.shared_factors(local.factors(strings("protein")(s, d)), strings("protein")(s, d), 3),
        parse_sql("protein", tail=f"SELECT factor, count(*) AS n_strings, min(str_id) AS first_id FROM (SELECT DISTINCT str_id, substr(s, pos + 1, len) AS factor FROM f WHERE len >= 3 AND {_COPY}) GROUP BY factor HAVING count(*) > 1"),
    ),
    "arm_agreement": (_disagreements, "SELECT 0::BIGINT AS str_id, 0 AS k, 0 AS pos, 0 AS len, '' AS side, '' AS arm WHERE false"),
    "arm_counts": (_arm_counts, None),
    "min_period": (lambda s, d: native.min_period(strings("dna")(s, d)), _with("dna", "x AS (SELECT 1) SELECT str_id, list_min(list_filter(range(1, length(s) + 1), lambda p: substr(s, p + 1) = substr(s, 1, length(s) - p)))::INT AS min_period FROM c WHERE length(s) > 0")),
    "suffix_order": (lambda s, d: local.suffix_index(strings("dna")(s, d)).select("str_id", "rank", "pos"), _with("dna", _SUFFIXES + "i::INT AS pos FROM p")),
    "suffix_order_native": (lambda s, d: native.suffix_order(strings("events")(s, d)).select("str_id", F.col("rank").cast("int").alias("rank"), F.col("pos").cast("int").alias("pos")), _with("events", _SUFFIXES + "i::INT AS pos FROM p")),
    "bwt": (lambda s, d: local.suffix_index(strings("dna")(s, d)).select("str_id", "rank", "bwt"), _with("dna", _SUFFIXES + "CASE WHEN i > 0 THEN substr(s, i, 1) END AS bwt FROM p")),
    "lcp": (
        lambda s, d: local.suffix_index(strings("dna")(s, d)).select("str_id", "rank", "lcp"),
        _with(
            "dna",
            """p AS (SELECT str_id, substr(s, i + 1) AS t FROM (SELECT str_id, s, unnest(range(length(s))) AS i FROM c)),
      r AS (SELECT str_id, t, row_number() OVER w - 1 AS rank, lag(t) OVER w AS u FROM p WINDOW w AS (PARTITION BY str_id ORDER BY t COLLATE "binary"))
      SELECT str_id, rank::INT AS rank, coalesce(list_max(list_filter(range(1, least(length(t), length(u)) + 1), lambda l: substr(t, 1, l) = substr(u, 1, l))), 0)::INT AS lcp FROM r""",
        ),
    ),
    "occurs_before": (_occurs, _with("events", "p AS (SELECT str_id, s, unnest(range(length(s))) AS i FROM c) SELECT str_id, i::INT AS i, i + 3 <= length(s) AND contains(substr(s, 1, i), substr(s, i + 1, 3)) AS disjoint, i + 3 <= length(s) AND contains(substr(s, 1, i + 2), substr(s, i + 1, 3)) AS overlapping FROM p")),
    "followed_links": (
        lambda s, d: longform.follow(_long(s, d, "leftmost"), "overlap_len"),
        _with("events", f"""p AS (SELECT str_id, s, unnest(range(length(s))) AS i FROM c), a AS (SELECT str_id, s, i, {_longest("substr(s, 1, i + # - 1)")} AS n FROM p),
      l AS (SELECT str_id, i, n, list_min(list_filter(range(0, i), lambda k: substr(s, k + 1, n) = substr(s, i + 1, n))) AS src FROM a WHERE n > 0)
      SELECT l.str_id, l.i::INT AS i, l.src::INT AS src, a.n::INT AS src_overlap_len FROM l JOIN a ON a.str_id = l.str_id AND a.i = l.src"""),
    ),
    "builders_agree": (_builders_agree, _with("dna", "x AS (SELECT 1) SELECT str_id, length(s)::BIGINT AS n_positions, 0::BIGINT AS n_differ FROM c WHERE length(s) > 0")),
    "length_extremes": (
        lambda s, d: longform.class_extremes(native.to_long(local.arrays(strings("dna")(s, d))), "disjoint_len"),
        _with("dna", f"p AS (SELECT str_id, s, unnest(range(length(s))) AS i FROM c), a AS (SELECT str_id, i, {_longest('substr(s, 1, i)')}::INT AS disjoint_len FROM p) SELECT str_id, disjoint_len, min(i)::INT AS first_i, max(i)::INT AS last_i, count(*) AS n_positions FROM a GROUP BY ALL"),
    ),
    "source_order": (
        lambda s, d: longform.source_order(_long(s, d, "leftmost")),
        f"WITH a AS ({source_sql('events', 'min')}) SELECT str_id, i, (row_number() OVER (PARTITION BY str_id ORDER BY CASE WHEN src >= 0 THEN src END ASC NULLS LAST, i))::INT AS place FROM a",
    ),
    "rank_neighbours": (lambda s, d: longform.rank_neighbours(_ranks(s, d)), f"WITH r AS ({_with('events', _RANKS)}) SELECT str_id, rank, pos, lag(pos) OVER w AS before, lead(pos) OVER w AS after FROM r WINDOW w AS (PARTITION BY str_id ORDER BY rank)"),
    "rank_extremes": (lambda s, d: longform.range_extremes(_ranks(s, d), "pos", 3, 2), f"WITH r AS ({_with('events', _RANKS)}) SELECT str_id, rank, min(pos) OVER w AS least, max(pos) OVER w AS greatest FROM r {_SIX}"),
    "earlier_neighbours": (
        lambda s, d: longform.earlier_neighbours(_ranks(s, d)),
        f"""WITH r AS ({_with('events', _RANKS)}) SELECT a.str_id, a.rank, a.pos, arg_max(b.pos, b.rank) FILTER (WHERE b.rank < a.rank) AS before, arg_min(b.pos, b.rank) FILTER (WHERE b.rank > a.rank) AS after
      FROM r a LEFT JOIN r b ON a.str_id = b.str_id AND b.pos < a.pos GROUP BY a.str_id, a.rank, a.pos""",
    ),
    "numbered_factors": (lambda s, d: longform.number_factors(local.factors(strings("dna")(s, d))), parse_sql("dna")),
    "edge_factors": (
        lambda s, d: longform.edge_factors(local.factors(strings("dna")(s, d))),
        parse_sql("dna", tail="SELECT str_id, (min(len) FILTER (WHERE k = 0))::INT AS first_len, (min(len) FILTER (WHERE k = 1))::INT AS second_len, arg_max(len, k)::INT AS last_len FROM f GROUP BY str_id"),
    ),
    "distinct_factors": (lambda s, d: longform.distinct_factors(local.factors(strings("dna")(s, d)), strings("dna")(s, d)), parse_sql("dna", tail="SELECT str_id, count(*) AS n_factors, count(DISTINCT substr(s, pos + 1, len)) AS n_distinct FROM f GROUP BY str_id")),
    "factor_page": (lambda s, d: longform.page(local.factors(strings("dna")(s, d)), 2, 50), parse_sql("dna", tail="SELECT str_id, pos::INT AS pos, len::INT AS len FROM f ORDER BY str_id, pos LIMIT 50 OFFSET 100")),
    "factors_json": (lambda s, d: longform.as_json(local.factors(strings("orders")(s, d))), parse_sql("orders", tail="""SELECT str_id, k::INT AS k, '{"pos":' || pos || ',"len":' || len || '}' AS factor FROM f""")),
    "factors_json_read": (lambda s, d: longform.from_json(longform.as_json(local.factors(strings("orders")(s, d)))), parse_sql("orders")),
    "factor_length_map": (_lengths_from_map, parse_sql("dna", tail="SELECT str_id, count(DISTINCT len)::INT AS n_lengths, max(len)::INT AS longest, count(*) FILTER (WHERE len = 1) AS n_single FROM f GROUP BY str_id")),
    "parse_only": (lambda s, d: relational.only(local.factors(strings("dna")(s, d)), local.factors(strings("dna")(s, d), "overlap")), _with("dna", _BOTH.split("u AS (")[0].rstrip().rstrip(",") + " SELECT str_id, pos::INT AS pos, len::INT AS len FROM f EXCEPT ALL SELECT str_id, pos::INT, len::INT FROM g")),
    "in_session": (_in_session, _SESSIONS),
    "plan_choice": (_choices, "SELECT doc_id AS str_id, CASE WHEN length(text) * 120 <= 150000 THEN 'arrays' WHEN length(text) * 26 <= 150000 THEN 'direct' WHEN text IS NOT NULL THEN 'giant' END AS method FROM documents"),
    "factor_table": (_factor_table, parse_sql("orders")),
    "symbol_strings": (_symbol_strings, STRINGS["orders"]),
    "factors_by_year": (
        _years,
        parse_sql("orders", tail="SELECT (str_id % 10000)::INT AS year, count(*) AS n_factors, sum(len)::BIGINT AS n_symbols FROM f GROUP BY 1").replace(STRINGS["orders"], "SELECT o_custkey * 10000 + year(o_orderdate::DATE) AS str_id, string_agg(o_orderstatus, '' ORDER BY o_orderdate, o_orderkey) AS s FROM orders GROUP BY 1"),
    ),
    "backward_search_count": (lambda s, d: local.search_counts(strings("docs")(s, d), _PATTERNS), _with("docs", f"q AS (SELECT unnest({_PATTERNS}) AS pattern) SELECT str_id, pattern, ((length(s) - length(replace(s, pattern, ''))) // length(pattern))::BIGINT AS n_found FROM c, q WHERE s IS NOT NULL")),
}


def queries() -> dict[str, Query]:
    return {name: q for name, (q, _) in _REGISTRY.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _REGISTRY.items() if sql}
