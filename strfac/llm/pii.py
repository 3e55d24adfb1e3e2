"""Personal data: known forms, and identifiers found by bootstrapped contexts.

The known forms (e-mail, IP address, card, phone) are the seeds. A lexical pattern is the two words that stand before
an identifier, in lower case, however far back they stand. The occurrences of seeds and of candidates (tokens of at least
``MIN_LENGTH`` characters with a digit, an underscore or an at sign, with the groups of digits that follow them, apart
from seeds) make a bipartite graph of patterns and instances. It is scored in rounds: a pattern's confidence
is the mean score of its distinct instances, shrunk by ``PRIOR``, and needs ``MIN_SUPPORT`` instances that are seeds or
accepted; an instance that isn't a seed scores one minus the product of what its patterns leave open. After
``ROUNDS`` rounds, candidates that stand behind a pattern of at least ``MIN_CONFIDENCE`` are found.

Built-in functions only. Distinct (pattern, instance) pairs are counted before anything meets by pattern, so copies of
a document and frequent patterns cost no more than their distinct pairs.

Defined cases: a null text is an empty one; repeated rows give a row each; other columns aren't read; an empty table
gives no rows; a null key is kept and searched like any other.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from strfac.llm import spans
from strfac.llm.common import reliable, table

ROUNDS = 3
MIN_SUPPORT = 3
MIN_CONFIDENCE = 0.7
PRIOR = 0.5
MIN_LENGTH = 3

# The known forms.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
IP = r"(?:\G|(?<![0-9]))[0-9]++(?:\.[0-9]++){3}"
IP_PARTS = r"^0*+(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])(?:\.0*+(?:[0-9]{1,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])){3}$"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
CANDIDATE = r"(?<![A-Za-z0-9._/@+=-])(?=@|[A-Za-z./+=-]*+[0-9_@])@?[A-Za-z0-9]++(?:[._/@+=-]++[A-Za-z0-9]++)*+(?:\x20[0-9]{2,}+(?![A-Za-z0-9_/@]))*+"
KINDS = ("email", "ip", "card", "phone")
#: Code points before an identifier that are searched for its two words: few, more if these don't show both in full, then all.
REACHES = (80, 2000, 2**30)
CONTEXT = r"(\S++)\s++(\S++)\s*+$"


def _digits(text: Column) -> Column:
    return F.length(F.regexp_replace(text, "[^0-9]", ""))


def luhn(text: Column) -> Column:
    digits = F.transform(F.filter(F.split(F.reverse(F.regexp_replace(text, "[^0-9]", "")), ""), lambda c: c != ""), lambda c: c.cast("int"))
    parts = F.transform(digits, lambda v, i: F.when(i % 2 == 1, F.when(v > 4, 2 * v - 9).otherwise(2 * v)).otherwise(v))
    return F.aggregate(parts, F.lit(0), lambda s, v: s + v) % 10 == 0


def base_spans(text: str) -> Column:
    source = F.col(text)
    return F.concat(
        spans.find(text, EMAIL, "email", 0, source.contains("@")),
        spans.find(text, IP, "ip", 1, keep=lambda s: s["text"].rlike(IP_PARTS)),
        spans.find(text, CARD, "card", 2, source.rlike(r"[0-9](?:[\x20-]?[0-9]){12}"), lambda s: _digits(s["text"]).between(13, 19) & luhn(s["text"])),
        spans.find(text, PHONE, "phone", 3, source.contains("+"), lambda s: _digits(s["text"]).between(9, 15)),
    )


def _with_context(text: Column, found: Column) -> Column:
    """Adds to each span the two words before it; an empty string where there are fewer."""

    def words(piece: Column, cut: Column) -> Column:
        # where the first word may be cut, white space must stand before it
        split = lambda at: F.when(cut, F.regexp_extract(piece, r"\s" + CONTEXT, at)).otherwise(F.regexp_extract(piece, r"(?:^|\s)" + CONTEXT, at))
        return spans.let(F.struct(split(1).alias("a"), split(2).alias("b")), lambda w: F.when(w["b"] == "", F.lit("")).otherwise(F.lower(F.concat_ws(" ", w["a"], w["b"]))))

    def within(s: Column, reach: int, wider: Column) -> Column:
        begin = F.greatest(s["start"] - reach, F.lit(0)).cast("int")
        near = words(F.substring(text, begin + 1, s["start"].cast("int") - begin), begin > 0)
        return spans.let(near, lambda w: F.when((w != "") | (s["start"] <= reach), w).otherwise(wider))

    def pattern(s: Column) -> Column:
        out = F.lit("")
        for reach in reversed(REACHES):
            out = within(s, reach, out)
        return out

    return F.transform(found, lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["text"].alias("instance"), pattern(s).alias("pattern")))


def found_spans(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Key, text, base spans and the candidates apart from them."""
    out = docs.select(F.col(id_col).cast("long").alias(id_col), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    digit = F.col("text").rlike("[0-9@_]")
    out = out.withColumn("base", F.when(digit, base_spans("text")).otherwise(spans.none()))
    free = spans.apart(spans.find("text", CANDIDATE, "context", 4, keep=lambda s: F.length(s["text"]) >= MIN_LENGTH), F.col("base"))
    return out.withColumn("cands", F.when(digit, free).otherwise(spans.none()))


def occurrences(found: DataFrame, id_col: str) -> DataFrame:
    """A row for each seed and candidate that has a pattern, with the text's hash beside the key."""
    both = F.concat(
        F.transform(_with_context(F.col("text"), F.col("base")), lambda s: s.withField("seed", F.lit(1))),
        F.transform(_with_context(F.col("text"), F.col("cands")), lambda s: s.withField("seed", F.lit(0))),
    )
    rows = found.where((F.size("base") > 0) | (F.size("cands") > 0)).select(id_col, F.xxhash64("text").alias("text_hash"), F.explode(both).alias("o"))
    return rows.select(id_col, "text_hash", "o.*").where(F.col("pattern") != "")


def score_patterns(pairs: DataFrame) -> DataFrame:
    """pattern -> confidence, from distinct (pattern, instance, seed) rows."""
    instances = pairs.select("instance", F.col("seed").cast("double").alias("score")).groupBy("instance").agg(F.max("score").alias("score"))
    patterns = None
    for turn in range(ROUNDS):
        # what meets on a key is written first, so that a frequent pattern or instance is dealt out over tasks
        scored = pairs.join(instances, "instance")
        patterns = scored.groupBy("pattern").agg((F.sum("score") / (F.count("*") + PRIOR)).alias("confidence"), F.sum((F.col("score") >= MIN_CONFIDENCE).cast("long")).alias("support"))
        patterns = reliable(patterns.where((F.col("support") >= MIN_SUPPORT) & (F.col("confidence") > 0)).select("pattern", "confidence"))
        if turn + 1 < ROUNDS:
            opened = pairs.join(patterns, "pattern").groupBy("instance").agg((1 - F.exp(F.sum(F.log(F.greatest(1 - F.col("confidence"), F.lit(1e-9)))))).alias("reached"), F.max("seed").alias("seed"))
            fixed = pairs.groupBy("instance").agg(F.max("seed").alias("seed"))
            reached = opened.select("instance", F.when(F.col("seed") == 1, 1.0).otherwise(F.col("reached")).alias("score"))
            instances = reliable(fixed.select("instance", F.col("seed").cast("double").alias("score")).unionByName(reached).groupBy("instance").agg(F.max("score").alias("score")))
    return patterns.where(F.col("confidence") >= MIN_CONFIDENCE)


def discover(found: DataFrame, id_col: str) -> tuple[DataFrame, DataFrame]:
    """Confident patterns, and key and text's hash -> the spans of discovered identifiers."""
    rows = reliable(occurrences(found, id_col))
    pairs = reliable(rows.groupBy("pattern", "instance").agg(F.max("seed").alias("seed")))
    patterns = score_patterns(pairs)
    hits = rows.where("seed = 0").join(patterns, "pattern")
    per_doc = hits.groupBy(F.col(id_col).alias("hit_id"), F.col("text_hash").alias("hit_hash")).agg(F.collect_set(F.struct(F.lit(4).alias("rank"), F.lit("context").alias("kind"), "start", "end", F.col("instance").alias("text"))).alias("hits"))
    return patterns, per_doc


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """One row per document: key, ``base`` and ``extra`` (arrays of spans with their texts)."""
    found = found_spans(docs, id_col, text_col)
    _, per_doc = discover(found, id_col)
    kept = found.select(id_col, *["text"] * with_text, "base", F.xxhash64("text").alias("text_hash"))
    joined = kept.join(per_doc, F.col(id_col).eqNullSafe(F.col("hit_id")) & (F.col("text_hash") == F.col("hit_hash")), "left")
    return joined.select(id_col, *["text"] * with_text, "base", F.coalesce(F.col("hits").cast(f"array<{spans.SPAN}>"), spans.none()).alias("extra"))


def op8_pii_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(table(spark, sf_dir, "documents"))
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")
    return found.select(
        "doc_id",
        *(count(k).alias(f"n_{k}") for k in KINDS),
        F.sha2(spans.written(spans.by_kind(F.col("base"))), 256).alias("base_sha256"),
        spans.written(spans.by_kind(F.concat("base", "extra"))).alias("spans"),
        F.size("extra").cast("long").alias("n_context"),
    )


def masked(text: Column, found: Column) -> Column:
    """The text with every span replaced by its kind in brackets; of overlapping spans the first (then the longest) names the mask, which covers them all."""
    ordered = F.array_sort(F.transform(found, lambda s: F.struct(s["start"].alias("start"), (-s["end"]).alias("back"), s["end"].alias("end"), s["kind"].alias("kind"))))
    start = F.struct(F.lit("").alias("out"), F.lit(0).cast("bigint").alias("at"))

    def step(state: Column, s: Column) -> Column:
        gap = F.substring(text, state["at"].cast("int") + 1, F.greatest(s["start"] - state["at"], F.lit(0)).cast("int"))
        new = F.concat(state["out"], gap, F.lit("["), F.upper(s["kind"]), F.lit("]"))
        return F.struct(F.when(s["start"] < state["at"], state["out"]).otherwise(new).alias("out"), F.greatest(state["at"], s["end"]).alias("at"))

    ending = lambda state: F.concat(state["out"], F.substring(text, state["at"].cast("int") + 1, F.length(text)))
    return F.when(F.size(found) == 0, text).otherwise(F.aggregate(ordered, start, step, ending))


def pii_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, identifiers masked and n_chars brought up to date; the columns of ``docs``."""
    found = found_spans(docs, "doc_id", "text")
    _, per_doc = discover(found, "doc_id")
    # the input's columns go by their places, so that no name of theirs meets one of these
    at = {c: f"c{i}" for i, c in enumerate(docs.columns)}
    key, text = F.col(at["doc_id"]), F.col(at["text"])
    plain = docs.toDF(*at.values()).withColumn("text_hash", F.xxhash64(F.coalesce(text.cast("string"), F.lit(""))))
    joined = plain.join(per_doc.select("hit_id", "hit_hash", F.col("hits").cast(f"array<{spans.SPAN}>").alias("hits")), key.cast("long").eqNullSafe(F.col("hit_id")) & (F.col("text_hash") == F.col("hit_hash")), "left")
    base = F.when(text.rlike("[0-9@]"), base_spans(at["text"])).otherwise(spans.none())
    joined = joined.withColumn("spans", F.concat(base, F.coalesce("hits", spans.none()))).withColumn("masked", masked(text, F.col("spans")))
    out = {"text": F.col("masked")}
    if "n_chars" in at:
        out["n_chars"] = F.when(F.size("spans") > 0, F.length("masked")).otherwise(F.col(at["n_chars"])).cast(docs.schema["n_chars"].dataType)
    return joined.select(*(out.get(c, F.col(at[c])).alias(c) for c in docs.columns))
