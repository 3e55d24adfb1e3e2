"""Secrets: known forms, and strings that pass for random.

The known forms are assignments, access keys and hexadecimal runs. Beside them, every run of 16 or more characters of
the base-64 alphabets that holds a letter and a digit is a candidate. Its encoding is inferred from the characters it
uses, and three tests ask whether it could have been drawn at random from that alphabet: chi-squared uniformity of the
characters, runs above and below the middle of the alphabet, serial correlation of neighbours. Fisher's method joins
the three into one p-value, which is uniform for random strings.

A discovery is a candidate whose p-value reaches its class's threshold; it is false if the string isn't random. How
often strings that aren't random reach a threshold is measured on runs of the same alphabets without any digit (words,
paths, names) in all documents, to which ``PRIOR`` made-up identifiers are added. In each class of length the least
threshold is taken at which the expected number of false discoveries, were no candidate random, stays within
``MAX_FALSE`` of the discoveries made. A random string is missed with the threshold's probability; a class that would
need more than ``MAX_MISS`` yields nothing, so a class without secrets comes out empty.

Built-in functions only. The thresholds come from two histograms of at most ``len(CLASSES) * BINS`` rows each over all
documents, and go to the documents as one row.

Defined cases: a null text is an empty one (no spans; the hash is that of an empty string); repeated rows give a row
each; other columns aren't read; an empty table gives no rows.
"""

from __future__ import annotations

import json
from random import Random

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from strfac.llm import spans
from strfac.llm.common import table

MAX_FALSE, MAX_MISS = 0.1, 0.5
BINS = 50
PRIOR = 600
#: Least lengths of the classes in which false discoveries are controlled.
CLASSES = (16, 20, 24, 32, 48, 96)

# The known forms.
ASSIGN = r"""(?i)(?:password|passwd|secret|token|api_?key)["']?\x20*+[:=]\x20*+["']?[A-Za-z0-9+/_.=-]++"""
ASSIGN_HEAD = r"""^(?i)(?:password|passwd|secret|token|api_?key)["']?\x20*+[:=]\x20*+["']?"""
ACCESS = "AKIA[A-Z0-9]++"
HEX = "[0-9a-f]{16,}+"
CANDIDATE = "(?<![A-Za-z0-9+/_=-])(?=[A-Za-z+/_=-]*+[0-9])(?=[0-9+/_=-]*+[A-Za-z])[A-Za-z0-9+/_=-]{16,}+"
PLAIN = "(?<![A-Za-z0-9+/_=-])(?=[+/_=-]*+[A-Za-z])[A-Za-z+/_=-]{16,}+(?![0-9])"
# Parts of made-up identifiers.
PARTS = "user build release report image module static assets config backup session customer invoice archive index update version draft final summary north level sensor"
# Alphabets, in the order in which they are tried.
ALPHABETS = {
    "hex": ("^[0-9a-f]*$", "0123456789abcdef"),
    "HEX": ("^[0-9A-F]*$", "0123456789ABCDEF"),
    "base32": ("^[A-Z2-7]*$", "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"),
    "upper36": ("^[A-Z0-9]*$", "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ"),
    "lower36": ("^[a-z0-9]*$", "0123456789abcdefghijklmnopqrstuvwxyz"),
    "base64": ("", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"),
}


def base_spans(text: str) -> Column:
    assign = spans.find(text, ASSIGN, "assign", 0, keep=lambda s: F.length(F.regexp_replace(s["text"], ASSIGN_HEAD, "")) >= 12)
    access = spans.find(text, ACCESS, "access", 1, F.col(text).contains("AKIA"), lambda s: F.length(s["text"]) >= 18)
    return F.concat(assign, access, spans.find(text, HEX, "hex", 2))


def upper_tail(z: Column) -> Column:
    """P(Z > z) of the normal distribution, by a logistic fit within 2e-4."""
    return 1 / (1 + F.exp(F.least(F.greatest(1.5976 * z + 0.07056 * z * z * z, F.lit(-60.0)), F.lit(60.0))))


def _struct(**fields: Column) -> Column:
    return F.struct(*(v.alias(k) for k, v in fields.items()))


def _placed(m: Column) -> Column:
    """Size of the alphabet and the characters' places in it."""
    return _struct(k=F.length(m["letters"]).cast("double"), x=F.transform(F.filter(F.split(m["bare"], ""), lambda c: c != ""), lambda c: F.call_function("instr", m["letters"], c).cast("double") - 1))


def _measured(m: Column) -> Column:
    return _struct(k=m["k"], x=m["x"], n=F.size(m["x"]).cast("double"), mean=F.aggregate(m["x"], F.lit(0.0), lambda s, v: s + v) / F.size(m["x"]), high=F.transform(m["x"], lambda v: v * 2 >= m["k"]))


def _counted(m: Column) -> Column:
    """Squares of the characters' counts, characters of the upper half, changes between halves, squares and neighbours' products about the mean."""
    x, apart = m["x"], F.transform(m["x"], lambda v: v - m["mean"])
    behind = lambda y: F.slice(y, 2, F.size(x))
    front = lambda y: F.slice(y, 1, F.size(x) - 1)
    return _struct(
        k=m["k"],
        n=m["n"],
        squares=F.aggregate(F.array_distinct(x), F.lit(0.0), lambda s, c: s + F.pow(F.size(F.filter(x, lambda y: y == c)).cast("double"), 2)),
        high=F.size(F.filter(m["high"], lambda v: v)).cast("double"),
        changes=F.size(F.filter(F.zip_with(front(m["high"]), behind(m["high"]), lambda a, b: a != b), lambda v: v)),
        total=F.aggregate(apart, F.lit(0.0), lambda s, v: s + v * v),
        lag=spans.let(apart, lambda y: F.aggregate(F.zip_with(front(y), behind(y), lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)),
    )


def _deviations(m: Column) -> Column:
    """Standard deviations by which the three tests are off: chi-squared (by the cube root), runs, neighbours."""
    k, n, high = m["k"], m["n"], m["high"]
    both = 2 * high * (n - high)
    slope = 2 / (9 * (k - 1))
    chi = (F.cbrt(F.greatest(m["squares"] * k / n - n, F.lit(0.0)) / (k - 1)) - (1 - slope)) / F.sqrt(slope)
    spread = F.greatest(both * (both - n) / (n * n * (n - 1)), F.lit(1e-9))
    runs = F.when((high == 0) | (high == n), F.lit(9.0)).otherwise(F.abs(m["changes"] - both / n) / F.sqrt(spread))
    near = F.when(m["total"] == 0, F.lit(9.0)).otherwise(F.abs(m["lag"] / m["total"] + 1 / n) * F.sqrt(n))
    return _struct(chi=chi, runs=runs, near=near)


def _half(m: Column) -> Column:
    """Half of Fisher's statistic."""
    ps = [upper_tail(m["chi"]), F.least(2 * upper_tail(m["runs"]), F.lit(1.0)), F.least(2 * upper_tail(m["near"]), F.lit(1.0))]
    return sum((-F.ln(F.greatest(p, F.lit(1e-12))) for p in ps), F.lit(0.0))


def randomness(token: Column) -> Column:
    """Joint p-value of the three tests; near 0 if the string isn't random."""

    def inferred(bare: Column) -> Column:
        letters = F.lit(ALPHABETS["base64"][1])
        for pattern, own in reversed([v for v in ALPHABETS.values() if v[0]]):
            letters = F.when(bare.rlike(pattern), F.lit(own)).otherwise(letters)
        return _struct(bare=bare, letters=letters)

    found = F.regexp_replace(F.translate(token, "-_", "+/"), "=", "")
    for step in (inferred, _placed, _measured, _counted, _deviations, _half):
        found = spans.let(found, step)
    return spans.let(found, lambda half: F.exp(-half) * (1 + half + half * half / 2))  # upper tail of chi-squared, 6 degrees of freedom


def length_class(n: Column) -> Column:
    out = F.lit(0)
    for i, least in enumerate(CLASSES[1:], 1):
        out = F.when(n >= least, F.lit(i)).otherwise(out)
    return out


def candidates(text: str, base: str) -> Column:
    """Candidate spans apart from the base ones, with class and p-value."""
    free = spans.apart(spans.find(text, CANDIDATE, "random", 3), F.col(base))
    return F.transform(free, lambda s: F.struct(s.alias("span"), length_class(F.length(s["text"])).alias("size_class"), randomness(s["text"]).alias("p")))


def identifiers(n: int = PRIOR) -> list[str]:
    """Names, paths and numbered identifiers of all lengths, as nobody draws them at random."""
    r, words = Random(17), PARTS.split()
    out = []
    for _ in range(n):
        sign, least = r.choice("-_/"), r.choice(CLASSES) + r.randint(0, 6)
        text = ""
        while len(text) < least:
            part = r.choice(words) if r.random() < 0.7 else r.choice([f"{r.randint(2000, 2029)}", f"{r.randint(1, 12):02d}", f"{r.randint(0, 999):03d}", f"v{r.randint(1, 9)}"])
            text += (part.capitalize() if r.random() < 0.2 else part) + sign
        out.append(text.rstrip(sign))
    return out


def _binned(p: Column) -> Column:
    return F.least((p * BINS).cast("int"), F.lit(BINS - 1))


def thresholds(found: DataFrame) -> DataFrame:
    """One row: size class -> least accepted p-value. Classes with nothing to accept are absent."""
    token = lambda side, size, p: F.struct(F.lit(side).alias("side"), length_class(size).alias("size_class"), _binned(p).alias("bin"))
    plain = F.expr(f"regexp_extract_all(text, {spans._sql(PLAIN)}, 0)")
    tokens = F.concat(F.transform("cands", lambda c: token("cand", F.length(c["span"]["text"]), c["p"])), F.transform(plain, lambda t: token("null", F.length(t), randomness(t))))
    made = F.transform(F.from_json(F.lit(json.dumps(identifiers())), "array<string>"), lambda t: token("null", F.length(t), randomness(t)))
    both = found.select(F.explode(tokens).alias("t")).unionByName(found.sparkSession.range(0, 1, 1, 1).select(F.explode(made).alias("t")))
    counted = both.select("t.*").groupBy("side", "size_class", "bin").agg(F.count("*").alias("n"))
    per_class = counted.groupBy("size_class").agg(F.collect_list(F.struct("side", "bin", "n")).alias("bins"))  # twice BINS entries at most
    reach = lambda side, b: F.aggregate(F.filter("bins", lambda x: (x["side"] == side) & (x["bin"] >= b)), F.lit(0.0), lambda s, x: s + x["n"])
    share = lambda b: (reach("null", b) + 1) / (reach("null", F.lit(0)) + 1)
    fit = F.filter(F.sequence(F.lit(1), F.lit(int(BINS * MAX_MISS))), lambda b: (reach("cand", b) > 0) & (reach("cand", F.lit(0)) * share(b) <= MAX_FALSE * reach("cand", b)))
    least = per_class.select("size_class", (F.array_min(fit) / F.lit(float(BINS))).alias("least")).where(F.col("least").isNotNull())
    return least.groupBy().agg(F.map_from_entries(F.collect_list(F.struct("size_class", "least"))).alias("accept"))  # len(CLASSES) entries at most


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: key, ``base`` and ``extra`` (arrays of spans with their texts), ``text``."""
    found = docs.select(F.col(id_col).cast("long").alias(id_col), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    found = found.withColumn("base", base_spans("text"))
    found = found.withColumn("cands", candidates("text", "base"))
    accept = thresholds(found.where(F.col("text").rlike(f"{CANDIDATE}|{PLAIN}")))
    joined = found.withColumn("one", F.lit(1)).join(F.broadcast(accept.withColumn("one", F.lit(1))), "one", "left")  # one row
    extra = F.transform(F.filter("cands", lambda c: c["p"] >= F.coalesce(F.element_at("accept", c["size_class"]), F.lit(2.0))), lambda c: c["span"])
    return joined.select(id_col, "text", "base", extra.alias("extra"))


def op5_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(table(spark, sf_dir, "documents"))
    count = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == kind)).cast("long")
    return found.select(
        "doc_id",
        *(count(k).alias(f"n_{k}") for k in ("assign", "access", "hex")),
        F.sha2(spans.written(spans.by_start(F.col("base"))), 256).alias("base_sha256"),
        spans.written(spans.by_start(F.concat("base", "extra"))).alias("spans"),
        F.size("extra").cast("long").alias("n_random"),
    )
