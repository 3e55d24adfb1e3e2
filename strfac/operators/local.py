"""Strings that fit a task: one pass of Arrow batches through the numpy kernels.

Inputs have (str_id, s) and may have more columns, which are dropped. A null string gives null arrays and no factors,
an empty one empty arrays and no factors. Arrow batches are cut by rows, so long strings should come in partitions of
their own (``planner.route``); memory is about 40 integers for each symbol of a batch.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from strfac.functions import kernels as K

BUILDERS = {"interval": "interval_sweep", "neighbour_fast": "neighbour_fast", "neighbour_lean": "neighbour_lean"}
#: Symbols that go through the kernels at once; a longer string goes alone.
BATCH_SYMBOLS = 1 << 18
FACTORS = "str_id long, k int, pos int, len int, src int, literal string, is_fresh boolean"
ARRAYS = "str_id long, n int, overlap_len array<int>, src array<int>, disjoint_len array<int>, disjoint_src array<int>"
MEASURES = "str_id long, n long, n_factors long, stage string, seconds double, peak_bytes long, hops long, status string"


def groups(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[list, list[str]]]:
    """Ids and strings (nulls left out), about BATCH_SYMBOLS at a time."""
    ids, strings, size = [], [], 0
    for batch in batches:
        for i, s in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            if s is None:
                continue
            if strings and size + len(s) > BATCH_SYMBOLS:
                yield ids, strings
                ids, strings, size = [], [], 0
            ids.append(i)
            strings.append(s)
            size += len(s)
    if ids:
        yield ids, strings


def _run(df: DataFrame, kernel: Callable, schema: str) -> DataFrame:
    """``kernel(ids, strings)`` gives rows as columns in the order of ``schema``."""
    kinds = {"long": pa.int64(), "int": pa.int32(), "string": pa.string(), "boolean": pa.bool_(), "double": pa.float64(), "array<int>": pa.list_(pa.int32())}
    fields = [x.strip().split(" ", 1) for x in schema.split(",")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, strings in groups(batches):
            cols = kernel(ids, strings)
            yield pa.RecordBatch.from_arrays([pa.array(c, kinds[k]) for c, (_, k) in zip(cols, fields)], [f for f, _ in fields])

    return df.select(F.col("str_id").cast("long"), F.col("s").cast("string")).mapInArrow(run, schema)


def _nullable(values: np.ndarray) -> list:
    return [None if v < 0 else v for v in values.tolist()]


def build(batch: K.Batch, builder: str, links: str) -> tuple[np.ndarray, np.ndarray]:
    length, src = getattr(batch, BUILDERS[builder])()
    if links == "leftmost" and builder != "interval":
        src = K.leftmost_lifting(length, src)
    elif links == "rightmost":
        src = batch.rightmost(length)
    return length, src


def arrays(df: DataFrame, builder: str = "neighbour_lean", links: str = "leftmost", disjoint: str = "shrink") -> DataFrame:
    """Both arrays with sources, a row per string. ``disjoint``: "shrink", "shrink_inplace", "range_min", "range_min_two"."""

    def kernel(ids, strings):
        b = K.Batch(strings).sort_suffixes()
        length, src = build(b, builder, links)
        if disjoint == "shrink":
            d_len, d_src, _ = K.shrink_frontier(length, src)
        elif disjoint == "shrink_inplace":
            d_len, d_src = length.copy(), src.copy()
            K.shrink_blocks(d_len, d_src)
        else:
            d_len, d_src = getattr(b, disjoint)()
        d_src = np.where(d_len > 0, d_src, K.NONE)
        split = lambda x: b.split(x)
        return ids, [len(s) for s in strings], split(length), [_nullable(x) for x in split(b.own(src))], split(d_len), [_nullable(x) for x in split(b.own(d_src))]

    found = _run(df, kernel, ARRAYS)
    names = [x.strip().split(" ", 1) for x in ARRAYS.split(",")]
    missing = df.where("s IS NULL").select(*(F.col(n).cast(k) if n == "str_id" else F.lit(None).cast(k).alias(n) for n, k in names))
    return found.unionByName(missing)


def _factor_rows(ids, strings, found: K.Parse):
    """Columns of FACTORS."""
    fresh = found.length == 0
    literals = np.full(len(found), None, object)
    some = np.flatnonzero(fresh)
    literals[some] = [strings[w][p] for w, p in zip(found.who[some].tolist(), found.pos[some].tolist())]
    own = pa.array(ids, pa.int64()).take(pa.array(found.who))
    return own, found.number, found.pos, np.maximum(1, found.length), pa.array(found.src, pa.int32(), mask=fresh), literals, fresh


def factors(df: DataFrame, which: str = "disjoint", builder: str = "neighbour_lean", links: str = "leftmost", disjoint: str = "shrink") -> DataFrame:
    """Greedy factors from the arrays: "disjoint" or "overlap"."""

    def kernel(ids, strings):
        b = K.Batch(strings).sort_suffixes()
        if which == "disjoint" and disjoint.startswith("range_min"):
            length, src = getattr(b, disjoint)()
        else:
            length, src = build(b, builder, links)
            if which == "disjoint":
                length, src, _ = K.shrink_frontier(length, src)
        return _factor_rows(ids, strings, K.parsed(b, length, src))

    return _run(df, kernel, FACTORS)


def _codes(strings: list[str]) -> list[np.ndarray]:
    return [np.frombuffer(s.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64) for s in strings]


def direct(df: DataFrame, rank_backend: str = "auto", range_backend: str = "sparse") -> DataFrame:
    """Disjoint factors straight from the index of the reversed string."""
    return _run(df, lambda ids, strings: _factor_rows(ids, strings, K.direct(_codes(strings), None, rank_backend, range_backend)), FACTORS)


def right_to_left(df: DataFrame) -> DataFrame:
    """The right-to-left disjoint factors of the given string: those of its reverse, with places turned round."""
    turned = direct(df.select("str_id", F.reverse("s").alias("s")))
    size = df.select(F.col("str_id").cast("long"), F.length("s").alias("n"))
    joined = turned.join(size, "str_id")
    return joined.select("str_id", "k", (F.col("n") - F.col("pos") - F.col("len")).alias("pos"), "len", (F.col("n") - F.col("src") - F.col("len")).alias("src"), "literal", "is_fresh")


def mirrored(df: DataFrame) -> DataFrame:
    """Factors that copy from the reversed past; src is where the mirrored copy starts."""
    return _run(df, lambda ids, strings: _factor_rows(ids, strings, K.mirrored(_codes(strings))), FACTORS)


def gapped_palindromes(mirrored_factors: DataFrame, min_arm: int = 2) -> DataFrame:
    arms = mirrored_factors.where(~F.col("is_fresh") & (F.col("len") >= min_arm))
    return arms.select("str_id", F.col("len").alias("arm_len"), F.col("src").alias("left_start"), F.col("pos").alias("right_start"), (F.col("pos") - F.col("src") - F.col("len")).alias("gap"))


def suffix_index(df: DataFrame) -> DataFrame:
    """Rank, position, common prefix with the rank before, preceding symbol (null before the first)."""

    def kernel(ids, strings):
        b = K.Batch(strings).sort_suffixes()
        out: list[list] = [[] for _ in range(5)]
        for k, (i, s) in enumerate(zip(ids, strings)):
            lo, hi = b.start[k], b.start[k + 1]
            sa = (b.sa[lo:hi] - lo).tolist()
            out[0] += [i] * len(sa)
            out[1] += range(len(sa))
            out[2] += sa
            out[3] += [0, *b.lcp[lo + 1 : hi].tolist()][: len(sa)]
            out[4] += [s[p - 1] if p else None for p in sa]
        return out

    return _run(df, kernel, "str_id long, rank int, pos int, lcp int, bwt string")


def search_counts(df: DataFrame, patterns: list[str]) -> DataFrame:
    """Occurrences of each pattern in each string, by backward search."""

    def kernel(ids, strings):
        index = K.Backward(_codes(strings), K.Ledger())
        rows = []
        for p in patterns:
            lo, hi = index.batch.start[:-1].copy(), index.batch.start[1:] - 1
            live = np.arange(len(ids))
            for c in index.coded(np.array([ord(c) + 1 for c in reversed(p)])).tolist():
                a, z = index.step(live, np.full(len(live), c), lo[live], hi[live])
                lo[live], hi[live] = a, z
                live = live[z >= a]
            rows += [(i, p, max(0, int(z - a + 1))) for i, a, z in zip(ids, lo, hi)]
        return list(zip(*rows)) or [(), (), ()]

    return _run(df, kernel, "str_id long, pattern string, n_found long")


def decode(factor_rows: DataFrame) -> DataFrame:
    """Strings back from factors. The factors of a string meet in one task, as the string itself must fit there."""
    rows = factor_rows.groupBy("str_id").agg(F.array_sort(F.collect_list(F.struct("pos", "len", "src", "literal"))).alias("x"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [K.decode([(f["len"], f["src"], f["literal"]) for f in x]) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], ["str_id", "s"])

    return rows.mapInArrow(run, "str_id long, s string")


def certify(factor_rows: DataFrame, strings: DataFrame, kind: str = "disjoint") -> DataFrame:
    """(str_id, n_symbols, n_wrong): factors held against the definition of the greedy parse, which has only one answer.

    A factor is right if it starts where the lengths before it end, its text stands at its source within the allowed
    past, and one symbol more is found nowhere there, by plain search. ``kind``: "disjoint", "overlap" or "mirrored".
    Symbols that no factor covers make a string wrong. Strings and factors are sorted by str_id, so that a task reads
    each string and then its factors; it holds one string with its factors at a time.
    """
    own = F.col("str_id").cast("long").alias("str_id")
    texts = strings.where(F.length("s") > 0).select(own, F.lit(0).alias("t"), F.lit(-1).alias("k"), *(F.lit(None).cast("int").alias(c) for c in ("pos", "len", "src")), F.col("s").cast("string").alias("text"))
    factors_ = factor_rows.where("str_id IS NOT NULL").select(own, F.lit(1).alias("t"), "k", "pos", "len", "src", F.col("literal").alias("text"))

    def wrong(s: str, rows: list[tuple]) -> tuple[int, int]:
        """Symbols covered and factors that are wrong."""
        back, n_all, due, bad = s[::-1], len(s), 0, 0
        for pos, n, src, literal in rows:
            if pos != due or due + n > n_all:
                bad, due = bad + 1, due + n
                continue
            due += n
            if src is None:
                good = n == 1 and literal == s[pos]
                longer = literal
            else:
                copy = s[src : src + n] if src >= 0 else ""
                inside = 0 <= src < pos if kind == "overlap" else 0 <= src and src + n <= pos
                good = inside and (copy[::-1] if kind == "mirrored" else copy) == s[pos:due]
                longer = s[pos : due + 1] if due < n_all else None
            if good and longer is not None:
                if kind == "mirrored":
                    good = back.find(longer, n_all - pos) < 0
                else:
                    good = s.find(longer, 0, pos + (len(longer) - 1 if kind == "overlap" else 0)) < 0
            bad += not good
        return due, bad + (due != n_all)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, texts, rows = None, [], []

        def closed() -> list[tuple]:
            return [(key, *wrong(s, rows)) for s in texts]

        for batch in batches:
            ids, out = batch.column(0), []
            valid, plain = ids.is_valid().to_numpy(zero_copy_only=False), ids.fill_null(0).to_numpy()
            turns = np.flatnonzero((plain[1:] != plain[:-1]) | (valid[1:] != valid[:-1])) + 1
            kinds, text = batch.column(1).to_numpy(), batch.column(6)
            for lo, hi in zip([0, *turns.tolist()], [*turns.tolist(), len(plain)]):
                if hi == lo:
                    continue
                mine = int(plain[lo]) if valid[lo] else None
                if mine != key:
                    out += closed()
                    key, texts, rows = mine, [], []
                middle = lo + int(np.searchsorted(kinds[lo:hi], 1))
                texts += text.slice(lo, middle - lo).to_pylist()
                if texts and middle < hi:
                    rows += zip(*(batch.column(c).slice(middle, hi - middle).to_pylist() for c in (3, 4, 5, 6)))
            if out:
                yield _certified(out)
        if texts:
            yield _certified(closed())

    together = texts.unionByName(factors_).repartition("str_id").sortWithinPartitions("str_id", "t", "k", "pos", "len", "src")
    return together.mapInArrow(run, "str_id long, n_symbols long, n_wrong long")


def _certified(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], ["str_id", "n_symbols", "n_wrong"])


#: Arm -> (builder, repair links, method of the disjoint array or parse).
ARMS = {
    "P1": ("interval", False, "shrink"),
    "P2": ("neighbour_fast", False, "shrink"),
    "P3": ("neighbour_lean", False, "shrink"),
    "P4": ("neighbour_fast", True, "shrink"),
    "P5": ("neighbour_lean", True, "shrink"),
    "P6": (None, False, "range_min"),
    "P7": (None, False, "direct"),
    "P8": (None, False, "range_min_two"),
    "P10": (None, False, "mirrored"),
}


def measure(df: DataFrame, arm: str, max_hops: int | None = None) -> DataFrame:
    """Stages of one arm with seconds, peak bytes and hops, a row per string batch and stage (str_id: the first string's)."""
    builder, repair, method = ARMS[arm]

    def kernel(ids, strings):
        ledger, rows, n = K.Ledger(), [], sum(map(len, strings))
        hops, status, n_factors = 0, "ok", 0
        clock = time.perf_counter()

        def lap(stage: str) -> None:
            nonlocal clock
            now = time.perf_counter()
            rows.append([stage, now - clock])
            clock = now

        if method in ("direct", "mirrored"):
            n_factors = len((K.direct if method == "direct" else K.mirrored)(_codes(strings), ledger, "auto", "blocks"))
            lap(method)
        else:
            b = K.Batch(strings, ledger).sort_suffixes()
            lap("suffix_sort")
            if builder:
                length, src = getattr(b, BUILDERS[builder])()
                lap("builder")
                if repair:
                    src = K.leftmost_lifting(length, src)
                    lap("leftmost")
                try:
                    length, src, hops = K.shrink_frontier(length, src, max_hops)
                except K.TooManyHops as stop:
                    hops, status = int(stop.args[0]), "too many hops"
                lap("shrink")
            else:
                length, src = getattr(b, method)()
                lap(method)
            if status == "ok":
                n_factors = sum(map(len, K.walk(b, length)))
                lap("walk")
        k = len(rows)
        return [ids[0]] * k, [n] * k, [n_factors] * k, [r[0] for r in rows], [r[1] for r in rows], [ledger.peak] * k, [hops] * k, [status] * k

    return _run(df, kernel, MEASURES)


def _parses(strings: list[str], arms: list[str]) -> Iterator[tuple[str, K.Parse]]:
    """Parses of the strings by each arm. The suffix order is made once for all that take it, what a builder gives once for the arms with and without repair, and a walk once for lengths that are equal."""
    b, built, walked = None, {}, []
    for arm in arms:
        builder, repair, method = ARMS[arm]
        if method in ("direct", "mirrored"):
            yield arm, (K.direct if method == "direct" else K.mirrored)(_codes(strings))
            continue
        b = K.Batch(strings).sort_suffixes() if b is None else b
        if builder:
            if builder not in built:
                built[builder] = getattr(b, BUILDERS[builder])()
            length, src = built[builder]
            length, src, _ = K.shrink_frontier(length, K.leftmost_lifting(length, src) if repair else src)
        else:
            length, src = getattr(b, method)()
        own = next((w for known, w in walked if np.array_equal(known, length)), None)
        if own is None:
            own = K.walk(b, length)
            walked.append((length, own))
        yield arm, K.parsed(b, length, src, own)


def arm_factors(df: DataFrame, arms: list[str]) -> DataFrame:
    """Factors of each arm, a row per batch of strings and arm: (str_id, arm, n_factors); str_id is the first string's."""

    def kernel(ids, strings):
        found = [(ids[0], arm, len(parse)) for arm, parse in _parses(strings, arms)]
        return list(zip(*found))

    return _run(df, kernel, "str_id long, arm string, n_factors long")


def arm_differences(df: DataFrame, base: str, others: dict[str, str]) -> DataFrame:
    """Factors that the parse of an arm doesn't share with the one of ``base``: (str_id, k, pos, len, side, arm). ``others``: name -> arm."""
    arms = [base, *others.values()]

    def kernel(ids, strings):
        out, first = [], None
        for arm, parse in _parses(strings, arms):
            columns = [parse.who, parse.number, parse.pos, np.maximum(1, parse.length)]
            first = columns if first is None else first
            if columns is first or all(map(np.array_equal, columns, first)):
                continue
            left, right = (set(zip(*(x.tolist() for x in c))) for c in (first, columns))
            for name in (n for n, a in others.items() if a == arm):
                out += [(ids[w], *f, side, name) for side, rows in (("left", left - right), ("right", right - left)) for w, *f in sorted(rows)]
        return list(zip(*out)) or [()] * 6

    return _run(df, kernel, "str_id long, k int, pos int, len int, side string, arm string")


def hop_counts(df: DataFrame) -> DataFrame:
    """Links passed over by a link repair that goes from left to right, per string from rightmost links, and of shrinking with either links."""

    def kernel(ids, strings):
        out = []
        for i, s in zip(ids, strings):
            b = K.Batch([s]).sort_suffixes()
            length, as_built = b.neighbour_lean()
            right = b.rightmost(length)
            left = K.leftmost_lifting(length, right)
            out.append((i, len(s), int(K.repair_hops(right, left).sum()), K.shrink_frontier(length, right)[2], K.shrink_frontier(length, left)[2]))
        return list(zip(*out))

    return _run(df, kernel, "str_id long, n long, repair_hops long, shrink_hops_rightmost long, shrink_hops_leftmost long")


def family_hops(df: DataFrame) -> DataFrame:
    """Links passed over by the repair from left to right on strings of growing runs, where the first letter of a run is linked to the first of the run before and all others to the first of their own."""

    def kernel(ids, strings):
        out = []
        for m, s in zip(ids, strings):
            b = K.Batch([s]).sort_suffixes()
            length, _ = b.neighbour_lean()
            begins = np.concatenate([[0], np.flatnonzero(b.codes != ord("a")) + 1])  # behind each separator
            run = np.searchsorted(begins, np.arange(b.n), "right") - 1
            own = begins[run]
            given = np.where(length > 0, np.where(own == np.arange(b.n), begins[np.maximum(run - 1, 0)], own), K.NONE)
            out.append((m, int(K.repair_hops(given, K.leftmost_lifting(length, given)).sum())))
        return list(zip(*out))

    return _run(df, kernel, "str_id long, repair_hops long")
