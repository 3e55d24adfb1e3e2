"""SQL functions: register(spark) makes them known to a session."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from strfac.functions import kernels as K

#: Symbols that go through the kernels at once; a longer string goes alone.
BATCH_SYMBOLS = 1 << 18

_FACTOR = "array<struct<pos:int,len:int,src:int,literal:string>>"


def _groups(s: pd.Series) -> Iterator[list[str | None]]:
    """Rows of an Arrow batch, as many at a time as the kernels take."""
    rows, size = [], 0
    for x in s:
        if rows and size + len(x or "") > BATCH_SYMBOLS:
            yield rows
            rows, size = [], 0
        rows.append(x)
        size += len(x or "")
    if rows:
        yield rows


def _by_groups(run: Callable[[list[str]], Iterable], dtype=object) -> Callable[[pd.Series], pd.Series]:
    """A vectorised function from one over lists of strings; null in, null out."""

    def whole(s: pd.Series) -> pd.Series:
        out = []
        for rows in _groups(s):
            out += [None if x is None else y for x, y in zip(rows, run([x or "" for x in rows]))]
        return pd.Series(out, dtype=dtype)

    return whole


def _links(values: np.ndarray) -> list:
    return [None if v < 0 else v for v in values.tolist()]


def _arrays(texts: list[str], disjoint: bool) -> tuple[K.Batch, np.ndarray, np.ndarray]:
    b = K.Batch(texts).sort_suffixes()
    length, src = b.neighbour_lean()
    src = K.leftmost_lifting(length, src)
    if disjoint:
        length, src, _ = K.shrink_frontier(length, src)
    return b, length, np.where(length > 0, src, K.NONE)


def _lengths(disjoint: bool):
    def run(texts):
        b, length, _ = _arrays(texts, disjoint)
        return [x.tolist() for x in b.split(length)]

    return run


def _sources(disjoint: bool):
    def run(texts):
        b, _, src = _arrays(texts, disjoint)
        return [_links(x) for x in b.split(b.own(src))]

    return run


def _factors(which: str):
    def run(texts):
        found = K.mirrored([np.frombuffer(t.encode("utf-32-le"), np.uint32).astype(np.int64) for t in texts]) if which == "mirrored" else K.parsed(*_arrays(texts, which == "disjoint"))
        return [[{"pos": p, "len": max(1, n), "src": q if n else None, "literal": None if n else t[p]} for p, n, q in own] for t, own in zip(texts, found.lists())]

    return run


def _counts(texts):
    b, length, _ = _arrays(texts, True)
    return [len(w) for w in K.walk(b, length)]


class FactorTable:
    """Table function: a string's disjoint factors, a row each; none for null."""

    def eval(self, s: str):
        if s:
            for k, f in enumerate(_factors("disjoint")([s])[0]):
                yield k, f["pos"], f["len"], f["src"], f["literal"]


factor_table = F.udtf(FactorTable, returnType="k int, pos int, len int, src int, literal string")


def _symbol_string(order: pd.Series, symbol: pd.Series) -> str:
    return "".join(symbol.iloc[np.argsort(order.to_numpy(), kind="stable")].dropna())


def symbol_string():
    """Aggregate function (order, symbol): the symbols of a group in order, null ones left out. It takes a group whole; ``sources.tables.symbol_strings`` does the same without Python."""
    return F.pandas_udf(_symbol_string, "string")


def register(spark: SparkSession) -> None:
    def decode_factors(a: pd.Series) -> pd.Series:
        return pd.Series([None if x is None else K.decode([(f["len"], f["src"], f["literal"]) for f in x]) for x in a])

    for name, run, kind in (
        ("overlap_len", _by_groups(_lengths(False)), "array<int>"),
        ("overlap_src", _by_groups(_sources(False)), "array<int>"),
        ("disjoint_len", _by_groups(_lengths(True)), "array<int>"),
        ("disjoint_src", _by_groups(_sources(True)), "array<int>"),
        ("disjoint_factors", _by_groups(_factors("disjoint")), _FACTOR),
        ("overlap_factors", _by_groups(_factors("overlap")), _FACTOR),
        ("mirrored_factors", _by_groups(_factors("mirrored")), _FACTOR),
        ("factor_count", _by_groups(_counts, "Int64"), "int"),
        ("decode_factors", decode_factors, "string"),
    ):
        spark.udf.register(name, F.pandas_udf(run, kind))
    spark.udf.register("symbol_string", symbol_string())
    spark.udtf.register("factor_table", factor_table)
