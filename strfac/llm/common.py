"""Helpers shared by the training-data operators.

Words are the maximal runs of bytes other than 0x20 and 0x09-0x0D, which is what ``bytes.split()`` returns.
"""

from __future__ import annotations

import gc
import os
from collections.abc import Callable, Iterator
from functools import wraps

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strfac.functions.shared import reliable as reliable

#: The word pattern in regular-expression form, for SQL.
WORD = r"[^\x20\x09-\x0D]+"
#: Rows handed to a Python worker at a time; whole texts travel, so the default of 10,000 is too many.
BATCH_ROWS = 500


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small_batches(spark: SparkSession, rows: int = BATCH_ROWS) -> None:
    """Bounds what one Arrow batch of long texts can hold; a run-time setting, results don't depend on it."""
    if int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) > rows:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


def steady(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """A kernel for mapInArrow without Python's search for cycles: kernels make none, and looking through millions of words costs more than half of their time."""

    @wraps(run)
    def quiet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        gc.disable()
        try:
            yield from run(batches)
        finally:
            gc.enable()

    return quiet


def shuffle_parts(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def free_name(columns: list[str], name: str) -> str:
    """``name``, longer by underscores until no column is called so, in any case."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def vocabulary_path(name: str) -> str:
    """Where a public tokenizer's file lies; STRFAC_TOKENIZERS names another folder."""
    if folder := os.environ.get("STRFAC_TOKENIZERS"):
        return os.path.join(folder, name)
    from strfac import _tokenizer_assets

    return _tokenizer_assets.path(name)
