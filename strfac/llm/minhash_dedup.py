"""Near-duplicate documents: MinHash bands give candidates, odd sketches screen them, full shingle sets confirm.

1. One pass over the texts gives each document the size and a 128-bit key of its shingle set, its band keys and its
   odd sketch. Documents with equal sets form a class, named by its least id; only classes go on.
2. In each bucket (classes with the same band key) every class is paired with the least one. Pairs whose sketches
   differ by too many bits are dropped; the rest are compared by their full sets. Links give components.
3. Buckets that still hold several components go on. All classes outside a bucket's largest component are held
   against the bucket, by sketches, in blocks of ``BLOCK``; what survives names (class, other component), and the class
   is compared by full sets with that component, in blocks again. After that, every two classes that share a bucket
   are either in one component or compared (or far apart by their sketches).

No bucket is cut and no group is expanded into all pairs: a group of copies is one class, and a group of near copies
costs as many comparisons as it has members, plus those members that the least one doesn't link.

Defined cases: texts without words (or null) have empty sets, are linked with nothing and kept; a null key is linked
with nothing and kept; rows with the same key are one document to the graph and a row each in the result; other
columns aren't read; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from strfac.llm import shingles
from strfac.llm.common import free_name, reliable, small_batches, steady, table
from strfac.llm.graph import components

SIMILARITY = 80  # per cent
#: How far a sketch's estimate may lie below a pair's similarity (five standard errors).
SLACK = 0.12
BLOCK = 256


def signatures(docs: DataFrame, id_col: str, text_col: str, words: int) -> DataFrame:
    """doc_id, n_shingles, set_key (null if empty), bands, sketch."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shingles.WordHashes()
        for batch in batches:
            sets = [shingles.shingle_set(t, known, words) for t in batch.column(1).to_pylist()]
            full = [i for i, s in enumerate(sets) if len(s)]
            samples = shingles.minhash([sets[i] for i in full])
            bands, sketch = shingles.bands(samples), shingles.odd_sketch(samples)
            at = {i: k for k, i in enumerate(full)}
            pick = lambda rows: pa.array([rows[at[i]] if i in at else None for i in range(len(sets))], pa.list_(pa.int64()))  # noqa: E731, B023
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array([shingles.set_key(s) or None for s in sets], pa.binary()), pick(bands), pick(sketch)], ["doc_id", "n_shingles", "set_key", "bands", "sketch"])

    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return source.mapInArrow(steady(run), "doc_id long, n_shingles long, set_key binary, bands array<long>, sketch array<long>")


def differing_bits(a: str, b: str) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda s, v: s + v)


def linked_sets(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    small, large = sorted((len(a), len(b)))
    if not small or 100 * small < percent * large:
        return False
    both = len(np.intersect1d(a, b, assume_unique=True))
    return 100 * both >= percent * (small + large - both)


def confirm_pairs(pairs: DataFrame, texts: DataFrame, words: int, percent: int) -> DataFrame:
    """Those (a, b) whose full sets are similar enough."""
    small_batches(pairs.sparkSession)
    b_side = pairs.join(texts.select(F.col("doc_id").alias("b"), F.col("text").alias("text_b")), "b")
    both = b_side.join(texts.select(F.col("doc_id").alias("a"), F.col("text").alias("text_a")), "a").select("a", "b", "text_a", "text_b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, last, last_set = shingles.WordHashes(), object(), None
        for batch in batches:
            keep = []
            for text_a, text_b in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist()):
                if text_a != last:
                    last, last_set = text_a, shingles.shingle_set(text_a, known, words)
                keep.append(linked_sets(last_set, shingles.shingle_set(text_b, known, words), percent))
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.mapInArrow(steady(run), "a long, b long")


def _groups(batches: Iterator[pa.RecordBatch], n_keys: int) -> Iterator[list[tuple]]:
    """Runs of rows with equal first columns; the rows come sorted."""
    key, rows = None, []
    for batch in batches:
        for row in zip(*(c.to_pylist() for c in batch.columns)):
            if row[:n_keys] != key:
                if rows:
                    yield rows
                key, rows = row[:n_keys], []
            rows.append(row)
    if rows:
        yield rows


def screen_blocks(members: DataFrame, most_bits: int) -> DataFrame:
    """From (bucket, node, component, sketch) of unresolved buckets: (node, component) that may hold a link between the two."""
    per = members.groupBy("bucket", "component").agg(F.count("*").alias("size"), F.min("node").alias("least"))
    largest = per.groupBy("bucket").agg(F.max(F.struct("size", "component")).alias("top"), F.sum("size").alias("n"))
    largest = reliable(largest.select("bucket", F.col("top.component").alias("main"), F.ceil(F.col("n") / BLOCK).cast("int").alias("n_blocks")))
    placed = members.join(largest, "bucket")
    rows = placed.withColumn("mine", F.pmod(F.xxhash64("node", "bucket"), F.col("n_blocks")).cast("int"))
    as_row = rows.select("bucket", F.col("mine").alias("block"), F.lit(False).alias("asks"), "node", "component", "sketch")
    asking = rows.where("component <> main").select("bucket", F.explode(F.sequence(F.lit(0), F.col("n_blocks") - 1)).alias("block"), F.lit(True).alias("asks"), "node", "component", "sketch")
    dealt = as_row.unionByName(asking).repartition("bucket", "block").sortWithinPartitions("bucket", "block", "asks")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _groups(batches, 2):
            own = [r for r in rows if not r[2]]
            if not own:
                continue
            sketches = np.array([r[5] for r in own], np.int64).view(np.uint64)
            comps = np.array([r[4] for r in own])
            found = set()
            for r in rows:
                if r[2]:
                    bits = np.bitwise_count(sketches ^ np.array(r[5], np.int64).view(np.uint64)).sum(1)
                    found.update((r[3], c) for c in np.unique(comps[(bits <= most_bits) & (comps != r[4])]).tolist())
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in found], pa.int64()) for i in (0, 1)], ["node", "component"])

    return dealt.mapInArrow(steady(run), "node long, component long").distinct()


def confirm_blocks(asks: DataFrame, labels: DataFrame, texts: DataFrame, words: int, percent: int) -> DataFrame:
    """From (node, component): links (a, b) between the node and members of the component, one per block at least if there are any."""
    small_batches(asks.sparkSession)
    sizes = labels.groupBy("component").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("n_blocks"))
    wanted = reliable(asks.select("component").distinct().join(sizes, "component"))
    members = labels.join(wanted, "component").select("component", F.pmod(F.xxhash64("node"), F.col("n_blocks")).cast("int").alias("block"), F.lit(False).alias("asks"), "node")
    asking = asks.join(wanted, "component").select("component", F.explode(F.sequence(F.lit(0), F.col("n_blocks") - 1)).alias("block"), F.lit(True).alias("asks"), "node")
    dealt = members.unionByName(asking).join(texts.withColumnRenamed("doc_id", "node"), "node").select("component", "block", "asks", "node", "text")
    dealt = dealt.repartition("component", "block").sortWithinPartitions("component", "block", "asks")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shingles.WordHashes()
        for rows in _groups(batches, 2):
            own = [(r[3], shingles.shingle_set(r[4], known, words)) for r in rows if not r[2]]
            if not own:
                continue
            size = np.array([len(s) for _, s in own])
            hashes = np.concatenate([s for _, s in own])
            order = np.argsort(hashes, kind="stable")
            hashes, whose = hashes[order], np.repeat(np.arange(len(own)), size)[order]
            links = []
            for r in rows:
                if not r[2]:
                    continue
                s = shingles.shingle_set(r[4], known, words)
                lo, hi = np.searchsorted(hashes, s, "left"), np.searchsorted(hashes, s, "right")
                hit = np.repeat(lo - np.concatenate([[0], np.cumsum(hi - lo)[:-1]]), hi - lo) + np.arange((hi - lo).sum())
                both = np.bincount(whose[hit], minlength=len(own))
                good = np.flatnonzero((100 * both >= percent * (size + len(s) - both)) & (both > 0))
                links += [(r[3], own[k][0]) for k in good[:1] if own[k][0] != r[3]]
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in links], pa.int64()) for i in (0, 1)], ["a", "b"])

    return dealt.mapInArrow(steady(run), "a long, b long")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5, percent: int = SIMILARITY) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id, kept."""
    sig = reliable(signatures(docs, id_col, text_col, words))
    classes = sig.where("set_key IS NOT NULL AND doc_id IS NOT NULL").groupBy("set_key").agg(F.min("doc_id").alias("node"), F.min(F.struct("n_shingles", "bands", "sketch")).alias("x"))
    classes = reliable(classes.select("set_key", "node", "x.*"))
    keyed = classes.select("node", F.explode("bands").alias("bucket"))
    centers = reliable(keyed.groupBy("bucket").agg(F.min("node").alias("center"), F.count("*").alias("n")).where("n > 1").drop("n"))
    members = reliable(keyed.join(centers, "bucket"))
    sketches = classes.select("node", "n_shingles", "sketch")
    most_bits = shingles.most_differing_bits(percent / 100, SLACK)
    pairs = members.where("node <> center").select(F.col("center").alias("a"), F.col("node").alias("b")).distinct()
    side = lambda x: sketches.select(F.col("node").alias(x), F.col("n_shingles").alias(f"n_{x}"), F.col("sketch").alias(f"sketch_{x}"))
    close = pairs.join(side("a"), "a").join(side("b"), "b").where(100 * F.least("n_a", "n_b") >= percent * F.greatest("n_a", "n_b")).where(differing_bits("sketch_a", "sketch_b") <= most_bits)
    close = reliable(close.select("a", "b"))
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    texts = reliable(source.join(members.select(F.col("node").alias("doc_id")).distinct(), "doc_id", "left_semi"))
    links = reliable(confirm_pairs(close, texts, words, percent))
    labels = components(links)
    # buckets that still hold several components
    named = reliable(members.select("bucket", "node").join(labels, "node", "left").select("bucket", "node", F.coalesce("component", "node").alias("component")))
    open_ = reliable(named.groupBy("bucket").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("bucket"))
    waiting = named.join(open_, "bucket").join(sketches.select("node", "sketch"), "node")
    asks = reliable(screen_blocks(waiting.select("bucket", "node", "component", "sketch"), most_bits))
    all_labels = named.select("node", "component").distinct()
    more = reliable(confirm_blocks(asks, all_labels, texts, words, percent))
    labels = components(links.union(more)) if not more.isEmpty() else labels
    named_rows = sig.select("doc_id", "n_shingles", "set_key").join(classes.select("set_key", "node"), "set_key", "left")
    out = named_rows.join(labels, "node", "left").select("doc_id", "n_shingles", F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "node", "doc_id")).alias("component_id"))
    return out.withColumn("kept", F.col("component_id").eqNullSafe(F.col("doc_id")))


def op9_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), words=2)


def dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The documents of which each group keeps the one with the least id; of rows with the same id and text one stays, other texts under that id stay too. The columns of ``docs``."""
    found, name = near_duplicates(docs, words=5), free_name(docs.columns, "gone")
    gone = found.where("NOT kept").select(F.col("doc_id").alias(name)).distinct()
    left = docs.join(gone, F.col("doc_id").cast("long") == F.col(name), "left_anti")
    if not docs.where("doc_id IS NOT NULL").groupBy("doc_id").count().where("count > 1").isEmpty():
        left = left.where("doc_id IS NULL").unionByName(left.where("doc_id IS NOT NULL").dropDuplicates(["doc_id", "text"]))
    return left


OP9_SQL = r"""
WITH RECURSIVE
w AS (SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
s AS (
  SELECT DISTINCT doc_id, ws[i] AS a, ws[i + 1] AS b FROM (SELECT doc_id, ws, unnest(range(1, len(ws))) AS i FROM w WHERE len(ws) > 1)
  UNION ALL SELECT doc_id, ws[1], NULL FROM w WHERE len(ws) = 1),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT x.doc_id AS u, y.doc_id AS v, count(*) AS k FROM s x JOIN s y ON x.a = y.a AND x.b IS NOT DISTINCT FROM y.b AND x.doc_id < y.doc_id GROUP BY ALL),
e AS (SELECT u, v FROM p JOIN n nu ON nu.doc_id = u JOIN n nv ON nv.doc_id = v WHERE 100 * k >= 80 * (nu.n + nv.n - k)),
b AS (SELECT u, v FROM e UNION ALL SELECT v, u FROM e),
r(u, v) AS (SELECT u, v FROM b UNION SELECT r.u, b.v FROM r JOIN b ON r.v = b.u)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, least(d.doc_id, coalesce(m.v, d.doc_id)) AS component_id, d.doc_id <= coalesce(m.v, d.doc_id) AS kept
FROM documents d LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT u, min(v) AS v FROM r GROUP BY u) m ON m.u = d.doc_id
"""
