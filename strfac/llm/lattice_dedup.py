"""Near-duplicate vectors: lattice hashing with E8, probing of neighbouring cells, exact cosine.

Each of ``TABLES`` tables projects a unit vector at random to ``BLOCKS`` times eight dimensions and decodes each eight
to the nearest point of the E8 lattice; the points name its cell. A vector is also entered in the cells that lie
nearest beside its own (those of ``PROBES`` minimal lattice vectors that its residual points to most). Vectors of one
label that share a cell are candidates. Sign sketches screen them, and the cosine in double precision decides.

As with documents, equal vectors form a class first, each cell pairs its classes with the least one, and only cells
that hold several components afterwards are searched in blocks; links between different texts aren't lost to that.
How many vectors each one links with directly is counted in blocks of the components that come out.

Defined cases: a vector that is null, zero, or holds null or non-finite components, or has a null label or key, links
with nothing (n_links 0, component its own key, kept); rows with equal vectors link with each other; vectors of
different length don't link; other columns aren't read; an empty table gives no rows. Two different vectors under one
key are one node to the components.
"""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strfac.llm.common import reliable, small_batches, steady, table
from strfac.llm.graph import components
from strfac.llm.minhash_dedup import _groups, differing_bits, screen_blocks

COSINE = 0.93
TABLES, BLOCKS, PROBES = 24, 2, 4
SCALE = 1.8
SIGN_BITS = 256
#: Differing sign bits beyond which a pair at the least cosine would lie six standard errors off.
_SHARE = math.acos(COSINE) / math.pi
MOST_BITS = int(SIGN_BITS * _SHARE + 6 * math.sqrt(SIGN_BITS * _SHARE * (1 - _SHARE)))
BLOCK = 1024


def minimal_vectors() -> np.ndarray:
    """The 240 shortest vectors of E8: two entries of +-1, or eight of +-1/2 with an even number of minus signs."""
    pairs = [np.eye(8)[i] * s + np.eye(8)[j] * t for i, j in itertools.combinations(range(8), 2) for s in (1, -1) for t in (1, -1)]
    halves = [np.array(s) for s in itertools.product((0.5, -0.5), repeat=8) if sum(v < 0 for v in s) % 2 == 0]
    return np.array(pairs + halves)


_ROOTS = minimal_vectors()


def _even_integers(x: np.ndarray) -> np.ndarray:
    """Nearest integer vectors with an even sum."""
    near = np.rint(x)
    off = x - near
    odd = np.flatnonzero(near.sum(-1).astype(np.int64) & 1)
    worst = np.abs(off[odd]).argmax(-1)
    near[odd, worst] += np.where(off[odd, worst] >= 0, 1, -1)
    return near


def nearest_e8(x: np.ndarray) -> np.ndarray:
    """Nearest lattice points of the rows of ``x``: the better of both cosets of the even integer vectors."""
    a, b = _even_integers(x), _even_integers(x - 0.5) + 0.5
    return np.where((((x - a) ** 2).sum(-1) <= ((x - b) ** 2).sum(-1))[:, None], a, b)


def cells(unit: np.ndarray, tables: int, blocks: int, probes: int, scale: float) -> np.ndarray:
    """Cell keys, tables * (1 + probes) for each row: its own cell and the neighbours, of every table."""
    n, d = unit.shape
    rng = np.random.default_rng(d)
    out = np.empty((n, tables, 1 + probes), np.uint64)
    mixer = np.random.default_rng(8).integers(1, 2**63, 8 * blocks, dtype=np.uint64) | np.uint64(1)
    for t in range(tables):
        y = unit @ (rng.normal(size=(d, 8 * blocks)) * scale / math.sqrt(8)) + rng.uniform(0, 1, 8 * blocks)
        parts = y.reshape(n * blocks, 8)
        point = nearest_e8(parts)
        toward = ((parts - point) @ _ROOTS.T).reshape(n, blocks * 240)
        best = np.argpartition(-toward, probes, axis=1)[:, :probes] if probes else np.empty((n, 0), int)
        home = np.rint(point * 2).astype(np.int64).reshape(n, blocks * 8).view(np.uint64)
        steps = np.zeros((blocks * 240, 8 * blocks), np.int64)
        for b in range(blocks):
            steps[b * 240 : (b + 1) * 240, b * 8 : (b + 1) * 8] = np.rint(_ROOTS * 2)
        with np.errstate(over="ignore"):
            own = (home * mixer).sum(1, dtype=np.uint64)
            moved = (steps.view(np.uint64) * mixer).sum(1, dtype=np.uint64)
            keys = np.concatenate([own[:, None], own[:, None] + moved[best]], axis=1)  # the key is linear in the point
            keys = (keys ^ (keys >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) + np.uint64(t + 1)
        out[:, t] = keys ^ (keys >> np.uint64(32))
    return out.reshape(n, -1).view(np.int64)


def sign_sketch(unit: np.ndarray) -> np.ndarray:
    side = unit @ np.random.default_rng(unit.shape[1] + 1).normal(size=(unit.shape[1], SIGN_BITS)) >= 0
    return np.packbits(side, axis=1, bitorder="little").view("<i8")


def usable(vector) -> bool:
    if vector is None or not len(vector) or any(v is None for v in vector):
        return False
    x = np.array(vector, float)
    return bool(np.isfinite(x).all() and x.any() and np.isfinite(x @ x))


def prepared(vectors: DataFrame, id_col: str, vector_col: str, label_col: str, tables: int, blocks: int, probes: int, scale: float) -> DataFrame:
    """vec_id, label, vec (bytes of doubles, null if it can't link), cells, sketch."""
    small_batches(vectors.sparkSession, 2000)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            labels, rows = batch.column(1).to_pylist(), batch.column(2).to_pylist()
            good = [label is not None and usable(v) for label, v in zip(labels, rows)]
            vec, cell, sketch = ([None] * len(rows) for _ in range(3))
            for size in {len(v) for v, g in zip(rows, good) if g}:
                at = [i for i, g in enumerate(good) if g and len(rows[i]) == size]
                x = np.array([rows[i] for i in at], float)
                x = x + 0.0  # -0.0 and 0.0 are the same component
                unit = x / np.linalg.norm(x, axis=1, keepdims=True)
                for i, v, c, s in zip(at, x, cells(unit, tables, blocks, probes, scale), sign_sketch(unit)):
                    vec[i], cell[i], sketch[i] = v.tobytes(), c, s
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(vec, pa.binary()), pa.array(cell, pa.list_(pa.int64())), pa.array(sketch, pa.list_(pa.int64()))], ["vec_id", "label", "vec", "cells", "sketch"])

    source = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(label_col).cast("string").alias("label"), F.col(vector_col).cast("array<double>").alias("v"))
    return source.mapInArrow(steady(run), "vec_id long, label string, vec binary, cells array<long>, sketch array<long>")


def _unit(rows: list[bytes]) -> np.ndarray:
    return np.array([np.frombuffer(r) for r in rows])


def _linked(a: np.ndarray, b: np.ndarray, cosine: float) -> np.ndarray:
    """Rows of a against rows of b."""
    return (a @ b.T) / (np.linalg.norm(a, axis=1)[:, None] * np.linalg.norm(b, axis=1)) >= cosine


def confirm_pairs(pairs: DataFrame, vectors: DataFrame, cosine: float) -> DataFrame:
    both = pairs.join(vectors.select(F.col("node").alias("b"), F.col("vec").alias("vec_b")), "b").join(vectors.select(F.col("node").alias("a"), F.col("vec").alias("vec_a")), "a").select("a", "b", "vec_a", "vec_b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = list(zip(batch.column(2).to_pylist(), batch.column(3).to_pylist()))
            keep = [len(x) == len(y) for x, y in rows]
            for size in {len(x) for (x, _), k in zip(rows, keep) if k}:
                at = [i for i, k in enumerate(keep) if k and len(rows[i][0]) == size]
                x, y = _unit([rows[i][0] for i in at]), _unit([rows[i][1] for i in at])
                good = (x * y).sum(1) / (np.linalg.norm(x, axis=1) * np.linalg.norm(y, axis=1)) >= cosine
                for i, g in zip(at, good):
                    keep[i] = bool(g)
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.mapInArrow(steady(run), "a long, b long")


def confirm_blocks(asks: DataFrame, labels: DataFrame, vectors: DataFrame, cosine: float) -> DataFrame:
    """From (node, component): a link (a, b) between the node and each block of the component that holds one."""
    sizes = labels.groupBy("component").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("n_blocks"))
    wanted = reliable(asks.select("component").distinct().join(sizes, "component"))
    members = labels.join(wanted, "component").select("component", F.pmod(F.xxhash64("node"), F.col("n_blocks")).cast("int").alias("block"), F.lit(False).alias("asks"), "node")
    asking = asks.join(wanted, "component").select("component", F.explode(F.sequence(F.lit(0), F.col("n_blocks") - 1)).alias("block"), F.lit(True).alias("asks"), "node")
    dealt = members.unionByName(asking).join(vectors.select("node", "vec"), "node").select("component", "block", "asks", "node", "vec")
    dealt = dealt.repartition("component", "block").sortWithinPartitions("component", "block", "asks")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _groups(batches, 2):
            links = []
            for size in {len(r[4]) for r in rows}:
                own, asking = ([r for r in rows if r[2] is flag and len(r[4]) == size] for flag in (False, True))
                if own and asking:
                    hit = _linked(_unit([r[4] for r in asking]), _unit([r[4] for r in own]), cosine)
                    links += [(r[3], own[int(h.argmax())][3]) for r, h in zip(asking, hit) if h.any()]
            yield pa.RecordBatch.from_arrays([pa.array([x[i] for x in links], pa.int64()) for i in (0, 1)], ["a", "b"])

    return dealt.mapInArrow(steady(run), "a long, b long").where("a <> b")


def count_links(members: DataFrame, cosine: float) -> DataFrame:
    """From (component, node, size, vec): (node, linked rows with itself), every block against every block of its component."""
    sizes = reliable(members.groupBy("component").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("n_blocks")))
    placed = members.join(sizes, "component").withColumn("mine", F.pmod(F.xxhash64("node"), F.col("n_blocks")).cast("int"))
    every = F.explode(F.sequence(F.lit(0), F.col("n_blocks") - 1))
    left = placed.select("component", F.col("mine").alias("i"), every.alias("j"), F.lit(True).alias("asks"), "node", "size", "vec")
    right = placed.select("component", every.alias("i"), F.col("mine").alias("j"), F.lit(False).alias("asks"), "node", "size", "vec")
    dealt = left.unionByName(right).repartition("component", "i", "j").sortWithinPartitions("component", "i", "j", "asks")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _groups(batches, 3):
            nodes, counts = [], []
            for size in {len(r[6]) for r in rows}:
                own, asking = ([r for r in rows if r[3] is flag and len(r[6]) == size] for flag in (False, True))
                if own and asking:
                    hit = _linked(_unit([r[6] for r in asking]), _unit([r[6] for r in own]), cosine)
                    nodes += [(r[4], r[6]) for r in asking]
                    counts += (hit @ np.array([r[5] for r in own], float)).astype(np.int64).tolist()
            yield pa.RecordBatch.from_arrays([pa.array([n for n, _ in nodes], pa.int64()), pa.array([v for _, v in nodes], pa.binary()), pa.array(counts, pa.int64())], ["node", "vec", "n"])

    return dealt.mapInArrow(steady(run), "node long, vec binary, n long").groupBy("node", "vec").agg(F.sum("n").alias("n"))


def near_duplicates(vectors: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label", cosine: float = COSINE, tables: int = TABLES, blocks: int = BLOCKS, probes: int = PROBES, scale: float = SCALE) -> DataFrame:
    """One row per vector: vec_id, n_links, component_id, kept."""
    ready = reliable(prepared(vectors, id_col, vector_col, label_col, tables, blocks, probes, scale))
    grouped = ready.where("vec IS NOT NULL AND vec_id IS NOT NULL").groupBy("label", "vec").agg(F.min("vec_id").alias("node"), F.count("*").alias("size"), F.min(F.struct("cells", "sketch")).alias("x"))
    classes = reliable(grouped.select("label", "vec", "node", "size", "x.*"))
    keyed = classes.select("node", F.explode("cells").alias("cell"), "label").select("node", F.xxhash64("label", "cell").alias("bucket"))
    centers = reliable(keyed.groupBy("bucket").agg(F.min("node").alias("center"), F.count("*").alias("n")).where("n > 1").drop("n"))
    members = reliable(keyed.join(centers, "bucket"))
    side = lambda x: classes.select(F.col("node").alias(x), F.col("sketch").alias(f"sketch_{x}"))
    pairs = members.where("node <> center").select(F.col("center").alias("a"), F.col("node").alias("b")).distinct()
    close = reliable(pairs.join(side("a"), "a").join(side("b"), "b").where(differing_bits("sketch_a", "sketch_b") <= MOST_BITS).select("a", "b"))
    links = reliable(confirm_pairs(close, classes, cosine))
    labels = components(links)
    named = reliable(members.select("bucket", "node").join(labels, "node", "left").select("bucket", "node", F.coalesce("component", "node").alias("component")))
    open_ = reliable(named.groupBy("bucket").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("bucket"))
    waiting = named.join(open_, "bucket").join(classes.select("node", "sketch"), "node").select("bucket", "node", "component", "sketch")
    asks = reliable(screen_blocks(waiting, MOST_BITS))
    more = reliable(confirm_blocks(asks, named.select("node", "component").distinct(), classes, cosine))
    labels = components(links.union(more)) if not more.isEmpty() else labels
    in_groups = labels.join(classes.select("node", "size", "vec"), "node")
    counts = reliable(count_links(in_groups.select("component", "node", "size", "vec"), cosine))
    named_classes = classes.select("label", "vec", "node", "size").join(labels, "node", "left").join(counts, ["node", "vec"], "left")
    verdict = reliable(named_classes.select("label", "vec", (F.coalesce("n", "size") - 1).alias("n_links"), F.coalesce("component", "node").alias("component")))
    out = ready.select("vec_id", F.when(F.col("vec_id").isNotNull(), F.col("label")).alias("label"), "vec").join(verdict, ["label", "vec"], "left")
    out = out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component", "vec_id").alias("component_id"))
    return out.withColumn("kept", F.col("component_id").eqNullSafe(F.col("vec_id")))


def op10_vector_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


OP10_SQL = f"""
WITH RECURSIVE
g AS (SELECT vec_id, label, embedding::DOUBLE[] AS v FROM embeddings WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
e AS (SELECT a.vec_id AS u, b.vec_id AS v FROM g a JOIN g b ON a.label = b.label AND len(a.v) = len(b.v) AND a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.v, b.v) >= {COSINE}),
r(u, v) AS (SELECT u, v FROM e UNION SELECT r.u, e.v FROM r JOIN e ON r.v = e.u),
n AS (SELECT u, count(*) AS n FROM e GROUP BY u),
m AS (SELECT u, min(v) AS v FROM r GROUP BY u)
SELECT x.vec_id, coalesce(n.n, 0)::BIGINT AS n_links, least(x.vec_id, coalesce(m.v, x.vec_id)) AS component_id, x.vec_id <= coalesce(m.v, x.vec_id) AS kept
FROM embeddings x LEFT JOIN n ON n.u = x.vec_id LEFT JOIN m ON m.u = x.vec_id
"""
