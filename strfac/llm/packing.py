"""Packing of examples into training sequences: vector bin packing by the dot-product heuristic.

An example asks for three resources at once: tokens, segments and loss-bearing tokens. A sequence is filled by taking,
again and again, the waiting piece that fits and whose demand has the largest dot product with what the sequence has
left (both as shares of the limits). When nothing fits and cutting is allowed, the piece that ranks first is cut to
the tokens left. Every task packs the rows that it reads, holding at most ``POOL`` pieces, so texts aren't shuffled and
a task's memory doesn't depend on the input. What is left over in a task, less than a sequence, goes on with its ids:
the rests of ``MERGED`` tasks are packed together, and the rests of that again, until one task is left. So at most one
sequence of the whole table is short for want of tokens.

Defined cases: a null text is an empty one (its only id is the end id); repeated rows are packed each on its own; a
null key stays null; an empty table gives no rows; other columns aren't read.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strfac.llm.common import reliable, shuffle_parts, small_batches, steady, table
from strfac.llm.wordcode import coder

MAX_TOKENS = 4096
MAX_SEGMENTS = 512
#: Pieces that wait in a task at most.
POOL = 1024
#: Tasks whose rests are packed together.
MERGED = 64
END_ID = 2
VOCABULARY = "word_bpe_49k.json"
#: A sequence's number: the round of merging, the task, the sequence in the task.
ROUND_SHIFT, TASK_SHIFT = 60, 38


class Piece:
    """A run of an example's tokens: ``ids`` and, for each of them, whether it bears loss (None: all do)."""

    __slots__ = ("key", "start", "ids", "loss", "total")

    def __init__(self, key, start: int, ids: np.ndarray, loss: np.ndarray | None, total: int):
        self.key, self.start, self.ids, self.loss, self.total = key, start, ids, loss, total

    def demand(self) -> tuple[int, int, int]:
        n = len(self.ids)
        return n, 1, n if self.loss is None else int(self.loss.sum())

    def cut(self, n: int) -> tuple[Piece, Piece]:
        a, b = (None, None) if self.loss is None else (self.loss[:n], self.loss[n:])
        return Piece(self.key, self.start, self.ids[:n], a, self.total), Piece(self.key, self.start + n, self.ids[n:], b, self.total)


class Packer:
    """Takes pieces, gives full sequences (lists of pieces)."""

    def __init__(self, limits: tuple[int, int, int], cutting: bool = True, pool: int = POOL):
        self.limits, self.cutting, self.most = np.array(limits, float), cutting, pool
        self.pieces: list[Piece] = []

    def add(self, piece: Piece) -> Iterator[list[Piece]]:
        top = int(self.limits[0])
        while len(piece.ids) > top or (self.cutting and len(piece.ids) == top):
            if not self.cutting:
                raise ValueError(f"an example of {len(piece.ids)} tokens is longer than a sequence")
            head, piece = piece.cut(top)
            if head.demand()[2] <= self.limits[2]:
                yield [head]
            else:  # too much loss for one sequence: halves go the usual way
                self.pieces += head.cut(top // 2)
            if not len(piece.ids):
                break
        if len(piece.ids):
            self.pieces.append(piece)
        while len(self.pieces) > self.most:
            yield from self.fill(len(self.pieces) * 3 // 4)

    pieces_wait = False

    def fill(self, down_to: int = 0) -> Iterator[list[Piece]]:
        """Sequences until at most ``down_to`` pieces wait."""
        while len(self.pieces) > down_to:
            pieces = self.pieces
            demand = np.array([p.demand() for p in pieces], float)
            shares = demand / self.limits
            waiting = np.ones(len(pieces), bool)
            alive = len(pieces)
            while alive > down_to and alive:
                left, chosen = self.limits.copy(), []
                while True:
                    score = shares @ (left / self.limits)
                    fits = waiting & (demand <= left).all(1)
                    if fits.any():
                        k = int(np.argmax(np.where(fits, score, -1.0)))
                        waiting[k] = False
                        alive -= 1
                        chosen.append(pieces[k])
                        left -= demand[k]
                        if left[0] <= 0:
                            break
                        continue
                    if self.cutting and waiting.any() and left.min() >= 1:
                        k = int(np.argmax(np.where(waiting, score, -1.0)))
                        n = int(min(left[0], demand[k][0] - 1))
                        if pieces[k].loss is not None:
                            n = min(n, int(np.searchsorted(np.cumsum(pieces[k].loss), left[2], side="right")))
                        if n > 0:
                            head, pieces[k] = pieces[k].cut(n)
                            demand[k] = pieces[k].demand()
                            shares[k] = demand[k] / self.limits
                            chosen.append(head)
                    break
                if not chosen:  # a piece that alone breaks a limit and can't be cut to it
                    raise ValueError("an example breaks a limit by itself")
                self.pieces_wait = bool(waiting.any())
                yield chosen
            self.pieces = [p for p, w in zip(pieces, waiting) if w]


PIECES = "start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, loss_tokens long"


#: Of a rest: its ids and which of them bear loss (null: all do). Null in rows of a sequence.
REST = "rest binary, rest_loss binary"


class _Rows:
    def __init__(self, turn: int):
        self.names = ["key", *(x.split()[0] for x in f"{PIECES}, {REST}".split(", "))]
        self.kinds = [pa.int64()] * 8 + [pa.binary()] * 2
        self.base = (turn << ROUND_SHIFT) + ((TaskContext.get().partitionId() if TaskContext.get() else 0) << TASK_SHIFT)
        self.n, self.rows = 0, []

    def put(self, sequence: list[Piece], rest: bool = False) -> None:
        offset = 0
        for p in sequence:
            more = (p.ids.tobytes(), None if p.loss is None else p.loss.astype("u1").tobytes()) if rest else (None, None)
            self.rows.append((p.key, p.start, len(p.ids), zlib.crc32(p.ids.tobytes()), p.total, self.base + self.n, offset, p.demand()[2], *more))
            offset += len(p.ids)
        self.n += 1

    def finish(self, packer: Packer, last: bool) -> None:
        """Packs what waits; the sequence that stays short is a rest unless this is the last task."""
        top = int(packer.limits[0])
        for sequence in packer.fill():
            self.put(sequence, not last and not packer.pieces_wait and sum(len(p.ids) for p in sequence) < top)

    def batch(self) -> pa.RecordBatch:
        cols = list(zip(*self.rows)) or [()] * len(self.names)
        self.rows = []
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, self.kinds)], self.names)


def _merged(first: DataFrame, tasks: int, id_col: str, limits: tuple[int, int, int], cutting: bool) -> DataFrame:
    """The sequences of the first round, and those of the rests, round by round."""
    turn, written = 0, reliable(first)
    done = [written.where("rest IS NULL")]
    while tasks > 1:
        turn, tasks = turn + 1, -(-tasks // MERGED)
        last = tasks == 1

        def run(batches: Iterator[pa.RecordBatch], turn: int = turn, last: bool = last) -> Iterator[pa.RecordBatch]:
            packer, rows = Packer(limits, cutting), _Rows(turn)
            for batch in batches:
                for row in batch.to_pylist():
                    loss = None if row["rest_loss"] is None else np.frombuffer(row["rest_loss"], "u1").astype(bool)
                    for sequence in packer.add(Piece(row["key"], row["start"], np.frombuffer(row["rest"], "<u4"), loss, row["doc_tokens"])):
                        rows.put(sequence)
            rows.finish(packer, last)
            yield rows.batch()

        rests = written.where("rest IS NOT NULL").withColumn("group", F.shiftright(F.col("sequence_id"), TASK_SHIFT) % tasks).repartition(tasks, "group").sortWithinPartitions("sequence_id", "offset").drop("group")
        written = rests.mapInArrow(steady(run), f"key long, {PIECES}, {REST}")
        written = written if last else reliable(written)
        done.append(written.where("rest IS NULL"))
    names = [x.split()[0] for x in PIECES.split(", ")]
    return reduce(DataFrame.unionByName, done).select(F.col("key").alias(id_col), *names)


def pack(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", limits: tuple[int, int, int] = (MAX_TOKENS, MAX_SEGMENTS, MAX_TOKENS), vocabulary: str = VOCABULARY, end_id: int = END_ID, cutting: bool = True) -> DataFrame:
    """One row per piece of a text: where it starts in its document's ids, how long it is, the CRC-32 of its ids, its sequence and its place there."""
    small_batches(docs.sparkSession)
    end = np.array([end_id], "<u4").tobytes()
    source = docs.select(F.col(id_col).cast("long").alias("key"), F.col(text_col).cast("string").alias("text"))
    tasks = source.rdd.getNumPartitions()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer, rows = Packer(limits, cutting), _Rows(0)
        for batch in batches:
            for key, packed in zip(batch.column(0).to_pylist(), coder(vocabulary).texts(batch.column(1).to_pylist())):
                ids = np.frombuffer(packed + end, "<u4")
                for sequence in packer.add(Piece(key, 0, ids, None, len(ids))):
                    rows.put(sequence)
            yield rows.batch()
        rows.finish(packer, tasks <= 1)
        yield rows.batch()

    return _merged(source.mapInArrow(steady(run), f"key long, {PIECES}, {REST}"), tasks, id_col, limits, cutting)


def pack_conversations(turns: DataFrame, id_col: str = "conv_id", limits: tuple[int, int, int] = (MAX_TOKENS, 32, 3072), vocabulary: str = VOCABULARY, end_id: int = END_ID, teacher: str = "assistant") -> DataFrame:
    """Instruction data: one example per conversation, turns in order, an end id after each; the teacher's turns bear loss. Examples are cut only where one alone breaks a limit, or to fill a sequence.

    The turns of a conversation meet in one task; conversations are examples, so each must fit there.
    """
    small_batches(turns.sparkSession)
    end, tasks = np.array([end_id], "<u4"), shuffle_parts(turns.sparkSession)
    rows_ = turns.select(F.col(id_col).cast("long").alias("key"), F.col("turn").cast("long").alias("turn"), F.coalesce(F.col("role").cast("string"), F.lit("")).alias("role"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    examples = rows_.repartition(tasks, "key").groupBy("key").agg(F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer, rows = Packer(limits), _Rows(0)
        for batch in batches:
            for key, turns in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                parts = [np.concatenate([np.frombuffer(x, "<u4"), end]) for x in coder(vocabulary).texts([t["text"] for t in turns])]
                ids = np.concatenate(parts)
                loss = np.concatenate([np.full(len(x), t["role"] == teacher) for x, t in zip(parts, turns)])
                for sequence in packer.add(Piece(key, 0, ids, loss, len(ids))):
                    rows.put(sequence)
            yield rows.batch()
        rows.finish(packer, tasks <= 1)
        yield rows.batch()

    return _merged(examples.mapInArrow(steady(run), f"key long, {PIECES}, {REST}"), tasks, id_col, limits, True)


def op2_pack_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(table(spark, sf_dir, "documents"))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack(docs)


def conversation_packs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_conversations(table(spark, sf_dir, "conversations"))
