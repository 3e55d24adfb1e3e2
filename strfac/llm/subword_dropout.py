"""SentencePiece encoding and decoding with seeded merge-dropout.

Merges are taken from an agenda, best score first and leftmost among equals, as the public model defines them. With
dropout, a candidate merge (two neighbouring symbols, by their places in the unit) is skipped for good when a keyed
hash of seed, document key, index of the unit in the text and places falls below the rate. Every occurrence of a word
is thus decided by itself; the choice depends on nothing else, so a run can be repeated anywhere, and another seed,
document or place gives another segmentation. Every segmentation decodes to the same text.

No merge crosses the start of a run of spaces or a line feed, so a text falls into units that repeat a lot. A unit is
merged once without dropout; the merges that this performs are those inside its pieces, as no merge ever crosses the
bounds of a final piece. An occurrence that skips none of them has the same segmentation, whatever else it would skip.
All others are merged by themselves, together in numpy, one merge a step for all units of the same length; very long
units take a heap.

Defined cases: a null or empty text has no ids and decodes to an empty text; characters outside the vocabulary (and
the space mark itself) become bytes; repeated rows give a row each; other columns aren't read.
"""

from __future__ import annotations

import heapq
import re
import zlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strfac.llm.common import small_batches, steady, table, vocabulary_path

MODEL = "piece_bpe_32k.model"
RATE, SEED = 0.1, 20240229
#: Units whose segmentation without dropout a worker keeps.
CACHE_UNITS = 600_000
#: Occurrences looked up at a time.
BLOCK = 131_072
#: Longer units are merged one by one with a heap.
LONG = 48
SPACE = "▁"
_U = np.uint64
_NONE = np.int32(2**31 - 1)
#: The space mark counts as such; texts with the mark itself or a zero take the long way.
_UNITS = re.compile(f"{SPACE}+[^{SPACE}\n]*|\n|[^{SPACE}\n]+").findall


def _mix(x):
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def _places(start: np.ndarray, mid: np.ndarray, end: np.ndarray) -> np.ndarray:
    """A number for the merge of the symbols [start, mid) and [mid, end)."""
    return ((start.astype(_U) << _U(42)) + (mid.astype(_U) << _U(21)) + end.astype(_U)) * _U(0x9E3779B97F4A7C15)


def _skips(keys: np.ndarray, places: np.ndarray, rate: float) -> np.ndarray:
    """Whether the merges at these places are skipped in the occurrences with these keys."""
    return _mix(keys + places) < _U(min(int(rate * 2**64), 2**64 - 1))


def _grown(x: np.ndarray, n: int) -> np.ndarray:
    return x if n <= len(x) else np.concatenate([x, np.zeros(max(n, 2 * len(x)) - len(x), x.dtype)])


class Merger:
    """The model's pieces as tables: merged piece and its place in the order for each pair of pieces."""

    def __init__(self, file: str, rate: float, seed: int, cached: int = CACHE_UNITS):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=vocabulary_path(file))
        self.size, self.rate, self.seed, self.cached = sp.get_piece_size(), rate, seed, cached
        self.pieces = [sp.id_to_piece(i) for i in range(self.size)]
        plain = [i for i in range(self.size) if not (sp.is_byte(i) or sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i))]
        ids = {self.pieces[i]: i for i in plain}
        self.byte_ids = [sp.piece_to_id(f"<0x{b:02X}>") for b in range(256)]
        order = {i: k for k, i in enumerate(sorted(plain, key=lambda i: (-sp.get_score(i), i)))}
        single = sorted((ord(p), i) for p, i in ids.items() if len(p) == 1)
        self.codes, self.code_ids = np.array([c for c, _ in single]), np.array([i for _, i in single])
        pairs = sorted((ids[p[:k]] * self.size + ids[p[k:]], order[i], i) for p, i in ids.items() for k in range(1, len(p)) if p[:k] in ids and p[k:] in ids)
        self.kind = np.int32 if self.size**2 < 2**31 - 2 else np.int64  # narrow keys are found faster
        self.no_pair = np.iinfo(self.kind).max - 1
        self.pair_keys = np.array([x[0] for x in pairs] + [self.no_pair + 1], self.kind)
        self.pair_order = np.array([x[1] for x in pairs] + [_NONE], np.int32)
        self.pair_merged = np.array([x[2] for x in pairs] + [0], self.kind)
        self.raw = [p.replace(SPACE, " ").encode() for p in self.pieces]
        for b, i in enumerate(self.byte_ids):
            self.raw[i] = bytes([b])
        self.known: dict[int, dict[str, bytes]] = {}
        self._piece_merges()
        self.forget()

    def _piece_merges(self) -> None:
        """For each piece that merging its characters makes: start, middle and end of the merges, one after another. Short pieces come first, so a merge's two sides are known before it."""
        merges: list[list[tuple[int, int, int]]] = [[] for _ in range(self.size)]
        by_merged: dict[int, list[tuple[int, int]]] = {}
        for key, merged in zip(self.pair_keys[:-1].tolist(), self.pair_merged[:-1].tolist()):
            by_merged.setdefault(merged, []).append(divmod(key, self.size))
        agenda = dict(zip(self.pair_keys[:-1].tolist(), zip(self.pair_order[:-1].tolist(), self.pair_merged[:-1].tolist())))
        for i in sorted(by_merged, key=lambda i: len(self.pieces[i])):
            merges[i] = self._derivation(i, by_merged[i], merges, agenda)
        sizes = np.array([len(x) for x in merges])
        self.piece_size, self.piece_first = sizes, np.cumsum(sizes) - sizes
        self.piece_places = np.array([x for own in merges for x in own], np.int64).reshape(-1, 3)

    def _derivation(self, piece: int, splits: list[tuple[int, int]], merges: list[list[tuple[int, int, int]]], agenda: dict[int, tuple[int, int]]) -> list[tuple[int, int, int]]:
        """The merges of a piece by itself; of several splits the one that the agenda arrives at."""
        if len(splits) > 1:
            ids, out = self.symbols(self.pieces[piece]).tolist(), []
            starts = list(range(len(ids) + 1))
            while len(ids) > 1:
                found = min((agenda.get(a * self.size + b, (_NONE, 0)) + (k,) for k, (a, b) in enumerate(zip(ids, ids[1:]))), key=lambda x: (x[0], x[2]))
                if found[0] == _NONE:
                    return []  # no text has this piece
                k = found[2]
                out.append((starts[k], starts[k + 1], starts[k + 2]))
                ids[k : k + 2] = [found[1]]
                del starts[k + 1]
            return out
        (a, b) = splits[0]
        n = len(self.pieces[a])
        return [*merges[a], *((x + n, y + n, z + n) for x, y, z in merges[b]), (0, n, len(self.pieces[piece]))]

    finals: list | None = None

    def forget(self) -> None:
        """Empties the list of units and what is kept by it."""
        self.index: dict[str, int] = {}
        self.plain: list[bytes] = []
        self.first, self.n_merges, self.direct = np.zeros(1024, np.int64), np.zeros(1024, np.int64), np.zeros(1024, bool)
        self.merge_places, self.n_places = np.zeros(16_384, _U), 0

    def symbols(self, unit: str) -> np.ndarray:
        """Ids of a unit's characters, -1 outside the vocabulary; the space mark counts at the front only."""
        codes = np.frombuffer(unit.encode("utf-32-le"), np.uint32).astype(np.int64)
        at = np.minimum(np.searchsorted(self.codes, codes), len(self.codes) - 1)
        ids = np.where(self.codes[at] == codes, self.code_ids[at], -1)
        ids[(codes == ord(SPACE)) & (np.arange(len(codes)) >= len(unit) - len(unit.lstrip(SPACE)))] = -1
        return ids

    def unit_key(self, unit: str, place: int) -> int:
        """A key for a unit that stands in no text."""
        raw = unit.encode("utf-8")
        return (zlib.crc32(raw) << 32 | zlib.adler32(raw)) ^ int(self.occurrence_keys([place], np.array([1]))[0])

    def occurrence_keys(self, keys: list[int | None], sizes: np.ndarray) -> np.ndarray:
        """A key for each unit of texts with these keys and numbers of units, from the text's key and the unit's index."""
        own = np.array([k or 0 for k in keys], np.int64).astype(_U)
        missing = np.array([k is None for k in keys], _U)
        text = _mix(_mix(own + _U(self.seed * 1_000_003 % 2**64)) + missing)
        inner = np.arange(int(sizes.sum())) - np.repeat(np.cumsum(sizes) - sizes, sizes)
        return _mix(np.repeat(text, sizes) + inner.astype(_U) * _U(0xD1B54A32D192ED03))

    def orders(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        left, right = left.astype(self.kind, copy=False), right.astype(self.kind, copy=False)
        key = np.where((left | right) < 0, self.kind(self.no_pair), left * self.kind(self.size) + right)
        at = np.searchsorted(self.pair_keys, key)
        hit = self.pair_keys[at] == key
        return np.where(hit, self.pair_order[at], _NONE), self.pair_merged[at]

    def pair_orders(self, ids: np.ndarray, start: np.ndarray, keys: np.ndarray, row: np.ndarray, left: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
        """Place in the order (_NONE if there is no such merge, or it is skipped) and merged id of the symbols ``left`` and ``left + 1`` of the rows."""
        order, merged = self.orders(ids[row, left], ids[row, left + 1])
        if self.rate > 0:
            some = np.flatnonzero(order < _NONE)
            r, a = row[some], left[some]
            end = np.full(len(some), length)
            inner = a + 2 < ids.shape[1]
            end[inner] = start[r[inner], a[inner] + 2]
            order[some[_skips(keys[r], _places(start[r, a], start[r, a + 1], end), self.rate)]] = _NONE
        return order, merged

    def same_length(self, units: list[str], ids: np.ndarray, keys: np.ndarray, noted: list | None = None, which: np.ndarray | None = None) -> list[bytes]:
        """Merges units of equally many symbols: one merge a step in every row, and only the pairs beside it are looked up again. ``noted`` takes the units' numbers (from ``which``), pieces and starts, those with equally many pieces together."""
        n, length = ids.shape
        ids, start = ids.astype(self.kind), np.broadcast_to(np.arange(length, dtype=np.uint8), ids.shape)
        out: list[bytes] = [b""] * n
        rows = np.arange(n)
        row, left = np.repeat(rows, length - 1), np.tile(np.arange(length - 1), n)
        order, merged = (x.reshape(n, length - 1) for x in self.pair_orders(ids, start, keys, row, left, length))
        while len(rows):
            width = ids.shape[1]
            best = order.argmin(1) if width > 1 else np.zeros(len(rows), np.int64)
            done = order[np.arange(len(rows)), best] == _NONE if width > 1 else np.ones(len(rows), bool)
            ended = np.flatnonzero(done)
            if len(ended):
                if noted is not None:
                    noted.append((which[rows[ended]], ids[ended], start[ended]))
                packed, strange = ids[ended].astype("<i4").tobytes(), (ids[ended] < 0).any(1)
                for k, (r, odd) in enumerate(zip(rows[ended].tolist(), strange.tolist())):
                    out[r] = self.with_bytes(units[r], ids[ended[k]], start[ended[k]]) if odd else packed[4 * width * k : 4 * width * (k + 1)]
            go = np.flatnonzero(~done)
            if not len(go):
                break
            if len(go) < len(rows):
                best, ids, start, rows, keys, order, merged = (x[go] for x in (best, ids, start, rows, keys, order, merged))
            line, column = np.arange(len(go)), np.arange(width - 1)
            ids[line, best] = merged[line, best]
            kept = column <= best[:, None]
            ids, start = np.where(kept, ids[:, :-1], ids[:, 1:]), np.where(kept, start[:, :-1], start[:, 1:])
            kept = column[:-1] < best[:, None]
            order, merged = np.where(kept, order[:, :-1], order[:, 1:]), np.where(kept, merged[:, :-1], merged[:, 1:])
            row, left = np.concatenate([line[best > 0], line[best < width - 2]]), np.concatenate([best[best > 0] - 1, best[best < width - 2]])
            if len(row):
                order[row, left], merged[row, left] = self.pair_orders(ids, start, keys, row, left, length)
        return out

    def one_long(self, symbols: np.ndarray, key: int) -> tuple[list[int], list[int]]:
        """The same merges for one unit, from a heap."""
        n = len(symbols)
        ids, nxt, prv = symbols.tolist(), list(range(1, n + 1)), list(range(-1, n - 1))
        end = list(range(1, n + 1))
        agenda: list[tuple[int, int, int, int, int]] = []
        unit = np.array([key], _U)

        def push(lefts: list[int]) -> None:
            lefts = [a for a in lefts if a >= 0 and nxt[a] < n]
            if not lefts:
                return
            a = np.array(lefts)
            b = np.array([nxt[x] for x in lefts])
            ends = np.array([end[x] for x in b])
            order, merged = self.orders(np.array([ids[x] for x in a]), np.array([ids[x] for x in b]))
            ok = order < _NONE
            if self.rate > 0:
                ok &= ~_skips(unit, _places(a, b, ends), self.rate)
            for k in np.flatnonzero(ok):
                heapq.heappush(agenda, (int(order[k]), lefts[k], int(b[k]), int(ends[k]), int(merged[k])))

        push(list(range(n)))
        alive = [True] * n
        while agenda:
            _, a, b, e, merged = heapq.heappop(agenda)
            if not (alive[a] and b < n and alive[b] and nxt[a] == b and end[a] == b and end[b] == e):
                continue
            ids[a], end[a], alive[b], nxt[a] = merged, e, False, nxt[b]
            if nxt[b] < n:
                prv[nxt[b]] = a
            push([a, prv[a]])
        left = [i for i in range(n) if alive[i]]
        return [ids[i] for i in left], left

    def with_bytes(self, unit: str, ids, starts) -> bytes:
        if min(ids) >= 0:
            return np.asarray(ids, "<i4").tobytes()
        out: list[int] = []
        for i, at in zip(ids, starts):
            out += [i] if i >= 0 else [self.byte_ids[b] for b in unit[at].encode("utf-8")]
        return np.array(out, "<i4").tobytes()

    def learn(self, units: set[str], place: int) -> None:
        """Merges units that stand in no text, under their keys."""
        own = list(units)
        self.known.setdefault(place, {}).update(zip(own, self.merge(own, np.array([self.unit_key(u, place) for u in own], _U))))

    def merge(self, units: list[str], keys: np.ndarray) -> list[bytes]:
        """The ids of units, each with the skipped merges of its key."""
        out: list[bytes] = [b""] * len(units)
        if not units:
            return out
        sizes = np.minimum(np.fromiter(map(len, units), np.int64, len(units)), LONG + 1)
        if "\x00" in "".join(units):
            sizes[[u[0] == "\x00" for u in units]] = 0
        by_length, ends = np.argsort(sizes.astype(np.uint8), kind="stable"), np.cumsum(np.bincount(sizes, minlength=LONG + 2))
        for length, (begin, end) in enumerate(zip([0, *ends.tolist()], ends.tolist())):
            group = by_length[begin:end].tolist()
            if length == 0 or length > LONG:
                for k in group:
                    out[k] = self.plain_bytes(units[k][1:], int(keys[k])) if length == 0 else self.with_bytes(units[k], *self.one_long(self.symbols(units[k]), int(keys[k])))
                continue
            for at in range(0, len(group), 8192):
                part = group[at : at + 8192]
                own = [units[k] for k in part]
                for k, ids in zip(part, self.same_length(own, self.symbols_of(own, length), keys[part], self.finals, np.array(part))):
                    out[k] = ids
        return out

    def places_of(self, units: list[str]) -> np.ndarray:
        """Where units stand in the list of units, which takes in new ones with their plain segmentation and its merges."""
        new = [u for u in dict.fromkeys(units) if u not in self.index]
        if len(self.index) + len(new) > self.cached:
            self.forget()
            new = list(dict.fromkeys(units))
        if new:
            base = len(self.index)
            self.first, self.n_merges, self.direct = (_grown(x, base + len(new)) for x in (self.first, self.n_merges, self.direct))
            self.index.update(zip(new, range(base, base + len(new))))
            special = np.array([u[0] == "\x00" or len(u) > LONG for u in new])
            usual = np.flatnonzero(~special)
            packed = [b""] * len(new)
            ids, flat, at, sizes = self.merge_plain([new[k] for k in usual.tolist()])
            for k, p in zip(usual.tolist(), ids):
                packed[k] = p
            self.plain += packed
            whose = np.repeat(usual, sizes)
            known = flat >= 0
            flat, whose, at = flat[known], whose[known], at[known]
            size = self.piece_size[flat]
            inner = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
            places = self.piece_places[np.repeat(self.piece_first[flat], size) + inner] + np.repeat(at, size)[:, None]
            counts = np.bincount(whose, size, minlength=len(new)).astype(np.int64)
            here = slice(base, base + len(new))
            self.direct[here], self.n_merges[here] = special, counts
            self.first[here] = self.n_places + np.cumsum(counts) - counts
            self.merge_places = _grown(self.merge_places, self.n_places + len(places))
            self.merge_places[self.n_places : self.n_places + len(places)] = _places(*places.T)
            self.n_places += len(places)
        return np.fromiter(map(self.index.__getitem__, units), np.int64, len(units))

    def merge_plain(self, units: list[str]) -> tuple[list[bytes], np.ndarray, np.ndarray, np.ndarray]:
        """Units without dropout: packed ids; pieces (-1 for characters that become bytes) with their starts, unit after unit; how many each unit has."""
        rate, self.rate = self.rate, 0.0
        self.finals = finals = []
        try:
            packed = self.merge(units, np.zeros(len(units), _U))
        finally:
            self.rate, self.finals = rate, None
        sizes = np.zeros(len(units), np.int64)
        for which, found, _ in finals:
            sizes[which] = found.shape[1]
        begin, ids, starts = np.cumsum(sizes) - sizes, np.empty(int(sizes.sum()), np.int64), np.empty(int(sizes.sum()), np.int64)
        for which, found, at in finals:
            place = begin[which][:, None] + np.arange(found.shape[1])
            ids[place], starts[place] = found, at
        return packed, ids, starts, sizes

    def segment(self, units: list[str], keys: np.ndarray) -> list[bytes]:
        """The ids of occurrences: the plain segmentation where no merge of it is skipped; the others are merged now."""
        at = self.places_of(units)
        own = self.direct[at]
        if self.rate > 0:
            size = self.n_merges[at]
            row = np.repeat(np.arange(len(units)), size)
            inner = np.arange(len(row)) - np.repeat(np.cumsum(size) - size, size)
            own[row[_skips(keys[row], self.merge_places[self.first[at][row] + inner], self.rate)]] = True
        out = list(map(self.plain.__getitem__, at.tolist()))
        which = np.flatnonzero(own)
        for k, ids in zip(which.tolist(), self.merge([units[k] for k in which.tolist()], keys[which])):
            out[k] = ids
        return out

    def symbols_of(self, units: list[str], length: int) -> np.ndarray:
        codes = np.frombuffer("".join(units).encode("utf-32-le"), np.uint32).astype(np.int64).reshape(len(units), length)
        at = np.minimum(np.searchsorted(self.codes, codes), len(self.codes) - 1)
        ids = np.where(self.codes[at] == codes, self.code_ids[at], -1)
        space = codes == ord(SPACE)
        ids[space & ~np.logical_and.accumulate(space, axis=1)] = -1
        return ids

    @staticmethod
    def units(text: str) -> list[str]:
        """Runs that no merge crosses; spaces show as marks at the front of the next run."""
        if not text:
            return []
        if SPACE not in text and "\x00" not in text:
            return _UNITS(SPACE + text.replace(" ", SPACE))
        out, marks = [], ""
        for part in text.split(" "):
            marks += SPACE
            if not part:
                continue
            if "\n" not in part:
                out.append(marks + part if part[0] != SPACE else marks)
                if part[0] == SPACE:  # the mark itself as a character: it starts no run of spaces
                    out.append("\x00" + part)
            else:
                first, *more = part.split("\n")
                out.append(marks + first if first[:1] != SPACE else marks)
                if first[:1] == SPACE:
                    out.append("\x00" + first)
                for line in more:
                    out.append("\n")
                    if line:
                        out.append(line if line[0] not in (SPACE, "\x00") else "\x00" + line)
            marks = ""
        if marks:
            out.append(marks)
        return out

    def encode(self, texts: list[str | None], keys: list[int | None]) -> list[bytes]:
        """The ids of each text as little-endian 32-bit integers; a text's key and the index of a unit in it decide what is skipped there."""
        split = [self.units(t or "") for t in texts]
        sizes = np.fromiter(map(len, split), np.int64, len(split))
        flat, own, out = list(chain.from_iterable(split)), self.occurrence_keys(keys, sizes), []
        for at in range(0, len(flat), BLOCK):
            out += self.segment(flat[at : at + BLOCK], own[at : at + BLOCK])
        return [b"".join(out[e - n : e]) for n, e in zip(sizes.tolist(), np.cumsum(sizes).tolist())]

    def plain_bytes(self, unit: str, key: int) -> bytes:
        """A unit that starts with the space mark as a character: that character as bytes, the rest as a unit of its own."""
        n = len(unit) - len(unit.lstrip(SPACE))
        head = np.array([self.byte_ids[b] for b in unit[:n].encode("utf-8")], "<i4").tobytes()
        return head if n == len(unit) else head + self.with_bytes(unit[n:], *self.one_long(self.symbols(unit[n:]), key))

    def decoded(self, packed: bytes) -> bytes:
        """The text's bytes behind the space that leads every text."""
        return b"".join(map(self.raw.__getitem__, np.frombuffer(packed, "<i4").tolist()))

    def decode(self, packed: bytes) -> str:
        return self.decoded(packed).decode("utf-8", errors="replace")[1:]

    def gives_back(self, packed: bytes, text: str) -> bool:
        """Whether decoding gives the text, compared in bytes."""
        return self.decoded(packed) == (" " + text).encode("utf-8") if text else not packed


@lru_cache(4)
def merger(file: str = MODEL, rate: float = RATE, seed: int = SEED) -> Merger:
    return Merger(file, rate, seed)


def encode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", file: str = MODEL, rate: float = RATE, seed: int = SEED, with_ids: bool = True) -> DataFrame:
    """One row per text: key, (``with_ids``) ids, n_ids, ids_crc32, lossless (decoding gives the text back)."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = merger(file, rate, seed)
        for batch in batches:
            keys, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            packed = m.encode(texts, keys)
            ids = [pa.array([np.frombuffer(p, "<i4") for p in packed], pa.list_(pa.int32()))] if with_ids else []
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *ids, pa.array([len(p) // 4 for p in packed], pa.int64()), pa.array([zlib.crc32(p) for p in packed], pa.int64()), pa.array([m.gives_back(p, t or "") for p, t in zip(packed, texts)], pa.bool_())],
                [id_col, *["ids"] * with_ids, "n_ids", "ids_crc32", "lossless"],
            )

    source = docs.select(F.col(id_col).cast("long").alias(id_col), F.col(text_col).cast("string").alias("text"))
    return source.mapInArrow(steady(run), f"{id_col} long, {'ids array<int>, ' * with_ids}n_ids long, ids_crc32 long, lossless boolean")


def decode(encoded: DataFrame, id_col: str = "doc_id", ids_col: str = "ids", file: str = MODEL) -> DataFrame:
    """One row per list of ids: key, text; null or empty lists give an empty text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = merger(file)
        for batch in batches:
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([m.decode(np.array(x or [], "<i4").tobytes()) for x in batch.column(1).to_pylist()], pa.string())], [id_col, "text"])

    return encoded.select(F.col(id_col).cast("long").alias(id_col), F.col(ids_col).cast("array<int>").alias("ids")).mapInArrow(steady(run), f"{id_col} long, text string")


def op4_merge_dropout(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encode(table(spark, sf_dir, "documents"), with_ids=False)
