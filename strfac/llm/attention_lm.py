"""Language-model scores: a causal self-attention model on subword ids, and smoothed word counts beside it.

A subword id's probability is that of its class given the ids before it, times that of the id given its class and the
id before it. Words, ids and pairs of ids are counted over all training texts, and no count is dropped. The classes (the
most frequent ids one by one, the others by what stands around them) come from these counts. On top of the chance of a
class after an id, one head of causal attention over the last ``WINDOW`` ids corrects the prediction: first of the
class's group, then of the class among the ``GROUP`` members of its group. It is fitted by
hand-written gradients on every window of every training text: texts are dealt into ``ROUNDS`` by a hash of their key,
in each round every task goes on from the same parameters, and the tasks' parameters are averaged by windows.
Texts are scored in overlapping windows: each gives its last ``STRIDE`` ids their probabilities, with at least
``WINDOW - STRIDE`` ids before them in view, and every id, the end included, is scored once.

Words and pairs are counted without shuffling texts: a chunk of documents sends each of its distinct words and pairs
once to the bucket of its hash, and gets the counts in the whole corpus back. There are ``BUCKETS_A_PART`` buckets for
each partition of the input, so that a bucket holds what a part of a partition sends, whatever the size of the input;
a word that is everywhere costs one entry per chunk. What goes to the driver or into a closure is bounded by the
vocabulary: ids times classes.

Defined cases: a null text is an empty one (its only token is the end); a null key counts as an empty string to the
hash; repeated rows give a row each; other columns aren't read; an empty table gives no rows. Without any training
text the counts are zero and the model is uniform.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from functools import cached_property

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strfac.llm.common import reliable, shuffle_parts, small_batches, steady, table
from strfac.llm.wordcode import coder

VOCABULARY, N_IDS, END_ID = "word_bpe_49k.json", 49408, 49407
FOLDS, HELD_FOLD = 5, 1
WINDOW, STRIDE = 32, 24
WIDTH, CLASSES, SINGLE = 16, 64, 40
#: Classes that are predicted together.
GROUP = 16
#: Shares of the training texts that the rounds take, in sixteenths, and their rates.
ROUNDS = ((1, 0.06), (3, 0.03), (12, 0.012))
#: Windows of a step, and windows taken and sorted at a time.
BATCH, PLANNED = 128, 2048
CHUNK_BYTES = 5_000_000
BUCKETS_A_PART = 4
END_WORD = b" "
LN10 = np.log(10.0)
#: Weights of the more general distributions that smooth the counts.
AFTER_PRIOR, ID_PRIOR = 20.0, 4.0
_BACK = WINDOW - STRIDE
_PLACES = np.arange(WINDOW + 1)
_ONES = np.ones(max(WINDOW, CLASSES), np.float32)
_MASK = np.where(np.arange(WINDOW)[None, :] <= np.arange(_BACK, WINDOW)[:, None], 0.0, -1e9).astype(np.float32)


def fold(key: int | None, salt: str = "") -> int:
    return zlib.crc32(f"{salt}{'' if key is None else key}".encode())


def held_out(key: int | None) -> bool:
    return fold(key) % FOLDS == HELD_FOLD


class Attention:
    """One head over a window of classes. The last class is the end's and stands for what is before a text.

    A class is predicted in two steps, its group and then its place among the group's GROUP members, each by a softmax. Rows are
    sorted by the group they want, as only that group's values are needed. Keys, values and questions depend on class and
    place alone, so they are taken from tables, and their gradients are summed by class and by place before the products.
    """

    NAMES = ("embed", "place", "ask", "tell", "out")

    def __init__(self, classes: np.ndarray, after: np.ndarray, seed: int = 3):
        r = np.random.default_rng(seed)
        c = after.shape[1]
        self.n_groups = c // GROUP
        # out: a matrix for the members of each group, then the groups' own
        shapes = {"embed": (c, WIDTH), "place": (WINDOW, WIDTH), "ask": (WIDTH, WIDTH), "tell": (WIDTH, 2 * WIDTH), "out": (WIDTH * (c + self.n_groups),)}
        values = {k: (r.normal(size=s) * (0.3 if k == "embed" else 0.1)).astype(np.float32) for k, s in shapes.items()}
        self.all = np.concatenate([values[k].reshape(-1) for k in self.NAMES])
        self.p = self.views(self.all, shapes)
        self.grad, self.moments = np.zeros_like(self.all), np.zeros((2, len(self.all)), np.float32)
        self.g = self.views(self.grad, shapes)
        self.classes, self.after = classes, after.astype(np.float32)  # log probabilities of the next class by the last id
        self.step = 0

    def views(self, flat: np.ndarray, shapes: dict[str, tuple[int, ...]]) -> dict[str, np.ndarray]:
        ends = np.cumsum([0, *(int(np.prod(shapes[k])) for k in self.NAMES)])
        return {k: flat[a:b].reshape(shapes[k]) for k, a, b in zip(self.NAMES, ends, ends[1:])}

    def outs(self, flat: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """``out`` as a matrix for each group's members, and that of the groups."""
        cut = len(flat) - WIDTH * self.n_groups
        return flat[:cut].reshape(self.n_groups, WIDTH, GROUP), flat[cut:].reshape(WIDTH, self.n_groups)

    @cached_property
    def steps(self) -> np.ndarray:
        """For each last id and group: log probabilities of the groups, then of the group's members; made where it is used."""
        members = self.after.reshape(-1, self.n_groups, GROUP)
        groups = np.log(np.exp(members).sum(2))
        out = np.empty((*members.shape[:2], self.n_groups + GROUP), np.float32)
        out[:, :, : self.n_groups] = groups[:, None]
        np.subtract(members, groups[:, :, None], out=out[:, :, self.n_groups :])
        return out.reshape(-1, self.n_groups + GROUP)

    def plans(self, seen: np.ndarray, wanted: np.ndarray, size: int, inside: bool = True) -> Iterator[tuple]:
        """For each batch of ``size`` windows what ids alone decide: classes; rows by the group they want, where each group lies, their rows of ``steps`` and the values picked; with ``inside`` also places by class."""
        n, n_groups, per = len(seen), self.n_groups, size * STRIDE
        batch = np.arange(n * STRIDE) // per
        group, member = np.divmod(wanted.reshape(-1), np.uint8(GROUP))
        n_batches = -(-n // size)
        key = (batch * n_groups + group).astype(np.uint16)
        order = np.argsort(key, kind="stable")  # by digits, as there are two bytes
        ends = np.cumsum(np.bincount(key, minlength=n_batches * n_groups).reshape(n_batches, -1), axis=1).tolist()
        own = np.take(group, order).astype(np.int64)
        rows = np.take(seen[:, _BACK:].reshape(-1), order) * np.int64(n_groups) + own
        picked = np.empty((len(order), 2), np.int64)
        np.add((np.arange(len(order)) - batch * per) * (n_groups + GROUP), own, out=picked[:, 0])
        np.add(picked[:, 0] - own + n_groups, np.take(member, order), out=picked[:, 1])
        order -= batch * per
        classes = np.take(self.classes, seen.reshape(-1)).astype(np.int64)
        n_classes = len(self.p["embed"])
        if inside:
            of_batch = np.arange(n * WINDOW) // (size * WINDOW)
            key = (of_batch * n_classes + classes).astype(np.uint16)
            by_class = np.argsort(key, kind="stable") - of_batch * (size * WINDOW)
            counts = np.bincount(key, minlength=n_batches * n_classes).reshape(n_batches, -1)
            starts = np.cumsum(counts, axis=1) - counts
        for k in range(n_batches):
            a, b, c, d = k * per, (k + 1) * per, k * size * WINDOW, (k + 1) * size * WINDOW
            spans = [(g, x, y) for g, (x, y) in enumerate(zip([0, *ends[k]], ends[k])) if y > x]
            yield classes[c:d], order[a:b], spans, rows[a:b], picked[a:b].reshape(-1), *((by_class[c:d], starts[k], counts[k] > 0) if inside else ())

    def forward(self, seen: np.ndarray, wanted: np.ndarray) -> np.ndarray:
        """seen: (n, WINDOW) ids; wanted: (n, STRIDE) classes. Natural log probabilities (n, STRIDE)."""
        return np.concatenate([self.run(plan)[0] for plan in self.plans(seen, wanted, BATCH, inside=False)])

    def run(self, plan: tuple) -> tuple:
        """Log probabilities of a batch, and what the gradient needs."""
        p, n_groups, (classes, order, spans, rows, picked) = self.p, self.n_groups, plan[:5]
        n = len(order) // STRIDE
        project = np.concatenate([p["tell"], p["ask"] / np.float32(WIDTH**0.5)], axis=1)
        kvq = np.take(p["embed"] @ project, classes, axis=0).reshape(n, WINDOW, 3 * WIDTH)
        kvq += p["place"] @ project
        weight = np.matmul(kvq[:, _BACK:, 2 * WIDTH :], kvq[:, :, :WIDTH].transpose(0, 2, 1))
        weight += _MASK
        np.exp(weight, out=weight)
        share = np.float32(1) / (weight.reshape(-1, WINDOW) @ _ONES[:WINDOW])[:, None]
        head = np.matmul(weight, kvq[:, :, WIDTH : 2 * WIDTH]).reshape(-1, WIDTH)
        head *= share
        both = np.empty((n_groups, WIDTH, n_groups + GROUP), np.float32)
        both[:, :, n_groups:], both[:, :, :n_groups] = self.outs(p["out"])
        sorted_head, logits = np.take(head, order, axis=0), np.empty((n * STRIDE, n_groups + GROUP), np.float32)
        for g, a, b in spans:
            np.matmul(sorted_head[a:b], both[g], out=logits[a:b])
        logits += np.take(self.steps, rows, axis=0)
        chosen = np.take(logits.reshape(-1), picked)
        np.exp(logits, out=logits)
        total = np.stack([logits[:, :n_groups] @ _ONES[:n_groups], logits[:, n_groups:] @ _ONES[:GROUP]], axis=1)
        result = np.empty(n * STRIDE, np.float32)
        result[order] = (chosen.reshape(-1, 2) - np.log(total)) @ _ONES[:2]
        return result.reshape(n, STRIDE), project, kvq, weight, share, head, both, sorted_head, logits, total

    def train(self, seen: np.ndarray, wanted: np.ndarray, mask: np.ndarray, rate: float) -> float:
        """One step of Adam on a batch; the mean log probability before it."""
        (plan,) = self.plans(seen, wanted, len(seen))
        return self.learn(plan, mask, rate)

    def learn(self, plan: tuple, mask: np.ndarray, rate: float) -> float:
        order, spans, picked, inside, starts, present = plan[1], plan[2], *plan[4:]
        result, project, kvq, weight, share, head, both, sorted_head, dl, total = self.run(plan)
        n, p, g, scale = len(mask), self.p, self.g, np.float32(1 / max(1, mask.sum()))
        used, n_groups = np.take(mask.reshape(-1), order) * scale, self.n_groups
        dl[:, :n_groups] *= (used / total[:, 0])[:, None]
        dl[:, n_groups:] *= (used / total[:, 1])[:, None]
        dl.reshape(-1)[picked] -= np.repeat(used, 2)
        sorted_dh, d_both = np.empty_like(sorted_head), np.zeros_like(both)
        for k, a, b in spans:
            np.matmul(dl[a:b], both[k].T, out=sorted_dh[a:b])
            np.matmul(sorted_head[a:b].T, dl[a:b], out=d_both[k])
        of_members, of_groups = self.outs(g["out"])
        of_members[:] = d_both[:, :, n_groups:]
        d_both[:, :, :n_groups].sum(0, out=of_groups)
        dh = np.empty_like(head)
        dh[order] = sorted_dh
        dh *= share  # weights aren't divided by their sums
        mean = (dh * head) @ _ONES[:WIDTH]
        dh = dh.reshape(n, STRIDE, WIDTH)
        d = np.empty_like(kvq)
        np.matmul(weight.transpose(0, 2, 1), dh, out=d[:, :, WIDTH : 2 * WIDTH])
        ds = np.matmul(dh, kvq[:, :, WIDTH : 2 * WIDTH].transpose(0, 2, 1))
        ds -= mean.reshape(n, STRIDE, 1)
        ds *= weight
        np.matmul(ds.transpose(0, 2, 1), kvq[:, _BACK:, 2 * WIDTH :], out=d[:, :, :WIDTH])
        d[:, :_BACK, 2 * WIDTH :] = 0
        np.matmul(ds, kvq[:, :, :WIDTH], out=d[:, _BACK:, 2 * WIDTH :])
        by_class = np.zeros((len(starts), 3 * WIDTH), np.float32)
        by_class[present] = np.add.reduceat(np.take(d.reshape(-1, 3 * WIDTH), inside, axis=0), starts[present], axis=0)
        by_place = (np.ones(n, np.float32) @ d.reshape(n, -1)).reshape(WINDOW, 3 * WIDTH)
        np.matmul(by_class, project.T, out=g["embed"])
        np.matmul(by_place, project.T, out=g["place"])
        d_project = p["embed"].T @ by_class + p["place"].T @ by_place
        g["tell"][:] = d_project[:, : 2 * WIDTH]
        np.divide(d_project[:, 2 * WIDTH :], np.float32(WIDTH**0.5), out=g["ask"])
        self.step += 1
        m, v = self.moments
        m += np.float32(0.1) * (self.grad - m)
        v += np.float32(0.01) * (self.grad * self.grad - v)
        self.all -= np.float32(rate / (1 - 0.9**self.step)) * m / (np.sqrt(v / np.float32(1 - 0.99**self.step)) + np.float32(1e-8))
        return float((result * mask).sum() * scale)

    def flat(self) -> np.ndarray:
        return self.all.copy()

    def set_flat(self, flat: np.ndarray) -> None:
        self.all[:] = flat


class Windows:
    """Windows over several texts' ids, the end last in each; before a text the end's id stands in for what isn't there."""

    def __init__(self, ids: np.ndarray, sizes: np.ndarray, classes: np.ndarray):
        per = -(-sizes // STRIDE)
        begins = np.cumsum([0, *(per * STRIDE + _BACK + 1)])
        self.flat = np.full(begins[-1], END_ID, np.uint16)
        self.flat[np.repeat(begins[:-1] + _BACK + 1 - (np.cumsum(sizes) - sizes), sizes) + np.arange(len(ids))] = ids
        self.classes = classes[self.flat]
        self.text = np.repeat(np.arange(len(sizes)), per)
        inner = np.arange(len(self.text)) - np.repeat(np.cumsum([0, *per])[:-1], per)
        self.start = begins[self.text] + inner * STRIDE
        self.left = np.minimum(sizes[self.text] - inner * STRIDE, STRIDE)

    def take(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        at = self.start[rows][:, None] + _PLACES
        return np.take(self.flat, at)[:, :-1], np.take(self.classes, at)[:, _BACK + 1 :], _PLACES[:STRIDE] < self.left[rows][:, None]


def single_ids(counts: np.ndarray) -> np.ndarray:
    """The most frequent ids, which have classes of their own; never the end."""
    counts = counts.copy()
    counts[END_ID] = 0
    order = np.argsort(-counts, kind="stable")[:SINGLE]
    return order[counts[order] > 0]


def id_classes(counts: np.ndarray, single: np.ndarray, near: np.ndarray) -> np.ndarray:
    """A class for every id; the end alone in the last one. ``near``: for each id how often each single id, and any other, stands before it, then after it."""
    out = np.full(N_IDS, CLASSES - 2, np.uint8)
    out[single] = np.arange(len(single))
    rest = counts.copy()
    rest[single] = rest[END_ID] = 0
    others = np.flatnonzero(rest >= 3)
    others = others[np.argsort(-rest[others], kind="stable")]
    n_groups = CLASSES - SINGLE - 2
    if len(others) > n_groups:
        x = near[others].astype(float)
        x = np.sqrt((x + x.mean(0) / x.mean()) / (x.sum(1, keepdims=True) + x.shape[1]))
        centers = x[np.linspace(0, len(x) - 1, n_groups).astype(int)]
        for _ in range(15):
            best = ((centers**2).sum(1) - 2 * (x @ centers.T)).argmin(1)
            centers = np.array([x[best == g].mean(0) if (best == g).any() else centers[g] for g in range(n_groups)])
        out[others] = SINGLE + best
    out[END_ID] = CLASSES - 1
    return out


def log_after(counts: np.ndarray, classes: np.ndarray) -> np.ndarray:
    """Log probabilities of the next class by the last id: its counts, joined with those of its class, and these with the overall shares."""
    overall = (counts.sum(0) + 0.5) / (counts.sum() + 0.5 * counts.shape[1])
    by_class = np.zeros((CLASSES, CLASSES))
    np.add.at(by_class, classes, counts)
    by_class = (by_class + AFTER_PRIOR * overall) / (by_class.sum(1, keepdims=True) + AFTER_PRIOR)
    return np.log((counts + AFTER_PRIOR * by_class[classes]) / (counts.sum(1, keepdims=True) + AFTER_PRIOR)).astype(np.float32)


class Model:
    """Classes, attention, and the chance of an id in its class by the id before."""

    def __init__(self, classes: np.ndarray, id_counts: np.ndarray, class_after: np.ndarray, attention: Attention):
        smooth = id_counts + 0.1
        self.classes, self.attention = classes, attention
        self.shares = (smooth / np.bincount(classes, smooth, minlength=CLASSES)[classes]).astype(np.float32)
        self.class_after = class_after.astype(np.float32)

    def inner(self, pairs: np.ndarray, counts: np.ndarray) -> np.ndarray:
        """Natural log probabilities of the second ids of pairs in their classes; ``counts``: of the pairs in all training texts."""
        out = np.zeros(len(pairs))
        last, ids = pairs // N_IDS, pairs % N_IDS
        c = self.classes[ids]
        several = np.flatnonzero((c >= SINGLE) & (c < CLASSES - 1))
        last, ids, c = last[several], ids[several], c[several]
        out[several] = np.log((counts[several] + ID_PRIOR * self.shares[ids]) / (self.class_after[last, c] + ID_PRIOR))
        return out

    def scores(self, ids: np.ndarray, sizes: np.ndarray, inner: np.ndarray) -> np.ndarray:
        """Natural log probabilities of texts, given as ids with the end, one after the other; ``inner``: of each id in its class."""
        w, out = Windows(ids, sizes, self.classes), np.zeros(len(sizes))
        for at in range(0, len(w.start), PLANNED):
            rows = np.arange(at, min(at + PLANNED, len(w.start)))
            seen, wanted, mask = w.take(rows)
            np.add.at(out, w.text[rows], (self.attention.forward(seen, wanted) * mask).sum(1, dtype=np.float64))
        return out + np.add.reduceat(inner, np.cumsum(sizes) - sizes) if len(sizes) else out


class Coded:
    """Texts of a chunk in numbers: each word (the end's word among them, last) as its place among the distinct ones, each text as ids with the end."""

    def __init__(self, texts: pa.Array | pa.ChunkedArray):
        chunks = texts.chunks if isinstance(texts, pa.ChunkedArray) else [texts]
        whole = pa.concat_arrays([x.cast(pa.large_string()) for x in chunks])
        whole = whole.take(pa.array(np.arange(len(whole))))  # a copy: Arrow's ascii_lower is wrong on slices
        lists = pc.ascii_split_whitespace(pc.ascii_lower(pc.fill_null(whole, "")))
        values, per = lists.flatten(), pc.list_value_length(lists).to_numpy(zero_copy_only=False).astype(np.int64)
        some = pc.binary_length(values).to_numpy(zero_copy_only=False) > 0  # white space at the ends of a text leaves empty words
        found = values.filter(pa.array(some)).dictionary_encode()
        n_words = np.bincount(np.repeat(np.arange(len(per)), per)[some], minlength=len(per))
        self.n_words = n_words + 1
        self.words = np.full(int(self.n_words.sum()), len(found.dictionary), np.int64)
        inner = np.ones(len(self.words), bool)
        inner[np.cumsum(self.n_words) - 1] = False
        self.words[inner] = found.indices.to_numpy(zero_copy_only=False)
        self.distinct = [*found.dictionary.cast(pa.large_binary()).to_numpy(zero_copy_only=False).tolist(), END_WORD]
        word_ids, word_sizes = coder(VOCABULARY).spelled(found.dictionary, self.distinct[:-1])
        self.word_ids, self.word_sizes = np.append(word_ids.astype(np.uint16), np.uint16(END_ID)), np.append(word_sizes, 1)


def spelled(words: np.ndarray, n_words: np.ndarray, word_ids: np.ndarray, word_sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ids of texts given as words, and how many each text has."""
    begin, per = np.cumsum(word_sizes) - word_sizes, word_sizes[words]
    ends = np.cumsum(per)
    ids = word_ids[np.repeat(begin[words] - (ends - per), per) + np.arange(len(per) and int(ends[-1]))]
    return ids, np.diff(ends[np.cumsum(n_words) - 1], prepend=0) if len(n_words) else np.empty(0, np.int64)


def id_pairs(ids: np.ndarray) -> np.ndarray:
    """Each id with the one before it; an end precedes each text."""
    return np.concatenate([[END_ID], ids[:-1]]).astype(np.uint32) * np.uint32(N_IDS) + ids


def numbered(pairs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct pairs in order, and each one's place among them; places are sorted along with the pairs."""
    both = pairs.astype(np.uint64) << np.uint64(32)
    both |= np.arange(len(pairs), dtype=np.uint64)
    both.sort()
    values, order = (both >> np.uint64(32)).astype(np.uint32), (both & np.uint64(2**32 - 1)).astype(np.int64)
    new = np.ones(len(values), bool)
    np.not_equal(values[1:], values[:-1], out=new[1:])
    place = np.empty(len(values), np.int64)
    place[order] = np.cumsum(new) - 1
    return values[new], place


def _dealt(values: np.ndarray, n_buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """An order of values by bucket, and where each bucket starts in it."""
    with np.errstate(over="ignore"):
        mixed = values.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    bucket = ((mixed >> np.uint64(32)) % np.uint64(n_buckets)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    return order, np.searchsorted(bucket[order], np.arange(n_buckets + 1))


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    parts, size = [], 0
    for batch in batches:
        begin = 0
        for k, n in enumerate(pc.fill_null(pc.binary_length(batch.column(1)), 0).to_pylist(), 1):
            size += n
            if size >= CHUNK_BYTES:
                yield pa.Table.from_batches([*parts, batch.slice(begin, k - begin)])
                parts, size, begin = [], 0, k
        if begin < batch.num_rows:
            parts.append(batch.slice(begin))
    if parts:
        yield pa.Table.from_batches(parts)


_ROW = ["part", "chunk", "kind", "bucket", "a", "b"]
_ROW_KINDS = [pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.binary(), pa.binary()]
_ROW_SQL = "part int, chunk long, kind int, bucket int, a binary, b binary"
#: Words and pairs of a bucket, their counts as a reply, a bucket's totals and pairs, a chunk's texts. A chunk's replies sort before its texts.
_SENT, _REPLY, _TOTAL, _TEXTS = range(4)


def _rows(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(list(zip(*rows)) or [()] * len(_ROW), _ROW_KINDS)], _ROW)


def _tuples(batch: pa.RecordBatch) -> Iterator[tuple]:
    return zip(*(x.to_pylist() for x in batch.columns))


def _packed(*arrays: np.ndarray) -> bytes:
    sizes = np.array([len(arrays), *(x.nbytes for x in arrays)], "<i8").tobytes()
    return zstandard.compress(sizes + b"".join(x.tobytes() for x in arrays), 1)


def _unpacked(blob: bytes, *kinds: str) -> list[np.ndarray]:
    raw = zstandard.decompress(blob)
    sizes = np.frombuffer(raw, "<i8", len(kinds) + 1)[1:]
    at = 8 * (len(kinds) + 1) + np.cumsum([0, *sizes])
    return [np.frombuffer(raw[a:b], k) for a, b, k in zip(at, at[1:], kinds)]


def _counts(x: np.ndarray) -> np.ndarray:
    """As narrow as they allow."""
    return x.astype("<u1" if (top := x.max(initial=0)) < 2**8 else "<u4" if top < 2**32 else "<i8")


def _counted(blob: np.ndarray, n: int) -> np.ndarray:
    return blob.view({0: "<u1", 1: "<u1", 4: "<u4", 8: "<i8"}[len(blob) // n if n else 0]).astype(np.int64)


def _totals(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Distinct keys with their sums, and the sums for each of the lists."""
    distinct, back = np.unique(np.concatenate(keys), return_inverse=True)
    total = np.bincount(back, np.concatenate(counts), minlength=len(distinct)).astype(np.int64)
    return distinct, total, np.split(total[back], np.cumsum([len(k) for k in keys])[:-1])


_TEXT_KINDS = ("<i8", "u1", "u1", "<i8", "<i4", "<u2", "<i4")


def sent(source: DataFrame, n_buckets: int) -> DataFrame:
    """Reads the texts, once. A chunk of them gives its distinct words and pairs of ids by bucket, with their counts in training texts, and the texts as numbers of words with the words' ids."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        context = TaskContext.get()
        base = (context.partitionId() if context else 0) << 24
        for number, rows in enumerate(_chunks(batches)):
            keys, coded, chunk = rows.column(0).to_pylist(), Coded(rows.column(1)), base + number
            held = np.array([held_out(k) for k in keys])
            hashes = np.fromiter(map(xxhash.xxh3_64_intdigest, coded.distinct), np.uint64, len(coded.distinct))
            order, starts = _dealt(hashes, n_buckets)
            rank = np.empty(len(order), np.int64)
            rank[order] = np.arange(len(order))
            words = rank[coded.words]
            train = np.bincount(words[~np.repeat(held, coded.n_words)], minlength=len(order))
            ids, n_ids = spelled(coded.words, coded.n_words, coded.word_ids, coded.word_sizes)
            all_pairs = id_pairs(ids)
            pairs = np.unique(all_pairs, return_counts=True)[0]  # with counts it sorts, which is faster here
            pair_order, pair_starts = _dealt(pairs, n_buckets)
            learnt, times = np.unique(all_pairs[~np.repeat(held, n_ids)], return_counts=True)
            pair_train = np.zeros(len(pairs), np.int64)
            pair_train[np.searchsorted(pairs, learnt)] = times
            hashes, pairs, pair_train = hashes[order], pairs[pair_order], pair_train[pair_order]
            out = []
            for b in range(n_buckets):
                (s, e), (ps, pe) = starts[b : b + 2], pair_starts[b : b + 2]
                if e > s or pe > ps:
                    gaps = np.diff(pairs[ps:pe], prepend=np.uint32(0))
                    out.append((b, chunk, _SENT, b, hashes[s:e].tobytes() + _counts(train[s:e]).tobytes(), np.array([e - s, pe - ps], "<i4").tobytes() + zstandard.compress(gaps.tobytes() + _counts(pair_train[ps:pe]).tobytes(), 1)))
            own_ids, own_sizes = _reordered(coded.word_ids, coded.word_sizes, order)
            head = (np.array([k or 0 for k in keys], "<i8"), np.array([k is None for k in keys], "u1"), held.astype("u1"), coded.n_words.astype("<i8"))
            out.append((chunk % n_buckets, chunk, _TEXTS, 0, _packed(*head, words.astype("<i4"), own_ids, own_sizes.astype("<i4")), b""))
            yield _rows(out)

    return source.mapInArrow(steady(read), _ROW_SQL)


def _reordered(flat: np.ndarray, sizes: np.ndarray, order: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    begin, new = np.cumsum(sizes) - sizes, sizes[order]
    ends = np.cumsum(new)
    return flat[np.repeat(begin[order] - (ends - new), new) + np.arange(int(new.sum()))], new


def _entries(a: bytes, b: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Words' hashes with counts and pairs with counts, of a row of _SENT."""
    n, m = np.frombuffer(b, "<i4", 2).tolist()
    raw = np.frombuffer(zstandard.decompress(b[8:]), np.uint8)
    words = np.frombuffer(a, np.uint8)
    return words[: 8 * n].view(np.uint64), _counted(words[8 * n :], n), np.cumsum(raw[: 4 * m].view("<u4"), dtype=np.uint32), _counted(raw[4 * m :], m)


def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Counts of the buckets of a task over all chunks, sent back to every chunk; and the totals, with all pairs."""
    origin, entries = [], []
    for batch in batches:
        for _, chunk, _, bucket, a, b in _tuples(batch):
            origin.append((chunk, bucket))
            entries.append(_entries(a, b))
    if not origin:
        return
    hashes, counts, pairs, pair_counts = zip(*entries)
    del entries
    _, total, word_replies = _totals(hashes, counts)
    known, pair_total, pair_replies = _totals(pairs, pair_counts)
    some = pair_total > 0
    yield _rows([(0, -1 - origin[0][0], _TOTAL, 0, np.array([(total > 0).sum(), total.sum()], "<i8").tobytes(), _packed(known[some].astype("<u4"), pair_total[some].astype("<i8")))])
    for k in range(0, len(origin), 64):
        yield _rows([(0, chunk, _REPLY, b, _counts(w).tobytes() + np.array([len(w)], "<i4").tobytes(), _counts(p).tobytes() + np.array([len(p)], "<i4").tobytes()) for (chunk, b), w, p in zip(origin[k : k + 64], word_replies[k : k + 64], pair_replies[k : k + 64])])


def _reply(blob: bytes) -> np.ndarray:
    return _counted(np.frombuffer(blob[:-4], np.uint8), int(np.frombuffer(blob[-4:], "<i4")[0]))


_SUMS = "at long, value double"


def _summed(rows: DataFrame, part, size: int) -> np.ndarray:
    """Sums over all rows of what ``part`` (pairs, counts -> vector of ``size``) makes of a task's pairs; ``size`` is bounded by the vocabulary."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = np.zeros(size)
        for batch in batches:
            for row in _tuples(batch):
                out += part(*(x.astype(np.int64) for x in _unpacked(row[5], "<u4", "<i8")))
        at = np.flatnonzero(out)
        for k in range(0, len(at), 50_000):
            yield pa.RecordBatch.from_arrays([pa.array(at[k : k + 50_000]), pa.array(out[at[k : k + 50_000]])], ["at", "value"])

    found = rows.mapInArrow(steady(run), _SUMS).groupBy("at").agg(F.sum("value").alias("value")).toPandas()
    return np.bincount(found["at"].to_numpy(np.int64), found["value"].to_numpy(float), minlength=size)


def counted_model(totals: DataFrame) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Counts of ids, classes of ids, counts of classes after ids, from the pairs of all training texts."""
    id_counts = _summed(totals, lambda pairs, n: np.bincount(pairs % N_IDS, n, minlength=N_IDS), N_IDS)
    single, width = single_ids(id_counts), 2 * SINGLE + 2
    near = np.full(N_IDS, SINGLE)
    near[single] = np.arange(len(single))

    def around(pairs: np.ndarray, n: np.ndarray) -> np.ndarray:
        last, ids = pairs // N_IDS, pairs % N_IDS
        places = np.concatenate([ids * width + near[last], last * width + SINGLE + 1 + near[ids]])
        return np.bincount(places, np.concatenate([n, n]), minlength=N_IDS * width)

    classes = id_classes(id_counts, single, _summed(totals, around, N_IDS * width).reshape(N_IDS, width))
    after = _summed(totals, lambda pairs, n: np.bincount(pairs // N_IDS * CLASSES + classes[pairs % N_IDS], n, minlength=N_IDS * CLASSES), N_IDS * CLASSES)
    return id_counts, classes, after.reshape(N_IDS, CLASSES)


def learn_round(texts: DataFrame, model: Attention, turn: int) -> None:
    """Every task goes on from the model's parameters over the windows of its texts of this round; then the model holds the mean by windows."""
    begin = sum(share for share, _ in ROUNDS[:turn])
    share, rate = ROUNDS[turn]
    classes, after, start = model.classes, model.after, model.flat()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, seen_windows = Attention(classes, after), 0
        own.set_flat(start)
        for batch in batches:
            for row in _tuples(batch):
                keys, missing, held, n_words, words, word_ids, word_sizes = _unpacked(row[4], *_TEXT_KINDS)
                turns = np.array([begin <= fold(None if m else int(k), "round:") % 16 < begin + share for k, m in zip(keys.tolist(), missing.tolist())], bool)
                chosen = turns & (held == 0)
                if not chosen.any():
                    continue
                ids, sizes = spelled(words[np.repeat(chosen, n_words)], n_words[chosen], word_ids, word_sizes.astype(np.int64))
                w = Windows(ids, sizes, classes)
                order = np.random.default_rng(len(w.start)).permutation(len(w.start))
                for at in range(0, len(order), PLANNED):
                    seen, wanted, mask = w.take(order[at : at + PLANNED])
                    for k, plan in enumerate(own.plans(seen, wanted, BATCH)):
                        own.learn(plan, mask[k * BATCH : (k + 1) * BATCH], rate / (1 + own.step / 500))
                seen_windows += len(order)
        if seen_windows:
            flat = np.append(own.flat().astype(float) * seen_windows, seen_windows)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(len(flat))), pa.array(flat)], ["at", "value"])

    found = texts.mapInArrow(steady(run), _SUMS).groupBy("at").agg(F.sum("value").alias("value")).toPandas()
    if len(found):
        sums = np.zeros(len(start) + 1)
        sums[found["at"]] = found["value"]
        model.set_flat(sums[:-1] / sums[-1])


def score(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: key, held_out, n_tokens, n_known, train_tokens, base_score, score."""
    spark = docs.sparkSession
    small_batches(spark)
    source = docs.select(F.col(id_col).cast("long").alias("key"), F.col(text_col).cast("string").alias("text"))
    n_buckets = max(shuffle_parts(spark), BUCKETS_A_PART * source.rdd.getNumPartitions())
    rows = reliable(sent(source, n_buckets))
    counted = reliable(rows.where(F.col("kind") == _SENT).repartition(n_buckets, "part").mapInArrow(steady(count), _ROW_SQL))
    texts, totals = rows.where(F.col("kind") == _TEXTS), counted.where(F.col("kind") == _TOTAL)
    id_counts, classes, class_after = counted_model(totals)
    attention = Attention(classes, log_after(class_after, classes))
    for turn in range(len(ROUNDS)):
        learn_round(texts, attention, turn)
    model = Model(classes, id_counts, class_after, attention)

    names = ["key", "held_out", "n_tokens", "n_known", "known_sum", "score"]
    kinds = [pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.float64(), pa.float64()]

    def gather(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A chunk's counts, in the order of its buckets, then its texts."""
        chunk, replies = None, []
        for batch in batches:
            for _, number, kind, _, a, b in _tuples(batch):
                if number != chunk:
                    chunk, replies = number, []
                if kind == _REPLY:
                    replies.append((_reply(a), _reply(b)))
                    continue
                c, pair_counts = (np.concatenate(x) for x in zip(*replies))
                keys, missing, held, n_words, words, word_ids, word_sizes = _unpacked(a, *_TEXT_KINDS)
                ids, n_ids = spelled(words, n_words, word_ids, word_sizes.astype(np.int64))
                pairs, place = numbered(id_pairs(ids))
                order, _ = _dealt(pairs, n_buckets)
                of_pair = np.empty(len(pairs), np.int64)
                of_pair[order] = pair_counts
                scores = model.scores(ids, n_ids, model.inner(pairs.astype(np.int64), of_pair)[place]) / LN10
                starts = np.cumsum(n_words) - n_words
                sums, known = np.add.reduceat(np.log10(c + 0.5)[words], starts), np.add.reduceat((c > 0).astype(np.int64)[words], starts)
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64(), mask=missing.astype(bool)), *(pa.array(x, k) for x, k in zip((held.astype(bool), n_words, known, sums, scores), kinds[1:]))], names)

    met = counted.where(F.col("kind") == _REPLY).unionByName(texts).repartition(n_buckets, "chunk").sortWithinPartitions("chunk", "kind", "bucket")
    result = met.mapInArrow(steady(gather), "key long, held_out boolean, n_tokens long, n_known long, known_sum double, score double")
    # two numbers for each bucket
    both = [np.frombuffer(r["a"], "<i8") for r in totals.select("a").toLocalIterator()]
    all_v, all_n = (int(sum(x[k] for x in both)) for k in (0, 1))
    least = float(np.log10(all_n + 0.5 * (all_v + 1)))
    return result.select(F.col("key").alias(id_col), "held_out", "n_tokens", "n_known", F.lit(all_n).cast("long").alias("train_tokens"), (F.col("known_sum") - F.col("n_tokens") * F.lit(least)).alias("base_score"), "score")


def op6_attention_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(table(spark, sf_dir, "documents"))
