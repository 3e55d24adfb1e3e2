"""Ids of a public tokenizer for whole texts, by words.

The tokenizer drops white space and never merges across it, so the ids of a text are the ids of its words one after
the other. It also parts letters from marks and ignores case, so a word of letters with marks behind it has the ids of
its letters in lower case and then those of the marks. Runs of letters are merged by ``tiktoken`` from the same
tokenizer's vocabulary, whose numbers are the order of its merges: a byte behind each run stands for the end of a word.
Everything else goes through ``tokenizers`` itself. Each Python worker keeps what it has encoded, up to ``CACHE_WORDS``
words and as many runs of letters, and encodes only new ones.
"""

from __future__ import annotations

from collections.abc import Iterable
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from strfac.llm.common import vocabulary_path

CACHE_WORDS = 250_000
MISSES_AT_ONCE = 10_000
# Fixed value: marks that are parted from letters before them. The apostrophe isn't one, it starts endings of its own.
MARKS = ".,!?;:*#$%&|"
#: Letters below this one are single characters in lower case and in composed form.
PLAIN_LETTERS = "ɐ"


class Memory:
    """A dictionary of two generations: what was used last stays when it is full."""

    def __init__(self, most: int):
        self.most, self.now, self.before = most, {}, {}

    def missing(self, keys: Iterable) -> list:
        new = [k for k in keys if k not in self.now]
        if len(self.now) + len(new) > self.most and self.now:
            self.before, self.now = self.now, {}
            new = list(keys)
        if self.before and new:
            before = self.before
            self.now.update((k, before[k]) for k in new if k in before)
            new = [k for k in new if k not in before]
        return new


END_OF_WORD, END_BYTE = "</w>", "\x01"


def byte_letters() -> dict[str, int]:
    """The characters by which byte-level vocabularies write bytes: printable ones themselves, the others in order from 256."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {chr(b): b for b in shown} | {chr(256 + k): b for k, b in enumerate(hidden)}


class WordCoder:
    """``codes`` maps a word's bytes to its ids as little-endian unsigned 32-bit integers, for the words learnt last."""

    def __init__(self, file: str):
        import tiktoken
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(vocabulary_path(file))
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=False)
        special = {t.content for t in self.tokenizer.get_added_tokens_decoder().values()}
        letter, size = byte_letters(), max(vocabulary.values()) + 1
        ranks = {bytes(letter[c] for c in t.removesuffix(END_OF_WORD)) + END_BYTE.encode() * t.endswith(END_OF_WORD): i for t, i in vocabulary.items() if t not in special}
        ranks[END_BYTE.encode()] = size  # the mark alone is no piece
        self.ends = np.zeros(size + 1, bool)
        self.ends[[i for t, i in vocabulary.items() if t.endswith(END_OF_WORD)]] = True
        self.merger = tiktoken.Encoding("letters", pat_str=f"[^{END_BYTE}]*{END_BYTE}", mergeable_ranks=ranks, special_tokens={})
        self.words, self.letters = Memory(CACHE_WORDS), Memory(CACHE_WORDS)
        self.marks: dict[str, bytes] = {"": b""}

    @property
    def codes(self) -> dict[bytes, bytes]:
        return self.words.now

    def encoded(self, texts: list[str]) -> Iterable[bytes]:
        for at in range(0, len(texts), MISSES_AT_ONCE):
            ids = [e.ids for e in self.tokenizer.encode_batch_fast(texts[at : at + MISSES_AT_ONCE], add_special_tokens=False)]
            ends = (4 * np.cumsum([0, *map(len, ids)])).tolist()
            flat = np.fromiter(chain.from_iterable(ids), "<u4", ends[-1] // 4).tobytes()
            yield from (flat[a:b] for a, b in zip(ends, ends[1:]))

    def merged(self, runs: list[str]) -> Iterable[bytes]:
        """Ids of runs of plain letters in lower case."""
        for at in range(0, len(runs), MISSES_AT_ONCE):
            part = runs[at : at + MISSES_AT_ONCE]
            ids = np.array(self.merger.encode_ordinary(END_BYTE.join(part) + END_BYTE), "<u4")
            ends = (4 * (np.flatnonzero(self.ends[ids]) + 1)).tolist()
            flat = ids.tobytes()
            yield from (flat[a:b] for a, b in zip([0, *ends], ends))

    def learn(self, words: Iterable[bytes]) -> None:
        new = self.words.missing(words)
        plain, other = [], []
        for w in new:
            s = w.decode(errors="replace")
            letters = s.rstrip(MARKS)
            if letters.isalpha() and (letters.isascii() or max(letters) < PLAIN_LETTERS) and len(low := letters.lower()) == len(letters):
                plain.append((w, low, s[len(letters) :]))
            else:
                other.append((w, s))
        cores = self.letters.missing({low for _, low, _ in plain})
        self.letters.now.update(zip(cores, self.merged(cores)))
        tails = list({tail for _, _, tail in plain}.difference(self.marks))
        self.marks.update(zip(tails, self.encoded(tails)))
        known, marks, codes = self.letters.now, self.marks, self.words.now
        codes.update((w, known[low] + marks[tail] if tail else known[low]) for w, low, tail in plain)
        codes.update(zip([w for w, _ in other], self.encoded([s for _, s in other])))
        if len(marks) > 10_000:
            self.marks = {"": b""}

    def spelled(self, words: pa.Array, names: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of different words, one after the other, and how many each has; ``names``: the same words as bytes. Words of ASCII letters and marks are parted here, without a step of Python for each, and kept by their letters."""
        letters = pc.ascii_rtrim(words, characters=MARKS)
        plain = pc.ascii_is_alpha(letters)
        cores = pc.ascii_lower(letters.filter(plain)).dictionary_encode()
        keys, plain = cores.dictionary.to_numpy(zero_copy_only=False).tolist(), plain.to_numpy(zero_copy_only=False)
        others = np.flatnonzero(~plain)
        rest = [names[k] for k in others.tolist()]
        self.learn(rest)  # first, as it may renew the memory of letters
        new = self.letters.missing(keys)
        self.letters.now.update(zip(new, self.merged(new)))
        cut = (pc.binary_length(words).to_numpy(zero_copy_only=False) - pc.binary_length(letters).to_numpy(zero_copy_only=False)).astype(np.int64)
        tailed = np.flatnonzero(plain & (cut > 0))
        tails = pa.array([names[k][-n:].decode() for k, n in zip(tailed.tolist(), cut[tailed].tolist())], pa.string()).dictionary_encode()
        marks = tails.dictionary.to_pylist()
        known, codes = self.letters.now, self.words.now
        blobs = [b"", *map(known.__getitem__, keys), *self.encoded(marks), *map(codes.__getitem__, rest)]
        # each word is two pieces, of which the second may be empty
        pieces = np.zeros((len(names), 2), np.int64)
        pieces[plain, 0] = cores.indices.to_numpy(zero_copy_only=False) + 1
        pieces[tailed, 1] = tails.indices.to_numpy(zero_copy_only=False) + len(keys) + 1
        pieces[others, 0] = np.arange(len(rest)) + len(keys) + len(marks) + 1
        sizes = np.fromiter(map(len, blobs), np.int64, len(blobs)) // 4
        begins, per = np.cumsum(sizes) - sizes, sizes[pieces.reshape(-1)]
        ends = np.cumsum(per)
        ids = np.frombuffer(b"".join(blobs), "<u4")[np.repeat(begins[pieces.reshape(-1)] - (ends - per), per) + np.arange(int(per.sum()))]
        return ids, per.reshape(-1, 2).sum(1)

    def texts(self, texts: list[str | None]) -> list[bytes]:
        """The ids of each text, packed; a null counts as an empty text."""
        split = [(t or "").encode(errors="replace").split() for t in texts]
        self.learn(set().union(*split))
        get = self.codes.__getitem__
        return [b"".join(map(get, words)) for words in split]


@lru_cache(maxsize=2)
def coder(file: str) -> WordCoder:
    """One for each worker process; it outlives a task where workers are used again."""
    import os

    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    return WordCoder(file)
