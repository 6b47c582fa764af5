"""Words, slices and tokens of Arrow text columns, without a Python loop over words.

A *word* is a maximal run of bytes other than space and the control characters
9 to 13, the separators that ``bytes.split()`` knows.
"""

from __future__ import annotations

import contextlib
import ctypes
import functools
import json
import os
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 2 << 20
MARKS = b"!\"#$%&()*+,-./:;=?@[\\]^_`{}~"
_LETTERS, _MARKS = np.zeros(256, bool), np.zeros(256, bool)
_LETTERS[list(b"ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz")] = True
_MARKS[list(MARKS)] = True
# Fixed value: the pattern of vocabularies whose tokens never hold a letter and then a mark.
LETTERS_APART = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


def release() -> None:
    """Gives memory that a finished task no longer needs back to the machine; workers stay for later tasks."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):
        ctypes.CDLL(None).malloc_trim(0)


def utf8(column: pa.Array | pa.ChunkedArray) -> pa.Array:
    """The column as one LargeString array in which a null is the empty text."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return pc.fill_null(column.cast(pa.large_string()), "")


def slices(batch: pa.RecordBatch, column: str, limit: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Parts of a batch with about ``limit`` bytes of text, one row at least; no row is cut."""
    if not batch.num_rows:
        return
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    part = (np.cumsum(sizes, dtype=np.int64) - 1).clip(0) // limit
    cuts = np.flatnonzero(np.diff(part)) + 1
    for a, b in zip(np.r_[0, cuts], np.r_[cuts, batch.num_rows], strict=True):
        yield batch.slice(int(a), int(b - a))


def words_of(texts: pa.Array, cut: bool = False, lower: bool = False) -> tuple[pa.Array, np.ndarray]:
    """All words of a LargeString array in order, and how many each text has.

    cut: a mark in ``MARKS`` that follows a letter of ASCII begins a new piece. lower: A-Z in lower case.
    """
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1] if len(texts) else np.zeros(1, np.int64)
    data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)[offsets[0] : offsets[-1]]
    offsets = offsets - offsets[0]
    inside = (data != 32) & ((data < 9) | (data > 13))
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    bounds = offsets[:-1][offsets[:-1] < len(data)]
    first[bounds] = inside[bounds]  # a text begins a new word even where the one before ends in one
    kept = data[inside]
    if cut:
        first[1:] |= _LETTERS[data[:-1]] & _MARKS[data[1:]]
    if lower:
        kept = np.where((kept >= 65) & (kept <= 90), kept + 32, kept).astype(np.uint8)
    starts = np.flatnonzero(first[inside])
    ends = np.r_[starts, len(kept)].astype(np.int64)
    counts = np.diff(np.r_[0, np.cumsum(first)][offsets]) if len(data) else np.zeros(len(texts), np.int64)
    return pa.Array.from_buffers(pa.large_string(), len(starts), [None, pa.py_buffer(ends), pa.py_buffer(kept)]), counts


def coded(words: pa.Array) -> tuple[np.ndarray, pa.Array]:
    """For each word the index of its value, and the different values."""
    both = words.dictionary_encode()
    return both.indices.to_numpy(zero_copy_only=False), both.dictionary


def spread(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The positions start, start + 1, ... of each run, one run after the other."""
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    before = np.cumsum(lengths) - lengths
    return np.arange(total) + np.repeat(starts - before, lengths)


def _steps(rule: dict | None, name: str) -> list[dict]:
    return [] if not rule else rule.get(name) or [rule]


@functools.lru_cache(maxsize=1)
def word_tokenizer(path: str) -> WordTokenizer:
    """One for all tasks of a worker process, as it learns."""
    return WordTokenizer(path)


class WordTokenizer:
    """Token ids of whole texts by a tokenizer that never joins across white space.

    Each different word is encoded once and kept (at most ``most`` of them). That gives the ids
    of the whole text because the vocabulary's rules drop white space and no rule looks past it.
    Where its rules also part letters from marks, words are cut there first, and where it lower-cases,
    so do we: both make words more alike. Words of letters only are encoded many at a time
    if the vocabulary marks the ends of words, by which the ids are parted again.
    """

    def __init__(self, path: str, most: int = 500_000):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.tokenizer, self.most = Tokenizer.from_file(path), most
        rules = json.loads(self.tokenizer.to_str())
        self.cut = any(x.get("pattern") == {"Regex": LETTERS_APART} for x in _steps(rules["pre_tokenizer"], "pretokenizers"))
        self.lower = any(x["type"] == "Lowercase" for x in _steps(rules["normalizer"], "normalizers"))
        self.ends = None
        if self.cut and (mark := rules["model"].get("end_of_word_suffix")):
            self.ends = np.zeros(self.tokenizer.get_vocab_size() + 1, bool)
            self.ends[[i for token, i in self.tokenizer.get_vocab().items() if token.endswith(mark)]] = True
        self._clear()

    def _clear(self) -> None:
        self.known: dict[str, int] = {}
        self.flat, self.used = np.zeros(1 << 16, np.uint32), 0
        self.at, self.length = np.zeros(1 << 14, np.int64), np.zeros(1 << 14, np.int64)

    def _encoded(self, new: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids and their number for each word."""
        ids = [np.array(x.ids, np.uint32) for x in self.tokenizer.encode_batch_fast(new, add_special_tokens=False)]
        return np.concatenate([*ids, np.zeros(0, np.uint32)]), np.fromiter(map(len, ids), np.int64, len(ids))

    def _joined(self, new: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """The same for words of letters, each of which ends in one marked token."""
        groups = [new[i : i + 1000] for i in range(0, len(new), 1000)]
        found, lengths = [np.zeros(0, np.uint32)], [np.zeros(0, np.int64)]
        for group, whole in zip(groups, self.tokenizer.encode_batch_fast([" ".join(g) for g in groups], add_special_tokens=False), strict=True):
            ids = np.array(whole.ids, np.uint32)
            last = np.flatnonzero(self.ends[ids])
            if len(last) == len(group):
                size = np.diff(last, prepend=-1)
            else:  # a word fell apart when normalised
                ids, size = self._encoded(group)
            found.append(ids)
            lengths.append(size)
        return np.concatenate(found), np.concatenate(lengths)

    def _learn(self, new: list[str]) -> None:
        if self.ends is None:
            letters, other = [], new
        else:
            letters, other = [w for w in new if w.isalpha()], [w for w in new if not w.isalpha()]
        (a, n), (b, m) = self._joined(letters), self._encoded(other)
        ids, lengths = np.r_[a, b], np.r_[n, m]
        total, first = len(ids), len(self.known)
        while self.used + total > len(self.flat):
            self.flat = np.r_[self.flat, np.zeros_like(self.flat)]
        while first + len(new) > len(self.at):
            self.at, self.length = np.r_[self.at, np.zeros_like(self.at)], np.r_[self.length, np.zeros_like(self.length)]
        self.flat[self.used : self.used + total] = ids
        self.at[first : first + len(new)] = self.used + np.cumsum(lengths) - lengths
        self.length[first : first + len(new)] = lengths
        self.used += total
        self.known.update(zip(letters + other, range(first, first + len(new)), strict=True))

    def encode(self, texts: pa.Array, end_id: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """All ids, one text after the other, and how many each text has; end_id closes each text."""
        lower = self.lower and not pc.any(pc.match_substring(texts, "<|")).as_py()  # strings of special tokens are told by case
        words, counts = words_of(texts, self.cut, lower)
        index, values = coded(words)
        values = values.to_pylist()
        if len(self.known) + len(values) > self.most:
            self._clear()
        if new := [w for w in values if w not in self.known]:
            self._learn(new)
        which = np.fromiter(map(self.known.__getitem__, values), np.int64, len(values))[index] if values else np.zeros(0, np.int64)
        lengths = self.length[which]
        ids = self.flat[spread(self.at[which], lengths)]
        per_text = np.diff(np.r_[0, np.cumsum(lengths)][np.r_[0, np.cumsum(counts)]])
        if end_id is None:
            return ids, per_text
        out = np.full(len(ids) + len(texts), end_id, np.uint32)
        last = np.cumsum(per_text + 1) - 1
        room = np.ones(len(out), bool)
        room[last] = False
        out[room] = ids
        return out, per_text + 1
