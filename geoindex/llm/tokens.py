"""Exact token ids of whole texts at the cost of their distinct words.

The vocabulary's tokenizer works on each pre-token alone, and no pre-token
crosses ASCII white space or the border between an ASCII letter or digit and an
ASCII symbol other than the apostrophe. Texts are therefore cut at these borders
with numpy, only words not met before in this worker go through the
``tokenizers`` library, and the ids of a text are gathered from the cache, whose
keys are the (case-folded) bytes of the words themselves.
"""

from __future__ import annotations

import re
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from . import kernels as K
from . import worker

#: distinct words of one generation of a worker's cache, which holds two; plain words encoded as one text
CACHE_WORDS, TOGETHER = 100_000, 2000
#: how the vocabulary marks the end of a word
WORD_END = "</w>"

_ASCII_ALNUM = np.zeros(256, bool)
_ASCII_SYMBOL = np.zeros(256, bool)
for _b in range(33, 127):
    _ASCII_ALNUM[_b] = chr(_b).isalnum()
    _ASCII_SYMBOL[_b] = not chr(_b).isalnum() and chr(_b) != "'"

#: ASCII and Latin-1 letters: each lower-cases to one letter, is composed already, and belongs to the class of letters
_PLAIN = re.compile("[A-Za-zÀ-ÖØ-öø-ÿ]+").fullmatch

_open: dict[str, TokenCache] = {}


def cache_for(path: str) -> TokenCache:
    """The cache of this Python worker for a vocabulary file; it outlives tasks, but not their stage."""
    if path not in _open:
        _open[path] = TokenCache(path)
        worker.at_stage_end(_open.clear)
    return _open[path]


class TokenCache:
    def __init__(self, path: str):
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(path)
        self.plain = Tokenizer(self.tokenizer.model)
        self.plain.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=False)
        self.ends_word = np.zeros(max(self.tokenizer.get_vocab().values(), default=0) + 1, bool)
        self.ends_word[[k for t, k in vocabulary.items() if t.endswith(WORD_END)]] = True
        self.special = [str(t.content) for t in self.tokenizer.get_added_tokens_decoder().values()]
        self._empty()
        self.former = self.place, self.first, self.size, self.ids

    def _empty(self) -> None:
        self.place: dict[bytes, int] = {}
        self.first = np.zeros(1 << 16, np.int64)
        self.size = np.zeros(1 << 16, np.int64)
        self.ids = np.zeros(1 << 18, np.uint32)
        self.used = 0

    def _encode_words(self, words: list[str]) -> tuple[list[int], np.ndarray, np.ndarray]:
        """Order in which the words were encoded, the ids end to end, and the number of ids of each.

        Words of plain letters alone are one pre-token each, skip normalisers
        and go through the model many at a time: an id that ends a word tells
        them apart again.
        """
        light, rest = [], []
        for k, w in enumerate(words):
            (light if _PLAIN(w) else rest).append(k)
        joined = [" ".join(words[k].lower() for k in light[a : a + TOGETHER]) for a in range(0, len(light), TOGETHER)]
        ids = np.fromiter(chain.from_iterable(e.ids for e in self.plain.encode_batch_fast(joined, add_special_tokens=False)), np.uint32)
        sizes = np.diff(np.flatnonzero(self.ends_word[ids]), prepend=-1)
        if len(sizes) != len(light):  # a vocabulary without word ends: one by one
            light, rest, ids, sizes = [], list(range(len(words))), ids[:0], sizes[:0]
        found = [e.ids for e in self.tokenizer.encode_batch_fast([words[k] for k in rest], add_special_tokens=False)]
        more = np.fromiter(map(len, found), np.int64, len(found))
        return light + rest, np.concatenate([ids, np.fromiter(chain.from_iterable(found), np.uint32, int(more.sum()))]), np.concatenate([sizes, more])

    def _turn(self) -> None:
        """Begin a generation: words of the last one are taken over when they are met again, others are forgotten."""
        self.former = self.place, self.first, self.size, self.ids
        self._empty()

    def _add(self, words: list[bytes]) -> None:
        place, first, size, ids = self.former
        known = [w for w in words if w in place]
        if known:
            at = np.fromiter(map(place.__getitem__, known), np.int64, len(known))
            sizes = size[at]
            inner = np.arange(int(sizes.sum())) - np.repeat(np.cumsum(sizes) - sizes, sizes)
            self._store(known, ids[np.repeat(first[at], sizes) + inner], sizes)
            words = [w for w in words if w not in place]
        if words:
            order, ids, sizes = self._encode_words([w.decode() for w in words])
            self._store([words[k] for k in order], ids, sizes)

    def _store(self, words: list[bytes], ids: np.ndarray, sizes: np.ndarray) -> None:
        at, total = len(self.place), len(ids)
        while at + len(words) > len(self.first):
            self.first, self.size = np.resize(self.first, 2 * len(self.first)), np.resize(self.size, 2 * len(self.size))
        while self.used + total > len(self.ids):
            self.ids = np.resize(self.ids, 2 * len(self.ids))
        self.first[at : at + len(words)] = self.used + np.cumsum(sizes) - sizes
        self.size[at : at + len(words)] = sizes
        self.ids[self.used : self.used + total] = ids
        self.used += total
        self.place.update(zip(words, range(at, at + len(words))))

    def encode(self, col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all rows end to end (null: none), and the n+1 offsets."""
        rows = len(col)
        raw, offsets = K.text_bytes(col)
        whole = self._with_special(col)
        n = len(raw)
        if not n:
            return np.zeros(0, np.uint32), np.zeros(rows + 1, np.int64)
        start, end = self._spans(raw, offsets)
        slot = self._slots(K.lower_ascii(raw), start, end)
        size = self.size[slot]
        total = int(size.sum())
        begin = np.cumsum(size) - size
        at = np.arange(total) + np.repeat(self.first[slot] - begin, size)
        ids = self.ids[at]
        count = np.bincount(np.searchsorted(offsets, start, side="right") - 1, weights=size, minlength=rows).astype(np.int64)
        off = np.concatenate([[0], np.cumsum(count)])
        if whole:
            parts = [ids[off[k] : off[k + 1]] for k in range(rows)]
            for k in whole:
                parts[k] = np.array(self.tokenizer.encode(col[k].as_py(), add_special_tokens=False).ids, np.uint32)
            ids = np.concatenate(parts)
            off = np.concatenate([[0], np.cumsum([len(p) for p in parts])])
        return ids, off

    def _slots(self, folded: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Place in the cache of every span; spans are told apart by their bytes, whatever their hashes."""
        n = len(start)
        if not n:
            return np.zeros(0, np.int64)
        edges = np.empty(2 * n, np.int64)
        edges[0::2], edges[1::2] = start, end
        between = pa.Array.from_buffers(pa.large_binary(), 2 * n - 1, [None, pa.py_buffer(edges), pa.py_buffer(folded)])
        coded = between.dictionary_encode()
        code = coded.indices.to_numpy()[0::2]
        used = np.zeros(len(coded.dictionary), bool)
        used[code] = True
        used = np.flatnonzero(used)
        _, bounds, store = coded.dictionary.buffers()
        bounds, store = np.frombuffer(bounds, np.int64), store.to_pybytes()
        words = [store[a:b] for a, b in zip(bounds[used].tolist(), bounds[used + 1].tolist())]
        if len(self.place) > CACHE_WORDS:
            self._turn()
        new = [w for w in words if w not in self.place]
        if new:
            self._add(new)
        slot = np.empty(len(coded.dictionary), np.int64)
        slot[used] = np.fromiter(map(self.place.__getitem__, words), np.int64, len(words))
        return slot[code]

    def _with_special(self, col: pa.Array) -> list[int]:
        """Rows that hold the string of a special token; these are encoded whole."""
        found: set[int] = set()
        for s in self.special:
            hit = pc.fill_null(pc.match_substring(col, s), False)
            if pc.any(hit).as_py():
                found.update(np.flatnonzero(hit.to_numpy(zero_copy_only=False)).tolist())
        return sorted(found)

    @staticmethod
    def _spans(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        start, end = K.spans_of(raw, offsets, K.BLANKS)
        alnum, symbol = _ASCII_ALNUM[raw], _ASCII_SYMBOL[raw]
        border = np.flatnonzero((alnum[:-1] & symbol[1:]) | (symbol[:-1] & alnum[1:])) + 1
        inner = offsets[1:-1]
        border = np.setdiff1d(border, inner, assume_unique=False) if len(inner) else border
        return np.sort(np.concatenate([start, border])), np.sort(np.concatenate([end, border]))


def with_end(ids: np.ndarray, off: np.ndarray, end_id: int) -> tuple[np.ndarray, np.ndarray]:
    """Append the end id to every row."""
    rows = len(off) - 1
    out = np.empty(len(ids) + rows, np.uint32)
    to = off[1:] + np.arange(rows)
    keep = np.ones(len(out), bool)
    keep[to] = False
    out[keep] = ids
    out[to] = end_id
    return out, off + np.arange(rows + 1)
