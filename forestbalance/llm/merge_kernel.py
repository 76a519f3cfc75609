"""Byte-pair merging of many short words at once, on arrays.

Words become rows of symbol numbers. In each round every row merges its pair of lowest rank, the leftmost of equal ones, as
the tokenizer's own model does one word at a time; the two pairs beside a merge are looked up anew in a hash table of merges.
"""

from __future__ import annotations

import json
from itertools import repeat

import numpy as np

#: Widths that words are padded to; longer ones are left to the tokenizer's model.
WIDTHS = (8, 16, 32, 64)
NONE = np.int32(2**31 - 1)
_FACTOR = np.uint64(0x9E3779B97F4A7C15)


class PairTable:
    """Open addressing from pairs of numbers below 2**32 to one number, looked up for whole arrays."""

    def __init__(self, left, right, value):
        keys = np.asarray(left, np.uint64) << np.uint64(32) | np.asarray(right, np.uint64)
        self.bits = max(4, int(np.ceil(np.log2(4 * max(1, len(keys))))))
        self.mask = np.int64((1 << self.bits) - 1)
        self.empty = np.uint64(2**64 - 1)
        self.keys, self.values = np.full(1 << self.bits, self.empty), np.full(1 << self.bits, NONE)
        at, left_over = self._slot(keys), np.arange(len(keys))
        value = np.asarray(value, np.int32)
        while len(left_over):
            # Of those that ask for one free slot, the first takes it; the others go on.
            free = left_over[self.keys[at[left_over]] == self.empty]
            _, first = np.unique(at[free], return_index=True)
            won = free[first]
            self.keys[at[won]], self.values[at[won]] = keys[won], value[won]
            left_over = np.setdiff1d(left_over, won, assume_unique=True)
            at[left_over] = at[left_over] + 1 & self.mask

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return (keys * _FACTOR >> np.uint64(64 - self.bits)).astype(np.int64)

    def __call__(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """The value of each pair, NONE where there is none."""
        keys = left.astype(np.uint64) << np.uint64(32) | right.astype(np.uint64)
        at = self._slot(keys)
        held = self.keys[at]
        out = np.where(held == keys, self.values[at], NONE)
        open_ = np.flatnonzero((held != keys) & (held != self.empty))
        while len(open_):
            at[open_] = at[open_] + 1 & self.mask
            held = self.keys[at[open_]]
            hit = held == keys[open_]
            out[open_[hit]] = self.values[at[open_[hit]]]
            open_ = open_[~hit & (held != self.empty)]
        return out


def byte_names() -> list[str]:
    """The character by which the byte-level splitter names each byte that occurs in UTF-8, asked of the library itself."""
    from tokenizers import pre_tokenizers

    level = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)
    names = [""] * 256
    # All of two bytes, and one character for each longer lead byte.
    for c in map(chr, [*range(0x801), *range(0x1000, 0x10000, 0x1000), *range(0x10000, 0x110000, 0x40000), 0x100000]):
        for b, name in zip(c.encode(), level.pre_tokenize_str(c)[0][0]):
            names[b] = name
    return names


class Merger:
    """The byte-level BPE model of a tokenizer's file, with or without a mark at the end of words."""

    def __init__(self, tokenizer):
        model = json.loads(tokenizer.to_str())["model"]
        vocab, self.model = model["vocab"], tokenizer.model
        suffix = model.get("end_of_word_suffix") or ""
        if model["type"] != "BPE" or model.get("continuing_subword_prefix") or model.get("dropout") or model.get("ignore_merges"):
            raise ValueError("no plain byte-level BPE")
        self.names = byte_names()
        number = lambda s: vocab.get(s, 0)
        self.inner = np.array([number(n) for n in self.names], np.int32)
        self.last = np.array([number(n + suffix) for n in self.names], np.int32)
        pairs = [m if isinstance(m, list) else m.split(" ") for m in model["merges"]]
        self.rank = PairTable([vocab[a] for a, _ in pairs], [vocab[b] for _, b in pairs], range(len(pairs)))
        self.made = np.array([vocab[a + b] for a, b in pairs], np.int32)

    def _rows(self, data: np.ndarray, start: np.ndarray, size: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
        """Symbols left of each word (a row), and how many."""
        col = np.arange(width)
        inside = col < size[:, None]
        byte = data[np.where(inside, start[:, None] + col, 0)]
        ids = np.where(col == size[:, None] - 1, self.last[byte], self.inner[byte])
        rank = np.full((len(size), width), NONE)
        r, c = np.nonzero(inside[:, 1:])
        rank[r, c] = self.rank(ids[r, c], ids[r, c + 1])
        size = size.copy()
        out, left = np.empty_like(ids), np.empty_like(size)
        live = np.arange(len(size))
        while len(live):
            at = rank.argmin(1)
            each = np.arange(len(live))
            low = rank[each, at]
            done = low == NONE
            if done.any():
                out[live[done]], left[live[done]] = ids[done], size[done]
                go = ~done
                live, ids, rank, size, at, low = live[go], ids[go], rank[go], size[go], at[go], low[go]
                each = np.arange(len(live))
            if not len(live):
                break
            ids[each, at] = self.made[low]
            # What lies behind the merged pair moves one place to the left.
            behind = col[:-1] > at[:, None]
            ids[:, :-1] = np.where(behind, ids[:, 1:], ids[:, :-1])
            rank[:, :-1] = np.where(behind, rank[:, 1:], rank[:, :-1])
            rank[:, -1] = NONE
            size -= 1
            for k, ok in ((at, at + 1 < size), (at - 1, at > 0)):
                w = np.flatnonzero(ok)
                rank[w, k[w]] = self.rank(ids[w, k[w]], ids[w, k[w] + 1])
            end = np.flatnonzero(at + 1 >= size)
            rank[end, at[end]] = NONE
        return out, left

    def merge(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words one after the other, and how many each has; an empty word has none."""
        size = np.fromiter(map(len, words), np.int64, len(words))
        start = np.cumsum(size) - size
        data = np.frombuffer(b"".join(words), np.uint8)
        counts, parts, order = np.zeros(len(words), np.int64), [], []
        low = 0
        for width in WIDTHS:
            own = np.flatnonzero((size > low) & (size <= width))
            low = width
            if len(own):
                ids, counts[own] = self._rows(data, start[own], size[own], width)
                parts.append(ids[np.arange(width) < counts[own][:, None]])
                order.append(own)
        for k in np.flatnonzero(size > WIDTHS[-1]).tolist():
            ids = np.array([t.id for t in self.model.tokenize("".join(map(self.names.__getitem__, words[k])))], np.int32)
            counts[k] = len(ids)
            parts.append(ids)
            order.append(np.array([k]))
        begin = np.cumsum(counts) - counts
        out = np.empty(int(counts.sum()), np.int32)
        for ids, own in zip(parts, order):
            n = counts[own]
            out[np.repeat(begin[own] - (np.cumsum(n) - n), n) + np.arange(len(ids))] = ids
        return out, counts

    def pieces(self, words: list[bytes]) -> list[bytes]:
        """Ids of each word as little-endian 32-bit numbers."""
        ids, counts = self.merge(words)
        data, ends = ids.astype("<u4").tobytes(), np.cumsum(4 * counts).tolist()
        return list(map(data.__getitem__, map(slice, [0, *ends[:-1]], ends, repeat(None)))) if ends else []
