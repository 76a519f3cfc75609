"""A task's memory of words, kept and looked up as arrays: no Python object for each word of a text.

Words of up to 31 bytes are keys of four 64-bit numbers, their bytes and size; longer ones are kept in a dictionary. What is learned
of a word is a row in growing columns, and a list of numbers (its ids).
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

_WIDE = 31
_MASK = np.array([(1 << 8 * k) - 1 for k in range(8)] + [2**64 - 1], np.uint64)
_MIX = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0xD6E8FEB86659FD93], np.uint64)


def kinds(*groups: bytes, rest: int = 1) -> np.ndarray:
    """A kind for each byte: 0 for those of the first group, 2, 3, ... for the next ones, ``rest`` for all others."""
    out = np.full(256, rest, np.uint8)
    for k, group in enumerate(groups):
        out[list(group)] = k + 1 if k else 0
    return out


def spread(first: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """first[0], first[0] + 1, ... (counts[0] of them), then those of the next."""
    ends = np.cumsum(counts)
    return np.repeat(first - (ends - counts), counts) + np.arange(int(ends[-1]) if len(ends) else 0)


class Words:
    """The words of texts: maximal runs of bytes of one ``kind`` (256 numbers; what has kind zero is no word).

    ``begin[k]``: the first word of text k, and the end of the last. Texts are set apart by a space, of kind zero.
    """

    def __init__(self, texts: list[bytes], kind: np.ndarray):
        self.text = b" ".join(texts) + b" " * (_WIDE + 1)
        self.data = np.frombuffer(self.text, np.uint8)
        of = kind[self.data]
        change = np.flatnonzero(np.append(of[0] != 0, of[1:] != of[:-1]))
        word = of[change] != 0
        self.start, self.size = change[word], np.append(np.diff(change), 0)[word]
        length = np.fromiter(map(len, texts), np.int64, len(texts))
        at = np.cumsum(length + 1)
        self.begin = np.searchsorted(self.start, np.concatenate([[0], at]) if len(texts) else np.zeros(1, np.int64))

    def keys(self) -> np.ndarray:
        """Four numbers a word: its bytes, zero behind the end, and its size. Only words of up to 31 bytes are told apart by them."""
        eight = np.ndarray((len(self.data) - 7,), "<u8", self.data, 0, (1,))
        out = np.zeros((4, len(self.start)), np.uint64)
        out[0] = eight[self.start] & _MASK[np.minimum(self.size, 8)]
        for k in range(1, 4):
            own = np.flatnonzero(self.size > 8 * k)
            if len(own):
                out[k, own] = eight[self.start[own] + 8 * k] & _MASK[np.minimum(self.size[own] - 8 * k, 8)]
        out[3] ^= self.size.astype(np.uint64) << np.uint64(56)
        return out

    def bytes(self, which: np.ndarray) -> list[bytes]:
        """The words of the given numbers."""
        data = self.text
        return [data[a:b] for a, b in zip(self.start[which].tolist(), (self.start[which] + self.size[which]).tolist())]


class WordTable:
    """``learn(words)`` gives the ids of all words one after the other, how many each has, and further columns by name.

    Once more than ``most`` words are held, all are forgotten before the next texts.
    """

    def __init__(self, learn: Callable[[list[bytes]], tuple[np.ndarray, np.ndarray, dict[str, np.ndarray]]], most: int):
        self.learn, self.most = learn, most
        self.forget()

    def forget(self) -> None:
        self.held, self.flat_end = 0, 0
        self.keys = np.zeros((4, 1024), np.uint64)
        self.flat = np.zeros(4096, np.int32)
        self.columns: dict[str, np.ndarray] = {}
        self.long: dict[bytes, int] = {}
        self.bits = 12
        self.table = np.full(1 << self.bits, -1, np.int32)

    def _hash(self, keys: np.ndarray) -> np.ndarray:
        h = keys[0] * _MIX[0]
        for k in range(1, 4):
            h ^= (keys[k] ^ h >> np.uint64(29)) * _MIX[k]
        return (h ^ h >> np.uint64(32)) * _MIX[0]

    def _slot(self, h: np.ndarray) -> np.ndarray:
        return (h >> np.uint64(64 - self.bits)).astype(np.int64)

    def _find(self, keys: np.ndarray, h: np.ndarray) -> np.ndarray:
        """Row of each key, -1 where it is not held."""
        at, out = self._slot(h), np.full(len(h), -1, np.int64)
        open_ = np.arange(len(h))
        while len(open_):
            row = self.table[at]
            taken = row >= 0
            same = taken.copy()
            for k in range(4):
                same &= self.keys[k, row] == keys[k, open_]
            out[open_[same]] = row[same]
            go = taken & ~same
            open_, at = open_[go], at[go] + 1 & len(self.table) - 1
        return out

    def _enter(self, rows: np.ndarray) -> None:
        """Give rows (their keys are set) a place in the table."""
        at = self._slot(self._hash(self.keys[:, rows]))
        while len(rows):
            free = self.table[at] < 0
            _, first = np.unique(at[free], return_index=True)
            won = np.flatnonzero(free)[first]
            self.table[at[won]] = rows[won]
            go = np.ones(len(rows), bool)
            go[won] = False
            rows, at = rows[go], at[go] + 1 & len(self.table) - 1

    def _store(self, words: list[bytes]) -> np.ndarray:
        """Learn words and append them; their rows."""
        ids, counts, columns = self.learn(words)
        rows = np.arange(self.held, self.held + len(words))
        size = max(1024, len(self.keys[0]))
        while size < self.held + len(words):
            size *= 2
        if size > len(self.keys[0]):
            self.keys = np.pad(self.keys, ((0, 0), (0, size - len(self.keys[0]))))
        columns = columns | {"count": counts, "first": self.flat_end + np.cumsum(counts) - counts}
        for name, new in columns.items():
            have = self.columns.get(name, np.zeros(0, new.dtype))
            if len(have) < size:
                have = np.pad(have, (0, size - len(have)))
            have[rows] = new
            self.columns[name] = have
        room = len(self.flat)
        while room < self.flat_end + len(ids):
            room *= 2
        if room > len(self.flat):
            self.flat = np.pad(self.flat, (0, room - len(self.flat)))
        self.flat[self.flat_end : self.flat_end + len(ids)] = ids
        self.flat_end += len(ids)
        self.held += len(words)
        return rows

    def look_up(self, words: Words) -> np.ndarray:
        """Row of each word; what is not held is learned first, all in one call."""
        if self.held > self.most:
            self.forget()
        keys = words.keys()
        out = np.full(len(words.start), -1, np.int64)
        short = np.flatnonzero(words.size <= _WIDE)
        keys = keys if len(short) == len(out) else keys[:, short]
        h = self._hash(keys)
        found = self._find(keys, h)
        lost = np.flatnonzero(found < 0)
        if len(lost):
            _, first, inverse = np.unique(h[lost], return_index=True, return_inverse=True)
            if not all(np.array_equal(keys[k, lost], keys[k, lost[first]][inverse]) for k in range(4)):
                # Two words of one hash: tell them apart by all of their bytes.
                _, first, inverse = np.unique(np.ascontiguousarray(keys[:, lost].T).view("V32").ravel(), return_index=True, return_inverse=True)
            fresh = lost[first]
            rows = self._store(words.bytes(short[fresh]))
            self.keys[:, rows] = keys[:, fresh]
            if 4 * self.held > len(self.table):
                self.bits = int(np.ceil(np.log2(8 * self.held)))
                self.table = np.full(1 << self.bits, -1, np.int32)
                known = np.ones(self.held, bool)
                known[list(self.long.values())] = False
                self._enter(np.flatnonzero(known))
            else:
                self._enter(rows)
            found[lost] = rows[inverse]
        out[short] = found
        wide = np.flatnonzero(out < 0)
        if len(wide):
            named = words.bytes(wide)
            new = sorted(set(named).difference(self.long))
            if new:
                self.long.update(zip(new, self._store(new).tolist()))
            out[wide] = [self.long[w] for w in named]
        return out

    def ids(self, rows: np.ndarray) -> np.ndarray:
        """The ids of words one after the other."""
        return self.flat[spread(self.columns["first"][rows], self.columns["count"][rows])] if len(rows) else np.empty(0, np.int32)
