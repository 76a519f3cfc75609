"""Packing token sequences: a configuration linear program over the length histogram.

A configuration is a multiset of lengths that fits into one sequence. The program asks for the fewest configurations that
cover the histogram. It is solved by multiplicative weights: each length has a price, a knapsack dynamic program finds the
dearest configurations, and prices of covered lengths fall. The fractional solution is rounded to whole copies as long as
lengths last, the rest is solved again, and what no configuration fills goes best-fit into the smallest gap that holds it.

Only the histogram (at most ``capacity`` lengths) and the plan, runs of equal configurations, ever reach the driver.
"""

from __future__ import annotations

import re
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import map_rows, materialise
from .merge_kernel import Merger
from .token_counts import PLAIN, open_tokenizer
from .word_table import Words, WordTable, kinds, spread

#: Distinct words a task remembers.
REMEMBERED = 500_000
#: Bytes of text that a task encodes at a time.
AT_ONCE = 4_000_000


#: White space, ASCII digits, and ASCII marks but the apostrophe; letters are what remains.
_SPACES, _DIGITS, _MARKS = b"\t\n\r ", b"0123456789", bytes(c for c in range(33, 127) if not chr(c).isalnum() and c != 39)
BETWEEN_SPACES, BY_KIND = kinds(_SPACES), kinds(_SPACES, _DIGITS, _MARKS)
#: Where the splitter's pieces are runs of one kind: all other characters are letters, in lower case too (one is not), and no
#: apostrophe touches a mark.
LETTERS = re.compile("[\t\n\r\x20-\x7eÀ-ÖØ-öø-įı-ɏ]*")
TOUCHING = re.compile(r"'['!-&(-/:-@\[-`{-~]|[!-&(-/:-@\[-`{-~]'")


class WordEncoder:
    """Ids of texts as little-endian bytes. The vocabulary drops white space and splits letters, digits and marks, so runs of
    these encode on their own; in texts where that is not sure, words between spaces; unusual ones go to the library whole."""

    def __init__(self, path: str, remembered: int = REMEMBERED):
        self.tokenizer = open_tokenizer(path)
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        self.merger = Merger(self.tokenizer)
        self.table = WordTable(self._learn, remembered)

    def _library(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, "<u4").tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def _learn(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray, dict]:
        """Ids of lower-case words. A word of letters is one piece for the model; others need the normaliser and splitter."""
        letters = np.array([w.isalpha() for w in (b.decode() for b in words)], bool)
        own, n = self.merger.merge([w for w, x in zip(words, letters) if x])
        other = self._library([w.decode() for w, x in zip(words, letters) if not x])
        counts = np.zeros(len(words), np.int64)
        counts[letters], counts[~letters] = n, np.fromiter(map(len, other), np.int64, len(other)) // 4
        ids, begin = np.empty(int(counts.sum()), np.int32), np.cumsum(counts) - counts
        ids[spread(begin[letters], n)] = own
        ids[spread(begin[~letters], counts[~letters])] = np.frombuffer(b"".join(other), "<i4")
        return ids, counts, {}

    def _encode(self, texts: list[str], kind: np.ndarray) -> list[bytes]:
        words = Words([t.lower().encode() for t in texts], kind)
        rows = self.table.look_up(words)
        if not len(rows):
            return [b""] * len(texts)
        ids = self.table.ids(rows).astype("<i4", copy=False).tobytes()
        ends = np.append(0, np.cumsum(4 * self.table.columns["count"][rows]))[words.begin].tolist()
        return [ids[a:b] for a, b in zip(ends, ends[1:])]

    def __call__(self, texts: list[str]) -> list[bytes]:
        way = []
        for t in texts:
            if not PLAIN.fullmatch(t) or any(s in t for s in self.special):
                way.append(None)
            else:
                way.append(LETTERS.fullmatch(t) is not None and not ("'" in t and TOUCHING.search(t)))
        fine = iter(self._encode([t for t, x in zip(texts, way) if x], BY_KIND))
        spaced = iter(self._encode([t for t, x in zip(texts, way) if x is False], BETWEEN_SPACES))
        return [next(fine) if x else self._library([t])[0] if x is None else next(spaced) for t, x in zip(texts, way)]


_encoders: dict[tuple[str, int], WordEncoder] = {}


def encoder(path: str, remembered: int = REMEMBERED) -> WordEncoder:
    key = (path, remembered)
    if key not in _encoders:
        _encoders[key] = WordEncoder(path, remembered)
    return _encoders[key]


def dearest(price: np.ndarray, lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """Unbounded knapsack: the best value for each room, and the length taken first (its index, -1: leave one token free).

    Of equal values the longest length is taken: short ones fit anywhere later.
    """
    best, taken = np.zeros(capacity + 1), np.full(capacity + 1, -1)
    upto = np.searchsorted(lengths, np.arange(capacity + 1), "right")
    for room in range(1, capacity + 1):
        best[room] = best[room - 1]
        if k := upto[room]:
            value = best[room - lengths[:k]] + price[:k]
            j = k - 1 - int(value[::-1].argmax())
            if value[j] > best[room]:
                best[room], taken[room] = value[j], j
    return best, taken


def _contents(first: int, lengths: np.ndarray, taken: np.ndarray, capacity: int) -> dict[int, int]:
    """The dearest configuration that holds length index ``first``."""
    held, room = defaultdict(int, {first: 1}), capacity - int(lengths[first])
    while room > 0:
        j = int(taken[room])
        if j < 0:
            room -= 1
        else:
            held[j] += 1
            room -= int(lengths[j])
    return held


def covering_solution(lengths: np.ndarray, counts: np.ndarray, capacity: int, steps: int, rate: float) -> list[tuple[float, dict[int, int]]]:
    """Fractional configurations that cover the histogram in about the proportions asked for, the most used first."""
    price = lengths.astype(float)
    covered = np.zeros(len(lengths))
    used: dict[tuple, list] = {}
    for _ in range(steps):
        _, taken = dearest(price, lengths, capacity)
        for first in np.argsort(-lengths, kind="stable"):
            held = _contents(int(first), lengths, taken, capacity)
            most = min(counts[i] / n for i, n in held.items()) / steps
            key = tuple(sorted(held.items()))
            used.setdefault(key, [0.0, held])[0] += most
            for i, n in held.items():
                covered[i] += most * n
        price = lengths * np.exp(-rate * (covered / counts - (covered / counts).mean()))
    return sorted(((x, c) for x, c in used.values()), key=lambda u: (-u[0], sorted(u[1].items())))


def plan_packing(histogram: dict[int, int], capacity: int, rounds: int = 10, steps: int = 4, rate: float = 0.5, full: float = 0.995) -> tuple[np.ndarray, int]:
    """Runs (length, first slot, slots, first sequence, offset) that place every slot of every length, and the sequences used.

    Slot s of a run lies in sequence first + (s - first slot) at the run's offset. Configurations filled to the share ``full``
    are rounded up as long as their lengths last; everything else is placed best-fit, longest first.
    """
    left = {n: k for n, k in sorted(histogram.items()) if k > 0}
    slot, runs, gaps, sequences = defaultdict(int), [], defaultdict(list), 0

    def put(length: int, many: int, sequence: int, offset: int) -> None:
        runs.append((length, slot[length], many, sequence, offset))
        slot[length] += many

    for _ in range(rounds):
        lengths = np.array(sorted(n for n, k in left.items() if k), np.int64)
        if not len(lengths):
            break
        counts = np.array([left[int(n)] for n in lengths], float)
        placed = 0
        for x, held in covering_solution(lengths, counts, capacity, steps, rate):
            size = sum(int(lengths[i]) * n for i, n in held.items())
            copies = min(left[int(lengths[i])] // n for i, n in held.items())
            if size < full * capacity:
                continue
            copies = min(copies, int(np.ceil(x)))
            if copies < 1:
                continue
            offset = 0
            for i, n in sorted(held.items(), reverse=True):
                length = int(lengths[i])
                for _copy in range(n):
                    put(length, copies, sequences, offset)
                    offset += length
                left[length] -= n * copies
            if offset < capacity:
                gaps[capacity - offset].append((sequences, copies))
            sequences += copies
            placed += copies * offset
        if placed < 0.02 * sum(n * k for n, k in left.items()):
            break
    for length in sorted((n for n, k in left.items() if k), reverse=True):
        many = left[length]
        while many:
            room = min((g for g, groups in gaps.items() if g >= length and groups), default=None)
            if room is None:
                first, there, room = sequences, min(many, max(1, -(-many // (capacity // length)))), capacity
                sequences += there
            else:
                first, there = gaps[room].pop()
                if there > many:
                    gaps[room].append((first + many, there - many))
                    there = many
            put(length, there, first, capacity - room)
            many -= there
            if room > length:
                gaps[room - length].append((first, there))
    return np.array(runs, np.int64).reshape(-1, 5), sequences


def cut_pieces(docs: DataFrame, tokenizer_path: str, text_col: str = "text", id_col: str = "doc_id", capacity: int = 2048, end_id: int = 0, remembered: int = REMEMBERED) -> DataFrame:
    """Pieces (doc_id, piece, start, length, ids_crc32, part, rank): rank numbers the pieces of a length inside a partition."""

    def worker():
        encode = encoder(tokenizer_path, remembered)
        ranks: dict[int, int] = defaultdict(int)
        part = TaskContext.get().partitionId()
        last = np.array([end_id], "<u4").tobytes()

        def pieces(ids: bytes) -> list[dict]:
            made = []
            for k, at in enumerate(range(0, len(ids), 4 * capacity)):
                own = ids[at : at + 4 * capacity]
                n = len(own) // 4
                made.append({"piece": k, "start": at // 4, "length": n, "ids_crc32": zlib.crc32(own), "part": part, "rank": ranks[n]})
                ranks[n] += 1
            return made

        return lambda texts: [(pieces(ids + last),) for ids in encode([t or "" for t in texts])]

    names = (("piece", "int", pa.int32()), ("start", "bigint", pa.int64()), ("length", "bigint", pa.int64()), ("ids_crc32", "bigint", pa.int64()), ("part", "int", pa.int32()), ("rank", "bigint", pa.int64()))
    kind = pa.list_(pa.struct([(n, t) for n, _, t in names]))
    named = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"))
    found = map_rows(named, F.col("text"), worker, [("pieces", f"array<struct<{','.join(f'{n}:{t}' for n, t, _ in names)}>>", kind)], AT_ONCE)
    return found.select("doc_id", F.inline("pieces"))


def pack_documents(docs: DataFrame, tokenizer_path: str, text_col: str = "text", id_col: str = "doc_id", capacity: int = 2048, end_id: int = 0) -> DataFrame:
    """One row per piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset.

    Null and empty texts are the end id alone. Documents longer than ``capacity`` are cut, others stay whole. Repeated rows
    are packed each. An empty table gives no rows.

    The driver holds, and tasks are sent, the runs of the plan. Their number follows from the distinct lengths (``capacity`` at
    most) and the rounds of the plan, not from the documents.
    """
    pieces = materialise(cut_pieces(docs, tokenizer_path, text_col, id_col, capacity, end_id), "pieces")
    counts = materialise(pieces.groupBy("part", "length").agg(F.count(F.lit(1)).alias("n")), "lengths")
    histogram = {int(r["length"]): int(r["n"]) for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    runs, _ = plan_packing(histogram, capacity)
    before = Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select(F.col("part").alias("p"), F.col("length").alias("l"), F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    slotted = pieces.join(base, (F.col("part") == F.col("p")) & (F.col("length") == F.col("l"))).withColumn("slot", F.col("base") + F.col("rank"))
    order = np.lexsort((runs[:, 1], runs[:, 0]))
    runs = runs[order]

    def worker():
        lengths, slots, sequences, offsets = (np.ascontiguousarray(runs[:, k]) for k in (0, 1, 3, 4))
        first = {int(n): (a, b) for n, a, b in zip(*(lambda u, i: (u, i, np.append(i[1:], len(lengths))))(*np.unique(lengths, return_index=True)))}

        def act(given: list) -> list[tuple]:
            out = []
            for r in given:
                a, b = first[r["length"]]
                k = a + int(np.searchsorted(slots[a:b], r["slot"], "right")) - 1
                out.append((int(sequences[k] + r["slot"] - slots[k]), int(offsets[k])))
            return out

        return act

    placed = map_rows(slotted.select("doc_id", "piece", "start", "length", "ids_crc32", "slot"), F.struct("length", "slot"), worker, [("sequence_id", "bigint", pa.int64()), ("offset", "bigint", pa.int64())])
    return placed.drop("slot").withColumnRenamed("doc_id", id_col)
