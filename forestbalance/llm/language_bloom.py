"""Language identification with bit-sliced Bloom filters of character n-grams.

Each slot of the filter holds one bit per language. The AND of an n-gram's slots is the set of all languages that contain it,
read at once. A text's score for a language is the number of its n-grams with that bit, less the false positives expected
from how full the language's slice is.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SLICE, map_rows

SIZE = 4
PROBES = 3


def held_out(id_col: str = "doc_id", folds: int = 5) -> Column:
    """Rows that only test the model: CRC-32 of the id as text, modulo the folds, is zero."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")), F.lit(0)) % folds == 0


_case: np.ndarray | None = None


def _letters() -> np.ndarray:
    """For each code point its lower-case letter, or 0 if it is none."""
    global _case
    if _case is None:
        table = np.zeros(0x110000, np.uint32)
        for c in range(0x110000):
            x = chr(c)
            if x.isalpha():
                low = x.lower()
                table[c] = ord(low) if len(low) == 1 else c
        _case = table
    return _case


def gram_keys(text: str) -> np.ndarray:
    """64-bit keys of the letter n-grams of a text; words are set apart by one mark, also at both ends."""
    points = _letters()[np.frombuffer(text.encode("utf-32-le", "replace"), np.uint32)]
    if not points.any():
        return np.empty(0, np.uint64)
    points = np.concatenate([[0], points, [0]])
    points = points[(points > 0) | np.append(True, points[:-1] > 0)].astype(np.uint64)
    points = np.concatenate([np.zeros(max(0, SIZE - len(points)), np.uint64), points])
    key = np.zeros(len(points) - SIZE + 1, np.uint64)
    for k in range(SIZE):
        key = key * np.uint64(0x110000) ^ points[k : k + len(key)]
    key ^= key >> np.uint64(31)
    key *= np.uint64(0x9E3779B97F4A7C15)
    return key ^ key >> np.uint64(29)


def _probes(key: np.ndarray, bits: int) -> list[np.ndarray]:
    mask = np.uint64((1 << bits) - 1)
    return [((key >> np.uint64(s)) & mask).astype(np.int64) for s in (0, 64 - bits, (64 - bits) // 2)][:PROBES]


@dataclass
class LanguageFilter:
    """``slots[w]``: word w of each slot; word w holds the bits of languages 64 w to 64 w + 63 (or eight, if there are no more)."""

    languages: list[str]
    slots: np.ndarray

    @classmethod
    def build(cls, languages: list[str], keys: np.ndarray, of: np.ndarray) -> LanguageFilter:
        """From (key, number of a language) pairs: the filter holds 8 slots a distinct key."""
        bits = max(10, int(np.ceil(np.log2(8 * max(1, len(np.unique(keys)))))))
        kind = np.uint8 if len(languages) <= 8 else np.uint64
        slots = np.zeros((-(-max(1, len(languages)) // 64), 1 << bits), kind)
        for at in _probes(keys, bits):
            np.bitwise_or.at(slots, (of // 64, at), kind(1) << (of % 64).astype(kind))
        return cls(languages, slots)

    def __post_init__(self):
        self.bits = self.slots.shape[1].bit_length() - 1
        full = [float(self._bit(self.slots, k).mean()) for k in range(len(self.languages))]
        self.false = np.array(full) ** PROBES

    @staticmethod
    def _bit(sets: np.ndarray, k: int) -> np.ndarray:
        kind = sets.dtype.type
        return sets[k // 64] >> kind(k % 64) & kind(1)

    def containing(self, keys: np.ndarray) -> np.ndarray:
        """Bit masks of all languages that contain each n-gram, a row for each word."""
        a, b, c = _probes(keys, self.bits)
        return self.slots[:, a] & self.slots[:, b] & self.slots[:, c]

    def decide(self, text: str | None) -> tuple[str, float]:
        """Language and its share of the corrected counts; ``und`` and 0 for texts without letters."""
        keys = gram_keys(text or "")
        if not len(keys) or not self.languages:
            return "und", 0.0
        sets = self.containing(keys)
        hits = np.array([int(np.count_nonzero(self._bit(sets, k))) for k in range(len(self.languages))])
        fair = np.maximum(0.0, (hits - len(keys) * self.false) / (1 - self.false + 1e-12))
        k = int(fair.argmax())
        return self.languages[k], float(fair[k] / fair.sum()) if fair.sum() > 0 else 0.0


def learn_filter(rows: DataFrame, text_col: str = "text", lang_col: str = "lang", train_docs: int = 3_000, least: int = 3) -> LanguageFilter:
    """Learn from a sample of the labelled rows: of each language the share, by a hash of id and text, at which ``train_docs``
    whole documents are expected (all, if there are fewer). Rows that repeat an id and a text teach once.

    An n-gram belongs to every language where it occurs ``least`` times; all of them enter the filter.
    """
    unit = F.shiftrightunsigned(F.xxhash64("doc_id", text_col), 11) / F.lit(float(1 << 53))
    marked = rows.filter(F.col(lang_col).isNotNull()).select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text"), unit.alias("u"))
    rows_of = {r["lang"]: r["n"] for r in marked.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    languages = sorted(rows_of)
    if not languages:
        return LanguageFilter([], np.zeros((1, 1024), np.uint8))
    shares = F.create_map(*(F.lit(x) for name in languages for x in (name, min(1.0, train_docs / rows_of[name]))))
    sample = marked.filter(F.col("u") < shares[F.col("lang")]).groupBy("lang", "u").agg(F.first("text").alias("text"))
    number = {x: k for k, x in enumerate(languages)}

    def run(batches):
        for part in (b.slice(at, SLICE) for b in batches for at in range(0, b.num_rows, SLICE)):
            rows = list(zip(part.column(0).to_pylist(), part.column(1).to_pylist()))
            for lang in sorted({x for x, _ in rows}):
                texts = [t for x, t in rows if x == lang]
                found, times = np.unique(np.concatenate([np.empty(0, np.uint64), *(gram_keys(t or "") for t in texts)]), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(found), number[lang], np.int32)), pa.array(found.view(np.int64)), pa.array(times.astype(np.int64))], names=["of", "key", "n"])

    grams = sample.select("lang", "text").mapInArrow(run, "of int, key long, n long").groupBy("of", "key").agg(F.sum("n").alias("n"))
    # What reaches the driver is bounded by train_docs for each language.
    table = grams.filter(F.col("n") >= least).select("of", "key").toArrow()
    return LanguageFilter.build(languages, np.array(table.column(1).to_numpy(), np.int64).view(np.uint64), np.array(table.column(0).to_numpy(), np.int64))


def identify_languages(docs: DataFrame, text_col: str = "text", lang_col: str = "lang", id_col: str = "doc_id", folds: int = 5, **learning) -> DataFrame:
    """One row per document: id, held_out, lang_pred, score.

    Only rows outside the held-out fold teach. Null texts and texts without letters are ``und`` with score 0; so is every
    text if nothing can be learned. A text whose n-grams no language contains gets the first learned language, score 0. Of equal
    counts the first language wins. Repeated rows are predicted each; an empty table gives no rows.
    """
    named = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.col(lang_col).alias("lang")).withColumn("held_out", held_out("doc_id", folds))
    model = learn_filter(named.filter(~F.col("held_out")), **learning)

    def worker():
        return lambda texts: [model.decide(t) for t in texts]

    scored = map_rows(named.select("doc_id", "held_out", "text"), F.col("text"), worker, [("lang_pred", "string", pa.string()), ("score", "double", pa.float64())])
    return scored.select(F.col("doc_id").alias(id_col), "held_out", "lang_pred", "score")
