"""Quality rules judged by an isolation forest.

Every document gets rule statistics; a forest of random splits, grown on all good labelled rows, gives each the mean depth at
which it is isolated. Odd documents are isolated early. The score above which a document is rejected is calibrated on all
labelled rows.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import map_rows, materialise

#: Bytes as a (of a letter, or beyond ASCII), space, or point (any other); a word of points alone has no letter.
KINDS = bytes(97 if chr(c).isalpha() or c > 127 else 32 if c == 32 else 46 for c in range(256))
LETTERLESS = re.compile(rb"(?<![^ ])\.+(?![^ ])")
SPACES = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
BASE = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
#: What the forest sees: how far a text goes towards the limit of a rule, from 0 (not at all) to 1 (at the limit or beyond).
SHAPE = ("symbols", "marks", "shouted", "digits", "dup_lines", "repeats", "short_words", "long_words", "wordless")
#: The limits, as ratios: to words, or for digits to characters and for duplicate lines to lines.
LIMITS = {"symbols": 0.1, "marks": 0.3, "shouted": 0.3, "digits": 0.3, "dup_lines": 0.5, "repeats": 0.5, "wordless": 0.2}
#: Mean word lengths where the rules on them begin and reach their limits.
SHORT, LONG = (3.0, 2.0), (10.0, 15.0)


def base_counts(text: str, words: list[bytes]) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words."""
    chars = len(text) - sum(map(text.count, SPACES))
    symbols = sum(map(text.count, SYMBOLS))
    lines = [x for x in text.split("\n") if x.strip(SPACES)]
    windows = list(zip(words, words[1:], words[2:]))
    repeated = 0
    if len(set(windows)) < len(windows):
        times = Counter(windows)
        reach = 0
        for i, w in enumerate(windows):
            if times[w] > 1:
                repeated += i + 3 - max(i, reach)
                reach = i + 3
    return len(words), chars, symbols, len(lines) - len(set(lines)), repeated


def statistics(text: str | None) -> tuple:
    """Base counts and shape of a text; a text without words has shape zero."""
    text = text or ""
    words = text.encode().split()
    base = base_counts(text, words)
    n = len(words)
    if not n:
        return (*base, *(0.0,) * len(SHAPE))
    lines = sum(1 for x in text.split("\n") if x.strip(SPACES)) or 1
    ratios = {
        "symbols": base[2] / n,
        "marks": (text.count("!") + text.count("?")) / n,
        "shouted": sum(len(w) > 1 and w.isupper() for w in words) / n,
        "digits": sum(map(text.count, "0123456789")) / base[1],
        "dup_lines": base[3] / lines,
        "repeats": base[4] / n,
        "wordless": len(LETTERLESS.findall(b" ".join(words).translate(KINDS))) / n,
    }
    mean = base[1] / n
    reach = {k: min(1.0, v / LIMITS[k]) for k, v in ratios.items()}
    reach["short_words"] = min(1.0, max(0.0, (SHORT[0] - mean) / (SHORT[0] - SHORT[1])))
    reach["long_words"] = min(1.0, max(0.0, (mean - LONG[0]) / (LONG[1] - LONG[0])))
    return (*base, *(reach[k] for k in SHAPE))


def rule_statistics(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with the base counts (long) and shape (double) of the whole text; null counts as no words."""

    def worker():
        return lambda texts: [statistics(t) for t in texts]

    fields = [(c, "bigint", pa.int64()) for c in BASE] + [(c, "double", pa.float64()) for c in SHAPE]
    return map_rows(docs, F.col(text_col), worker, fields)


class IsolationForest:
    """Trees in flat arrays; a leaf holds its depth plus what its remaining rows would add.

    Values lie in [0, 1]. A cut is drawn from the whole cell of a node, not from the range of its rows: what usual rows never
    show is cut off as well, so a row in an empty cell has a short path even in a feature that is constant in the rows.
    Every row counts in every tree. Of more than ``sample`` rows each counts as ``sample`` / rows, so that a cell is as deep as it
    is on average in trees that draw ``sample`` rows each.
    """

    #: Levels that are drawn before rows are counted again.
    AHEAD = 4

    def __init__(self, trees: int = 100, sample: int = 512, seed: int = 7):
        self.trees, self.sample, self.seed, self.grown, self.norm = trees, sample, seed, [], 1.0

    @staticmethod
    def expected(n: int) -> float:
        """Mean depth of an unsuccessful search among n rows."""
        return 0.0 if n < 2 else 2 * (math.log(n - 1) + 0.5772156649015329) - 2 * (n - 1) / n

    @staticmethod
    def route(tree: tuple, rows: np.ndarray) -> np.ndarray:
        """The leaf of each row."""
        feature, cut, left = tree[:3]
        at, each = np.zeros(len(rows), np.int64), np.arange(len(rows))
        while (inner := feature[at] >= 0).any():
            go = left[at] + (rows[each, np.maximum(feature[at], 0)] > cut[at])
            at = np.where(inner, go, at)
        return at

    def leaf_counts(self, rows: np.ndarray, n: np.ndarray) -> list[np.ndarray]:
        """For each tree, how many rows each node holds as a leaf; row k counts ``n[k]`` times."""
        return [np.bincount(self.route(t, rows), n, len(t[0])) for t in self.grown]

    def _grow(self, total: int, dim: int, count: Callable[[], list[np.ndarray]]) -> IsolationForest:
        """Draw ``AHEAD`` levels below every cell that is still to be cut, ``count`` all rows by leaf, and take back the cuts of
        cells that hold too few."""
        random = np.random.default_rng(self.seed)
        size = min(self.sample, total)
        most = math.ceil(math.log2(max(2, size))) + dim
        self.norm = self.expected(size) or 1.0
        cell = np.array([[0.0] * dim, [1.0] * dim])
        trees = [([-1], [0.0], [0], [0.0]) for _ in range(self.trees if total else 0)]
        todo = [[(0, cell, 0)] if size > 1 else [] for _ in trees]
        self.grown = [tuple(map(np.array, t)) for t in trees]
        while any(todo):
            below = []
            for (feature, cut, left, value), roots in zip(trees, todo):
                fresh = {}
                level = roots
                for _ in range(self.AHEAD):
                    level, cells = [], level
                    for at, cell, depth in cells:
                        if depth >= most:
                            continue
                        f = int(random.integers(dim))
                        c = float(random.uniform(cell[0, f], cell[1, f]))
                        feature[at], cut[at], left[at] = f, c, len(feature)
                        for edge in (1, 0):
                            half = cell.copy()
                            half[edge, f] = c
                            level.append((len(feature), half, depth + 1))
                            fresh[len(feature)] = (half, depth + 1)
                            feature.append(-1), cut.append(0.0), left.append(0), value.append(float(depth + 1))
                below.append(fresh)
            self.grown = [tuple(map(np.array, t)) for t in trees]
            for k, held in enumerate(count()):
                feature, cut, left, value = trees[k]
                for at in range(len(feature) - 1, -1, -1):
                    if feature[at] >= 0:
                        held[at] = held[left[at]] + held[left[at] + 1]
                ahead = []
                for at, (cell, depth) in below[k].items():
                    own = float(held[at]) * size / total
                    if own <= 1 or depth >= most:
                        feature[at], value[at] = -1, depth + self.expected(own)
                    elif feature[at] < 0:
                        ahead.append((at, cell, depth))
                todo[k] = self._compact(trees, k, ahead)
        self.grown = [tuple(map(np.array, t)) for t in trees]
        return self

    @staticmethod
    def _compact(trees: list, k: int, ahead: list) -> list:
        """Drop what is below leaves of tree k; the cells ``ahead`` that are left, under their new numbers."""
        feature, cut, left, value = trees[k]
        order, name = [0], {0: 0}
        for at in order:
            if feature[at] >= 0:
                for child in (left[at], left[at] + 1):
                    name[child] = len(order)
                    order.append(child)
        trees[k] = ([feature[a] for a in order], [cut[a] for a in order], [name[left[a]] if feature[a] >= 0 else 0 for a in order], [value[a] for a in order])
        return [(name[at], cell, depth) for at, cell, depth in ahead if at in name]

    def fit(self, rows: np.ndarray) -> IsolationForest:
        return self._grow(len(rows), rows.shape[1], lambda: self.leaf_counts(rows, np.ones(len(rows))))

    def fit_all(self, rows: DataFrame, columns: tuple[str, ...] = SHAPE) -> IsolationForest:
        """The same on a DataFrame of any size; the driver sees counts of cells only."""
        held = materialise(rows.groupBy(*columns).agg(F.count(F.lit(1)).alias("n")), "good")

        def count() -> list[np.ndarray]:
            def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
                total = [np.zeros(len(t[0])) for t in self.grown]
                for b in batches:
                    own = np.stack([b.column(k).to_numpy() for k in range(len(columns))], 1)
                    for t, c in zip(total, self.leaf_counts(own, b.column(len(columns)).to_numpy())):
                        t += c
                for k, t in enumerate(total):
                    at = np.flatnonzero(t)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), k, np.int32)), pa.array(at), pa.array(t[at].astype(np.int64))], names=["tree", "node", "n"])

            out = [np.zeros(len(t[0])) for t in self.grown]
            for r in held.select(*columns, "n").mapInArrow(run, "tree int, node long, n long").groupBy("tree", "node").agg(F.sum("n").alias("n")).collect():
                out[r["tree"]][r["node"]] = r["n"]
            return out

        return self._grow(held.agg(F.sum("n")).first()[0] or 0, len(columns), count)

    def score(self, rows: np.ndarray) -> np.ndarray:
        """Between 0 and 1; the higher, the sooner isolated."""
        if not len(rows) or not self.grown:
            return np.zeros(len(rows))
        total = np.zeros(len(rows))
        for tree in self.grown:
            total += tree[3][self.route(tree, rows)]
        return 2.0 ** (-total / len(self.grown) / self.norm)


def calibrate(scores: np.ndarray, good: np.ndarray, lost: float = 0.005) -> float:
    """The score above which rows are rejected: the share of bad rows rejected less that of good ones is largest.

    At most the share ``lost`` of the good rows may go; the cut lies midway between two scores. Without good or bad rows
    nothing is rejected.
    """
    if not good.any() or good.all():
        return 2.0
    order = np.argsort(-scores, kind="stable")
    s, g = scores[order], good[order]
    ends = np.flatnonzero(np.append(s[1:] != s[:-1], True))
    caught, gone = np.cumsum(~g)[ends] / (~g).sum(), np.cumsum(g)[ends] / g.sum()
    fair = np.where(gone <= lost, caught - gone, -1.0)
    k = int(fair.argmax())
    if fair[k] <= 0:
        return 2.0
    below = s[ends[k] + 1] if ends[k] + 1 < len(s) else 0.0
    return float((s[ends[k]] + below) / 2)


def calibrate_all(rows: DataFrame, lost: float = 0.005, bins: int = 4096) -> float:
    """``calibrate`` on all ``rows`` (score, good, and how often: n), whatever their number: no task orders more than the scores of a bin."""
    sums = materialise(rows.groupBy("score").agg(F.sum(F.when(F.col("good"), F.col("n")).otherwise(0)).alias("g"), F.sum(F.when(F.col("good"), 0).otherwise(F.col("n"))).alias("b")).withColumn("bin", F.floor(F.col("score") * bins)), "scores")
    good, bad = sums.agg(F.sum("g"), F.sum("b")).first()
    if not good or not bad:
        return 2.0
    each = sums.groupBy("bin").agg(F.sum("g").alias("bin_g"), F.sum("b").alias("bin_b"))
    above = Window.orderBy(F.desc("bin")).rowsBetween(Window.unboundedPreceding, -1)
    # As many rows as there are bins.
    base = each.select("bin", *(F.coalesce(F.sum(f"bin_{c}").over(above), F.lit(0)).alias(f"above_{c}") for c in "gb"))
    inside = Window.partitionBy("bin").orderBy(F.desc("score")).rowsBetween(Window.unboundedPreceding, 0)
    run = sums.join(base, "bin").select("score", *((F.col(f"above_{c}") + F.sum(c).over(inside)).alias(c) for c in "gb"))
    gone, caught = F.col("g") / F.lit(float(good)), F.col("b") / F.lit(float(bad))
    best = run.filter(gone <= lost).agg(F.max(F.struct((caught - gone).alias("fair"), "score")).alias("m")).first()["m"]
    if best is None or best["fair"] <= 0:
        return 2.0
    below = sums.filter(F.col("score") < best["score"]).agg(F.max("score")).first()[0]
    return (best["score"] + (below or 0.0)) / 2


def judge_quality(
    docs: DataFrame,
    labels: DataFrame,
    text_col: str = "text",
    lost: float = 0.005,
    trees: int = 100,
    sample: int = 512,
    min_words: int = 50,
    repeat_share: int = 50,
    carry: tuple[str, ...] = (),
) -> DataFrame:
    """``docs`` (its columns ``carry``, all by default) with the base counts, ``base_failed``, ``score`` and ``kept``.

    base_failed: fewer than ``min_words`` words, or over ``repeat_share`` percent of them in repeated three-word windows.
    The forest is grown on all good and calibrated on all labelled documents that pass the base rules; labels need doc_id
    and quality (0 or 1; others are ignored). Without such labels, only the base rules decide. Null text: no words, base_failed. An equal score is kept.
    """
    failed = (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > repeat_share * F.col("n_words"))
    keep = [c for c in carry or docs.columns if c not in (*BASE, *SHAPE, "base_failed", "score", "kept")]
    stats = materialise(rule_statistics(docs, text_col).withColumn("base_failed", failed).select(*keep, *BASE, *SHAPE, "base_failed"), "rules")
    marks = labels.filter(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1)).groupBy("doc_id").agg(F.min("quality").alias("__good"))
    pool = materialise(stats.filter("not base_failed").select("doc_id", *SHAPE).join(marks, "doc_id").select(*SHAPE, (F.col("__good") == 1).alias("good")), "pool")
    forest = IsolationForest(trees, sample).fit_all(pool.filter("good"))

    def worker():
        def act(given: list) -> list[tuple]:
            scores = forest.score(np.array([[r[c] for c in SHAPE] for r in given], float))
            return [(float(s),) for s in scores]

        return act

    score = [("score", "double", pa.float64())]
    kinds = pool.groupBy(*SHAPE, "good").agg(F.count(F.lit(1)).alias("n"))
    edge = calibrate_all(map_rows(kinds, F.struct(*SHAPE), worker, score).select("score", "good", "n"), lost)
    scored = map_rows(stats, F.struct(*SHAPE), worker, score)
    return scored.withColumn("kept", ~F.col("base_failed") & (F.col("score") <= edge)).drop(*SHAPE)
