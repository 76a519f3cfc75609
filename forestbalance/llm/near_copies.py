"""Near copies by Jaccard similarity of word shingles, for the pipeline: op1's SimHash with covering masks and, for pairs of
more differing bits, banded minimum hashes propose; exact sets decide.

Texts of equal shingle sets form one class. A class has the SimHash of its text of smallest id (classes within RADIUS bits
meet with certainty), and BANDS keys of ROWS minimum hashes each; two sets of similarity s
share a key with probability 1 - (1 - s**ROWS)**BANDS, 0.99994 at 0.8. Classes connected by close fingerprints or shared keys are a candidate
group, inside which every pair at the wanted similarity is found exactly, whatever keys it shares.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import map_rows, materialise, text_bytes
from .covering_simhash import SEED, _signed, covering_links, fingerprint, smallest_reachable

WORDS = 5
SIMILAR = 0.8
BANDS = 32
ROWS = 6

_FACTORS, _TERMS = np.random.default_rng(SEED).integers(0, 1 << 64, (2, BANDS * ROWS), np.uint64, endpoint=False)
_FACTORS |= np.uint64(1)


def shingles(data: bytes, words: int = WORDS) -> np.ndarray:
    """Sorted 64-bit hashes of the distinct runs of ``words`` words; a shorter text is one run."""
    own = data.lower().split()
    if not own:
        return np.empty(0, np.uint64)
    grams = [b" ".join(own)] if len(own) < words else list(map(b" ".join, zip(*(own[k:] for k in range(words)))))
    return np.unique(np.fromiter(map(xxhash.xxh64_intdigest, grams, repeat(SEED)), np.uint64, len(grams)))


def class_key(held: np.ndarray) -> bytes:
    return xxhash.xxh128_digest(held.tobytes(), seed=SEED)


def band_keys(held: np.ndarray) -> list[int]:
    """Signed 64-bit keys, one a band; none for an empty set."""
    if not len(held):
        return []
    least = np.full(BANDS * ROWS, np.iinfo(np.uint64).max, np.uint64)
    for at in range(0, len(held), 512):
        np.minimum(least, (held[at : at + 512, None] * _FACTORS + _TERMS).min(0), out=least)
    bands = least.reshape(BANDS, ROWS)
    return np.array([xxhash.xxh64_intdigest(b.tobytes(), k) for k, b in enumerate(bands)], np.uint64).view(np.int64).tolist()


def linked(sets: list[np.ndarray], similar: float = SIMILAR) -> np.ndarray:
    """For each set the first one it is connected with by pairs of at least ``similar``; exact.

    A set compared with all others is settled, and so are those near it once all sets within twice the distance are: Jaccard
    distance is a metric, so nothing farther away can be near to them.
    """
    n = len(sets)
    sizes = np.array([len(s) for s in sets], np.int64)
    owner = np.repeat(np.arange(n), sizes)
    values, gram = np.unique(np.concatenate([np.empty(0, np.uint64), *sets]), return_inverse=True)
    holders = owner[np.argsort(gram, kind="stable")]
    begin = np.append(0, np.cumsum(np.bincount(gram, minlength=len(values))))
    own = np.append(0, np.cumsum(sizes))
    top = np.arange(n)

    def find(k: int) -> int:
        while top[k] != k:
            top[k] = top[top[k]]
            k = int(top[k])
        return k

    def compared(k: int) -> tuple[np.ndarray, np.ndarray]:
        found = gram[own[k] : own[k + 1]]
        shared = np.bincount(np.concatenate([np.empty(0, np.int64), *(holders[begin[g] : begin[g + 1]] for g in found)]), minlength=n)
        both = sizes + sizes[k] - shared
        near = np.flatnonzero(shared >= similar * both - 1e-9)
        for j in near:
            a, b = find(k), find(int(j))
            top[max(a, b)] = min(a, b)
        return near, np.flatnonzero(shared >= (2 * similar - 1) * both - 1e-9)

    settled = np.zeros(n, bool)
    for k in range(n):
        if settled[k]:
            continue
        settled[k] = True
        near, shell = compared(k)
        inside = np.zeros(n, bool)
        inside[near] = True
        if (inside & ~settled).any():
            for j in shell[~inside[shell] & ~settled[shell]]:
                settled[j] = True
                compared(int(j))
        settled |= inside
    return np.array([find(k) for k in range(n)], np.int64)


def _decider(words: int, similar: float):
    def act(rows: list[tuple[bytes, bytes]]) -> list[tuple[bytes, bytes]]:
        held = {}
        for cls, text in rows:
            if cls not in held:
                own = shingles(text, words)
                # Rows that repeat the id of a class's text, but not the text, are not it.
                if class_key(own) == cls:
                    held[cls] = own
        keys = list(held)
        return [(keys[k], keys[r]) for k, r in enumerate(linked(list(held.values()), similar)) if r != k]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, rows, out = None, [], []

        def batch() -> pa.RecordBatch:
            u, v = (pa.array([p[k] for p in out], pa.binary()) for k in (0, 1))
            return pa.RecordBatch.from_arrays([u, v], names=["v", "root"])

        for b in batches:
            for name, cls, text in zip(*(b.column(k).to_pylist() for k in range(3))):
                if name != group:
                    out += act(rows)
                    group, rows = name, []
                rows.append((cls, text))
            if len(out) >= 4096:
                yield batch()
                out.clear()
        out += act(rows)
        yield batch()

    return run


def proposals(classes: DataFrame) -> DataFrame:
    """Links (u, v) between classes (cls, fp, bands) that may be near: fingerprints within the radius, or a shared band."""
    prints = materialise(classes.groupBy("fp").agg(F.min("cls").alias("first")), "fingerprints")
    of = lambda end: prints.select(F.col("fp").alias(f"fp_{end}"), F.col("first").alias(end))
    near = covering_links(prints.select("fp")).select(F.col("u").alias("fp_u"), F.col("v").alias("fp_v")).join(of("u"), "fp_u").join(of("v"), "fp_v").select("u", "v")
    same = classes.join(prints, "fp").select(F.col("cls").alias("u"), F.col("first").alias("v"))
    keyed = classes.select("cls", F.posexplode("bands").alias("band", "key"))
    first = F.min("cls").over(Window.partitionBy("band", "key").orderBy("cls"))
    return near.union(same).union(keyed.select(F.col("cls").alias("u"), first.alias("v"))).filter("u <> v").distinct()


def near_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = WORDS, similar: float = SIMILAR) -> DataFrame:
    """One row per document: id, ``mark`` (XXH64 of its text, null as empty), ``component_id``, the smallest id reachable over
    pairs of at least ``similar``, and ``component``, a key of what is connected (ids may repeat, keys do not).

    Null and wordless texts are one class. Rows that repeat an id each give a row; a null id is a component's id only if it
    has no other. A candidate group is decided in one task.
    """

    def worker():
        def act(texts: list) -> list[tuple]:
            held = [shingles(t, words) for t in texts]
            return [(class_key(h), _signed(fingerprint(t, words)), band_keys(h)) for t, h in zip(texts, held)]

        return act

    # The text goes to the workers under the name of a column it is replaced by, hence once.
    named = docs.select(F.col(id_col).alias("doc_id"), F.xxhash64(text_bytes(text_col)).alias("mark"), text_bytes(text_col).alias("cls"))
    prints = materialise(map_rows(named, F.col("cls"), worker, [("cls", "binary", pa.binary()), ("fp", "long", pa.int64()), ("bands", "array<bigint>", pa.list_(pa.int64()))]), "prints")
    classes = materialise(prints.groupBy("cls").agg(F.min("doc_id").alias("low"), F.min_by("fp", F.struct("doc_id", "mark", "fp")).alias("fp"), F.first("bands").alias("bands")), "classes")
    roots = smallest_reachable(proposals(classes))
    group = roots.select(F.col("v").alias("c"), "root").union(roots.select(F.col("root").alias("c"), "root").distinct())
    members = materialise(classes.select("cls", "low").join(group, F.col("cls") == F.col("c")).select("cls", "low", "root"), "members")
    # By shuffle at every size: what is broadcast today would not be tomorrow.
    texts = docs.select(F.col(id_col).alias("doc_id"), text_bytes(text_col).alias("text")).join(members.hint("merge"), F.col("doc_id").eqNullSafe(F.col("low"))).select("root", "cls", "text")
    found = materialise(texts.repartition("root").sortWithinPartitions("root", "cls").mapInArrow(_decider(words, similar), "v binary, root binary"), "copies")
    rooted = classes.join(found, F.col("cls") == F.col("v"), "left").select("cls", "low", F.coalesce("root", "cls").alias("root"))
    smallest = rooted.groupBy(F.col("root").alias("top")).agg(F.min("low").alias("component_id"))
    member = rooted.join(smallest, F.col("root") == F.col("top")).select(F.col("cls").alias("c"), "component_id", F.col("top").alias("component"))
    return prints.join(member, F.col("cls") == F.col("c")).select(F.col("doc_id").alias(id_col), "mark", "component_id", "component")
