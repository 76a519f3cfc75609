"""Near-duplicate detection: 64-bit SimHash linked by covering locality-sensitive hashing.

For a radius r, every bit position i gets a vector m(i) of r + 1 bits, and each of the 2**(r+1) - 1 non-zero vectors v
keeps the positions with <m(i), v> = 1. Any r differing positions give r linear equations in r + 1 unknowns, so some v
drops all of them: every pair within the radius shares a bucket of some table, with certainty.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_rows, materialise, text_bytes

RADIUS = 3
SHINGLE = 3
SEED = 42
#: A bucket with more distinct fingerprints is covered again on the bits it leaves free.
BUCKET = 256


def fingerprint(data: bytes, shingle: int = SHINGLE) -> int:
    """SimHash of UTF-8 bytes; zero when there is no word."""
    words = data.lower().split()
    if not words:
        return 0
    if len(words) < shingle:
        grams = [b" ".join(words)]
    else:
        grams = list(map(b" ".join, zip(*(words[k:] for k in range(shingle)))))
    hashes = np.fromiter(map(xxhash.xxh64_intdigest, grams, repeat(SEED)), np.uint64, len(grams))
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 65536):
        part = hashes[at : at + 65536]
        counts += np.unpackbits(part.view(np.uint8), bitorder="little").reshape(-1, 64).sum(0, dtype=np.int64)
    return int(np.packbits(counts * 2 > len(hashes), bitorder="little").view(np.uint64)[0])


def covering_masks(bits: list[int], radius: int = RADIUS) -> list[int]:
    """Masks over the given bit positions, one for each non-zero vector of radius + 1 bits."""
    size = 1 << (radius + 1)
    return [sum(1 << b for i, b in enumerate(bits) if ((i % size) & v).bit_count() & 1) for v in range(1, size)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _components(n: int, u: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Smallest index reachable from each of n nodes."""
    label = np.arange(n)
    while True:
        low = np.minimum(label[u], label[v])
        new = label.copy()
        for at in (u, v, label[u], label[v]):
            np.minimum.at(new, at, low)
        new = new[new]
        if np.array_equal(new, label):
            return label
        label = new


def _close(f: np.ndarray, start: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs within the radius inside runs; start: for each row the first row of its run."""
    n = len(f)
    end = np.empty(n, np.int64)
    first = np.flatnonzero(start == np.arange(n))
    size = np.diff(np.append(first, n))
    end[:] = np.repeat(first + size, size)
    live, us, vs, d = np.arange(n), [], [], 1
    while len(live := live[live + d < end[live]]):
        near = np.bitwise_count(f[live] ^ f[live + d]) <= radius
        us.append(live[near])
        vs.append(live[near] + d)
        d += 1
    return (np.concatenate(us), np.concatenate(vs)) if us else (np.empty(0, np.int64),) * 2


def link_runs(f: np.ndarray, start: np.ndarray, free: list[int], radius: int = RADIUS, bucket: int = BUCKET) -> tuple[np.ndarray, np.ndarray]:
    """Links that connect what lies within the radius in each run: at most one fewer than its rows.

    Runs of more than ``bucket`` distinct values are covered anew on the bit positions that still may differ (``free``),
    which halve each time; at eight free bits a run has at most 256 values, so the work of a run is bounded.
    """
    first = np.flatnonzero(start == np.arange(len(f)))
    size = np.diff(np.append(first, len(f)))
    small = np.repeat(size <= bucket, size)
    if small.all() or len(free) <= 8:
        u, v = _close(f, start, radius)
        label = _components(len(f), u, v)
        own = np.flatnonzero(label != np.arange(len(f)))
        return f[own], f[label[own]]
    us, vs = [], []
    if small.any():
        at = np.flatnonzero(small)
        place = np.cumsum(small) - 1
        u, v = link_runs(f[at], place[start[at]], free, radius, bucket)
        us.append(u)
        vs.append(v)
    for b, n in zip(first[size > bucket], size[size > bucket]):
        run = f[b : b + n]
        pu, pv = [], []
        for mask in covering_masks(free, radius):
            key = run & np.uint64(mask)
            order = np.argsort(key, kind="stable")
            key, part = key[order], run[order]
            new = np.append(True, key[1:] != key[:-1])
            begin = np.maximum.accumulate(np.where(new, np.arange(len(key)), 0))
            u, v = link_runs(part, begin, [x for x in free if not mask >> x & 1], radius, bucket)
            pu.append(u)
            pv.append(v)
        values = np.unique(run)
        label = _components(len(values), np.searchsorted(values, np.concatenate(pu)), np.searchsorted(values, np.concatenate(pv)))
        own = np.flatnonzero(label != np.arange(len(values)))
        us.append(values[own])
        vs.append(values[label[own]])
    return np.concatenate(us), np.concatenate(vs)


def _linker(radius: int):
    masks = covering_masks(list(range(64)), radius)

    def act(parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        t, k, f = (np.concatenate(x) for x in zip(*parts))
        new = np.append(True, (t[1:] != t[:-1]) | (k[1:] != k[:-1]))
        start = np.maximum.accumulate(np.where(new, np.arange(len(t)), 0))
        shared = ~new | np.append(~new[1:], False)
        us, vs = [np.empty(0, np.uint64)], [np.empty(0, np.uint64)]
        for table in np.unique(t[shared]):
            own = np.flatnonzero(shared & (t == table))
            place = np.zeros(len(t), np.int64)
            place[own] = np.arange(len(own))
            u, v = link_runs(f[own], place[start[own]], [b for b in range(64) if not masks[table] >> b & 1], radius)
            us.append(u)
            vs.append(v)
        u, v = np.concatenate(us).view(np.int64), np.concatenate(vs).view(np.int64)
        return pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], names=["u", "v"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        for b in batches:
            if not b.num_rows:
                continue
            t, k, f = (b.column(i).to_numpy(zero_copy_only=False) for i in range(3))
            f = f.view(np.uint64)
            cut = int(np.flatnonzero((t == t[-1]) & (k == k[-1]))[0])
            if cut or (held and (held[-1][0][-1] != t[0] or held[-1][1][-1] != k[0])):
                parts = [*held, (t[:cut], k[:cut], f[:cut])]
                yield act(parts)
                held = []
            held.append((t[cut:], k[cut:], f[cut:]))
        if held:
            yield act(held)

    return run


def covering_links(prints: DataFrame, radius: int = RADIUS) -> DataFrame:
    """Links (u, v) between distinct fingerprints ``fp`` that connect all pairs within the radius."""
    masks = covering_masks(list(range(64)), radius)
    keys = F.posexplode(F.array(*(F.col("fp").bitwiseAND(F.lit(_signed(m))) for m in masks))).alias("tab", "key")
    rows = prints.select("fp", keys).select("tab", "key", "fp")
    dealt = rows.repartition("tab", "key").sortWithinPartitions("tab", "key")
    return dealt.mapInArrow(_linker(radius), "u long, v long").distinct()


def smallest_reachable(links: DataFrame) -> DataFrame:
    """Connected components of links (u, v): one row (v, root) for each node that is not its component's smallest.

    Alternates two star contractions until nothing changes; every round is written to the shared folder.
    """
    shape = [F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")]
    edges = materialise(links.filter("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "links")
    last = edges.agg(*shape).first()
    while last["n"]:
        both = edges.union(edges.select("v", "u"))
        low = both.groupBy(F.col("u").alias("c")).agg(F.min("v").alias("m"))
        large = both.join(low, F.col("u") == F.col("c")).filter("v > u").select(F.col("v").alias("u"), F.least("m", "c").alias("v")).distinct()
        low = large.groupBy(F.col("u").alias("c")).agg(F.min("v").alias("m"))
        small = large.join(low, F.col("u") == F.col("c")).select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").union(low.select("c", "m")).distinct()
        edges = materialise(small, "stars", instead_of=edges)
        now = edges.agg(*shape).first()
        if now == last:
            break
        last = now
    return edges.select(F.col("u").alias("v"), F.col("v").alias("root"))


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", radius: int = RADIUS, shingle: int = SHINGLE) -> DataFrame:
    """One row per document: id, ``fp`` (signed 64-bit fingerprint) and ``component_id``, the smallest id reachable.

    Null and wordless texts have fingerprint zero and are linked like any other. Equal fingerprints form one class; rows
    that repeat an id each give a row. Null ids never become a component id unless a component has no other.
    """
    named = docs.select(F.col(id_col).alias("doc_id"), text_bytes(text_col).alias("text"))

    def worker():
        return lambda texts: [(_signed(fingerprint(t, shingle)),) for t in texts]

    prints = materialise(map_rows(named, F.col("text"), worker, [("fp", "long", pa.int64())]).select("doc_id", "fp"), "prints")
    classes = materialise(prints.groupBy("fp").agg(F.min("doc_id").alias("low")), "classes")
    roots = smallest_reachable(covering_links(classes.select("fp"), radius))
    rooted = classes.join(roots, F.col("fp") == F.col("v"), "left").select("fp", "low", F.coalesce("root", "fp").alias("root"))
    smallest = rooted.groupBy(F.col("root").alias("top")).agg(F.min("low").alias("component_id"))
    member = rooted.join(smallest, F.col("root") == F.col("top")).select(F.col("fp").alias("f"), "component_id")
    return prints.join(member, F.col("fp") == F.col("f")).select(F.col("doc_id").alias(id_col), "fp", "component_id")


def hex_print(col: str = "fp"):
    return F.lpad(F.lower(F.hex(F.col(col))), 16, "0")
