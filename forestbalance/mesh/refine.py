"""Distributed meshes: generation, longest-edge bisection with conformity, coarsening, the history forest.

Elements: elem_id, root_id, path, level, verts, is_leaf. Points lie on an integer lattice and a vertex id packs its
coordinates, so tasks that create the same midpoint agree without talking. ``path`` numbers a tree like a heap (1, then 2k
and 2k + 1) and elem_id is root_id * 2**24 + path.
"""

from __future__ import annotations

from itertools import combinations, permutations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from forestbalance.shared import cut_lineage

#: Bits of a coordinate in a vertex id, by dimension, and bits below a base cell.
WIDTH = {2: 31, 3: 21}
BITS = 10
SIDE = 1 << BITS
#: A cell is halved by two bisections in 2D, three in 3D; a path has 24 bits.
DEEPEST = {2: min(2 * BITS, 23), 3: min(3 * BITS, 23)}


def pack(*coordinates: Column) -> Column:
    shift = 1 << WIDTH[len(coordinates)]
    out = coordinates[0].cast("long")
    for c in coordinates[1:]:
        out = out * shift + c.cast("long")
    return out


def unpack(vid: Column, dim: int) -> list[Column]:
    w = WIDTH[dim]
    return [F.shiftright(vid, w * (dim - 1 - k)).bitwiseAND(F.lit((1 << w) - 1).cast("long")) for k in range(dim)]


def _elements(df: DataFrame) -> DataFrame:
    return df.select((F.col("root_id") * (1 << 24) + 1).alias("elem_id"), "root_id", F.lit(1).cast("long").alias("path"), F.lit(0).alias("level"), "verts", F.lit(True).alias("is_leaf"))


def lattice_mesh_2d(spark: SparkSession, n: int, held: DataFrame | None = None) -> DataFrame:
    """n x n squares, two triangles each, roots numbered 0 .. 2 n n - 1; with ``held`` (id) those squares of them only."""
    cell = (spark.range(n * n) if held is None else held.filter(F.col("id").between(0, n * n - 1)).distinct()).select(F.expr(f"id div {n}").alias("x"), F.expr(f"id % {n}").alias("y"), "id")
    at = lambda i, j: pack((F.col("x") + i) * SIDE, (F.col("y") + j) * SIDE)
    tri = F.array(F.array(at(0, 0), at(1, 0), at(1, 1)), F.array(at(0, 0), at(0, 1), at(1, 1)))
    return _elements(cell.select("id", F.posexplode(tri).alias("k", "verts")).select((2 * F.col("id") + F.col("k")).alias("root_id"), "verts"))


def lattice_mesh_3d(spark: SparkSession, nx: int, ny: int, nz: int, held: DataFrame | None = None) -> DataFrame:
    """nx x ny x nz cubes, six tetrahedra each, one for each order of the axes; with ``held`` (id) those cubes of them only."""
    size = nx * ny * nz
    cell = (spark.range(size) if held is None else held.filter(F.col("id").between(0, size - 1)).distinct()).select("id", F.expr(f"id div {ny * nz}").alias("x"), F.expr(f"id div {nz} % {ny}").alias("y"), F.expr(f"id % {nz}").alias("z"))
    tets = []
    for order in permutations(range(3)):
        at, chain = [0, 0, 0], [(0, 0, 0)]
        for k in order:
            at[k] += 1
            chain.append(tuple(at))
        tets.append(F.array(*(pack(*((F.col(c) + d) * SIDE for c, d in zip("xyz", p))) for p in chain)))
    return _elements(cell.select("id", F.posexplode(F.array(*tets)).alias("k", "verts")).select((6 * F.col("id") + F.col("k")).alias("root_id"), "verts"))


def jitter_mesh(elements: DataFrame, n: int, seed: int, reach: int = SIDE // 8) -> DataFrame:
    """A base 2D mesh with interior points moved by an even, hashed offset below ``reach``; triangles keep their orientation."""

    def moved(v: Column) -> Column:
        x, y = unpack(v, 2)
        inner = (x > 0) & (y > 0) & (x < n * SIDE) & (y < n * SIDE)
        off = lambda k: F.when(inner, F.pmod(F.xxhash64(v, F.lit(seed + k)), F.lit(reach)) - reach // 2).otherwise(0)
        even = lambda c: F.expr("0") + (c - F.pmod(c, F.lit(2)))
        return pack(x + even(off(0)), y + even(off(1)))

    return elements.withColumn("verts", F.array(*(moved(F.col("verts")[k]) for k in range(3))))


def mesh_vertices(elements: DataFrame, dim: int = 2) -> DataFrame:
    """(vid, x, y[, z]) of all vertices in use."""
    return elements.select(F.explode("verts").alias("vid")).distinct().select("vid", *(c.alias(n) for c, n in zip(unpack(F.col("vid"), dim), "xyz")))


def leaves(elements: DataFrame) -> DataFrame:
    return elements.filter("is_leaf")


def forest_leaves(elements: DataFrame) -> DataFrame:
    """Elements that are nobody's parent, found by an anti-join on tree paths."""
    parents = elements.filter("path > 1").select("root_id", F.shiftright("path", 1).alias("path")).distinct()
    return elements.join(parents, ["root_id", "path"], "left_anti")


def forest_depth(elements: DataFrame) -> DataFrame:
    return elements.groupBy("root_id").agg(F.max("level").alias("depth"))


def descendants(elements: DataFrame, root_id: int, path: int = 1) -> DataFrame:
    """Elements below a tree node, itself included."""
    own = F.col("root_id") == root_id
    return elements.filter(own & (F.expr(f"path >> cast(greatest(0, floor(log2(path)) - {path.bit_length() - 1}) as int)") == path))


def mark(elements: DataFrame, predicate: Column) -> DataFrame:
    return elements.withColumn("marked", F.col("is_leaf") & predicate)


def edge(a: Column, b: Column, dim: int) -> Column:
    """Struct that orders edges by exact length, then by smaller ends; ``lo`` and ``hi`` are the end ids."""
    lo, hi = F.least(a, b), F.greatest(a, b)
    size = sum(((x - y) * (x - y) for x, y in zip(unpack(lo, dim), unpack(hi, dim))), F.lit(0).cast("long"))
    return F.struct(size.alias("size"), (-lo).alias("a"), (-hi).alias("b"))


def edges_of(dim: int) -> list[Column]:
    return [edge(F.col("verts")[i], F.col("verts")[j], dim) for i, j in combinations(range(dim + 1), 2)]


def longest(dim: int) -> Column:
    return F.greatest(*edges_of(dim))


def midpoint(lo: Column, hi: Column, dim: int) -> Column:
    half = lambda x, y: F.shiftright(x + y, 1)
    return pack(*(half(x, y) for x, y in zip(unpack(lo, dim), unpack(hi, dim))))


def children(rows: DataFrame, dim: int) -> DataFrame:
    """The two children of every row at the midpoint of its longest edge; each keeps one end of it, the smaller one first."""
    cut = rows.withColumn("cut", longest(dim)).withColumn("lo", -F.col("cut.a")).withColumn("hi", -F.col("cut.b"))
    cut = cut.withColumn("mid", midpoint(F.col("lo"), F.col("hi"), dim))
    swap = lambda gone: F.transform("verts", lambda v: F.when(v == F.col(gone), F.col("mid")).otherwise(v))
    two = cut.select("root_id", "path", "level", F.posexplode(F.array(swap("hi"), swap("lo"))).alias("k", "verts"))
    # Beyond, midpoints would leave the lattice or paths their bits.
    deep = F.raise_error(F.lit(f"more than {DEEPEST[dim]} levels")).cast("long")
    path = F.when(F.col("level") >= DEEPEST[dim], deep).otherwise(2 * F.col("path") + F.col("k"))
    return two.select((F.col("root_id") * (1 << 24) + path).alias("elem_id"), "root_id", path.alias("path"), (F.col("level") + 1).alias("level"), "verts", F.lit(True).alias("is_leaf"))


def bisect(elements: DataFrame, marked: Column, dim: int = 2) -> DataFrame:
    """Split the marked leaves alone, without conformity."""
    hit = F.col("is_leaf") & marked
    rows = elements.withColumn("__hit", hit)
    return rows.withColumn("is_leaf", F.col("is_leaf") & ~F.col("__hit")).drop("__hit").unionByName(children(rows.filter("__hit").drop("__hit"), dim))


def uniform_refine(elements: DataFrame, depth: int, dim: int = 2) -> DataFrame:
    """Every leaf split ``depth`` times; on the lattice the longest edges of neighbours agree, so the result conforms."""
    for _ in range(depth):
        elements = bisect(elements, F.lit(True), dim)
    return elements


def refine(elements: DataFrame, marked: Column, dim: int = 2, max_rounds: int = 200) -> DataFrame:
    """Split the marked leaves and everything conformity asks for.

    Longest edges of marked leaves are cut. A leaf that has a cut edge, but not as its longest, gets its longest cut too,
    until nothing is added; then leaves whose longest edge is cut are split, and children that still have a cut edge are
    treated the same. All steps are joins on the edge, so the result is the one closure whatever the partitioning.
    """
    spark = elements.sparkSession
    done = elements.filter("not is_leaf")
    live = cut_lineage(leaves(elements).withColumn("long", longest(dim)), "live")
    cuts = cut_lineage(live.filter(marked).select(F.col("long").alias("edge")).distinct(), "cuts")
    for _ in range(max_rounds):
        while True:
            held = live.select("elem_id", "long", F.explode(F.array(*edges_of(dim))).alias("edge"))
            asked = held.join(cuts, "edge").select(F.col("long").alias("edge")).distinct()
            fresh = cut_lineage(asked.join(cuts, "edge", "left_anti"), "cuts")
            if fresh.isEmpty():
                break
            cuts = cut_lineage(cuts.union(fresh), "cuts")
        split = live.join(cuts.select(F.col("edge").alias("long")), "long", "left_semi").select(*elements.columns)
        split = cut_lineage(split, "split")
        if split.isEmpty():
            break
        kept = live.join(split.select("elem_id"), "elem_id", "left_anti").select(*elements.columns)
        done = done.unionByName(split.withColumn("is_leaf", F.lit(False)))
        live = cut_lineage(kept.unionByName(children(split, dim)).withColumn("long", longest(dim)), "live")
    else:
        raise RuntimeError("refinement did not end")
    del spark
    return cut_lineage(done.unionByName(live.select(*elements.columns)), "elements")


def coarsen(elements: DataFrame, marked: Column, dim: int = 2) -> DataFrame:
    """Put parents in the place of their children, one level: both children are marked leaves, and the midpoint that goes is
    used by no leaf outside the families that go with it. Base elements always stay."""
    rows = cut_lineage(elements.withColumn("__m", F.col("is_leaf") & marked & (F.col("level") > 0)), "coarsen")
    pairs = rows.filter("__m").groupBy("root_id", F.shiftright("path", 1).alias("path")).agg(F.count(F.lit(1)).alias("k")).filter("k = 2").drop("k")
    parents = rows.join(pairs, ["root_id", "path"]).withColumn("cut", longest(dim)).select("root_id", "path", midpoint(-F.col("cut.a"), -F.col("cut.b"), dim).alias("mid"))
    parents = cut_lineage(parents, "parents")
    family = parents.select("root_id", (2 * F.col("path")).alias("path"), "mid").union(parents.select("root_id", 2 * F.col("path") + 1, "mid"))
    users = rows.filter("is_leaf").select("root_id", "path", F.explode("verts").alias("mid"))
    blocked = users.join(parents.select("mid").distinct(), "mid", "left_semi").join(family, ["root_id", "path", "mid"], "left_anti").select("mid").distinct()
    gone = cut_lineage(parents.join(blocked, "mid", "left_anti").select("root_id", "path"), "gone")
    drop = gone.select("root_id", (2 * F.col("path")).alias("path")).union(gone.select("root_id", 2 * F.col("path") + 1))
    left = rows.drop("__m").join(drop, ["root_id", "path"], "left_anti")
    back = left.join(gone.withColumn("__back", F.lit(True)), ["root_id", "path"], "left").withColumn("is_leaf", F.col("is_leaf") | F.coalesce("__back", F.lit(False)))
    return cut_lineage(back.select(*elements.columns), "elements")


def coordinates(n: int, dim: int = 2) -> list[list[Column]]:
    """Real coordinates in (-1, 1) of the vertices of a leaf."""
    return [[c.cast("double") * (2.0 / (n * SIDE)) - 1.0 for c in unpack(F.col("verts")[k], dim)] for k in range(dim + 1)]


def error_indicator(n: int, field, dim: int = 2) -> Column:
    """Largest error of linear interpolation of ``field`` (a function of columns) at edge midpoints and centroid."""
    at = coordinates(n, dim)
    u = [field(*p) for p in at]
    worst = [F.abs(field(*(sum(p[k] for p in at) / len(at) for k in range(dim))) - sum(u) / len(u))]
    for i, j in combinations(range(dim + 1), 2):
        worst.append(F.abs(field(*((a + b) / 2 for a, b in zip(at[i], at[j]))) - (u[i] + u[j]) / 2))
    return F.greatest(*worst)


def adapt_until(elements: DataFrame, n: int, field, tolerance: float, max_levels: int, dim: int = 2) -> list[DataFrame]:
    """The nested meshes, base first, refined where the indicator is over the tolerance until it is nowhere."""
    family = [elements]
    for _ in range(max_levels):
        over = error_indicator(n, field, dim) > tolerance
        if leaves(family[-1]).filter(over).isEmpty():
            break
        family.append(refine(family[-1], over, dim))
    return family


def mesh_stats(elements: DataFrame) -> DataFrame:
    own = leaves(elements)
    points = own.select(F.explode("verts").alias("v")).agg(F.count_distinct("v").alias("vertices"), F.lit(1).alias("k"))
    return own.agg(F.count(F.lit(1)).alias("leaves"), F.count_distinct("root_id").alias("roots"), F.max("level").alias("levels"), F.lit(1).alias("k")).join(points, "k").drop("k")


def twice_area() -> Column:
    """Twice the area of a triangle in lattice units."""
    (ax, ay), (bx, by), (cx, cy) = (unpack(F.col("verts")[k], 2) for k in range(3))
    return F.abs((bx - ax) * (cy - ay) - (cx - ax) * (by - ay))


def conforming(elements: DataFrame, n: int) -> DataFrame:
    """(conforming): every facet belongs to two leaves, or to one on the border of the square."""
    whole = F.array_sort("verts")
    side = n * SIDE
    sides = leaves(elements).select(F.explode(F.transform(whole, lambda v: F.array_remove(whole, v))).alias("f")).groupBy("f").agg(F.count(F.lit(1)).alias("k"))
    (ax, ay), (bx, by) = unpack(F.col("f")[0], 2), unpack(F.col("f")[1], 2)
    border = ((ax == bx) & ax.isin(0, side)) | ((ay == by) & ay.isin(0, side))
    return sides.agg(F.bool_and((F.col("k") == 2) | ((F.col("k") == 1) & border)).alias("conforming"))
