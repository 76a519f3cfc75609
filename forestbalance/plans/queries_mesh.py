"""Meshes: generation, bisection, conformity, coarsening, dual graphs, error indicators, boundary snapping."""

from __future__ import annotations

from pyspark.sql import functions as F

from forestbalance import metrics, theory
from forestbalance.functions.fields import corner_field, moving_peak
from forestbalance.functions.surface import TriangleSides
from forestbalance.graph import core
from forestbalance.mesh import refine as M
from forestbalance.partition.direct import naive_partition
from forestbalance.plans import sqltext as T
from forestbalance.plans.registry import query
from forestbalance.shared import cut_lineage, table
from forestbalance.sources import carriers as C

_N = 8
_BASE = f"""base AS (SELECT CAST(2 * i + k AS BIGINT) AS root_id, i // {_N} AS x, i % {_N} AS y, k FROM range({_N * _N}) a(i), range(2) b(k)),
    pts AS (SELECT root_id, x * 1024 AS ax, y * 1024 AS ay, (x + 1 - k) * 1024 AS ex, (y + k) * 1024 AS ey, (x + 1) * 1024 AS cx, (y + 1) * 1024 AS cy FROM base)"""


#: The same on the squares of the order grid that hold orders.
_HELD = _BASE.replace(f"range({_N * _N}) a(i)", f"(SELECT DISTINCT {T.order_cell(_N)} AS i FROM orders) a").replace(" b(k))", f" b(k) WHERE i BETWEEN 0 AND {_N * _N - 1})")


def _held_mesh(s, d):
    """The lattice's squares that hold orders."""
    return M.lattice_mesh_2d(s, _N, table(s, d, "orders").select(C.order_cell(_N).alias("id")))


@query(f"WITH {_HELD} SELECT count(*) AS leaves, count(DISTINCT root_id) AS roots, CAST(0 AS INTEGER) AS levels, (SELECT count(DISTINCT v) FROM (SELECT unnest([(ax, ay), (ex, ey), (cx, cy)]) AS v FROM pts)) AS vertices FROM pts")
def mesh_base_counts(s, d):
    return M.mesh_stats(_held_mesh(s, d))


@query("""WITH cells AS (SELECT DISTINCT least(2, CAST(floor(l_extendedprice * 3 / 110000) AS BIGINT)) AS x, (l_linenumber - 1) % 4 AS y, CAST(l_quantity > 25 AS BIGINT) AS z FROM lineitem),
    corners AS (SELECT DISTINCT x + i, y + j, z + k FROM cells, range(2) a(i), range(2) b(j), range(2) c(k))
    SELECT 6 * count(*) AS leaves, 6 * count(*) AS roots, CAST(0 AS INTEGER) AS levels, (SELECT count(*) FROM corners) AS vertices FROM cells""")
def mesh_base_counts_3d(s, d):
    """On the cubes of price, line number and quantity that hold lineitems."""
    x = F.least(F.lit(2), F.floor(F.col("l_extendedprice") * 3 / 110000))
    held = table(s, d, "lineitem").select(((x * 4 + (F.col("l_linenumber") - 1) % 4) * 2 + (F.col("l_quantity") > 25).cast("long")).cast("long").alias("id"))
    return M.mesh_stats(M.lattice_mesh_3d(s, 3, 4, 2, held))


@query(f"""WITH {_HELD}, v AS (SELECT root_id, unnest([ax * 2147483648 + ay, ex * 2147483648 + ey, cx * 2147483648 + cy]) AS a, unnest([ex * 2147483648 + ey, cx * 2147483648 + cy, ax * 2147483648 + ay]) AS b FROM pts),
    e AS (SELECT root_id, least(a, b) AS lo, greatest(a, b) AS hi FROM v)
    SELECT min(root_id) AS src, max(root_id) AS dst, CAST(1 AS BIGINT) AS w FROM e GROUP BY lo, hi HAVING count(*) = 2""")
def mesh_base_dual(s, d):
    return core.edge_weights(_held_mesh(s, d))


@query(f"SELECT CAST(d AS INTEGER) AS depth, CAST({2 * _N * _N} * pow(2, d) AS BIGINT) AS leaves, CAST(2 * {_N * _N} * 1024 * 1024 AS BIGINT) AS twice_area FROM range(4) t(d)")
def mesh_uniform_depth(s, d):
    out = None
    for k in range(4):
        own = M.leaves(M.uniform_refine(M.lattice_mesh_2d(s, _N), k)).agg(F.lit(k).alias("depth"), F.count(F.lit(1)).alias("leaves"), F.sum(M.twice_area()).alias("twice_area"))
        out = own if out is None else out.union(own)
    return out


@query(f"""WITH RECURSIVE {_BASE}, t(root_id, path, d, ax, ay, ex, ey, cx, cy) AS (
      SELECT root_id, CAST(1 AS BIGINT), 0, ax, ay, ex, ey, cx, cy FROM pts UNION ALL
      SELECT root_id, 2 * path + k, d + 1, CASE WHEN k = 0 AND ga = 2 OR k = 1 AND ga = 1 THEN mx ELSE ax END, CASE WHEN k = 0 AND ga = 2 OR k = 1 AND ga = 1 THEN my ELSE ay END,
        CASE WHEN k = 0 AND gb = 2 OR k = 1 AND gb = 1 THEN mx ELSE ex END, CASE WHEN k = 0 AND gb = 2 OR k = 1 AND gb = 1 THEN my ELSE ey END,
        CASE WHEN k = 0 AND gc = 2 OR k = 1 AND gc = 1 THEN mx ELSE cx END, CASE WHEN k = 0 AND gc = 2 OR k = 1 AND gc = 1 THEN my ELSE cy END
      FROM (SELECT *, CASE WHEN l = 1 THEN (ax + ex) // 2 WHEN l = 2 THEN (ex + cx) // 2 ELSE (ax + cx) // 2 END AS mx, CASE WHEN l = 1 THEN (ay + ey) // 2 WHEN l = 2 THEN (ey + cy) // 2 ELSE (ay + cy) // 2 END AS my,
          CASE WHEN l = 2 THEN 0 WHEN va < (CASE WHEN l = 1 THEN vb ELSE vc END) THEN 1 ELSE 2 END AS ga,
          CASE WHEN l = 3 THEN 0 WHEN vb < (CASE WHEN l = 1 THEN va ELSE vc END) THEN 1 ELSE 2 END AS gb,
          CASE WHEN l = 1 THEN 0 WHEN vc < (CASE WHEN l = 2 THEN vb ELSE va END) THEN 1 ELSE 2 END AS gc
        FROM (SELECT *, ax * 2147483648 + ay AS va, ex * 2147483648 + ey AS vb, cx * 2147483648 + cy AS vc,
            CASE WHEN ab >= bc AND ab >= ac THEN 1 WHEN bc >= ac THEN 2 ELSE 3 END AS l
          FROM (SELECT *, (ax - ex) * (ax - ex) + (ay - ey) * (ay - ey) AS ab, (ex - cx) * (ex - cx) + (ey - cy) * (ey - cy) AS bc, (ax - cx) * (ax - cx) + (ay - cy) * (ay - cy) AS ac FROM t))), range(2) r(k) WHERE d < 3)
    SELECT root_id, path, CAST(ax + ex + cx AS BIGINT) AS sx, CAST(ay + ey + cy AS BIGINT) AS sy FROM t WHERE d = 3""")
def mesh_uniform_bisect(s, d):
    """Leaves after three uniform bisections, by root, path and coordinate sums."""
    own = M.leaves(M.uniform_refine(M.lattice_mesh_2d(s, _N), 3))
    total = lambda k: sum(M.unpack(F.col("verts")[i], 2)[k] for i in range(3))
    return own.select("root_id", "path", total(0).alias("sx"), total(1).alias("sy"))


def _adapted(s, n: int = 6):
    """Two refinements towards the corner (1, 1)."""
    base = M.lattice_mesh_2d(s, n)
    near = lambda reach: sum(M.unpack(F.col("verts")[k], 2)[0] + M.unpack(F.col("verts")[k], 2)[1] for k in range(3)) > reach * 3 * M.SIDE
    one = M.refine(base, near(9.5))
    return base, one, M.refine(one, near(10.5))


@query("SELECT true AS conforming, CAST(2 * 36 * 1024 * 1024 AS BIGINT) AS twice_area, true AS grown")
def mesh_refine_conforming(s, d):
    _, _, two = _adapted(s)
    area = M.leaves(two).agg(F.sum(M.twice_area()).alias("twice_area"), (F.count(F.lit(1)) > 72).alias("grown"), F.lit(1).alias("k"))
    return M.conforming(two, 6).withColumn("k", F.lit(1)).join(area, "k").drop("k")


@query("SELECT true AS same")
def mesh_refine_deterministic(s, d):
    """The mesh does not depend on how the elements are dealt out."""
    base = M.lattice_mesh_2d(s, 6)
    marked = F.col("root_id") % 7 == 0
    a = M.leaves(M.refine(base.coalesce(1), marked)).select("elem_id", F.array_sort("verts").alias("v"))
    b = M.leaves(M.refine(base.repartition(13, "elem_id"), marked)).select("elem_id", F.array_sort("verts").alias("v"))
    return a.exceptAll(b).union(b.exceptAll(a)).agg((F.count(F.lit(1)) == 0).alias("same"))


@query("SELECT true AS inverse")
def mesh_coarsen_inverse(s, d):
    """A refinement followed by marking everything for coarsening gives the base mesh, which coarsens no further."""
    base = M.lattice_mesh_2d(s, 6)
    now = M.refine(base, F.col("root_id") % 9 == 0)
    for _ in range(4):
        now = M.coarsen(now, F.lit(True))
    a, b = M.leaves(now).select("elem_id"), base.select("elem_id")
    return a.exceptAll(b).union(b.exceptAll(a)).agg((F.count(F.lit(1)) == 0).alias("inverse"))


@query("SELECT true AS leaves_agree, true AS nested, true AS whole")
def mesh_forest_invariants(s, d):
    """Leaf flags agree with the anti-join; every inner node has two children; leaves of all roots cover the mesh."""
    base, _, two = _adapted(s)
    found = M.forest_leaves(two).select("elem_id")
    flagged = M.leaves(two).select("elem_id")
    off = found.exceptAll(flagged).union(flagged.exceptAll(found)).agg((F.count(F.lit(1)) == 0).alias("leaves_agree"), F.lit(1).alias("k"))
    kids = two.filter("path > 1").groupBy("root_id", F.shiftright("path", 1).alias("path")).agg(F.count(F.lit(1)).alias("c"))
    nested = kids.agg(F.bool_and(F.col("c") == 2).alias("nested"), F.lit(1).alias("k"))
    whole = core.vertex_weights(M.leaves(two)).agg((F.count(F.lit(1)) == base.count()).alias("whole"), F.lit(1).alias("k"))
    return off.join(nested, "k").join(whole, "k").drop("k")


@query("SELECT true AS same_vertices, true AS same_edges")
def weights_delta_mesh(s, d):
    """Weights from deltas of touched trees equal a full count."""
    base, one, two = _adapted(s)
    old_leaves, new_leaves = M.leaves(one), M.leaves(two)
    gv, ge = cut_lineage(core.vertex_weights(old_leaves)), cut_lineage(core.edge_weights(old_leaves))
    touched = new_leaves.select("elem_id", "root_id").join(old_leaves.select("elem_id"), "elem_id", "left_anti").select("root_id")
    dv, de = core.weight_deltas(gv, ge, new_leaves, touched)
    v, e = core.merge_weights(gv, ge, dv, de)
    full_v, full_e = core.vertex_weights(new_leaves), core.edge_weights(new_leaves)
    same = lambda a, b, n: a.exceptAll(b).union(b.exceptAll(a)).agg((F.count(F.lit(1)) == 0).alias(n), F.lit(1).alias("k"))
    return same(v, full_v, "same_vertices").join(same(e, full_e, "same_edges"), "k").drop("k")


@query("SELECT true AS equal")
def cut_identity_mesh(s, d):
    """The cut of leaves equals the cut of trees when trees stay whole."""
    _, _, two = _adapted(s)
    own = cut_lineage(M.leaves(two))
    gv, ge = core.vertex_weights(own), core.edge_weights(own)
    return metrics.cut_identity(own, ge, naive_partition(gv, 4)).select((F.col("fine_cut") == F.col("coarse_cut")).alias("equal"))


@query("SELECT true AS owned_once, true AS moves_bounded")
def vertex_ownership_mesh(s, d):
    own = cut_lineage(M.leaves(M.lattice_mesh_2d(s, _N)))
    gv = core.vertex_weights(own)
    a, b = naive_partition(gv, 4, "range"), naive_partition(gv, 4)
    owners = metrics.vertex_owners(own, a).agg(F.bool_and(F.col("owner") == F.array_min("parts")).alias("owned_once"), F.lit(1).alias("k"))
    moves = metrics.vertex_moves(own, a, b).agg((F.count(F.lit(1)) <= 4 * (_N + 1) ** 2).alias("moves_bounded"), F.lit(1).alias("k"))
    return owners.join(moves, "k").drop("k")


@query(f"WITH {_HELD} SELECT true AS oriented, count(*) AS leaves FROM pts")
def mesh_jittered(s, d):
    moved = M.jitter_mesh(_held_mesh(s, d), _N, 11)
    return moved.agg(F.bool_and(M.twice_area() > 0).alias("oriented"), F.count(F.lit(1)).alias("leaves"))


def _field_sql(x: str, y: str) -> str:
    return f"(cos(2 * pi() * (({x}) - ({y}))) * sinh(2 * pi() * (({x}) + ({y}) + 2)) / sinh(8 * pi()))"


def _indicator_sql() -> str:
    u = {c: _field_sql(f"{c}x", f"{c}y") for c in "aec"}
    worst = [f"abs({_field_sql('(ax + ex + cx) / 3', '(ay + ey + cy) / 3')} - (ua + ue + uc) / 3)"]
    for p, q in ("ae", "ac", "ec"):
        worst.append(f"abs({_field_sql(f'({p}x + {q}x) / 2', f'({p}y + {q}y) / 2')} - (u{p} + u{q}) / 2)")
    scaled = ", ".join(f"{c} * {2.0 / (_N * 1024)!r} - 1 AS {c}" for c in ("ax", "ay", "ex", "ey", "cx", "cy"))
    return f"WITH {_HELD}, r AS (SELECT root_id, {scaled} FROM pts), f AS (SELECT *, {', '.join(f'{u[c]} AS u{c}' for c in 'aec')} FROM r) SELECT root_id, round(greatest({', '.join(worst)}), 9) AS indicator FROM f"


@query(_indicator_sql())
def error_indicator_base(s, d):
    return _held_mesh(s, d).select("root_id", F.round(M.error_indicator(_N, corner_field), 9).alias("indicator"))


@query("SELECT true AS met, true AS nested")
def mesh_adapt_until(s, d):
    """Refinement stops when the error indicator is under the tolerance; each mesh refines the one before."""
    family = M.adapt_until(M.lattice_mesh_2d(s, 4), 4, lambda x, y: moving_peak(x, y, 0.25) * 0.1, 0.02, 8)
    met = metrics.linf_error(M.leaves(family[-1]), M.error_indicator(4, lambda x, y: moving_peak(x, y, 0.25) * 0.1)).select((F.col("linf") <= 0.02).alias("met"), F.lit(1).alias("k"))
    first, last = family[0].select("elem_id"), family[-1].select("elem_id")
    return met.join(first.join(last, "elem_id", "left_anti").agg((F.count(F.lit(1)) == 0).alias("nested"), F.lit(1).alias("k")), "k").drop("k")


_GRIDPTS = "SELECT i // 9 AS i, i % 9 AS j, (i // 9) / 4.0 - 1 AS x, (i % 9) / 4.0 - 1 AS y FROM range(81) t(i)"


def _points(s):
    return s.range(81).select(F.expr("id div 9").alias("i"), F.expr("id % 9").alias("j")).withColumns({"x": F.col("i") / 4.0 - 1, "y": F.col("j") / 4.0 - 1})


@query(f"WITH {T.order_grid(9)} SELECT x AS i, y AS j, w, round({_field_sql('(x / 4.0 - 1)', '(y / 4.0 - 1)')}, 9) + 0.0 AS u FROM gv")
def corner_field_grid(s, d):
    """The field at the cells of the order grid, with the orders there."""
    x, y = F.col("x") / 4.0 - 1, F.col("y") / 4.0 - 1
    return C.order_grid(s, d, 9)[0].select(F.col("x").alias("i"), F.col("y").alias("j"), "w", (F.round(corner_field(x, y), 9) + F.lit(0.0)).alias("u"))


@query(f"SELECT CAST(i AS BIGINT) AS i, CAST(j AS BIGINT) AS j, round(1 / (1 + 100 * (x + 0.25) * (x + 0.25) + 100 * (y + 0.25) * (y + 0.25)), 9) AS u FROM ({_GRIDPTS})")
def moving_peak_grid(s, d):
    return _points(s).select("i", "j", F.round(moving_peak(F.col("x"), F.col("y"), 0.25), 9).alias("u"))


@query(f"WITH {_BASE}, v AS (SELECT unnest([ax * 2147483648 + ay, ex * 2147483648 + ey, ax * 2147483648 + ay]) AS u, unnest([ex * 2147483648 + ey, cx * 2147483648 + cy, cx * 2147483648 + cy]) AS v FROM pts) SELECT CAST(least(u, v) AS BIGINT) AS a, CAST(greatest(u, v) AS BIGINT) AS b FROM v")
def udtf_facets(s, d):
    s.udtf.register("triangle_sides", TriangleSides)
    M.lattice_mesh_2d(s, _N).selectExpr("verts[0] u", "verts[1] v", "verts[2] w").createOrReplaceTempView("fb_triangles")
    return s.sql("SELECT f.a, f.b FROM fb_triangles t, LATERAL triangle_sides(t.u, t.v, t.w) f")


def _snapping(s, depth: int = 2):
    """A uniformly refined mesh split by a slanted line, and what snapping makes of it."""
    own = cut_lineage(M.leaves(M.uniform_refine(M.lattice_mesh_2d(s, 6), depth)))
    centre = lambda k: sum(M.unpack(F.col("verts")[i], 2)[k] for i in range(3))
    part = cut_lineage(own.select("elem_id", F.when(3 * centre(0) + 2 * centre(1) < 15 * 3 * M.SIDE, 0).otherwise(1).alias("p")))
    return own, part


@query("SELECT true AS cut_bounded, true AS load_bounded, true AS covers")
def snap_periphery_bound(s, d):
    """At uniform depth the snapped cut stays under nine times the leaf cut, and loads under the general bound.

    The budget is half the leaves of a root: one of the two sides always keeps within it.
    """
    own, part = _snapping(s)
    snapped = theory.snap_to_roots(own, part, 2)
    return _bounds(own, part, snapped, 4)


@query("SELECT true AS cut_bounded, true AS load_bounded, true AS covers")
def snap_majority_mesh(s, d):
    own, part = _snapping(s)
    # A part takes at most half the leaves of each root that the line cuts.
    cut = own.join(part, "elem_id").groupBy("root_id").agg(F.count_distinct("p").alias("n")).filter("n > 1").count()
    return _bounds(own, part, theory.snap_majority(own, part), 4 * cut)


def _bounds(own, part, snapped, per_root: int):
    snapped = cut_lineage(snapped)
    dual = cut_lineage(core.dual_graph(own).select("src", "dst", "w"))
    leaf_part = part.select(F.col("elem_id").alias("vtx"), "p")
    leaf_snap = own.select(F.col("elem_id").alias("vtx"), "root_id").join(snapped.select(F.col("vtx").alias("root_id"), "p"), "root_id").select("vtx", "p")
    n = own.count()
    gv = own.select(F.col("elem_id").alias("vtx"), F.lit(1).cast("long").alias("w"))
    eps = metrics.imbalance(gv, leaf_part, 2).first()[0]
    bound = metrics.competitive_load_bound(n, 2, eps, 2, per_root)
    ratio = metrics.competitive_ratio(dual, leaf_part, leaf_snap).select((F.col("ratio") <= 9).alias("cut_bounded"), F.lit(1).alias("k"))
    load = metrics.part_loads(gv, leaf_snap, 2).agg((F.max("load") <= bound).alias("load_bounded"), F.lit(1).alias("k"))
    covers = snapped.agg((F.count_distinct("vtx") == 72).alias("covers"), F.lit(1).alias("k"))
    return ratio.join(load, "k").join(covers, "k").drop("k")


@query("SELECT true AS accurate, true AS second_order")
def mesh_solve_corner(s, d):
    """The corner problem solved on two uniform refinements of the squares (order by part, modulo 16) that hold lineitems; all
    do. The largest nodal error is small and falls about fourfold as the mesh width is halved."""
    from forestbalance.mesh.kernel import corner_field as exact
    from forestbalance.mesh.solve import solve_p1

    base = M.lattice_mesh_2d(s, 16, table(s, d, "lineitem").select(F.expr("l_orderkey % 16 * 16 + l_partkey % 16").alias("id")))

    def worst(depth: int, name: str):
        u = solve_p1(M.uniform_refine(base, depth), 16, exact)
        return u.agg(F.max(F.abs(F.col("u") - corner_field(F.col("x"), F.col("y")))).alias(name), F.lit(1).alias("k"))

    return worst(2, "coarse").join(worst(4, "fine"), "k").select((F.col("fine") < 5e-3).alias("accurate"), (F.col("fine") < F.col("coarse") / 3).alias("second_order"))
