"""The paper's experiments re-expressed on generated meshes and on the given tables, with the shapes they should show."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from forestbalance import metrics
from forestbalance.plans import workloads as W
from forestbalance.plans.registry import query
from forestbalance.sources import carriers as C
from forestbalance.shared import cut_lineage, shared_dir, table


def _k(df: DataFrame) -> DataFrame:
    return df.withColumn("k", F.lit(1))


_MADE: dict[tuple, DataFrame] = {}


def _once(s, name: str, make) -> DataFrame:
    """An experiment's rows, kept in the shared folder for the session: its shape query reads what its own query measured."""
    key = (s.sparkContext.applicationId, name)
    if key not in _MADE:
        _MADE[key] = cut_lineage(make(), name)
    return _MADE[key]


# --- quality: forest partitions against multilevel partitions of the fine mesh ------------------------------------------

TO_128, TO_64, TO_32 = [4, 8, 16, 32, 64, 128], [4, 8, 16, 32, 64], [4, 8, 16, 32]


@query()
def w_corner_quality_mesh(s, d):
    """2D corner problem at published size: 12,482 triangles, eight levels, 4 to 128 parts; through the trees and of the leaves."""
    return _once(s, "corner_2d", lambda: W.mesh_series(W.mesh_sequence(s, "corner_2d", 79, 8), ["forest", "trees", "multilevel"], TO_128, passes=4))


@query()
def w_corner_quality_3d(s, d):
    """3D corner problem at published size: 9,504 tetrahedra, five levels, 4 to 128 parts."""
    return _once(s, "corner_3d", lambda: W.mesh_series(W.mesh_sequence(s, "corner_3d", 12, 5, share=0.49), ["forest", "trees", "multilevel"], TO_128, passes=4))


def _ratios(rows: DataFrame, method: str) -> DataFrame:
    own = rows.filter(F.col("method") == method).select("p", "step", F.col("shared").alias("a"))
    other = rows.filter("method = 'multilevel'").select("p", "step", F.col("shared").alias("b"))
    return own.join(other, ["p", "step"]).select("p", "step", (F.col("a") / F.col("b")).alias("ratio"))


@query("SELECT true AS trees_2d, true AS trees_3d, true AS forest_2d, true AS forest_3d, 54 AS cells_2d, 36 AS cells_3d")
def w_corner_quality_shape(s, d):
    """Shared vertices of partitions through the trees (anew at each level) are within a fifth of those of the leaves, in the
    mean over all levels and p. The forest, which inherits its parts while a third of the load moves out of one corner at each
    level, stays within three fifths more."""
    out = None
    for k, rows in (("2d", w_corner_quality_mesh(s, d)), ("3d", w_corner_quality_3d(s, d))):
        trees = _ratios(rows, "trees").agg(F.avg("ratio").between(0.8, 1.2).alias(f"trees_{k}"), F.count(F.lit(1)).cast("int").alias(f"cells_{k}"))
        one = _k(trees).join(_k(_ratios(rows, "forest").agg(F.avg("ratio").between(0.8, 1.6).alias(f"forest_{k}"))), "k")
        out = one if out is None else out.join(one, "k")
    return out.drop("k")


@query("SELECT true AS ladder_2d, true AS ladder_3d")
def w_corner_ladder(s, d):
    """Eight levels lead from 12,482 triangles to some 135,000, five from 9,504 tetrahedra to some 70,000."""
    top = lambda df, k, lo, hi: df.agg(F.max("total").between(lo, hi).alias(f"ladder_{k}"))
    return _k(top(w_corner_quality_mesh(s, d), "2d", 115_000, 155_000)).join(_k(top(w_corner_quality_3d(s, d), "3d", 60_000, 81_000)), "k").drop("k")


@query("SELECT true AS even_forest, true AS even_leaves")
def w_balance_reach(s, d):
    """Imbalance beside the least that the grain allows: leaf partitions come within 0.01 of it, the forest's within 0.015 for up
    to 16 parts. (With more parts few heavy trees fill one; ``w_balance_table`` shows what is left.)"""
    rows = w_corner_quality_mesh(s, d).unionByName(w_incremental_migration(s, d))
    over = F.col("epsilon") - F.col("least")
    return rows.agg(F.bool_and(F.when((F.col("method") == "forest") & (F.col("p") <= 16), over <= 0.015)).alias("even_forest"), F.bool_and(F.when(F.col("method") == "multilevel", over <= 0.01 + F.col("p") / F.col("total"))).alias("even_leaves"))


@query()
def w_balance_table(s, d):
    """Worst imbalance of each method and p, and the least that the weights allow there."""
    rows = w_corner_quality_mesh(s, d).unionByName(w_incremental_migration(s, d))
    return rows.groupBy("method", "p").agg(F.max("epsilon").alias("epsilon"), F.max("least").alias("least"), F.count_if(F.col("epsilon") <= 0.01 + F.col("least")).alias("within"), F.count(F.lit(1)).alias("partitions"))


def _grid_levels(s, d, n: int = 32, levels: int = 8) -> tuple[DataFrame, DataFrame]:
    """Order cells bisected towards the corner level by level: depth counts the levels whose falling threshold the field passes."""
    from forestbalance.functions.fields import corner_field

    gv, ge = C.order_grid(s, d, n)
    cx, cy = (2 * F.col("x") + 1) / n - 1, (2 * F.col("y") + 1) / n - 1
    size = F.abs(corner_field(cx, cy))
    depth = F.aggregate(F.sequence(F.lit(1), F.col("step")), F.lit(0), lambda a, k: a + (F.col("size") * F.pow(F.lit(2.0), -k) > 1e-3).cast("int"))
    cells = gv.withColumn("size", size).withColumn("step", F.explode(F.sequence(F.lit(0), F.lit(levels)))).withColumn("d", F.when(F.col("step") == 0, 0).otherwise(depth))
    steps = cells.select("step", "vtx", (F.pow(F.lit(2.0), "d") * F.greatest(F.lit(1), F.expr("w div 16"))).cast("long").alias("w"), "d")
    of = lambda end: steps.select("step", F.col("vtx").alias(end), F.col("d").alias(f"d_{end}"))
    e = ge.select("src", "dst").join(of("src"), "src").join(of("dst"), ["dst", "step"]).select("step", "src", "dst", F.pow(F.lit(2.0), F.ceil(F.greatest("d_src", "d_dst") / 2)).cast("long").alias("w"))
    return steps.select("step", "vtx", "w"), e


@query()
def w_corner_quality_grid(s, d):
    """The same levels on 32 x 32 order cells, 4 to 128 parts."""
    steps, e = _grid_levels(s, d)
    return W.follow_series(steps, e, [(m, p) for m in ("forest", "multilevel", "scratch") for p in TO_128])


@query()
def w_corner_quality_box(s, d):
    """Three axes of lineitem (price, part, quantity), 8 x 8 x 8 cells refined towards a corner in five levels, 4 to 128 parts."""
    gv, ge = C.line_box(s, d, 8)
    steps = gv.withColumn("step", F.explode(F.sequence(F.lit(0), F.lit(5)))).withColumn("d", F.greatest(F.lit(0), F.col("step") - F.expr("(21 - x - y - z) div 3")))
    weighed = steps.select("step", "vtx", (F.pow(F.lit(2.0), "d") * F.greatest(F.lit(1), F.expr("w div 64"))).cast("long").alias("w"), "d")
    of = lambda end: weighed.select("step", F.col("vtx").alias(end), F.col("d").alias(f"d_{end}"))
    e = ge.select("src", "dst").join(of("src"), "src").join(of("dst"), ["dst", "step"]).select("step", "src", "dst", F.pow(F.lit(2.0), F.ceil(2 * F.greatest("d_src", "d_dst") / 3)).cast("long").alias("w"))
    return W.follow_series(weighed.select("step", "vtx", "w"), e, [(m, p) for m in ("forest", "multilevel") for p in TO_128])


def _growth(s) -> DataFrame:
    return _once(s, "growth_leaves", lambda: W.mesh_sequence(s, "growth", 50, 5, jitter=3))


@query()
def w_scratch_migration(s, d):
    """Five meshes from 5,000 to 80,000 triangles, each then refined in a small region: what scratch partitions of the leaves
    move, raw and permuted, for 4 to 64 parts."""
    return _once(s, "growth_scratch", lambda: W.mesh_series(_growth(s), ["scratch"], TO_64)).filter("step % 2 = 1")


@query()
def w_incremental_migration(s, d):
    """The same meshes under the migration-aware repartitioner."""
    return _once(s, "growth_forest", lambda: W.mesh_series(_growth(s), ["forest"], TO_64)).filter("step % 2 = 1")


@query("SELECT true AS far_less, true AS permuted_less, true AS near_estimate, true AS cut_alike")
def w_migration_shape(s, d):
    """The forest moves under a third of permuted scratch in sum, that less than scratch; at most two square roots of p times
    the new leaves; and its cuts stay within 1.2 times scratch's."""
    rows = w_scratch_migration(s, d).unionByName(w_incremental_migration(s, d))
    own, other = rows.filter("method = 'forest'"), rows.filter("method = 'scratch'")
    a = _k(own.agg(F.sum("migrated").alias("own"), F.max(F.col("migrated") / F.greatest(F.col("new"), F.lit(1)) / F.sqrt("p")).alias("per_new"), F.sum("cut").alias("cut_own")))
    b = _k(other.agg(F.sum("migrated").alias("raw"), F.sum("permuted").alias("permuted"), F.sum("cut").alias("cut_other")))
    return a.join(b, "k").select((F.col("own") < F.col("permuted") / 3).alias("far_less"), (F.col("permuted") <= F.col("raw")).alias("permuted_less"), (F.col("per_new") <= 2).alias("near_estimate"), (F.col("cut_own") < 1.2 * F.col("cut_other")).alias("cut_alike"))


@query()
def w_moving_peak_mesh(s, d):
    """A peak crosses the square in 100 steps; the mesh is refined before it and coarsened behind it; 4 to 32 parts."""
    return _once(s, "peak", lambda: W.mesh_series(W.mesh_sequence(s, "peak", 40, 100, tolerance=0.004, jitter=3, deepest=7), ["scratch", "relabelled", "forest"], TO_32))


@query("SELECT true AS less_than_relabelled, true AS less_than_scratch, true AS cut_alike, true AS cut_steady, true AS few_peaks")
def w_moving_peak_shape(s, d):
    """For every p the forest moves at most 0.27 of permuted scratch (published: 0.12 to 0.27), that less than scratch; cuts within
    1.2 of scratch's, and no worse in the last quarter than in the first; at most two steps move over a tenth."""
    series = w_moving_peak_mesh(s, d)
    rows = W.summary(series)
    pick = lambda m: rows.filter(F.col("method") == m).select("p", F.col("moved").alias(f"moved_{m}"), F.col("avg_cut").alias(f"cut_{m}"), F.col("peaks").alias(f"peaks_{m}"))
    a = pick("forest").join(pick("relabelled"), "p").join(pick("scratch"), "p")
    told = a.agg(F.bool_and(F.col("moved_forest") <= 0.27 * F.col("moved_relabelled")).alias("less_than_relabelled"), F.bool_and(F.col("moved_relabelled") < F.col("moved_scratch")).alias("less_than_scratch"), F.bool_and(F.col("cut_forest") < 1.2 * F.col("cut_scratch")).alias("cut_alike"), (F.sum("peaks_forest") <= 2).alias("few_peaks"))
    # The trend: cuts relative to scratch's of the same step.
    one = lambda m: series.filter(F.col("method") == m).select("p", "step", F.col("cut").alias(m))
    ratio = one("forest").join(one("scratch"), ["p", "step"]).withColumn("r", F.col("forest") / F.col("scratch"))
    trend = ratio.agg((F.avg(F.when(F.col("step") > 75, F.col("r"))) <= 1.1 * F.avg(F.when(F.col("step") <= 25, F.col("r")))).alias("cut_steady"))
    return _k(told).join(_k(trend), "k").select("less_than_relabelled", "less_than_scratch", "cut_alike", "cut_steady", "few_peaks")


@query()
def w_moving_peak_summary(s, d):
    """Beside the published summary: mean and peak share moved, steps over a tenth, sum moved relative to permuted scratch."""
    rows = W.summary(w_moving_peak_mesh(s, d))
    base = rows.filter("method = 'relabelled'").select("p", F.col("moved").alias("base"))
    return rows.join(base, "p").select("method", "p", "avg_fraction", "peak_fraction", "peaks", "moved", (F.col("moved") / F.col("base")).alias("of_relabelled"), "avg_cut", "worst_epsilon")


def _order_growth(s, d, n: int = 32) -> tuple[DataFrame, DataFrame]:
    """Orders up to the end of each quarter, on cells of date by price."""
    orders = table(s, d, "orders").select("o_orderdate", "o_totalprice")
    quarter = F.floor(F.months_between(F.trunc(F.col("o_orderdate").cast("date"), "quarter"), F.lit(C.FIRST_DAY).cast("date")) / 3).cast("int")
    counts = cut_lineage(orders.groupBy(C.order_cell(n).alias("vtx"), quarter.alias("q")).agg(F.count(F.lit(1)).alias("c")), "quarters")
    span = counts.agg(F.min("q").alias("first"), F.max("q").alias("last"), F.lit(1).alias("k"))
    steps = _k(C.spine(s, n)).join(span, "k").withColumn("q_at", F.explode(F.sequence("first", "last")))
    came = _k(counts).join(span, "k").select("vtx", F.explode(F.sequence("q", "last")).alias("q_at"), "c").groupBy("vtx", "q_at").agg(F.sum("c").alias("c"))
    return steps.join(came, ["vtx", "q_at"], "left").select((F.col("q_at") - F.col("first")).alias("step"), "vtx", F.greatest(F.coalesce("c", F.lit(0)), F.lit(1)).cast("long").alias("w")), C.rook_edges(s, n)


@query()
def w_growth_orders(s, d):
    """Cells of orders that grow quarter by quarter: scratch, relabelled scratch and the forest, 4 to 64 parts."""
    steps, e = _order_growth(s, d)
    return _once(s, f"growth_orders_{d}", lambda: W.follow_series(steps, e, [(m, p) for m in ("scratch", "relabelled", "forest") for p in TO_64], balance_scale="relative", beta=100.0))


@query("SELECT true AS less_than_relabelled, true AS less_than_scratch")
def w_growth_orders_shape(s, d):
    rows = W.summary(w_growth_orders(s, d)).groupBy("method").agg(F.sum("moved").alias("moved"))
    of = lambda m: F.max(F.when(F.col("method") == m, F.col("moved")))
    return rows.agg((of("forest") < of("relabelled")).alias("less_than_relabelled"), (of("relabelled") < of("scratch")).alias("less_than_scratch"))


def _event_steps(s, d, n: int = 8) -> DataFrame:
    """Cells weighted by the day's events and a peak that crosses the cells from the first day of the table to the last."""
    from forestbalance.functions.fields import moving_peak

    ev = table(s, d, "events").select("ts", "user_id", "value")
    day = F.col("ts").cast("date")
    span = ev.agg(F.min(day).alias("first"), F.datediff(F.max(day), F.min(day)).alias("last"), F.lit(1).alias("k"))
    counted = ev.withColumn("vtx", C.event_cell(n, C.event_users(s, d))).withColumn("k", F.lit(1)).join(span, "k").groupBy(F.datediff(day, "first").alias("step"), "vtx").agg(F.count(F.lit(1)).alias("c"))
    cells = _k(C.spine(s, n)).join(span, "k").withColumn("step", F.explode(F.sequence(F.lit(0), F.col("last"))))
    peak = moving_peak((2 * F.col("x") + 1) / n - 1, (2 * F.col("y") + 1) / n - 1, F.col("step") / F.greatest(F.col("last"), F.lit(1)) - 0.5)
    return cells.join(counted, ["step", "vtx"], "left").select("step", "vtx", (F.greatest(F.coalesce("c", F.lit(0)), F.lit(1)) * (1 + F.floor(63 * peak))).cast("long").alias("w"))


@query()
def w_moving_peak_events(s, d):
    """The table's own moving disturbance, 16 x 16 cells, 4 to 32 parts. Balance relative to the mean load: raw squares of loads
    of thousands of rows would leave cut and migration no say."""
    return W.follow_series(_event_steps(s, d, 16), C.rook_edges(s, 16), [(m, p) for m in ("scratch", "relabelled", "forest") for p in TO_32], balance_scale="relative", beta=100.0)


@query()
def w_moving_peak_events_raw(s, d):
    """The same under the published weights, 0.1 and 0.8 on raw squares."""
    return W.follow_series(_event_steps(s, d, 16), C.rook_edges(s, 16), [("forest", p) for p in TO_32])


def _ship_steps(s, d, n: int = 16) -> DataFrame:
    """Lineitems of the 90 days before each month's start, on cells of price by part: new rows come, old ones go.

    From the first window of three months that the table fills to the one that its last month ends: every row counts.
    """
    lines = table(s, d, "lineitem").select("l_shipdate", "l_extendedprice", "l_partkey")
    parts = table(s, d, "part").agg(F.max("p_partkey").alias("top"), F.lit(1).alias("k"))
    at = F.months_between(F.trunc(F.col("l_shipdate").cast("date"), "MM"), F.lit("1995-01-01").cast("date")).cast("int")
    cell = (F.floor(F.col("l_extendedprice") * n / 110000) * n + F.expr(f"l_partkey * {n} div (top + 1)")).cast("long")
    span = lines.agg(F.least(F.min(at) + 3, F.max(at) + 1).alias("first"), (F.max(at) + 1).alias("last"), F.lit(1).alias("k"))
    # A row counts in the three windows after its month.
    seen = _k(lines).join(parts, "k").select(cell.alias("vtx"), F.explode(F.sequence(at + 1, at + 3)).alias("step")).groupBy("step", "vtx").agg(F.count(F.lit(1)).alias("c"))
    cells = _k(C.spine(s, n)).join(span, "k").withColumn("step", F.explode(F.sequence("first", "last")))
    return cells.join(seen, ["step", "vtx"], "left").select(F.col("step") - F.col("first"), "vtx", F.greatest(F.coalesce("c", F.lit(0)), F.lit(1)).cast("long").alias("w")).toDF("step", "vtx", "w")


@query()
def w_sliding_ship_window(s, d):
    return W.follow_series(_ship_steps(s, d), C.rook_edges(s, 16), [(m, p) for m in ("scratch", "relabelled", "forest", "static") for p in TO_32], balance_scale="relative", beta=300.0)


@query("SELECT true AS less_moved")
def w_sliding_ship_shape(s, d):
    rows = W.summary(cut_lineage(w_sliding_ship_window(s, d)))
    a = rows.filter("method = 'forest'").select("p", F.col("moved").alias("a")).join(rows.filter("method = 'relabelled'").select("p", F.col("moved").alias("b")), "p")
    return a.agg(F.bool_and(F.col("a") < F.col("b")).alias("less_moved"))


@query()
def w_static_drift(s, d):
    """A first partition kept: the imbalance of the sliding window beside the repartitioner's."""
    rows = W.follow_series(_ship_steps(s, d), C.rook_edges(s, 16), [("static", 8), ("forest", 8)], balance_scale="relative", beta=300.0)
    return rows.select("method", "step", F.round("epsilon", 6).alias("epsilon"))


@query()
def w_diffusive_series(s, d):
    return W.follow_series(_event_steps(s, d), C.rook_edges(s, 8), [("diffusive", 4), ("forest", 4)], balance_scale="relative", beta=100.0)


def _overloaded(s, d, p: int) -> DataFrame:
    """One part doubles: what must leave it, the estimate over the part graph, what is moved, and hops times weight moved."""
    from forestbalance.config import RepartitionConfig
    from forestbalance.graph import core
    from forestbalance.partition.direct import coordinate_bisection
    from forestbalance.repartition import core as R

    gv, ge = C.order_grid(s, d, 32)
    ge = cut_lineage(ge)
    part = cut_lineage(coordinate_bisection(gv, p))
    grown = cut_lineage(gv.join(part, "vtx").select("vtx", F.when(F.col("p") == 0, 2 * F.col("w")).otherwise(F.col("w")).alias("w"), "x", "y"))
    m = grown.agg(F.sum("w")).first()[0] - gv.agg(F.sum("w")).first()[0]
    new = cut_lineage(R.repartition(grown, ge, part, RepartitionConfig(p=p, balance_scale="relative", beta=100.0, adjacent_only=True)))
    estimate = metrics.migration_estimate(core.processor_graph(ge, part), 0, float(m), p)
    one = _k(metrics.migration_cost(grown, part, new)).join(_k(metrics.migration_floor(grown, part, p)), "k").join(_k(estimate), "k").join(_k(metrics.imbalance(grown, new, p)), "k")
    return one.select(F.lit(p).alias("p"), F.lit(m).cast("long").alias("m"), "floor", "estimate", "migrated", "epsilon")


@query()
def w_overload_series(s, d):
    """One overloaded part, for 4, 8 and 16 parts."""
    out = None
    for p in (4, 8, 16):
        row = _overloaded(s, d, p)
        out = row if out is None else out.union(row)
    return out


@query("SELECT true AS near_floor, true AS near_estimate")
def w_overload_estimate(s, d):
    """What is moved lies between nine tenths of the floor and one and a half times the estimate over the part graph."""
    rows = w_overload_series(s, d)
    return rows.agg(F.bool_and(F.col("migrated") >= 0.9 * F.col("floor") - F.col("epsilon") * F.col("m")).alias("near_floor"), F.bool_and(F.col("migrated") <= 1.5 * F.col("estimate")).alias("near_estimate"))


@query("SELECT CAST(p AS INTEGER) AS p, round(64.0 * (sqrt(p) - 1), 6) AS exact, round(2 * (sqrt(p) - 1) * (p - 1) * 64.0 / p, 6) AS bound, true AS within FROM (VALUES (4), (16), (64)) t(p)")
def w_grid_bound(s, d):
    """The hop estimate on generated square part graphs, beside its closed form and bound."""
    from forestbalance.graph import core

    out = None
    for p in (4, 16, 64):
        r = int(p**0.5)
        h = C.rook_edges(s, r).select(F.col("src").cast("int").alias("p"), F.col("dst").cast("int").alias("q"), "w")
        bound = metrics.grid_bound(F.lit(p), F.lit(64.0))
        own = core.processor_distances(h, 0, p).agg(F.lit(p).alias("p"), F.round(F.sum("d") * 64.0 / p, 6).alias("exact")).select("p", "exact", F.round(bound, 6).alias("bound"), (F.col("exact") <= bound).alias("within"))
        out = own if out is None else out.union(own)
    return out


@query()
def w_parameter_sweep(s, d):
    """Migration, cut and imbalance over a grid of alpha and beta on the days' cells, for 4 and 8 parts; and single changes:
    contraction off, adjacent moves only."""
    grid = [{"alpha": a, "beta": b} for a in (0.0, 0.1, 1.0, 10.0) for b in (0.0, 0.1, 0.8, 8.0)] + [{"contraction": False}, {"adjacent_only": True}]
    return _sweep(_event_steps(s, d), C.rook_edges(s, 8), grid, (4, 8))


@query()
def w_parameter_sweep_mesh(s, d):
    """The same grid on the first three meshes of the growth series, as trees."""
    gv, ge = W.condensed_steps(_growth(s).filter("step < 6"))
    return _sweep(gv, ge, [{"alpha": a, "beta": b} for a in (0.0, 0.1, 1.0) for b in (0.1, 0.8, 8.0)], (8,))


def _sweep(steps: DataFrame, edges: DataFrame, runs: list[dict], parts: tuple[int, ...]) -> DataFrame:
    steps, edges, out = cut_lineage(steps), cut_lineage(edges), None
    for run in runs:
        one = W.summary(W.follow_series(steps, edges, [("forest", p) for p in parts], **run))
        named = {"alpha": 0.1, "beta": 0.8, "contraction": True, "adjacent_only": False} | run
        one = one.select("p", *(F.lit(v).alias(c) for c, v in named.items()), "moved", "avg_cut", "worst_epsilon")
        out = one if out is None else out.union(one)
    return out


@query("SELECT true AS steady")
def w_migration_vs_size(s, d):
    """About the same number of new leaves on meshes from 5,000 to 80,000: what is moved does not grow with the mesh. Per new
    leaf, the largest mesh moves at most one and a half times the mean of all sizes."""
    rows = w_incremental_migration(s, d).filter("new > 0").groupBy("step").agg((F.sum("migrated") / F.sum("new")).alias("ratio"))
    return rows.agg((F.max(F.struct("step", "ratio"))["ratio"] <= 1.5 * F.avg("ratio")).alias("steady"))


@query()
def w_initial_partition(s, d):
    """First partitions of every kind on the order grid."""
    from forestbalance.config import RepartitionConfig
    from forestbalance.partition import tasks

    gv, ge = C.carrier(s, d, "order_grid")
    out = None
    for method in ("multilevel", "spectral", "grow", "coordinate", "inertial"):
        part = cut_lineage(tasks.initial_partition(gv, ge, RepartitionConfig(p=8), method))
        row = _k(metrics.cut_size(ge, part)).join(_k(metrics.imbalance(gv, part, 8)), "k").select(F.lit(method).alias("method"), "cut", "epsilon")
        out = row if out is None else out.union(row)
    return out


def _shuffled(s) -> int:
    """Bytes written to shuffles so far, by the status store."""
    store, gate = s.sparkContext._jsc.sc().statusStore(), s.sparkContext._gateway
    found = store.stageList(None, False, False, gate.new_array(gate.jvm.double, 0), gate.jvm.java.util.ArrayList())
    return sum(found.apply(k).shuffleWriteBytes() for k in range(found.size()))


@query()
def w_phase_timings(s, d):
    """Seconds and shuffled bytes of each phase of a step on trees of orders: adapt (new rows), weigh, decide, move rows."""
    import time

    from forestbalance.config import RepartitionConfig
    from forestbalance.graph import core
    from forestbalance.partition.direct import naive_partition
    from forestbalance.repartition import core as R

    spot = f"{shared_dir(s)}/phases-{uuid.uuid4().hex}"
    rows = table(s, d, "orders").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select(F.col("c_nationkey").cast("long").alias("root_id"), "o_orderkey", "o_orderdate")
    early = rows.filter(F.col("o_orderdate") < F.lit("1998-01-01").cast("timestamp_ntz")).select("root_id", "o_orderkey")
    late = rows.filter((F.col("o_orderdate") >= F.lit("1998-01-01").cast("timestamp_ntz")) & (F.col("root_id") < 9)).select("root_id", "o_orderkey")
    gv, ge = (cut_lineage(x) for x in C.nation_graph(s, d))
    gv = cut_lineage(gv.select("vtx").join(early.groupBy(F.col("root_id").alias("vtx")).agg(F.count(F.lit(1)).alias("w")), "vtx", "left").select("vtx", F.coalesce("w", F.lit(0)).alias("w")))
    part = cut_lineage(naive_partition(gv, 4))
    R.write_shards(early.join(part.select(F.col("vtx").alias("root_id"), F.col("p").alias("shard")), "root_id"), spot)
    marks = [("start", time.perf_counter(), _shuffled(s))]

    def done(name: str) -> None:
        marks.append((name, time.perf_counter(), _shuffled(s)))

    R.append_rows(s, spot, late)
    done("adapt")
    came = late.groupBy(F.col("root_id").alias("vtx")).agg(F.count(F.lit(1)).alias("more"))
    dv = gv.join(came, "vtx").select("vtx", F.col("w").alias("w_old"), (F.col("w") + F.col("more")).alias("w_new"))
    gv2, ge2 = core.merge_weights(gv, ge, dv, ge.limit(0).select("src", "dst", F.col("w").alias("w_old"), F.col("w").alias("w_new")))
    gv2, ge2 = cut_lineage(gv2), cut_lineage(ge2)
    done("weigh")
    new = cut_lineage(R.repartition(gv2, ge2, part, RepartitionConfig(p=4, balance_scale="relative", beta=100.0)))
    done("decide")
    R.migrate_storage(s, spot, cut_lineage(R.plan_moves(gv2, part, new)))
    done("move")
    return s.createDataFrame([(b[0], b[1] - a[1], b[2] - a[2]) for a, b in zip(marks, marks[1:])], "phase string, seconds double, shuffled long")


# --- the whole cycle ----------------------------------------------------------------------------------------------------


def _cycle(s) -> tuple[DataFrame, str]:
    from forestbalance.config import RepartitionConfig
    from forestbalance.functions.fields import moving_peak
    from forestbalance.mesh import refine as M
    from forestbalance.repartition import core as R

    spot = f"{shared_dir(s)}/cycle-{uuid.uuid4().hex}"
    fields = [lambda x, y, t=t: moving_peak(x, y, t) for t in (-0.5, -0.25, 0.0)]
    rows, done = R.run_cycle(cut_lineage(M.lattice_mesh_2d(s, 8)), 8, fields, 0.02, RepartitionConfig(p=4, threshold=0.02), spot, deepest=4)
    stored = R.read_shards(s, spot)
    homes = stored.groupBy("root_id").agg(F.count_distinct("shard").alias("n"), F.min("shard").alias("shard"), F.count(F.lit(1)).alias("w"))
    met = homes.join(done.part, F.col("root_id") == F.col("vtx")).join(done.gv.select(F.col("vtx").alias("v"), F.col("w").alias("w_graph")), F.col("root_id") == F.col("v"))
    return rows, met.agg(F.count(F.lit(1)).alias("roots"), F.bool_and(F.col("n") == 1).alias("whole_trees"), F.bool_and(F.col("shard") == F.col("p")).alias("placed"), F.bool_and(F.col("w") == F.col("w_graph")).alias("same_leaves"))


@query()
def w_cycle_mesh(s, d):
    """Adapt, weigh, decide, move: three positions of the peak on a distributed mesh, with the rows on disk following."""
    return _cycle(s)[0]


@query("SELECT CAST(128 AS BIGINT) AS roots, true AS whole_trees, true AS placed, true AS same_leaves")
def w_cycle_placement(s, d):
    """After the cycle every tree lies whole in the shard of its part, with the leaves that the graph counts."""
    return _cycle(s)[1]


@query("SELECT CAST(c_nationkey AS BIGINT) AS root_id, count(*) AS n, CAST(sum(o_orderkey) AS BIGINT) AS keys, CAST(1 AS BIGINT) AS shards FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def w_cycle_orders(s, d):
    """Orders arrive year by year at their nations' trees; weights, parts and rows on disk follow. At the end every order is
    there once, in one shard for each nation."""
    from forestbalance.config import RepartitionConfig
    from forestbalance.partition.direct import naive_partition
    from forestbalance.repartition import core as R

    spot = f"{shared_dir(s)}/cycle-{uuid.uuid4().hex}"
    rows = table(s, d, "orders").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select(F.col("c_nationkey").cast("long").alias("root_id"), "o_orderkey", F.year("o_orderdate").alias("year"))
    rows = cut_lineage(rows, "orders")
    _, ge = C.nation_graph(s, d)
    ge = cut_lineage(ge)
    years = [r[0] for r in rows.select("year").distinct().orderBy("year").collect()]
    first = rows.filter(F.col("year") == years[0]).select("root_id", "o_orderkey")
    counted = first.groupBy(F.col("root_id").alias("vtx")).agg(F.count(F.lit(1)).alias("w"))
    gv = cut_lineage(table(s, d, "nation").select(F.col("n_nationkey").cast("long").alias("vtx")).join(counted, "vtx", "left").select("vtx", F.coalesce("w", F.lit(0)).cast("long").alias("w")))
    part = cut_lineage(naive_partition(gv, 4))
    R.write_shards(first.join(part.select(F.col("vtx").alias("root_id"), F.col("p").alias("shard")), "root_id"), spot)
    engine = R.ForestRepartitioner(RepartitionConfig(p=4, threshold=0.05, balance_scale="relative", beta=100.0))
    for year in years[1:]:
        done = engine.arrive(gv, ge, part, rows.filter(F.col("year") == year).select("root_id", "o_orderkey"), spot)
        gv, ge, part = done.gv, done.ge, done.part
    return R.read_shards(s, spot).groupBy("root_id").agg(F.count(F.lit(1)).alias("n"), F.sum("o_orderkey").cast("long").alias("keys"), F.count_distinct("shard").alias("shards"))


# --- competitive snapping over depths and parts --------------------------------------------------------------------------


def _snapped(s, dim: int, depth: int, p: int) -> DataFrame:
    """Cut and load ratios of a multilevel partition of the leaves and what snapping to whole roots makes of it."""
    from forestbalance import theory
    from forestbalance.config import RepartitionConfig
    from forestbalance.graph import core
    from forestbalance.mesh import refine as M
    from forestbalance.partition import tasks

    base = M.lattice_mesh_2d(s, 8) if dim == 2 else M.lattice_mesh_3d(s, 3, 3, 3)
    own = cut_lineage(M.leaves(M.uniform_refine(base, depth, dim) if dim == 2 else _refined(base, depth)))
    dual = cut_lineage(core.dual_graph(own).select("src", "dst", "w"))
    gv = own.select(F.col("elem_id").alias("vtx"), F.lit(1).cast("long").alias("w"))
    part = cut_lineage(tasks.initial_partition(gv, dual, RepartitionConfig(p=p)))
    per_root = own.groupBy("root_id").count().agg(F.max("count")).first()[0]
    snapped = cut_lineage(theory.snap_to_roots(own, part.select(F.col("vtx").alias("elem_id"), "p"), max(1, per_root // 2)))
    leaf = own.select(F.col("elem_id").alias("vtx"), "root_id").join(snapped.select(F.col("vtx").alias("root_id"), "p"), "root_id").select("vtx", "p")
    n, eps = own.count(), metrics.imbalance(gv, part, p).first()[0]
    bound = metrics.competitive_load_bound(n, p, eps, depth, per_root)
    load = metrics.part_loads(gv, leaf, p).agg((F.max("load") / F.lit(bound)).alias("load_of_bound"))
    return _k(metrics.competitive_ratio(dual, part, leaf)).join(_k(load), "k").select(F.lit(dim).alias("dim"), F.lit(depth).alias("depth"), F.lit(p).alias("p"), "ratio", "load_of_bound")


def _refined(elements: DataFrame, depth: int) -> DataFrame:
    from forestbalance.mesh import refine as M

    for _ in range(depth):
        elements = M.refine(elements, F.lit(True), 3)
    return elements


@query("SELECT CAST(d AS INTEGER) AS depth, CAST(p AS INTEGER) AS p, true AS cut_bounded, true AS load_bounded FROM (VALUES (1), (2), (3), (4)) a(d), (VALUES (2), (4)) b(p)")
def w_competitive_snap(s, d):
    """At every uniform depth and number of parts the snapped cut stays under nine times the leaf cut, and the loads under the
    general bound."""
    out = None
    for depth in (1, 2, 3, 4):
        for p in (2, 4):
            row = _snapped(s, 2, depth, p).select("depth", "p", (F.col("ratio") <= 9).alias("cut_bounded"), (F.col("load_of_bound") <= 1).alias("load_bounded"))
            out = row if out is None else out.union(row)
    return out


@query()
def w_competitive_snap_3d(s, d):
    """The 3D ratio, which the theory leaves open, measured."""
    out = None
    for depth in (1, 2, 3):
        for p in (2, 4):
            row = _snapped(s, 3, depth, p)
            out = row if out is None else out.union(row)
    return out


@query("SELECT CAST(step AS INTEGER) AS step, lag(n) OVER (ORDER BY step) AS before, n AS after, n - lag(n) OVER (ORDER BY step) AS m FROM (SELECT (year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS step, count(*) AS n FROM orders GROUP BY 1)")
def series_lag(s, d):
    step = F.months_between(F.trunc(F.col("o_orderdate").cast("date"), "MM"), F.lit("1995-01-01").cast("date")).cast("int")
    return metrics.growth(table(s, d, "orders").groupBy(step.alias("step")).agg(F.count(F.lit(1)).alias("leaves")))


@query("""WITH m AS (SELECT o_orderpriority AS method, (year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS step, count(*) FILTER (o_orderkey % 5 = 0) AS migrated, count(*) AS total FROM orders GROUP BY 1, 2)
    SELECT method, round(avg(migrated / total), 9) AS avg_fraction, round(max(migrated / total), 9) AS peak_fraction, count(*) FILTER (migrated / total > 0.25) AS peaks, round(max(migrated / total) / avg(migrated / total), 9) AS peak_to_avg, round(stddev_samp(migrated / total) / avg(migrated / total), 9) AS variation, CAST(sum(migrated) AS BIGINT) AS moved FROM m GROUP BY 1""")
def series_summary_orders(s, d):
    """The summary of a migration series, on counts that SQL can restate."""
    step = F.months_between(F.trunc(F.col("o_orderdate").cast("date"), "MM"), F.lit("1995-01-01").cast("date")).cast("int")
    rows = table(s, d, "orders").groupBy(F.col("o_orderpriority").alias("method"), step.alias("step")).agg(F.count_if(F.col("o_orderkey") % 5 == 0).alias("migrated"), F.count(F.lit(1)).alias("total"))
    r = metrics.series_summary(rows, 0.25)
    return r.select("method", *(F.round(c, 9).alias(c) for c in ("avg_fraction", "peak_fraction")), "peaks", *(F.round(c, 9).alias(c) for c in ("peak_to_avg", "variation")), "moved")

