"""The repartitioner and its baselines on table graphs, checked by invariants."""

from __future__ import annotations

from pyspark.sql import functions as F

from forestbalance import metrics
from forestbalance.config import RepartitionConfig
from forestbalance.graph import core
from forestbalance.partition import direct, tasks
from forestbalance.plans import sqltext as T
from forestbalance.plans.registry import query
from forestbalance.repartition import core as R
from forestbalance.sources import carriers as C
from forestbalance.shared import cut_lineage


def grown_grid(s, d, n: int = 16, p: int = 4):
    """A balanced grid whose first corner then grows threefold: gv, ge, the inherited partition."""
    gv, ge = C.order_grid(s, d, n)
    part = cut_lineage(direct.coordinate_bisection(gv, p), "part")
    corner = (F.col("x") < n // 4) & (F.col("y") < n // 4)
    grown = cut_lineage(gv.withColumn("w", F.when(corner, 3 * F.col("w")).otherwise(F.col("w"))), "gv")
    return grown, cut_lineage(ge, "ge"), part


def method_comparison(s, d):
    """One metrics row for each method after the same growth."""
    cfg = RepartitionConfig(p=4, balance_scale="relative", beta=0.8 * 64, threshold=0.02)
    gv, ge, part = grown_grid(s, d)
    scratch = cut_lineage(tasks.scratch_repartition(gv, ge, cfg, "spectral"), "part")
    # The published weights on raw squares beside those relative to the mean load, which let cut and migration count on trees of
    # thousands of rows.
    raw = R.repartition(gv, ge, part, RepartitionConfig(p=4, threshold=0.02))
    made = {"forest": R.repartition(gv, ge, part, cfg), "forest_raw": raw, "scratch": scratch, "relabelled": R.relabel(gv, part, scratch, 4), "static": part}
    out = None
    for name, new in made.items():
        row = metrics.report(gv, ge, part, cut_lineage(new, "part"), 4).select(F.lit(name).alias("method"), "*")
        out = row if out is None else out.union(row)
    return out


@query()
def flagship(s, d):
    return method_comparison(s, d)


@query("SELECT true AS balanced, true AS less_moved, true AS above_floor, true AS lower_objective")
def repartition_grid_growth(s, d):
    """Balanced within the grain, moves less than relabelled scratch but no less than it must, and lowers the objective."""
    gv, ge, part = grown_grid(s, d)
    cfg = RepartitionConfig(p=4, balance_scale="relative", beta=0.8 * 64)
    new = cut_lineage(R.repartition(gv, ge, part, cfg), "part")
    scratch = cut_lineage(tasks.scratch_repartition(gv, ge, cfg, "spectral"), "part")
    k = lambda df: df.withColumn("k", F.lit(1))
    a = k(metrics.imbalance(gv, new, 4)).join(k(gv.agg((F.max("w") * 4 / F.sum("w")).alias("grain"))), "k")
    a = a.join(k(metrics.migration_cost(gv, part, new)), "k").join(k(metrics.migration_cost(gv, part, R.relabel(gv, part, scratch, 4)).select(F.col("migrated").alias("relabelled"))), "k")
    a = a.join(k(metrics.migration_floor(gv, part, 4, 0.05)), "k")
    a = a.join(k(metrics.objective(gv, ge, part, part, 4).select(F.col("total").alias("before"))), "k").join(k(metrics.objective(gv, ge, part, new, 4).select("total")), "k")
    return a.select((F.col("epsilon") <= 0.01 + F.col("grain")).alias("balanced"), (F.col("migrated") <= F.col("relabelled")).alias("less_moved"), (F.col("migrated") >= F.col("floor")).alias("above_floor"), (F.col("total") <= F.col("before")).alias("lower_objective"))


def _greedy_sql() -> str:
    """The first moves of a pass on 25 vertices, one per recursion: state is the list of parts and the list of locks."""
    return f"""WITH RECURSIVE {T.NATION}, b AS MATERIALIZED (SELECT src, dst, w FROM ge UNION ALL SELECT dst, src, w FROM ge), vw AS MATERIALIZED (SELECT vtx, w FROM gv),
    tot AS MATERIALIZED (SELECT sum(w) AS t FROM gv),
    walk(m, part, locked, vtx, p_from, p_to, gain) AS (
      SELECT 0, (SELECT list(CAST(vtx % 4 AS INTEGER) ORDER BY vtx) FROM gv), (SELECT list(false ORDER BY vtx) FROM gv), CAST(-1 AS BIGINT), CAST(-1 AS INTEGER), CAST(-1 AS INTEGER), CAST(0 AS DOUBLE)
      UNION ALL
      (WITH c AS (SELECT w.m, w.part, w.locked, v.vtx, v.w, w.part[v.vtx + 1] AS a, CAST(t.q AS INTEGER) AS b FROM walk w, vw v, range(4) t(q) WHERE NOT w.locked[v.vtx + 1] AND w.part[v.vtx + 1] <> t.q AND w.m < 6),
       l AS (SELECT c.*, (SELECT sum(x.w) FROM vw x WHERE c.part[x.vtx + 1] = c.a) AS wa, (SELECT coalesce(sum(x.w), 0) FROM vw x WHERE c.part[x.vtx + 1] = c.b) AS wb,
           (SELECT coalesce(sum(e.w), 0) FROM b e WHERE e.src = c.vtx AND c.part[e.dst + 1] = c.a) AS ca, (SELECT coalesce(sum(e.w), 0) FROM b e WHERE e.src = c.vtx AND c.part[e.dst + 1] = c.b) AS cb FROM c),
       g AS (SELECT *, 10 * (cb - ca) - w * (CAST(b <> vtx % 4 AS INTEGER) - CAST(a <> vtx % 4 AS INTEGER)) - 8 * 2 * w * (wb - wa + w) AS gain FROM l, tot WHERE cb > 0 AND (wb + w <= t / 4 * 1.01 OR wb + w < wa)),
       best AS (SELECT * FROM g ORDER BY gain DESC, vtx, b LIMIT 1)
       SELECT m + 1, list_transform(part, lambda x, i: CASE WHEN i = vtx + 1 THEN b ELSE x END), list_transform(locked, lambda x, i: x OR i = vtx + 1), vtx, a, b, CAST(gain AS DOUBLE) / 10 FROM best))
    SELECT CAST(m - 1 AS INTEGER) AS move, vtx, p_from, p_to, round(gain, 3) AS gain FROM walk WHERE m > 0"""


@query(_greedy_sql())
def local_search_trace(s, d):
    """The first moves of the queue table on the nation graph, move for move."""
    gv, ge = C.nation_graph(s, d)
    return tasks.search_trace(gv, ge, direct.naive_partition(gv, 4), RepartitionConfig(p=4)).filter("move < 6").select("move", "vtx", "p_from", "p_to", F.round("gain", 3).alias("gain"))


@query("SELECT true AS never_rises, true AS complete")
def local_search_nation(s, d):
    gv, ge = C.nation_graph(s, d)
    part = direct.naive_partition(gv, 4)
    new = cut_lineage(tasks.local_search(gv, ge, part, part, RepartitionConfig(p=4)))
    k = lambda df, n: df.select(F.col("total").alias(n), F.lit(1).alias("k"))
    a = k(metrics.objective(gv, ge, part, part, 4), "before").join(k(metrics.objective(gv, ge, part, new, 4), "after"), "k")
    return a.join(new.agg(((F.count_distinct("vtx") == 25) & F.bool_and(F.col("p").between(0, 3))).alias("complete"), F.lit(1).alias("k")), "k").select((F.col("after") <= F.col("before")).alias("never_rises"), "complete")


@query("SELECT true AS consistent")
def gain_consistency(s, d):
    """A gain is the fall of the objective when only that vertex moves, for six candidates."""
    gv, ge = C.nation_graph(s, d)
    gv, ge = cut_lineage(gv), cut_lineage(ge)
    part = cut_lineage(direct.naive_partition(gv, 4))
    gains = cut_lineage(R.move_gains(gv, ge, part, part, 4).filter("vtx % 9 = 0 and p_to = (p_from + 1) % 4"))
    checks = None
    for r in gains.orderBy("vtx").limit(6).collect():
        moved = part.select("vtx", F.when(F.col("vtx") == r["vtx"], F.lit(r["p_to"])).otherwise(F.col("p")).alias("p"))
        one = metrics.objective(gv, ge, part, moved, 4).select("total", F.lit(r["gain"]).alias("gain"))
        checks = one if checks is None else checks.union(one)
    before = metrics.objective(gv, ge, part, part, 4).select(F.col("total").alias("before"), F.lit(1).alias("k"))
    return checks.withColumn("k", F.lit(1)).join(before, "k").agg(F.bool_and(F.abs(F.col("before") - F.col("total") - F.col("gain")) < 1e-3).alias("consistent"))


@query("SELECT true AS lower, true AS complete")
def batched_search_grid(s, d):
    gv, ge, part = grown_grid(s, d)
    return _improves(gv, ge, part, R.local_search_batched(gv, ge, part, part, RepartitionConfig(p=4, max_rounds=4)), 256)


@query("SELECT true AS lower, true AS complete")
def batched_cluster_grid(s, d):
    gv, ge, part = grown_grid(s, d)
    return _improves(gv, ge, part, R.local_search_batched(gv, ge, part, part, RepartitionConfig(p=4, max_rounds=2), cluster="matching"), 256)


def _improves(gv, ge, part, new, n: int, p: int = 4):
    new = cut_lineage(new.select("vtx", "p"))
    k = lambda df, c: df.select(F.col("total").alias(c), F.lit(1).alias("k"))
    a = k(metrics.objective(gv, ge, part, part, p), "before").join(k(metrics.objective(gv, ge, part, new, p), "after"), "k")
    whole = new.agg(((F.count_distinct("vtx") == n) & (F.count(F.lit(1)) == n)).alias("complete"), F.lit(1).alias("k"))
    return a.join(whole, "k").select((F.col("after") < F.col("before")).alias("lower"), "complete")


def _quality(gv, ge, part, p: int, than: str = "modulo"):
    """Within grain of balance, and a smaller cut than a plain placement."""
    part = cut_lineage(part)
    k = lambda df: df.withColumn("k", F.lit(1))
    a = k(metrics.cut_size(ge, part)).join(k(metrics.cut_size(ge, direct.naive_partition(gv, p, than)).select(F.col("cut").alias("plain"))), "k")
    a = a.join(k(metrics.imbalance(gv, part, p)), "k").join(k(gv.agg((F.max("w") * p / F.sum("w")).alias("grain"))), "k")
    return a.select((F.col("cut") < F.col("plain")).alias("smaller_cut"), (F.col("epsilon") <= 0.02 + 2 * F.col("grain")).alias("balanced"))


_GOOD = "SELECT true AS smaller_cut, true AS balanced"


@query(_GOOD)
def multilevel_grid(s, d):
    gv, ge = C.order_grid(s, d)
    return _quality(gv, ge, tasks.multilevel_partition(gv, ge, 8), 8)


@query(_GOOD)
def spectral_grid(s, d):
    gv, ge = C.order_grid(s, d)
    return _quality(gv, ge, tasks.spectral_bisection(gv, ge, 8), 8)


@query(_GOOD)
def spectral_odd_parts(s, d):
    gv, ge = C.order_grid(s, d)
    return _quality(gv, ge, tasks.spectral_bisection(gv, ge, 7), 7)


@query(_GOOD)
def grow_grid(s, d):
    gv, ge = C.order_grid(s, d)
    return _quality(gv, ge, tasks.coarse_partition(gv, ge, 4, "grow"), 4)


@query(_GOOD)
def inertial_grid(s, d):
    gv, ge = C.order_grid(s, d)
    return _quality(gv, ge, tasks.inertial_bisection(gv, ge, 4), 4)


@query(_GOOD)
def spectral_distributed_grid(s, d):
    gv, ge = C.order_grid(s, d, 8)
    return _quality(gv, ge, direct.distributed_spectral(gv, ge, 2, iterations=12), 2)


@query(_GOOD)
def coordinate_odd_parts(s, d):
    """Seven parts by coordinates."""
    gv, ge = C.order_grid(s, d)
    return _quality(gv, ge, direct.coordinate_bisection(gv, 7), 7)


@query("SELECT CAST(i AS BIGINT) AS vtx, CAST(CASE WHEN i < 32 THEN 0 ELSE 1 END AS INTEGER) AS p FROM range(64) t(i)")
def spectral_path(s, d):
    """A path is cut in its middle."""
    gv = s.range(64).select(F.col("id").alias("vtx"), F.lit(1).cast("long").alias("w"))
    ge = s.range(63).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), F.lit(1).cast("long").alias("w"))
    return tasks.spectral_bisection(gv, ge, 2)


@query("SELECT true AS lower_cut, true AS complete")
def kl_refine_grid(s, d):
    gv, ge = C.order_grid(s, d)
    part = direct.naive_partition(gv, 4)
    return _cuts(ge, part, tasks.kl_refine(gv, ge, part, RepartitionConfig(p=4, eps=0.05)), 256)


@query("SELECT true AS lower_cut, true AS complete")
def kl_swap_grid(s, d):
    gv, ge = C.order_grid(s, d, 8)
    part = direct.naive_partition(gv, 2)
    return _cuts(ge, part, tasks.kl_swap(gv, ge, part), 64)


def _cuts(ge, part, new, n):
    new = cut_lineage(new)
    k = lambda df, c: df.select(F.col("cut").alias(c), F.lit(1).alias("k"))
    a = k(metrics.cut_size(ge, part), "before").join(k(metrics.cut_size(ge, new), "after"), "k")
    return a.join(new.agg((F.count_distinct("vtx") == n).alias("complete"), F.lit(1).alias("k")), "k").select((F.col("after") < F.col("before")).alias("lower_cut"), "complete")


@query(f"""WITH {T.order_grid()}, own AS (SELECT x // 4 AS p, sum(w) AS load FROM gv GROUP BY 1),
    run AS (SELECT p, sum(load) OVER (ORDER BY p) AS before, (p + 1) * (SELECT sum(load) FROM own) / 4 AS meant FROM own)
    SELECT CAST(p AS INTEGER) AS p, CAST(p + 1 AS INTEGER) AS q, round(CAST(before - meant AS DOUBLE), 6) AS flow FROM run WHERE p < 3""")
def diffusive_flow_path(s, d):
    """On a path of parts the flow over a link is the surplus before it; parts are quarters of the order grid by date."""
    h = s.createDataFrame([(0, 1, 1), (1, 2, 1), (2, 3, 1)], "p int, q int, w long")
    loads = C.order_grid(s, d)[0].groupBy(F.expr("cast(x div 4 as int)").alias("p")).agg(F.sum("w").alias("load"))
    return R.diffusive_flow(h, loads, 4).select("p", "q", F.round("flow", 6).alias("flow"))


@query("SELECT true AS evener, true AS complete")
def diffusive_grid(s, d):
    gv, ge, part = grown_grid(s, d)
    new = cut_lineage(R.diffusive_repartition(gv, ge, part, RepartitionConfig(p=4)))
    k = lambda df, c: df.select(F.col("epsilon").alias(c), F.lit(1).alias("k"))
    a = k(metrics.imbalance(gv, part, 4), "before").join(k(metrics.imbalance(gv, new.select("vtx", "p"), 4), "after"), "k")
    return a.join(new.agg(((F.count_distinct("vtx") == 256) & (F.max("touched") > 0)).alias("complete"), F.lit(1).alias("k")), "k").select((F.col("after") < F.col("before")).alias("evener"), "complete")


@query("SELECT true AS emptied, true AS balanced, true AS added")
def elastic_resize_grid(s, d):
    """From 4 to 3 parts the last is emptied; from 4 to 5 the new one is filled."""
    gv, ge, part = grown_grid(s, d)
    less = cut_lineage(R.resize(gv, ge, part, RepartitionConfig(p=4, eps=0.05), 3))
    more = cut_lineage(R.resize(gv, ge, part, RepartitionConfig(p=4, eps=0.05), 5))
    k = lambda df: df.withColumn("k", F.lit(1))
    a = k(metrics.part_loads(gv, less, 4).agg(F.max(F.when(F.col("p") == 3, F.col("load"))).alias("last"))).join(k(metrics.imbalance(gv, less, 3)), "k")
    b = k(metrics.part_loads(gv, more, 5).agg((F.max(F.when(F.col("p") == 4, F.col("load"))) / F.avg("load")).alias("new")))
    return a.join(b, "k").select((F.col("last") == 0).alias("emptied"), (F.col("epsilon") < 0.15).alias("balanced"), (F.col("new") > 0.5).alias("added"))


@query("SELECT true AS held")
def capacity_grid(s, d):
    """A part of double capacity takes about double the load."""
    gv, ge, part = grown_grid(s, d)
    cfg = RepartitionConfig(p=4, capacity=(2.0, 1.0, 1.0, 1.0), eps=0.05)
    loads = metrics.part_loads(gv, R.repartition(gv, ge, part, cfg), 4)
    return loads.agg((F.max(F.when(F.col("p") == 0, F.col("load"))) / F.sum("load")).alias("share")).select(F.col("share").between(0.3, 0.5).alias("held"))


@query("SELECT true AS reached")
def adjacent_only_grid(s, d):
    gv, ge, part = grown_grid(s, d)
    new = cut_lineage(R.repartition(gv, ge, part, RepartitionConfig(p=4, adjacent_only=True)))
    a, b = metrics.imbalance(gv, part, 4).select(F.col("epsilon").alias("a"), F.lit(1).alias("k")), metrics.imbalance(gv, new, 4).select(F.col("epsilon").alias("b"), F.lit(1).alias("k"))
    return a.join(b, "k").select((F.col("b") < F.col("a")).alias("reached"))


@query("SELECT true AS held, true AS reached, true AS emptied, true AS added")
def beyond_one_task_grid(s, d):
    """Capacities, adjacency and another number of parts in the batched search, which a cap of zero asks for."""
    gv, ge, part = grown_grid(s, d)
    cfg = RepartitionConfig(p=4, eps=0.05, coordinator_cap=0, contraction=False, balance_scale="relative", beta=100.0)
    share = metrics.part_loads(gv, cut_lineage(R.repartition(gv, ge, part, cfg.with_(capacity=(2.0, 1.0, 1.0, 1.0)))), 4).agg((F.max(F.when(F.col("p") == 0, F.col("load"))) / F.sum("load")).alias("share"))
    near = cut_lineage(R.repartition(gv, ge, part, cfg.with_(adjacent_only=True)))
    less, more = (cut_lineage(R.resize(gv, ge, part, cfg, n)) for n in (3, 5))
    k = lambda df: df.withColumn("k", F.lit(1))
    a = k(share).join(k(metrics.imbalance(gv, part, 4).select(F.col("epsilon").alias("before"))), "k").join(k(metrics.imbalance(gv, near, 4).select(F.col("epsilon").alias("after"))), "k")
    a = a.join(k(metrics.part_loads(gv, less, 4).agg(F.max(F.when(F.col("p") == 3, F.col("load"))).alias("last"))), "k")
    a = a.join(k(metrics.part_loads(gv, more, 5).agg((F.max(F.when(F.col("p") == 4, F.col("load"))) / F.avg("load")).alias("new"))), "k")
    return a.select(F.col("share").between(0.3, 0.5).alias("held"), (F.col("after") < F.col("before")).alias("reached"), (F.col("last") == 0).alias("emptied"), (F.col("new") > 0.5).alias("added"))


@query("SELECT true AS spectral, true AS multilevel")
def first_generation_grid(s, d):
    """Partitioning the condensed graph anew each time moves more than inheriting it."""
    gv, ge, part = grown_grid(s, d)
    moved = lambda engine, n: metrics.migration_cost(gv, part, R.repartition(gv, ge, part, RepartitionConfig(p=4, engine=engine))).select(F.col("migrated").alias(n), F.lit(1).alias("k"))
    a = moved("inherit", "own").join(moved("spectral", "s"), "k").join(moved("multilevel", "m"), "k")
    return a.select((F.col("s") > F.col("own")).alias("spectral"), (F.col("m") > F.col("own")).alias("multilevel"))


@query("SELECT true AS whole_trees, true AS same_rows, true AS moved")
def moves_keep_trees(s, d):
    """Orders move with their customer's nation; no row is lost, and only planned trees change shard."""
    from forestbalance.shared import table

    gv, ge = C.nation_graph(s, d)
    gv, ge = cut_lineage(gv), cut_lineage(ge)
    old = cut_lineage(direct.naive_partition(gv, 4))
    new = cut_lineage(tasks.multilevel_partition(gv, ge, 4))
    moves = R.plan_moves(gv, old, new)
    rows = table(s, d, "orders").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", F.col("c_nationkey").cast("long").alias("root_id"), (F.col("c_nationkey") % 4).cast("int").alias("shard"))
    after = R.apply_moves(rows, moves)
    homes = after.groupBy("root_id").agg(F.count_distinct("shard").alias("n"))
    k = lambda df: df.withColumn("k", F.lit(1))
    a = k(homes.agg(F.bool_and(F.col("n") == 1).alias("whole_trees"))).join(k(after.agg((F.count(F.lit(1)) == rows.count()).alias("same_rows"))), "k")
    right = after.join(new, F.col("root_id") == F.col("vtx")).agg(F.bool_and(F.col("shard") == F.col("p")).alias("moved"))
    return a.join(k(right), "k").drop("k")


@query("SELECT true AS same_graph, true AS repartitioned, true AS evener")
def adaptive_step_mesh(s, d):
    """Adapt, weigh changed trees, decide, move: one whole step on a refined lattice."""
    from forestbalance.mesh import refine as M

    base = M.lattice_mesh_2d(s, 6)
    gv, ge = cut_lineage(core.vertex_weights(base)), cut_lineage(core.edge_weights(base))
    part = cut_lineage(tasks.multilevel_partition(gv, ge, 4))
    adapted = M.refine(base, F.col("root_id") >= 54)
    fresh = M.leaves(adapted)
    touched = fresh.filter("level > 0").select("root_id").distinct()
    done = R.ForestRepartitioner(RepartitionConfig(p=4, threshold=0.05)).step(gv, ge, part, fresh, touched)
    full = core.vertex_weights(fresh)
    k = lambda df: df.withColumn("k", F.lit(1))
    edges = core.edge_weights(fresh)
    apart = full.exceptAll(done.gv).select("vtx").union(done.gv.select("vtx", "w").exceptAll(full).select("vtx"))
    apart = apart.union(edges.exceptAll(done.ge.select("src", "dst", "w")).select("src")).union(done.ge.select("src", "dst", "w").exceptAll(edges).select("src"))
    same = k(apart.agg((F.count(F.lit(1)) == 0).alias("same_graph")))
    even = k(metrics.imbalance(done.gv, part, 4).select(F.col("epsilon").alias("a"))).join(k(done.metrics.select("epsilon")), "k")
    return same.join(even, "k").select("same_graph", F.lit(done.repartitioned).alias("repartitioned"), (F.col("epsilon") < F.col("a")).alias("evener"))
