"""Carrier graphs, weights, measures of fixed partitions, gains, relabelling: everything SQL can state exactly."""

from __future__ import annotations

from pyspark.sql import functions as F

from forestbalance import metrics
from forestbalance.graph import core
from forestbalance.partition.direct import coordinate_bisection, naive_partition, static_partition
from forestbalance.plans import sqltext as T
from forestbalance.plans.registry import query
from forestbalance.repartition import core as R
from forestbalance.sources import carriers as C
from forestbalance.shared import table


def _graph(name: str):
    return {"order_grid": C.order_grid, "event_grid": C.event_grid, "nation": C.nation_graph, "supplier": C.supplier_graph, "part": C.part_graph}[name]


def _weighted_edges(gv, ge):
    """Edges with the weights of their ends."""
    of = lambda end: gv.select(F.col("vtx").alias(end), F.col("w").alias(f"w_{end}"))
    return ge.join(of("src"), "src").join(of("dst"), "dst").select("src", "dst", "w", "w_src", "w_dst")


def _add_carriers(name: str) -> None:
    make, text = _graph(name), T.CARRIERS[name]
    if name == "order_grid":
        # Its edges do not depend on rows, the weights of their ends do.
        query(f"WITH {text} SELECT src, dst, ge.w, a.w AS w_src, b.w AS w_dst FROM ge JOIN gv a ON a.vtx = src JOIN gv b ON b.vtx = dst", f"coarse_graph_{name}")(lambda s, d: _weighted_edges(*make(s, d)))
    else:
        query(f"WITH {text} SELECT src, dst, CAST(w AS BIGINT) AS w FROM ge", f"coarse_graph_{name}")(lambda s, d: make(s, d)[1].select("src", "dst", "w"))
    query(f"WITH {text} SELECT vtx, w FROM gv", f"tree_weights_{name}")(lambda s, d: make(s, d)[0].select("vtx", "w"))
    for rule, p in (("modulo", 4), ("range", 4), ("ntile", 8)):
        parts = T.placed(p, rule)
        query(
            f"WITH {text}, {parts}, old AS (SELECT vtx, CAST((vtx // 3) % {p} AS INTEGER) AS p FROM gv), {T.loads(p)} SELECT {T.CUT} AS cut, {T.MIGRATED} AS migrated, round({T.BALANCE}, 3) AS balance, round({T.EPSILON}, 9) AS epsilon, round({T.CUT} + 0.1 * {T.MIGRATED} + 0.8 * {T.BALANCE}, 3) AS total",
            f"measures_{rule}_{name}",
        )(lambda s, d, rule=rule, p=p: _measures(make(s, d), rule, p))


def _measures(graph, rule: str, p: int):
    gv, ge = graph
    new = naive_partition(gv, p, rule)
    old = gv.select("vtx", F.expr(f"cast((vtx div 3) % {p} as int)").alias("p"))
    m = metrics.objective(gv, ge, old, new, p).withColumn("k", F.lit(1)).join(metrics.imbalance(gv, new, p).withColumn("k", F.lit(1)), "k")
    return m.select("cut", "migrated", F.round("balance", 3).alias("balance"), F.round("epsilon", 9).alias("epsilon"), F.round("total", 3).alias("total"))


for _name in T.CARRIERS:
    _add_carriers(_name)

_GRID, _MOD = T.order_grid(), T.placed(4)


def _grid(s, d, n: int = 16):
    gv, ge = C.order_grid(s, d, n)
    return gv, ge, naive_partition(gv, 4)


@query(f"WITH {T.TREES} SELECT CAST(c_custkey AS BIGINT) AS vtx, CAST(greatest(count(l_orderkey), 1) AS BIGINT) AS w FROM customer LEFT JOIN orders ON o_custkey = c_custkey LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY 1")
def tree_weights_customer(s, d):
    return C.trade_forest(s, d, "customer")


@query(f"WITH {_GRID}, {_MOD} SELECT {T.CUT} AS cut, {T.CUT} AS two_term, {T.CUT} AS plain")
def objective_terms_off(s, d):
    """With equal partitions only the cut is left, whatever alpha; alpha and beta zero always leave the cut."""
    gv, ge, part = _grid(s, d)
    same = metrics.objective(gv, ge, part, part, 4, 0.1, 0.0).select("cut", F.col("total").cast("long").alias("two_term"), F.lit(1).alias("k"))
    plain = metrics.objective(gv, ge, naive_partition(gv, 4, "range"), part, 4, 0.0, 0.0).select(F.col("total").cast("long").alias("plain"), F.lit(1).alias("k"))
    return same.join(plain, "k").drop("k")


@query(f"WITH {_GRID}, {_MOD}, old AS (SELECT vtx, CAST(x // 4 AS INTEGER) AS p FROM gv) SELECT {T.MIGRATED} AS leaves, (SELECT CAST(sum(2 * g.w - 1) AS BIGINT) FROM gv g JOIN old o USING (vtx) JOIN part n USING (vtx) WHERE o.p <> n.p) AS nodes, round({T.MIGRATED} / (SELECT sum(w) FROM gv), 9) AS fraction")
def migrate_units_grid(s, d):
    gv, _, part = _grid(s, d)
    old = gv.select("vtx", F.expr("cast(x div 4 as int)").alias("p"))
    k = lambda df: df.withColumn("k", F.lit(1))
    a = k(metrics.migration_cost(gv, old, part).select(F.col("migrated").alias("leaves")))
    b = k(metrics.migration_cost(gv, old, part, "node").select(F.col("migrated").alias("nodes")))
    c = k(metrics.migration_fraction(gv, old, part).select(F.round("fraction", 9).alias("fraction")))
    return a.join(b, "k").join(c, "k").drop("k")


_SHARED = """corners AS (SELECT vtx, (x + i) * 17 + y + j AS corner FROM gv, range(2) a(i), range(2) b(j))"""


@query(f"WITH {_GRID}, {_MOD}, {_SHARED} SELECT count(*) AS shared FROM (SELECT corner FROM corners JOIN part USING (vtx) GROUP BY corner HAVING count(DISTINCT p) > 1)")
def shared_vertices_grid(s, d):
    gv, _, part = _grid(s, d)
    corner = lambda i, j: ((F.col("x") + i) * 17 + F.col("y") + j).cast("long")
    leaves = gv.select(F.col("vtx").alias("root_id"), F.array(corner(0, 0), corner(0, 1), corner(1, 0), corner(1, 1)).alias("verts"))
    return metrics.shared_vertices(leaves, part)


_QUAD = """quad AS (SELECT vtx, least(CAST(floor(log2(greatest(w / 16, 1.0))) AS BIGINT), 4) AS d FROM gv)"""


@query(f"WITH {_GRID}, {_QUAD} SELECT vtx, CAST(pow(4, d) AS BIGINT) AS w FROM quad")
def quadtree_weights_grid(s, d):
    gv, ge, _ = _grid(s, d)
    return C.quadtree(gv, ge)[0].select("vtx", "w")


@query(f"WITH {_GRID}, {_QUAD} SELECT src, dst, CAST(pow(2, greatest(a.d, b.d)) AS BIGINT) AS w FROM ge JOIN quad a ON a.vtx = src JOIN quad b ON b.vtx = dst")
def quadtree_edges_grid(s, d):
    gv, ge, _ = _grid(s, d)
    return C.quadtree(gv, ge)[1]


_H = """h AS (SELECT least(a.p, b.p) AS p, greatest(a.p, b.p) AS q, CAST(sum(e.w) AS BIGINT) AS w FROM ge e JOIN part a ON a.vtx = e.src JOIN part b ON b.vtx = e.dst WHERE a.p <> b.p GROUP BY 1, 2)"""
_BLOCKS = "part AS (SELECT vtx, CAST((x // 4) * 4 + y // 4 AS INTEGER) AS p FROM gv)"


def _blocks(gv):
    return gv.select("vtx", F.expr("cast((x div 4) * 4 + (y div 4) as int)").alias("p"))


@query(f"WITH {_GRID}, {_BLOCKS}, {_H} SELECT p, q, w FROM h")
def processor_graph_grid(s, d):
    gv, ge, _ = _grid(s, d)
    return core.processor_graph(ge, _blocks(gv))


@query(f"WITH RECURSIVE {_GRID}, {_BLOCKS}, {_H}, b AS (SELECT p, q FROM h UNION SELECT q, p FROM h), walk(p, d) AS (SELECT CAST(0 AS INTEGER), 0 UNION SELECT b.q, walk.d + 1 FROM walk JOIN b ON b.p = walk.p WHERE walk.d < 16) SELECT p, CAST(min(d) AS INTEGER) AS d FROM walk GROUP BY p")
def processor_distance_grid(s, d):
    gv, ge, _ = _grid(s, d)
    return core.processor_distances(core.processor_graph(ge, _blocks(gv)), 0, 16)


@query(f"WITH {_GRID}, {_BLOCKS}, {_H} SELECT p, count(*) AS degree FROM (SELECT p FROM h UNION ALL SELECT q FROM h) GROUP BY 1")
def subdomain_degree_grid(s, d):
    gv, ge, _ = _grid(s, d)
    return core.subdomain_degree(core.processor_graph(ge, _blocks(gv)))


@query(f"WITH RECURSIVE {T.order_grid(8)}, part AS (SELECT vtx, CAST((x * 3 + y) // 5 % 4 AS INTEGER) AS p FROM gv), inn AS (SELECT src, dst FROM ge JOIN part a ON a.vtx = src JOIN part b ON b.vtx = dst WHERE a.p = b.p), b AS (SELECT src, dst FROM inn UNION ALL SELECT dst, src FROM inn), reach(v, r) AS (SELECT vtx, vtx FROM gv UNION SELECT b.dst, reach.r FROM reach JOIN b ON b.src = reach.v) SELECT p, count(DISTINCT root) AS components FROM (SELECT v, min(r) AS root FROM reach GROUP BY v) JOIN part ON vtx = v GROUP BY p")
def part_components_grid(s, d):
    gv, ge, _ = _grid(s, d, 8)
    return core.part_components(gv, ge, gv.select("vtx", F.expr("cast((x * 3 + y) div 5 % 4 as int)").alias("p")))


@query(f"WITH RECURSIVE {_GRID}, {_BLOCKS}, {_H}, b AS (SELECT p, q FROM h UNION SELECT q, p FROM h), walk(p, d) AS (SELECT CAST(0 AS INTEGER), 0 UNION SELECT b.q, walk.d + 1 FROM walk JOIN b ON b.p = walk.p WHERE walk.d < 16), near AS (SELECT p, min(d) AS d FROM walk GROUP BY p) SELECT round(sum(d) * 160.0 / 16, 6) AS estimate, round(CAST(160 * 3 AS DOUBLE), 6) AS exact, round(CAST(2 * 3 * 15 * 160 / 16 AS DOUBLE), 6) AS bound FROM near")
def migration_estimate_grid(s, d):
    gv, ge, _ = _grid(s, d)
    e = metrics.migration_estimate(core.processor_graph(ge, _blocks(gv)), 0, 160.0, 16)
    p, m = F.lit(16), F.lit(160.0)
    return e.select(F.round("estimate", 6).alias("estimate"), F.round(metrics.grid_exact(p, m), 6).alias("exact"), F.round(metrics.grid_bound(p, m), 6).alias("bound"))


@query("SELECT CAST(p AS INTEGER) AS p, round(2 * (sqrt(p) - 1) * (p - 1) * 100.0 / p, 6) AS bound, round(2 * sqrt(p) * 100.0, 6) AS loose, round(100.0 * (sqrt(p) - 1), 6) AS exact FROM (VALUES (4), (9), (16), (64), (144)) t(p)")
def migration_bound_table(s, d):
    rows = s.createDataFrame([(k,) for k in (4, 9, 16, 64, 144)], "p int")
    m = F.lit(100.0)
    return rows.select("p", F.round(metrics.grid_bound(F.col("p"), m), 6).alias("bound"), F.round(metrics.grid_loose(F.col("p"), m), 6).alias("loose"), F.round(metrics.grid_exact(F.col("p"), m), 6).alias("exact"))


@query(f"WITH {T.TREES} SELECT CAST(n_nationkey AS BIGINT) AS vtx, CAST(d AS INTEGER) AS d, round(greatest(coalesce(n, 0), 1) / 8 * 1.01 + 7 * d * d, 6) AS literal, round(greatest(coalesce(n, 0), 1) / 8 * 1.01 + 7 * pow(2, d) / 2, 6) AS general FROM nation LEFT JOIN nat ON n_nationkey = k, range(2, 7) t(d)")
def competitive_load_bounds(s, d):
    """Bounds for the lineitems below each nation, dealt over eight parts."""
    trees = C.trade_forest(s, d).withColumn("d", F.explode(F.array(*map(F.lit, range(2, 7)))))
    literal, general = (metrics.competitive_load_bound(F.col("w"), 8, 0.01, F.col("d"), most) for most in (None, F.pow(F.lit(2.0), "d")))
    return trees.select("vtx", "d", F.round(literal, 6).alias("literal"), F.round(general, 6).alias("general"))


@query(f"WITH {_GRID}, {_MOD}, {T.loads(4)} SELECT round(sum(greatest(0.0, load - t)), 6) AS floor FROM loads, (SELECT avg(load) AS t FROM loads)")
def migration_floor_grid(s, d):
    gv, _, part = _grid(s, d)
    return metrics.migration_floor(gv, part, 4).select(F.round("floor", 6).alias("floor"))


@query(f"WITH {_GRID}, {_MOD}, {T.loads(4)} SELECT round({T.EPSILON}, 9) AS epsilon, {T.EPSILON} > 0.05 AS needed")
def imbalance_trigger_grid(s, d):
    gv, _, part = _grid(s, d)
    return R.needs_repartition(gv, part, 4, 0.05).select(F.round("epsilon", 9).alias("epsilon"), "needed")


def _gains_sql(text: str, part: str, p: int) -> str:
    return f"""WITH {text}, {part}, home AS (SELECT vtx, CAST((vtx // 3) % {p} AS INTEGER) AS p FROM gv), {T.loads(p)},
    b AS (SELECT src, dst, w FROM ge UNION ALL SELECT dst, src, w FROM ge),
    conn AS (SELECT src AS vtx, n.p AS b, CAST(sum(b.w) AS BIGINT) AS conn FROM b JOIN part n ON n.vtx = b.dst GROUP BY 1, 2),
    c AS (SELECT g.vtx, o.p AS a, k.b, g.w, coalesce(s.conn, 0) - k.conn AS d_cut, g.w * (CAST(k.b <> h.p AS BIGINT) - CAST(o.p <> h.p AS BIGINT)) AS d_migrate, 2 * g.w * (lb.load - la.load + g.w) AS d_balance
      FROM conn k JOIN gv g USING (vtx) JOIN part o ON o.vtx = g.vtx JOIN home h ON h.vtx = g.vtx LEFT JOIN conn s ON s.vtx = g.vtx AND s.b = o.p JOIN loads la ON la.p = o.p JOIN loads lb ON lb.p = k.b WHERE k.b <> o.p)
    SELECT vtx, a AS p_from, b AS p_to, CAST(d_cut AS BIGINT) AS d_cut, CAST(d_migrate AS BIGINT) AS d_migrate, CAST(d_balance AS BIGINT) AS d_balance, round(CAST(-(d_cut + 0.1 * d_migrate + 0.8 * d_balance) AS DOUBLE), 3) AS gain FROM c"""


def _gains(gv, ge, part, p):
    home = gv.select("vtx", F.expr(f"cast((vtx div 3) % {p} as int)").alias("p"))
    return R.move_gains(gv, ge, part, home, p).select("vtx", "p_from", "p_to", "d_cut", "d_migrate", "d_balance", F.round("gain", 3).alias("gain"))


@query(_gains_sql(_GRID, _MOD, 4))
def move_gains_grid(s, d):
    return _gains(*_grid(s, d), 4)


@query(_gains_sql(T.NATION, _MOD, 4))
def move_gains_nation(s, d):
    gv, ge = C.nation_graph(s, d)
    return _gains(gv, ge, naive_partition(gv, 4), 4)


@query(f"WITH {_GRID}, {_MOD} SELECT vtx, w FROM gv WHERE vtx IN (SELECT unnest([src, dst]) FROM ge JOIN part a ON a.vtx = src JOIN part b ON b.vtx = dst WHERE a.p <> b.p)")
def boundary_grid(s, d):
    """Boundary vertices with the rows they hold."""
    gv, ge, part = _grid(s, d)
    return core.boundary_vertices(ge, part).join(gv.select("vtx", "w"), "vtx")


def _months(n: int = 16) -> str:
    return f"gv1 AS (SELECT CAST({T.order_cell(n)} AS BIGINT) AS vtx, count(*) AS w FROM orders WHERE o_orderdate < DATE '2001-01-01' GROUP BY 1), gv2 AS (SELECT CAST({T.order_cell(n)} AS BIGINT) AS vtx, count(*) AS w FROM orders WHERE o_orderdate < DATE '2001-02-01' GROUP BY 1)"


def _month_weights(s, d):
    orders = table(s, d, "orders").select("o_orderdate", "o_totalprice")
    until = lambda day: orders.filter(F.col("o_orderdate") < F.expr(f"timestamp_ntz '{day}'")).groupBy(C.order_cell(16).alias("vtx")).agg(F.count(F.lit(1)).alias("w"))
    return until("2001-01-01"), until("2001-02-01")


@query(f"WITH {_months()} SELECT coalesce(a.vtx, b.vtx) AS vtx, a.w AS w_old, b.w AS w_new FROM gv1 a FULL JOIN gv2 b ON a.vtx = b.vtx WHERE a.w IS DISTINCT FROM b.w")
def weights_delta_month(s, d):
    a, b = _month_weights(s, d)
    return a.withColumnRenamed("w", "w_old").join(b.withColumnRenamed("w", "w_new"), "vtx", "full").filter("not w_old <=> w_new")


@query(f"WITH {_months()} SELECT vtx, w FROM gv2")
def weights_merge(s, d):
    """Old weights with the month's deltas merged in are the new weights."""
    a, _ = _month_weights(s, d)
    none = s.createDataFrame([], "src long, dst long, w long")
    return core.merge_weights(a, none, weights_delta_month(s, d), s.createDataFrame([], "src long, dst long, w_old long, w_new long"))[0]


def _rcb_sql(p: int) -> str:
    text, axis, level, k = "l0 AS (SELECT vtx, w, x, y, 0 AS p FROM gv)", 0, p, 0
    while level > 1:
        a, b = ("x", "y") if axis % 2 == 0 else ("y", "x")
        text += f", l{k + 1} AS (SELECT vtx, w, x, y, 2 * p + CASE WHEN 2 * sum(w) OVER (PARTITION BY p ORDER BY {a}, {b}, vtx ROWS UNBOUNDED PRECEDING) - w <= sum(w) OVER (PARTITION BY p) THEN 0 ELSE 1 END AS p FROM l{k})"
        level, axis, k = level // 2, axis + 1, k + 1
    return f"WITH {_GRID}, {text} SELECT vtx, CAST(p AS INTEGER) AS p FROM l{k}"


@query(_rcb_sql(8))
def rcb_grid(s, d):
    return coordinate_bisection(C.order_grid(s, d)[0], 8)


_OVERLAP = f"""WITH {_GRID}, old AS (SELECT vtx, CAST(x // 4 AS INTEGER) AS p FROM gv), part AS (SELECT vtx, CAST((y // 4 + 1) % 4 AS INTEGER) AS p FROM gv WHERE x < 8 UNION ALL SELECT vtx, CAST((x // 4 + 1) % 4 AS INTEGER) FROM gv WHERE x >= 8),
    o AS (SELECT n.p AS p_new, o.p AS p_old, CAST(sum(w) AS BIGINT) AS w FROM gv JOIN old o USING (vtx) JOIN part n USING (vtx) GROUP BY 1, 2)"""


def _two(gv):
    old = gv.select("vtx", F.expr("cast(x div 4 as int)").alias("p"))
    new = gv.select("vtx", F.expr("cast(if(x < 8, (y div 4 + 1) % 4, (x div 4 + 1) % 4) as int)").alias("p"))
    return old, new


@query(f"{_OVERLAP} SELECT p_new, p_old, w FROM o")
def overlap_unpivot(s, d):
    gv, _, _ = _grid(s, d)
    return R.overlap(gv, *_two(gv))


@query(f"{_OVERLAP} SELECT p_new, " + ", ".join(f"CAST(coalesce(sum(w) FILTER (p_old = {k}), 0) AS BIGINT) AS old_{k}" for k in range(4)) + " FROM o GROUP BY 1")
def overlap_matrix(s, d):
    gv, _, _ = _grid(s, d)
    wide = R.overlap(gv, *_two(gv)).groupBy("p_new").pivot("p_old", [0, 1, 2, 3]).sum("w")
    return wide.select("p_new", *(F.coalesce(F.col(str(k)), F.lit(0)).cast("long").alias(f"old_{k}") for k in range(4)))


_BEST = f"""{_OVERLAP}, f AS (SELECT i AS p_new, j AS p_old, coalesce(w, 0) AS w FROM range(4) a(i) CROSS JOIN range(4) b(j) LEFT JOIN o ON p_new = i AND p_old = j),
    s AS (SELECT a.w + b.w + c.w + d.w AS kept FROM f a, f b, f c, f d WHERE a.p_new = 0 AND b.p_new = 1 AND c.p_new = 2 AND d.p_new = 3 AND a.p_old NOT IN (b.p_old, c.p_old, d.p_old) AND b.p_old NOT IN (c.p_old, d.p_old) AND c.p_old <> d.p_old)
    SELECT CAST((SELECT sum(w) FROM gv) - max(kept) AS BIGINT) AS migrated FROM s"""


def _relabelled(s, d, method: str):
    gv, _, _ = _grid(s, d)
    old, new = _two(gv)
    return metrics.migration_cost(gv, old, R.relabel(gv, old, new, 4, method))


@query(_BEST)
def relabel_brute_p4(s, d):
    return _relabelled(s, d, "brute")


@query(_BEST)
def relabel_hungarian(s, d):
    return _relabelled(s, d, "hungarian")


@query("SELECT true AS never_worse")
def relabel_never_worse(s, d):
    gv, _, _ = _grid(s, d)
    old, new = _two(gv)
    k = lambda df, n: df.select(F.col("migrated").alias(n), F.lit(1).alias("k"))
    raw, greedy, best = k(metrics.migration_cost(gv, old, new), "raw"), k(_relabelled(s, d, "greedy"), "greedy"), k(_relabelled(s, d, "hungarian"), "best")
    return raw.join(greedy, "k").join(best, "k").select(((F.col("best") <= F.col("greedy")) & (F.col("greedy") <= F.col("raw"))).alias("never_worse"))


@query(f"WITH {T.order_grid(16, chr(39) + 'a' + chr(39) + ' < ' + chr(39) + 'b' + chr(39) + ' AND o_orderdate < DATE ' + chr(39) + '1998-01-01' + chr(39))}, part AS (SELECT vtx, CAST(vtx % 4 AS INTEGER) AS p FROM range(256) t(vtx)), {T.loads(4)} SELECT round({T.EPSILON}, 9) AS epsilon")
def static_drift(s, d):
    """A fixed partition on the weights of a later day."""
    gv, _ = C.order_grid(s, d, 16, "1998-01-01")
    part0 = naive_partition(C.order_grid(s, d, 16, "1996-01-01")[0], 4)
    return metrics.imbalance(gv, static_partition(part0, gv, 4), 4).select(F.round("epsilon", 9).alias("epsilon"))


@query(f"WITH {_GRID}, {_MOD}, m AS (SELECT CAST(2 * (vtx // 2) AS BIGINT) AS c, w FROM gv) SELECT c AS vtx, CAST(sum(w) AS BIGINT) AS w FROM m GROUP BY 1")
def contract_inherits(s, d):
    """Vertical neighbours merged: a coarse vertex weighs what its members weigh."""
    gv, ge, _ = _grid(s, d)
    pairs = ge.filter("dst = src + 1 and src % 2 = 0").select("src", "dst")
    return core.contract(gv, ge, pairs)[0]


@query(f"""WITH {_GRID}, pr AS (SELECT vtx, 2 * (vtx // 2) AS c FROM gv),
    cv AS (SELECT c, CAST(sum(w) AS BIGINT) AS w FROM gv JOIN pr USING (vtx) GROUP BY 1),
    ce AS (SELECT CAST(least(a.c, b.c) AS BIGINT) AS src, CAST(greatest(a.c, b.c) AS BIGINT) AS dst, CAST(sum(ge.w) AS BIGINT) AS w FROM ge JOIN pr a ON a.vtx = src JOIN pr b ON b.vtx = dst WHERE a.c <> b.c GROUP BY 1, 2)
    SELECT src, dst, ce.w, a.w AS w_src, b.w AS w_dst FROM ce JOIN cv a ON a.c = src JOIN cv b ON b.c = dst""")
def contract_edges(s, d):
    """Coarse edges with the weights of their coarse ends."""
    gv, ge, _ = _grid(s, d)
    pairs = ge.filter("dst = src + 1 and src % 2 = 0").select("src", "dst")
    return _weighted_edges(*core.contract(gv, ge, pairs)[:2])


@query("SELECT true AS disjoint, true AS maximal")
def matching_valid(s, d):
    gv, ge = C.nation_graph(s, d)
    pairs = core.match_edges(gv, ge, max_rounds=25)
    used = pairs.select(F.explode(F.array("src", "dst")).alias("v"))
    free = gv.join(used.distinct(), F.col("vtx") == F.col("v"), "left_anti").select("vtx")
    rest = ge.join(free.select(F.col("vtx").alias("src")), "src", "left_semi").join(free.select(F.col("vtx").alias("dst")), "dst", "left_semi")
    a = used.agg((F.count("v") == F.count_distinct("v")).alias("disjoint"), F.lit(1).alias("k"))
    return a.join(rest.agg((F.count(F.lit(1)) == 0).alias("maximal"), F.lit(1).alias("k")), "k").drop("k")


@query(f"WITH {_GRID} SELECT CAST(sum(w) AS BIGINT) AS total, true AS shrinking FROM gv")
def coarsen_series_grid(s, d):
    """Total weight is the same on the coarsest graph, which has fewer vertices."""
    gv, ge, _ = _grid(s, d)
    levels = core.coarsen_series(gv, ge, 64)
    return levels[-1][0].agg(F.sum("w").cast("long").alias("total"), (F.count(F.lit(1)) < 200).alias("shrinking"))


@query(f"WITH {T.NATION}, part AS (SELECT vtx, CAST(vtx % 4 AS INTEGER) AS p FROM gv) SELECT count(*) FILTER (a.p = b.p) AS local_rows, count(*) FILTER (a.p <> b.p) AS cross_rows FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part a ON a.vtx = s_nationkey JOIN part b ON b.vtx = c_nationkey")
def cross_shard_nation(s, d):
    facts = table(s, d, "lineitem").join(table(s, d, "supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(table(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select(F.col("s_nationkey").cast("long").alias("a"), F.col("c_nationkey").cast("long").alias("b"))
    return metrics.cross_shard_rows(facts, "a", "b", naive_partition(C.trade_forest(s, d), 4))


@query("SELECT CAST(conv_id * 1000 + turn - 1 AS BIGINT) AS src, CAST(conv_id * 1000 + turn AS BIGINT) AS dst, CAST(1 AS BIGINT) AS w FROM conversations WHERE turn > 0")
def carrier_chat_paths(s, d):
    return C.chat_paths(s, d)[1]


@query("SELECT * FROM (SELECT doc_id AS src, lead(doc_id) OVER (PARTITION BY source ORDER BY doc_id) AS dst, CAST(1 AS BIGINT) AS w FROM documents) WHERE dst IS NOT NULL")
def carrier_document_graph(s, d):
    return C.document_graph(s, d)[1]


@query(r"""WITH p AS (SELECT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, html FROM pages), known AS (SELECT host, count(*) AS w, CAST(row_number() OVER (ORDER BY host) - 1 AS BIGINT) AS vtx FROM p GROUP BY host),
    l AS (SELECT host, regexp_extract(h, '^[a-z]+://([^/?#]+)', 1) AS t FROM (SELECT host, unnest(regexp_extract_all(html, 'href="([a-z]+://[^"]*)"', 1)) AS h FROM p))
    SELECT least(a.vtx, b.vtx) AS src, greatest(a.vtx, b.vtx) AS dst, CAST(count(*) AS BIGINT) AS w FROM l JOIN known a ON a.host = l.host JOIN known b ON b.host = l.t WHERE a.vtx <> b.vtx GROUP BY 1, 2""")
def carrier_page_hosts(s, d):
    return C.page_host_graph(s, d)[1]


@query("""WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS v FROM embeddings), n AS (SELECT vec_id, v, sqrt(list_dot_product(v, v)) AS l FROM e),
    s AS (SELECT a.vec_id AS q, b.vec_id AS t, round(list_dot_product(a.v, b.v) / (a.l * b.l), 9) AS sim FROM n a JOIN n b ON a.vec_id <> b.vec_id),
    k AS (SELECT q, t FROM (SELECT *, row_number() OVER (PARTITION BY q ORDER BY sim DESC, t) AS r FROM s) WHERE r <= 8)
    SELECT DISTINCT least(q, t) AS src, greatest(q, t) AS dst, CAST(1 AS BIGINT) AS w FROM k""")
def carrier_vector_knn(s, d):
    return C.vector_knn(s, d)[1]


@query("SELECT count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS lines FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-03-03' AND l_shipdate < TIMESTAMP '1998-06-01'")
def carrier_ship_window(s, d):
    return C.ship_window(s, d, "1998-06-01").agg(F.count(F.lit(1)).alias("n"), F.sum("l_linenumber").alias("lines"))
