"""Condensed graphs as DataFrames: ``gv`` (vtx, w[, x, y]) and ``ge`` (src, dst, w) with src < dst.

Look-ups of a partition carry no broadcast hint: Catalyst and adaptive execution broadcast it when its measured size allows
and join by shuffle otherwise.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from forestbalance.shared import cut_lineage


def canonical(edges: DataFrame) -> DataFrame:
    """Undirected: ends ordered, loops dropped, repeated edges added up."""
    lo, hi = F.least("src", "dst"), F.greatest("src", "dst")
    return edges.filter("src <> dst").groupBy(lo.alias("src"), hi.alias("dst")).agg(F.sum("w").cast("long").alias("w"))


def both_ways(ge: DataFrame) -> DataFrame:
    return ge.select("src", "dst", "w").union(ge.select("dst", "src", "w"))


def with_parts(ge: DataFrame, part: DataFrame) -> DataFrame:
    """Edges with the parts ``ps`` and ``pd`` of their ends."""
    return ge.join(part.select(F.col("vtx").alias("src"), F.col("p").alias("ps")), "src").join(part.select(F.col("vtx").alias("dst"), F.col("p").alias("pd")), "dst").select("src", "dst", "w", "ps", "pd")


def graph_from_query(spark: SparkSession, v_sql: str, e_sql: str) -> tuple[DataFrame, DataFrame]:
    """A graph of two SQL texts (vtx, w) and (src, dst, w). Null keys, repeated vertices and unknown ends are refused."""
    gv, ge = spark.sql(v_sql).select(F.col("vtx").cast("long"), F.col("w").cast("long")), canonical(spark.sql(e_sql).selectExpr("cast(src as long) src", "cast(dst as long) dst", "cast(w as long) w"))
    bad = gv.agg(F.count_if(F.col("vtx").isNull() | F.col("w").isNull() | (F.col("w") < 0)).alias("nulls"), (F.count("vtx") - F.count_distinct("vtx")).alias("twice")).first()
    if bad["nulls"] or bad["twice"]:
        raise ValueError(f"vertices: {bad['nulls']} with null or negative values, {bad['twice']} repeated")
    if not both_ways(ge).join(gv, F.col("src") == F.col("vtx"), "left_anti").isEmpty():
        raise ValueError("an edge has an end that is no vertex")
    return gv, ge


# --- weights of trees and their adjacency ------------------------------------------------------------------------------


def facets(leaves: DataFrame) -> DataFrame:
    """One row per leaf and facet (an edge of a triangle, a face of a tetrahedron): elem_id, root_id, facet."""
    whole = F.array_sort("verts")
    one_out = F.transform(whole, lambda v: F.array_remove(whole, v))
    return leaves.select("elem_id", "root_id", F.explode(one_out).alias("facet"))


def dual_graph(leaves: DataFrame) -> DataFrame:
    """Pairs of leaves that share a facet: groups of two in one shuffle, no self-join. A facet of three leaves is refused."""
    met = facets(leaves).groupBy("facet").agg(F.count(F.lit(1)).alias("k"), F.min(F.struct("elem_id", "root_id")).alias("a"), F.max(F.struct("elem_id", "root_id")).alias("b"))
    checked = F.when(F.col("k") > 2, F.raise_error(F.lit("a facet belongs to more than two leaves"))).otherwise(F.lit(1)).cast("long")
    return met.filter("k > 1").select(F.col("a.elem_id").alias("src"), F.col("b.elem_id").alias("dst"), checked.alias("w"), F.col("a.root_id").alias("rs"), F.col("b.root_id").alias("rd"))


def vertex_weights(leaves: DataFrame) -> DataFrame:
    return leaves.groupBy(F.col("root_id").alias("vtx")).agg(F.count(F.lit(1)).alias("w"))


def edge_weights(leaves: DataFrame) -> DataFrame:
    """Adjacent leaf pairs of each pair of trees."""
    pairs = dual_graph(leaves).filter("rs <> rd")
    return pairs.groupBy(F.least("rs", "rd").alias("src"), F.greatest("rs", "rd").alias("dst")).agg(F.sum("w").cast("long").alias("w"))


def weight_deltas(gv: DataFrame, ge: DataFrame, leaves: DataFrame, touched: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Changed weights only. ``touched`` (root_id): trees refined or coarsened. Leaves of these and of their neighbours are
    read; edges between untouched trees cannot change. A weight that vanished has a null new value.
    """
    roots = touched.select(F.col("root_id").alias("vtx")).distinct()
    near = both_ways(ge).join(roots, F.col("src") == F.col("vtx"), "left_semi").select(F.col("dst").alias("vtx")).union(roots).distinct()
    local = leaves.join(near, F.col("root_id") == F.col("vtx"), "left_semi")
    new_v = vertex_weights(local.join(roots, F.col("root_id") == F.col("vtx"), "left_semi"))
    old_v = gv.join(roots, "vtx", "left_semi").select("vtx", F.col("w").alias("w_old"))
    dv = old_v.join(new_v.withColumnRenamed("w", "w_new"), "vtx", "full").filter("not w_old <=> w_new")

    def incident(e: DataFrame) -> DataFrame:
        src, dst = roots.select(F.col("vtx").alias("src"), F.lit(True).alias("ts")), roots.select(F.col("vtx").alias("dst"), F.lit(True).alias("td"))
        return e.join(src, "src", "left").join(dst, "dst", "left").filter("ts or td").select("src", "dst", "w")

    de = incident(ge).withColumnRenamed("w", "w_old").join(incident(edge_weights(local)).withColumnRenamed("w", "w_new"), ["src", "dst"], "full").filter("not w_old <=> w_new")
    return dv, de


def merge_weights(gv: DataFrame, ge: DataFrame, dv: DataFrame, de: DataFrame) -> tuple[DataFrame, DataFrame]:
    """The graph with deltas applied: a null new weight removes the row."""
    changed = F.col("hit").isNotNull()

    def merged(base: DataFrame, delta: DataFrame, keys: list[str]) -> DataFrame:
        own = base.select(*keys, "w")
        out = own.join(delta.select(*keys, "w_new", F.lit(True).alias("hit")), keys, "full")
        return out.select(*keys, F.when(changed, F.col("w_new")).otherwise(F.col("w")).alias("w")).filter("w is not null")

    return merged(gv, dv, ["vtx"]), merged(ge, de, ["src", "dst"])


# --- graph between parts -----------------------------------------------------------------------------------------------


def processor_graph(ge: DataFrame, part: DataFrame) -> DataFrame:
    """(p, q, w), p < q: parts that own adjacent vertices, with their boundary weight."""
    return with_parts(ge, part).filter("ps <> pd").groupBy(F.least("ps", "pd").alias("p"), F.greatest("ps", "pd").alias("q")).agg(F.sum("w").cast("long").alias("w"))


def processor_distances(h: DataFrame, source: int, p: int) -> DataFrame:
    """(p, d): fewest hops from the source; parts out of reach are missing. At most p rounds over at most p rows."""
    both = cut_lineage(h.select("p", "q").union(h.select("q", "p")).distinct(), "hops")
    seen = cut_lineage(h.sparkSession.createDataFrame([(source, 0)], "p int, d int"), "hops")
    for step in range(1, p):
        ring = seen.filter(F.col("d") == step - 1).join(both, "p").select(F.col("q").alias("p")).distinct().join(seen, "p", "left_anti").withColumn("d", F.lit(step))
        ring = cut_lineage(ring, "hops")
        if ring.isEmpty():
            break
        seen = seen.union(ring)
    return seen


def subdomain_degree(h: DataFrame) -> DataFrame:
    """Adjacent parts of each part that has any."""
    return h.select("p").union(h.select(F.col("q").alias("p"))).groupBy("p").agg(F.count(F.lit(1)).alias("degree"))


def smallest_label(gv: DataFrame, ge: DataFrame) -> DataFrame:
    """(vtx, root): the smallest vertex reachable. Min-label rounds with pointer jumping, until nothing changes."""
    label = cut_lineage(gv.select("vtx", F.col("vtx").alias("root")), "labels")
    both = cut_lineage(both_ways(ge).select("src", "dst"), "links")
    last = None
    while True:
        near = both.join(label.select(F.col("vtx").alias("dst"), "root"), "dst").groupBy(F.col("src").alias("vtx")).agg(F.min("root").alias("m"))
        low = label.join(near, "vtx", "left").select("vtx", F.least("root", F.coalesce("m", "root")).alias("root"))
        jump = low.select(F.col("vtx").alias("root"), F.col("root").alias("top"))
        label = cut_lineage(low.join(jump, "root").select("vtx", F.col("top").alias("root")), "labels")
        now = label.agg(F.sum(F.col("root").cast("decimal(38,0)"))).first()[0]
        if now == last:
            return label
        last = now


def part_components(gv: DataFrame, ge: DataFrame, part: DataFrame) -> DataFrame:
    """(p, components): connected pieces of each part that has vertices."""
    inside = with_parts(ge, part).filter("ps = pd").select("src", "dst", "w")
    return smallest_label(gv, inside).join(part, "vtx").groupBy("p").agg(F.count_distinct("root").alias("components"))


# --- matching and contraction, distributed -----------------------------------------------------------------------------


def match_edges(gv: DataFrame, ge: DataFrame, within: DataFrame | None = None, rule: str = "heavy", most: float | None = None, max_rounds: int = 8) -> DataFrame:
    """Disjoint edges (src, dst): rounds in which vertices that are each other's best free neighbour pair up.

    Best: by weight (heavy first, light first, or a hash), then smallest ends. ``within``: only edges inside a part.
    ``most``: largest merged weight. After ``max_rounds`` the rest stays single.
    """
    e = ge
    if within is not None:
        e = with_parts(e, within).filter("ps = pd").select("src", "dst", "w")
    if most is not None:
        w = lambda end: gv.select(F.col("vtx").alias(end), F.col("w").alias(f"w_{end}"))
        e = e.join(w("src"), "src").join(w("dst"), "dst").filter(F.col("w_src") + F.col("w_dst") <= most).select("src", "dst", "w")
    score = {"heavy": F.col("w"), "light": -F.col("w"), "random": F.pmod(F.xxhash64("src", "dst"), F.lit(1 << 40))}[rule]
    e = cut_lineage(e.select("src", "dst", F.struct(score.alias("s"), (-F.col("src")).alias("a"), (-F.col("dst")).alias("b")).alias("rank")), "match")
    pairs = None
    for _ in range(max_rounds):
        ends = e.select(F.col("src").alias("vtx"), "rank").union(e.select(F.col("dst").alias("vtx"), "rank"))
        best = ends.groupBy("vtx").agg(F.max("rank").alias("best"))
        of = lambda end: best.select(F.col("vtx").alias(end), F.col("best").alias(f"best_{end}"))
        won = cut_lineage(e.join(of("src"), "src").join(of("dst"), "dst").filter("rank = best_src and rank = best_dst").select("src", "dst"), "pairs")
        pairs = won if pairs is None else pairs.union(won)
        if won.isEmpty():
            break
        used = won.select(F.col("src").alias("vtx")).union(won.select("dst"))
        e = cut_lineage(e.join(used, F.col("src") == F.col("vtx"), "left_anti").join(used, F.col("dst") == F.col("vtx"), "left_anti"), "match")
    return pairs


def contract(gv: DataFrame, ge: DataFrame, pairs: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Coarse vertices and edges with inherited weights, and the projection (fine, coarse); a pair is named by its smaller end."""
    proj = gv.select(F.col("vtx").alias("fine")).join(pairs.select(F.col("dst").alias("fine"), F.col("src").alias("to")), "fine", "left").select("fine", F.coalesce("to", "fine").alias("coarse"))
    cv = gv.join(proj, F.col("vtx") == F.col("fine")).groupBy(F.col("coarse").alias("vtx")).agg(F.sum("w").cast("long").alias("w"))
    of = lambda end: proj.select(F.col("fine").alias(end), F.col("coarse").alias(f"c_{end}"))
    ce = canonical(ge.join(of("src"), "src").join(of("dst"), "dst").select(F.col("c_src").alias("src"), F.col("c_dst").alias("dst"), "w"))
    return cv, ce, proj


def coarsen_series(gv: DataFrame, ge: DataFrame, min_vertices: int, max_levels: int = 20, within: DataFrame | None = None, rule: str = "heavy") -> list[tuple[DataFrame, DataFrame, DataFrame | None]]:
    """Shrinking graphs, finest first: (gv, ge, projection from the graph before)."""
    total, n = gv.agg(F.sum("w"), F.count(F.lit(1))).first()
    most = 1.5 * (total or 0) / max(1, min_vertices)
    levels = [(gv, ge, None)]
    while n > min_vertices and len(levels) <= max_levels:
        v, e, _ = levels[-1]
        cv, ce, proj = contract(v, e, match_edges(v, e, within, rule, most))
        cv, ce, proj = cut_lineage(cv, "gv"), cut_lineage(ce, "ge"), cut_lineage(proj, "proj")
        k = cv.count()
        if k > 0.95 * n:
            break
        if within is not None:
            within = proj.join(within, F.col("fine") == F.col("vtx")).groupBy(F.col("coarse").alias("vtx")).agg(F.min("p").alias("p"))
        levels.append((cv, ce, proj))
        n = k
    return levels


def project(part: DataFrame, proj: DataFrame) -> DataFrame:
    """A partition of the coarse graph on the finer one."""
    return proj.join(part, F.col("coarse") == F.col("vtx")).select(F.col("fine").alias("vtx"), "p")


def boundary_vertices(ge: DataFrame, part: DataFrame) -> DataFrame:
    """Vertices with a neighbour in another part."""
    across = with_parts(ge, part).filter("ps <> pd")
    return across.select(F.col("src").alias("vtx")).union(across.select("dst")).distinct()


def connections(ge: DataFrame, part: DataFrame) -> DataFrame:
    """(vtx, b, conn): weight of each vertex's edges into each part that it touches."""
    return both_ways(ge).join(part.select(F.col("vtx").alias("dst"), F.col("p").alias("b")), "dst").groupBy(F.col("src").alias("vtx"), "b").agg(F.sum("w").cast("long").alias("conn"))


def part_column(expr: Column) -> Column:
    return expr.cast("int").alias("p")
