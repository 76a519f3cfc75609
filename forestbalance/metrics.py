"""Cost, quality and accuracy measures. Each is one pass over edges, trees or leaves with a partial aggregation."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from forestbalance.graph import core
from forestbalance.shared import parts_spine


def cut_size(ge: DataFrame, part: DataFrame) -> DataFrame:
    """(cut): weight of the edges between parts."""
    return core.with_parts(ge, part).agg(F.coalesce(F.sum(F.when(F.col("ps") != F.col("pd"), F.col("w"))), F.lit(0)).cast("long").alias("cut"))


def _old_new(gv: DataFrame, old: DataFrame, new: DataFrame) -> DataFrame:
    return gv.join(old.select("vtx", F.col("p").alias("p_old")), "vtx").join(new.select("vtx", F.col("p").alias("p_new")), "vtx")


def migration_cost(gv: DataFrame, old: DataFrame, new: DataFrame, unit: str = "leaf") -> DataFrame:
    """(migrated): weight of the trees whose part changed, in leaves, tree nodes (2w - 1) or bytes (column ``bytes`` of gv)."""
    size = {"leaf": F.col("w"), "node": 2 * F.col("w") - 1, "bytes": F.col("bytes") if unit == "bytes" else None}[unit]
    return _old_new(gv, old, new).agg(F.coalesce(F.sum(F.when(F.col("p_old") != F.col("p_new"), size)), F.lit(0)).cast("long").alias("migrated"))


def migration_fraction(gv: DataFrame, old: DataFrame, new: DataFrame) -> DataFrame:
    moved = F.sum(F.when(F.col("p_old") != F.col("p_new"), F.col("w")).otherwise(0))
    return _old_new(gv, old, new).agg((moved / F.sum("w")).alias("fraction"))


def part_loads(gv: DataFrame, part: DataFrame, p: int) -> DataFrame:
    """(p, load) of every part, empty ones too."""
    own = gv.join(part, "vtx").groupBy("p").agg(F.sum("w").cast("long").alias("load"))
    return parts_spine(gv.sparkSession, p).join(own, "p", "left").select("p", F.coalesce("load", F.lit(0)).cast("long").alias("load"))


def balance_cost(gv: DataFrame, part: DataFrame, p: int) -> DataFrame:
    """(balance): squared deviations of the loads from their mean, summed over all p parts."""
    s = part_loads(gv, part, p).agg(F.sum(F.col("load").cast("decimal(38,0)") * F.col("load")).alias("q"), F.sum("load").cast("decimal(38,0)").alias("t"))
    return s.select((F.col("q").cast("double") - (F.col("t").cast("double") * F.col("t").cast("double")) / p).alias("balance"))


def imbalance(gv: DataFrame, part: DataFrame, p: int) -> DataFrame:
    """(epsilon): largest load over the mean, less one."""
    return part_loads(gv, part, p).agg((F.max("load") * p / F.sum("load") - 1).alias("epsilon"))


def objective(gv: DataFrame, ge: DataFrame, old: DataFrame, new: DataFrame, p: int, alpha: float = 0.1, beta: float = 0.8) -> DataFrame:
    """(cut, migrated, balance, total): the three-term objective; beta 0 leaves two terms, alpha 0 as well the plain cut."""
    one = cut_size(ge, new).withColumn("k", F.lit(1)).join(migration_cost(gv, old, new).withColumn("k", F.lit(1)), "k").join(balance_cost(gv, new, p).withColumn("k", F.lit(1)), "k").drop("k")
    return one.withColumn("total", F.col("cut") + F.lit(alpha) * F.col("migrated") + F.lit(beta) * F.col("balance"))


def vertex_owners(leaves: DataFrame, part: DataFrame) -> DataFrame:
    """(vid, parts, owner): parts whose leaves use a mesh vertex, and the smallest of them, which owns it."""
    used = leaves.select("root_id", F.explode("verts").alias("vid")).distinct().join(part.select(F.col("vtx").alias("root_id"), "p"), "root_id")
    return used.groupBy("vid").agg(F.array_sort(F.collect_set("p")).alias("parts")).withColumn("owner", F.col("parts")[0])


def shared_vertices(leaves: DataFrame, part: DataFrame) -> DataFrame:
    """(shared): mesh vertices that touch leaves of two parts or more."""
    return vertex_owners(leaves, part).agg(F.count_if(F.size("parts") > 1).alias("shared"))


def vertex_moves(leaves: DataFrame, old: DataFrame, new: DataFrame) -> DataFrame:
    """(vid, p): mesh vertices that a part needs anew."""
    pairs = lambda part: leaves.select("root_id", F.explode("verts").alias("vid")).join(part.select(F.col("vtx").alias("root_id"), "p"), "root_id").select("vid", "p").distinct()
    return pairs(new).exceptAll(pairs(old))


def cut_identity(leaves: DataFrame, ge: DataFrame, part: DataFrame) -> DataFrame:
    """(fine_cut, coarse_cut): equal for every partition that keeps trees whole."""
    of = lambda end: part.select(F.col("vtx").alias(end), F.col("p").alias(f"p_{end}"))
    fine = core.dual_graph(leaves).join(of("rs"), "rs").join(of("rd"), "rd").agg(F.count_if(F.col("p_rs") != F.col("p_rd")).alias("fine_cut"))
    return fine.withColumn("k", F.lit(1)).join(cut_size(ge, part).select(F.col("cut").alias("coarse_cut"), F.lit(1).alias("k")), "k").drop("k")


def cut_before_after(ge_prev: DataFrame, part_prev: DataFrame, ge_cur: DataFrame, part_new: DataFrame) -> DataFrame:
    a, b = cut_size(ge_prev, part_prev).select(F.lit(1).alias("k"), F.col("cut").alias("cut_before")), cut_size(ge_cur, part_new).select(F.lit(1).alias("k"), F.col("cut").alias("cut_after"))
    return a.join(b, "k").drop("k")


def growth(counts: DataFrame) -> DataFrame:
    """(step, before, after, m) from (step, leaves): new leaves of each step."""
    prev = F.lag("leaves").over(Window.orderBy("step"))
    return counts.select("step", prev.alias("before"), F.col("leaves").alias("after"), (F.col("leaves") - prev).alias("m"))


def series_summary(metrics: DataFrame, peak: float = 0.10) -> DataFrame:
    """Per method, from (method, step, migrated, total): average and peak share, peaks, smoothness, and all that moved."""
    share = F.col("migrated") / F.col("total")
    return metrics.groupBy("method").agg(
        F.avg(share).alias("avg_fraction"), F.max(share).alias("peak_fraction"), F.count_if(share > peak).alias("peaks"), (F.max(share) / F.nullif(F.avg(share), F.lit(0.0))).alias("peak_to_avg"), (F.stddev(share) / F.nullif(F.avg(share), F.lit(0.0))).alias("variation"), F.sum("migrated").cast("long").alias("moved")
    )


def relative_to(summary: DataFrame, method: str) -> DataFrame:
    """What each method moved, as a share of what one method moved."""
    base = summary.filter(F.col("method") == method).select(F.col("moved").alias("base"), F.lit(1).alias("k"))
    return summary.withColumn("k", F.lit(1)).join(base, "k").select("method", (F.col("moved") / F.nullif("base", F.lit(0))).alias("relative"))


def migration_estimate(h: DataFrame, source: int, m: float, p: int) -> DataFrame:
    """(estimate): m / p leaves to every part along the shortest ways of the processor graph; null if one is out of reach."""
    d = core.processor_distances(h, source, p)
    return d.agg(F.when(F.count(F.lit(1)) == p, F.sum("d") * F.lit(float(m)) / p).alias("estimate"))


def grid_bound(p: Column, m: Column) -> Column:
    """Bound on the estimate for a square grid of parts with the source in a corner."""
    return 2 * (F.sqrt(p) - 1) * (p - 1) * m / p


def grid_loose(p: Column, m: Column) -> Column:
    return 2 * F.sqrt(p) * m


def grid_exact(p: Column, m: Column) -> Column:
    """The estimate itself for that grid."""
    return m * (F.sqrt(p) - 1)


def migration_floor(gv: DataFrame, part: DataFrame, p: int, eps: float = 0.0) -> DataFrame:
    """(floor): load above (1 + eps) of the mean, which has to leave its part whatever the method."""
    loads = part_loads(gv, part, p)
    total = loads.agg(F.sum("load").alias("t")).withColumn("k", F.lit(1))
    return loads.withColumn("k", F.lit(1)).join(total, "k").agg(F.sum(F.greatest(F.lit(0.0), F.col("load") - F.lit(1 + eps) * F.col("t") / p)).alias("floor"))


def competitive_ratio(leaf_ge: DataFrame, leaf_part: DataFrame, snapped: DataFrame) -> DataFrame:
    """(ratio): cut of a partition that keeps coarse elements whole over that of the leaf partition it came from."""
    a, b = cut_size(leaf_ge, snapped).select(F.lit(1).alias("k"), F.col("cut").alias("a")), cut_size(leaf_ge, leaf_part).select(F.lit(1).alias("k"), F.col("cut").alias("b"))
    return a.join(b, "k").select((F.col("a") / F.nullif("b", F.lit(0))).alias("ratio"))


def competitive_load_bound(n_leaves: int, p: int, eps: float, depth: int, leaves_per_root: int | None = None) -> float:
    """Load bound of the snapped partition; with ``leaves_per_root`` the general additive term for that many leaves."""
    extra = (p - 1) * depth**2 if leaves_per_root is None else (p - 1) * leaves_per_root / 2
    return n_leaves / p * (1 + eps) + extra


def linf_error(leaves: DataFrame, indicator: Column) -> DataFrame:
    return leaves.agg(F.max(indicator).alias("linf"))


def cross_shard_rows(facts: DataFrame, key_a: str, key_b: str, part: DataFrame) -> DataFrame:
    """(local_rows, cross_rows): fact rows whose two keys lie in one shard, and in two: what a co-located join would ship."""
    of = lambda key, name: part.select(F.col("vtx").alias(key), F.col("p").alias(name))
    hit = facts.select(key_a, key_b).join(of(key_a, "pa"), key_a).join(of(key_b, "pb"), key_b)
    return hit.agg(F.count_if(F.col("pa") == F.col("pb")).alias("local_rows"), F.count_if(F.col("pa") != F.col("pb")).alias("cross_rows"))


def report(gv: DataFrame, ge: DataFrame, old: DataFrame, new: DataFrame, p: int, alpha: float = 0.1, beta: float = 0.8) -> DataFrame:
    """One row with all measures of a repartitioning."""
    one = lambda df: df.withColumn("k", F.lit(1))
    return one(objective(gv, ge, old, new, p, alpha, beta)).join(one(imbalance(gv, new, p)), "k").join(one(migration_fraction(gv, old, new)), "k").join(one(migration_floor(gv, old, p)), "k").drop("k")


def root_p(p: int) -> float:
    return math.sqrt(p)
