"""Partitions without a search: what Spark users have today, fixed ones, and recursive coordinate bisection."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from forestbalance.operators.relational import global_order
from forestbalance.shared import cut_lineage


def naive_partition(gv: DataFrame, p: int, method: str = "modulo") -> DataFrame:
    """hash, modulo (of the id), range (equal id ranges) or ntile (equal counts in id order)."""
    if method == "hash":
        return gv.select("vtx", F.pmod(F.xxhash64("vtx"), F.lit(p)).cast("int").alias("p"))
    if method == "modulo":
        return gv.select("vtx", F.pmod("vtx", F.lit(p)).cast("int").alias("p"))
    if method == "range":
        ends = gv.agg(F.min("vtx").alias("lo"), F.max("vtx").alias("hi")).withColumn("k", F.lit(1))
        return gv.withColumn("k", F.lit(1)).join(F.broadcast(ends), "k").select("vtx", F.expr(f"cast((vtx - lo) * {p} div (hi - lo + 1) as int)").alias("p"))
    if method == "ntile":
        # The first n % p parts hold one vertex more than the others.
        ends = gv.agg(F.count(F.lit(1)).alias("n"), F.lit(1).alias("k"))
        ranked = global_order(gv.select("vtx"), "vtx").withColumn("k", F.lit(1)).join(ends, "k")
        few, more = F.expr(f"n div {p}"), F.expr(f"n % {p}")
        early = F.col("rank") < more * (few + 1)
        return ranked.select("vtx", F.when(early, F.expr(f"rank div (n div {p} + 1)")).otherwise(more + F.expr(f"(rank - (n % {p}) * (n div {p} + 1)) div greatest(n div {p}, 1)")).cast("int").alias("p"))
    raise ValueError(f"no placement {method!r}")


def static_partition(part0: DataFrame, gv: DataFrame, p: int) -> DataFrame:
    """The first partition carried forward; vertices it does not know go by their id."""
    return gv.select("vtx").join(part0, "vtx", "left").select("vtx", F.coalesce("p", F.pmod("vtx", F.lit(p)).cast("int")).alias("p"))


#: Rows of a group that one task orders; beyond, their order is narrowed down by histograms first.
ORDERED = 100_000
BINS = 1024


def halve(rows: DataFrame, keys: tuple[str, ...], groups: dict[int, int], ordered: int = ORDERED) -> tuple[DataFrame, dict[int, int]]:
    """Split every group of rows (vtx, w, p, keys) that is meant for several parts, in the order of the keys.

    ``groups``: parts for each value of p. A group of m parts numbered from p on becomes ceil(m / 2) parts from p on and the
    others; a row goes to the first half if the weight up to it, less half its own, is at most the half's share. Where a
    group is large, histograms of its first key that still varies say which bins lie wholly on one side; only the bin that
    holds the cut is looked at again, so no task orders more than ``ordered`` rows.
    """
    spark = rows.sparkSession
    left = {p: -(-m // 2) for p, m in groups.items() if m > 1}
    plan = spark.createDataFrame([(p, left[p], groups[p]) for p in left], "g int, take int, of int")
    live = rows.join(plan, F.col("p") == F.col("g")).select("vtx", "w", "g", "take", "of", *(k for k in keys if k != "vtx"))
    total = live.groupBy("g").agg(F.sum("w").alias("total"))
    pending = cut_lineage(live.join(total, "g").withColumn("before", F.lit(0).cast("long")), "halves")
    # twice (weight up to a row, less half its own) against twice the share, in whole numbers
    goal = 2 * F.col("take") * F.col("total")
    first = None
    names = [f"{k}_{end}" for k in keys for end in ("lo", "hi")]
    while (pending.groupBy("g").count().agg(F.max("count")).first()[0] or 0) > ordered:
        ends = pending.groupBy("g").agg(*(x for k in keys for x in (F.min(F.col(k).cast("double")).alias(f"{k}_lo"), F.max(F.col(k).cast("double")).alias(f"{k}_hi"))))
        place = F.lit(0)
        for k in reversed(keys):
            lo, hi, at = F.col(f"{k}_lo"), F.col(f"{k}_hi"), F.col(k).cast("double")
            place = F.when(hi > lo, F.least(F.floor((at - lo) * BINS / F.nullif(hi - lo, F.lit(0.0))), F.lit(BINS - 1))).otherwise(place)
        binned = pending.join(ends, "g").withColumn("bin", place).drop(*names)
        sums = binned.groupBy("g", "bin").agg(F.sum("w").alias("own"))
        run = F.sum("own").over(Window.partitionBy("g").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0))
        told = cut_lineage(binned.join(sums.withColumn("run", run), ["g", "bin"]).withColumns({"from": F.col("before") + F.col("run") - F.col("own"), "to": F.col("before") + F.col("run")}), "halves")
        inside = told.filter(2 * F.col("to") * F.col("of") <= goal).select("vtx")
        first = inside if first is None else first.union(inside)
        open_ = (2 * F.col("to") * F.col("of") > goal) & (2 * F.col("from") * F.col("of") <= goal)
        pending = cut_lineage(told.filter(open_).withColumn("before", F.col("from")).drop("bin", "own", "run", "from", "to"), "halves")
    run = F.col("before") + F.sum("w").over(Window.partitionBy("g").orderBy(*keys).rowsBetween(Window.unboundedPreceding, 0))
    near = pending.withColumn("run", run).filter((2 * F.col("run") - F.col("w")) * F.col("of") <= goal).select("vtx")
    first = (near if first is None else first.union(near)).withColumn("__first", F.lit(True))
    after = rows.join(plan, F.col("p") == F.col("g"), "left").join(first, "vtx", "left")
    after = after.withColumn("p", F.when(F.col("g").isNotNull() & F.col("__first").isNull(), F.col("p") + F.col("take")).otherwise(F.col("p")).cast("int")).drop("g", "take", "of", "__first")
    parts = {p: m for p, m in groups.items() if m == 1}
    for p, k in left.items():
        parts |= {p: k, p + k: groups[p] - k}
    return cut_lineage(after, "halves"), parts


def coordinate_bisection(gv: DataFrame, p: int, ordered: int = ORDERED) -> DataFrame:
    """Recursive weighted median cuts, x and y in turn, all groups of a level at once; p is any number."""
    out, groups, axis = cut_lineage(gv.select("vtx", "w", "x", "y", F.lit(0).cast("int").alias("p")), "halves"), {0: p}, 0
    while max(groups.values()) > 1:
        out, groups = halve(out, ("x", "y", "vtx") if axis % 2 == 0 else ("y", "x", "vtx"), groups, ordered)
        axis += 1
    return out.select("vtx", "p")


def distributed_spectral(gv: DataFrame, ge: DataFrame, p: int, iterations: int = 40, tolerance: float = 1e-3) -> DataFrame:
    """Recursive spectral bisection by DataFrame iteration, for graphs beyond one task; p is any number.

    All groups of a level iterate together: x <- (c - L) x, less its mean, scaled to length one in each group. Edges between
    groups take no part. Each level costs up to ``iterations`` rounds of a join and two aggregations, which is why it is a
    baseline only.
    """
    part = cut_lineage(gv.select("vtx", F.col("w"), F.lit(0).cast("int").alias("p")), "spectral")
    groups = {0: p}
    while max(groups.values()) > 1:
        of = lambda end: part.select(F.col("vtx").alias(end), F.col("p").alias(f"p_{end}"))
        e = ge.join(of("src"), "src").join(of("dst"), "dst").filter("p_src = p_dst").select("src", "dst", "w")
        both = cut_lineage(e.union(e.select("dst", "src", "w")), "spectral")
        degree = both.groupBy(F.col("src").alias("vtx")).agg(F.sum("w").alias("deg"))
        shift = 2.0 * (degree.agg(F.max("deg")).first()[0] or 1)
        start = F.sin(1.0 + F.pmod(F.xxhash64("vtx"), F.lit(1_000_003)).cast("double"))
        x = cut_lineage(part.join(degree, "vtx", "left").select("vtx", "w", "p", F.coalesce("deg", F.lit(0)).alias("deg"), start.alias("x")), "spectral")
        for _ in range(iterations):
            pull = both.join(x.select(F.col("vtx").alias("dst"), F.col("x").alias("xd")), "dst").groupBy(F.col("src").alias("vtx")).agg(F.sum(F.col("w") * F.col("xd")).alias("s"))
            y = x.join(pull, "vtx", "left").withColumn("y", (shift - F.col("deg")) * F.col("x") + F.coalesce("s", F.lit(0.0)))
            mean = y.groupBy("p").agg(F.avg("y").alias("m"), F.stddev_pop("y").alias("sd"))
            x_new = cut_lineage(y.join(mean, "p").select("vtx", "w", "p", "deg", F.col("x").alias("was"), F.coalesce(F.try_divide(F.col("y") - F.col("m"), F.col("sd")), F.lit(0.0)).alias("x")), "spectral")
            change = x_new.agg(F.max(F.abs(F.col("x") - F.col("was")))).first()[0] or 0.0
            x = x_new.drop("was")
            if change < tolerance:
                break
        part, groups = halve(x.select("vtx", "w", "p", "x"), ("x", "vtx"), groups)
        part = part.select("vtx", "w", "p")
    return part.select("vtx", "p")
