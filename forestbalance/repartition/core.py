"""Repartitioning: gains, batched search, relabelling, diffusion, tree moves and the adaptive step."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from forestbalance import metrics
from forestbalance.config import RepartitionConfig
from forestbalance.graph import core
from forestbalance.partition import kernel as K
from forestbalance.partition import tasks
from forestbalance.repartition.storage import append_rows, migrate_storage, read_shards, replace_roots, write_shards
from forestbalance.shared import cut_lineage

# --- gains -------------------------------------------------------------------------------------------------------------


def move_gains(gv: DataFrame, ge: DataFrame, part: DataFrame, home: DataFrame, p: int, alpha: float = 0.1, beta: float = 0.8) -> DataFrame:
    """(vtx, p_from, p_to, w, d_cut, d_migrate, d_balance, gain) of every boundary vertex and part that it touches.

    gain = -(d_cut + alpha d_migrate + beta d_balance), exactly the fall of the objective if only that vertex moves.
    """
    conn = core.connections(ge, part)
    return _gains(conn, conn, _placed(gv, part, home), metrics.part_loads(gv, part, p), alpha, beta)


def _placed(gv: DataFrame, part: DataFrame, home: DataFrame) -> DataFrame:
    """(vtx, w, a, h): weight, part and home."""
    return gv.select("vtx", "w").join(part.select("vtx", F.col("p").alias("a")), "vtx").join(home.select("vtx", F.col("p").alias("h")), "vtx")


def _gains(wanted: DataFrame, conn: DataFrame, own: DataFrame, loads: DataFrame, alpha: float, beta: float) -> DataFrame:
    """Gains of the moves ``wanted`` (vtx, b, conn); ``loads`` (p, load), or loads less what is meant for each part."""
    stay = conn.select("vtx", F.col("b").alias("a"), F.col("conn").alias("conn_a"))
    cand = wanted.join(own, "vtx").filter("b <> a").join(stay, ["vtx", "a"], "left")
    of = lambda key: loads.select(F.col("p").alias(key), F.col("load").alias(f"load_{key}"))
    cand = cand.join(of("a"), "a").join(of("b"), "b")
    d_cut = F.coalesce("conn_a", F.lit(0)) - F.col("conn")
    d_mig = F.col("w") * ((F.col("b") != F.col("h")).cast("long") - (F.col("a") != F.col("h")).cast("long"))
    d_bal = 2 * F.col("w") * (F.col("load_b") - F.col("load_a") + F.col("w"))
    out = cand.select("vtx", F.col("a").alias("p_from"), F.col("b").alias("p_to"), "w", d_cut.alias("d_cut"), d_mig.alias("d_migrate"), d_bal.alias("d_balance"))
    return out.withColumn("gain", -(F.col("d_cut") + F.lit(alpha) * F.col("d_migrate") + F.lit(beta) * F.col("d_balance")))


# --- batched search ----------------------------------------------------------------------------------------------------


class _Scale:
    """What both modes of the search share: the load meant for each part, its room, and the weight of the balance term."""

    def __init__(self, total: int, cfg: RepartitionConfig):
        self.target = [s * total for s in cfg.shares()]
        self.room = [t * (1 + cfg.eps) + 1e-9 for t in self.target]
        mean = total / cfg.p
        self.beta = cfg.beta / mean**2 if cfg.balance_scale == "relative" and mean else cfg.beta

    def worth(self, loads: list[int], cut: int, migrated: int, alpha: float) -> tuple[float, float]:
        """Largest excess over a part's room (a part meant to be empty: its load), then the objective."""
        excess = max(max(0.0, x - r) if t > 0 else float(x) for x, r, t in zip(loads, self.room, self.target))
        return excess, cut + alpha * migrated + self.beta * sum((x - t) ** 2 for x, t in zip(loads, self.target))


def _sums_to(rows: DataFrame, key: str) -> DataFrame:
    """(key, bucket, sum of the weights of all moves in this and better buckets): a window over sums, never over moves."""
    sums = rows.groupBy(key, "bucket").agg(F.sum("w").alias("w"))
    run = Window.partitionBy(key).orderBy(F.desc("bucket")).rowsBetween(Window.unboundedPreceding, 0)
    return sums.select(key, "bucket", F.sum("w").over(run).alias(f"sum_{key}"))


def local_search_batched(gv: DataFrame, ge: DataFrame, part: DataFrame, home: DataFrame, cfg: RepartitionConfig, cluster: str | None = None) -> DataFrame:
    """Rounds of moves that do not disturb each other, for graphs beyond one task; objective, capacities, balance scale and
    legality are those of the search in one task.

    A round keeps each vertex's best move, drops those with a better moving neighbour, and admits the rest by classes of gain,
    best first, as long as the target stays under its headroom and the source above what it gives; where no class fits, the
    best move of a pair of parts. Moves go to parts that a vertex touches and, without ``adjacent_only``, home or into an
    empty part. A round that betters neither the excess nor, at equal excess, the objective is undone and the headroom halved.
    ``cluster='matching'`` moves contracted pairs first, then single vertices. The driver sees sums for each part only.
    """
    if cluster == "matching":
        cv, ce, proj = core.contract(gv, ge, core.match_edges(gv, ge, within=part))
        down = lambda own: proj.join(own, F.col("fine") == F.col("vtx")).groupBy(F.col("coarse").alias("vtx")).agg(F.min("p").alias("p"))
        # A pair whose members have different homes counts as at home where its smaller member is.
        part = core.project(local_search_batched(cut_lineage(cv), cut_lineage(ce), down(part), down(home), cfg), proj)
    spark = gv.sparkSession
    now = cut_lineage(part.select("vtx", "p"), "batch")
    scale = _Scale(gv.agg(F.sum("w")).first()[0] or 0, cfg)

    def judged(some: DataFrame) -> tuple[tuple[float, float], list[int]]:
        loads = [r["load"] for r in metrics.part_loads(gv, some, cfg.p).orderBy("p").collect()]
        return scale.worth(loads, metrics.cut_size(ge, some).first()[0], metrics.migration_cost(gv, home, some).first()[0], cfg.alpha), loads

    value, loads = judged(now)
    share = 1.0
    for _ in range(cfg.max_rounds):
        conn, own = core.connections(ge, now), _placed(gv, now, home)
        wanted = conn
        if not cfg.adjacent_only:
            wanted = wanted.union(own.filter("a <> h").select("vtx", F.col("h").alias("b"), F.lit(0).cast("long").alias("conn")).join(conn.select("vtx", "b"), ["vtx", "b"], "left_anti"))
            empty = [k for k in range(cfg.p) if not loads[k] and scale.target[k] > 0]
            full = sorted((k for k in range(cfg.p) if loads[k]), key=lambda k: (scale.target[k] - loads[k], k))
            if empty and full:
                # Each empty part is offered one vertex, of the fullest parts in turn; it grows over its neighbours then.
                pairs = spark.createDataFrame([(full[i % len(full)], k) for i, k in enumerate(empty)], "a int, b int")
                seeds = own.groupBy("a").agg(F.min("vtx").alias("vtx"))
                wanted = wanted.union(seeds.join(pairs, "a").select("vtx", "b", F.lit(0).cast("long").alias("conn")))
        rest = spark.createDataFrame([(k, float(x - t), float(share * max(0.0, r - x)), float(share * max(0.0, x - t * (1 - cfg.eps))), t > 0, x > r, x < t, float(x), float(r)) for k, (x, t, r) in enumerate(zip(loads, scale.target, scale.room))], "p int, load double, head double, over double, open boolean, press boolean, slack boolean, held double, room double")
        gains = _gains(wanted, conn, own, rest.select("p", "load"), cfg.alpha, scale.beta).join(rest.filter("open").select(F.col("p").alias("p_to"), "slack", F.col("held").alias("into"), "room"), "p_to").join(rest.select(F.col("p").alias("p_from"), "press", F.col("held").alias("out_of")), "p_from")
        # Out of a part over its room a vertex may go at a loss, as in the search in one task: excess counts first.
        gains = gains.filter("gain > 0 or (press and slack)")
        # And into a part beyond its room none may go that leaves it as full as the part it came from: undone, it would bar others.
        gains = gains.filter("into + w <= room or into + w < out_of")
        best = cut_lineage(gains.groupBy("vtx").agg(F.max(F.struct("gain", (-F.col("p_to")).alias("to"), "p_from", "w")).alias("m")).select("vtx", "m.gain", (-F.col("m.to")).cast("int").alias("p_to"), "m.p_from", "m.w"), "batch")
        end = lambda k: best.select(F.col("vtx").alias(k), F.struct("gain", (-F.col("vtx")).alias("v")).alias(f"r_{k}"))
        rivals = core.both_ways(ge).join(end("src"), "src").join(end("dst"), "dst").filter("r_dst > r_src").select(F.col("src").alias("vtx")).distinct()
        free = best.join(rivals, "vtx", "left_anti").withColumn("bucket", F.floor(16 * F.signum("gain") * F.log1p(F.abs("gain"))))
        free = cut_lineage(free, "free")
        first = F.struct("gain", (-F.col("vtx")).alias("v"))
        tops = [free.groupBy(k).agg(F.max(first).alias(f"top_{k}")) for k in ("p_to", "p_from")]
        ranked = free.join(_sums_to(free, "p_to"), ["p_to", "bucket"]).join(_sums_to(free, "p_from"), ["p_from", "bucket"]).join(tops[0], "p_to").join(tops[1], "p_from")
        ranked = ranked.join(rest.select(F.col("p").alias("p_to"), "head"), "p_to").join(rest.select(F.col("p").alias("p_from"), "over"), "p_from")
        alone = (first == F.col("top_p_to")) & (first == F.col("top_p_from"))
        moves = cut_lineage(ranked.filter(((F.col("sum_p_to") <= F.col("head")) & (F.col("sum_p_from") <= F.col("over"))) | alone).select("vtx", "p_to"), "moves")
        if moves.isEmpty():
            break
        new = cut_lineage(now.join(moves, "vtx", "left").select("vtx", F.coalesce("p_to", "p").alias("p")), "batch")
        better, then = judged(new)
        if (better[0], better[1] + 1e-9) < value:
            now, value, loads = new, better, then
        else:
            share /= 2
            if share < 0.05:
                break
    return now


# --- the repartitioner -------------------------------------------------------------------------------------------------


def repartition(gv: DataFrame, ge: DataFrame, part: DataFrame, cfg: RepartitionConfig) -> DataFrame:
    """(vtx, p): the new partition. Engines: ``inherit`` (migration-aware), or ``spectral`` and ``multilevel`` from scratch.

    Graphs within ``cfg.coordinator_cap`` are searched in one executor task, larger ones contracted and searched in batches.
    """
    if cfg.engine in ("spectral", "multilevel"):
        return tasks.scratch_repartition(gv, ge, cfg, cfg.engine)
    if tasks.fits(gv, ge, cfg.coordinator_cap):
        return tasks.repartition_in_task(gv, ge, part, cfg)
    levels = core.coarsen_series(gv, ge, cfg.coarsest(), cfg.max_levels, within=part, rule=cfg.matching) if cfg.contraction else [(gv, ge, None)]
    homes = [part]
    for _, _, proj in levels[1:]:
        homes.append(cut_lineage(proj.join(homes[-1], F.col("fine") == F.col("vtx")).groupBy(F.col("coarse").alias("vtx")).agg(F.min("p").alias("p")), "homes"))
    now = homes[-1]
    for k in range(len(levels) - 1, -1, -1):
        if k < len(levels) - 1:
            now = core.project(now, levels[k + 1][2])
        now = local_search_batched(levels[k][0], levels[k][1], now, homes[k], cfg)
    return now


def resize(gv: DataFrame, ge: DataFrame, part: DataFrame, cfg: RepartitionConfig, p_new: int) -> DataFrame:
    """Another number of parts: new parts fill from their neighbours' boundaries, parts from p_new on are emptied. In one task
    within ``cfg.coordinator_cap``, in batches beyond."""
    p = max(cfg.p, p_new)
    shares = tuple(1.0 if k < p_new else 0.0 for k in range(p))
    return repartition(gv, ge, part, cfg.with_(p=p, capacity=shares, contraction=False, engine="inherit"))


def needs_repartition(gv: DataFrame, part: DataFrame, p: int, threshold: float) -> DataFrame:
    """(epsilon, needed): whether the load deviates more than the user allows."""
    return metrics.imbalance(gv, part, p).withColumn("needed", F.col("epsilon") > threshold)


# --- relabelling and diffusion -----------------------------------------------------------------------------------------


def overlap(gv: DataFrame, old: DataFrame, new: DataFrame) -> DataFrame:
    """(p_new, p_old, w): weight that a new part shares with an old one; at most p squared rows."""
    both = gv.join(old.select("vtx", F.col("p").alias("p_old")), "vtx").join(new.select("vtx", F.col("p").alias("p_new")), "vtx")
    return both.groupBy("p_new", "p_old").agg(F.sum("w").cast("long").alias("w"))


def relabelling(table: DataFrame, p: int, method: str = "hungarian") -> DataFrame:
    """(p_new, label): the permutation that keeps most weight where it is, solved in one task on p x p numbers."""

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        gain = np.zeros((p, p), np.int64)
        gain[pdf["p_new"], pdf["p_old"]] = pdf["w"]
        return pd.DataFrame({"p_new": np.arange(p, dtype=np.int32), "label": K.relabel(gain, method).astype(np.int32)})

    return table.withColumn("one", F.lit(0)).groupBy("one").applyInPandas(solve, "p_new int, label int")


def relabel(gv: DataFrame, old: DataFrame, new: DataFrame, p: int, method: str = "hungarian") -> DataFrame:
    """The new partition under the labels that move least."""
    names = relabelling(overlap(gv, old, new), p, method)
    return new.join(names, F.col("p") == F.col("p_new")).select("vtx", F.col("label").alias("p"))


def diffusive_flow(h: DataFrame, loads: DataFrame, p: int) -> DataFrame:
    """(p, q, flow) on the pairs of the processor graph: least-squares exchange that evens the loads; from p to q if positive."""
    rows = h.select(F.col("p").cast("int"), F.col("q").cast("int"), F.lit(None).cast("long").alias("load")).union(loads.select("p", F.lit(None).cast("int").alias("q"), "load"))

    def solve(pdf: pd.DataFrame) -> pd.DataFrame:
        pairs = pdf[pdf["q"].notna()][["p", "q"]].astype(int).sort_values(["p", "q"]).to_numpy()
        load = pdf[pdf["q"].isna()].sort_values("p")["load"].to_numpy(float)
        return pd.DataFrame({"p": pairs[:, 0].astype(np.int32), "q": pairs[:, 1].astype(np.int32), "flow": K.diffusive_flow(p, pairs, load)})

    return rows.withColumn("one", F.lit(0)).groupBy("one").applyInPandas(solve, "p int, q int, flow double")


def diffusive_repartition(gv: DataFrame, ge: DataFrame, part: DataFrame, cfg: RepartitionConfig, rounds: int = 20) -> DataFrame:
    """(vtx, p, touched): the diffusion baseline, with how often each vertex was moved on the way."""

    def act(ids, g, own, _):
        new, touched = K.diffusive(g, own["old"], cfg.p, rounds, cfg.eps)
        return pd.DataFrame({"vtx": ids, "p": new.astype(np.int32), "touched": touched})

    return tasks.in_one_task(gv, ge, act, "vtx long, p int, touched long", cfg.coordinator_cap, old=part)


# --- moving trees ------------------------------------------------------------------------------------------------------


def plan_moves(gv: DataFrame, old: DataFrame, new: DataFrame) -> DataFrame:
    """(root_id, p_from, p_to, w) of the trees whose part changed."""
    both = old.select("vtx", F.col("p").alias("p_from")).join(new.select("vtx", F.col("p").alias("p_to")), "vtx").filter("p_from <> p_to")
    return both.join(gv.select("vtx", "w"), "vtx").select(F.col("vtx").alias("root_id"), "p_from", "p_to", "w")


def apply_moves(rows: DataFrame, moves: DataFrame, shard: str = "shard", root: str = "root_id") -> DataFrame:
    """Rows with their shard after the moves: a root takes all its descendants along. Other rows keep theirs."""
    names = moves.select(F.col("root_id").alias("__root"), F.col("p_to").alias("__to"))
    return rows.join(names, F.col(root) == F.col("__root"), "left").withColumn(shard, F.coalesce("__to", shard)).drop("__root", "__to")


# --- one adaptive step -------------------------------------------------------------------------------------------------


@dataclass
class StepResult:
    gv: DataFrame
    ge: DataFrame
    part: DataFrame
    moves: DataFrame
    metrics: DataFrame
    repartitioned: bool


class ForestRepartitioner:
    """Adapt, weigh what changed, decide, move whole trees."""

    def __init__(self, cfg: RepartitionConfig):
        self.cfg = cfg

    def step(self, gv: DataFrame, ge: DataFrame, part: DataFrame, leaves: DataFrame, touched: DataFrame, path: str | None = None) -> StepResult:
        """``leaves`` after adaptation; ``touched``: the roots refined or coarsened. Only their weights are counted anew. With a
        ``path`` the rows of the touched roots are replaced there, and those of the moved roots migrated."""
        dv, de = core.weight_deltas(gv, ge, leaves, touched)
        if path:
            replace_roots(gv.sparkSession, path, leaves, touched)
        return self._decided(gv, ge, part, dv, de, path)

    def arrive(self, gv: DataFrame, ge: DataFrame, part: DataFrame, rows: DataFrame, path: str | None = None) -> StepResult:
        """New leaves (root_id, ...) of trees of a fixed adjacency, as tables have them."""
        came = rows.groupBy(F.col("root_id").alias("vtx")).agg(F.count(F.lit(1)).alias("more"))
        dv = gv.join(came, "vtx").select("vtx", F.col("w").alias("w_old"), (F.col("w") + F.col("more")).alias("w_new"))
        none = ge.limit(0).select("src", "dst", F.col("w").alias("w_old"), F.col("w").alias("w_new"))
        if path:
            append_rows(gv.sparkSession, path, rows)
        return self._decided(gv, ge, part, dv, none, path)

    def _decided(self, gv: DataFrame, ge: DataFrame, part: DataFrame, dv: DataFrame, de: DataFrame, path: str | None) -> StepResult:
        cfg = self.cfg
        gv2, ge2 = (cut_lineage(d, "graph") for d in core.merge_weights(gv, ge, dv, de))
        due = bool(needs_repartition(gv2, part, cfg.p, cfg.threshold).first()["needed"])
        new = cut_lineage(repartition(gv2, ge2, part, cfg), "part") if due else part
        moves = cut_lineage(plan_moves(gv2, part, new), "moves")
        if path and due:
            migrate_storage(gv.sparkSession, path, moves)
        return StepResult(gv2, ge2, new, moves, metrics.report(gv2, ge2, part, new, cfg.p, cfg.alpha, cfg.beta), due)


def touched_roots(before: DataFrame, after: DataFrame) -> DataFrame:
    """Roots whose leaves differ."""
    a, b = before.select("root_id", "elem_id"), after.select("root_id", "elem_id")
    return a.join(b, ["root_id", "elem_id"], "left_anti").union(b.join(a, ["root_id", "elem_id"], "left_anti")).select("root_id").distinct()


def run_cycle(elements: DataFrame, n: int, fields: list, tolerance: float, cfg: RepartitionConfig, path: str, part: DataFrame | None = None, coarse: float = 0.25, deepest: int = 8) -> tuple[DataFrame, StepResult]:
    """The whole cycle for each field in turn: leaves over the tolerance are refined, those under ``coarse`` of it coarsened, the
    changed weights counted, the partition mended, and the rows at ``path`` replaced and moved.

    Returns a row of measures for each step, and the last step's result. Every step is distributed over the leaves; the
    condensed graph alone goes to one task, or to batches beyond ``cfg.coordinator_cap``.
    """
    from forestbalance.mesh import refine as M

    gv, ge = cut_lineage(core.vertex_weights(M.leaves(elements)), "gv"), cut_lineage(core.edge_weights(M.leaves(elements)), "ge")
    part = part if part is not None else cut_lineage(tasks.initial_partition(gv, ge, cfg), "part")
    own = M.leaves(elements).join(part.select(F.col("vtx").alias("root_id"), F.col("p").alias("shard")), "root_id")
    write_shards(own.select("elem_id", "root_id", "path", "level", "verts", "shard"), path)
    engine, rows, done = ForestRepartitioner(cfg), None, None
    for k, field in enumerate(fields):
        before = M.leaves(elements)
        error = M.error_indicator(n, field)
        elements = M.refine(elements, (error > tolerance) & (F.col("level") < deepest))
        elements = M.coarsen(elements, error < coarse * tolerance)
        after = M.leaves(elements).select("elem_id", "root_id", "path", "level", "verts")
        done = engine.step(gv, ge, part, after, cut_lineage(touched_roots(before, after), "touched"), path)
        gv, ge, part = done.gv, done.ge, done.part
        row = done.metrics.select(F.lit(k).alias("step"), F.lit(done.repartitioned).alias("repartitioned"), "cut", "migrated", "balance", "epsilon", "fraction")
        rows = row if rows is None else rows.union(row)
    return rows, done
