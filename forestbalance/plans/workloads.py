"""The experiments: each scenario (number of parts, method) is one executor task that follows its own sequence of steps."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from forestbalance.mesh import kernel as M
from forestbalance.partition import kernel as K
from forestbalance.shared import cut_lineage

METHODS = ("forest", "scratch", "relabelled", "multilevel", "static")
SERIES = "method string, p int, step int, total long, new long, migrated long, cut long, cut_before long, epsilon double, balance double"


class Runner:
    """One method along a sequence of graphs over the same vertices."""

    def __init__(self, method: str, p: int, alpha: float = 0.1, beta: float = 0.8, eps: float = 0.01, **search):
        self.method, self.p, self.search = method, p, {"alpha": alpha, "beta": beta, "eps": eps, **search}
        self.eps, self.part = eps, None

    def follow(self, g: K.Graph) -> tuple[np.ndarray, np.ndarray]:
        """Partition before and after the step, for the weights of ``g``."""
        if self.part is None:
            # All migration-aware runs begin with a multilevel partition, scratch runs with their own kind.
            self.part = K.spectral(g, self.p) if self.method in ("scratch", "relabelled") else K.multilevel(g, self.p, self.eps)
            return self.part, self.part
        old = self.part
        if self.method == "forest":
            new = K.repartition(g, old, self.p, **self.search)
        elif self.method in ("scratch", "relabelled"):
            new = K.spectral(g, self.p)
        elif self.method == "multilevel":
            new = K.multilevel(g, self.p, self.eps)
        elif self.method == "diffusive":
            new = K.diffusive(g, old, self.p, eps=self.eps)[0]
        else:
            new = old
        if self.method == "relabelled":
            new = K.relabel(K.overlap(g.vw, old, new, self.p))[new]
        self.part = new
        return old, new


def measures(g: K.Graph, old: np.ndarray, new: np.ndarray, p: int) -> dict:
    load = K.loads(g, new, p)
    total = int(g.vw.sum())
    return {"total": total, "migrated": int(g.vw[old != new].sum()), "cut": K.cut(g, new), "epsilon": float(load.max() * p / total - 1), "balance": float(((load - total / p) ** 2).sum())}


def follow_series(steps: DataFrame, ge: DataFrame, scenarios: list[tuple[str, int]], **search) -> DataFrame:
    """Measures per step of every scenario (method, p). ``steps``: (step, vtx, w) for all vertices at every step; ``ge``: fixed
    edges (src, dst, w), or with a column ``step`` edges of that step."""
    by_step = "step" in ge.columns
    rows = steps.select(F.lit(0).alias("kind"), F.col("step").cast("int").alias("step"), F.col("vtx").cast("long").alias("a"), F.lit(0).cast("long").alias("b"), F.col("w").cast("long").alias("w"))
    rows = rows.union(ge.select(F.lit(1), (F.col("step") if by_step else F.lit(-1)).cast("int"), "src", "dst", F.col("w").cast("long")))
    names = F.array(*(F.struct(F.lit(m).alias("method"), F.lit(p).alias("p")) for m, p in scenarios))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        method, p = pdf["method"].iloc[0], int(pdf["p"].iloc[0])
        v, e = pdf[pdf["kind"] == 0], pdf[pdf["kind"] == 1]
        ids = np.unique(v["a"])
        runner, out, before, last = Runner(method, p, **search), [], None, None
        for step, own in v.sort_values(["step", "a"]).groupby("step"):
            w = np.zeros(len(ids), np.int64)
            w[np.searchsorted(ids, own["a"])] = own["w"]
            es = e[e["step"] == step] if by_step else e
            g = K.Graph.build(w, np.searchsorted(ids, es["a"]), np.searchsorted(ids, es["b"]), es["w"])
            old, new = runner.follow(g)
            out.append({"method": method, "p": p, "step": step, "new": int(np.maximum(w - (before if before is not None else w), 0).sum()), "cut_before": last if last is not None else K.cut(g, old), **measures(g, old, new, p)})
            before, last = w, out[-1]["cut"]
        return pd.DataFrame(out)[[c.split()[0] for c in SERIES.split(", ")]]

    return rows.withColumn("s", F.explode(names)).select("*", "s.*").drop("s").groupBy("method", "p").applyInPandas(run, SERIES)


MESH = "method string, p int, step int, total long, new long, migrated long, permuted long, cut long, cut_before long, shared long, epsilon double, least double"
#: A series of meshes: leaves of every step, with the ids of their vertices.
LEAVES = "step int, root int, path long, verts array<int>"


def _top(error: np.ndarray, share: float) -> np.ndarray:
    """The given share of the leaves with the largest error, ties included."""
    k = max(1, int(share * len(error)))
    return error >= np.partition(error, -k)[-k]


def mesh_sequence(spark: SparkSession, kind: str, n: int, steps: int, share: float = 0.34, tolerance: float = 1e-3, jitter: int | None = None, deepest: int = 12, around: int = 100) -> DataFrame:
    """Leaves of an adaptive mesh, step by step, written once for all methods that partition them.

    ``corner_2d``, ``corner_3d``: from the base mesh, ``steps`` levels; each refines the ``share`` of leaves of largest error.
    ``growth``: ``steps`` sizes, each twice the last; even steps before, odd ones after the ``around`` leaves nearest to a
    point by the corner are refined. ``peak``: t from -0.5 to 0.5 in ``steps`` steps, refined over the tolerance down to
    ``deepest`` levels and coarsened under a quarter of it. Steps follow from each other, so one task makes them.
    """

    def rows(mesh: M.Forest, step: int) -> pd.DataFrame:
        e, v, root = mesh.arrays()
        return pd.DataFrame({"step": step, "root": root, "path": [mesh.path[k] for k in e], "verts": list(v.astype(np.int32))})

    def made(_):
        mesh = M.lattice_3d(n, n, max(1, n - 1)) if kind == "corner_3d" else M.lattice_2d(n, jitter)
        if kind in ("corner_2d", "corner_3d"):
            for level in range(steps + 1):
                if level:
                    e, _, _ = mesh.arrays()
                    mesh.refine(e[_top(mesh.indicator(M.corner_field), share)])
                yield rows(mesh, level)
        elif kind == "growth":
            for size in range(steps):
                if size:
                    mesh.refine(mesh.arrays()[0])
                yield rows(mesh, 2 * size)
                e, v, _ = mesh.arrays()
                centre = mesh.places()[v].mean(1)
                mesh.refine(e[np.argsort(((centre - 0.8) ** 2).sum(1), kind="stable")[:around]])
                yield rows(mesh, 2 * size + 1)
        else:
            for step in range(steps + 1):
                field = M.moving_peak(-0.5 + step / max(1, steps))
                for _ in range(deepest if step == 0 else 2):
                    e, _, _ = mesh.arrays()
                    if not mesh.refine(e[(mesh.indicator(field) > tolerance) & (mesh.smallest_sizes() < deepest)]):
                        break
                for _ in range(2):
                    e, _, _ = mesh.arrays()
                    if not mesh.coarsen(e[mesh.indicator(field) < tolerance / 4].tolist()):
                        break
                yield rows(mesh, step)

    return cut_lineage(spark.range(0, 1, 1, 1).mapInPandas(made, LEAVES), "sequence")


def condensed_steps(leaves: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(step, vtx, w) and (step, src, dst, w): weights of trees and of their adjacency at every step."""
    gv = leaves.groupBy("step", F.col("root").alias("vtx")).agg(F.count(F.lit(1)).alias("w"))
    whole = F.array_sort("verts")
    sides = leaves.select("step", "root", F.explode(F.transform(whole, lambda v: F.array_remove(whole, v))).alias("facet"))
    met = sides.groupBy("step", "facet").agg(F.min("root").alias("src"), F.max("root").alias("dst")).filter("src <> dst")
    return gv, met.groupBy("step", "src", "dst").agg(F.count(F.lit(1)).alias("w"))


def _leaf_graph(verts: np.ndarray) -> K.Graph:
    """Dual graph of leaves, each of weight one."""
    v = np.sort(verts, 1)
    face = np.concatenate([np.delete(v, k, 1) for k in range(v.shape[1])])
    elem = np.tile(np.arange(len(v)), v.shape[1])
    order = np.lexsort(face.T[::-1])
    face, elem = face[order], elem[order]
    same = (face[1:] == face[:-1]).all(1)
    return K.Graph.build(np.ones(len(v), np.int64), elem[:-1][same], elem[1:][same], np.ones(int(same.sum()), np.int64))


def leaf_partitions(leaves: DataFrame, method: str, parts: list[int], eps: float = 0.01) -> DataFrame:
    """(step, root, path, p, part): every step's leaves partitioned anew, a task for each step (and p, for multilevel).

    Spectral bisection for a power of two contains that for the smaller ones: it is made once, for the largest.
    """
    nested = method == "scratch"
    runs = [max(parts)] if nested else parts
    if nested and any(max(parts) % p or (max(parts) // p) & (max(parts) // p - 1) for p in parts):
        raise ValueError("nested parts differ by powers of two")
    rows = leaves.withColumn("run", F.explode(F.array(*(F.lit(p) for p in runs))))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["root", "path"], kind="stable")
        p = int(pdf["run"].iloc[0])
        g = _leaf_graph(np.stack(pdf["verts"].to_numpy()))
        made = K.spectral(g, p) if nested else K.multilevel(g, p, eps)
        keep = pdf[["step", "root", "path"]]
        return pd.concat([keep.assign(p=np.int32(q), part=(made // (p // q)).astype(np.int32)) for q in (parts if nested else [p])])

    out = rows.repartition(len(runs) * 32, "step", "run").groupBy("step", "run").applyInPandas(run, "step int, root int, path long, p int, part int")
    return cut_lineage(out, "leafparts")


def forest_partitions(leaves: DataFrame, parts: list[int], method: str = "forest", **search) -> DataFrame:
    """(step, root, p, part): partitions of the condensed graphs, a task for each p that follows all steps; ``forest`` inherits,
    ``trees`` partitions them anew by the multilevel method."""
    gv, ge = condensed_steps(leaves)
    rows = gv.select(F.lit(0).alias("kind"), "step", F.col("vtx").alias("a"), F.lit(0).alias("b"), "w").union(ge.select(F.lit(1), "step", "src", "dst", "w"))
    rows = cut_lineage(rows, "condensed").withColumn("p", F.explode(F.array(*(F.lit(p) for p in parts))))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        p = int(pdf["p"].iloc[0])
        runner, out = Runner("multilevel" if method == "trees" else method, p, **search), []
        for step, own in pdf.groupby("step"):
            v, e = own[own["kind"] == 0].sort_values("a"), own[own["kind"] == 1]
            g = K.Graph.build(v["w"], e["a"], e["b"], e["w"])
            _, new = runner.follow(g)
            out.append(pd.DataFrame({"step": step, "root": v["a"].to_numpy(), "p": p, "part": new}))
        return pd.concat(out)

    return cut_lineage(rows.groupBy("p").applyInPandas(run, "step int, root int, p int, part int"), "forestparts")


def inherited(key: np.ndarray, path: np.ndarray, root: np.ndarray, known: np.ndarray, part: np.ndarray) -> np.ndarray:
    """Part that each leaf had a step ago: its own, else its nearest ancestor's, else that of its first descendant.

    Keys are root * 2**40 + path; ``known`` is sorted.
    """
    out = np.full(len(key), -1, np.int64)

    def look(open_: np.ndarray, at: np.ndarray) -> None:
        k = root[open_].astype(np.int64) * (1 << 40) + at
        spot = np.minimum(np.searchsorted(known, k), len(known) - 1)
        hit = known[spot] == k
        out[open_[hit]] = part[spot[hit]]

    look(np.arange(len(key)), path)
    for way in (1, -1):
        at = path.copy()
        for _ in range(40):
            at = at >> 1 if way == 1 else at << 1
            open_ = np.flatnonzero((out < 0) & (at > 0) & (at < 1 << 40))
            if not len(open_):
                break
            look(open_, at[open_])
    return out


def leaf_migration(parts: DataFrame, relabelled: bool) -> DataFrame:
    """(p, step, new, migrated, permuted): what a series of leaf partitions moves, one task for each p. ``relabelled``: each
    partition takes the labels that move least before it is inherited."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        p, out, known, held = int(pdf["p"].iloc[0]), [], None, None
        for step, own in pdf.groupby("step"):
            root, path, new = (own[c].to_numpy(np.int64) for c in ("root", "path", "part"))
            key = root * (1 << 40) + path
            order = np.argsort(key)
            key, root, path, new = key[order], root[order], path[order], new[order]
            old = new if known is None else inherited(key, path, root, known, held)
            label = K.relabel(K.overlap(np.ones(len(key), np.int64), old, new, p))
            out.append((p, step, 0 if known is None else max(0, len(key) - len(known)), int((old != (label[new] if relabelled else new)).sum()), int((old != label[new]).sum())))
            known, held = key, label[new] if relabelled else new
        return pd.DataFrame(out, columns=["p", "step", "new", "migrated", "permuted"])

    return parts.groupBy("p").applyInPandas(run, "p int, step int, new long, migrated long, permuted long")


def leaf_measures(leaves: DataFrame, parts: DataFrame) -> DataFrame:
    """(p, step, total, cut, shared, epsilon) of leaf partitions (step, root, path, p, part), a task for each step and p."""
    rows = leaves.join(parts, ["step", "root", "path"]) if "path" in parts.columns else leaves.join(parts, ["step", "root"])

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        p, part, v = int(pdf["p"].iloc[0]), pdf["part"].to_numpy(np.int64), np.stack(pdf["verts"].to_numpy()).astype(np.int64)
        g = _leaf_graph(v)
        use = np.unique(v.ravel() * p + np.repeat(part, v.shape[1]))
        shared = int((np.unique(use // p, return_counts=True)[1] > 1).sum())
        load = np.bincount(part, minlength=p)
        return pd.DataFrame([(p, int(pdf["step"].iloc[0]), len(part), K.cut(g, part), shared, float(load.max() * p / len(part) - 1))], columns=["p", "step", "total", "cut", "shared", "epsilon"])

    return rows.groupBy("p", "step").applyInPandas(run, "p int, step int, total long, cut long, shared long, epsilon double")


def mesh_series(leaves: DataFrame, methods: list[str], parts: list[int], **search) -> DataFrame:
    """Measures of every method, p and step on a mesh sequence (columns MESH).

    ``forest`` partitions through the trees, inheriting, ``trees`` through them anew; ``scratch`` (spectral) and ``multilevel`` partition the leaves of each
    step anew, ``relabelled`` is scratch under the labels that move least. ``permuted``: what would move under such labels.
    ``least``: the smallest imbalance that the weights allow.
    """
    out = None
    grain = condensed_steps(leaves)[0].groupBy("step").agg(F.max("w").alias("heavy"), F.sum("w").alias("total"))
    kinds = list(dict.fromkeys("scratch" if m == "relabelled" else m for m in methods))

    def made(kind: str) -> DataFrame:
        return forest_partitions(leaves, parts, kind, **search) if kind in ("forest", "trees") else leaf_partitions(leaves, kind, parts)

    # Jobs of few long tasks run side by side.
    with ThreadPoolExecutor(len(kinds)) as pool:
        fine = dict(zip(kinds, pool.map(made, kinds)))
    for method in methods:
        own = fine["scratch" if method == "relabelled" else method]
        whole = own if "path" in own.columns else leaves.select("step", "root", "path").join(own, ["step", "root"])
        m = leaf_measures(leaves, own).join(leaf_migration(whole, method == "relabelled"), ["p", "step"]).join(grain.select("step", "heavy"), "step")
        even = F.ceil(F.col("total") / F.col("p"))
        top = F.greatest(even, F.col("heavy")) if method in ("forest", "trees") else even
        row = m.withColumn("least", top * F.col("p") / F.col("total") - 1).withColumn("method", F.lit(method))
        before = F.lag("cut").over(Window.partitionBy("p").orderBy("step"))
        row = row.withColumn("cut_before", F.coalesce(before, F.col("cut"))).select(*(c.split()[0] for c in MESH.split(", ")))
        out = row if out is None else out.unionByName(row)
    return out


def summary(series: DataFrame, peak: float = 0.10) -> DataFrame:
    """Per method and p: mean and peak share moved, peaks, all that moved, mean cut and worst imbalance, from step 1 on."""
    share = F.col("migrated") / F.col("total")
    return series.filter("step > 0").groupBy("method", "p").agg(F.avg(share).alias("avg_fraction"), F.max(share).alias("peak_fraction"), F.count_if(share > peak).alias("peaks"), F.sum("migrated").cast("long").alias("moved"), F.avg("cut").alias("avg_cut"), F.max("epsilon").alias("worst_epsilon"), F.sum("new").cast("long").alias("new"))
