"""Analytical results as executable operators: boundary snapping and independence of mesh size."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from forestbalance.graph import core


def snap_majority(leaves: DataFrame, leaf_part: DataFrame) -> DataFrame:
    """(vtx, p): each root to the part with most of its leaves, the smallest of equal ones. leaf_part: (elem_id, p)."""
    counts = leaves.select("elem_id", "root_id").join(leaf_part, "elem_id").groupBy("root_id", "p").agg(F.count(F.lit(1)).alias("k"))
    first = F.row_number().over(Window.partitionBy("root_id").orderBy(F.desc("k"), "p"))
    return counts.withColumn("r", first).filter("r = 1").select(F.col("root_id").alias("vtx"), "p")


def periphery(leaves: DataFrame, leaf_part: DataFrame) -> DataFrame:
    """(root_id, p, leaves, outer): leaves of each part in a root, and facets of them on the root's border."""
    own = core.facets(leaves).join(leaf_part, "elem_id")
    met = own.groupBy("root_id", "facet").agg(F.count(F.lit(1)).alias("k"), F.min("p").alias("p"))
    outer = met.filter("k = 1").groupBy("root_id", "p").agg(F.count(F.lit(1)).alias("outer"))
    inner = leaves.select("elem_id", "root_id").join(leaf_part, "elem_id").groupBy("root_id", "p").agg(F.count(F.lit(1)).alias("leaves"))
    return inner.join(outer, ["root_id", "p"], "left").select("root_id", "p", "leaves", F.coalesce("outer", F.lit(0)).alias("outer"))


def snap_to_roots(leaves: DataFrame, leaf_part: DataFrame, budget: int) -> DataFrame:
    """(vtx, p): a partition of leaves made to keep roots whole.

    A root inside one part stays there. A cut root goes to the part that owns most of its border, so that the boundary
    follows the shorter side, unless the leaves that one part has then taken from another exceed the budget (half the leaves
    of a root); then the boundary takes the longer side. Cut roots are met in order of their ids; only their summaries, which
    grow with the cut and not with the mesh, go to one task.
    """

    def walk(pdf: pd.DataFrame) -> pd.DataFrame:
        moved: dict[tuple[int, int], int] = {}
        out = []
        for root, rows in pdf.sort_values(["root_id", "p"]).groupby("root_id"):
            p, k, outer = (rows[c].to_numpy(np.int64) for c in ("p", "leaves", "outer"))
            order = np.lexsort((p, -k, -outer))
            net = lambda to: {(int(q), to): moved.get((int(q), to), 0) - moved.get((to, int(q)), 0) + int(n) for q, n in zip(p, k) if q != to}  # noqa: E731, B023
            choice = next((int(p[i]) for i in order if max(net(int(p[i])).values()) <= budget), None)
            if choice is None:
                choice = min((max(net(int(q)).values()), int(q)) for q in p)[1]
            for q, n in zip(p, k):
                if q != choice:
                    moved[int(q), choice] = moved.get((int(q), choice), 0) + int(n)
            out.append((int(root), choice))
        return pd.DataFrame(out, columns=["vtx", "p"])

    rows = periphery(leaves, leaf_part).withColumn("parts", F.count(F.lit(1)).over(Window.partitionBy("root_id")))
    whole = rows.filter("parts = 1").select(F.col("root_id").alias("vtx"), "p")
    return whole.union(rows.filter("parts > 1").drop("parts").withColumn("one", F.lit(0)).groupBy("one").applyInPandas(walk, "vtx long, p int"))
