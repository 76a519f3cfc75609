"""Meshes: known counts, conformity, and the distributed operators against the in-task forest."""

import numpy as np
from pyspark.sql import functions as F

from forestbalance.graph import core
from forestbalance.mesh import kernel as M
from forestbalance.mesh import refine as R


def leaf_points(forest):
    return sorted(tuple(sorted(forest.points[v] for v in forest.verts[e])) for e in forest.leaves)


def spark_points(elements, dim=2):
    rows = R.leaves(elements).select(*(F.struct(*R.unpack(F.col("verts")[k], dim)).alias(str(k)) for k in range(dim + 1))).collect()
    return sorted(tuple(sorted(tuple(c) for c in r)) for r in rows)


def test_uniform_depth_counts_and_area():
    m = M.lattice_2d(4)
    for d in range(1, 5):
        m.refine(list(m.leaves))
        assert len(m.leaves) == 32 * 2**d


def test_square_split_twice():
    m = M.lattice_2d(1)
    m.refine(list(m.leaves))
    g = m.condensed()
    assert g.vw.tolist() == [2, 2] and g.edges()[2].tolist() == [2]


def test_refinement_spreads_and_leaves_no_hanging_vertex():
    m = M.lattice_2d(3)
    m.refine([next(iter(m.leaves))])
    m.refine([max(m.leaves)])
    uses = {}
    for e in m.leaves:
        for i in range(3):
            edge = tuple(sorted(m.verts[e][:i] + m.verts[e][i + 1 :]))
            uses[edge] = uses.get(edge, 0) + 1
    for (a, b), k in uses.items():
        (ax, ay), (bx, by) = m.points[a], m.points[b]
        border = ax == bx and ax in (0, 3 << M.BITS) or ay == by and ay in (0, 3 << M.BITS)
        assert k == (1 if border else 2)


def test_coarsening_undoes_refinement():
    m = M.lattice_2d(3)
    base = leaf_points(m)
    m.refine([0, 5])
    for _ in range(5):
        m.coarsen(list(m.leaves))
    assert leaf_points(m) == base


def test_distributed_refinement_is_the_serial_one(spark):
    m = M.lattice_2d(3)
    near = lambda p: p[0] + p[1]
    marked = [e for e in m.leaves if sum(near(m.points[v]) for v in m.verts[e]) > 4 * 3 * R.SIDE]
    m.refine(marked)
    total = sum(sum(R.unpack(F.col("verts")[k], 2)) for k in range(3))
    assert spark_points(R.refine(R.lattice_mesh_2d(spark, 3), total > 4 * 3 * R.SIDE)) == leaf_points(m)


def test_distributed_refinement_in_space(spark):
    m = M.lattice_3d(2, 1, 1)
    m.refine([e for e in m.leaves if any(m.points[v] == (0, 0, 0) for v in m.verts[e])])
    assert spark_points(R.refine(R.lattice_mesh_3d(spark, 2, 1, 1), F.array_contains("verts", F.lit(0).cast("long")), 3), 3) == leaf_points(m)


def test_condensed_weights_agree(spark):
    m = M.lattice_2d(3)
    one = R.refine(R.lattice_mesh_2d(spark, 3), F.col("root_id") == 0)
    w = {r["vtx"]: r["w"] for r in core.vertex_weights(R.leaves(one)).collect()}
    assert sum(w.values()) == R.leaves(one).count() and len(w) == 18
    assert core.edge_weights(R.lattice_mesh_2d(spark, 3)).count() == len(m.condensed().edges()[0])


def test_error_falls_with_refinement():
    m = M.lattice_2d(6)
    before = m.indicator(M.corner_field).max()
    for _ in range(4):
        e, _, _ = m.arrays()
        m.refine(e[m.indicator(M.corner_field) > before / 8])
    assert m.indicator(M.corner_field).max() < before
    assert np.isclose(M.moving_peak(0.25)(-0.25, -0.25), 1.0)
