"""Storage versions, ordered splits, batched search, streams' state and mesh sequences against plain versions."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from forestbalance.config import RepartitionConfig
from forestbalance.mesh import kernel as M
from forestbalance.operators.relational import global_order
from forestbalance.partition import direct
from forestbalance.partition import kernel as K
from forestbalance.plans import workloads as W
from forestbalance.repartition import core as R
from forestbalance.repartition import storage


def test_moves_survive_a_crash_before_the_last_step(spark, tmp_path, monkeypatch):
    path = f"{tmp_path}/rows"
    rows = spark.createDataFrame([(r, i, r % 3) for r in range(6) for i in range(r + 1)], "root_id long, item int, shard int")
    R.write_shards(rows, path)
    moves = spark.createDataFrame([(1, 1, 0, 2), (4, 1, 2, 5)], "root_id long, p_from int, p_to int, w long")
    held = lambda: sorted(map(tuple, R.read_shards(spark, path).select("root_id", "item", "shard").collect()))
    before, commit = held(), storage._commit

    def half(path, number, rows, known, shard):
        rows.write.mode("overwrite").partitionBy(shard).parquet(f"{path}/rows/seg={number}")
        raise RuntimeError("lost")

    monkeypatch.setattr(storage, "_commit", half)
    with pytest.raises(RuntimeError):
        R.migrate_storage(spark, path, moves)
    assert held() == before
    monkeypatch.setattr(storage, "_commit", commit)
    R.migrate_storage(spark, path, moves)
    after = sorted((r, i, {1: 0, 4: 2}.get(r, s)) for r, i, s in before)
    assert held() == after
    R.append_rows(spark, path, spark.createDataFrame([(4, 99), (77, 1)], "root_id long, item int"))
    assert (4, 99, 2) in held() and len(held()) == len(after) + 2
    R.replace_roots(spark, path, spark.createDataFrame([(4, 7)], "root_id long, item int"), spark.createDataFrame([(4,)], "root_id long"))
    assert [x for x in held() if x[0] == 4] == [(4, 7, 2)]


def test_global_order_equals_sorting(spark):
    r = np.random.default_rng(1)
    rows = [(int(i), int(a), int(w)) for i, (a, w) in enumerate(zip(r.integers(0, 9, 500), r.integers(1, 5, 500)))]
    got = global_order(spark.createDataFrame(rows, "id long, a int, w int").repartition(7), "a", "id", weight="w").collect()
    run = 0
    for k, (i, a, w) in enumerate(sorted(rows, key=lambda x: (x[1], x[0]))):
        hit = next(g for g in got if g["id"] == i)
        assert (hit["rank"], hit["before"]) == (k, run)
        run += w


@pytest.mark.parametrize("p", [2, 3, 7])
def test_coordinate_cuts_by_histogram_equal_those_by_sorting(spark, p):
    r = np.random.default_rng(p)
    gv = spark.createDataFrame([(i, int(w), int(x), int(y)) for i, (w, x, y) in enumerate(zip(r.integers(1, 9, 400), r.integers(0, 5, 400), r.integers(0, 300, 400)))], "vtx long, w long, x int, y int")
    plain = {x["vtx"]: x["p"] for x in direct.coordinate_bisection(gv, p).collect()}
    fine = {x["vtx"]: x["p"] for x in direct.coordinate_bisection(gv, p, ordered=10).collect()}
    assert plain == fine and set(plain.values()) == set(range(p))


def test_ntile_equals_the_window(spark):
    from pyspark.sql import Window

    gv = spark.range(103).select((F.col("id") * 7 % 103).alias("vtx"), F.lit(1).cast("long").alias("w"))
    want = {r[0]: r[1] for r in gv.select("vtx", F.ntile(10).over(Window.orderBy("vtx")) - 1).collect()}
    assert {r["vtx"]: r["p"] for r in direct.naive_partition(gv, 10, "ntile").collect()} == want


def _grid(n):
    cell = np.arange(n * n)
    right, up = cell[cell // n < n - 1], cell[cell % n < n - 1]
    return np.concatenate([right, up]), np.concatenate([right + n, up + 1])


def test_excess_is_carried_over_several_parts():
    # A row of four strips; the load of the first has to pass through the second and third.
    n = 12
    a, b = _grid(n)
    w = np.ones(n * n, np.int64)
    part = np.minimum(3, np.arange(n * n) // n // 3)
    w[part == 0] = 2
    g = K.Graph.build(w, a, b, np.ones(len(a), np.int64))
    new = K.even_out(g, part, part, 4, eps=0.03)
    load = K.loads(g, new, 4)
    assert load.max() <= 1.03 * load.mean() + 1 and load.sum() == w.sum()
    assert K.least_epsilon(np.array([5, 1, 1, 1]), 2) == pytest.approx(0.25)


def test_repartition_stays_even_and_moves_no_more_than_it_must_by_far():
    n = 24
    a, b = _grid(n)
    part = K.multilevel(K.Graph.build(np.ones(n * n, np.int64), a, b, np.ones(len(a), np.int64)), 8)
    w = np.ones(n * n, np.int64)
    w[part == 3] = 2
    g = K.Graph.build(w, a, b, np.ones(len(a), np.int64))
    new = K.repartition(g, part, 8)
    load = K.loads(g, new, 8)
    assert load.max() * 8 / load.sum() - 1 <= 0.03
    assert w[new != part].sum() <= 0.45 * w.sum()


def test_inherited_parts_of_refined_and_coarsened_leaves():
    known = np.sort(np.array([0 * (1 << 40) + 1, 1 * (1 << 40) + 4, 1 * (1 << 40) + 5, 1 * (1 << 40) + 3]))
    part = np.array([7, 3, 4, 5])  # of 0:1, 1:3, 1:4, 1:5
    root, path = np.array([0, 0, 1, 1, 1]), np.array([2, 7, 2, 3, 10])
    got = W.inherited(root * (1 << 40) + path, path, root, known, part)
    # Children of 0:1; the parent of 1:4 and 1:5 takes its first child's; 1:3 is itself; 1:10 lies below 1:5.
    assert got.tolist() == [7, 7, 4, 3, 5]


def test_condensed_steps_equal_the_meshes_graphs(spark):
    leaves = W.mesh_sequence(spark, "corner_2d", 5, 2)
    mesh = M.lattice_2d(5)
    for level in range(3):
        if level:
            e, _, _ = mesh.arrays()
            mesh.refine(e[W._top(mesh.indicator(M.corner_field), 0.34)])
        g = mesh.condensed()
        gv, ge = (d.filter(F.col("step") == level).collect() for d in W.condensed_steps(leaves))
        assert {r["vtx"]: r["w"] for r in gv} == dict(enumerate(g.vw.tolist()))
        assert {(r["src"], r["dst"], r["w"]) for r in ge} == set(zip(*(x.tolist() for x in g.edges())))


def test_mesh_series_measures(spark):
    leaves = W.mesh_sequence(spark, "peak", 6, 4, tolerance=0.02, deepest=4)
    rows = W.mesh_series(leaves, ["scratch", "relabelled", "forest"], [2, 4]).collect()
    assert len(rows) == 3 * 2 * 5
    assert all(r["migrated"] == r["permuted"] for r in rows if r["method"] == "relabelled")
    assert all(r["permuted"] <= r["migrated"] for r in rows)
    assert all(r["epsilon"] >= r["least"] - 1e-9 for r in rows)


def test_capacities_hold_in_batches(spark):
    a, b = _grid(8)
    gv = spark.createDataFrame([(i, 3) for i in range(64)], "vtx long, w long")
    ge = spark.createDataFrame([(int(x), int(y), 1) for x, y in zip(a, b)], "src long, dst long, w long")
    part = gv.select("vtx", F.expr("cast(vtx div 32 as int)").alias("p"))
    cfg = RepartitionConfig(p=2, capacity=(3.0, 1.0), eps=0.1, coordinator_cap=0, contraction=False, max_rounds=12)
    load = {r["p"]: r["n"] for r in R.repartition(gv, ge, part, cfg).groupBy("p").agg(F.count(F.lit(1)).alias("n")).collect()}
    assert 42 <= load[0] <= 53 and load[0] + load[1] == 64


def test_levels_beyond_the_lattice_are_refused(spark):
    from forestbalance.mesh import refine as D

    deep = D.lattice_mesh_2d(spark, 1).withColumn("level", F.lit(D.DEEPEST[2]))
    with pytest.raises(Exception, match="levels"):
        D.bisect(deep, F.lit(True)).collect()


def test_batched_resize_fills_a_new_part_whose_seed_would_rather_go_home(spark):
    gv = spark.range(8).selectExpr("id AS vtx", "100L AS w")
    ge = spark.range(7).selectExpr("id AS src", "id + 1 AS dst", "1L AS w")
    cfg = RepartitionConfig(p=1, eps=0.05, coordinator_cap=0, contraction=False, balance_scale="relative", beta=1.0)
    new = R.resize(gv, ge, gv.selectExpr("vtx", "0 AS p"), cfg, 2)
    assert {r["p"]: r["count"] for r in new.groupBy("p").count().collect()} == {0: 4, 1: 4}
