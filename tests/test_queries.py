"""Every query with a SQL twin gives the twin's rows on the smallest tables; plans keep their shape."""

import duckdb
import numpy as np
import pandas as pd
import pytest

from forestbalance.plans import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
QUERIES, SQL = registry.queries(), registry.oracle_sql()
#: Quick ones; the driver compares all of them.
QUICK = ("coarse_graph_", "tree_weights_n", "tree_rollup", "op_p", "op_r", "op_a", "op_s", "overlap", "top_", "edge_set_a", "load_", "sql_", "migration_b", "competitive", "quadtree", "shared_", "rcb", "weights_d", "boundary", "contract", "local_search_trace", "relabel_hung", "mesh_base", "error_", "step_", "spectral_path", "diffusive_flow", "ev_", "moves_plan")


def plain(v):
    if v is None or v is pd.NaT:
        return None
    if isinstance(v, (float, np.floating)):
        return None if np.isnan(v) else round(float(v), 6) + 0.0
    if isinstance(v, (bool, np.bool_)):
        return bool(v)
    if isinstance(v, (int, np.integer)):
        return int(v)
    return str(pd.Timestamp(v)) if type(v).__name__ in ("Timestamp", "datetime", "date") else str(v)


def rows(frame):
    names = sorted(frame.columns)
    return names, sorted(map(repr, (tuple(plain(v) for v in r) for r in frame[names].astype(object).itertuples(index=False))))


@pytest.fixture(scope="module")
def sf():
    return "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(n for n in SQL if n.startswith(QUICK) and n != "weights_delta_mesh"))
def test_query_equals_sql(name, spark, sf, duck):
    assert rows(QUERIES[name](spark, sf).toPandas()) == rows(duck.sql(SQL[name]).df())


def test_measures_plan_has_no_cartesian_product_and_reads_few_columns(spark, sf, capsys):
    QUERIES["carrier_ship_window"](spark, sf).explain("formatted")
    text = capsys.readouterr().out
    assert "CartesianProduct" not in text and "l_comment" not in text
    assert "PushedFilters" in text and "GreaterThanOrEqual(l_shipdate" in text


def test_bad_graphs_are_refused(spark):
    from forestbalance.graph.core import graph_from_query

    with pytest.raises(ValueError):
        graph_from_query(spark, "SELECT 1 vtx, 1 w UNION ALL SELECT 1, 2", "SELECT 1 src, 1 dst, 1 w")
    with pytest.raises(ValueError):
        graph_from_query(spark, "SELECT 1 vtx, 1 w", "SELECT 1 src, 2 dst, 1 w")


def test_ship_windows_hold_every_lineitem(spark, sf):
    from forestbalance.plans.queries_experiments import _ship_steps

    at = "(year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1"
    months = dict(duckdb.sql(f"SELECT {at}, count(*) FROM '{sf}/lineitem.parquet' GROUP BY 1").fetchall())
    first = min(months) + 3
    want = {k: sum(months.get(first + k - j, 0) for j in (1, 2, 3)) for k in range(max(months) + 2 - first)}
    got = {r["step"]: r["sum(w)"] for r in _ship_steps(spark, sf, 1).groupBy("step").sum("w").collect()}
    assert got == want and len(want) == 81


def test_event_steps_reach_the_last_day(spark, sf, tmp_path):
    from forestbalance.plans.queries_experiments import _event_steps

    ev = spark.read.parquet(f"{sf}/events.parquet")
    later = ev.selectExpr(*(f"{c} + interval 20 days AS {c}" if c == "ts" else c for c in ev.columns))
    ev.union(later).write.parquet(f"{tmp_path}/events.parquet")
    steps = [r["step"] for r in _event_steps(spark, str(tmp_path)).select("step").distinct().collect()]
    assert sorted(steps) == list(range(50))


def test_range_frame_rounds_to_the_nearest_second(spark, tmp_path):
    con = duckdb.connect()
    times = ["00:00:00.4", "00:00:00.5", "00:00:01.5", "00:00:02.5", "00:00:02.500001"]
    both = [f"TIMESTAMP '2024-01-0{day} {t}'" for day in (1, 2) for t in times] + ["TIMESTAMP '1969-12-31 23:59:58.5'"]
    con.sql(f"COPY (SELECT row_number() OVER () AS event_id, t AS ts, CAST(1 AS BIGINT) AS user_id FROM (SELECT unnest([{', '.join(both)}]) AS t)) TO '{tmp_path}/events.parquet'")
    con.sql(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    want = rows(con.sql(SQL["op_range_frame"]).df())
    for zone in ("UTC", "America/New_York"):
        spark.conf.set("spark.sql.session.timeZone", zone)
        try:
            assert rows(QUERIES["op_range_frame"](spark, str(tmp_path)).toPandas()) == want
        finally:
            spark.conf.set("spark.sql.session.timeZone", "UTC")


#: Queries on graphs and meshes that a given table carries.
CARRIED = {
    "boundary_grid": "orders",
    "coarse_graph_order_grid": "orders",
    "competitive_load_bounds": "lineitem",
    "contract_edges": "orders",
    "corner_field_grid": "orders",
    "diffusive_flow_path": "orders",
    "error_indicator_base": "orders",
    "mesh_base_counts": "orders",
    "mesh_base_counts_3d": "lineitem",
    "mesh_base_dual": "orders",
    "mesh_jittered": "orders",
    "mesh_solve_corner": "lineitem",
}


@pytest.mark.parametrize("name", sorted(CARRIED))
def test_query_reads_its_table(name, spark, sf, duck):
    found = QUERIES[name](spark, sf)
    assert any(f"/{CARRIED[name]}.parquet" in f for f in found.inputFiles())
    if name in SQL:
        assert rows(found.toPandas()) == rows(duck.sql(SQL[name]).df())
