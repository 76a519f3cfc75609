"""SQL of the carrier graphs, for the DuckDB twins: WITH lists that define gv (vtx, w, x, y) and ge (src, dst, w)."""

from __future__ import annotations


def order_cell(n: int) -> str:
    return f"(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) * {n} // 2405) * {n} + CAST(floor(o_totalprice * {n} / 500000) AS BIGINT)"


def grid(cells: str, n: int) -> str:
    """``cells``: a query of vtx, one row per table row."""
    return f"""cells AS ({cells}),
    spine AS (SELECT CAST(i AS BIGINT) AS vtx, CAST(i // {n} AS INTEGER) AS x, CAST(i % {n} AS INTEGER) AS y FROM range({n * n}) t(i)),
    gv AS (SELECT s.vtx, CAST(greatest(coalesce(c.k, 0), 1) AS BIGINT) AS w, s.x, s.y FROM spine s LEFT JOIN (SELECT vtx, count(*) AS k FROM cells GROUP BY 1) c ON s.vtx = c.vtx),
    ge AS (SELECT vtx AS src, vtx + {n} AS dst, CAST(1 AS BIGINT) AS w FROM spine WHERE x < {n - 1} UNION ALL SELECT vtx, vtx + 1, 1 FROM spine WHERE y < {n - 1})"""


def order_grid(n: int = 16, where: str = "true") -> str:
    return grid(f"SELECT CAST({order_cell(n)} AS BIGINT) AS vtx FROM orders WHERE {where}", n)


def event_grid(n: int = 8) -> str:
    return grid(f"SELECT CAST((user_id * {n} // (SELECT max(user_id) + 1 FROM events)) * {n} + least({n - 1}, CAST(floor(log2(1 + value) * {n} / 10) AS BIGINT)) AS BIGINT) AS vtx FROM events", n)


TREES = """nat AS (SELECT c_nationkey AS k, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey GROUP BY 1)"""

NATION = f"""{TREES},
    gv AS (SELECT CAST(n_nationkey AS BIGINT) AS vtx, CAST(greatest(coalesce(n, 0), 1) AS BIGINT) AS w FROM nation LEFT JOIN nat ON n_nationkey = k),
    ge AS (SELECT CAST(least(s_nationkey, c_nationkey) AS BIGINT) AS src, CAST(greatest(s_nationkey, c_nationkey) AS BIGINT) AS dst, CAST(count(*) AS BIGINT) AS w
      FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
      WHERE s_nationkey <> c_nationkey GROUP BY 1, 2)"""


def co_order(key: str, table: str, pk: str) -> str:
    return f"""own AS (SELECT DISTINCT l_orderkey AS o, {key} AS k FROM lineitem),
    gv AS (SELECT CAST({pk} AS BIGINT) AS vtx, CAST(greatest(count({key}), 1) AS BIGINT) AS w FROM {table} LEFT JOIN lineitem ON {pk} = {key} GROUP BY 1),
    ge AS (SELECT a.k AS src, b.k AS dst, count(*) AS w FROM own a JOIN own b ON a.o = b.o AND a.k < b.k GROUP BY 1, 2)"""


SUPPLIER = co_order("l_suppkey", "supplier", "s_suppkey")
PART = co_order("l_partkey", "part", "p_partkey")

CARRIERS = {"order_grid": order_grid(), "event_grid": event_grid(), "nation": NATION, "supplier": SUPPLIER, "part": PART}


def placed(p: int, rule: str = "modulo", name: str = "part") -> str:
    """A partition of gv by a fixed rule."""
    how = {"modulo": f"vtx % {p}", "range": f"(vtx - (SELECT min(vtx) FROM gv)) * {p} // ((SELECT max(vtx) - min(vtx) + 1 FROM gv))", "ntile": f"ntile({p}) OVER (ORDER BY vtx) - 1"}[rule]
    return f"{name} AS (SELECT vtx, CAST({how} AS INTEGER) AS p FROM gv)"


CUT = "(SELECT CAST(coalesce(sum(e.w), 0) AS BIGINT) FROM ge e JOIN part a ON a.vtx = e.src JOIN part b ON b.vtx = e.dst WHERE a.p <> b.p)"
MIGRATED = "(SELECT CAST(coalesce(sum(g.w), 0) AS BIGINT) FROM gv g JOIN old o ON o.vtx = g.vtx JOIN part n ON n.vtx = g.vtx WHERE o.p <> n.p)"


def loads(p: int) -> str:
    return f"loads AS (SELECT CAST(i AS INTEGER) AS p, CAST(coalesce(sum(w), 0) AS BIGINT) AS load FROM range({p}) t(i) LEFT JOIN part ON part.p = i LEFT JOIN gv ON gv.vtx = part.vtx GROUP BY 1)"


BALANCE = "(SELECT sum((load - t) * (load - t)) FROM loads, (SELECT avg(load) AS t FROM loads))"
EPSILON = "(SELECT max(load) / avg(load) - 1 FROM loads)"
