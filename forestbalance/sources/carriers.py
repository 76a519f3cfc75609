"""Graphs that the given tables carry. Each gives ``gv`` and ``ge``."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from forestbalance.graph.core import canonical
from forestbalance.operators.relational import global_order
from forestbalance.shared import cut_lineage, table

FIRST_DAY = "1995-01-01"
DAYS = 2405


def order_cell(n: int) -> Column:
    """Cell of an order: date by price, n x n."""
    x = F.expr(f"datediff(o_orderdate, '{FIRST_DAY}') * {n} div {DAYS}")
    y = F.floor(F.col("o_totalprice") * n / 500000)
    return (x * n + y).cast("long")


def spine(spark: SparkSession, n: int) -> DataFrame:
    return spark.range(n * n).select(F.col("id").alias("vtx"), F.expr(f"cast(id div {n} as int)").alias("x"), F.expr(f"cast(id % {n} as int)").alias("y"))


def rook_edges(spark: SparkSession, n: int) -> DataFrame:
    """Side by side cells of an n x n grid."""
    cells = spine(spark, n)
    right = cells.filter(F.col("x") < n - 1).select(F.col("vtx").alias("src"), (F.col("vtx") + n).alias("dst"))
    up = cells.filter(F.col("y") < n - 1).select(F.col("vtx").alias("src"), (F.col("vtx") + 1).alias("dst"))
    return right.union(up).withColumn("w", F.lit(1).cast("long"))


def on_grid(cells: DataFrame, spark: SparkSession, n: int) -> DataFrame:
    """Cells with their counted rows; an empty cell weighs 1, as an unrefined root is a leaf itself."""
    return spine(spark, n).join(cells, "vtx", "left").select("vtx", F.greatest(F.coalesce("rows", F.lit(0)), F.lit(1)).cast("long").alias("w"), "x", "y")


def grid_mesh_from_table(df: DataFrame, cell: Column, n: int) -> tuple[DataFrame, DataFrame]:
    """n x n cells weighted by the rows of a table, rook edges of weight 1."""
    rows = df.groupBy(cell.alias("vtx")).agg(F.count(F.lit(1)).alias("rows"))
    return on_grid(rows, df.sparkSession, n), rook_edges(df.sparkSession, n)


def order_grid(spark: SparkSession, sf_dir: str, n: int = 16, until: str | None = None) -> tuple[DataFrame, DataFrame]:
    orders = table(spark, sf_dir, "orders").select("o_orderdate", "o_totalprice")
    if until:
        orders = orders.filter(F.col("o_orderdate") < F.lit(until).cast("timestamp_ntz"))
    return grid_mesh_from_table(orders, order_cell(n), n)


def line_box(spark: SparkSession, sf_dir: str, n: int = 8) -> tuple[DataFrame, DataFrame]:
    """Lineitems on n x n x n cells of price, part and quantity; cells side by side are tied."""
    lines = table(spark, sf_dir, "lineitem").select("l_extendedprice", "l_partkey", "l_quantity")
    parts = table(spark, sf_dir, "part").agg(F.max("p_partkey").alias("top"), F.lit(1).alias("k"))
    inside = lambda c: F.least(F.lit(n - 1), F.greatest(F.lit(0), c)).cast("long")
    x, y, z = inside(F.floor(F.col("l_extendedprice") * n / 110000)), inside(F.expr(f"l_partkey * {n} div (top + 1)")), inside(F.floor((F.col("l_quantity") - 1) * n / 50))
    rows = lines.withColumn("k", F.lit(1)).join(parts, "k").groupBy(((x * n + y) * n + z).alias("vtx")).agg(F.count(F.lit(1)).alias("rows"))
    cells = spark.range(n**3).select(F.col("id").alias("vtx"), F.expr(f"cast(id div {n * n} as int)").alias("x"), F.expr(f"cast(id div {n} % {n} as int)").alias("y"), F.expr(f"cast(id % {n} as int)").alias("z"))
    ties = [cells.filter(F.col(c) < n - 1).select(F.col("vtx").alias("src"), (F.col("vtx") + step).alias("dst")) for c, step in (("x", n * n), ("y", n), ("z", 1))]
    gv = cells.join(rows, "vtx", "left").select("vtx", F.greatest(F.coalesce("rows", F.lit(0)), F.lit(1)).cast("long").alias("w"), "x", "y", "z")
    return gv, ties[0].union(ties[1]).union(ties[2]).withColumn("w", F.lit(1).cast("long"))


def quadtree(gv: DataFrame, ge: DataFrame, per: int = 16, deepest: int = 4) -> tuple[DataFrame, DataFrame]:
    """Cells refined by their rows: depth d has 4**d leaves, and two cells share as many sides as the finer of them has."""
    depth = F.least(F.floor(F.log2(F.greatest(F.col("w") / per, F.lit(1.0)))).cast("long"), F.lit(deepest).cast("long"))
    cells = gv.withColumn("d", depth)
    of = lambda end: cells.select(F.col("vtx").alias(end), F.col("d").alias(f"d_{end}"))
    e = ge.join(of("src"), "src").join(of("dst"), "dst").select("src", "dst", F.pow(F.lit(2.0), F.greatest("d_src", "d_dst")).cast("long").alias("w"))
    return cells.select("vtx", F.pow(F.lit(4.0), "d").cast("long").alias("w"), "x", "y"), e


def event_cell(n: int, users: int) -> Column:
    """Cell of an event: user by logarithm of its value."""
    return (F.expr(f"user_id * {n} div {users}") * n + F.least(F.lit(n - 1), F.floor(F.log2(1 + F.col("value")) * n / 10))).cast("long")


def event_users(spark: SparkSession, sf_dir: str) -> int:
    return table(spark, sf_dir, "events").agg(F.max("user_id")).first()[0] + 1


def event_grid(spark: SparkSession, sf_dir: str, n: int = 8) -> tuple[DataFrame, DataFrame]:
    events = table(spark, sf_dir, "events").select("user_id", "value")
    return grid_mesh_from_table(events, event_cell(n, event_users(spark, sf_dir)), n)


def trade_forest(spark: SparkSession, sf_dir: str, root: str = "nation") -> DataFrame:
    """(vtx, w): lineitems below each nation, customer, part or supplier; a root without leaves weighs 1."""
    lines = table(spark, sf_dir, "lineitem")
    if root in ("part", "supplier"):
        key, lkey = {"part": ("p_partkey", "l_partkey"), "supplier": ("s_suppkey", "l_suppkey")}[root]
        count = lines.groupBy(F.col(lkey).alias("vtx")).agg(F.count(F.lit(1)).alias("rows"))
        roots = table(spark, sf_dir, root).select(F.col(key).alias("vtx"))
    else:
        # Lines are counted per order first: the joins then carry one row per order.
        per_order = lines.groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.count(F.lit(1)).alias("rows"))
        per_cust = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey").join(per_order, "o_orderkey").groupBy("o_custkey").agg(F.sum("rows").alias("rows"))
        cust = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
        if root == "customer":
            count, roots = per_cust.withColumnRenamed("o_custkey", "vtx"), cust.select(F.col("c_custkey").alias("vtx"))
        else:
            count = cust.join(per_cust, cust.c_custkey == per_cust.o_custkey).groupBy(F.col("c_nationkey").cast("long").alias("vtx")).agg(F.sum("rows").alias("rows"))
            roots = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("vtx"))
    return roots.join(count, "vtx", "left").select("vtx", F.greatest(F.coalesce("rows", F.lit(0)), F.lit(1)).cast("long").alias("w"))


def nation_graph(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Nations weighted by their customers' lineitems, tied by lines shipped from one to the other."""
    lines = table(spark, sf_dir, "lineitem").groupBy("l_orderkey", "l_suppkey").agg(F.count(F.lit(1)).alias("k"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    cust = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    supp = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    pairs = lines.join(supp, lines.l_suppkey == supp.s_suppkey).join(orders, lines.l_orderkey == orders.o_orderkey).join(cust, orders.o_custkey == cust.c_custkey)
    e = pairs.groupBy(F.col("s_nationkey").cast("long").alias("src"), F.col("c_nationkey").cast("long").alias("dst")).agg(F.sum("k").alias("w"))
    return trade_forest(spark, sf_dir, "nation"), canonical(e)


def _co_order(spark: SparkSession, sf_dir: str, key: str) -> DataFrame:
    """Pairs of distinct keys on one order, counted once per order."""
    own = table(spark, sf_dir, "lineitem").select("l_orderkey", F.col(key).alias("k")).distinct()
    a, b = own.select("l_orderkey", F.col("k").alias("src")), own.select("l_orderkey", F.col("k").alias("dst"))
    return a.join(b, "l_orderkey").filter("src < dst").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("w"))


def supplier_graph(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return trade_forest(spark, sf_dir, "supplier"), _co_order(spark, sf_dir, "l_suppkey")


def part_graph(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return trade_forest(spark, sf_dir, "part"), _co_order(spark, sf_dir, "l_partkey")


def vector_knn(spark: SparkSession, sf_dir: str, k: int = 8, block: int = 512, most: int = 500_000) -> tuple[DataFrame, DataFrame]:
    """Nearest neighbours by cosine (ties: smaller id), symmetrised. Blocks of queries meet every block of the table in matrix
    products; only the best k of a block pair go on. All pairs are weighed, so the work grows with the square of the rows and
    more than ``most`` are refused."""
    import numpy as np
    import pandas as pd

    rows = table(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    n = rows.count()
    if n > most:
        raise ValueError(f"{n} vectors; all pairs of at most {most} are weighed")
    blocks = max(1, -(-n // block))
    named = rows.withColumn("b", F.pmod("vec_id", F.lit(blocks)).cast("int"))
    pairs = named.select("*", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("o"))
    left = pairs.select(F.col("b").alias("qb"), F.col("o").alias("tb"), F.lit(True).alias("is_query"), "vec_id", "embedding")
    right = pairs.select(F.col("o").alias("qb"), F.col("b").alias("tb"), F.lit(False).alias("is_query"), "vec_id", "embedding")

    def nearest(pdf: pd.DataFrame) -> pd.DataFrame:
        q, t = pdf[pdf["is_query"]].sort_values("vec_id"), pdf[~pdf["is_query"]].sort_values("vec_id")
        unit = lambda d: (lambda m: m / np.maximum(np.linalg.norm(m, axis=1, keepdims=True), 1e-12))(np.stack(d["embedding"].to_numpy()).astype(float))
        if not len(q) or not len(t):
            return pd.DataFrame({"src": [], "dst": [], "sim": []})
        sim = np.round(unit(q) @ unit(t).T, 9)
        qi, ti = q["vec_id"].to_numpy(), t["vec_id"].to_numpy()
        sim[qi[:, None] == ti[None, :]] = -2
        best = np.argsort(-sim, axis=1, kind="stable")[:, :k]
        out = pd.DataFrame({"src": np.repeat(qi, best.shape[1]), "dst": ti[best].ravel(), "sim": np.take_along_axis(sim, best, 1).ravel()})
        return out[out["sim"] > -2]

    near = left.union(right).groupBy("qb", "tb").applyInPandas(nearest, "src long, dst long, sim double")
    top = near.withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("sim"), "dst"))).filter(F.col("r") <= k)
    e = top.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct().withColumn("w", F.lit(1).cast("long"))
    return rows.select(F.col("vec_id").alias("vtx"), F.lit(1).cast("long").alias("w")), e


HOST = r"^[a-z]+://([^/?#]+)"


def page_host_graph(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Hosts numbered in name order, weighted by pages; tied by links from a page of one to the other."""
    pages = table(spark, sf_dir, "pages").select(F.regexp_extract("url", HOST, 1).alias("host"), "html")
    hrefs = pages.select("host", F.explode(F.regexp_extract_all("html", F.lit(r'href="([a-z]+://[^"]*)"'), F.lit(1))).alias("href")).select("host", F.regexp_extract("href", HOST, 1).alias("to"))
    known = pages.groupBy("host").agg(F.count(F.lit(1)).alias("w"))
    ids = cut_lineage(global_order(known, "host").select("host", "w", F.col("rank").cast("long").alias("vtx")), "hosts")
    a, b = ids.select("host", F.col("vtx").alias("src")), ids.select(F.col("host").alias("to"), F.col("vtx").alias("dst"))
    e = hrefs.join(a, "host").join(b, "to").select("src", "dst", F.lit(1).cast("long").alias("w"))
    return ids.select("vtx", "w"), canonical(e)


def chat_paths(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """A path for each conversation; vertex conv_id * 1000 + turn weighs its characters. A thousandth turn is refused."""
    rows = table(spark, sf_dir, "conversations")
    long = F.raise_error(F.lit("a conversation has more than 1,000 turns")).cast("long")
    rows = rows.withColumn("turn", F.when(F.col("turn") >= 1000, long).otherwise(F.col("turn")))
    v = rows.select((F.col("conv_id") * 1000 + F.col("turn")).alias("vtx"), F.greatest(F.length("text"), F.lit(1)).cast("long").alias("w"))
    e = rows.filter("turn > 0").select((F.col("conv_id") * 1000 + F.col("turn") - 1).alias("src"), (F.col("conv_id") * 1000 + F.col("turn")).alias("dst"), F.lit(1).cast("long").alias("w"))
    return v, e


def document_graph(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Documents weighing their characters, each tied to the next id of its source: a path per source, linear in the rows."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", "n_chars")
    v = docs.select(F.col("doc_id").alias("vtx"), F.greatest("n_chars", F.lit(1)).cast("long").alias("w"))
    # A source may hold most rows: the order is made by ranges, and each rank meets the next one.
    placed = cut_lineage(global_order(docs.select("source", "doc_id"), "source", "doc_id"), "paths")
    a, b = placed.select("source", "rank", F.col("doc_id").alias("src")), placed.select("source", (F.col("rank") - 1).alias("rank"), F.col("doc_id").alias("dst"))
    return v, a.join(b, ["source", "rank"]).select("src", "dst", F.lit(1).cast("long").alias("w"))


def ship_window(spark: SparkSession, sf_dir: str, end: str, days: int = 90) -> DataFrame:
    """Lineitems shipped in the ``days`` before ``end``; the filter is on the raw column and reaches the scan."""
    lines = table(spark, sf_dir, "lineitem")
    last = F.lit(end).cast("timestamp_ntz")
    return lines.filter((F.col("l_shipdate") >= F.expr(f"timestamp_ntz '{end}' - interval {days} days")) & (F.col("l_shipdate") < last))


def forest_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The trade forest as nodes: (node, parent, level, is_leaf), counted leaves; nations 0.., customers and orders below.

    Lineitems have no unique key, so an order is the lowest named node and carries its number of lines.
    """
    per_order = table(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.count(F.lit(1)).alias("lines"))
    nations = table(spark, sf_dir, "nation").select(F.concat(F.lit("n"), "n_nationkey").alias("node"), F.lit(None).cast("string").alias("parent"), F.lit(0).alias("level"), F.lit(0).cast("long").alias("lines"))
    cust = table(spark, sf_dir, "customer").select(F.concat(F.lit("c"), "c_custkey").alias("node"), F.concat(F.lit("n"), "c_nationkey").alias("parent"), F.lit(1).alias("level"), F.lit(0).cast("long").alias("lines"))
    orders = table(spark, sf_dir, "orders").join(per_order, "o_orderkey", "left").select(F.concat(F.lit("o"), "o_orderkey").alias("node"), F.concat(F.lit("c"), "o_custkey").alias("parent"), F.lit(2).alias("level"), F.coalesce("lines", F.lit(0)).cast("long").alias("lines"))
    return nations.union(cust).union(orders)


CARRIERS = {"order_grid": order_grid, "event_grid": event_grid, "nation": nation_graph, "supplier": supplier_graph, "part": part_graph, "vector_knn": vector_knn, "page_host": page_host_graph, "chat_paths": chat_paths, "document": document_graph}


def carrier(spark: SparkSession, sf_dir: str, name: str, **kw) -> tuple[DataFrame, DataFrame]:
    gv, ge = CARRIERS[name](spark, sf_dir, **kw)
    return cut_lineage(gv, "gv"), cut_lineage(ge, "ge")
