"""Relational operators around the methods: sources, sinks, joins, aggregates, windows, functions."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from forestbalance.functions import surface
from forestbalance.operators import relational as O
from forestbalance.partition.direct import naive_partition
from forestbalance.plans import sqltext as T
from forestbalance.plans.registry import query
from forestbalance.repartition import core as R
from forestbalance.shared import shared_dir, table
from forestbalance.sources import carriers as C
from forestbalance.sources import io

_ROOK = "SELECT CAST(i AS BIGINT) AS src, CAST(i + 16 AS BIGINT) AS dst, CAST(1 AS BIGINT) AS w FROM range(240) t(i) UNION ALL SELECT i, i + 1, 1 FROM range(256) t(i) WHERE i % 16 < 15"


def _spot(s, name: str) -> str:
    return f"{shared_dir(s)}/{name}-{uuid.uuid4().hex}"


@query(_ROOK)
def src_lattice(s, d):
    return C.rook_edges(s, 16)


@query(f"SELECT fmt, src, dst, w FROM ({_ROOK}), (VALUES ('csv'), ('json'), ('orc'), ('parquet')) f(fmt)")
def src_edge_list_roundtrip(s, d):
    out = None
    for fmt in ("csv", "json", "orc", "parquet"):
        spot = _spot(s, "edges")
        io.write_edge_list(C.rook_edges(s, 16), spot, fmt)
        own = io.read_edge_list(s, spot, fmt).select(F.lit(fmt).alias("fmt"), "src", "dst", "w")
        out = own if out is None else out.union(own)
    return out


@query(_ROOK)
def src_adjacency_roundtrip(s, d):
    spot = _spot(s, "adjacency")
    io.write_adjacency(C.rook_edges(s, 16), spot)
    return io.read_adjacency(s, spot)


@query(_ROOK)
def src_adjacency_ds(s, d):
    """Adjacency files read by the data source, in splits of 200 bytes."""
    spot = _spot(s, "adjacency")
    io.write_adjacency(C.rook_edges(s, 16), spot)
    s.dataSource.register(io.AdjacencySource)
    return s.read.format("adjacency").option("path", spot).option("bytes", 200).load()


@query("SELECT CAST(c_nationkey % 4 AS INTEGER) AS shard, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def sink_shards_roundtrip(s, d):
    rows = table(s, d, "orders").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select(F.col("c_nationkey").cast("long").alias("root_id"), "o_orderkey", (F.col("c_nationkey") % 4).cast("int").alias("shard"))
    spot = _spot(s, "shards")
    R.write_shards(rows, spot)
    return R.read_shards(s, spot).groupBy("shard").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT CAST(CASE WHEN c_nationkey % 4 = 0 THEN 3 ELSE c_nationkey % 4 END AS INTEGER) AS shard, count(*) AS n, count(DISTINCT o_orderkey) AS keys FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def sink_shards_migrated(s, d):
    """Trees of shard 0 move to shard 3: rows are appended there, and what they left is hidden by tombstones."""
    rows = table(s, d, "orders").join(table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).select(F.col("c_nationkey").cast("long").alias("root_id"), "o_orderkey", (F.col("c_nationkey") % 4).cast("int").alias("shard"))
    spot = _spot(s, "shards")
    R.write_shards(rows, spot)
    roots = rows.select("root_id").distinct().filter("root_id % 4 = 0")
    R.migrate_storage(s, spot, roots.select("root_id", F.lit(0).alias("p_from"), F.lit(3).alias("p_to"), F.lit(1).cast("long").alias("w")))
    return R.read_shards(s, spot).groupBy("shard").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("o_orderkey").alias("keys"))


@query("SELECT count(*) AS n, CAST(sum(o_orderkey) AS BIGINT) AS keys FROM orders WHERE o_totalprice BETWEEN 1000 AND 250000 AND o_orderpriority IN ('1-URGENT', '2-HIGH') AND o_orderstatus IS NOT DISTINCT FROM 'O' AND o_orderpriority LIKE '%-%' AND CASE WHEN o_custkey % 2 = 0 THEN true ELSE o_totalprice > 5000 END")
def op_predicates(s, d):
    o = table(s, d, "orders")
    hit = F.col("o_totalprice").between(1000, 250000) & F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") & F.col("o_orderstatus").eqNullSafe("O") & F.col("o_orderpriority").like("%-%") & F.when(F.col("o_custkey") % 2 == 0, True).otherwise(F.col("o_totalprice") > 5000)
    return o.filter(hit).agg(F.count(F.lit(1)).alias("n"), F.sum("o_orderkey").alias("keys"))


@query("SELECT i, count(*) AS n FROM events JOIN (SELECT CAST(k AS BIGINT) AS i, k * 25.0 AS lo, k * 25.0 + 40 AS hi FROM range(12) t(k)) ON value >= lo AND value < hi GROUP BY i")
def op_range_join(s, d):
    cells = s.range(12).select(F.col("id").alias("i"), (F.col("id") * 25.0).alias("lo"), (F.col("id") * 25.0 + 40).alias("hi"))
    return O.range_join(table(s, d, "events").select("value"), cells, "value", "lo", "hi", 50.0).groupBy("i").agg(F.count(F.lit(1)).alias("n"))


_VERSIONS = "SELECT user_id, min(ts) + INTERVAL 5 DAY * k AS ts, CAST((user_id + k) % 4 AS INTEGER) AS p FROM events, range(4) r(k) GROUP BY user_id, k"


@query(f"WITH v AS ({_VERSIONS}) SELECT e.event_id, v.p FROM events e ASOF LEFT JOIN v ON e.user_id = v.user_id AND e.ts >= v.ts")
def op_asof_assignment(s, d):
    """The shard that a user's rows had at the time of each event."""
    ev = table(s, d, "events").select("event_id", "user_id", "ts")
    versions = ev.groupBy("user_id").agg(F.min("ts").alias("t0")).select("user_id", F.explode(F.sequence(F.lit(0), F.lit(3))).alias("k"), "t0").select("user_id", (F.col("t0") + F.make_dt_interval(5 * F.col("k"))).alias("ts"), F.pmod(F.col("user_id") + F.col("k"), F.lit(4)).cast("int").alias("p"))
    return O.asof_join(ev, versions, "user_id", "ts", "p").select("event_id", "p")


@query("SELECT n_name, o_orderkey, o_totalprice FROM (SELECT n_name, o_orderkey, o_totalprice, row_number() OVER (PARTITION BY n_nationkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM nation JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey) WHERE r <= 3")
def op_lateral_topk(s, d):
    rows = table(s, d, "customer").join(table(s, d, "orders"), F.col("o_custkey") == F.col("c_custkey")).select("c_nationkey", "o_orderkey", "o_totalprice")
    best = rows.withColumn("r", F.row_number().over(Window.partitionBy("c_nationkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).filter("r <= 3").select("c_nationkey", F.struct("o_orderkey", "o_totalprice").alias("o"))
    lists = table(s, d, "nation").join(best.groupBy("c_nationkey").agg(F.collect_list("o").alias("os")), F.col("c_nationkey") == F.col("n_nationkey"))
    lists.select("n_name", "os").createOrReplaceTempView("fb_lists")
    return s.sql("SELECT n_name, t.o_orderkey, t.o_totalprice FROM fb_lists, LATERAL (SELECT o.o_orderkey, o.o_totalprice FROM explode(os) AS x(o)) t")


@query("SELECT CAST(l_suppkey AS BIGINT) AS l_suppkey, count(*) AS n, round(sum(s_acctbal), 2) AS bal FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1")
def op_salted_join(s, d):
    lines, supp = table(s, d, "lineitem").select("l_suppkey", "l_orderkey", "l_linenumber"), table(s, d, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_acctbal")
    return O.salted_join(lines, supp, "l_suppkey").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("s_acctbal"), 2).alias("bal"))


@query(f"WITH {T.NATION}, b AS (SELECT src AS v, dst AS u, w FROM ge UNION ALL SELECT dst, src, w FROM ge) SELECT v AS vtx, arg_max(u, w * 1000 - u) AS best, CAST(max(w) AS BIGINT) AS w FROM b GROUP BY 1")
def op_best_target(s, d):
    from forestbalance.graph.core import both_ways

    return both_ways(C.nation_graph(s, d)[1]).groupBy(F.col("src").alias("vtx")).agg(F.max_by("dst", F.struct("w", -F.col("dst"))).alias("best"), F.max("w").alias("w"))


@query("SELECT true AS distinct_close, true AS median_close")
def op_approx_bounds(s, d):
    r = table(s, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.count_distinct("l_partkey").alias("e"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("h"), F.percentile_approx("l_quantity", 0.5, 1000).alias("m"), F.expr("percentile(l_quantity, 0.5)").alias("x"))
    near = lambda a, b, t: F.abs(F.col(a) - F.col(b)) <= t * F.col(b)
    return r.select((near("a", "e", 0.1) & near("h", "e", 0.1)).alias("distinct_close"), near("m", "x", 0.05).alias("median_close"))


_TREE = "FROM region JOIN nation ON n_regionkey = r_regionkey JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey"


def _tree(s, d):
    return table(s, d, "region").join(table(s, d, "nation"), F.col("n_regionkey") == F.col("r_regionkey")).join(table(s, d, "customer"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(s, d, "orders"), F.col("o_custkey") == F.col("c_custkey")).select("r_name", "n_name", "c_mktsegment")


@query(f"SELECT r_name, n_name, count(*) AS n {_TREE} GROUP BY ROLLUP (r_name, n_name)")
def tree_rollup(s, d):
    return _tree(s, d).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT r_name, c_mktsegment, count(*) AS n {_TREE} GROUP BY CUBE (r_name, c_mktsegment)")
def tree_cube(s, d):
    return _tree(s, d).cube("r_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT r_name, c_mktsegment, count(*) AS n {_TREE} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())")
def tree_grouping_sets(s, d):
    return _tree(s, d).groupingSets([["r_name"], ["c_mktsegment"], []], "r_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT CAST(year(l_shipdate) AS INTEGER) AS y, CAST(sum(CASE WHEN l_suppkey % 4 <> l_partkey % 4 THEN 1 ELSE 0 END) AS BIGINT) AS moved, count(*) FILTER (l_suppkey % 4 = l_partkey % 4) AS stayed FROM lineitem GROUP BY 1")
def migration_month_shift(s, d):
    move = F.col("l_suppkey") % 4 != F.col("l_partkey") % 4
    return table(s, d, "lineitem").groupBy(F.year("l_shipdate").alias("y")).agg(F.sum(F.when(move, 1).otherwise(0)).alias("moved"), F.count_if(~move).alias("stayed"))


@query(f"WITH {T.order_grid()}, part AS (SELECT vtx, CAST(vtx % 8 AS INTEGER) AS p FROM gv), l AS (SELECT p, CAST(sum(w) AS DOUBLE) AS load, CAST(count(*) AS DOUBLE) AS n, CAST(max(w) AS DOUBLE) AS top FROM gv JOIN part USING (vtx) GROUP BY 1) SELECT round(stddev_samp(load), 6) AS sd, round(var_pop(load), 6) AS var, round(corr(load, top), 6) AS c, round(regr_slope(load, top), 6) AS slope FROM l")
def load_statistics(s, d):
    gv, _ = C.order_grid(s, d)
    rows = gv.join(naive_partition(gv, 8), "vtx").groupBy("p").agg(F.sum("w").cast("double").alias("load"), F.max("w").cast("double").alias("top"))
    return rows.agg(F.round(F.stddev_samp("load"), 6).alias("sd"), F.round(F.var_pop("load"), 6).alias("var"), F.round(F.corr("load", "top"), 6).alias("c"), F.round(F.regr_slope("load", "top"), 6).alias("slope"))


@query("SELECT s_suppkey, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER w2 AS INTEGER) AS rk, CAST(dense_rank() OVER w2 AS INTEGER) AS dr, CAST(ntile(4) OVER w AS INTEGER) AS nt, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd FROM supplier WINDOW w AS (ORDER BY s_acctbal, s_suppkey), w2 AS (PARTITION BY s_nationkey ORDER BY floor(s_acctbal / 1000))")
def op_rankings(s, d):
    w, w2 = Window.orderBy("s_acctbal", "s_suppkey"), Window.partitionBy("s_nationkey").orderBy(F.floor(F.col("s_acctbal") / 1000))
    return table(s, d, "supplier").select("s_suppkey", F.row_number().over(w).alias("rn"), F.rank().over(w2).alias("rk"), F.dense_rank().over(w2).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"))


@query(f"WITH {T.order_grid()} SELECT vtx, CAST(sum(w) OVER (PARTITION BY x ORDER BY vtx ROWS UNBOUNDED PRECEDING) AS BIGINT) AS run, CAST(sum(w) OVER (PARTITION BY x ORDER BY vtx ROWS BETWEEN 2 PRECEDING AND 1 FOLLOWING) AS BIGINT) AS slide, first_value(w) OVER (PARTITION BY x ORDER BY vtx) AS f, nth_value(w, 2) OVER (PARTITION BY x ORDER BY vtx ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM gv")
def op_running_weight(s, d):
    w = Window.partitionBy("x").orderBy("vtx")
    return C.order_grid(s, d)[0].select("vtx", F.sum("w").over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("run"), F.sum("w").over(w.rowsBetween(-2, 1)).alias("slide"), F.first("w").over(w).alias("f"), F.nth_value("w", 2).over(w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)).alias("second"))


def _epoch(ts: str):
    """Seconds since 1970 of a time without zone, as a double, whatever the session's zone."""
    day, second = F.datediff(F.col(ts), F.lit("1970-01-01")).cast("long"), F.expr(f"extract(SECOND FROM {ts})")
    return ((day * 24 + F.hour(ts)) * 60 + F.minute(ts)) * 60 + second.cast("double")


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(epoch(ts) AS BIGINT) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n FROM events")
def op_range_frame(s, d):
    # To the nearest second, halves to the even one, as the twin's cast does.
    w = Window.partitionBy("user_id").orderBy(F.rint(_epoch("ts")).cast("long")).rangeBetween(-86400, 0)
    return table(s, d, "events").select("event_id", F.count(F.lit(1)).over(w).alias("n"))


_MOVES = f"{T.order_grid()}, o AS (SELECT vtx, CAST(x // 4 AS INTEGER) AS p_from, CAST(y // 4 AS INTEGER) AS p_to, w FROM gv WHERE x // 4 <> y // 4)"


def _moves(s, d):
    gv, _ = C.order_grid(s, d)
    return R.plan_moves(gv, gv.select("vtx", F.expr("cast(x div 4 as int)").alias("p")), gv.select("vtx", F.expr("cast(y div 4 as int)").alias("p")))


@query(f"WITH {_MOVES} SELECT vtx AS root_id, p_from, p_to, w FROM o ORDER BY w DESC, vtx LIMIT 10")
def top_moves(s, d):
    return _moves(s, d).orderBy(F.desc("w"), "root_id").limit(10)


@query(f"WITH {_MOVES} SELECT vtx AS root_id, p_from, p_to, w FROM (SELECT *, row_number() OVER (PARTITION BY p_from, p_to ORDER BY w DESC, vtx) AS r FROM o) WHERE r <= 2")
def top_moves_per_pair(s, d):
    w = Window.partitionBy("p_from", "p_to").orderBy(F.desc("w"), "root_id")
    return _moves(s, d).withColumn("r", F.row_number().over(w)).filter("r <= 2").drop("r")


@query(f"WITH {_MOVES} SELECT vtx AS root_id, p_from, p_to, w FROM o")
def moves_plan_grid(s, d):
    return _moves(s, d)


@query(f"WITH {_MOVES} SELECT vtx AS root_id, w FROM o ORDER BY w DESC, vtx LIMIT 5 OFFSET 7")
def op_offset(s, d):
    return _moves(s, d).select("root_id", "w").orderBy(F.desc("w"), "root_id").offset(7).limit(5)


@query(f"WITH {T.NATION}, part AS (SELECT vtx, CAST(vtx % 4 AS INTEGER) AS p FROM gv), e AS (SELECT *, src * 25 + dst AS key FROM ge) SELECT CAST(coalesce(sum(e.w) FILTER (a.p <> b.p), 0) AS BIGINT) AS cut, count(*) AS edges FROM e JOIN part a ON a.vtx = src JOIN part b ON b.vtx = dst WHERE (key * 2654435761) % 4294967296 < 2147483648")
def sample_cut_estimate(s, d):
    from forestbalance.graph.core import with_parts

    gv, ge = C.nation_graph(s, d)
    own = O.sampled(ge.withColumn("key", F.col("src") * 25 + F.col("dst")), "key", 0.5)
    return with_parts(own, naive_partition(gv, 4)).agg(F.coalesce(F.sum(F.when(F.col("ps") != F.col("pd"), F.col("w"))), F.lit(0)).alias("cut"), F.count(F.lit(1)).alias("edges"))


_YEARS = "a AS (SELECT DISTINCT l_suppkey AS s, l_partkey % 50 AS p FROM lineitem WHERE year(l_shipdate) = 1996), b AS (SELECT DISTINCT l_suppkey AS s, l_partkey % 50 AS p FROM lineitem WHERE year(l_shipdate) = 1997)"


def _years(s, d):
    rows = table(s, d, "lineitem")
    of = lambda y: rows.filter((F.col("l_shipdate") >= F.expr(f"timestamp_ntz '{y}-01-01'")) & (F.col("l_shipdate") < F.expr(f"timestamp_ntz '{y + 1}-01-01'"))).select(F.col("l_suppkey").alias("s"), (F.col("l_partkey") % 50).alias("p")).distinct()
    return of(1996), of(1997)


@query(f"WITH {_YEARS} SELECT * FROM b EXCEPT SELECT * FROM a")
def edge_set_added(s, d):
    a, b = _years(s, d)
    return b.subtract(a)


@query(f"WITH {_YEARS} SELECT * FROM a EXCEPT SELECT * FROM b")
def edge_set_removed(s, d):
    a, b = _years(s, d)
    return a.subtract(b)


@query(f"WITH {_YEARS} SELECT * FROM a INTERSECT SELECT * FROM b")
def edge_set_common(s, d):
    a, b = _years(s, d)
    return a.intersect(b)


@query(f"WITH {_YEARS} SELECT s, p, count(*) AS n FROM (SELECT * FROM a UNION ALL SELECT * FROM b) GROUP BY 1, 2")
def edge_set_union(s, d):
    a, b = _years(s, d)
    return a.unionByName(b).groupBy("s", "p").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT CAST(k AS BIGINT) AS k, DATE '1995-01-01' + INTERVAL 1 MONTH * k AS month, CAST(date_diff('day', DATE '1995-01-01', CAST(DATE '1995-01-01' + INTERVAL 1 MONTH * k AS DATE)) AS INTEGER) AS days FROM range(24) t(k)")
def step_calendar(s, d):
    first = F.lit("1995-01-01").cast("date")
    month = F.add_months(first, F.col("id").cast("int"))
    return s.range(24).select(F.col("id").alias("k"), month.cast("timestamp_ntz").alias("month"), F.datediff(month, first).alias("days"))


@query("SELECT page_id, lower(split_part(url, '/', 3)) AS host, lpad(CAST(page_id AS VARCHAR), 6, '0') AS id, substr(md5(url), 1, 8) AS h, CAST(length(url) AS INTEGER) AS n, concat('p', page_id) AS name FROM pages")
def op_strings(s, d):
    return table(s, d, "pages").select("page_id", F.lower(F.split_part("url", F.lit("/"), F.lit(3))).alias("host"), F.lpad(F.col("page_id").cast("string"), 6, "0").alias("id"), F.substring(F.md5("url"), 1, 8).alias("h"), F.length("url").alias("n"), F.concat(F.lit("p"), "page_id").alias("name"))


@query("SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))), 5) AS norm FROM embeddings")
def vector_norms(s, d):
    sq = F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    return table(s, d, "embeddings").select("vec_id", F.round(F.sqrt(sq), 5).alias("norm"))


@query("SELECT vec_id, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS pos, round(CAST(embedding[1] AS DOUBLE), 6) AS f, CAST(list_position(list_transform(embedding, lambda x: x > 0), true) AS INTEGER) AS first_pos FROM embeddings")
def op_arrays(s, d):
    pos = F.transform("embedding", lambda x: x > 0)
    return table(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("pos"), F.round(F.element_at("embedding", 1).cast("double"), 6).alias("f"), F.array_position(pos, True).cast("int").alias("first_pos"))


@query("SELECT c_nationkey AS k, CAST(count(*) AS BIGINT) AS n FROM customer WHERE c_nationkey % 2 = 0 GROUP BY 1")
def op_maps(s, d):
    """Counts as a map, filtered and read back by key."""
    counts = table(s, d, "customer").groupBy("c_nationkey").agg(F.count(F.lit(1)).alias("n"))
    one = counts.agg(F.map_from_entries(F.collect_list(F.struct("c_nationkey", "n"))).alias("m")).select(F.map_filter("m", lambda k, v: k % 2 == 0).alias("m"))
    return one.select(F.explode(F.map_keys("m")).alias("k"), "m").select("k", F.element_at("m", F.col("k")).alias("n"))


@query("SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS w FROM events GROUP BY 1")
def events_json_weight(s, d):
    return table(s, d, "events").groupBy("event_type").agg(F.sum(F.from_json("props", "k long")["k"]).alias("w"))


@query("SELECT n_regionkey, CAST(min(n_nationkey) AS INTEGER) AS k, arg_min(n_name, n_nationkey) AS name FROM nation GROUP BY 1")
def op_structs(s, d):
    return table(s, d, "nation").groupBy("n_regionkey").agg(F.min(F.struct(F.col("n_nationkey").alias("k"), F.col("n_name").alias("name"))).alias("m")).select("n_regionkey", "m.k", "m.name")


@query(f"WITH {T.NATION}, part AS (SELECT vtx, CAST(vtx % 4 AS INTEGER) AS p FROM gv) SELECT {T.CUT} AS cut")
def sql_cut_view(s, d):
    gv, ge = C.nation_graph(s, d)
    return surface.cut_view(s, ge, naive_partition(gv, 4))


@query("SELECT round(max(n) / avg(n) - 1, 9) AS epsilon FROM (SELECT count(*) AS n FROM lineitem GROUP BY l_suppkey % 8)")
def udaf_imbalance(s, d):
    loads = table(s, d, "lineitem").groupBy(F.col("l_suppkey") % 8).agg(F.count(F.lit(1)).alias("n"))
    return loads.groupBy().agg(surface.load_deviation("n").alias("e")).select(F.round("e", 9).alias("epsilon"))


@query(f"WITH {T.order_grid()} SELECT vtx, CAST(3 * w AS BIGINT) AS w FROM gv")
def map_in_arrow_weights(s, d):
    return surface.scaled_weights(C.order_grid(s, d)[0], 3)


@query("SELECT CAST(256 AS BIGINT) AS cells, true AS bijective, true AS continuous")
def udf_space_curve(s, d):
    """A Hilbert curve visits every cell once, each next to the one before."""
    cells = C.spine(s, 16).withColumn("h", surface.space_curve(4)("x", "y"))
    w = Window.orderBy("h")
    step = F.abs(F.col("x") - F.lag("x").over(w)) + F.abs(F.col("y") - F.lag("y").over(w))
    return cells.withColumn("s", step).agg(F.count(F.lit(1)).alias("cells"), ((F.count_distinct("h") == 256) & (F.min("h") == 0) & (F.max("h") == 255)).alias("bijective"), F.bool_and(F.coalesce(F.col("s") == 1, F.lit(True))).alias("continuous"))


@query("SELECT true AS smaller_cut, true AS balanced")
def curve_partition_grid(s, d):
    from forestbalance.plans.queries_methods import _quality

    gv, ge = C.order_grid(s, d)
    return _quality(gv, ge, surface.curve_partition(gv, 8, 4), 8)


@query("WITH n AS (SELECT 'n' || n_nationkey AS node, NULL AS parent FROM nation UNION ALL SELECT 'c' || c_custkey, 'n' || c_nationkey FROM customer UNION ALL SELECT 'o' || o_orderkey, 'c' || o_custkey FROM orders) SELECT node FROM n WHERE node NOT IN (SELECT parent FROM n WHERE parent IS NOT NULL)")
def forest_leaves(s, d):
    """Nodes of the trade forest that are nobody's parent."""
    nodes = C.forest_rows(s, d)
    return nodes.join(nodes.select(F.col("parent").alias("node")), "node", "left_anti").select("node")
