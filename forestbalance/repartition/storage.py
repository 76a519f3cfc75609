"""Rows of trees, laid out by shard, with versions: a crash between two steps loses nothing and shows nothing twice.

Rows are written in segments, one for each version, inside them by shard. ``homes`` says for each root its shard and the
first segment that counts (``since``): earlier rows of a root that was moved or replaced are dead. A version exists once its
``homes`` are written whole, which is the last step; what an unfinished version left behind is overwritten by the next try.
One writer at a time.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from forestbalance.shared import cut_lineage


def version(spark: SparkSession, path: str) -> int:
    """The newest version that is whole, -1 if there is none."""
    spot = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/homes/v=*/_SUCCESS")
    found = spot.getFileSystem(spark._jsc.hadoopConfiguration()).globStatus(spot)
    return max((int(f.getPath().getParent().getName()[2:]) for f in found), default=-1) if found else -1


def homes(spark: SparkSession, path: str, root: str = "root_id", shard: str = "shard") -> DataFrame:
    """(root, shard, since) of the newest version."""
    now = version(spark, path)
    if now < 0:
        raise FileNotFoundError(f"no whole version in {path}")
    return spark.read.parquet(f"{path}/homes/v={now}").select(root, shard, "since")


def _commit(path: str, number: int, rows: DataFrame, known: DataFrame, shard: str) -> None:
    rows.write.mode("overwrite").partitionBy(shard).parquet(f"{path}/rows/seg={number}")
    known.write.mode("overwrite").parquet(f"{path}/homes/v={number}")


def write_shards(rows: DataFrame, path: str, shard: str = "shard", root: str = "root_id") -> None:
    """Begin anew with rows whose roots each lie in one shard; an old table at the path is hidden from now on."""
    number = version(rows.sparkSession, path) + 1
    known = rows.groupBy(root).agg(F.min(shard).alias(shard), F.count_distinct(shard).alias("__n"))
    whole = F.when(F.col("__n") > 1, F.raise_error(F.lit("a root lies in two shards")).cast("int")).otherwise(F.lit(number)).alias("since")
    _commit(path, number, rows, cut_lineage(known.select(root, shard, whole), "homes"), shard)


def read_shards(spark: SparkSession, path: str, root: str = "root_id", shard: str = "shard") -> DataFrame:
    """The rows that count, with their shard."""
    now = version(spark, path)
    known = homes(spark, path, root, shard).select(F.col(root).alias("__root"), F.col(shard).alias("__shard"), "since")
    rows = spark.read.option("basePath", f"{path}/rows").parquet(f"{path}/rows").filter(F.col("seg") <= now)
    live = rows.join(known, (F.col(root) == F.col("__root")) & (F.col("seg") >= F.col("since")))
    return live.drop("__root", "__shard", "since", "seg")


def migrate_storage(spark: SparkSession, path: str, moves: DataFrame, shard: str = "shard", root: str = "root_id") -> None:
    """Move trees (root_id, p_from, p_to): only rows of moved roots are read, from the shards that they leave, and written."""
    sources = [r[0] for r in moves.select("p_from").distinct().collect()]
    names = moves.select(F.col("root_id").alias("__moved"), F.col("p_to").alias("__to"))
    number = version(spark, path) + 1
    rows = read_shards(spark, path, root, shard).filter(F.col(shard).isin(sources))
    moved = rows.join(names, F.col(root) == F.col("__moved")).withColumn(shard, F.col("__to")).drop("__moved", "__to")
    old = homes(spark, path, root, shard).join(names, F.col(root) == F.col("__moved"), "left")
    new = old.select(root, F.coalesce("__to", shard).alias(shard), F.when(F.col("__moved").isNotNull(), number).otherwise(F.col("since")).alias("since"))
    _commit(path, number, moved, new, shard)


def append_rows(spark: SparkSession, path: str, rows: DataFrame, shard: str = "shard", root: str = "root_id") -> None:
    """New rows (without shard) join their roots; roots that are not there yet go by their id's hash."""
    number = version(spark, path) + 1
    old = homes(spark, path, root, shard)
    wide = old.agg(F.max(shard)).first()[0] or 0
    fresh = rows.select(root).distinct().join(old, root, "left_anti").select(root, F.pmod(F.xxhash64(root), F.lit(wide + 1)).cast("int").alias(shard), F.lit(number).alias("since"))
    known = cut_lineage(old.unionByName(fresh), "homes")
    _commit(path, number, rows.join(known.select(root, shard), root), known, shard)


def replace_roots(spark: SparkSession, path: str, rows: DataFrame, touched: DataFrame, shard: str = "shard", root: str = "root_id") -> None:
    """Roots of ``touched`` hold ``rows`` (without shard) from now on and stay in their shards: adaptation in place."""
    number = version(spark, path) + 1
    names = touched.select(F.col(root).alias("__new")).distinct()
    old = homes(spark, path, root, shard).join(names, F.col(root) == F.col("__new"), "left")
    known = cut_lineage(old.select(root, shard, F.when(F.col("__new").isNotNull(), number).otherwise(F.col("since")).alias("since")), "homes")
    own = rows.join(names, F.col(root) == F.col("__new"), "left_semi").join(known.select(root, shard), root)
    _commit(path, number, own, known, shard)
