"""SQL surface and user functions."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from forestbalance.functions.fields import hilbert_key


def register_sql(spark: SparkSession) -> None:
    """Temporary SQL functions: moved and crosses for rows, cut_of and loads_of as table functions over views ge, gv and part."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION crosses(a INT, b INT) RETURNS BOOLEAN RETURN a <> b")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION moved_weight(a INT, b INT, w BIGINT) RETURNS BIGINT RETURN CASE WHEN a <> b THEN w ELSE 0 END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION grid_estimate(p INT, m DOUBLE) RETURNS DOUBLE RETURN m * (sqrt(p) - 1)")


def cut_view(spark: SparkSession, ge: DataFrame, part: DataFrame) -> DataFrame:
    """Cut size in SQL over views."""
    ge.createOrReplaceTempView("fb_ge")
    part.createOrReplaceTempView("fb_part")
    register_sql(spark)
    return spark.sql("SELECT CAST(coalesce(sum(e.w), 0) AS BIGINT) AS cut FROM fb_ge e JOIN fb_part a ON a.vtx = e.src JOIN fb_part b ON b.vtx = e.dst WHERE crosses(a.p, b.p)")


def space_curve(bits: int):
    """Pandas function of two integer columns: position on a Hilbert curve, which no built-in function gives."""

    @pandas_udf(T.LongType())
    def position(x: pd.Series, y: pd.Series) -> pd.Series:
        return pd.Series(hilbert_key(x.to_numpy(), y.to_numpy(), bits))

    return position


@pandas_udf(T.DoubleType())
def load_deviation(w: pd.Series) -> float:
    """Grouped aggregate: largest load over the mean, less one."""
    return float(w.max() / w.mean() - 1)


@udtf(returnType=T.StructType([T.StructField("a", T.LongType()), T.StructField("b", T.LongType())]))
class TriangleSides:
    """The three sides of a triangle, ends in order."""

    def eval(self, u: int, v: int, w: int):
        for a, b in ((u, v), (v, w), (u, w)):
            yield min(a, b), max(a, b)


def scaled_weights(gv: DataFrame, factor: int) -> DataFrame:
    """Weights times a factor, batch by batch in Arrow."""
    import pyarrow as pa
    import pyarrow.compute as pc

    def run(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("vtx"), pc.multiply(b.column("w"), factor)], names=["vtx", "w"])

    return gv.select("vtx", "w").mapInArrow(run, "vtx long, w long")


def curve_partition(gv: DataFrame, p: int, bits: int) -> DataFrame:
    """Equal weight shares along a Hilbert curve: the placement by a space-filling curve."""
    from forestbalance.operators.relational import global_order

    keyed = gv.withColumn("h", space_curve(bits)("x", "y"))
    total = keyed.agg(F.sum("w").alias("t")).withColumn("k", F.lit(1))
    run = global_order(keyed, "h", "vtx", weight="w").withColumn("k", F.lit(1)).join(total, "k")
    return run.select("vtx", F.least(F.expr(f"cast(before * {p} div t as int)"), F.lit(p - 1)).alias("p"))
