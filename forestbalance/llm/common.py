"""Shared plumbing of the training-data operators: shared-folder materialisation and Arrow row mapping."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space as the contracts define it.
SPACE = r"[\x20\x09-\x0D]"
#: Rows of an Arrow batch turned into Python objects at a time.
SLICE = 128


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir`` of the session.

    Only a local session without that setting gets a temporary folder of its own.
    """
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if path:
        return path.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    path = tempfile.mkdtemp(prefix="forestbalance-")
    atexit.register(shutil.rmtree, path, ignore_errors=True)
    spark.sparkContext.setCheckpointDir(path)
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def materialise(df: DataFrame, label: str, instead_of: DataFrame | None = None) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: lineage is cut and executors may be lost.

    ``instead_of``: an earlier result of this function that only ``df`` still needed; its files go once ``df`` is written.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    if instead_of is not None:
        old = spark._jvm.org.apache.hadoop.fs.Path(instead_of.written_at)
        old.getFileSystem(spark._jsc.hadoopConfiguration()).delete(old, True)
    back = spark.read.schema(df.schema).parquet(path)
    back.written_at = path
    return back


def text_bytes(name: str = "text") -> Column:
    """UTF-8 bytes of a text column, null read as empty."""
    return F.coalesce(F.col(name), F.lit("")).cast("binary")


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_slices(column: pa.Array, most: int) -> Iterator[tuple[int, int]]:
    """(first row, rows) of slices of at most ``most`` bytes of text, or of one row that has more; null has none."""
    size = pc.fill_null(pc.binary_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    ends, at = np.cumsum(size), 0
    while at < len(size):
        past = (ends[at - 1] if at else 0) + most
        end = max(at + 1, int(np.searchsorted(ends, past, "right")))
        yield at, end - at
        at = end


def map_rows(df: DataFrame, source: Column, worker: Callable[[], Callable[[list], list[tuple]]], fields: list[tuple[str, str, pa.DataType]], most: int | None = None) -> DataFrame:
    """Append columns computed from one column, a slice of rows at a time: SLICE rows, or of a text column ``most`` bytes.

    ``worker()`` runs once per task and returns a function from a list of values to a list of tuples, one field each.
    Columns of ``df`` with the name of an appended field are replaced.
    """
    names = [f[0] for f in fields]
    kept = [c for c in df.columns if c not in names]
    given = "__given"
    while given in kept:
        given += "_"
    frame = df.select(*(F.col(f"`{c}`") for c in kept), source.alias(given))
    schema = ", ".join([*(f"`{f.name}` {f.dataType.simpleString()}" for f in frame.schema.fields[:-1]), *(f"`{n}` {t}" for n, t, _ in fields)])
    types = [f[2] for f in fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        act = worker()
        for batch in batches:
            last = batch.column(batch.num_columns - 1)
            for at, n in text_slices(last, most) if most else ((k, SLICE) for k in range(0, batch.num_rows, SLICE)):
                part = batch.slice(at, n)
                rows = act(part.column(part.num_columns - 1).to_pylist())
                made = [pa.array(list(col), type=t) for col, t in zip(zip(*rows), types)]
                yield pa.RecordBatch.from_arrays([*part.columns[:-1], *made], names=[*kept, *names])

    return frame.mapInArrow(run, schema)

