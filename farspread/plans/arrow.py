"""Arrow helpers: map and group functions that exchange record batches with numpy code."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import StructType, _parse_datatype_string


def _schema(kind: str | StructType) -> pa.Schema:
    return to_arrow_schema(_parse_datatype_string(kind) if isinstance(kind, str) else kind)


def _column(x, kind: pa.DataType) -> pa.Array:
    if isinstance(x, pa.ChunkedArray):
        x = x.combine_chunks()
    if not isinstance(x, pa.Array):
        x = pa.array(x, from_pandas=False)
    return x if x.type == kind else x.cast(kind)


#: Bytes of coordinates that are packed at once: sets made of texts take many times as much.
PACK_BYTES = 4 << 20


def cut(batch: pa.RecordBatch, most: int) -> Iterator[pa.RecordBatch]:
    """A batch in slices of about `most` bytes."""
    step = max(1, batch.num_rows // max(1, -(-batch.nbytes // most)))
    for lo in range(0, batch.num_rows, step):
        yield batch.slice(lo, step)


def map_arrow(df: DataFrame, fn: Callable[[pa.RecordBatch], dict | None], schema: str | StructType, most: int | None = None) -> DataFrame:
    """mapInArrow; fn turns one batch, or a slice of `most` bytes of it, into a dict of columns."""
    arrow = _schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (part for b in batches for part in (cut(b, most) if most else [b])):
            if b.num_rows and (out := fn(b)) is not None:
                yield pa.RecordBatch.from_arrays([_column(out[f.name], f.type) for f in arrow], schema=arrow)

    return df.mapInArrow(run, schema)


def group_arrow(df: DataFrame, keys: list, fn: Callable[[pa.Table], dict], schema: str | StructType) -> DataFrame:
    arrow = _schema(schema)

    def run(table: pa.Table) -> pa.Table:
        out = fn(table)
        return pa.Table.from_arrays([_column(out[f.name], f.type) for f in arrow], schema=arrow)

    return df.groupBy(*keys).applyInArrow(run, schema)


def shared_folder(spark: SparkSession, name: str) -> str:
    """A fresh folder below spark.checkpoint.dir; a temporary one only in local mode, where all tasks see it."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = os.path.join(tempfile.gettempdir(), "farspread-shared")
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def drop_at_exit(spark: SparkSession, path: str) -> None:
    """Have the store delete an intermediate folder when the application ends: results are read from it until then."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(at)


def stored(df: DataFrame, name: str = "points") -> DataFrame:
    """Write to the shared folder and read back: cuts lineage between rounds, survives lost executors."""
    spark, path = df.sparkSession, shared_folder(df.sparkSession, name)
    df.write.parquet(path)
    drop_at_exit(spark, path)
    return spark.read.schema(df.schema).parquet(path)


def stored_with(df: DataFrame, name: str, **metrics: Column) -> tuple[DataFrame, dict]:
    """The same, with aggregates of the rows taken in the job that writes them."""
    seen = Observation()
    out = stored(df.observe(seen, *[c.alias(n) for n, c in metrics.items()]), name)
    return out, seen.get
