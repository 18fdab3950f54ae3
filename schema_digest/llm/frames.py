"""Small helpers between DataFrames and Arrow batches."""

from __future__ import annotations

import os
import tempfile

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def carried(df: DataFrame, keep: list[str] | None, text: str = "text") -> DataFrame:
    """(row, text): the columns to hand on in one struct, so that no name can clash, and the text to work on.

    keep: the columns of `row`; all if None. A text that is null is empty.
    """
    names = df.columns if keep is None else keep
    return df.select(F.struct(*[df[f"`{c}`"] for c in names]).alias("row"), F.coalesce(df[text].cast("string"), F.lit("")).alias("text"))


def with_row(df: DataFrame, *columns: str) -> str:
    """The schema of `df`'s row followed by the given columns, for mapInArrow."""
    return ", ".join([f"row {df.schema['row'].dataType.simpleString()}", *columns])


def read(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def bytes_of(df: DataFrame) -> int:
    """Spark's own estimates of the sizes of a plan's inputs; for a scan, that is the size of its files."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    return sum(int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size()))


def shards_for(df: DataFrame, shard_bytes: int, text: str = "text") -> int:
    """How many shards the texts need; where Spark doesn't know the size of an input, the texts are measured."""
    size = bytes_of(df)
    if size >= 1 << 50:
        size = (df.agg(F.sum(F.octet_length(text))).first()[0] or 0) // 2
    return max(1, -(-size // shard_bytes))


def shared_folder(spark: SparkSession) -> str:
    """The folder that the cluster names for checkpoints; only in local mode, where there is but one machine, a temporary one."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    current = spark.sparkContext._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return current.get()
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all machines share")
    return os.path.join(tempfile.gettempdir(), "schema_digest_shared")


def checkpointed(df: DataFrame) -> DataFrame:
    """df.checkpoint() in the shared folder."""
    context = df.sparkSession.sparkContext
    if context._jsc.sc().getCheckpointDir().isEmpty():
        context.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint()


def batch(schema: pa.Schema, *columns: object) -> pa.RecordBatch:
    arrays = [c if isinstance(c, pa.Array) else pa.array(c, type=f.type) for c, f in zip(columns, schema, strict=True)]
    return pa.RecordBatch.from_arrays(arrays, schema=pa.schema([pa.field(f.name, a.type) for f, a in zip(schema, arrays, strict=True)]))


def sha(column: Column | str) -> Column:
    return F.sha2(F.col(column) if isinstance(column, str) else column, 256)
