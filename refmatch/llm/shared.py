"""What the operators share: the cluster's folder for intermediate tables and Arrow row mapping."""

from __future__ import annotations

import atexit
import os
import shutil
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from refmatch.shipping import map_arrow

_made: list[str] = []


def work_folder(spark: SparkSession) -> str:
    """The folder that all executors share, as the session names it; an own local one only where none is named."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    return (named or f"/tmp/checkpoints/refmatch-{os.getpid()}").rstrip("/")


def new_path(spark: SparkSession, name: str) -> str:
    path = f"{work_folder(spark)}/{name}-{uuid.uuid4().hex[:12]}"
    _made.append(path)
    return path


@atexit.register
def _forget() -> None:
    for path in _made:
        plain = path.removeprefix("file://")
        if plain.startswith("/"):
            shutil.rmtree(plain, ignore_errors=True)


def written(df: DataFrame, name: str) -> DataFrame:
    """The rows as a table in the shared folder: it cuts lineage and outlives executors."""
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def input_bytes(docs: DataFrame) -> int:
    """Size of the tables that docs are read from; 0 for those of unknown size, as rows of the driver have."""
    leaves = docs._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = (int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size()))
    return sum(n for n in sizes if n < 1 << 60)


def hash_share(key: Column) -> Column:
    """A number from 0 to 1 by a hash of key, fine enough to pick a bounded sample of any number of rows."""
    h = F.xxhash64(key)
    return (F.pmod(h, F.lit(1 << 20)) + F.pmod(F.shiftright(h, 20), F.lit(1 << 32)) / F.lit(float(1 << 32))) / F.lit(float(1 << 20))


def with_text(docs: DataFrame, keep: list[str], *more: Column) -> tuple[DataFrame, str]:
    """Columns keep of docs with the text, and its name there: a text that is kept anyway goes to Python once."""
    if "text" in keep:
        return docs.select(*keep, *more), "text"
    return docs.select(*keep, F.col("text").alias("__text"), *more), "__text"


Fields = list[tuple[str, T.DataType, pa.DataType]]


def map_rows(df: DataFrame, keep: list[str], added: Fields, make: Callable[[], Callable[[pa.RecordBatch], Iterator[tuple[pa.RecordBatch, list]]]]) -> DataFrame:
    """Columns keep of each row with added ones behind them.

    make() runs once per task and gives a function from a batch to slices of it,
    each with the values of the added columns.
    """
    schema = T.StructType([*(df.schema[c] for c in keep), *(T.StructField(n, t) for n, t, _ in added)])
    names, kinds = [*keep, *(n for n, _, _ in added)], [k for _, _, k in added]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        step = make()
        for batch in batches:
            for part, values in step(batch):
                columns = [part.column(part.schema.get_field_index(c)) for c in keep]
                columns += [pa.array(v, type=k) for v, k in zip(values, kinds, strict=True)]
                yield pa.RecordBatch.from_arrays(columns, names=names)

    return map_arrow(df, run, schema)
