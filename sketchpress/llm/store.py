"""Intermediate tables in the folder that all executors share, and rows passed through Arrow functions."""

from __future__ import annotations

import gc
import tempfile
import uuid
import weakref
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T


#: Rows that a function sees at once, to bound what it holds.
ROWS = 512


def shared_folder(spark: SparkSession) -> str:
    """The folder the session names in spark.checkpoint.dir; a local one only where none is set and all runs on this machine."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="sketchpress-"))
        named = spark.sparkContext.getCheckpointDir()
    return named.rstrip("/")


def kept(df: DataFrame) -> DataFrame:
    """The rows written to the shared folder and read again: lineage ends here, and a lost executor costs nothing."""
    path = f"{shared_folder(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    table = df.sparkSession.read.schema(df.schema).parquet(path)
    _PATHS[id(table)] = path
    weakref.finalize(table, _PATHS.pop, id(table), None)
    return table


_PATHS: dict[int, str] = {}


def dropped(*tables: DataFrame) -> None:
    """Delete tables that kept() wrote and that nothing will read again. Other tables are left alone."""
    for table in tables:
        if path := _PATHS.pop(id(table), None):
            system, inner = hadoop_path(table.sparkSession, path)
            system.delete(inner, True)


def release(spark: SparkSession) -> None:
    """Free the shuffle files that no table needs any more: Spark deletes them once the driver has collected their plans."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def hadoop_path(spark: SparkSession, path: str):
    """(file system, path) of the JVM."""
    inner = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return inner.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()), inner


def make_folder(spark: SparkSession, path: str) -> None:
    system, inner = hadoop_path(spark, path)
    system.mkdirs(inner)


def open_folder(path: str) -> tuple[pafs.FileSystem, str]:
    """(file system, path within it) for a task's own reads and writes."""
    return pafs.FileSystem.from_uri(path) if "://" in path or path.startswith("file:") else (pafs.LocalFileSystem(), path)


def write_shared(spark: SparkSession, name: str, data: bytes) -> str:
    """Write a file of this name to the shared folder, whatever file system that is on; gives its path."""
    system, path = hadoop_path(spark, f"{shared_folder(spark)}/{name}")
    stream = system.create(path, True)
    try:
        stream.write(data)
    finally:
        stream.close()
    return path.toString()


def fresh(df: DataFrame, *names: str) -> list[str]:
    """These names, lengthened until no column of df has them, whatever the case."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def without(df: DataFrame, names: list[str]) -> DataFrame:
    """df less the columns of these names, whatever their case."""
    lowered = {n.lower() for n in names}
    return df.select(*[df[f"`{c}`"] for c in df.columns if c.lower() not in lowered])


def append_columns(df: DataFrame, fields: list[T.StructField], make: Callable[[], Callable[[pa.RecordBatch], list[pa.Array]]]) -> DataFrame:
    """df with columns computed from whole Arrow batches; input columns of the same names are replaced.

    make runs once in each task and gives the function from a batch to the new columns.
    """
    base = without(df, [f.name for f in fields])
    schema = T.StructType([*base.schema.fields, *fields])
    names = [f.name for f in schema.fields]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        compute = make()
        for whole in batches:
            for at in range(0, whole.num_rows, ROWS):
                batch = whole.slice(at, ROWS)
                yield pa.RecordBatch.from_arrays([*batch.columns, *compute(batch)], names=names)

    return base.mapInArrow(run, schema)


def sorted_runs(batches: Iterator[pa.RecordBatch], names: list[str]) -> Iterator[pa.RecordBatch]:
    """Sorted batches cut anew, so that rows of one value of the first column stay together."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        key = batch.column(names[0]).to_numpy()
        if key[0] == key[-1] and held and held[-1].column(names[0])[0].as_py() == key[0]:
            held.append(batch)
            continue
        cut = int(np.searchsorted(key, key[-1]))  # the last run may go on in the next batch
        if held or cut:
            yield pa.concat_batches([*held, batch.slice(0, cut)])
        held = [batch.slice(cut)]
    if held:
        yield pa.concat_batches(held)
