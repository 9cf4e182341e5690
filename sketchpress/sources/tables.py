"""Reading and writing tables and sketches."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchpress.operators.wire import unpack


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def write_clustered(clustered: DataFrame, path: str, by: list[str]) -> None:
    """Compressed sketches as Parquet, a folder for each period and device, so that a query reads what it asks alone. What
    path held before is replaced."""
    clustered.write.mode("overwrite").partitionBy(*by).parquet(path)


def read_clustered(spark: SparkSession, path: str) -> DataFrame:
    """(its columns, pos, ind, cluster_id, val): every counter of sketches that travelled (a column packed), with filters on
    period and device reaching the folders."""
    spark.udtf.register("sketch_cells_of", F.udtf(_Cells, returnType="pos int, ind int, cluster_id int, val double"))
    return spark.sql("SELECT s.* EXCEPT (packed), c.* FROM {sent} s, LATERAL sketch_cells_of(s.packed) c", sent=spark.read.parquet(path))


class _Cells:
    def eval(self, packed: bytes):
        indicators, reps, lam, _ = unpack(bytes(packed))
        for pos, ind in enumerate(indicators.tolist()):
            yield pos, ind, pos // lam + 1 + ind, float(reps[pos // lam + ind])


def read_text_table(spark: SparkSession, path: str, schema: str, form: str = "csv") -> DataFrame:
    """A CSV (with a header) or JSON table of a given schema; rows that don't parse raise."""
    return spark.read.schema(schema).option("header", "true").option("mode", "FAILFAST").option("escape", '"').format(form).load(path)


def event_stream(spark: SparkSession, folder: str) -> DataFrame:
    """The events as a stream of files; watermarks need instants, so ts is one of the session's time zone."""
    schema = table(spark, folder, "events").schema
    return spark.readStream.schema(schema).option("pathGlobFilter", "events*.parquet").parquet(folder).withColumn("ts", F.col("ts").cast("timestamp"))
