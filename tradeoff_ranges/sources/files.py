"""Grids and results in files: declared schemas, no inference, partitioned by dataset."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

GRID_SCHEMA = "ds string, t timestamp, x long, y long"
FORMATS = {"parquet": {}, "orc": {}, "json": {}, "csv": {"header": "true"}}


def read_grids(spark: SparkSession, path: str, form: str = "parquet", schema: str = GRID_SCHEMA) -> DataFrame:
    return spark.read.schema(schema).options(**FORMATS[form]).format(form).load(path)


def write_grids(grids: DataFrame, path: str, form: str = "parquet", by_ds: bool = False) -> None:
    writer = grids.write.options(**FORMATS[form]).format(form)
    (writer.partitionBy("ds") if by_ds else writer).save(path)


def read_grid_table(spark: SparkSession, name: str) -> DataFrame:
    """A catalog table or view with the grid columns."""
    return spark.table(name).select("ds", "t", "x", "y")


def stream_grids(spark: SparkSession, path: str, form: str = "parquet", schema: str = GRID_SCHEMA, files_per_trigger: int = 100) -> DataFrame:
    return spark.readStream.schema(schema).options(**FORMATS[form]).option("maxFilesPerTrigger", files_per_trigger).format(form).load(path)


def write_columns(columns: DataFrame, path: str, block: int = 512) -> None:
    """Loss columns by blocks of range ends, so that a later read of some ends prunes files."""
    columns.withColumn("block", F.floor(F.col("i") / block).cast("int")).write.partitionBy("block").parquet(path)


def read_columns(spark: SparkSession, path: str, first: int = 1, block: int = 512) -> DataFrame:
    """The columns from range end ``first`` on."""
    rows = spark.read.parquet(path).where((F.col("block") >= first // block) & (F.col("i") >= first))
    return rows.select(F.col("i").cast("long").alias("i"), "loss", "merges")
