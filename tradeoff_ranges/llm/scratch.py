"""Tables written between steps, in the folder that all executors share, and removed again."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .. import storage
from ..storage import saved  # noqa: F401


def unused(df: DataFrame, name: str) -> str:
    """``name``, made longer until no column is called so."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def dropped(*tables: DataFrame) -> None:
    """Removes written tables that nothing will read again; what ``saved`` didn't write stays."""
    for df in tables:
        for name in df.inputFiles()[:1]:
            if storage.is_own(name):
                path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(name).getParent()
                path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
