"""Tables written between jobs, in the folder that all executors share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: list[str] = []
_written: set[str] = set()


def folder(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``; a temporary folder only where that is unset."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not _own:
        made = tempfile.mkdtemp(prefix="tradeoff_ranges_")
        atexit.register(shutil.rmtree, made, ignore_errors=True)
        _own.append("file://" + made)
    return _own[0]


def new_path(spark: SparkSession, name: str) -> str:
    _written.add(key := uuid.uuid4().hex)
    return f"{folder(spark)}/tables/{key}/{name}"


def is_own(file: str) -> bool:
    """Whether a file belongs to a table that this process wrote with ``saved``."""
    parts = file.split("/")
    return len(parts) > 3 and parts[-4] == "tables" and parts[-3] in _written


def saved(df: DataFrame, name: str) -> DataFrame:
    """``df`` written as Parquet and read again."""
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
