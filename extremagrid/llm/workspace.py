"""Tables written between the steps of an operator, in the folder that all executors share."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shared import fresh_path, shared_dir, written

__all__ = ["delete", "fresh_path", "numbered", "private", "shared_dir", "written"]


def private(frame: DataFrame, name: str) -> str:
    """A column name that `frame` does not have, whatever the case."""
    taken = {c.lower() for c in frame.columns}
    name = f"_{name}"
    while name.lower() in taken:
        name = f"_{name}"
    return name


def numbered(docs: DataFrame) -> tuple[DataFrame, str]:
    """`docs` with a unique number for each row, and that column's name.

    The rows are written once with their numbers. Two plans over `docs` itself would number rows anew,
    each in its own order after an exchange, and so could not be joined.
    """
    uid = private(docs, "uid")
    return written(docs.withColumn(uid, F.monotonically_increasing_id()), "numbered"), uid


def delete(spark: SparkSession, path: str) -> None:
    """Remove a path through Hadoop's file systems, so that remote stores work too."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
