"""Intermediate tables in the folder that the whole cluster shares.

An iterative or multi-pass operator cuts its lineage by writing a table and
reading it again, so a lost executor costs a re-read, never a replay of the loop.
"""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

HOT_SHARE = 1000


def shared_dir(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``; where it is unset, a temporary one in local mode (tests), else an error."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path:
        path = spark.sparkContext.getCheckpointDir()
    if not path and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all machines of the cluster share")
    if not path:
        path = "file://" + tempfile.mkdtemp(prefix="hdvec-")
        spark.sparkContext.setCheckpointDir(path)
    return path.rstrip("/")


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/hdvec/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str = "table") -> DataFrame:
    """Write ``df`` as Parquet into the shared folder and return the reader of it."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def join_hot(rows: DataFrame, groups: DataFrame, keys: list[str], size_col: str, how: str = "inner") -> DataFrame:
    """Join each row to the one row of its group, however large single groups are.

    ``groups`` has one row per key and its row count in ``size_col``. Groups with more
    than 1/1000 of all rows are at most 1000, a bound that does not grow with the
    data, so they are broadcast; the many small groups meet their rows in a shuffle.
    Both inputs are read twice: pass stored tables. ``how``: inner or left_semi.
    """
    total = groups.agg(F.sum(size_col)).first()[0] or 0
    is_hot = F.col(size_col) * HOT_SHARE > F.lit(total)
    hot, cold = groups.where(is_hot), groups.where(~is_hot)
    hot_part = rows.join(F.broadcast(hot), keys, how)
    cold_part = rows.join(F.broadcast(hot.select(*keys)), keys, "left_anti").join(cold, keys, how)
    return hot_part.unionByName(cold_part)
