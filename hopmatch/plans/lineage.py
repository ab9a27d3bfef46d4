"""Cutting lineage: loops write their state to the folder that all executors share."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own: list[str] = []
_written: list[str] = []
#: Rows up to which a small table is sent to every task.
BROADCAST_ROWS = 200_000


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session. Only a local master may do without: it gets a new temporary folder; on a
    cluster, executors would not see that."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not where:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        if not _own:
            _own.append("file://" + tempfile.mkdtemp(prefix="hopmatch-"))
        where = _own[0]
    return where.rstrip("/")


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as a Parquet table and read it back: the plan restarts here, and a lost executor costs a reread."""
    path = f"{shared_dir(df.sparkSession)}/hopmatch/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _written.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def discard(spark: SparkSession, since: int = 0) -> int:
    """Delete the intermediate tables written after the first ``since`` ones; returns how many are left. For callers that
    have written their own result: frames that rest on a deleted table can't be read any more."""
    jvm = spark.sparkContext._jvm
    for path in _written[since:]:
        where = jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    del _written[since:]
    return len(_written)


def counted(df: DataFrame, name: str) -> tuple[DataFrame, int]:
    """A written table and its rows."""
    out = materialise(df, name)
    return out, out.count()


def sent(df: DataFrame, rows: int) -> DataFrame:
    """``df`` to be broadcast if it has few enough rows, else joined by a shuffle."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def unsent(df: DataFrame, rows: int) -> DataFrame:
    """``df``, which is never broadcast if it has more than a few rows: neither its files' size nor that of what it is made
    from tells how many rows the driver would hold."""
    return df if rows <= BROADCAST_ROWS else df.hint("merge")
