"""Lineage cuts in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame


_stored: list[tuple] = []


def _shared(df: DataFrame) -> str:
    """The shared folder; where none is set (in tests) one is made."""
    context = df.sparkSession.sparkContext
    if not context.getCheckpointDir():
        context.setCheckpointDir(context.getConf().get("spark.checkpoint.dir") or tempfile.mkdtemp(prefix="shared-"))
    return context.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """A reliable checkpoint."""
    _shared(df)
    return df.checkpoint()


def store(df: DataFrame) -> DataFrame:
    """The same for a large table, as compressed columns of which later steps read only what they need; removed when the
    driver's process ends."""
    path = f"{_shared(df).rstrip('/')}/trips-{uuid.uuid4().hex[:12]}"
    if not _stored:
        atexit.register(_clean)
    _stored.append((df.sparkSession, path))
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def _clean() -> None:
    for spark, path in _stored:
        try:
            jvm = spark.sparkContext._jvm
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
        except Exception:  # noqa: BLE001  the session may be gone; nothing depends on this
            return
