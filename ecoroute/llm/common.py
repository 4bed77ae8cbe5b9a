"""What the text operators share: the shared folder, lineage cuts, word rules."""

from __future__ import annotations

import atexit
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value: white space between words, as a character class and as a trim set.
SPACE_CLASS = r"[\x20\x09-\x0D]"
SPACES = " \t\n\x0b\f\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

_written: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``; on a single machine, as in tests, one of our own."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = tempfile.mkdtemp(prefix="shared-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def fresh_path(spark: SparkSession, label: str) -> str:
    """A new path in the shared folder, removed when the driver's process ends."""
    path = f"{shared_dir(spark)}/ecoroute-{label}-{uuid.uuid4().hex[:12]}"
    if not _written:
        atexit.register(_clean)
    _written.append((spark, path))
    return path


_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send this package to the executors once for each application, for those that cannot import it themselves."""
    if (app := spark.sparkContext.applicationId) in _shipped:
        return
    _shipped.add(app)
    root = Path(__file__).resolve().parents[1]
    where = Path(tempfile.mkdtemp(prefix="ship-")) / "ecoroute_code.zip"
    with zipfile.ZipFile(where, "w") as out:
        for p in sorted(root.rglob("*.py")):
            out.write(p, str(p.relative_to(root.parent)))
    spark.sparkContext.addPyFile(str(where))


def remove(spark: SparkSession, path: str) -> None:
    """Delete a path through Hadoop's file systems."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def _clean() -> None:
    for spark, path in _written:
        try:
            remove(spark, path)
        except Exception:  # noqa: BLE001  the session may be gone; nothing depends on this
            return


def cut(df: DataFrame, label: str) -> DataFrame:
    """Write a table to the shared folder and read it back: later steps never recompute what made it."""
    path = fresh_path(df.sparkSession, label)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def whole_text(col: str = "text") -> Column:
    return F.coalesce(F.col(col), F.lit(""))


def text_bytes(col: str = "text") -> Column:
    """UTF-8 of the text, for Python stages; null counts as empty."""
    return whole_text(col).cast("binary")


def held(expr: Column) -> Column:
    """Evaluate once and hold as a column: a generator keeps Catalyst from inlining it into later lambdas."""
    return F.explode(F.array(expr))


def word_array(text: Column) -> Column:
    """Words between white space; no text gives no words."""
    bare = F.btrim(text, F.lit(SPACES))
    return F.when(F.length(bare) == 0, F.array().cast("array<string>")).otherwise(F.split(bare, f"{SPACE_CLASS}+", -1))


def slices(column, size: int = 4 << 20):
    """(from, to) of runs of a text column's rows with about ``size`` bytes: what a Python stage takes, and gives, at once."""
    at = held_bytes = 0
    for k, x in enumerate(column):
        n = len(x.as_buffer()) if x.is_valid else 0
        if held_bytes and held_bytes + n > size:
            yield at, k
            at, held_bytes = k, 0
        held_bytes += n
    if at < len(column):
        yield at, len(column)


def text_volume(docs: DataFrame, col: str = "text") -> tuple[int, int]:
    """(rows, UTF-8 bytes): one cheap pass that sizes the partitions of later ones."""
    n, size = docs.agg(F.count(F.lit(1)), F.sum(F.octet_length(F.col(col)).cast("long"))).first()
    return n, size or 0


def parts_for(size: int, each: int, least: int = 1) -> int:
    return max(least, -(-size // each))
