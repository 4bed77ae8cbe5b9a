"""Line dedup over levelled sorted runs of line hashes, with DataFrame operations only.

A run is a table of (h1, h2, n_docs) sorted by the 128-bit hash of a line's key: in how many documents of its batch the
line stands.  Each new batch merge-anti-joins the runs, so that lines whose fate is settled are not counted on, and adds
its own run at level 0; when a level holds ``fanout`` runs they are merged into one run of the next level, so a store
that took B batches has O(fanout * log B) runs.  :meth:`LineRuns.take` serves batch after batch; :meth:`LineRuns.load`
cuts a whole table into batches.

Defined results: null and empty text are one empty line; keys shorter than ``min_key`` never go; each row counts as a
document, also where ids repeat or are null; rows with equal id and text get equal results; a text may lose all its
lines (kept text ''); columns beside the named ones stay as they are, and results are prefixed with ``_ld_``.
"""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ecoroute.llm.common import LOWER, SPACES, UPPER, cut, fresh_path, parts_for, remove, text_volume, whole_text

RUN_SCHEMA = "h1 long, h2 long, n_docs long"
#: Bytes of text behind each file of a run: many small files cost their writers more memory than the rows do.
FILE_TEXT = 16 << 20


def line_keys(text: Column) -> Column:
    """Each line stripped of white space at both ends, with A-Z lower-cased."""
    return F.transform(F.split(text, "\n", -1), lambda x: F.translate(F.btrim(x, F.lit(SPACES)), UPPER, LOWER))


def _hashes(key: str) -> list[Column]:
    return [F.xxhash64(key).alias("h1"), F.xxhash64(F.lit(7), F.col(key)).alias("h2")]


def batch_counts(docs: DataFrame, min_key: int = 1, batches: int = 1) -> DataFrame:
    """(batch, h1, h2, n_docs): a line counts once in each document."""
    lines = docs.select(
        F.pmod(F.xxhash64("doc_id"), F.lit(batches)).cast("int").alias("batch"),
        F.explode(F.array_distinct(line_keys(whole_text()))).alias("key"),
    ).where(F.length("key") >= min_key)
    return lines.select("batch", *_hashes("key")).groupBy("batch", "h1", "h2").agg(F.count(F.lit(1)).alias("n_docs"))


class LineRuns:
    """A store of runs in the shared folder; ``runs`` lists (level, table).

    A run is a table bucketed and sorted by the hashes, one file to a bucket: a batch that is dealt the same way meets it in
    a merge join, where the run is neither moved nor sorted.  Lines that a run shows in ``min_docs`` documents are settled:
    they are left out of later batches' runs (with ``min_docs`` 1, every line that is known).
    """

    def __init__(self, spark: SparkSession, fanout: int = 4, min_docs: int = 10, buckets: int = 1):
        if fanout < 2:
            raise ValueError("fanout must be 2 or more")
        self.spark, self.fanout, self.min_docs, self.buckets, self.runs = spark, fanout, min_docs, buckets, []

    def fresh(self, counts: DataFrame) -> DataFrame:
        """A batch's counts without the lines that are settled: merge anti-joins with each run."""
        left = counts.select("h1", "h2", "n_docs").repartition(self.buckets, "h1", "h2")
        for _, table in self.runs:
            known = self.spark.table(table).where(F.col("n_docs") >= self.min_docs)
            left = left.join(known.hint("merge"), ["h1", "h2"], "left_anti")
        return left

    def absorb(self, counts: DataFrame) -> None:
        """What is fresh in one batch's counts becomes a run of level 0; full levels are compacted."""
        with self._in_order():
            self._write(self.fresh(counts), 0)
            self.compact()

    def add(self, batch: DataFrame, min_key: int = 1) -> None:
        self.absorb(cut(batch_counts(batch, min_key), "batch"))

    def load(self, docs: DataFrame, batches: int = 6, min_key: int = 1) -> None:
        """The whole table as ``batches`` batches: one pass over it counts them all, then each is absorbed in turn."""
        size = parts_for(text_volume(docs)[1], FILE_TEXT)
        self.buckets = self.buckets if self.runs else max(self.buckets, size)
        root = fresh_path(self.spark, "batches")
        batch_counts(docs, min_key, batches).coalesce(size).sortWithinPartitions("batch").write.partitionBy("batch").parquet(root)
        for b in range(batches):
            if self._exists(f"{root}/batch={b}"):
                self.absorb(self.spark.read.schema(RUN_SCHEMA).parquet(f"{root}/batch={b}"))

    def compact(self) -> None:
        """Merge each full level into one run of the next."""
        level = 0
        while any(at >= level for at, _ in self.runs):
            own = [t for at, t in self.runs if at == level]
            if len(own) >= self.fanout:
                self._write(self._merged(own).repartition(self.buckets, "h1", "h2"), level + 1)
                self.runs = [(at, t) for at, t in self.runs if t not in own]
                for t in own:
                    self.spark.sql(f"drop table {t}")
                    remove(self.spark, self._paths.pop(t))
            level += 1

    def counts(self) -> DataFrame:
        """All runs merged: in how many documents each line stands (of a settled line, those up to when it was settled)."""
        return self._merged([t for _, t in self.runs])

    def frequent(self, min_docs: int | None = None) -> DataFrame:
        """Lines in at least ``min_docs`` documents (at most the store's own), as a table in the shared folder."""
        if (min_docs := min_docs or self.min_docs) > self.min_docs:
            raise ValueError(f"lines are settled at {self.min_docs} documents")
        path = fresh_path(self.spark, "frequent")
        found = self.counts().where(F.col("n_docs") >= min_docs).select("h1", "h2")
        found.coalesce(self.buckets).sortWithinPartitions("h1", "h2").write.parquet(path)
        return self.spark.read.schema("h1 long, h2 long").parquet(path)

    def take(self, batch: DataFrame, min_docs: int | None = None, min_key: int = 1) -> DataFrame:
        """One more batch: its counts join the runs, and its lines that are frequent by then go."""
        self.add(batch, min_key)
        return strip(batch, self.frequent(min_docs))

    _paths: dict[str, str] = {}

    def _write(self, counts: DataFrame, level: int) -> None:
        path = fresh_path(self.spark, f"run-{level}")
        table = path.rsplit("/", 1)[1].replace("-", "_")
        counts.write.bucketBy(self.buckets, "h1", "h2").sortBy("h1", "h2").option("path", path).saveAsTable(table, format="parquet")
        self._paths[table] = path
        self.runs.append((level, table))

    def _merged(self, tables: list[str]) -> DataFrame:
        # read as plain files: over a union of bucketed tables Spark 4.1 leaves out the exchange that adds up their rows
        paths = [self._paths[t] for t in tables]
        rows = self.spark.read.schema(RUN_SCHEMA).parquet(*paths) if paths else self.spark.createDataFrame([], RUN_SCHEMA)
        return rows.groupBy("h1", "h2").agg(F.sum("n_docs").alias("n_docs"))

    def _exists(self, path: str) -> bool:
        where = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        return where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(where)

    @contextmanager
    def _in_order(self) -> Iterator[None]:
        """While runs are written and joined, Spark may rely on the order inside their buckets."""
        name, conf = "spark.sql.legacy.bucketedTableScan.outputOrdering", self.spark.conf
        before = conf.get(name, None)
        conf.set(name, "true")
        try:
            yield
        finally:
            conf.unset(name) if before is None else conf.set(name, before)


def strip(docs: DataFrame, frequent: DataFrame) -> DataFrame:
    """``docs`` with ``_ld_text`` (lines left), ``_ld_n_lines`` and ``_ld_n_dropped``.

    Only hashes and positions of lines meet the frequent ones (a plain join, so that a line in a third of all rows
    is split by adaptive execution, or a broadcast if Spark finds the frequent ones small); a text moves once.
    """
    id_cols = [F.xxhash64("doc_id", "text").alias("_ld_a"), F.xxhash64(F.lit(7), "doc_id", "text").alias("_ld_b")]
    lines = (
        docs.select(*id_cols, F.posexplode(line_keys(whole_text())).alias("_ld_at", "_ld_key"))
        .select("_ld_a", "_ld_b", "_ld_at", *_hashes("_ld_key"))
        .join(frequent.withColumn("_ld_hit", F.lit(True)), ["h1", "h2"], "left")
    )
    flags = lines.groupBy("_ld_a", "_ld_b").agg(
        F.transform(
            F.array_sort(F.collect_set(F.struct("_ld_at", F.coalesce("_ld_hit", F.lit(False)).alias("hit")))),
            lambda x: x["hit"],
        ).alias("_ld_flags")
    )
    keep = F.concat_ws(
        "\n",
        F.zip_with(F.split(whole_text(), "\n", -1), "_ld_flags", lambda x, hit: F.when(~hit, x)),
    )
    return (
        docs.withColumns({"_ld_a": id_cols[0], "_ld_b": id_cols[1]})
        .join(flags.hint("shuffle_hash"), ["_ld_a", "_ld_b"], "left")
        .withColumns(
            {
                "_ld_text": keep,
                "_ld_n_lines": F.size("_ld_flags").cast("long"),
                "_ld_n_dropped": (F.size("_ld_flags") - F.size(F.array_remove("_ld_flags", True))).cast("long"),
            }
        )
        .drop("_ld_a", "_ld_b", "_ld_flags")
    )
