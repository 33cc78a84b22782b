"""Cut lineage through written tables in the folder that driver and executors share.

``spark.checkpoint.dir`` names that folder on a cluster.  Where it is unset (tests, a laptop) a
temporary folder is made once for the session; that is refused on a real cluster, whose machines
do not share a local disk.
"""

from __future__ import annotations

import atexit
import tempfile
import uuid
import weakref
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: Rows of a file of a table of known size.
FILE_ROWS = 20_000
_ROW_BITS = 33  # monotonically_increasing_id keeps the partition above these bits
_written: list[tuple[SparkSession, str]] = []
_home: weakref.WeakKeyDictionary[DataFrame, str] = weakref.WeakKeyDictionary()


def shared_dir(spark: SparkSession) -> str:
    """The shared folder of this session, as a URI that Spark can write to."""
    if known := spark.conf.get("spark.checkpoint.dir", None):
        return known.rstrip("/")
    current = spark.sparkContext._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return current.get().rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="spanjoin-"))
    return spark.sparkContext._jsc.sc().getCheckpointDir().get().rstrip("/")


def scratch(spark: SparkSession, label: str) -> str:
    """A new path in the shared folder; what is written there goes when the interpreter ends."""
    path = f"{shared_dir(spark)}/spanjoin/{label}-{uuid.uuid4().hex}"
    _written.append((spark, path))
    return path


def written(df: DataFrame, label: str, *partition_by: str, rows: int | None = None) -> DataFrame:
    """Write ``df`` as a compressed table in the shared folder and return a scan of it.

    Later plans read the files, so a lost executor costs no recomputation and every reader sees the
    same rows even where ``df`` is not deterministic.  The files go when the interpreter ends.
    ``rows``, about how many rows there are where that is known, keeps a small table from being
    spread over as many tasks and files as a large one.
    """
    path = scratch(df.sparkSession, label)
    few = df if rows is None else df.coalesce(max(1, -(-rows // FILE_ROWS)))
    writer = few.write.option("compression", "zstd")
    (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
    table = df.sparkSession.read.schema(df.schema).parquet(path)
    _home[table] = path
    return table


@contextmanager
def shuffles_freed(spark: SparkSession):
    """Inside, a job's shuffle files go when it ends and not when the driver next collects its garbage; for jobs that write or collect."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, "false")
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.set(name, before)


def is_kept(table: DataFrame) -> bool:
    """Whether the files of a table that ``written`` returned are still there."""
    path = table.sparkSession._jvm.org.apache.hadoop.fs.Path(_home[table])
    return path.getFileSystem(table.sparkSession.sparkContext._jsc.hadoopConfiguration()).exists(path)


def tables() -> set[str]:
    """Paths of the tables that are written and not yet dropped."""
    return {path for _, path in _written}


def drop_since(before: set[str], *keep: DataFrame) -> None:
    """Delete the tables written since ``tables()`` gave ``before``, but for those that the result still reads."""
    kept = {_home[t] for t in keep}
    _delete([x for x in _written if x[1] not in before and x[1] not in kept])


def drop(*paths_or_tables: str | DataFrame) -> None:
    """Delete written tables that no plan will read again."""
    gone = {_home[x] if isinstance(x, DataFrame) else x for x in paths_or_tables}
    _delete([x for x in _written if x[1] in gone])


def release(spark: SparkSession | None = None) -> None:
    """Delete the tables written so far (those of ``spark``, or all)."""
    _delete([x for x in _written if spark is None or x[0] is spark])


def _delete(entries: list[tuple[SparkSession, str]]) -> None:
    for entry in entries:
        _written.remove(entry)
        try:
            path = entry[0]._jvm.org.apache.hadoop.fs.Path(entry[1])
            path.getFileSystem(entry[0].sparkContext._jsc.hadoopConfiguration()).delete(path, True)
        except Exception:  # noqa: BLE001  the session may have ended before; the folder's owner cleans up
            pass


atexit.register(release)


def ranked(df: DataFrame, *keys: str, name: str = "rank") -> DataFrame:
    """Add a gapless global rank from 0 in the order of ``keys``, without a one-task window.

    Rows are range-partitioned and sorted, numbered inside their partition, and shifted by the rows
    of the partitions before; only that count table (a row for each partition) is ordered in one
    task and broadcast.  Equal keys are ranked in some order, fixed by the written table.
    """
    local = F.monotonically_increasing_id()
    table = written(df.repartitionByRange(*keys).sortWithinPartitions(*keys).withColumn("_at", local), "ranked")
    part = F.shiftright("_at", _ROW_BITS)
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    counts = table.groupBy(part.alias("_part")).agg(F.count("*").alias("_n"))
    starts = counts.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_start"))
    inside = F.col("_at") - F.shiftleft(part, _ROW_BITS)
    joined = table.withColumn("_part", part).join(F.broadcast(starts), "_part")
    return joined.withColumn(name, F.col("_start") + inside).drop("_part", "_start", "_at")
