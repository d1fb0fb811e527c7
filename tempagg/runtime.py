"""Session plumbing shared by every module: code shipping, shared scratch folder, materialisation."""

from __future__ import annotations

import atexit
import os
import tempfile
import uuid
import zipfile
from contextlib import contextmanager

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

_SHIPPED: set[str] = set()
_CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def ship(spark: SparkSession) -> None:
    """Make this package importable in every Python worker, once per application.

    Executors share no folder with the driver, so the package travels as an archive served by the driver.
    """
    app = spark.sparkContext.applicationId
    if app in _SHIPPED:
        return
    root = os.path.dirname(os.path.abspath(__file__))
    out = os.path.join(tempfile.mkdtemp(prefix="tempagg-"), "tempagg_code.zip")
    with zipfile.ZipFile(out, "w") as z:
        for folder, _, names in os.walk(root):
            for n in sorted(names):
                if n.endswith(".py"):
                    full = os.path.join(folder, n)
                    z.write(full, os.path.relpath(full, os.path.dirname(root)))
    spark.sparkContext.addPyFile(out)
    _SHIPPED.add(app)


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``; a fresh temporary one only where it is unset."""
    sc = spark.sparkContext
    given = spark.conf.get("spark.checkpoint.dir", None)
    if given:
        return given
    now = sc._jsc.sc().getCheckpointDir()
    if now.isDefined():
        return now.get()
    sc.setCheckpointDir(tempfile.mkdtemp(prefix="tempagg-ckpt-"))
    return sc._jsc.sc().getCheckpointDir().get()


@contextmanager
def _releasing(spark: SparkSession):
    """Shuffle files of the jobs inside go once a job has ended; a written result never reads them again."""
    before = spark.conf.get(_CLEANUP, None)
    spark.conf.set(_CLEANUP, "true")
    try:
        yield
    finally:
        spark.conf.unset(_CLEANUP) if before is None else spark.conf.set(_CLEANUP, before)


_WRITTEN: list[str] = []  # folders of written stages, oldest first


def _keep_track(spark: SparkSession, path: str) -> str:
    """Remember a written stage; what is left of them goes when the driver's interpreter ends."""
    if not _WRITTEN:
        atexit.register(_at_exit)
    _WRITTEN.append(path)
    return path


def _at_exit() -> None:
    spark = SparkSession.getActiveSession()
    if spark is not None and spark.sparkContext._jsc is not None:
        drop_written(spark)


def written_mark() -> int:
    """A point in the order of written stages, for :func:`drop_written`."""
    return len(_WRITTEN)


def drop_written(spark: SparkSession, since: int = 0, keep_from: int | None = None) -> None:
    """Delete the stages written after a mark, and before another.  Only when no frame that reads them is used again."""
    until = len(_WRITTEN) if keep_from is None else keep_from
    gone, _WRITTEN[since:until] = _WRITTEN[since:until], []
    for path in gone:
        p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def materialize(df: DataFrame, label: str = "stage") -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = _keep_track(spark, f"{shared_dir(spark).rstrip('/')}/{label}-{uuid.uuid4().hex}")
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def materialize_with(df: DataFrame, label: str, **facts) -> tuple[DataFrame, dict]:
    """The same, and aggregates over the rows (columns by name) observed while they are written, so without a pass of their own."""
    seen = Observation()
    out = materialize(df.observe(seen, F.count(F.lit(1)).alias("rows"), *[c.alias(n) for n, c in facts.items()]), label)
    return out, dict(seen.get)


def materialize_bucketed(df: DataFrame, key: str, label: str = "stage") -> DataFrame:
    """The same, dealt into buckets by ``key``, so that any number of joins on it exchange ``df`` once, here.

    Meant for wide rows with a key of few repeats: a bucket is read by one task.  As many buckets as shuffle partitions.
    """
    spark = df.sparkSession
    n = min(int(spark.conf.get("spark.sql.shuffle.partitions", "200")), int(spark.conf.get("spark.sql.sources.bucketing.maxBuckets", "100000")))
    name = f"{label}_{uuid.uuid4().hex}"
    with _releasing(spark):
        df.repartition(n, key).write.option("compression", "zstd").option("path", _keep_track(spark, f"{shared_dir(spark).rstrip('/')}/{name}")).bucketBy(n, key).saveAsTable(name)
    out = spark.table(name)
    spark.sql(f"DROP TABLE {name}")  # an external table: its files stay, and the frame holds their list and the buckets
    return out
