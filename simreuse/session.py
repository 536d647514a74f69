"""Session helpers: a local test session, code shipping and the shared work folder."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile

from pyspark.sql import SparkSession

_PACKAGE = os.path.dirname(os.path.abspath(__file__))
_shipped: dict[str, str] = {}
_own_folder: list[str] = []
_made: dict[str, list[str]] = {}


def local_session(cores: int = 2, shuffle_partitions: int = 8) -> SparkSession:
    """A small local session for tests and benches."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .appName("simreuse")
        .config("spark.sql.shuffle.partitions", str(shuffle_partitions))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )


def ship(spark: SparkSession) -> None:
    """Send this package to the executors once per application, so that workers import it by name."""
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    path = os.path.join(tempfile.mkdtemp(), "simreuse_package.zip")
    with zipfile.ZipFile(path, "w", zipfile.ZIP_DEFLATED) as z:
        for folder, _, names in os.walk(_PACKAGE):
            for name in names:
                if name.endswith(".py"):
                    full = os.path.join(folder, name)
                    z.write(full, os.path.join("simreuse", os.path.relpath(full, _PACKAGE)))
    spark.sparkContext.addPyFile(path)
    _shipped[app] = path


def work_folder(spark: SparkSession, name: str) -> str:
    """A fresh folder name inside the shared folder of ``spark.checkpoint.dir``.

    Only where that setting is absent (tests on one machine) a temporary local folder is used.
    """
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if not base:
        if not _own_folder:
            _own_folder.append("file://" + tempfile.mkdtemp(prefix="simreuse_"))
        base = _own_folder[0]
    path = f"{base.rstrip('/')}/{name}-{uuid.uuid4().hex[:12]}"
    _made.setdefault(spark.sparkContext.applicationId, []).append(path)
    return path


def drop_folder(spark: SparkSession, path: str) -> None:
    """Delete a folder through Hadoop's file system, wherever it is."""
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)


def exists(spark: SparkSession, path: str) -> bool:
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).exists(at)


def cut(df, name: str, by: str | None = None):
    """Write ``df`` into the shared folder and read it back: lineage ends here and lost executors cost no recomputation.

    ``by`` names a column whose values get folders of their own. ``discard`` deletes what nothing reads any more.
    """
    path = work_folder(df.sparkSession, name)
    (df.write.partitionBy(by) if by else df.write).parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._cut_folder = path
    return out


def bucketed(df, key: str, name: str):
    """Write ``df`` once, dealt and sorted by ``key``: joins by that key, as wide as a shuffle, move the other side only."""
    spark = df.sparkSession
    n, table, path = int(spark.conf.get("spark.sql.shuffle.partitions")), f"{name}_{uuid.uuid4().hex[:12]}", work_folder(spark, name)
    df.repartition(n, key).write.bucketBy(n, key).sortBy(key).format("parquet").option("path", path).saveAsTable(table)
    out = spark.table(table)
    out._cut_folder, out._cut_table = path, table
    return out


def discard(*frames) -> None:
    """Delete the folders of frames that ``cut`` or ``bucketed`` made and that no later step reads."""
    for df in frames:
        if getattr(df, "_cut_table", None):
            df.sparkSession.sql(f"DROP TABLE IF EXISTS {df._cut_table}")
        if getattr(df, "_cut_folder", None):
            drop_folder(df.sparkSession, df._cut_folder)


def clean(spark: SparkSession) -> None:
    """Delete every work folder that this application has made, also those that returned frames still read."""
    for path in _made.pop(spark.sparkContext.applicationId, []):
        drop_folder(spark, path)
