"""Shared-folder helpers: every table that cuts a lineage goes where all executors can read it."""

from __future__ import annotations

import gc
import os
import shutil
import tempfile
import time
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """Folder for intermediate tables.

    The cluster's ``spark.checkpoint.dir`` is used where it is set.  Only a local
    master (tests, laptops) gets a temporary folder of its own; any other master
    without the setting is an error, since executors could not share the files.
    """
    context = spark.sparkContext
    known = context._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get()
    named = spark.conf.get("spark.checkpoint.dir", None)
    if not named:
        if not context.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        named = tempfile.mkdtemp(prefix="edgemine-")
    context.setCheckpointDir(named)
    return context._jsc.sc().getCheckpointDir().get()


def written(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` once to the shared folder and read it back: a lineage cut that survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_root(spark)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    again = spark.read.schema(df.schema).parquet(path)
    again._edgemine_path = path
    return again


def bucketed(df: DataFrame, label: str, by: str, parts: int) -> DataFrame:
    """Like :func:`written`, in ``parts`` files dealt by a column; later joins and groups know the dealing and need no shuffle."""
    spark = df.sparkSession
    name = f"{label.replace('-', '_')}_{uuid.uuid4().hex}"
    path = f"{shared_root(spark)}/{name}"
    df.repartition(parts, by).write.format("parquet").bucketBy(parts, by).option("path", path).saveAsTable(name)
    again = spark.table(name)
    again._edgemine_path, again._edgemine_table = path, name
    return again


def reread(df: DataFrame, spark: SparkSession) -> DataFrame:
    """A table made by :func:`written`, in another session."""
    again = spark.read.schema(df.schema).parquet(df._edgemine_path)
    again._edgemine_path = df._edgemine_path
    return again


def like(spark: SparkSession, **settings) -> SparkSession:
    """A session of the same context with the given one's runtime settings, and ``settings`` (``__`` for ``.``) on top."""
    own = spark.newSession()
    for key, value in spark.conf.getAll.items():
        if key.startswith("spark.sql.") and own.conf.isModifiable(key):
            own.conf.set(key, value)
    for key, value in settings.items():
        own.conf.set(key.replace("__", "."), value)
    return own


def settle(spark: SparkSession) -> None:
    """Let the context cleaner free the shuffle files of steps that have ended."""
    for _ in range(2):  # the first frees plans, the second what only they held
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.2)


def dropped(df: DataFrame) -> None:
    """Delete a table made by :func:`written` or :func:`bucketed` once nothing will read it again."""
    path = getattr(df, "_edgemine_path", None)
    if path is None:
        return
    spark = df.sparkSession
    if (name := getattr(df, "_edgemine_table", None)) is not None:
        spark.sql(f"DROP TABLE IF EXISTS {name}")  # its files are not the catalog's
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def shipped(spark: SparkSession) -> None:
    """Send the package to Python workers that could not import it by path."""
    home = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    context = spark.sparkContext
    reachable = os.getcwd() == home or home in os.environ.get("PYTHONPATH", "").split(os.pathsep)
    if reachable or getattr(context, "_edgemine_shipped", False):
        return
    folder = tempfile.mkdtemp(prefix="edgemine-code-")  # the driver serves the archive from here
    context.addPyFile(shutil.make_archive(f"{folder}/edgemine", "zip", home, "edgemine"))
    context._edgemine_shipped = True


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    shipped(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
