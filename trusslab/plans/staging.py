"""Writing intermediate tables once, in the folder that all executors share."""

from __future__ import annotations

import os
import re
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir or the checkpoint folder set on the context; where neither is, a folder of our own in local runs, an error on a cluster."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if held.isEmpty():
        if not re.match(r"local(\[|$)", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="trusslab-"))
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
    return held.get().rstrip("/")


def fresh(spark: SparkSession, label: str) -> str:
    """A path in the shared folder that nothing uses yet."""
    return f"{shared_dir(spark)}/trusslab/{label}-{uuid.uuid4().hex}"


CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def wrote(df: DataFrame, path: str, *by: str) -> None:
    """Write df, in folders by some columns; the shuffle files of the write, which nothing reads again, go as soon as it is done."""
    conf = df.sparkSession.conf
    before = conf.get(CLEANUP, None)
    conf.set(CLEANUP, "true")
    try:
        (df.write.partitionBy(*by) if by else df.write).parquet(path)
    finally:
        conf.unset(CLEANUP) if before is None else conf.set(CLEANUP, before)


def staged(df: DataFrame, label: str) -> DataFrame:
    """Write df once and read it back: cuts lineage, survives lost executors, is never computed twice."""
    spark = df.sparkSession
    path = fresh(spark, label)
    wrote(df, path)
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def discard(df: DataFrame) -> None:
    """Delete the files of a staged table, or of what a kernel wrote for it, that nothing will read again."""
    spark = df.sparkSession
    for at in ("staged_at", "scratch_at"):
        if at in df.__dict__:
            path = spark._jvm.org.apache.hadoop.fs.Path(df.__dict__[at])
            path.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(path, True)


_SHIPPED: set[str] = set()


def shipped(spark: SparkSession) -> None:
    """Send the package to the Python workers, once an application: executors need no copy of their own."""
    context = spark.sparkContext
    if context.applicationId in _SHIPPED:
        return
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    name = os.path.basename(root)
    path = os.path.join(tempfile.mkdtemp(prefix="trusslab-"), f"{name}.zip")
    with zipfile.ZipFile(path, "w") as bundle:
        for folder, _, files in os.walk(root):
            for file in files:
                if file.endswith(".py"):
                    full = os.path.join(folder, file)
                    bundle.write(full, os.path.join(name, os.path.relpath(full, root)))
    context.addPyFile(path)
    _SHIPPED.add(context.applicationId)
