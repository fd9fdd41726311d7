"""Tables and scratch paths in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_made: list[tuple[object, object]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that the session names; one of this machine only where the session runs on this machine alone."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named is None:
        known = spark.sparkContext._jsc.sc().getCheckpointDir()
        if known.isDefined():
            named = known.get()
        elif spark.sparkContext.master.startswith("local"):
            named = tempfile.mkdtemp(prefix="shared-")
            spark.sparkContext.setCheckpointDir(named)
        else:
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return named.rstrip("/")


def scratch(spark: SparkSession, name: str) -> str:
    """An unused path in the shared folder, removed when the driver ends."""
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    _made.append((where.getFileSystem(spark._jsc.hadoopConfiguration()), where))
    return path


@atexit.register
def _remove() -> None:
    for fs, path in _made:
        try:
            fs.delete(path, True)
        except Exception:  # the JVM may have ended before us; the files are only scratch
            return


def write_table(df: DataFrame, name: str) -> DataFrame:
    """Cut the lineage: write df to the shared folder as Parquet and read it back."""
    spark = df.sparkSession
    path = scratch(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def apart(df: DataFrame) -> DataFrame:
    """df, whose code ends here: what follows is compiled as a method of its own. Methods that are too long (see compiled) are
    far slower, and one of them would make all operators up to the next shuffle so. Partitions stay as they are."""
    return df.coalesce(1 << 20)


@contextmanager
def compiled(spark: SparkSession) -> Iterator[None]:
    """While plans run here, a stage whose code would be one method too long for the JVM's compiler (8,000 bytes) runs operator
    by operator, in methods that are short enough, instead of being interpreted."""
    name = "spark.sql.codegen.hugeMethodLimit"
    before = spark.conf.get(name)
    spark.conf.set(name, "8000")
    try:
        yield
    finally:
        spark.conf.set(name, before)
