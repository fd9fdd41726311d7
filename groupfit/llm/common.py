"""Helpers that the training-data operators share: tables in the shared folder, tree merges, components."""

from __future__ import annotations

import atexit
import ctypes
import tempfile
import uuid
from collections.abc import Sequence

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BinaryType

#: The white space of every contract here: space and the characters 9 to 13.
WHITE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]+"
#: Runs of a tree merge at the leaves, and binomial steps that one round takes: 2 ** STEPS runs are merged at once.
RUNS, STEPS = 1024, 5

_made: list[tuple[object, object]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the session names it.

    A session that names none may use a folder of this machine only if it runs on this machine alone, as in tests.
    """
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


def new_path(spark: SparkSession, name: str) -> str:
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
    path = new_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def only(df: DataFrame, *names: str) -> DataFrame:
    """The named columns alone, so that extra columns of an input cannot clash with ours."""
    return df.select(*(F.col(f"`{n}`") for n in names))


def give_back() -> None:
    """Return memory that a worker process has freed to the system, where its C library can: workers outlive their tasks."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)
    if trim is not None:
        trim(0)


def run_of(row: Column | str) -> Column:
    """The leaf run of a row, from a column that differs between the rows of a hot key."""
    return F.pmod(F.xxhash64(row), F.lit(RUNS)).cast("int")


def merge_runs(rows: DataFrame, keys: Sequence[str], best: Column) -> DataFrame:
    """rows with ``best`` (the least of its key's) and ``n`` (how many rows the key has), by a tree merge of sorted runs.

    ``rows`` has a column ``run`` below RUNS, which spreads the rows of any key (the
    partition they came from, or :func:`run_of`). At the leaves every run is sorted by key and merged in itself, in its own
    tasks before anything moves. Then come rounds: a run goes to the partner whose number lacks its lowest STEPS bits, and
    the 2 ** STEPS runs that meet there, sorted, are merged at once, which stands for STEPS binomial steps of two runs each.
    Every level keeps, of each key, the least ``best`` and the count. A run is cut into slices by the digest's first bits
    (where the first key is no binary digest, by a hash of the key), so it is many tasks' work; of a hot key a task sees a row per run that it merges. The result goes down the same tree:
    every join below has at most 2 ** STEPS rows (or one run's rows) of a key on one side, and one on the other.
    Rows whose key has nulls form a group like any other.
    """
    keys = list(keys)
    digest = rows.schema[keys[0]].dataType == BinaryType()
    slice_ = F.conv(F.hex(F.substring(F.col(keys[0]), 1, 2)), 16, 10).cast("int") if digest else F.pmod(F.xxhash64(*keys), F.lit(1 << 16)).cast("int")
    levels = [rows.groupBy("run", *keys).agg(F.min(best).alias("best"), F.count(F.lit(1)).alias("n"))]
    width = RUNS
    while width > 1:
        sent = levels[-1].select(F.shiftright("run", STEPS).alias("run"), slice_.alias("slice"), *keys, "best", "n")
        met = sent.repartition("run", "slice").sortWithinPartitions("run", "slice", *keys)
        levels.append(met.groupBy("run", "slice", *keys).agg(F.min("best").alias("best"), F.sum("n").alias("n")).drop("slice"))
        width = -(-width >> STEPS)
    known = levels.pop()
    for level in [*reversed(levels), rows]:
        last = level is rows
        child, parent = level.alias("c"), known.alias("p")
        up = F.col("c.run") if last else F.shiftright(F.col("c.run"), STEPS)
        both = child.join(parent, [*(F.col(f"c.{k}").eqNullSafe(F.col(f"p.{k}")) for k in keys), up == F.col("p.run")])
        known = both.select("c.*" if last else F.col("c.run"), *(() if last else (F.col(f"c.{k}") for k in keys)), F.col("p.best"), F.col("p.n"))
    return known


def components(edges: DataFrame, a: str, b: str) -> DataFrame:
    """(node, component): of every node in ``edges`` the smallest node that links reach, itself included.

    Alternating large and small stars; each round is one written table, so that a lost executor costs a round at most.
    Stars of a hot node are pre-aggregated, as only the minimum of a neighbourhood is taken. Null ends are ignored.
    """
    e = edges.select(F.col(a).alias("u"), F.col(b).alias("v")).where("u is not null and v is not null and u <> v")
    e = write_table(e.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "edges")
    while True:
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        # Large star: neighbours above a node move to the least of its neighbourhood.
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        # Small star: a node and its lower neighbours move to the least of these.
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        after = write_table(small, "stars")
        # Done when every edge leads to a root: no node stands on both sides, and no node has two roots.
        left = after.select("v").intersect(after.select("u")).limit(1).count()
        forked = 0 if left else after.groupBy("u").count().where("count > 1").limit(1).count()
        e = after
        if not left and not forked:
            break
    roots = e.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return roots.union(e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
