"""Groups, their statistics, search spaces, hold-out, order and batches."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from groupfit.functions.keys import h32

def overall() -> Window:
    """The whole table, which here is one row per group."""
    return Window.partitionBy()


def assign_groups(df: DataFrame, *keys: str) -> DataFrame:
    """df with group_id: dense numbers from 1 in the order of the keys; only the table of distinct keys is ranked."""
    ranked = df.select(*keys).distinct().withColumn("group_id", F.dense_rank().over(Window.orderBy(*keys)).cast("long"))
    return df.join(ranked, list(keys))


def group_stats(df: DataFrame, row_bytes: int = 8) -> DataFrame:
    """group_id, n_rows, n_bytes, share, row_offset (rows of the groups with smaller ids). Rows are counted before they meet."""
    n = df.groupBy("group_id").agg(F.count(F.lit(1)).alias("n_rows"))
    before = Window.orderBy("group_id").rowsBetween(Window.unboundedPreceding, -1)
    return n.select("group_id", "n_rows", (F.col("n_rows") * row_bytes).alias("n_bytes"), (F.col("n_rows") / F.sum("n_rows").over(overall())).alias("share"), F.coalesce(F.sum("n_rows").over(before), F.lit(0)).alias("row_offset"))


def skew_ratio(stats: DataFrame) -> DataFrame:
    """g, n, n_max and the largest share."""
    return stats.agg(F.count(F.lit(1)).alias("g"), F.sum("n_rows").alias("n"), F.max("n_rows").alias("n_max"), (F.max("n_rows") / F.sum("n_rows")).alias("ratio"))


def size_profile(stats: DataFrame) -> DataFrame:
    """Rank by size and cumulative share."""
    by_size = Window.orderBy(F.desc("n_rows"), "group_id")
    return stats.select("group_id", "n_rows", F.row_number().over(by_size).alias("rank"), (F.sum("n_rows").over(by_size.rowsBetween(Window.unboundedPreceding, 0)) / F.sum("n_rows").over(overall())).alias("cum_share"))


def large_groups(stats: DataFrame, q: float = 0.5) -> DataFrame:
    """is_large: at or above the q-th percentile of sizes."""
    cut = stats.agg(F.percentile("n_rows", q).alias("cut"))
    return stats.crossJoin(F.broadcast(cut)).select("group_id", "n_rows", (F.col("n_rows") >= F.col("cut")).cast("int").alias("is_large"))


def grid(spark: SparkSession, axes: Mapping[str, Sequence[float]]) -> DataFrame:
    """config_id and one column per axis, in the order of the axes' values."""
    df = spark.range(1).select()
    for name, values in axes.items():
        df = df.crossJoin(spark.createDataFrame([(float(v),) for v in values], f"{name} double"))
    return df.withColumn("config_id", F.row_number().over(Window.orderBy(*(F.desc(n) for n in axes))).cast("int")).select("config_id", *axes)


def random_search(spark: SparkSession, space: Mapping[str, tuple[float, float, str]], s: int, seed: int = 0) -> DataFrame:
    """s draws; each axis is (low, high, 'uniform' or 'log')."""
    df = spark.range(1, s + 1).select(F.col("id").cast("int").alias("config_id"))
    for name, (lo, hi, kind) in space.items():
        u = h32(F.concat(F.lit(f"{seed}:{name}:"), F.col("config_id").cast("string"))) / F.lit(4294967296.0)
        df = df.withColumn(name, F.round(F.exp(F.log(F.lit(lo)) + u * (F.log(F.lit(hi)) - F.log(F.lit(lo)))) if kind == "log" else lo + u * (hi - lo), 6))
    return df


def units(stats: DataFrame, configs: DataFrame) -> DataFrame:
    """One model per group and configuration."""
    return stats.select("group_id", "n_rows").crossJoin(F.broadcast(configs))


def in_group(seed: str) -> Window:
    return Window.partitionBy("group_id").orderBy(h32(F.concat(F.lit(seed), "row_key")), "row_key")


def holdout(df: DataFrame, percent: int = 10, seed: int = 0, exact: bool = True) -> DataFrame:
    """is_valid for ``percent`` of each group: exactly (rounded up; none in groups of one row), or each row by its hash.

    The hashed form needs no shuffle, which is the one to use where groups may be larger than a task.
    """
    if not exact:
        return df.withColumn("is_valid", (h32(F.concat(F.lit(f"valid{seed}:"), "row_key")) % 100 < percent).cast("int"))
    n = F.count(F.lit(1)).over(Window.partitionBy("group_id"))
    rank = F.row_number().over(in_group(f"valid{seed}:"))
    return df.withColumn("is_valid", ((n > 1) & (rank <= F.ceil(n * percent / 100))).cast("int"))


def shuffle_order(df: DataFrame, seed: int = 0, epoch: int | None = None) -> DataFrame:
    """pos: a row's place in its group's random order, from 0; another order for each epoch if one is given."""
    return df.withColumn("pos", (F.row_number().over(in_group(f"order{seed}:" if epoch is None else f"order{seed}:{epoch}:")) - 1).cast("long"))


def sampled_rows(df: DataFrame, share: float, seed: int = 0, round_: int = 0, shard: str | None = None) -> DataFrame:
    """A share of the rows by a hash of row_key, other rows in each round, and of each shard for itself if one is given."""
    where = F.concat(F.col(shard).cast("string"), F.lit(":")) if shard else F.lit("")
    return df.where(h32(F.concat(F.lit(f"sample{seed}:{round_}:"), where, "row_key")) % 10_000 < round(share * 10_000))


def minibatches(df: DataFrame, b: int) -> DataFrame:
    return df.withColumn("batch", F.floor(F.col("pos") / b).cast("long"))


def scaled(df: DataFrame, cols: Sequence[str], per_group: bool = True) -> DataFrame:
    """Columns moved to [0, 1] by their least and greatest value; constants become 0."""
    keys = ["group_id"] if per_group else []
    limits = df.groupBy(*keys).agg(*(f(c).alias(f"_{k}_{c}") for c in cols for k, f in (("lo", F.min), ("hi", F.max))))
    both = df.join(limits, keys) if keys else df.crossJoin(F.broadcast(limits))
    unit = lambda c: F.when(F.col(f"_hi_{c}") > F.col(f"_lo_{c}"), (F.col(c) - F.col(f"_lo_{c}")) / (F.col(f"_hi_{c}") - F.col(f"_lo_{c}"))).otherwise(0.0)
    return both.withColumns({f"{c}_scaled": unit(c) for c in cols}).drop(*(f"_{k}_{c}" for c in cols for k in ("lo", "hi")))


def binned(col: Column, lo: float, hi: float, bins: int) -> Column:
    """Equal-width bins from 0."""
    return F.least(F.greatest(F.floor((col - lo) * bins / (hi - lo)), F.lit(0)), F.lit(bins - 1)).cast("int")


def quantile_edges(df: DataFrame, cols: Sequence[str], bins: int, error: float = 0.001) -> dict[str, list[float]]:
    """Inner bin edges by approximate quantiles over all rows: a few numbers per column reach the driver."""
    qs = [k / bins for k in range(1, bins)]
    return dict(zip(cols, df.approxQuantile(list(cols), qs, error), strict=True))
