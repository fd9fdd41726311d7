"""Specification, features, splits and order."""

from __future__ import annotations

from pyspark.sql import functions as F

from groupfit.functions.keys import row_key
from groupfit.functions.storage import scratch
from groupfit.operators import grouping as G
from groupfit.sources import frames as S

from . import sqltext as Q

GRID = {"rate": (1.0, 0.5, 0.1), "l1": (1.0, 0.5, 0.1, 0.05)}


def lines(spark, sf_dir, scheme="country18", **kw):
    """Line items with row_key and group_id."""
    return S.skewed_groups(S.table(spark, sf_dir, "lineitem").withColumn("row_key", row_key()), F.col("row_key"), scheme, **kw)


def line_stats(spark, sf_dir, scheme="country18", **kw):
    return G.group_stats(lines(spark, sf_dir, scheme, **kw).select("group_id"))


def group_assign(spark, sf_dir):
    c = S.table(spark, sf_dir, "customer").join(F.broadcast(S.table(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    return G.assign_groups(c, "n_name", "c_mktsegment").groupBy("group_id", "n_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n_rows"))


def group_stats(spark, sf_dir):
    return line_stats(spark, sf_dir)


def skew_ratio(spark, sf_dir):
    out = None
    for scheme in ("country18", "partner280", "device2"):
        one = G.skew_ratio(line_stats(spark, sf_dir, scheme)).withColumn("scheme", F.lit(scheme))
        out = one if out is None else out.union(one)
    return out


def group_profile(spark, sf_dir):
    return G.size_profile(line_stats(spark, sf_dir, "partner280"))


def group_large_flag(spark, sf_dir):
    return G.large_groups(line_stats(spark, sf_dir))


def config_grid(spark, sf_dir):
    return G.grid(spark, GRID)


def config_random(spark, sf_dir):
    return G.random_search(spark, {"rate": (1e-3, 1.0, "log"), "l1": (0.0, 1.0, "uniform")}, 30, seed=7)


def unit_enumeration(spark, sf_dir):
    stats = G.group_stats(lines(spark, sf_dir, "uniform", g=50).select("group_id"))
    configs = G.random_search(spark, {"rate": (1e-3, 1.0, "log")}, 30, seed=7).withColumn("epochs", (10 + F.col("config_id") % 3).cast("int"))
    return G.units(stats, configs).select("group_id", "config_id", "epochs", "n_rows")


def group_materialise(spark, sf_dir):
    """Groups written as partitions of a table and read back."""
    path = scratch(spark, "groups")
    lines(spark, sf_dir).select("row_key", "l_quantity", "group_id").repartition("group_id").write.partitionBy("group_id").parquet(path)
    return spark.read.parquet(path).groupBy(F.col("group_id").cast("long").alias("group_id")).agg(F.count(F.lit(1)).alias("n_rows"), F.sum("l_quantity").alias("sum_quantity"))


def hashed_features(spark, sf_dir):
    rows = S.click_rows(spark, sf_dir)
    return rows.select("group_id", F.explode(F.array(*(S.bucket(c) for c in S.CATEGORIES))).alias("bucket")).groupBy("group_id", "bucket").agg(F.count(F.lit(1)).alias("n"))


def scaled_features(spark, sf_dir):
    return G.scaled(S.click_rows(spark, sf_dir).select("group_id", "q", "c"), ["q", "c"]).groupBy("group_id").agg(F.round(F.sum(F.round(F.col("q_scaled") * 1e6)), 0).alias("q_sum"), F.round(F.max("c_scaled"), 6).alias("c_max"), F.round(F.min("c_scaled"), 6).alias("c_min"))


def holdout_exact(spark, sf_dir):
    return G.holdout(lines(spark, sf_dir).select("row_key", "group_id")).groupBy("group_id").agg(F.sum("is_valid").alias("n_valid"), F.max(F.when(F.col("is_valid") == 1, F.col("row_key"))).alias("last_key"))


def holdout_bernoulli(spark, sf_dir):
    return G.holdout(lines(spark, sf_dir).select("row_key", "group_id"), exact=False).groupBy("group_id").agg(F.sum("is_valid").alias("n_valid"))


def _order(spark, sf_dir, epoch=None):
    return G.shuffle_order(lines(spark, sf_dir).select("row_key", "group_id"), 0, epoch)


def shuffle_order(spark, sf_dir):
    return _order(spark, sf_dir).select("group_id", "pos", "row_key")


def reshuffle_order(spark, sf_dir):
    return _order(spark, sf_dir, 3).select("group_id", "pos", "row_key")


def minibatch_sizes(spark, sf_dir):
    return G.minibatches(_order(spark, sf_dir), 32).groupBy("group_id", "batch").agg(F.count(F.lit(1)).alias("n"))


def gbdt_bins(spark, sf_dir):
    rows = S.click_rows(spark, sf_dir)
    return rows.select("group_id", G.binned(F.col("q"), 1, 51, 16).alias("bin")).groupBy("group_id", "bin").agg(F.count(F.lit(1)).alias("n"))


def chunk_files(spark, sf_dir):
    """Small files in group order: each group's rows, and whether every file keeps to its size."""
    rows = lines(spark, sf_dir).select("group_id", "row_key", "l_quantity")
    chunks = S.write_chunks(rows, scratch(spark, "chunks"), 64, 64 * 500)
    sizes = chunks.groupBy("file").agg(F.sum("n_rows").alias("n"))
    return chunks.join(sizes, "file").groupBy("group_id").agg(F.sum("n_rows").alias("n_rows"), (F.max("n") <= 500).alias("small"))


def quantile_bins(spark, sf_dir):
    """Edges of sixteen bins of equal size over all prices, and how many rows each bin has."""
    rows = S.click_rows(spark, sf_dir).select("c")
    edges = rows.agg(F.expr("percentile(c, array(" + ", ".join(str(k / 16) for k in range(1, 16)) + "))").alias("edges"))
    binned = rows.crossJoin(F.broadcast(edges)).select(F.size(F.filter("edges", lambda e: e < F.col("c"))).alias("bin"))
    return binned.groupBy("bin").agg(F.count(F.lit(1)).alias("n"))


QUERIES = {f.__name__: f for f in (chunk_files, quantile_bins, group_assign, group_stats, skew_ratio, group_profile, group_large_flag, config_grid, config_random, unit_enumeration, group_materialise, hashed_features, scaled_features, holdout_exact, holdout_bernoulli, shuffle_order, reshuffle_order, minibatch_sizes, gbdt_bins)}

STATS_COLUMNS = "group_id, n_rows, n_rows * 8 AS n_bytes, n_rows / sum(n_rows) OVER () AS share, (coalesce(sum(n_rows) OVER (ORDER BY group_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::bigint AS row_offset"
_order_sql = lambda seed: f"SELECT group_id, (row_number() OVER (PARTITION BY group_id ORDER BY {Q.h32(repr(seed) + ' || row_key')}, row_key) - 1)::bigint AS pos, row_key FROM grouped"
ORACLES = {
    "chunk_files": f"WITH {Q.stats()} SELECT group_id, n_rows, true AS small FROM stats",
    "quantile_bins": f"WITH {Q.click()}, e AS (SELECT quantile_cont(c, [" + ", ".join(str(k / 16) for k in range(1, 16)) + "]) AS edges FROM click) SELECT len(list_filter(edges, lambda x: x < c))::int AS bin, count(*)::bigint AS n FROM click, e GROUP BY ALL",
    "group_assign": "SELECT row_number() OVER (ORDER BY n_name, c_mktsegment)::bigint AS group_id, n_name, c_mktsegment, count(*)::bigint AS n_rows FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name, c_mktsegment",
    "group_stats": f"WITH {Q.stats()} SELECT {STATS_COLUMNS} FROM stats",
    "skew_ratio": " UNION ALL ".join(f"(WITH {Q.stats(s)} SELECT count(*)::bigint AS g, sum(n_rows)::bigint AS n, max(n_rows)::bigint AS n_max, max(n_rows) / sum(n_rows) AS ratio, '{s}' AS scheme FROM stats)" for s in ("country18", "partner280", "device2")),
    "group_profile": f"WITH {Q.stats('partner280')} SELECT group_id, n_rows, (SELECT count(*) + 1 FROM stats b WHERE b.n_rows > a.n_rows OR (b.n_rows = a.n_rows AND b.group_id < a.group_id))::int AS rank, (SELECT sum(n_rows) FROM stats b WHERE b.n_rows > a.n_rows OR (b.n_rows = a.n_rows AND b.group_id <= a.group_id)) / (SELECT sum(n_rows) FROM stats) AS cum_share FROM stats a",
    "group_large_flag": f"WITH {Q.stats()} SELECT group_id, n_rows, (n_rows >= (SELECT quantile_cont(n_rows, 0.5) FROM stats))::int AS is_large FROM stats",
    "config_grid": "SELECT row_number() OVER (ORDER BY rate DESC, l1 DESC)::int AS config_id, rate, l1 FROM (VALUES (1.0::double), (0.5), (0.1)) a(rate), (VALUES (1.0::double), (0.5), (0.1), (0.05)) b(l1)",
    "config_random": f"SELECT i::int AS config_id, round(exp(ln(0.001) + {Q.h32(repr('7:rate:') + ' || i::varchar')} / 4294967296.0 * (ln(1.0) - ln(0.001))), 6) AS rate, round({Q.h32(repr('7:l1:') + ' || i::varchar')} / 4294967296.0, 6) AS l1 FROM range(1, 31) r(i)",
    "unit_enumeration": f"WITH {Q.stats('uniform', g=50)} SELECT group_id, i::int AS config_id, (10 + i % 3)::int AS epochs, n_rows FROM stats, range(1, 31) r(i)",
    "group_materialise": f"WITH {Q.grouped()} SELECT group_id, count(*)::bigint AS n_rows, sum(l_quantity) AS sum_quantity FROM grouped GROUP BY group_id",
    "hashed_features": f"WITH {Q.click()}, b AS (" + " UNION ALL ".join(f"SELECT group_id, ({Q.h32(repr(c + '=') + f' || {c}')} % 16)::int AS bucket FROM click" for c in S.CATEGORIES) + ") SELECT group_id, bucket, count(*)::bigint AS n FROM b GROUP BY ALL",
    "scaled_features": f"WITH {Q.click()}, l AS (SELECT group_id, min(q) a, max(q) b, min(c) e, max(c) f FROM click GROUP BY group_id) SELECT group_id, sum(round((q - a) / (b - a) * 1e6)) AS q_sum, round(max((c - e) / (f - e)), 6) AS c_max, round(min((c - e) / (f - e)), 6) AS c_min FROM click JOIN l USING (group_id) GROUP BY group_id",
    "holdout_exact": f"WITH {Q.grouped()}, r AS (SELECT group_id, row_key, row_number() OVER (PARTITION BY group_id ORDER BY {Q.h32(repr('valid0:') + ' || row_key')}, row_key) AS k, count(*) OVER (PARTITION BY group_id) AS n FROM grouped) SELECT group_id, count(*) FILTER (WHERE n > 1 AND 10 * k < n + 10)::bigint AS n_valid, max(row_key) FILTER (WHERE n > 1 AND 10 * k < n + 10) AS last_key FROM r GROUP BY group_id",
    "holdout_bernoulli": f"WITH {Q.grouped()} SELECT group_id, count(*) FILTER (WHERE {Q.h32(repr('valid0:') + ' || row_key')} % 100 < 10)::bigint AS n_valid FROM grouped GROUP BY group_id",
    "shuffle_order": f"WITH {Q.grouped()} {_order_sql('order0:')}",
    "reshuffle_order": f"WITH {Q.grouped()} {_order_sql('order0:3:')}",
    "minibatch_sizes": f"WITH {Q.stats()} SELECT group_id, b::bigint AS batch, least(32, n_rows - 32 * b)::bigint AS n FROM stats, unnest(range((n_rows + 31) // 32)) u(b)",
    "gbdt_bins": f"WITH {Q.click()} SELECT group_id, least(15, greatest(0, floor((q - 1) * 16 / 50.0)))::int AS bin, count(*)::bigint AS n FROM click GROUP BY ALL",
}
