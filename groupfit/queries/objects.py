"""Relational operators on the methods' own objects: units, placements, visits, curves and costs."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from groupfit.functions.keys import h32
from groupfit.functions.storage import write_table
from groupfit.operators import place as P
from groupfit.sources.frames import click_matrix, click_rows, table

from . import sqltext as Q
from .placement import _cost_src, _costs, cost_sql, walk
from .spec import line_stats, lines

QUERIES, ORACLES = {}, {}


def query(sql: str | None = None):
    """Register a query with the SQL that gives the same rows."""

    def put(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return put


def curve(spark, sf_dir):
    """(group_id, step, n, loss): a fixed predictor's loss on tenths of each group, as a curve that a method could give."""
    p = F.least(F.greatest(F.col("q") / 50.0, F.lit(0.02)), F.lit(0.98))
    rows = click_rows(spark, sf_dir).withColumn("step", (h32(F.concat(F.lit("step:"), "row_key")) % 10).cast("int"))
    each = -F.when(F.col("y") == 1, F.log(p)).otherwise(F.log(1 - p))
    return rows.groupBy("group_id", "step").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg(each), 6).alias("loss"))


_P = "least(greatest(q / 50.0, 0.02), 0.98)"
_CURVE = f"WITH {Q.click()}, curve AS MATERIALIZED (SELECT group_id, ({Q.h32(repr('step:') + ' || row_key')} % 10)::int AS step, count(*) AS n, round(avg(-CASE WHEN y = 1 THEN ln({_P}) ELSE ln(1 - {_P}) END), 6) AS loss FROM click GROUP BY ALL) "


@query(f"WITH {Q.stats()} SELECT group_id, config_id::int AS config_id, 10 * n_rows AS work FROM stats, range(1, 13) c(config_id)")
def join_units_shuffle_hash(spark, sf_dir):
    """Units and the sizes of their groups, both dealt by group."""
    stats = write_table(line_stats(spark, sf_dir).select("group_id", "n_rows"), "stats")
    units = stats.select("group_id").crossJoin(F.broadcast(spark.range(1, 13).select(F.col("id").cast("int").alias("config_id"))))
    return units.join(stats.hint("shuffle_hash"), "group_id").select("group_id", "config_id", (10 * F.col("n_rows")).alias("work"))


@query(f"WITH {Q.stats()} SELECT group_id, count(*) AS n, round(sum(l_quantity / n_rows), 6) AS mean FROM grouped JOIN stats USING (group_id) GROUP BY group_id")
def join_stats_broadcast(spark, sf_dir):
    """Statistics back to the rows of their groups: as many rows as the scheme has intervals, so they are broadcast."""
    stats = line_stats(spark, sf_dir).select("group_id", "n_rows")
    return lines(spark, sf_dir).join(F.broadcast(stats), "group_id").groupBy("group_id").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(F.col("l_quantity") / F.col("n_rows")), 6).alias("mean"))


@query(f"WITH RECURSIVE {walk(8, 'relaxed', 'partner280')}, s AS (SELECT group_id, worker_id, lo AS start, hi AS stop FROM placed) SELECT a.group_id, a.worker_id, count(*)::bigint AS meets FROM s a JOIN s b ON a.start < b.stop AND b.start < a.stop GROUP BY a.group_id, a.worker_id")
def join_range_bucketed(spark, sf_dir):
    """Shards whose row ranges overlap, by an equi join on cells of the range axis, with the overlap as residual."""
    s = write_table(P.place_wrap(line_stats(spark, sf_dir, "partner280"), 8, "relaxed").select("group_id", "worker_id", F.col("lo").alias("start"), F.col("hi").alias("stop")), "ranges")
    width = s.agg(F.max(F.col("stop") - F.col("start")).alias("w"))
    cells = s.crossJoin(F.broadcast(width)).withColumn("cell", F.explode(F.sequence(F.floor(F.col("start") / F.col("w")), F.floor((F.col("stop") - 1) / F.col("w")))))
    a, b = cells.alias("a"), cells.alias("b")
    # A pair that shares two cells counts in the cell where the later one begins.
    both = a.join(b, F.col("a.cell") == F.col("b.cell")).where("a.start < b.stop and b.start < a.stop and a.cell = floor(greatest(a.start, b.start) / a.w)")
    return both.groupBy(F.col("a.group_id").alias("group_id"), F.col("a.worker_id").alias("worker_id")).agg(F.count(F.lit(1)).alias("meets"))


@query(_CURVE + "SELECT group_id, step, (SELECT max(b.step) FROM curve b WHERE b.group_id = a.group_id AND b.step <= a.step AND b.step % 3 = b.group_id % 3) AS model_step FROM curve a")
def asof_model(spark, sf_dir):
    """The latest model at or before each step, where models come out at every third step."""
    w = Window.partitionBy("group_id").orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    out = F.when(F.col("step") % 3 == F.col("group_id") % 3, F.col("step"))
    return curve(spark, sf_dir).select("group_id", "step", F.last(out, ignorenulls=True).over(w).alias("model_step"))


@query(f"WITH RECURSIVE {walk(8, 'relaxed')}, x AS (SELECT group_id, worker_id, sum(n_rows)::bigint AS n FROM placed GROUP BY ALL), y AS (SELECT group_id, w::int AS worker_id, (n_rows // 8 + (w < n_rows % 8)::int)::bigint AS n FROM stats, range(8) t(w)) SELECT coalesce(x.group_id, y.group_id) AS group_id, coalesce(x.worker_id, y.worker_id) AS worker_id, x.n AS wrapped, y.n AS sharded FROM x FULL JOIN y ON x.group_id = y.group_id AND x.worker_id = y.worker_id WHERE x.n IS DISTINCT FROM y.n")
def full_placement_diff(spark, sf_dir):
    """Where a wrapped placement and even shards differ, group by group and worker by worker."""
    stats = write_table(line_stats(spark, sf_dir), "stats")
    rows = lambda df, name: df.groupBy("group_id", "worker_id").agg(F.sum("n_rows").alias(name))
    both = rows(P.place_wrap(stats, 8, "relaxed"), "wrapped").join(rows(P.place_shards(stats, 8), "sharded"), ["group_id", "worker_id"], "full")
    return both.where(~F.col("wrapped").eqNullSafe(F.col("sharded")))


@query(_CURVE + "SELECT group_id, step, loss FROM (SELECT DISTINCT group_id FROM curve) g, LATERAL (SELECT step, loss FROM curve c WHERE c.group_id = g.group_id ORDER BY loss, step LIMIT 3) t")
def lateral_topk(spark, sf_dir):
    """The three best steps of each group."""
    curve(spark, sf_dir).createOrReplaceTempView("_curve")
    return spark.sql("SELECT group_id, step, loss FROM (SELECT DISTINCT group_id FROM _curve) g, LATERAL (SELECT step, loss FROM _curve c WHERE c.group_id = g.group_id ORDER BY loss, step LIMIT 3) t")


@query(_CURVE + "SELECT group_id, step AS best, loss FROM curve QUALIFY row_number() OVER (PARTITION BY group_id ORDER BY loss, step) = 1")
def best_per_group_maxby(spark, sf_dir):
    """The best step of each group as an aggregate, without a window."""
    return curve(spark, sf_dir).groupBy("group_id").agg(F.min_by("step", F.struct("loss", "step")).alias("best"), F.min("loss").alias("loss"))


@query(_CURVE + "SELECT group_id, step, round(loss - lag(loss) OVER (PARTITION BY group_id ORDER BY step), 6) AS change FROM curve")
def win_lag_loss(spark, sf_dir):
    w = Window.partitionBy("group_id").orderBy("step")
    return curve(spark, sf_dir).select("group_id", "step", F.round(F.col("loss") - F.lag("loss").over(w), 6).alias("change"))


@query(_CURVE + "SELECT group_id, step, round(avg(loss) OVER (PARTITION BY group_id ORDER BY step ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 5) AS smooth FROM curve")
def win_moving_avg(spark, sf_dir):
    """Curves smoothed over three steps."""
    w = Window.partitionBy("group_id").orderBy("step").rowsBetween(-2, 0)
    return curve(spark, sf_dir).select("group_id", "step", F.round(F.avg("loss").over(w), 5).alias("smooth"))


@query(_CURVE + "SELECT step, round(avg(loss), 5) AS loss FROM curve GROUP BY step ORDER BY round(avg(loss), 5), step LIMIT 3")
def topk_configs(spark, sf_dir):
    """The three steps that are best over all groups."""
    mean = curve(spark, sf_dir).groupBy("step").agg(F.round(F.avg("loss"), 5).alias("loss"))
    return mean.orderBy("loss", "step").limit(3)


@query(f"WITH {Q.grouped()}, s AS (SELECT group_id, ntile(4) OVER (PARTITION BY group_id ORDER BY {Q.h32(repr('order0:') + ' || row_key')}, row_key) AS shard FROM grouped) SELECT group_id, shard::int AS shard, count(*) AS n FROM s GROUP BY ALL")
def win_ntile_shards(spark, sf_dir):
    """Each group in four equal shards of its random order."""
    w = Window.partitionBy("group_id").orderBy(h32(F.concat(F.lit("order0:"), "row_key")), "row_key")
    return lines(spark, sf_dir).select("group_id", "row_key").withColumn("shard", F.ntile(4).over(w)).groupBy("group_id", "shard").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {Q.stats('partner280')} SELECT group_id, (SELECT coalesce(sum(b.n_rows), 0) FROM stats b WHERE b.group_id < a.group_id)::bigint AS row_offset FROM stats a")
def win_prefix_offsets(spark, sf_dir):
    """Where each group begins when all are laid end to end."""
    return line_stats(spark, sf_dir, "partner280").select("group_id", "row_offset")


@query(f"WITH {Q.stats('partner280')} SELECT group_id, n_rows FROM stats WHERE n_rows > (SELECT avg(n_rows) FROM stats)")
def subq_scalar(spark, sf_dir):
    """Groups above the mean size."""
    line_stats(spark, sf_dir, "partner280").createOrReplaceTempView("_stats")
    return spark.sql("SELECT group_id, n_rows FROM _stats WHERE n_rows > (SELECT avg(n_rows) FROM _stats)")


@query(f"WITH {Q.stats('partner280')} SELECT group_id FROM stats s WHERE NOT EXISTS (SELECT 1 FROM grouped g WHERE g.group_id = s.group_id AND l_returnflag = 'R' AND l_quantity > 45)")
def subq_exists(spark, sf_dir):
    """Groups without a returned line of more than 45."""
    line_stats(spark, sf_dir, "partner280").createOrReplaceTempView("_stats")
    lines(spark, sf_dir, "partner280").createOrReplaceTempView("_lines")
    return spark.sql("SELECT group_id FROM _stats s WHERE NOT EXISTS (SELECT 1 FROM _lines g WHERE g.group_id = s.group_id AND l_returnflag = 'R' AND l_quantity > 45)")


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_quantity)::bigint AS quantity, sum(round(l_extendedprice * 100)::bigint)::bigint AS cents FROM lineitem WHERE l_discount >= 0.05 GROUP BY ALL")
def scan_lineitem(spark, sf_dir):
    """A scan that reads five columns and pushes its filter down."""
    rows = table(spark, sf_dir, "lineitem").where("l_discount >= 0.05")
    return rows.groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("quantity"), F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")).alias("cents"))


@query(f"WITH {Q.matrix()} SELECT group_id, k::int AS k, round(sum(x[k + 1]), 4) AS total FROM matrix, range(21) r(k) GROUP BY ALL")
def feature_projection(spark, sf_dir):
    """Feature vectors, summed by position."""
    return click_matrix(spark, sf_dir).select("group_id", F.posexplode("x").alias("k", "v")).groupBy("group_id", "k").agg(F.round(F.sum("v"), 4).alias("total"))


_TERMS = ("compute", "io", "network", "idle", "total")


@query("SELECT system, pattern, " + ", ".join(f"max(value) FILTER (WHERE term = '{t}') AS {t}" for t in _TERMS) + f" FROM ({cost_sql(_cost_src(), '', _TERMS)}) GROUP BY ALL")
def pivot_costs(spark, sf_dir):
    """A row per system and pattern, a column per term."""
    return _costs(spark, sf_dir).where(F.col("term").isin(*_TERMS)).groupBy("system", "pattern").pivot("term", list(_TERMS)).agg(F.max("value"))


@query(f"SELECT system, pattern, term, value FROM ({cost_sql(_cost_src(), '', _TERMS)})")
def unpivot_costs(spark, sf_dir):
    return pivot_costs(spark, sf_dir).unpivot(["system", "pattern"], list(_TERMS), "term", "value")


@query("SELECT at_ AS \"at\", event_type, count(*) AS n FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL 1 HOUR * k AS at_, event_type FROM events, range(2) r(k)) GROUP BY ALL")
def stream_sliding(spark, sf_dir):
    from groupfit.streaming.groups import sliding

    return sliding(table(spark, sf_dir, "events")).select(F.col("at").cast("timestamp_ntz").alias("at"), "event_type", "n")


@query(f"WITH RECURSIVE {walk(8, 'relaxed', 'partner280')} SELECT group_id, (row_number() OVER (PARTITION BY group_id ORDER BY worker_id) - 1)::int AS shard_id, worker_id, lo, hi, n_rows FROM placed")
def udtf_place_wrap(spark, sf_dir):
    """The wrapped placement as a table function of SQL."""
    from groupfit.api import register_sql

    register_sql(spark)
    line_stats(spark, sf_dir, "partner280").select("group_id", "n_rows").createOrReplaceTempView("_groups")
    return spark.sql("SELECT * FROM place_wrap_tf(TABLE(_groups) WITH SINGLE PARTITION, 8)")


@query()
def sql_surface(spark, sf_dir):
    """Model selection written in SQL: rows by group into a table function, the best model of each group out."""
    from groupfit.api import register_sql

    register_sql(spark)
    click_matrix(spark, sf_dir).createOrReplaceTempView("_clicks")
    return spark.sql("""
      SELECT group_id, config_id, n_valid, n_right FROM (
        SELECT *, row_number() OVER (PARTITION BY group_id ORDER BY n_right DESC, config_id) AS k
        FROM learn_groups(TABLE(_clicks) PARTITION BY (group_id) ORDER BY (row_key), '{"rate": [1.0, 0.5, 0.1], "l1": [1.0, 0.5, 0.1, 0.05]}', 10))
      WHERE k = 1""")
