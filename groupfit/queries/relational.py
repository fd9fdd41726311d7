"""Measures, and the relational operators and functions around the methods."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from groupfit.functions.keys import axpy, dot, row_key
from groupfit.functions.storage import scratch
from groupfit.operators import measures as M
from groupfit.sources.frames import click_rows, table

from . import sqltext as Q
from .spec import lines

QUERIES, ORACLES = {}, {}


def query(sql: str | None = None):
    """Register a query with the SQL that gives the same rows."""

    def put(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return put


def scored(spark, sf_dir):
    """Rows with a simple score in steps of a fiftieth, which groups with odd numbers should reverse."""
    return click_rows(spark, sf_dir).select("group_id", (F.col("q") / 50.0).alias("p"), "y")


_S = f"WITH {Q.click()}, s AS (SELECT group_id, q / 50.0 AS p, y FROM click) "


@query(_S + "SELECT group_id, avg(((p > 0.5)::int = y)::int) AS accuracy FROM s GROUP BY group_id")
def val_accuracy(spark, sf_dir):
    return M.val_accuracy(scored(spark, sf_dir))


@query(_S + "SELECT group_id, round(avg(-CASE WHEN y = 1 THEN ln(least(greatest(p, 1e-12), 1 - 1e-12)) ELSE ln(1 - least(greatest(p, 1e-12), 1 - 1e-12)) END), 6) AS logloss FROM s GROUP BY group_id")
def logloss(spark, sf_dir):
    return M.logloss(scored(spark, sf_dir))


@query(_S + "SELECT group_id, count(*) FILTER (WHERE p > 0.5 AND y = 1) AS tp, count(*) FILTER (WHERE p > 0.5 AND y = 0) AS fp, count(*) FILTER (WHERE p <= 0.5 AND y = 1) AS fn, count(*) FILTER (WHERE p <= 0.5 AND y = 0) AS tn FROM s GROUP BY group_id")
def confusion(spark, sf_dir):
    return M.confusion(scored(spark, sf_dir))


@query(f"WITH {Q.click()}, s AS (SELECT group_id, q / 50.0 AS p, y FROM click), c AS (SELECT group_id, sum((p > 0.5 AND y = 1)::int) AS tp, sum((p > 0.5 AND y = 0)::int) AS fp, sum((p <= 0.5 AND y = 1)::int) AS fn FROM s GROUP BY group_id) SELECT group_id, round(tp / nullif(tp + fp, 0), 6) AS precision, round(tp / nullif(tp + fn, 0), 6) AS recall, round(2 * tp / nullif(2 * tp + fp + fn, 0), 6) AS f1 FROM c")
def prf1(spark, sf_dir):
    return M.prf1(scored(spark, sf_dir))


@query(_S + "SELECT group_id, round(sqrt(avg((p - y) * (p - y))), 6) AS rmse FROM s GROUP BY group_id")
def rmse(spark, sf_dir):
    return M.rmse(scored(spark, sf_dir))


@query(f"WITH {Q.click()}, e AS (SELECT group_id, q, sum(y) AS a, sum(1 - y) AS b FROM click GROUP BY group_id, q) SELECT x.group_id, round(sum(x.a * z.b * CASE WHEN x.q > z.q THEN 1.0 WHEN x.q = z.q THEN 0.5 ELSE 0 END) / sum(x.a * z.b), 6) AS auc FROM e x JOIN e z USING (group_id) GROUP BY x.group_id")
def auc(spark, sf_dir):
    return M.auc(scored(spark, sf_dir))


@query(f"WITH {Q.click()}, a AS (SELECT group_id, avg(((q > 25)::int = y)::int) AS x FROM click GROUP BY group_id) SELECT max(x) - min(x) AS gap FROM a")
def fairness_gap(spark, sf_dir):
    return M.fairness_gap(scored(spark, sf_dir))


@query(f"WITH {Q.grouped()} SELECT group_id, count(*) AS n, sum(l_quantity)::bigint AS q, max(l_linenumber) AS last FROM grouped GROUP BY group_id")
def group_sums(spark, sf_dir):
    return lines(spark, sf_dir).groupBy("group_id").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("q"), F.max("l_linenumber").alias("last"))


@query(f"WITH {Q.grouped()} SELECT group_id, round(avg(l_quantity), 6) AS mean, round(var_samp(l_quantity), 4) AS var, round(corr(l_quantity, l_linenumber), 4) AS corr FROM grouped GROUP BY group_id")
def group_moments(spark, sf_dir):
    return lines(spark, sf_dir).groupBy("group_id").agg(F.round(F.avg("l_quantity"), 6).alias("mean"), F.round(F.var_samp("l_quantity"), 4).alias("var"), F.round(F.corr("l_quantity", "l_linenumber"), 4).alias("corr"))


@query("SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity BETWEEN 10 AND 12 AND l_returnflag IN ('A', 'R') AND NOT l_linestatus = 'O'")
def filter_pred_mix(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").where("l_quantity between 10 and 12 and l_returnflag in ('A', 'R') and not l_linestatus = 'O'").select("l_orderkey", "l_linenumber", "l_quantity")


@query(f"WITH {Q.grouped()} SELECT row_key, l_quantity FROM grouped WHERE group_id = 3")
def filter_group(spark, sf_dir):
    return lines(spark, sf_dir).where("group_id = 3").select("row_key", "l_quantity")


@query("SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority")
def join_orders_merge(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "orders").hint("merge"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def semi_labelled_docs(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id", "lang").join(table(spark, sf_dir, "labels"), "doc_id", "left_semi")


@query("SELECT doc_id, lang FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
def anti_unlabelled_docs(spark, sf_dir):
    return table(spark, sf_dir, "documents").select("doc_id", "lang").join(table(spark, sf_dir, "labels"), "doc_id", "left_anti")


@query("SELECT l_orderkey, string_agg(l_linenumber::varchar, ',' ORDER BY l_linenumber) AS lines FROM lineitem GROUP BY l_orderkey")
def collect_sorted_rows(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.array_join(F.sort_array(F.collect_list("l_linenumber")), ",").alias("lines"))


@query("SELECT event_type, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
def distinct_exact(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"))


@query()
def distinct_approx(spark, sf_dir):
    """Approximate against exact distinct users, and whether the error is within a tenth."""
    x = table(spark, sf_dir, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("users"), F.approx_count_distinct("user_id", 0.02).alias("approx"))
    return x.withColumn("good", F.abs(F.col("approx") - F.col("users")) <= 0.1 * F.col("users"))


@query("SELECT l_returnflag, count(*) FILTER (WHERE l_quantity > 25) AS many, count(*) AS n FROM lineitem GROUP BY l_returnflag")
def filtered_agg(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.count_if(F.col("l_quantity") > 25).alias("many"), F.count(F.lit(1)).alias("n"))


def _two(spark, sf_dir):
    return table(spark, sf_dir, "customer").join(F.broadcast(table(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))


_TWO = "FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY"


@query(f"SELECT n_name, c_mktsegment, count(*) AS n {_TWO} ROLLUP (n_name, c_mktsegment)")
def rollup_groups(spark, sf_dir):
    return _two(spark, sf_dir).rollup("n_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query(f"SELECT n_name, c_mktsegment, count(*) AS n, (grouping(n_name) * 2 + grouping(c_mktsegment))::bigint AS level {_TWO} CUBE (n_name, c_mktsegment)")
def cube_groups(spark, sf_dir):
    return _two(spark, sf_dir).cube("n_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().alias("level"))


@query(f"SELECT n_name, c_mktsegment, count(*) AS n {_TWO} GROUPING SETS ((n_name), (c_mktsegment))")
def grouping_sets_groups(spark, sf_dir):
    return _two(spark, sf_dir).groupingSets([["n_name"], ["c_mktsegment"]], "n_name", "c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT lang, count(*) FILTER (WHERE quality = 0) AS bad, count(*) FILTER (WHERE quality = 1) AS good FROM documents JOIN labels USING (doc_id) GROUP BY lang")
def pivot_labels(spark, sf_dir):
    x = table(spark, sf_dir, "documents").join(table(spark, sf_dir, "labels"), "doc_id").groupBy("lang").pivot("quality", [0, 1]).agg(F.count(F.lit(1)))
    return x.select("lang", F.coalesce("0", F.lit(0)).alias("bad"), F.coalesce("1", F.lit(0)).alias("good"))


@query("SELECT doc_id, 'quality' AS label, quality AS value FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels")
def unpivot_labels(spark, sf_dir):
    return table(spark, sf_dir, "labels").unpivot("doc_id", ["quality", "toxic"], "label", "value")


@query("SELECT s_suppkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER w, 6) AS pr FROM supplier WINDOW w AS (PARTITION BY s_nationkey ORDER BY s_acctbal, s_suppkey)")
def win_ranking(spark, sf_dir):
    w = Window.partitionBy("s_nationkey").orderBy("s_acctbal", "s_suppkey")
    return table(spark, sf_dir, "supplier").select("s_suppkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("nt"), F.round(F.percent_rank().over(w), 6).alias("pr"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 50 PRECEDING AND 50 FOLLOWING) AS near FROM events")
def win_range_frame(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-50, 50)
    return table(spark, sf_dir, "events").select("event_id", F.count(F.lit(1)).over(w).alias("near"))


@query("SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10 OFFSET 5")
def sort_limit_offset(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").offset(5).limit(10)


@query("SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier")
def setop_intersect(spark, sf_dir):
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")).intersect(table(spark, sf_dir, "supplier").select("s_nationkey"))


@query("SELECT n_nationkey AS k FROM nation EXCEPT SELECT s_nationkey FROM supplier WHERE s_acctbal > 5000")
def setop_except(spark, sf_dir):
    return table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("k")).subtract(table(spark, sf_dir, "supplier").where("s_acctbal > 5000").select("s_nationkey"))


@query("SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
def setop_except_all(spark, sf_dir):
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")).exceptAll(table(spark, sf_dir, "supplier").select("s_nationkey"))


@query("SELECT r_name AS name FROM region UNION SELECT n_name FROM nation")
def setop_union(spark, sf_dir):
    return table(spark, sf_dir, "region").select(F.col("r_name").alias("name")).union(table(spark, sf_dir, "nation").select("n_name")).distinct()


@query(f"SELECT doc_id FROM documents WHERE {Q.h32(repr('sample:') + ' || doc_id::varchar')} % 100 < 20")
def sample_hash(spark, sf_dir):
    from groupfit.functions.keys import h32

    return table(spark, sf_dir, "documents").where(h32(F.concat(F.lit("sample:"), F.col("doc_id").cast("string"))) % 100 < 20).select("doc_id")


@query("SELECT c_custkey FROM customer c WHERE c_acctbal > (SELECT 1.5 * avg(c_acctbal) FROM customer d WHERE d.c_nationkey = c.c_nationkey)")
def subq_correlated(spark, sf_dir):
    table(spark, sf_dir, "customer").createOrReplaceTempView("_customer")
    return spark.sql("SELECT c_custkey FROM _customer c WHERE c_acctbal > (SELECT 1.5 * avg(c_acctbal) FROM _customer d WHERE d.c_nationkey = c.c_nationkey)")


@query("SELECT user_id, event_id, round(coalesce(CASE WHEN event_id % 7 = 0 THEN NULL ELSE value END, avg(CASE WHEN event_id % 7 = 0 THEN NULL ELSE value END) OVER (PARTITION BY event_type)), 6) AS filled FROM events")
def impute_group_mean(spark, sf_dir):
    e = table(spark, sf_dir, "events").withColumn("v", F.when(F.col("event_id") % 7 != 0, F.col("value")))
    means = e.groupBy("event_type").agg(F.avg("v").alias("mean"))
    return e.join(F.broadcast(means), "event_type").select("user_id", "event_id", F.round(F.coalesce("v", "mean"), 6).alias("filled"))


@query("SELECT p_partkey, round(exp(p_size / 50.0), 6) AS e, round(ln(p_retailprice), 6) AS l, round(sqrt(p_size), 6) AS r, p_size % 7 AS m, p_size // 7 AS d, greatest(p_size, 25) AS g, sign(p_size - 25)::int AS s FROM part")
def fn_math(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_partkey", F.round(F.exp(F.col("p_size") / 50.0), 6).alias("e"), F.round(F.log("p_retailprice"), 6).alias("l"), F.round(F.sqrt("p_size"), 6).alias("r"), (F.col("p_size") % 7).alias("m"), F.expr("p_size div 7").alias("d"), F.greatest("p_size", F.lit(25)).alias("g"), F.signum(F.col("p_size") - 25).cast("int").alias("s"))


@query("SELECT p_partkey, md5(p_name) AS h, lower(p_brand) AS b, length(p_type) AS n, substr(p_name, 1, 5) AS s, lpad(p_size::varchar, 4, '0') AS z, regexp_replace(p_type, '[AEIOU]', '', 'g') AS v, strpos(p_name, 'e') AS at FROM part")
def fn_string(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_partkey", F.md5("p_name").alias("h"), F.lower("p_brand").alias("b"), F.length("p_type").alias("n"), F.substring("p_name", 1, 5).alias("s"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("z"), F.regexp_replace("p_type", "[AEIOU]", "").alias("v"), F.instr("p_name", "e").alias("at"))


@query("SELECT o_orderkey, year(o_orderdate)::int AS y, month(o_orderdate)::int AS m, day(o_orderdate)::int AS d, datediff('day', DATE '1990-01-01', o_orderdate::date)::int AS n FROM orders")
def fn_date(spark, sf_dir):
    return table(spark, sf_dir, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.dayofmonth("o_orderdate").alias("d"), F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01").cast("date")).alias("n"))


@query("SELECT vec_id, round(list_dot_product(embedding::double[], embedding::double[]), 4) AS norm FROM embeddings")
def fn_array_dot(spark, sf_dir):
    x = F.transform("embedding", lambda v: v.cast("double"))
    return table(spark, sf_dir, "embeddings").select("vec_id", F.round(dot(x, x), 4).alias("norm"))


@query("SELECT vec_id, round(3 * embedding[1]::double, 5) AS first FROM embeddings")
def fn_array_axpy(spark, sf_dir):
    x = F.transform("embedding", lambda v: v.cast("double"))
    return table(spark, sf_dir, "embeddings").select("vec_id", F.round(F.element_at(axpy(F.lit(2.0), x, x), 1), 5).alias("first"))


@query("SELECT event_id, json_extract_string(props, '$.k')::bigint AS k FROM events")
def fn_json(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("SELECT c_nationkey, max(c_acctbal) AS most, arg_max(c_custkey, c_acctbal) AS who FROM customer GROUP BY c_nationkey")
def fn_struct(spark, sf_dir):
    return table(spark, sf_dir, "customer").groupBy("c_nationkey").agg(F.max(F.struct("c_acctbal", "c_custkey")).alias("x")).select("c_nationkey", F.col("x.c_acctbal").alias("most"), F.col("x.c_custkey").alias("who"))


@query("SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 40 THEN 'middle' ELSE 'large' END AS kind, nullif(p_size, 7) AS s FROM part")
def fn_conditional(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_partkey", F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 40, "middle").otherwise("large").alias("kind"), F.nullif("p_size", F.lit(7)).alias("s"))


@query("SELECT k AS name, v AS value FROM (VALUES ('rate', 0.5::double), ('l1', 0.1)) t(k, v)")
def fn_map(spark, sf_dir):
    m = F.map_from_arrays(F.array(F.lit("rate"), F.lit("l1")), F.array(F.lit(0.25), F.lit(0.05)))
    return spark.range(1).select(F.explode(F.transform_values(m, lambda k, v: v * 2)).alias("name", "value"))


@query("SELECT count(*) AS n, sum(l_quantity)::bigint AS q FROM lineitem")
def scan_csv_roundtrip(spark, sf_dir):
    """Written as CSV and read with its schema given."""
    path = scratch(spark, "csv")
    rows = table(spark, sf_dir, "lineitem").select(row_key().alias("row_key"), "l_quantity")
    rows.write.csv(path, header=True)
    return spark.read.schema(rows.schema).csv(path, header=True).agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").cast("long").alias("q"))


@query("SELECT time_bucket(INTERVAL 1 HOUR, ts) AS at, event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    from groupfit.streaming.groups import tumbling

    return tumbling(table(spark, sf_dir, "events")).select(F.col("at").cast("timestamp_ntz").alias("at"), "event_type", "n")


@query()
def stream_session(spark, sf_dir):
    from groupfit.streaming.groups import sessions

    return sessions(table(spark, sf_dir, "events"))
