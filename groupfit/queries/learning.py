"""Learners, modes and the experiments' workloads."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from groupfit.functions.keys import dot, sigmoid
from groupfit.functions.storage import apart, write_table
from groupfit.operators import blocks as B
from groupfit.operators import execute as E
from groupfit.operators import place as P
from groupfit.operators.grouping import assign_groups, binned, group_stats
from groupfit.operators.learn import Boosting, Logistic, Network, Segmenter
from groupfit.sources import frames as S

from . import sqltext as Q


def configs(**axes):
    """A grid as a list of records with config_id from 1."""
    from itertools import product

    return [{"config_id": k, **dict(zip(axes, v, strict=True))} for k, v in enumerate(product(*axes.values()), 1)]


LR = configs(rate=(1.0, 0.5, 0.1), l1=(1.0, 0.5, 0.1, 0.05))
NET = configs(rate=(1e-2, 1e-3, 1e-4, 1e-5), l2=(0.0, 1e-3, 1e-2))
TREES = configs(rate=(1.0, 0.5, 0.1, 0.05), leaves=(7, 15, 31))


def rounded(df):
    return df.select("group_id", "config_id", "n_train", F.round("loss", 6).alias("loss"), "n_valid", "n_right")


def binned_matrix(spark, sf_dir, scheme):
    """Nine features of 16 bins: four numbers, five hashed categories."""
    rows = apart(S.click_rows(spark, sf_dir, scheme, hashed=True))
    bins = [binned(F.col("q"), 1, 51, 16), binned(F.col("d"), 0, 11, 16), binned(F.col("t"), 0, 9, 16), binned(F.col("c"), 0, 1.1e7, 16), *(F.col(c) for c in S.CATEGORIES)]
    from groupfit.functions.keys import h32

    return rows.select("row_key", "group_id", F.array(*bins).cast("array<double>").alias("x"), F.col("y").cast("double").alias("y"), (h32(F.concat(F.lit("valid:"), "row_key")) % 100 < 10).alias("is_valid"))


def windows(spark, sf_dir, scheme="city44"):
    w = S.char_windows(spark, sf_dir, scheme=scheme)
    key = F.concat_ws("|", "doc_id", "window_id")
    from groupfit.functions.keys import h32

    return w.select(key.alias("row_key"), "group_id", F.col("classes").cast("array<double>").alias("x"), F.col("mask").cast("array<double>").alias("y"), (h32(F.concat(F.lit("valid:"), key)) % 100 < 10).alias("is_valid"))


def _lr(scheme, mode="hybrid", solver="lbfgs", grid=None, epochs=10):
    def run(spark, sf_dir):
        return rounded(E.best_per_group(E.fit_grouped(S.click_matrix(spark, sf_dir, scheme), Logistic(solver), grid or LR, epochs, mode)))

    return run


def _gbdt(scheme, mode="hybrid", placement=None, rounds=10, grid=None, sample=1.0):
    def run(spark, sf_dir):
        return rounded(E.best_per_group(E.fit_grouped(binned_matrix(spark, sf_dir, scheme), Boosting(sample=sample), grid or TREES, rounds, mode, placement=placement)))

    return run


def _net(learner, frame, mode="hybrid", epochs=10):
    def run(spark, sf_dir):
        return rounded(E.best_per_group(E.fit_grouped(frame(spark, sf_dir), learner, NET, epochs, mode)))

    return run


def clicks(scheme):
    return lambda spark, sf_dir: S.click_matrix(spark, sf_dir, scheme)


def best_per_group(spark, sf_dir):
    """The best configuration of each group after two epochs of batch gradient descent."""
    return E.best_per_group(bgd_epoch2(spark, sf_dir))


def _bgd(epochs, mode, scheme="country18", p=None, **kw):
    def run(spark, sf_dir):
        grid = configs(rate=(1.0, 0.5))
        out = E.fit_grouped(S.click_matrix(spark, sf_dir, scheme, **kw), Logistic("bgd"), grid, epochs, mode, p)
        return out.select("group_id", "config_id", "n_train", F.round("loss", 6).alias("loss"), "n_valid", "n_right")

    return run


def bgd_epoch2(spark, sf_dir):
    return _bgd(2, "hybrid")(spark, sf_dir)


def summed(df, p, artifact, rule="relaxed"):
    """(group_id, k, value): the numbers that ``artifact(head, x, y)`` gives for the training rows of each shard of a wrapped
    placement, summed over the shards by a shuffle."""
    stats = write_table(group_stats(df), "stats")
    placed = P.place_wrap(stats, p, rule).withColumn("size", F.max("hi").over(Window.partitionBy("group_id")))
    blocks = B.settle(df, B.with_turns(placed, 1), stats.count() + p, p)
    shape = "group_id long, shard_id int, k int, value double"

    def numbers(batches):
        for head, rows in B.shards(batches):
            x, y, valid = B.hold(rows)
            for k, v in enumerate(artifact(head, x[~valid], y[~valid]).ravel()):
                yield head.group_id, head.shard_id, k, float(v)

    def packed(batches):
        schema, held = B.schema_of(shape), []
        for row in numbers(batches):
            held.append(row)
            if len(held) >= 10_000:
                yield B.table(held, schema)
                held = []
        yield B.table(held, schema)

    try:
        parts = write_table(blocks.mapInArrow(packed, shape), "partials")
    finally:
        blocks.unpersist()
    return parts.groupBy("group_id", "k").agg(F.sum("value").alias("value"))


def accum_partials(spark, sf_dir):
    """First-epoch gradients of each group, summed over the shards of the hybrid placement, per feature."""
    learner = Logistic("bgd")
    sums = summed(S.click_matrix(spark, sf_dir), 4, lambda head, x, y: learner.partial(learner.init(head.width, [{}])[0], x, y)[0][0])
    return sums.select("group_id", F.col("k").alias("feature"), F.round("value", 5).alias("grad"))


def mode_agreement(spark, sf_dir):
    """The greatest difference of parameters between the hybrid and a task per group, which must be nothing but rounding."""
    df, grid = S.click_matrix(spark, sf_dir), configs(rate=(1.0, 0.5))
    a, b = (E.fit_grouped(df, Logistic(), grid, 4, m).select("group_id", "config_id", F.col("theta").alias(m)) for m in ("hybrid", "gtp"))
    gap = F.array_max(F.transform(F.arrays_zip("hybrid", "gtp"), lambda x: F.abs(x["hybrid"] - x["gtp"])))
    return a.join(b, ["group_id", "config_id"]).agg((F.max(gap) < 1e-6).cast("int").alias("agree"), F.count(F.lit(1)).alias("units"))


def population_vs_grouped(spark, sf_dir):
    """Held-out accuracy of the best model for all against the best of each of 125 groups of nation and segment, same rows."""
    rows = S.click_matrix(spark, sf_dir, "nation_segment")
    one = E.best_per_group(E.fit_grouped(rows.withColumn("group_id", F.lit(0).cast("long")), Logistic(), LR, 10))
    each = E.best_per_group(E.fit_grouped(rows, Logistic(), LR, 10))
    share = (F.sum("n_right") / F.sum("n_valid")).alias("accuracy")
    return one.agg(share).select(F.lit("population").alias("scope"), "accuracy").union(each.agg(share).select(F.lit("grouped"), "accuracy"))


def accuracy_cdf(spark, sf_dir):
    return E.accuracy_cdf(E.best_per_group(E.fit_grouped(S.click_matrix(spark, sf_dir), Logistic(), configs(rate=(1.0, 0.5)), 5)))


def quality_by_lang(spark, sf_dir):
    """Text quality from plain ratios, a model per language."""
    from groupfit.functions.keys import h32

    docs = S.table(spark, sf_dir, "documents").join(S.table(spark, sf_dir, "labels"), "doc_id").where("text is not null")
    n = F.greatest(F.char_length("text"), F.lit(1)).cast("double")
    x = F.array(F.least(n / 5000.0, F.lit(4.0)), F.regexp_count("text", F.lit("[0-9]")) / n, 10 * F.regexp_count("text", F.lit("[#*$%&|<>]")) / n, 10 * F.regexp_count("text", F.lit("\n")) / n, F.regexp_count("text", F.lit("[A-Z]")) / n, F.lit(1.0))
    rows = assign_groups(docs.withColumn("x", x), "lang").select(F.col("doc_id").cast("string").alias("row_key"), "group_id", "x", F.col("quality").cast("double").alias("y"))
    rows = rows.withColumn("is_valid", h32(F.concat(F.lit("valid:"), "row_key")) % 100 < 10)
    return rounded(E.best_per_group(E.fit_grouped(rows, Logistic(), LR, 10)))


def events_by_user(spark, sf_dir):
    """Error events from hour, value and property, a model per user."""
    from groupfit.functions.keys import h32

    e = S.table(spark, sf_dir, "events")
    x = F.array(F.hour("ts") / 24.0, F.coalesce("value", F.lit(0.0)) / 100.0, F.coalesce(F.get_json_object("props", "$.k").cast("double"), F.lit(0.0)) / 100.0, F.lit(1.0))
    key = F.col("event_id").cast("string")
    rows = e.where("user_id is not null").select(key.alias("row_key"), F.col("user_id").alias("group_id"), x.alias("x"), (F.col("event_type") == "error").cast("double").alias("y"), (h32(F.concat(F.lit("valid:"), key)) % 100 < 10).alias("is_valid"))
    return rounded(E.best_per_group(E.fit_grouped(rows, Logistic(), LR, 10)))


def lr_logloss_epoch(spark, sf_dir):
    """Log-loss and accuracy of fixed parameters, as expressions."""
    theta = F.array(*(F.lit(v) for v in [2.0, -1.0, 0.5, 0.0, *[0.0] * S.BUCKETS, -1.0]))
    z = dot(F.col("x"), theta)
    rows = S.click_matrix(spark, sf_dir).withColumn("p", sigmoid(z))
    loss = -(F.col("y") * F.log("p") + (1 - F.col("y")) * F.log(1 - F.col("p")))
    return rows.groupBy("group_id").agg(F.round(F.avg(loss), 6).alias("loss"), F.avg(((F.col("p") > 0.5).cast("double") == F.col("y")).cast("double")).alias("accuracy"))


def gbdt_hist_root(spark, sf_dir):
    rows = binned_matrix(spark, sf_dir, "country18").where("not is_valid")
    return rows.select("group_id", "y", F.posexplode("x").alias("feature", "bin")).groupBy("group_id", "feature", F.col("bin").cast("int").alias("bin")).agg(F.sum(0.5 - F.col("y")).alias("sum_g"), (F.count(F.lit(1)) * 0.25).alias("sum_h"), F.count(F.lit(1)).alias("cnt"))


QUERIES = {f.__name__: f for f in (best_per_group, bgd_epoch2, accum_partials, mode_agreement, population_vs_grouped, accuracy_cdf, quality_by_lang, events_by_user, lr_logloss_epoch, gbdt_hist_root)}
QUERIES |= {
    "bgd_epoch1": _bgd(1, "hybrid"), "accum_epoch": _bgd(2, "dp"), "fit_serial": _bgd(2, "serial"), "fit_gtp": _bgd(2, "gtp"), "fit_mtp": _bgd(2, "mtp"), "fit_sp": _bgd(2, "sp"),
    "lr_lbfgs_country": _lr("country18"), "lr_lbfgs_partner": _lr("partner280"), "gbdt_country": _gbdt("country18"), "gbdt_partner": _gbdt("partner280"), "gbdt_device": _gbdt("device2"),
    "gbdt_sampled": _gbdt("country18", sample=0.5), "gbdt_even": _gbdt("device2", placement="even"), "mlp_device": _net(Network(), clicks("device2")), "unet_city": _net(Segmenter(dtype="float32"), windows), "fit_dp_sgd": _net(Network(solver="sgd"), clicks("country18"), "dp"), "fit_mop": _net(Network(), clicks("uniform"), "mop"),
}

_GRADS = ", ".join(f"avg((1 / (1 + exp(-z)) - y) * x[{k}])" for k in range(1, S.WIDTH + 1))
_dot = lambda t: " + ".join(f"x[{k}] * {t}[{k}]" for k in range(1, S.WIDTH + 1))
_bgd_sql = lambda epochs, scheme="country18", **kw: (
    f"WITH {Q.matrix(scheme, **kw)}, c(config_id, rate) AS (VALUES (1, 1.0::double), (2, 0.5)), m AS MATERIALIZED (SELECT matrix.*, config_id, rate FROM matrix, c), "
    "t0 AS (SELECT DISTINCT group_id, config_id, list_transform(range(21), lambda i: 0.0::double) AS theta FROM m), "
    + "".join(f"g{e} AS MATERIALIZED (SELECT group_id, config_id, any_value(rate) AS rate, any_value(theta) AS theta, [{_GRADS}] AS g FROM (SELECT m.*, theta, {_dot('theta')} AS z FROM m JOIN t{e - 1} USING (group_id, config_id) WHERE NOT is_valid) GROUP BY group_id, config_id), t{e} AS (SELECT group_id, config_id, list_transform(range(1, 22), lambda i: theta[i] - rate * g[i]) AS theta FROM g{e}), " for e in range(1, epochs + 1))
    + f"s AS (SELECT m.*, {_dot('theta')} AS z FROM m JOIN t{epochs} USING (group_id, config_id)) SELECT group_id, config_id::int AS config_id, count(*) FILTER (WHERE NOT is_valid)::bigint AS n_train, round(avg(ln(1 + exp(z)) - y * z) FILTER (WHERE NOT is_valid), 6) AS loss, count(*) FILTER (WHERE is_valid)::bigint AS n_valid, count(*) FILTER (WHERE is_valid AND (z > 0) = (y > 0.5))::bigint AS n_right FROM s GROUP BY group_id, config_id"
)
_BINS = "[least(15, greatest(0, floor((q - 1) * 16 / 50.0)))::int, least(15, greatest(0, floor(d * 16 / 11.0)))::int, least(15, greatest(0, floor(t * 16 / 9.0)))::int, least(15, greatest(0, floor(c * 16 / 1.1e7)))::int, " + ", ".join(f"({Q.h32(repr(c + '=') + f' || {c}')} % 16)::int" for c in S.CATEGORIES) + "]"
ORACLES = {
    "best_per_group": f"SELECT * FROM ({_bgd_sql(2)}) QUALIFY row_number() OVER (PARTITION BY group_id ORDER BY n_right DESC, loss, config_id) = 1",
    "bgd_epoch1": _bgd_sql(1), "bgd_epoch2": _bgd_sql(2), "accum_epoch": _bgd_sql(2), "fit_serial": _bgd_sql(2), "fit_gtp": _bgd_sql(2), "fit_mtp": _bgd_sql(2), "fit_sp": _bgd_sql(2),
    "accum_partials": f"WITH {Q.matrix()} SELECT group_id, (k - 1)::int AS feature, round(sum((0.5 - y) * x[k]), 5) AS grad FROM matrix, unnest(range(1, 22)) u(k) WHERE NOT is_valid GROUP BY ALL",
    "mode_agreement": f"WITH {Q.stats()} SELECT 1 AS agree, (2 * count(*))::bigint AS units FROM stats",
    "lr_logloss_epoch": f"WITH {Q.matrix()}, p AS (SELECT group_id, y, 1 / (1 + exp(-(2.0 * x[1] - x[2] + 0.5 * x[3] - 1.0))) AS p FROM matrix) SELECT group_id, round(avg(-(y * ln(p) + (1 - y) * ln(1 - p))), 6) AS loss, avg(((p > 0.5)::int = y)::int) AS accuracy FROM p GROUP BY group_id",
    "gbdt_hist_root": f"WITH {Q.click()}, b AS (SELECT group_id, y, {_BINS} AS bins FROM click WHERE {Q.h32(repr('valid:') + ' || row_key')} % 100 >= 10) SELECT group_id, (k - 1)::int AS feature, bins[k] AS bin, sum(0.5 - y)::double AS sum_g, count(*) * 0.25::double AS sum_h, count(*)::bigint AS cnt FROM b, unnest(range(1, 10)) u(k) GROUP BY ALL",
}
