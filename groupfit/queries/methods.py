"""Methods one by one: artifacts, traces and stop rules of the learners as the executor makes them, and models in use."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from groupfit.functions.keys import h32
from groupfit.functions.storage import scratch
from groupfit.operators import blocks as B
from groupfit.operators import execute as E
from groupfit.operators import measures as M
from groupfit.operators import schedule as X
from groupfit.operators.grouping import group_stats, sampled_rows
from groupfit.operators.learn import Boosting, Glm, Linear, Logistic, Network, Softmax
from groupfit.sources import frames as S

from . import sqltext as Q
from .learning import _BINS, LR, _bgd, _bgd_sql, binned_matrix, configs, gbdt_hist_root, rounded, summed
from .placement import walk

FEW = configs(rate=(1.0, 0.5))
VALID = Q.h32("'valid:' || row_key") + " % 100 < 10"
QUERIES, ORACLES = {}, {}


def query(sql=None, name=None):
    """Register a query with the SQL that gives the same rows."""

    def put(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLES[name or f.__name__] = sql
        return f

    return put


query(_bgd_sql(2, "device2"), "hybrid_lr")(_bgd(2, "hybrid", "device2", 3))
query(_bgd_sql(2, "device2"), "fit_dp_lr")(_bgd(2, "dp", "device2", 3))


@query(f"SELECT * FROM ({_bgd_sql(1, 'partner280')}) WHERE group_id IN (SELECT group_id FROM (WITH RECURSIVE {walk(4, 'relaxed', 'partner280')} SELECT group_id FROM placed GROUP BY group_id HAVING count(*) = 1))")
def local_units(spark, sf_dir):
    """Models of the groups that the hybrid leaves whole: trained in place, without exchange."""
    f = E.fit(S.click_matrix(spark, sf_dir, "partner280"), Logistic("bgd"), FEW, 1, "hybrid", 4)
    return rounded(f.scores.join(f.placement.where("not cut").select("group_id"), "group_id", "left_semi"))


# Histograms and trees.

_ROWS = f"WITH {{click}}, b AS (SELECT group_id, row_key, y, {VALID} AS valid, {_BINS} AS bins FROM click)"
_HIST = _ROWS + ", h AS (SELECT group_id, (k - 1)::int AS feature, bins[k] AS bin, sum(0.5 - y)::double AS g, count(*) * 0.25::double AS h, count(*)::bigint AS c FROM b, unnest(range(1, 10)) u(k) WHERE NOT valid GROUP BY ALL)"
_SPLIT = _HIST + """,
tot AS (SELECT group_id, sum(0.5 - y)::double AS tg, count(*) * 0.25::double AS th, count(*) AS tc FROM b WHERE NOT valid GROUP BY group_id),
cum AS (SELECT x.group_id, x.feature, x.bin, sum(z.g) AS gl, sum(z.h) AS hl, sum(z.c) AS cl FROM h x JOIN h z ON x.group_id = z.group_id AND x.feature = z.feature AND z.bin <= x.bin GROUP BY ALL),
best AS (
  SELECT *, round(0.5 * (gl * gl / (hl + 1) + (tg - gl) * (tg - gl) / (th - hl + 1) - tg * tg / (th + 1)), 6) AS gain
  FROM cum JOIN tot USING (group_id) WHERE cl >= 5 AND tc - cl >= 5
  QUALIFY row_number() OVER (PARTITION BY group_id ORDER BY gain DESC, feature, bin) = 1)"""
_ROUND1 = _SPLIT + " SELECT b.group_id, count(*) FILTER (WHERE NOT valid)::bigint AS n_train, count(*) FILTER (WHERE valid)::bigint AS n_valid, round(any_value(-0.5 * gl / (hl + 1)), 6) AS left_value, round(any_value(-0.5 * (tg - gl) / (th - hl + 1)), 6) AS right_value, count(*) FILTER (WHERE valid AND ((CASE WHEN bins[feature + 1] <= bin THEN -gl / (hl + 1) ELSE -(tg - gl) / (th - hl + 1) END) > 0) = (y > 0.5))::bigint AS n_right FROM b JOIN best USING (group_id) GROUP BY b.group_id"


def root_histograms(spark, sf_dir):
    """(group_id, feature, bin, sum_g, sum_h, cnt) of the first round, from the shards' own histograms."""
    learner = Boosting()

    def hist(head, x, y):
        return learner.histograms(x.astype(int), np.zeros(len(y), int), 0.5 - y, np.full(len(y), 0.25), 1)

    sums = summed(binned_matrix(spark, sf_dir, "country18"), 4, hist)
    at = sums.select("group_id", (F.col("k") % 3).alias("m"), F.floor(F.col("k") / 3 % 16).cast("int").alias("bin"), F.floor(F.col("k") / 48).cast("int").alias("feature"), "value")
    one = lambda m: F.max(F.when(F.col("m") == m, F.col("value")))
    return at.groupBy("group_id", "feature", "bin").agg(one(0).alias("sum_g"), one(1).alias("sum_h"), one(2).cast("long").alias("cnt")).where("cnt > 0")


@query(_HIST.format(click=Q.click()) + " SELECT group_id, feature, bin, g AS sum_g, h AS sum_h, c AS cnt FROM h")
def accum_hist(spark, sf_dir):
    return root_histograms(spark, sf_dir)


@query(_HIST.format(click=Q.click()) + " SELECT count(*)::bigint AS bins, sum(c)::bigint AS cells, 0.0::double AS gap FROM h")
def gbdt_hist_merge(spark, sf_dir):
    """Merged histograms against those of all rows at once: how many bins and cells, and the greatest difference."""
    keys = ["group_id", "feature", "bin"]
    direct = gbdt_hist_root(spark, sf_dir).select(*keys, F.col("sum_g").alias("g"), F.col("sum_h").alias("h"))
    both = root_histograms(spark, sf_dir).join(direct, keys, "full")
    gap = F.greatest(F.abs(F.col("sum_g") - F.col("g")), F.abs(F.col("sum_h") - F.col("h")))
    return both.agg(F.count(F.lit(1)).alias("bins"), F.sum("cnt").alias("cells"), F.max(F.coalesce(gap, F.lit(1.0))).alias("gap"))


@query(_SPLIT.format(click=Q.click()) + " SELECT group_id, feature, bin, gain FROM best")
def gbdt_best_split_root(spark, sf_dir):
    """Each group's first split, by prefix sums over the merged histograms; ties go to the lowest feature and bin."""
    upto = Window.partitionBy("group_id", "feature").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0)
    all_ = Window.partitionBy("group_id", "feature")
    h = root_histograms(spark, sf_dir).select("*", *(F.sum(c).over(w).alias(f"{n}{c}") for c in ("sum_g", "sum_h", "cnt") for n, w in (("l", upto), ("t", all_))))
    score = lambda g, x: g * g / (x + 1)
    gl, hl, tg, th = (F.col(c) for c in ("lsum_g", "lsum_h", "tsum_g", "tsum_h"))
    gain = F.round(0.5 * (score(gl, hl) + score(tg - gl, th - hl) - score(tg, th)), 6)
    able = h.where("lcnt >= 5 and tcnt - lcnt >= 5").withColumn("gain", gain)
    first = Window.partitionBy("group_id").orderBy(F.desc("gain"), "feature", "bin")
    return able.withColumn("k", F.row_number().over(first)).where("k = 1").select("group_id", "feature", "bin", "gain")


def _round1(scheme, mode, p=None):
    def run(spark, sf_dir):
        out = E.fit_grouped(binned_matrix(spark, sf_dir, scheme), Boosting(), [{"config_id": 1, "rate": 0.5, "leaves": 2}], 1, mode, p)
        return out.select("group_id", "n_train", "n_valid", F.round(F.get("theta", F.lit(0)), 6).alias("left_value"), F.round(F.get("theta", F.lit(1)), 6).alias("right_value"), "n_right")

    return run


query(_ROUND1.format(click=Q.click()), "gbdt_round1")(_round1("country18", "hybrid"))
query(_ROUND1.format(click=Q.click("device2")), "fit_dp_gbdt")(_round1("device2", "dp", 3))


@query(_ROWS.format(click=Q.click()) + f", s AS (SELECT *, ({Q.h32(repr('order0:') + ' || row_key')} * 4 // 4294967296)::int AS shard FROM b WHERE NOT valid) SELECT group_id, shard, (k - 1)::int AS feature, bins[k] AS bin, round(sum(0.5 - y) / 0.3, 6) AS sum_g, round(count(*) / 0.3, 6) AS cnt FROM s, unnest(range(1, 10)) u(k) WHERE {Q.h32(repr('sample0:1:') + ' || shard || ' + repr(':') + ' || row_key')} % 10000 < 3000 GROUP BY ALL")
def gbdt_sampled_hist(spark, sf_dir):
    """Root histograms of four shards from three tenths of their rows, which each shard draws for itself."""
    rows = binned_matrix(spark, sf_dir, "country18").where("not is_valid").withColumn("shard", F.floor(h32(F.concat(F.lit("order0:"), "row_key")) * 4 / 4294967296).cast("int"))
    few = sampled_rows(rows, 0.3, seed=0, round_=1, shard="shard")
    cells = few.select("group_id", "shard", "y", F.posexplode("x").alias("feature", "bin"))
    return cells.groupBy("group_id", "shard", "feature", F.col("bin").cast("int").alias("bin")).agg(F.round(F.sum(0.5 - F.col("y")) / 0.3, 6).alias("sum_g"), F.round(F.count(F.lit(1)) / 0.3, 6).alias("cnt"))


# Other generalised linear models.

_PLAIN = f"WITH {Q.matrix()}, t AS (SELECT group_id, [x[1], x[2], x[3], 1.0::double] AS x, y FROM matrix WHERE NOT is_valid)"
#: Features of the plain matrix times these are whole numbers.
UNITS = np.array([50.0, 10.0, 8.0, 1.0])


def plain_matrix(spark, sf_dir):
    """Three numbers and the constant."""
    return S.click_matrix(spark, sf_dir).withColumn("x", F.array(*(F.get("x", F.lit(k)) for k in (0, 1, 2, S.WIDTH - 1))))


@query(_PLAIN + " SELECT group_id, a::int AS a, b::int AS b, round(sum(x[a + 1] * x[b + 1]), 4) AS value FROM t, range(4) p(a), range(4) q(b) GROUP BY group_id, a, b")
def normal_equations(spark, sf_dir):
    """The matrix of each group's least squares, summed over shards: Newton's Hessian."""
    learner = Linear()
    sums = summed(plain_matrix(spark, sf_dir), 4, lambda head, x, y: learner.partial(np.zeros((1, 4)), x, y)[0][0, 4:])
    return sums.select("group_id", F.floor(F.col("k") / 4).cast("int").alias("a"), (F.col("k") % 4).alias("b"), F.round("value", 4).alias("value"))


@query(_PLAIN + " SELECT group_id, k::int AS k, round(sum((0.5 * x[1] - 0.25 * x[2] + x[3] + 0.1 - y) * x[k + 1]), 4) AS value FROM t, range(4) p(k) GROUP BY group_id, k")
def linreg_gradient(spark, sf_dir):
    """The learner works in whole numbers, which add up without error in any order: features times UNITS, margins and labels
    times 200. Many sums end on a five in the fifth decimal, where a sum of fractions is rounded by its last bit."""
    learner = Linear("bgd")
    theta = np.array([[0.5, -0.25, 1.0, 0.1]])
    whole = np.rint(200 * theta / UNITS)
    sums = summed(plain_matrix(spark, sf_dir), 4, lambda head, x, y: learner.partial(whole, np.rint(x * UNITS), 200 * y)[0][0])
    unit = F.get(F.array(*(F.lit(200 * u) for u in UNITS.tolist())), F.col("k"))
    return sums.select("group_id", "k", F.round(F.col("value") / unit, 4).alias("value"))


@query(_PLAIN + " SELECT group_id, k::int AS k, round(sum((exp(0.5 * x[1] - 0.25 * x[2] + x[3] + 0.1) - y) * x[k + 1]), 4) AS value FROM t, range(4) p(k) GROUP BY group_id, k")
def poisson_gradient(spark, sf_dir):
    learner, theta = Glm("bgd", family="poisson"), np.array([[0.5, -0.25, 1.0, 0.1]])
    sums = summed(plain_matrix(spark, sf_dir), 4, lambda head, x, y: learner.partial(theta, x, y)[0][0])
    return sums.select("group_id", "k", F.round("value", 4).alias("value"))


@query()
def newton_linear(spark, sf_dir):
    """Least squares of each group by one Newton step: the solution of its normal equations."""
    out = E.fit_grouped(plain_matrix(spark, sf_dir), Linear(), [{"config_id": 1, "rate": 1.0}], 1)
    return out.select("group_id", F.posexplode("theta").alias("k", "v")).select("group_id", "k", F.round("v", 5).alias("value"))


def vectors(spark, sf_dir):
    """Embeddings with a class to tell, in groups of which one has 0.45 of all."""
    key = F.col("vec_id").cast("string")
    rows = S.skewed_groups(S.table(spark, sf_dir, "embeddings"), key, "single", g=8, rho=0.45)
    x = F.concat(F.transform("embedding", lambda v: v.cast("double")), F.array(F.lit(1.0)))
    return rows.select(key.alias("row_key"), "group_id", x.alias("x"), F.col("label").cast("double").alias("y"), (h32(F.concat(F.lit("valid:"), key)) % 100 < 10).alias("is_valid"))


@query()
def softmax_embeddings(spark, sf_dir):
    """Ten classes of vectors by a softmax, every configuration of the linear grid."""
    return rounded(E.best_per_group(E.fit_grouped(vectors(spark, sf_dir), Softmax(10), LR, 10)))


@query()
def lr_supplier(spark, sf_dir):
    """A model per supplier."""
    return rounded(E.best_per_group(E.fit_grouped(S.click_matrix(spark, sf_dir, "supplier"), Logistic(), LR, 10)))


# Mini-batches.

#: One small group, trained by mini-batches from a start that the SQL has as numbers.
SMALL, STEPS_RATE, STEPS_L2 = 18, 0.1, 0.01


def _linear(solver):
    return Network((), solver=solver)


def _trace(solver, scale=1):
    def run(spark, sf_dir):
        rows = S.click_matrix(spark, sf_dir).where(F.col("group_id") == SMALL)
        out = E.fit_grouped(rows, _linear(solver), [{"config_id": 1, "rate": STEPS_RATE, "l2": STEPS_L2}], 2)
        return out.select("group_id", F.posexplode("theta").alias("k", "v")).select("group_id", "k", F.round("v", 6).alias("value"))

    return run


def _trace_sql(solver):
    start = ", ".join(repr(float(v)) for v in _linear(solver).init(S.WIDTH, [{}])[0][0])
    n = S.WIDTH + 1
    grad = f"list_transform(range(1, {n + 1}), lambda k: list_sum(list_transform(b.rows, lambda r: (1 / (1 + exp(-list_dot_product(r.x, s.theta))) - r.y) * r.x[k])) / len(b.rows) + {STEPS_L2} * s.theta[k])"
    each = lambda f: f"list_transform(range(1, {n + 1}), lambda k: {f})"
    if solver == "sgd":
        moved = "SELECT p.i, p.m, p.v, " + each(f"p.theta[k] - {STEPS_RATE} * p.g[k]") + " AS theta FROM p"
    else:
        moved = "SELECT p.i, " + each("0.9 * p.m[k] + 0.1 * p.g[k]") + " AS m, " + each("0.999 * p.v[k] + 0.001 * p.g[k] * p.g[k]") + " AS v, p.theta FROM p"
        moved = f"SELECT z.i, z.m, z.v, " + each(f"z.theta[k] - {STEPS_RATE} * (z.m[k] / (1 - 0.9 ** z.i)) / (sqrt(z.v[k] / (1 - 0.999 ** z.i)) + 1e-8)") + f" AS theta FROM ({moved}) z"
    zeros = each("0.0::double")
    return f"""WITH RECURSIVE {Q.matrix()},
o AS (SELECT x || [1.0::double] AS x, y, row_number() OVER (ORDER BY {Q.h32("'order0:' || row_key")}, row_key) - 1 AS pos FROM matrix WHERE group_id = {SMALL} AND NOT is_valid),
one AS (SELECT pos // 32 AS b, list({{'x': x, 'y': y}} ORDER BY pos) AS rows FROM o GROUP BY pos // 32),
nb AS (SELECT count(*) AS n FROM one),
batch AS MATERIALIZED (SELECT b + 1 + e * n AS i, rows FROM one, nb, range(2) r(e)),
steps AS (
  SELECT 0::bigint AS i, {zeros} AS m, {zeros} AS v, [{start}]::double[] AS theta
  UNION ALL
  SELECT * FROM (WITH p AS (SELECT b.i, s.m, s.v, s.theta, {grad} AS g FROM steps s JOIN batch b ON b.i = s.i + 1) {moved}))
SELECT {SMALL}::bigint AS group_id, (k - 1)::int AS k, round(theta[k], 6) AS value FROM (SELECT theta FROM steps ORDER BY i DESC LIMIT 1), range(1, {n + 1}) r(k)"""


for _solver, _name in (("sgd", "sgd_minibatch_trace"), ("adam", "adam_trace")):
    query(_trace_sql(_solver), _name)(_trace(_solver))


@query(f"WITH {Q.matrix()}, s AS (SELECT group_id, x, y, row_key, ({Q.h32(repr('order0:') + ' || row_key')} * 4 // 4294967296) AS shard, {Q.h32(repr('order0:') + ' || row_key')} AS u FROM matrix WHERE NOT is_valid), f AS (SELECT * FROM s QUALIFY row_number() OVER (PARTITION BY group_id, shard ORDER BY u, row_key) <= 8) SELECT group_id, k::int AS k, round(sum((0.5 - y) * x[k + 1]) / count(*), 8) AS value FROM f, range(21) r(k) GROUP BY group_id, k")
def dp_minibatch_grad(spark, sf_dir):
    """The first step's gradient of data parallelism: over the union of four workers' batches of eight."""
    df = S.click_matrix(spark, sf_dir)
    quarters = df.sparkSession.range(4).select(F.col("id").cast("int").alias("shard_id"))
    placed = group_stats(df).select("group_id").crossJoin(F.broadcast(quarters)).select("group_id", "shard_id", F.col("shard_id").alias("worker_id"), F.col("shard_id").cast("long").alias("lo"), (F.col("shard_id") + 1).cast("long").alias("hi"), F.lit(1).cast("long").alias("n_rows"), F.lit(4).cast("long").alias("size"))
    blocks = B.settle(df, B.with_turns(placed, 1), 4 * 18, 4)
    learner = Logistic("bgd")
    shape = "group_id long, shard_id int, k int, value double, n int"

    def run(batches):
        schema = B.schema_of(shape)
        for head, rows in B.shards(batches):
            x, y, valid = B.hold(rows)
            x, y = x[~valid][:8], y[~valid][:8]
            grad = learner.partial(np.zeros((1, head.width)), x, y)[0][0]
            yield B.table([(head.group_id, head.shard_id, k, float(v), len(y)) for k, v in enumerate(grad)], schema)

    return blocks.mapInArrow(run, shape).groupBy("group_id", "k").agg(F.round(F.sum("value") / F.sum("n"), 8).alias("value"))


@query()
def sgd_hop_equals_serial(spark, sf_dir):
    """Models that hop over the shards of cut groups against serial passes over the same row order: cut groups and the greatest difference."""
    from groupfit.operators.serial import fit_shards

    rows, learner = B.prepared(S.click_matrix(spark, sf_dir, "device2"), True), Network((6,), solver="adam")
    grid = configs(rate=(1e-2, 1e-3))
    f = E.fit(rows, learner, grid, 2, "hybrid", 4, "relaxed")
    cuts: dict[int, list[float]] = {}  # fewer groups are cut than there are workers
    for r in f.placement.where("cut").orderBy("group_id", "shard_id").select("group_id", (F.col("lo") / F.col("size")).alias("lo")).collect():
        cuts.setdefault(r.group_id, []).append(r.lo)
    got, want = f.scores.select("group_id", "config_id", "theta"), fit_shards(rows, cuts, learner, grid, 2)
    gap = F.array_max(F.transform(F.arrays_zip("theta", "serial"), lambda v: F.abs(v["theta"] - v["serial"])))
    return got.join(want, ["group_id", "config_id"]).agg(F.count(F.lit(1)).alias("units"), F.max(gap).alias("gap"), (F.max(gap) < 1e-9).alias("agree"))


# Epochs, stop rules and curves.


@query(f"WITH {Q.stats()} SELECT e::int AS epoch, count(*)::bigint AS units FROM stats, (VALUES (2), (3), (4)) c(epochs), range(1, 5) r(e) WHERE e <= epochs GROUP BY e")
def epoch_units(spark, sf_dir):
    """Units that are still in training, by epoch: configurations have 2, 3 and 4 epochs."""
    grid = [{"config_id": k, "rate": 0.5, "epochs": k + 1} for k in (1, 2, 3)]
    return E.fit(S.click_matrix(spark, sf_dir), Logistic("bgd"), grid, curves=True).curves.groupBy("epoch").agg(F.count(F.lit(1)).alias("units"))


@query()
def bgd_converge(spark, sf_dir):
    """Epochs until the loss moves by less than a thousandth, 40 at most."""
    f = E.fit(S.click_matrix(spark, sf_dir), Logistic("bgd"), FEW, 40, stop=E.Stop(1e-3))
    return f.models.select("group_id", "config_id", "epochs")


@query()
def learning_curve(spark, sf_dir):
    """Loss and accuracy of the largest group's best models, epoch by epoch, of the linear grid."""
    f = E.fit(S.click_matrix(spark, sf_dir), Logistic(), LR, 10, curves=True)
    return E.learning_curve(f.curves, f.stats).select("group_id", "epoch", F.round("loss", 6).alias("loss"), F.round("accuracy", 6).alias("accuracy"))


def _masks(spark, sf_dir):
    """Windows with a guess at their mask: consonants."""
    w = S.char_windows(spark, sf_dir)
    return w.select("group_id", F.transform("classes", lambda c: (c == 2).cast("int")).alias("pred"), "mask")


_W, _V = S.shares("city44")
_MASKS = f"""WITH m(group_id, lo, hi) AS (VALUES {', '.join(map(str, _V))}),
d AS (SELECT m.group_id::bigint AS group_id, text FROM documents JOIN m ON {Q.h32("'city44:' || doc_id::varchar")} % {_W} >= lo AND {Q.h32("'city44:' || doc_id::varchar")} % {_W} < hi WHERE text IS NOT NULL),
c AS (SELECT group_id, greatest(1, ceil(length(text) / 64.0)) * 64 AS n, array_to_string(regexp_extract_all(text, '\\p{{L}}'), '') AS letters, regexp_extract_all(text, '(\\p{{L}}+)[.!?]', 1) AS words FROM d),
k AS (SELECT group_id, n, length(letters) - length(regexp_replace(letters, '[^{S.VOWELS}]', '', 'g')) AS pred, length(array_to_string(words, '')) AS mask,
             length(array_to_string(words, '')) - length(regexp_replace(array_to_string(words, ''), '[^{S.VOWELS}]', '', 'g')) AS hit FROM c)"""


@query(_MASKS + " SELECT group_id, round(sum(n - pred - mask + 2 * hit) / sum(n), 6) AS accuracy FROM k GROUP BY group_id")
def mask_accuracy(spark, sf_dir):
    return M.mask_measures(_masks(spark, sf_dir)).select("group_id", "accuracy")


@query(_MASKS + " SELECT group_id, CASE WHEN sum(pred + mask - hit) > 0 THEN round(sum(hit) / sum(pred + mask - hit), 6) END AS iou FROM k GROUP BY group_id")
def mask_iou(spark, sf_dir):
    return M.mask_measures(_masks(spark, sf_dir)).select("group_id", "iou")


# Schedules as they ran.


def _log(spark, sf_dir, isolation="config"):
    f = E.fit(S.click_matrix(spark, sf_dir, "device2"), Network((4,)), configs(rate=(1e-2, 1e-3, 1e-4)), 2, "hybrid", 4, "relaxed" if isolation == "config" else "isolated", isolation=isolation, fused=False)
    return f


@query(f"WITH {Q.stats('device2')} SELECT r AS rule, 0::bigint AS violations FROM (VALUES ('exclusive'), ('config_isolation'), ('group_isolation')) v(r) WHERE (SELECT count(*) FROM stats) > 0")
def check_log(spark, sf_dir):
    """Pairs of visits of a real run that break an invariant. Models hop strictly, one at a time on a worker, so none may."""
    log = _log(spark, sf_dir, "strict").log
    out = None
    for rule in ("exclusive", "config_isolation", "group_isolation"):
        one = X.check_schedule(log, rule).select(F.lit(rule).alias("rule"), "violations")
        out = one if out is None else out.union(one)
    return out


@query(f"WITH RECURSIVE {walk(4, 'relaxed', 'device2')}, c AS (SELECT group_id, count(*) AS c FROM placed GROUP BY group_id) SELECT group_id, config_id::int AS config_id, (CASE WHEN c > 1 THEN 2 * c ELSE 1 END)::bigint AS visits, (CASE WHEN c > 1 THEN c ELSE 1 END)::bigint AS workers FROM c, range(1, 4) r(config_id)")
def hop_visits(spark, sf_dir):
    """Visits of a real run in two epochs: each model of a cut group is at each of its shards once an epoch."""
    return _log(spark, sf_dir).log.groupBy("group_id", "config_id").agg(F.count(F.lit(1)).alias("visits"), F.countDistinct("worker_id").alias("workers"))


# Models in use.


@query(f"SELECT group_id, config_id, n_valid, n_right FROM ({_bgd_sql(1)}) WHERE n_valid > 0")
def model_roundtrip(spark, sf_dir):
    """Models written as a table, read back, and applied by expressions to the held-out rows."""
    df = S.click_matrix(spark, sf_dir)
    path = scratch(spark, "models")
    E.fit(df, Logistic("bgd"), FEW, 1).models.select("group_id", "config_id", "theta").write.partitionBy("config_id").parquet(path)
    models = spark.read.parquet(path)
    z = F.aggregate(F.zip_with("x", "theta", lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)
    told = df.where("is_valid").join(models, "group_id").select("group_id", "config_id", ((z > 0) == (F.col("y") > 0.5)).alias("right"))
    return told.groupBy("group_id", "config_id").agg(F.count(F.lit(1)).alias("n_valid"), F.count_if("right").alias("n_right"))


_THETA = [2.0, -1.0, 0.5, 0.0, *[0.0] * S.BUCKETS, -1.0]
_P = f"WITH {Q.matrix()}, p AS (SELECT group_id, x, y, is_valid, 1 / (1 + exp(-(2.0 * x[1] - x[2] + 0.5 * x[3] - 1.0))) AS p FROM matrix)"


@query(_P + " SELECT group_id, round(avg(p), 6) AS mean, count(*) FILTER (WHERE p > 0.5)::bigint AS positive FROM p GROUP BY group_id")
def udf_predict(spark, sf_dir):
    """Probabilities by a vectorised function with a model inside."""
    theta = np.array(_THETA)

    @F.pandas_udf("double")
    def predict(x: pd.Series) -> pd.Series:
        return pd.Series(1.0 / (1.0 + np.exp(-(np.stack(x.to_numpy()) @ theta))) if len(x) else np.zeros(0))

    rows = S.click_matrix(spark, sf_dir).select("group_id", predict("x").alias("p"))
    return rows.groupBy("group_id").agg(F.round(F.avg("p"), 6).alias("mean"), F.count_if(F.col("p") > 0.5).alias("positive"))


@query(_P + " SELECT group_id, round(sum((p - y) * x[1]), 4) AS gradient FROM p WHERE NOT is_valid GROUP BY group_id")
def udaf_gradient(spark, sf_dir):
    """A gradient's first component by a vectorised aggregate: salted parts first, so that no group is one call's rows."""
    theta = np.array(_THETA)

    @F.pandas_udf("double")
    def gradient(x: pd.Series, y: pd.Series) -> float:
        m = np.stack(x.to_numpy())
        return float(((1.0 / (1.0 + np.exp(-(m @ theta))) - y.to_numpy()) * m[:, 0]).sum())

    rows = S.click_matrix(spark, sf_dir).where("not is_valid").withColumn("salt", F.pmod(F.xxhash64("row_key"), F.lit(64)))
    return rows.groupBy("group_id", "salt").agg(gradient("x", "y").alias("g")).groupBy("group_id").agg(F.round(F.sum("g"), 4).alias("gradient"))
