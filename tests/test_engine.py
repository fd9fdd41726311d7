"""Learners against finite differences, placements on random inputs, trends of the simulator and the costs, streams."""

import random

import numpy as np
import pytest

from groupfit.operators import place as P
from groupfit.operators import schedule as X
from groupfit.operators.learn import Boosting, Logistic, Network, Segmenter

SF = "/root/testdata/sf0.001"


def numeric(f, flat, k, eps=1e-6):
    a, b = flat.copy(), flat.copy()
    a[k] += eps
    b[k] -= eps
    return (f(a) - f(b)) / (2 * eps)


@pytest.mark.parametrize("learner, x, y", [(Network((5, 3)), np.random.default_rng(0).normal(size=(12, 4)), np.arange(12) % 2.0), (Segmenter(filters=3), np.random.default_rng(1).integers(0, 8, (3, 64)).astype(float), np.random.default_rng(2).integers(0, 2, (3, 64)).astype(float))])
def test_gradients_match_finite_differences(learner, x, y):
    flat = learner.init(x.shape[1], [{}])[0][0]
    g, _ = learner.gradient(flat, x, y)
    for k in np.linspace(0, len(flat) - 1, 25).astype(int):
        assert abs(g[k] - numeric(lambda t: learner.gradient(t, x, y)[1], flat, k)) < 1e-6


def test_logistic_shards_add_up_and_lbfgs_beats_descent():
    rng = np.random.default_rng(3)
    x, y = rng.normal(size=(200, 6)), (rng.random(200) > 0.5).astype(float)
    learner, losses = Logistic(), {}
    theta = rng.normal(size=(2, 6))
    whole, _ = learner.partial(theta, x, y)
    assert np.allclose(whole, learner.partial(theta, x[:77], y[:77])[0] + learner.partial(theta, x[77:], y[77:])[0])
    for solver in ("bgd", "lbfgs"):
        learner = Logistic(solver)
        t, s = learner.init(6, [{"rate": 0.5}])
        for _ in range(10):
            g, _ = learner.partial(t, x, y)
            t[0], s[0] = learner.step(t[0], s[0], g[0], 200, {"rate": 0.5})
        losses[solver] = learner.partial(t, x, y)[1][0]
    assert losses["lbfgs"] <= losses["bgd"] + 1e-9


def test_boosting_from_merged_histograms_equals_whole():
    rng = np.random.default_rng(4)
    x, y = rng.integers(0, 16, (300, 4)), (rng.random(300) > 0.5).astype(float)
    b = Boosting()
    g, h, leaf = y - 0.5, np.full(300, 0.25), rng.integers(0, 3, 300)
    whole = b.histograms(x, leaf, g, h, 3)
    parts = b.histograms(x[:100], leaf[:100], g[:100], h[:100], 3) + b.histograms(x[100:], leaf[100:], g[100:], h[100:], 3)
    assert np.allclose(whole, parts)
    trees = b.fit(x, (x[:, 1] > 7).astype(float), {"rate": 0.5, "leaves": 7}, 3)
    assert (((b.margins(trees, x) > 0) == (x[:, 1] > 7)).mean()) > 0.99


def test_boosting_from_samples(spark):
    from pyspark.sql import functions as F

    from groupfit.operators import execute as E

    rng = np.random.default_rng(7)
    x, y = rng.integers(0, 16, (4000, 3)), (rng.random(4000) > 0.5).astype(float)
    b, seen = Boosting(sample=0.25), []
    assert (b.drawn(4000, 1, 0, 0) == b.drawn(4000, 1, 0, 0)).all() and (b.drawn(4000, 1, 0, 0) != b.drawn(4000, 1, 1, 0)).any() and (b.drawn(4000, 1, 0, 0) != b.drawn(4000, 1, 0, 1)).any()
    b.histograms = lambda *a: seen.append(len(a[0])) or Boosting.histograms(b, *a)
    b.fit(x, y, {"rate": 0.5, "leaves": 3}, 1)
    assert 900 < seen[0] < 1100
    on = b.drawn(4000, 0, 0, 0)
    one = b.histograms(x[on], np.zeros(on.sum(), int), y[on] - 0.5, np.full(on.sum(), 0.25), 1)
    assert abs(one[0, 0, :, 2].sum() - 4000) < 400 and abs(one[0, 0, :, 1].sum() - 1000) < 100
    bits = [((F.col("id") * k) % 16).cast("double") for k in (1, 3, 7)]
    rows = spark.range(2000).select(F.col("id").cast("string").alias("row_key"), F.when(F.col("id") < 1800, 1).otherwise(2).cast("long").alias("group_id"), F.array(*bits).alias("x"), (F.col("id") % 16 > 7).cast("double").alias("y"), (F.col("id") % 10 == 3).alias("is_valid"))
    for mode in ("gtp", "hybrid"):
        whole, part = ({r.group_id: r for r in E.fit_grouped(rows, Boosting(sample=share), [{"config_id": 1, "rate": 0.5, "leaves": 3}], 2, mode).collect()} for share in (1.0, 0.25))
        assert part[1].theta != whole[1].theta and part[1].n_train == whole[1].n_train and part[1].n_right > 0.9 * part[1].n_valid


def test_wrapped_placements_cover_rows_once(spark):
    rng = random.Random(5)
    for rule in ("isolated", "relaxed"):
        sizes, p = [rng.randint(1, 50) for _ in range(9)], 4
        stats = spark.createDataFrame(list(enumerate(sizes, 1)), "group_id long, n_rows long")
        rows = P.place_wrap(stats, p, rule).collect()
        for g, n in enumerate(sizes, 1):
            cuts = sorted((r.lo, r.hi) for r in rows if r.group_id == g)
            assert cuts[0][0] == 0 and cuts[-1][1] == n and all(a[1] == b[0] for a, b in zip(cuts, cuts[1:]))
            assert rule == "relaxed" or len(cuts) <= 2
        assert len(rows) <= len(sizes) + p - 1


def test_even_placement_example(spark):
    stats = spark.createDataFrame([(1, 5), (2, 2), (3, 1), (4, 1)], "group_id long, n_rows long")
    rows = P.place_even(stats, 3).collect()
    assert sorted(r.worker_id for r in rows if r.group_id == 1) == [0, 1]
    assert P.check_even(P.place_even(stats, 3)).first().violations == 0


def test_exact_search_bounds_the_heuristics():
    rng = random.Random(6)
    for _ in range(5):
        sizes = {g: rng.randint(1, 9) for g in range(5)}
        best, _ = P.place_exact(sizes, 2)
        greedy = max(z for _, _, _, z in P.list_schedule(sorted(sizes.items(), key=lambda x: -x[1]), 2))
        assert sum(sizes.values()) / 2 <= best <= greedy


def test_broken_schedules_are_caught(spark):
    two = lambda a, b: X.schedule_frame(spark, [("x", 0, *a, "work"), ("x", 0, *b, "work")])
    assert X.check_schedule(two((1, 1, 0, 0, 5), (2, 1, 0, 3, 8)), "exclusive").first().violations == 1
    assert X.check_schedule(two((1, 1, 0, 0, 5), (1, 1, 1, 3, 8)), "config_isolation").first().violations == 1
    assert X.check_schedule(two((1, 1, 0, 0, 5), (1, 2, 1, 3, 8)), "group_isolation").first().violations == 1
    assert X.check_schedule(two((1, 1, 0, 0, 5), (1, 2, 1, 5, 8)), "group_isolation").first().violations == 0


def test_trends_of_the_simulator():
    skew = [(k, n) for k, n in enumerate([9000, 400, 300, 300], 1)]
    even = [(k, 50) for k in range(1, 201)]
    span = lambda s, g, p=4, **kw: X.makespan(X.simulate(s, g, 12, 10, p, **kw))
    assert span("gtp", skew, 4) == span("gtp", skew, 8)  # bounded by the largest group
    assert span("hybrid", skew, 8) < 0.6 * span("hybrid", skew, 4)
    assert span("dp", even) > span("hybrid", even) and span("dp", even, pattern="sequential") > span("dp", even)
    assert span("hybrid", skew) < span("gtp", skew)


def test_streamed_counts_and_models(spark, tmp_path):
    from pyspark.sql import functions as F

    from groupfit.operators.learn import Network
    from groupfit.streaming import groups as G

    events = spark.read.parquet(f"{SF}/events.parquet")
    stream = spark.readStream.schema(events.schema).parquet(f"{SF}/events.parquet*")
    G.tumbling(stream).writeStream.format("memory").queryName("seen").outputMode("complete").trigger(availableNow=True).start().awaitTermination(90)
    assert sorted(spark.table("seen").collect()) == sorted(G.tumbling(events).collect())
    learner, config = Network((), solver="sgd"), {"rate": 0.1}
    rows = events.where("user_id is not null").select((F.col("user_id") % 3).alias("group_id"), F.col("event_id").alias("key"), F.array(F.col("value") / 100, F.lit(1.0)).alias("x"), (F.col("event_type") == "error").cast("double").alias("y"))
    rows.repartition(1).write.parquet(str(tmp_path / "rows"))
    source = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "rows"))
    G.learn(source, learner, 2, config).writeStream.format("memory").queryName("models").outputMode("update").trigger(availableNow=True).start().awaitTermination(90)
    got = {r.group_id: r.theta for r in spark.table("models").collect()}
    for g, theta in got.items():
        part = rows.where(F.col("group_id") == g).orderBy("key").toPandas()
        want, _ = learner.visit(*learner.init(2, [config]), np.stack(part["x"].to_numpy()), part["y"].to_numpy(), [config])
        assert np.allclose(theta, want[0])


def test_workloads_search_whole_grids(spark, monkeypatch):
    from groupfit.queries import learning as L

    seen = {}

    def fit(df, learner, configs, epochs=10, *a, **kw):
        seen[name] = ({tuple(v for k, v in c.items() if k != "config_id") for c in configs}, epochs)
        raise StopIteration

    monkeypatch.setattr(L.E, "fit_grouped", fit)
    rates = (1.0, 0.5, 0.1, 0.05)
    trees, nets, lr = ({(a, b) for a in x for b in y} for x, y in ((rates, (7, 15, 31)), ((1e-2, 1e-3, 1e-4, 1e-5), (0.0, 1e-3, 1e-2)), (rates[:3], rates)))
    want = dict.fromkeys(("gbdt_country", "gbdt_partner", "gbdt_device", "gbdt_even"), trees) | dict.fromkeys(("unet_city", "mlp_device", "fit_mop", "fit_dp_sgd"), nets) | dict.fromkeys(("quality_by_lang", "events_by_user"), lr)
    for name in want:
        with pytest.raises(StopIteration):
            L.QUERIES[name](spark, SF)
    assert seen == {k: (v, 10) for k, v in want.items()}
