"""Fits of all modes against plain serial code, awkward groups, stop rules, and what is built on them."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from groupfit.operators import blocks as B
from groupfit.operators import execute as E
from groupfit.operators import schedule as X
from groupfit.operators import serial
from groupfit.operators.learn import Boosting, Glm, Linear, Logistic, Network, Poisson, Segmenter, Softmax

GRID = [{"config_id": k, "rate": r, "l1": a} for k, (r, a) in enumerate([(1.0, 0.0), (0.5, 0.02), (0.5, 0.3)], 1)]


@pytest.fixture(scope="module")
def rows(spark):
    """One group with most rows, small ones, one of a single row, one without held-out rows, and rows that are left out."""
    k = F.col("id")
    group = F.when(k < 700, 1).when(k < 850, 2).when(k < 990, 3 + k % 3).when(k == 990, 9).otherwise(10).cast("long")
    x = F.array(((k * 7) % 101 / 101.0), ((k * 13) % 37 / 37.0), ((k * 5) % 11 / 11.0), F.lit(1.0))
    y = (((k * 7) % 101 / 101.0 + (k * 31) % 17 / 34.0) > 0.7).cast("double")
    df = spark.range(1010).select(k.cast("string").alias("row_key"), group.alias("group_id"), x.alias("x"), y.alias("y"), ((k % 10 == 3) & (k < 990)).alias("is_valid"), F.lit("a").alias("mail"), F.lit(1).alias("shard_id"))
    odd = df.limit(3).withColumn("group_id", F.lit(None).cast("long")).unionByName(df.limit(3).withColumn("y", F.lit(None).cast("double")))
    return df.unionByName(odd)


def clean(df):
    return df.where("group_id is not null and y is not null")


def thetas(scores):
    return {(r.group_id, r.config_id): r for r in scores.collect()}


@pytest.mark.parametrize("mode", ["hybrid", "gtp", "mtp", "dp", "sp", "mop"])
def test_modes_equal_serial_training(rows, mode):
    learner = Logistic()
    want = thetas(E.fit_grouped(clean(rows), learner, GRID, 4, "serial"))
    if mode == "mop":  # models hop only where they learn by mini-batches; here it is a way to cut every group
        got = thetas(E.fit(rows, learner, GRID, 4, "mop", 3).scores)
    else:
        got = thetas(E.fit_grouped(rows, learner, GRID, 4, mode, 3))
    assert got.keys() == want.keys()
    for k, r in want.items():
        assert np.allclose(got[k].theta, r.theta, atol=1e-8)
        assert (got[k].n_train, got[k].n_valid, got[k].n_right) == (r.n_train, r.n_valid, r.n_right)
        assert (got[k].loss is None) == (r.loss is None) and abs((got[k].loss or 0) - (r.loss or 0)) < 1e-9


def test_penalty_ends_coefficients(rows):
    got = thetas(E.fit_grouped(rows, Logistic(), [{"config_id": k, "rate": 0.5, "l1": a} for k, a in enumerate((0.0, 0.03, 5.0), 1)], 30, p=3))
    norms = [np.abs(got[1, c].theta[:-1]).sum() for c in (1, 2, 3)]
    assert norms[0] > norms[1] > norms[2] == 0 and got[1, 3].theta[-1] != 0


@pytest.mark.parametrize("placement", ["wrap", "even"])
def test_trees_of_cut_groups_equal_whole_and_plain(spark, rows, placement):
    bins = rows.withColumn("x", F.transform("x", lambda v: F.floor(v * 15).cast("double")))
    grid = [{"config_id": 1, "rate": 0.5, "leaves": 6}, {"config_id": 2, "rate": 0.3, "leaves": 3, "epochs": 2}]
    f = E.fit(bins, Boosting(), grid, 3, "hybrid", 3, "relaxed", placement)
    assert f.placement.where("cut").count() >= 2
    got, whole = thetas(f.scores), thetas(E.fit_grouped(bins, Boosting(), grid, 3, "gtp", 3))
    for k, r in whole.items():
        assert np.allclose(sorted(got[k].theta), sorted(r.theta)) and got[k].n_right == r.n_right
    part = clean(bins).where("group_id = 1 and not is_valid").toPandas()
    x, y = np.stack(part["x"]).astype(int), part["y"].to_numpy()
    values, margin = serial.trees(x, y, grid[0], 3)
    assert np.allclose(sorted(values), sorted(got[1, 1].theta))
    assert np.allclose(margin, Boosting.margins(Boosting().fit(x, y, grid[0], 3), x))


@pytest.mark.parametrize("isolation, rule", [("config", "relaxed"), ("strict", "isolated"), ("strict", "relaxed")])
def test_models_that_hop_equal_serial_passes(rows, isolation, rule):
    learner = Network((3,), batch=16)
    grid = [{"config_id": k, "rate": r} for k, r in enumerate((1e-2, 3e-3, 1e-3, 1e-4), 1)]
    f = E.fit(rows, learner, grid, 2, "hybrid", 3, rule, isolation=isolation, fused=isolation == "config")
    got = thetas(f.scores)
    cuts = {}
    for r in f.placement.collect():
        cuts.setdefault(r.group_id, []).append(r.lo / r.size)
    data = B.ordered(clean(rows)).toPandas()
    for group, los in cuts.items():
        part = data[(data.group_id == group) & ~data.is_valid].sort_values(["u", "row_key"])
        if not len(part):
            continue
        x, y, shard = np.stack(part["x"]), part["y"].to_numpy(), np.searchsorted(sorted(los), part["u"], side="right") - 1
        for c, config in enumerate(grid):
            steps = X.hops(len(los), len(grid)) if isolation == "config" else [{j: range(len(grid))} for j in range(len(los))]
            order = [j for step in steps for j, chosen in step.items() if c in chosen]
            want = serial.batches(learner, x, y, config, 2, [np.flatnonzero(shard == j) for j in order])
            assert np.allclose(got[group, config["config_id"]].theta, want, atol=1e-10)
    if isolation == "strict":
        for name in ("exclusive", "config_isolation", "group_isolation"):
            assert X.check_schedule(f.log, name).first().violations == 0


def test_all_reduce_is_the_union_of_batches(rows):
    learner = Network((3,), batch=8, solver="sgd")
    grid = [{"config_id": 1, "rate": 0.1}, {"config_id": 2, "rate": 0.3, "epochs": 1}]
    got = thetas(E.fit_grouped(rows, learner, grid, 2, "dp", 2))
    data = B.ordered(clean(rows)).toPandas()
    for group in (1, 2, 4):
        part = data[(data.group_id == group) & ~data.is_valid].sort_values(["u", "row_key"])
        x, y, u = np.stack(part["x"]), part["y"].to_numpy(), part["u"].to_numpy()
        size = int((data.group_id == group).sum())
        half = u < (size // 2 + size % 2) / size
        for c, config in enumerate(grid):
            theta = learner.init(4, [config])[0][0]
            for _ in range(config.get("epochs", 2)):
                sides = [np.flatnonzero(half), np.flatnonzero(~half)]
                for at in range(0, max(map(len, sides)), 8):
                    both = np.concatenate([s[at : at + 8] for s in sides])
                    theta = theta - config["rate"] * learner.gradient(theta, x[both], y[both])[0]
            assert np.allclose(got[group, config["config_id"]].theta, theta, atol=1e-9)


def test_stop_rules_and_epochs_of_configurations(rows):
    grid = [{"config_id": 1, "rate": 0.5, "epochs": 3}, {"config_id": 2, "rate": 0.5}]
    f = E.fit(rows, Logistic("bgd"), grid, 30, p=3, stop=E.Stop(1e-3), curves=True)
    epochs = {(r.group_id, r.config_id): r.epochs for r in f.models.collect()}
    assert max(v for (_, c), v in epochs.items() if c == 1) == 3 and len(epochs) == 14 and min(epochs.values()) < 30
    curve = {(r.group_id, r.config_id, r.epoch): r.loss for r in f.curves.collect()}
    assert set(curve) == {(g, c, e) for (g, c), n in epochs.items() for e in range(1, n + 1)}
    for (g, c), n in epochs.items():
        if c == 2 and curve[g, c, 1] is not None:
            moved = {e: abs(curve[g, c, e] - curve[g, c, e - 1]) for e in range(2, n)}
            assert all(m > 1e-3 for e, m in moved.items() if e < n - 1) and (n in (2, 30) or moved[n - 1] <= 1e-3)
    again = E.fit(rows, Network((2,)), grid, 30, p=3, stop=E.Stop(0.05), curves=True)
    assert max(r.epochs for r in again.models.collect()) < 30 and again.curves.count() > 0


def test_pilot_scales_to_all_rows(rows):
    took = E.pilot(rows, Logistic(), {"config_id": 1, "rate": 0.5}, 2)
    assert 0 < took < 60


def test_approximate_edges_cut_evenly(spark):
    from groupfit.operators.grouping import quantile_edges

    df = spark.range(10_000).select((F.col("id") * 7919 % 10_007).cast("double").alias("v"))
    edges = quantile_edges(df, ["v"], 8)["v"]
    counts = np.histogram([r.v for r in df.collect()], [-1, *edges, 1e9])[0]
    assert len(edges) == 7 and counts.max() < 1.05 * counts.min()


def test_an_empty_table_and_few_groups(rows):
    for learner in (Logistic(), Network((2,)), Boosting()):
        grid = [{"config_id": 1, "rate": 0.5, "leaves": 3}]
        for mode in ("hybrid", "gtp", "mtp", "dp", "sp", "mop"):
            assert E.fit_grouped(rows.where("false"), learner, grid, 2, mode, 2).count() == 0
    one = rows.where("group_id = 9")
    assert E.fit_grouped(one, Logistic(), GRID, 2, p=4).first().n_train == 1


def test_groups_beyond_memory_are_read_in_pieces(rows, monkeypatch):
    want = thetas(E.fit_grouped(rows, Logistic(), GRID, 3, "gtp", 2))
    x, y, valid = B.hold(iter([(np.ones((3, 2)), np.ones(3), np.zeros(3, bool)), (np.full((4, 2), 2.0), np.zeros(4), np.ones(4, bool))]), budget=60)
    assert isinstance(x, np.memmap) and x[:, 0].tolist() == [1.0] * 3 + [2.0] * 4 and y.sum() == 3 and valid.sum() == 4
    task = E.Task(E.Work(Logistic(), GRID, 3))
    data = B.ordered(clean(rows)).where("group_id = 1").toPandas().sort_values(["u", "row_key"])
    parts = [(np.stack(p["x"]), p["y"].to_numpy(), p["is_valid"].to_numpy(bool)) for p in (data[:300], data[300:])]
    monkeypatch.setattr(B, "BLOCK_BYTES", 640)
    old = B.hold
    monkeypatch.setattr(B, "hold", lambda r, budget=0: old(r, 1000))
    made = [r for r in task.whole(B.Head(1, 0, 1, 0, False, 4, {}), iter(parts)) if r[0] == "final"]
    for r in made:
        assert np.allclose(r[14], want[1, r[2]].theta, atol=1e-9) and r[13] == want[1, r[2]].n_right


def numeric(f, flat, k, eps=1e-6):
    a, b = flat.copy(), flat.copy()
    a[k] += eps
    b[k] -= eps
    return (f(a) - f(b)) / (2 * eps)


@pytest.mark.parametrize("learner, top", [(Glm("bgd"), 2), (Glm("bgd", family="linear"), 5), (Glm("bgd", family="poisson"), 5), (Softmax(4), 4)])
def test_gradients_of_linear_models(learner, top):
    rng = np.random.default_rng(1)
    x, y = rng.normal(size=(50, 3)), rng.integers(0, top, 50).astype(float)
    theta = rng.normal(size=(2, 3 * learner.classes)) * 0.3
    g, _ = learner.partial(theta, x, y)
    for c in range(2):
        for k in range(theta.shape[1]):
            assert abs(g[c, k] - numeric(lambda t: learner.partial(t[None], x, y)[1][0], theta[c], k)) < 1e-4


def test_newton_solves_least_squares_and_poisson():
    rng = np.random.default_rng(2)
    x = np.column_stack([rng.normal(size=(80, 3)), np.ones(80)])
    y = x @ [1.0, -2.0, 0.5, 3.0] + rng.normal(size=80)
    learner = Linear()
    theta, states = learner.init(4, [{}])
    art, _ = learner.partial(theta, x, y)
    assert np.allclose(learner.step(theta[0], states[0], art[0], 80, {"rate": 1.0})[0], np.linalg.lstsq(x, y, rcond=None)[0], atol=1e-6)
    counts = rng.poisson(np.exp(x @ [0.2, -0.1, 0.3, 0.5])).astype(float)
    learner, theta = Poisson(), np.zeros((1, 4))
    for _ in range(15):
        art, _ = learner.partial(theta, x, counts)
        theta[0], _ = learner.step(theta[0], {}, art[0], 80, {"rate": 1.0})
    assert np.abs(learner.partial(theta, x, counts)[0][0, :4]).max() < 1e-4


def test_segmenter_of_two_levels_learns():
    rng = np.random.default_rng(3)
    x = rng.integers(1, 8, (96, 16)).astype(float)
    y = (np.roll(x, -1, axis=1) == 5).astype(float)
    y[:, -1] = 0
    learner, config = Segmenter(width=16, depth=2), [{"rate": 1e-2}, {"rate": 1e-3}]
    theta, states = learner.init(16, config)
    first = learner.evaluate(theta, x, y)[0]
    for _ in range(40):
        theta, states = learner.visit(theta, states, x, y, config)
    last, right, n = learner.evaluate(theta, x, y)
    assert last[0] < 0.2 * first[0] and right[0] > 0.97 * n
    one, _ = learner.visit(*learner.init(16, config[:1]), x, y, config[:1])
    both, _ = learner.visit(*learner.init(16, config), x, y, config)
    assert np.allclose(one[0], both[0])


def test_requests(spark, rows):
    from groupfit.api import learn_over

    df = clean(rows).select("group_id", F.get("x", F.lit(0)).alias("a"), F.get("x", F.lit(1)).alias("b"), "y").withColumnRenamed("group_id", "country").withColumn("device", F.lit("m"))
    request = learn_over(df).by("country", "device").features("a", "b").target("y").search(rate=(1.0, 0.5), l1=(0.0, 0.1)).cluster(3).stop(epochs=4)
    told = request.explain()
    assert "4 configurations" in told and "7 groups" in told
    found = request.fit()
    assert found.scores.count() == 28 and found.best.count() == 7 and set(found.phases) == {"place", "load", "epochs", "final"}
    assert request.choose(found.stats) in ("gtp", "mtp", "dp", "hybrid") and request.fit("auto").scores.count() == 28


def test_sql_functions(spark, rows):
    from groupfit.api import register_sql

    register_sql(spark)
    assert spark.sql("""SELECT * FROM grid_tf('{"rate": [1, 0.5], "l1": [0.1]}')""").count() == 2
    clean(rows).createOrReplaceTempView("_rows")
    got = spark.sql("""SELECT * FROM learn_groups(TABLE(_rows) PARTITION BY (group_id) ORDER BY (row_key), '{"rate": [0.5], "l1": [0.02]}', 4)""").collect()
    want = thetas(E.fit_grouped(rows, Logistic(), GRID[1:2], 4, "gtp", 2))
    assert {r.group_id for r in got} == {g for g, _ in want}
    for r in got:
        assert np.allclose(r.theta, want[r.group_id, 2].theta, atol=1e-8) and (r.n_valid, r.n_right) == (want[r.group_id, 2].n_valid, want[r.group_id, 2].n_right)


def test_streams_of_late_rows_joins_and_plans(spark, tmp_path):
    from groupfit.streaming import groups as G

    events = spark.createDataFrame([(1, "a", "2024-01-01 00:10:00"), (2, "a", "2024-01-01 05:00:00"), (3, "a", "2024-01-01 00:20:00")], "event_id long, event_type string, ts string").withColumn("ts", F.col("ts").cast("timestamp"))
    for k in (1, 2, 3):
        events.where(F.col("event_id") == k).coalesce(1).write.mode("append").parquet(str(tmp_path / "events"))
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "events"))
    q = G.tumbling(stream, late="1 hour").writeStream.format("memory").queryName("late").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination(120)
    # Which file comes first is the file system's choice; no window may count more than there is.
    assert sum(r.n for r in spark.table("late").collect()) <= 3
    models = spark.createDataFrame([(1, [1.0, 0.0])], "group_id long, theta array<double>")
    rows = spark.createDataFrame([(1, [0.0, 1.0], 7), (2, [0.0, 1.0], 8)], "group_id long, x array<double>, row long")
    rows.write.parquet(str(tmp_path / "rows"))
    scored = G.score_stream(spark.readStream.schema(rows.schema).parquet(str(tmp_path / "rows")), models)
    scored.writeStream.format("memory").queryName("scored").trigger(availableNow=True).start().awaitTermination(120)
    assert {r.row: r.p for r in spark.table("scored").collect()} == {7: 0.5, 8: None}
    labels = events.select("event_id", (F.col("ts") + F.expr("interval 30 minutes")).alias("label_ts"), F.lit(1.0).alias("y"))
    labels.write.parquet(str(tmp_path / "labels"))
    all_ = spark.readStream.schema(events.schema).parquet(str(tmp_path / "events"))
    both = G.with_labels(all_, spark.readStream.schema(labels.schema).parquet(str(tmp_path / "labels")), "event_id")
    both.writeStream.format("memory").queryName("labelled").trigger(availableNow=True).start().awaitTermination(120)
    assert {r.event_id for r in spark.table("labelled").collect()} == {1, 2, 3}
    plan = G.Replanner(2)
    for k, sizes in enumerate([(50, 50), (5, 5), (100, 0), (1, 1)]):
        plan(spark.createDataFrame([(g + 1,) for g, n in enumerate(sizes) for _ in range(n)], "group_id long"), k)
    assert plan.plans == 2 and plan.sizes.agg(F.sum("n_rows")).first()[0] == 212


def test_placement_by_division_equals_filling(spark):
    import random

    from groupfit.operators import place as P

    rng = random.Random(7)
    for rule in ("isolated", "relaxed"):
        for p in (1, 3, 7, 40):
            sizes = [rng.choice((1, 2, 5, 30)) for _ in range(12)]
            n = sum(sizes)
            cap = max(sizes) if rule == "isolated" and max(sizes) * p > n else None
            edges = [min(n, cap * k) if cap else n * k // p for k in range(p)] + [n]
            want, at = set(), 0
            for g, size in enumerate(sizes, 1):
                for w in range(p):
                    lo, hi = max(at, edges[w]), min(at + size, edges[w + 1])
                    if hi > lo:
                        want.add((g, w, lo - at, hi - at))
                at += size
            got = P.place_wrap(spark.createDataFrame(list(enumerate(sizes, 1)), "group_id long, n_rows long"), p, rule).collect()
            assert {(r.group_id, r.worker_id, r.lo, r.hi) for r in got} == want


def test_rows_are_worked_out_once(spark, rows):
    from pyspark.sql.types import DoubleType

    seen = spark.sparkContext.accumulator(0)

    def told(v):
        seen.add(1)
        return v

    counted = clean(rows).withColumn("y", F.udf(told, DoubleType()).asNondeterministic()("y"))
    n = clean(rows).count()
    for mode in ("hybrid", "sp"):
        before = seen.value
        assert E.fit(counted, Logistic("bgd"), GRID[:1], 1, mode, 2).scores.count() == 7
        assert seen.value - before == n


def test_cents_are_rounded_halves_away_from_zero(spark):
    from groupfit.functions.keys import cents

    values = [0.005, 0.125, 0.375, -0.125, -0.375, 1e-4, 0.0049999999999999, 104949.995, 2.675, -2.675, 0.07, 0.29, 1e15, -0.0, None]
    df = spark.createDataFrame([(v,) for v in values], "v double")
    got = df.select(cents("v").alias("a"), F.round(F.col("v") * 100).cast("long").alias("b")).collect()
    assert [r.a for r in got] == [r.b for r in got] and got[1].a == 13 and got[3].a == -13


@pytest.mark.parametrize("bins, leaves", [(16, 31), (16, 100), (40, 31)])
def test_passes_of_a_tree_are_its_levels_and_rows_reach_their_leaves(bins, leaves):
    rng = np.random.default_rng(bins + leaves)
    x = rng.integers(0, bins, (20_000, 5)).astype("u1")
    y = (x[:, 0] * 0.6 - x[:, 1] * 0.3 + x[:, 4] ** 2 / bins + rng.normal(0, 3, len(x)) > bins / 3).astype(float)
    b, columns, asked = Boosting(bins=bins), np.ascontiguousarray(x.T), []
    state, tree = b.begin(), None
    while tree is None:
        asked.append(list(state.asked))
        hist = b.statistics(state, np.zeros(len(y)), x, y, np.ones(len(y), bool))
        places = state.tree.route(columns)  # of whole growing trees: nodes that are asked for are leaves of it
        assert [int(c) for c in hist[:, 0, :, 2].sum(axis=1)] == [int((places == k).sum()) for k in state.asked]
        tree = b.grow(state, hist, leaves, 0.5)
    depth = [0] * len(state.tree.feature)
    for k, f in enumerate(state.tree.feature):
        if f >= 0:
            depth[state.tree.left[k]] = depth[state.tree.right[k]] = depth[k] + 1
    assert len(asked) <= max(depth) + 1 and len(tree.leaf_values()) == leaves
    assert np.array_equal(b.margins([tree], x), np.asarray(tree.value)[tree.route(columns)])


@pytest.mark.parametrize("learner, width", [(Network((5, 3), batch=8), 4), (Network((), batch=8, solver="sgd"), 3), (Segmenter(filters=3, width=16, batch=8), 16), (Segmenter(filters=2, width=8, depth=1, batch=8, solver="sgd"), 8)])
def test_passes_make_their_arrays_once_and_equal_plain_steps(monkeypatch, learner, width):
    rng = np.random.default_rng(4)
    segments = isinstance(learner, Segmenter)
    x = rng.integers(0, 8, (43, width)).astype(float) if segments else rng.normal(size=(43, width))
    y = rng.integers(0, 2, x.shape if segments else 43).astype(float)
    grid = [{"rate": 0.03}, {"rate": 0.01, "l2": 0.1}, {"rate": 0.003}]
    made, old = [], type(learner).at
    monkeypatch.setattr(type(learner), "at", lambda self, theta, shape: made.append(shape) or old(self, theta, shape))
    theta, states = learner.init(width, grid)
    start, loss = theta.copy(), np.zeros(3)
    for cut in (10, 29):  # two passes, in pieces whose ends are no batches' ends
        theta, states = learner.visit_stream(theta, states, iter([(x[:cut], y[:cut]), (x[cut:], y[cut:])]), grid)
    assert made == [(8, width), (3, width)] * 2
    monkeypatch.undo()
    for c, config in enumerate(grid):
        want, m, v, t = start[c].copy(), 0.0, 0.0, 0
        for _ in range(2):
            for at in range(0, 43, 8):
                g, lost = learner.gradient(want, x[at : at + 8], y[at : at + 8])
                loss[c] += lost * len(y[at : at + 8])
                g = g + config.get("l2", 0.0) * want
                t, m, v = t + 1, 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
                want = want - config["rate"] * (g if learner.solver == "sgd" else m / (1 - 0.9**t) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8))
        assert np.allclose(theta[c], want, atol=1e-10) and abs(states[c]["loss"] - loss[c]) < 1e-8
    uneven = [dict(states[0]), dict(states[1], t=states[1]["t"] + 5)]
    both = learner.visit(theta[:2], uneven, x, y, grid[:2])[0]
    assert np.allclose(both[1], learner.visit(theta[1:2], uneven[1:], x, y, grid[1:2])[0], atol=1e-12)


@pytest.mark.parametrize("depth, width", [(0, 4), (1, 6), (3, 8)])
def test_segmenters_of_all_depths_have_right_gradients(depth, width):
    rng = np.random.default_rng(5)
    learner = Segmenter(filters=2, classes=5, width=width, depth=depth)
    x, y = rng.integers(0, 5, (3, width)).astype(float), rng.integers(0, 2, (3, width)).astype(float)
    flat = learner.init(width, [{}])[0][0]
    g, _ = learner.gradient(flat, x, y)
    for k in range(0, len(flat), 7):
        assert abs(g[k] - numeric(lambda t: learner.gradient(t, x, y)[1], flat, k)) < 1e-6
    # Rows do not see each other.
    assert np.allclose(learner.scores(flat[None], x)[1], learner.scores(flat[None], x[1:2])[0])


def test_whole_groups_of_workers_train_at_the_same_time(spark):
    def cost(placed, turns):
        loads = {}
        for r in B.with_turns(placed, turns).collect():
            for t in range(turns) if r.cut else [r.turn]:
                loads[t, r.worker_id] = loads.get((t, r.worker_id), 0.0) + r.n_rows / (turns if r.cut else 1)
        return sum(max((v for (t, _), v in loads.items() if t == k), default=0.0) for k in range(turns))

    shape = "group_id long, shard_id int, worker_id int, n_rows long"
    cut = [(1, w, w, 20) for w in range(4)]
    few = [(10 * w + k, 0, w, n) for w, sizes in enumerate([(50, 30, 20), (20, 50, 30), (30, 20, 50), (40, 40, 20)], 1) for k, n in enumerate(sizes)]
    few = [(g, j, w - 1, n) for g, j, w, n in few]
    assert cost(spark.createDataFrame(cut + few, shape), 20) <= 120.01  # in as many turns as there are, some job would wait for each group
    many = [(100 * w + k + 100, 0, w, 1) for w in range(4) for k in range(100 - 20 * w)]
    uneven = [(1, w, w, 20 * w) for w in range(4)]
    assert cost(spark.createDataFrame(uneven + many, shape), 20) <= 100.01  # small groups fill up what shards leave


def test_serial_passes_round_as_the_executor_does():
    rng = np.random.default_rng(0)
    x, y = rng.uniform(size=(3000, 5)), (rng.uniform(size=3000) < 0.5).astype(float)
    learner, grid = Network((6,)), [{"config_id": 1, "rate": 0.05, "l2": 1e-3}, {"config_id": 2, "rate": 0.01}]
    theta, states = learner.init(5, grid)
    for _ in range(5):
        theta, states = learner.visit(theta, states, x, y, grid)
    for k, config in enumerate(grid):
        assert np.array_equal(serial.batches(learner, x, y, config, 5), theta[k])


def test_serial_passes_are_a_task_for_each_model(rows):
    learner, grid = Network((3,), batch=16), [{"config_id": 4, "rate": 1e-2}, {"config_id": 7, "rate": 1e-3}]
    cuts = {1: [0.0, 0.4, 0.7], 2: [0.0, 0.5]}
    found = serial.fit_shards(B.prepared(rows, True), cuts, learner, grid, 2)
    assert found.rdd.getNumPartitions() == 4
    got = {(r.group_id, r.config_id): r.serial for r in found.collect()}
    assert len(got) == 4
    data = B.ordered(clean(rows)).toPandas()
    for (group, number), theta in got.items():
        part = data[(data.group_id == group) & ~data.is_valid].sort_values(["u", "row_key"])
        x, y, shard = np.stack(part["x"]), part["y"].to_numpy(), np.searchsorted(cuts[group], part["u"], side="right") - 1
        c = [g["config_id"] for g in grid].index(number)
        order = [j for step in X.hops(len(cuts[group]), 2) for j, chosen in step.items() if c in chosen]
        assert np.array_equal(theta, serial.batches(learner, x, y, grid[c], 2, [np.flatnonzero(shard == j) for j in order]))
    assert serial.fit_shards(B.prepared(rows, True), {}, learner, grid, 2).count() == 0


def test_steps_of_a_union_make_their_arrays_once(monkeypatch):
    import threading

    rng = np.random.default_rng(6)
    learner, sizes = Network((3,), batch=8, solver="sgd"), (43, 20)
    grid, epochs = [{"rate": 0.1, "l2": 0.01}, {"rate": 0.3}], [2, 1]
    rows = [(rng.normal(size=(n, 4)), rng.integers(0, 2, n).astype(float)) for n in sizes]
    made, old = [], type(learner).at
    monkeypatch.setattr(type(learner), "at", lambda self, theta, shape: made.append(shape[0]) or old(self, theta, shape))
    gate, handed, got = threading.Barrier(2), [None, None], [None, None]

    def work(k):
        def add(own):
            handed[k] = own.copy()
            gate.wait(60)
            every = handed[0] + handed[1]
            gate.wait(60)
            return every

        theta, states = learner.init(4, grid)
        memory = {"t": np.zeros(2, int), "m": np.stack([s["m"] for s in states]), "v": np.stack([s["v"] for s in states])}
        done = learner.together(theta, memory, *rows[k], grid, epochs, max(sizes), add)
        got[k] = theta, list(done)

    threads = [threading.Thread(target=work, args=(k,)) for k in range(2)]
    for t in threads:
        t.start()
    for t in threads:
        t.join(120)
    assert sorted(made) == [3, 4, 8, 8]  # a set of arrays for each size of a batch, whatever the number of steps
    monkeypatch.undo()
    assert np.array_equal(got[0][0], got[1][0]) and got[0][1] == epochs
    for c, config in enumerate(grid):
        theta = learner.init(4, [config])[0][0]
        for _ in range(epochs[c]):
            for at in range(0, max(sizes), 8):
                x, y = (np.concatenate([r[j][at : at + 8] for r in rows]) for j in (0, 1))
                theta = theta - config["rate"] * (learner.gradient(theta, x, y)[0] + config.get("l2", 0.0) * theta)
        assert np.allclose(got[0][0][c], theta, atol=1e-12)


def test_sums_over_connections_are_copied_nowhere_else(monkeypatch):
    import socket
    import threading

    from groupfit.operators.reduce import AllReduce

    pairs, got = [socket.socketpair() for _ in range(2)], {}  # of this process alone, no port
    own = [np.arange(60_000.0) * (k + 1) for k in range(3)]

    def work(rank):
        add = AllReduce.__new__(AllReduce)
        add.rank, add.n, add.links = rank, 3, [p[0] for p in pairs] if rank == 0 else [pairs[rank - 1][1]]
        got[rank] = add(own[rank]), add(own[rank][::-1][:2], np.maximum)

    monkeypatch.setattr(AllReduce, "_exactly", None)  # which makes bytes of what comes in
    threads = [threading.Thread(target=work, args=(k,)) for k in range(3)]
    for t in threads:
        t.start()
    for t in threads:
        t.join(60)
    for k in range(3):
        assert np.array_equal(got[k][0], np.arange(60_000.0) * 6) and np.array_equal(got[k][1], [3 * 59_999.0, 3 * 59_998.0])
    for p in pairs:
        for link in p:
            link.close()
    one, other = socket.socketpair()
    other.close()
    with pytest.raises(ConnectionError):
        AllReduce._filled(one, np.zeros(3))
    one.close()


def test_blocks_go_only_to_shards_that_a_model_is_at(rows, monkeypatch):
    handed, old = [], E.Run.sent

    def sent(self, blocks, units, size, shard=None):
        out = old(self, blocks, units, size, shard)
        went = {(r.group_id, r.shard_id) for r in out.where("cut").select("group_id", "shard_id").collect()}
        at = units.withColumn("shard_id", shard) if shard is not None else None
        handed.append((went, None if at is None else {(r.group_id, r.shard_id) for r in at.collect()}))
        return out

    monkeypatch.setattr(E.Run, "sent", sent)
    grid = [{"config_id": 1, "rate": 1e-2}]
    f = E.fit(rows, Network((3,), batch=16), grid, 1, "hybrid", 3, "relaxed")
    hops = [(went, at) for went, at in handed if at is not None]
    assert len(hops) == max(r.n_shards for r in f.placement.where("cut").collect()) >= 2
    assert all(went == at for went, at in hops)
    assert handed[-1][0] == {(r.group_id, r.shard_id) for r in f.placement.where("cut").collect()}  # the last job reads all
    whole = thetas(E.fit_grouped(rows, Network((3,), batch=16), grid, 1, "gtp", 3))
    assert {k: r.n_train for k, r in thetas(f.scores).items()} == {k: r.n_train for k, r in whole.items()}
