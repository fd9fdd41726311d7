"""Placement, schedules, simulated measures and costs."""

from __future__ import annotations

from pyspark.sql import functions as F

from groupfit.operators import grouping as G
from groupfit.operators import place as P
from groupfit.operators import schedule as X
from groupfit.plans import cost as C

from . import sqltext as Q
from .spec import line_stats, lines

#: Paper-like setting of the simulated runs: configurations, epochs, workers.
S_, H_, P_ = 12, 10, 4


def sizes(spark, sf_dir, scheme="country18", **kw):
    return [(r.group_id, r.n_rows) for r in line_stats(spark, sf_dir, scheme, **kw).select("group_id", "n_rows").collect()]


def literal_stats(spark):
    """Sizes 5, 2, 1, 1: the worked example."""
    return spark.createDataFrame([(1, 5), (2, 2), (3, 1), (4, 1)], "group_id long, n_rows long")


def wrap_capacity(spark, sf_dir):
    return P.capacity(line_stats(spark, sf_dir), 8)


def wrap_capacity_relaxed(spark, sf_dir):
    return P.capacity(line_stats(spark, sf_dir), 8, "relaxed")


def wrap_placement(spark, sf_dir):
    return P.place_wrap(line_stats(spark, sf_dir), P_)


def wrap_placement_relaxed(spark, sf_dir):
    return P.place_wrap(line_stats(spark, sf_dir, "partner280"), 8, "relaxed")


def wrap_order_variants(spark, sf_dir):
    stats, out = line_stats(spark, sf_dir), None
    for order in ("key", "size_desc", "size_asc"):
        one = P.place_wrap(stats, P_, "relaxed", order).select("group_id", "worker_id", "n_rows", F.lit(order).alias("ordering"))
        out = one if out is None else out.union(one)
    return out


def wrap_row_assignment(spark, sf_dir):
    rows = G.shuffle_order(lines(spark, sf_dir).select("row_key", "group_id"))
    return P.assign_rows(rows, P.place_wrap(line_stats(spark, sf_dir), P_, "relaxed")).groupBy("worker_id", "group_id").agg(F.count(F.lit(1)).alias("n_rows"), F.max("pos").alias("last_pos"))


def chunk_table(spark, sf_dir):
    return P.chunk_table(G.shuffle_order(lines(spark, sf_dir).select("row_key", "group_id")), 1000)


def wrap_chunk_assignment(spark, sf_dir):
    return P.assign_chunks(chunk_table(spark, sf_dir), P_).groupBy("worker_id").agg(F.sum("n_rows").alias("n_rows"), F.count(F.lit(1)).alias("n_chunks"))


def wrap_schedule(spark, sf_dir):
    return X.wrap_schedule(P.place_wrap(line_stats(spark, sf_dir), P_), S_)


def even_split_counts(spark, sf_dir):
    return P.split_counts(line_stats(spark, sf_dir), 8)


def even_placement(spark, sf_dir):
    return P.place_even(line_stats(spark, sf_dir), 8).select("group_id", "shard_id", "worker_id", "n_rows")


def check_even_shares(spark, sf_dir):
    return P.check_even(P.place_even(line_stats(spark, sf_dir), 8))


def place_dp(spark, sf_dir):
    return P.place_shards(line_stats(spark, sf_dir), P_)


def place_mtp(spark, sf_dir):
    return P.place_copies(line_stats(spark, sf_dir), P_).select("group_id", "worker_id", "n_rows")


def place_gtp_fifo(spark, sf_dir):
    return P.place_tasks(line_stats(spark, sf_dir), P_).select("group_id", "worker_id", "n_rows")


def place_gtp_lpt(spark, sf_dir):
    return P.place_tasks(line_stats(spark, sf_dir), P_, "largest_first").select("group_id", "worker_id", "n_rows")


def placement_example(spark, sf_dir):
    stats, out = literal_stats(spark), None
    for name, df in (("isolated", P.place_wrap(stats, 3)), ("relaxed", P.place_wrap(stats, 3, "relaxed")), ("shards", P.place_shards(stats, 3))):
        one = df.groupBy("worker_id").agg(F.sum("n_rows").alias("load")).select(F.lit(name).alias("rule"), "worker_id", "load")
        out = one if out is None else out.union(one)
    return out


def placement_quality(spark, sf_dir):
    return P.placement_quality(P.place_wrap(line_stats(spark, sf_dir), 8, "relaxed"), 8)


def hybrid_plan(spark, sf_dir):
    """Place, then order: the two steps of the heuristic."""
    return X.wrap_schedule(P.place_wrap(line_stats(spark, sf_dir, "device2"), P_), S_).groupBy("worker_id").agg(F.max("stop").alias("finish"), F.count(F.lit(1)).alias("visits"))


def hop_rounds(spark, sf_dir):
    return X.rotation(P.place_wrap(line_stats(spark, sf_dir), P_, "relaxed"), S_).groupBy("group_id", "step").agg(F.count(F.lit(1)).alias("busy"), F.countDistinct("config_id").alias("configs"))


def mop_rounds(spark, sf_dir):
    return X.rotation(P.place_shards(line_stats(spark, sf_dir), P_), S_).groupBy("group_id").agg(F.count(F.lit(1)).alias("visits"), F.countDistinct("step").alias("steps"))


def _visits(spark, sf_dir):
    return X.schedule_frame(spark, X.simulate("mtp", sizes(spark, sf_dir), S_, H_, P_))


def check_exclusive(spark, sf_dir):
    return X.check_schedule(_visits(spark, sf_dir), "exclusive")


def check_config_iso(spark, sf_dir):
    return X.check_schedule(_visits(spark, sf_dir), "config_isolation")


def check_group_iso(spark, sf_dir):
    return X.check_schedule(_visits(spark, sf_dir), "group_isolation")


def check_sharding(spark, sf_dir):
    stats = line_stats(spark, sf_dir)
    return X.check_sharding(P.place_wrap(stats, 8, "relaxed"), stats)


def _sim(system):
    def run(spark, sf_dir):
        groups = sizes(spark, sf_dir)
        rows = [(p, X.makespan(X.simulate(system, groups, S_, H_, p))) for p in (1, 2, 4, 8)]
        return spark.createDataFrame(rows, "p int, makespan long")

    run.__name__ = f"sim_{system}"
    return run


def sim_makespan(spark, sf_dir):
    groups, rows = sizes(spark, sf_dir), []
    for system in X.SYSTEMS:
        rows.append((system, X.makespan(X.simulate(system, groups, S_, H_, P_))))
    return spark.createDataFrame(rows, "system string, makespan long")


def _all(spark, sf_dir, scheme="country18", p=P_):
    groups = sizes(spark, sf_dir, scheme)
    return X.schedule_frame(spark, [r for system in X.SYSTEMS for r in X.simulate(system, groups, S_, H_, p)])


def sim_utilisation(spark, sf_dir):
    return X.utilisation(_all(spark, sf_dir), P_)


def sim_dips(spark, sf_dir):
    return X.dips(_all(spark, sf_dir))


def sim_idle(spark, sf_dir):
    return X.gaps(_all(spark, sf_dir)).groupBy("system").agg(F.sum("idle").alias("idle"))


def sim_network(spark, sf_dir):
    return X.network_bytes(line_stats(spark, sf_dir), P_, S_, H_, 21)


def sim_peak_rows(spark, sf_dir):
    return X.peak_rows(line_stats(spark, sf_dir, "device2"), P_)


def relative_runtime(spark, sf_dir):
    x = sim_makespan(spark, sf_dir)
    base = x.where("system = 'hybrid'").select(F.col("makespan").alias("base"))
    return x.crossJoin(base).select("system", F.round(F.col("makespan") / F.col("base"), 6).alias("ratio"))


def speedup_curve(spark, sf_dir):
    groups = sizes(spark, sf_dir)
    rows = []
    for system in X.SYSTEMS:
        one = X.makespan(X.simulate(system, groups, S_, H_, 1))
        rows += [(system, p, round(one / X.makespan(X.simulate(system, groups, S_, H_, p)), 6)) for p in (1, 2, 4, 8)]
    return spark.createDataFrame(rows, "system string, p int, speedup double")


def group_scaling(spark, sf_dir):
    rows = []
    for g in (4, 18, 70, 280):
        groups = sizes(spark, sf_dir, "uniform", g=g)
        rows += [(g, system, X.makespan(X.simulate(system, groups, S_, H_, P_))) for system in ("gtp", "mtp", "dp", "hybrid")]
    return spark.createDataFrame(rows, "g int, system string, makespan long")


def skew_scaling(spark, sf_dir):
    rows = []
    for rho in (0.1, 0.26, 0.5, 0.9):
        groups = sizes(spark, sf_dir, "single", g=12, rho=rho)
        rows += [(rho, system, X.makespan(X.simulate(system, groups, S_, H_, P_))) for system in ("gtp", "mtp", "dp", "hybrid")]
    return spark.createDataFrame(rows, "rho double, system string, makespan long")


def matrix_simulated(spark, sf_dir):
    rows = []
    for scheme in ("country18", "partner280", "device2"):
        groups = sizes(spark, sf_dir, scheme)
        for pattern in ("algebraic", "sequential"):
            rows += [(scheme, pattern, system, X.makespan(X.simulate(system, groups, S_, H_, P_, pattern=pattern))) for system in X.SYSTEMS]
    return spark.createDataFrame(rows, "scheme string, pattern string, system string, makespan long")


def memory_guard(spark, sf_dir):
    return X.memory_guard(line_stats(spark, sf_dir, "device2"), 8 * 20_000)


def sp_split(spark, sf_dir):
    return G.large_groups(line_stats(spark, sf_dir, "partner280")).groupBy("is_large").agg(F.count(F.lit(1)).alias("groups"), F.sum("n_rows").alias("n_rows"))


PARAMETERS = {"s": 12, "h": 10, "p": 4, "m": 21, "b": 32, "l": 5000}


def _costs(spark, sf_dir, corrected=False):
    return C.costs(C.with_parameters(line_stats(spark, sf_dir), **PARAMETERS), corrected=corrected)


def _term(*names, corrected=False):
    def run(spark, sf_dir):
        return _costs(spark, sf_dir, corrected).where(F.col("term").isin(*names))

    return run


def cost_derived(spark, sf_dir):
    """Switching parallelism and model hopping, whose costs follow from the printed ones."""
    stats = line_stats(spark, sf_dir)
    return C.derived_costs(stats, G.large_groups(stats), S_, H_, P_, 21)


def makespan_small(spark, sf_dir):
    """The worked example: the least makespan of whole groups, its bound, and what each placement needs."""
    stats = literal_stats(spark)
    loads = {"wrap_relaxed": P.place_wrap(stats, 3, "relaxed"), "wrap_isolated": P.place_wrap(stats, 3), "even": P.place_even(stats, 3)}
    rows = [("bound", 3), ("exact", X.makespan_exact([5, 2, 1, 1], 1, 3))]
    out = spark.createDataFrame(rows, "what string, rows long")
    for name, df in loads.items():
        out = out.union(df.groupBy("worker_id").agg(F.sum("n_rows").alias("n")).agg(F.max("n").alias("rows")).select(F.lit(name).alias("what"), "rows"))
    return out


def cost_example(spark, sf_dir):
    stats = literal_stats(spark)
    return C.costs(C.with_parameters(stats, s=12, h=10, p=3, m=3, b=3, l=5)).where("term in ('network', 'sync_count')")


def cost_network_exact(spark, sf_dir):
    return C.exact_network(P.place_wrap(line_stats(spark, sf_dir), P_, "relaxed"), S_, H_, 21)


def replication_factor(spark, sf_dir):
    stats, out = line_stats(spark, sf_dir), None
    for name, df in (("gtp", P.place_tasks(stats, P_)), ("mtp", P.place_copies(stats, P_)), ("dp", P.place_shards(stats, P_)), ("hybrid", P.place_wrap(stats, P_))):
        one = P.placement_quality(df, P_).select(F.lit(name).alias("system"), "replication")
        out = one if out is None else out.union(one)
    return out


def sweep(spark, axis, values, **fixed):
    """Parameter rows with one axis varied: 488 GB, 18 groups, largest share 0.26 and 4 workers where nothing else is said."""
    base = {"n": 488_000_000.0, "ratio": 0.26, "g": 18.0, "s": 12.0, "h": 10.0, "p": 4.0, "m": 21.0, "b": 32.0, "l": 5000.0} | fixed
    df = spark.createDataFrame([(float(v),) for v in values], "point double").withColumns({k: F.lit(v) for k, v in base.items()}).withColumn(axis, F.col("point"))
    return df.withColumn("n_max", F.greatest(F.col("ratio") * F.col("n"), F.col("n") / F.col("g")))


SWEEPS = {"size": ("n", (1e8, 2e8, 4e8, 8e8, 1.6e9)), "groups": ("g", (2, 18, 280, 4000, 100_000)), "workers": ("p", (1, 2, 4, 8, 16, 64)), "skew": ("ratio", (0.06, 0.1, 0.26, 0.5, 0.9)), "configs": ("s", (1, 4, 12, 48)), "epochs": ("h", (1, 10, 100))}


def _sweep(name):
    axis, values = SWEEPS[name]

    def run(spark, sf_dir):
        return C.costs(sweep(spark, axis, values), keep=("point",)).where("term = 'total'").select("point", "system", "pattern", "value")

    return run


def cost_winner(spark, sf_dir):
    return C.winners(C.costs(sweep(spark, "p", SWEEPS["workers"][1]), keep=("point",)), "point")


def cost_crossover(spark, sf_dir):
    return C.crossovers(C.winners(C.costs(sweep(spark, "g", SWEEPS["groups"][1]), keep=("point",)), "point"), "point")


def cost_normal_eq(spark, sf_dir):
    """Normal equations of the calibration, over the sweep's points as measurements."""
    wide = C.costs(sweep(spark, "p", SWEEPS["workers"][1]), keep=("point",)).where("pattern = 'algebraic'").groupBy("point", "system").pivot("term", ["compute", "io", "network", "idle", "total"]).agg(F.first("value"))
    return wide.agg(*(F.round(F.sum(F.col(a) / 1e9 * F.col(b) / 1e9), 3).alias(f"{a}_{b}") for a in ("compute", "io", "network", "idle") for b in ("compute", "total")))


def cost_calibrate(spark, sf_dir):
    """Weights found again from totals that were made with known ones."""
    truth = C.Constants(alpha=0.5, beta=0.2, gamma=2.0, delta=1.5)
    rows = C.costs(sweep(spark, "p", SWEEPS["workers"][1]), truth, keep=("point",)).where("pattern = 'algebraic'").groupBy("point", "system").pivot("term", ["compute", "io", "network", "idle", "total"]).agg(F.first("value")).collect()
    found = C.calibrate([(r.compute / r.point, r.io / r.point, r.network / r.point, r.idle, r.total) for r in rows])
    return spark.createDataFrame([(round(float(found.alpha), 3), round(float(found.beta), 3), round(float(found.gamma), 3), round(float(found.delta), 3))], "alpha double, beta double, gamma double, delta double")


QUERIES = {f.__name__: f for f in (wrap_capacity, wrap_capacity_relaxed, wrap_placement, wrap_placement_relaxed, wrap_order_variants, wrap_row_assignment, chunk_table, wrap_chunk_assignment, wrap_schedule, even_split_counts, even_placement, check_even_shares, place_dp, place_mtp, place_gtp_fifo, place_gtp_lpt, placement_example, placement_quality, hybrid_plan, hop_rounds, mop_rounds, check_exclusive, check_config_iso, check_group_iso, check_sharding, sim_makespan, sim_utilisation, sim_dips, sim_idle, sim_network, sim_peak_rows, relative_runtime, speedup_curve, group_scaling, skew_scaling, matrix_simulated, memory_guard, sp_split, cost_derived, makespan_small, cost_example, cost_network_exact, replication_factor, cost_winner, cost_crossover, cost_normal_eq, cost_calibrate)}
QUERIES |= {f"sim_{s}": _sim(s) for s in ("gtp", "mtp", "dp", "sp", "hybrid", "mop")}
QUERIES |= {f"cost_{t}": _term(t) for t in ("compute", "io", "network", "idle", "total")} | {"sync_count": _term("sync_count"), "cost_corrected": _term("compute", "io", "idle", corrected=True)}
QUERIES |= {f"cost_sweep_{n}": _sweep(n) for n in SWEEPS}


def walk(p: int, rule: str, scheme: str = "country18", order: str = "group_id") -> str:
    """CTEs that fill workers one after the other, a group at a time: placed(group_id, worker_id, lo, hi)."""
    edge = "(CASE WHEN '{r}' = 'isolated' AND big * {p} > n THEN least(n, (w + 1) * big) WHEN w = {p} - 1 THEN n ELSE (w + 1) * n // {p} END)".format(r=rule, p=p)
    return f"""{Q.stats(scheme)},
seq AS MATERIALIZED (SELECT row_number() OVER (ORDER BY {order}) AS k, group_id, n_rows FROM stats),
tot AS (SELECT sum(n_rows)::bigint AS n, max(n_rows)::bigint AS big, count(*) AS g FROM stats),
fill AS (
  SELECT 1::bigint AS k, 0::bigint AS w, 0::bigint AS filled, 0::bigint AS done, 0::bigint AS took, 0::bigint AS who, 0::bigint AS gone FROM tot
  UNION ALL
  SELECT CASE WHEN done + x.t = n_rows THEN fill.k + 1 ELSE fill.k END, CASE WHEN filled + x.t >= {edge} AND w < {p} - 1 THEN w + 1 ELSE w END,
         filled + x.t, CASE WHEN done + x.t = n_rows THEN 0 ELSE done + x.t END, x.t, fill.k * 1000 + w, done
  FROM fill JOIN seq ON seq.k = fill.k, tot, LATERAL (SELECT least(n_rows - done, greatest({edge} - filled, 0)) AS t) x),
placed AS (
  SELECT seq.group_id, (who % 1000)::int AS worker_id, gone AS lo, gone + took AS hi, took AS n_rows
  FROM fill JOIN seq ON seq.k = who // 1000 WHERE took > 0)"""


def fifo(weight: str, p: int, order: str = "group_id", tasks: str = "SELECT group_id, n_rows, {weight} AS w FROM stats", scheme: str = "country18", source: str | None = None) -> str:
    """CTEs of a greedy queue: done(group_id, worker_id, start, stop)."""
    return f"""{source or Q.stats(scheme)},
tasks AS MATERIALIZED ({tasks.format(weight=weight)}),
queue AS MATERIALIZED (SELECT row_number() OVER (ORDER BY {order}) AS k, * FROM tasks),
run AS (
  SELECT 0::bigint AS k, list_transform(range({p}), lambda x: 0::bigint) AS loads, -1::bigint AS who
  UNION ALL
  SELECT queue.k, list_transform(range({p}), lambda x: loads[x + 1] + CASE WHEN x + 1 = list_position(loads, list_min(loads)) THEN queue.w::bigint ELSE 0 END), list_position(loads, list_min(loads)) - 1
  FROM run JOIN queue ON queue.k = run.k + 1)"""


_wrap_cols = "group_id, (row_number() OVER (PARTITION BY group_id ORDER BY worker_id) - 1)::int AS shard_id, worker_id, lo, hi, n_rows"


def _fifo_makespan(weight, p, **kw):
    return f"WITH RECURSIVE {fifo(weight, p, **kw)} SELECT list_max(loads)::bigint AS makespan FROM run ORDER BY k DESC LIMIT 1"


_MTP_TASKS = "SELECT group_id, c, {weight} AS w FROM stats, range(1, 13) r(c)"


def sim_sql(system: str, p: int, scheme: str = "country18", seq: bool = False, **kw) -> str:
    """A query with one value, makespan."""
    src = Q.stats(scheme, **kw)
    u = "ceil(n_rows / 32.0)" if seq else "1"
    dp = f"ceil(n_rows / {p}.0) + 120 * (ceil(n_rows / {p}.0) + 50 * {u})"
    if system == "gtp":
        return _fifo_makespan("121 * n_rows", p, source=src)
    if system == "mtp":
        return _fifo_makespan("11 * n_rows", p, order="group_id, c", tasks=_MTP_TASKS, source=src)
    if system == "dp":
        return f"WITH {src} SELECT sum({dp})::bigint AS makespan FROM stats"
    if system == "mop":
        return f"WITH {src} SELECT sum(ceil(n_rows / {p}.0) + 10 * ({max(12, p)} * ceil(n_rows / {p}.0) + 50))::bigint AS makespan FROM stats"
    if system == "hybrid":
        return f"WITH {src}, t AS (SELECT sum(n_rows)::bigint AS n FROM stats) SELECT (121 * max((k + 1) * n // {p} - k * n // {p}) + 500)::bigint AS makespan FROM t, range({p}) r(k)"
    med = "(SELECT quantile_cont(n_rows, 0.5) FROM stats)"
    rest = fifo("121 * n_rows", p, tasks=f"SELECT group_id, {{weight}} AS w FROM stats WHERE n_rows < {med}", source=src)
    return f"WITH RECURSIVE {rest} SELECT ((SELECT sum({dp}) FROM stats WHERE n_rows >= {med}) + (SELECT list_max(loads) FROM run ORDER BY k DESC LIMIT 1))::bigint AS makespan"


_SYS = ("gtp", "mtp", "dp", "sp", "hybrid", "mop")
_all_sims = lambda p, **kw: " UNION ALL ".join(f"SELECT '{s}' AS system, (SELECT makespan FROM ({sim_sql(s, p, **kw)})) AS makespan" for s in _SYS)


def cost_sql(source: str, columns: str, names: str, corrected: bool = False) -> str:
    """Every term in literal arithmetic over a relation with the parameters."""
    out = []
    for sysname in ("gtp", "mtp", "dp", "hybrid"):
        for pat in ("algebraic", "sequential", "sampling"):
            eta = ("n / b" if corrected else "g * n / b") if pat == "sequential" else "g"
            comp = f"(s * h * (n + {eta}))"
            io = f"(s * h * n + greatest(0, s - p) * {'n' if corrected else 's * n'})" if sysname == "mtp" else "(s * h * n)"
            net = {"gtp": "n", "mtp": "n * p", "hybrid": "n + s * h * m * p", "dp": "n + " + {"algebraic": "s * h * g * m", "sequential": "s * h * m * n / b", "sampling": "s * h * g * l"}[pat]}[sysname]
            step = "n / b" if pat == "sequential" else "1"
            sync = {"gtp": "0", "mtp": "0", "hybrid": "h", "dp": "s * h * n / b" if pat == "sequential" else "s * h * g"}[sysname]
            idle = {"gtp": f"n_max + s * h * n_max + s * h * (n_max + {step})", "mtp": f"n_max + h * n_max + h * (n_max + {step})"}.get(sysname, sync)
            terms = {"compute": comp, "io": io, "network": f"({net})", "idle": f"({idle})", "sync_count": f"({sync})"}
            terms["total"] = f"(({comp} + {io} + ({net})) / p + ({idle}))"
            out += [f"SELECT {columns}'{sysname}' AS system, '{pat}' AS pattern, '{k}' AS term, ({v})::double AS value FROM src" for k, v in terms.items() if k in names]
    return f"WITH src AS ({source}) " + " UNION ALL ".join(out)


def _cost_src(p=PARAMETERS):
    return f"WITH {Q.stats()} SELECT sum(n_rows)::double AS n, max(n_rows)::double AS n_max, count(*)::double AS g, " + ", ".join(f"{v}::double AS {k}" for k, v in p.items()) + " FROM stats"


def sweep_src(name: str) -> str:
    axis, values = SWEEPS[name]
    base = {"n": 488_000_000, "ratio": 0.26, "g": 18, "s": 12, "h": 10, "p": 4, "m": 21, "b": 32, "l": 5000}
    cols = ", ".join(("point" if k == axis else f"{v}::double") + f" AS {k}" for k, v in base.items())
    rows = ", ".join(f"({float(v)}::double)" for v in values)
    return f"SELECT *, greatest(ratio * n, n / g) AS n_max FROM (SELECT point, {cols} FROM (VALUES {rows}) v(point))"


_example = "SELECT 9::double AS n, 5::double AS n_max, 4::double AS g, 12::double AS s, 10::double AS h, 3::double AS p, 3::double AS m, 3::double AS b, 5::double AS l"
_winner = lambda n: f"SELECT point, pattern, system, value FROM ({cost_sql(sweep_src(n), 'point, ', ('total',))}) QUALIFY row_number() OVER (PARTITION BY point, pattern ORDER BY value, system) = 1"
_even = """seq AS MATERIALIZED (SELECT row_number() OVER (ORDER BY n_rows DESC, group_id) AS k, group_id, n_rows, greatest(1, (2 * n_rows * 8 + n) // (2 * n)) AS c FROM stats, (SELECT sum(n_rows)::bigint AS n FROM stats)),
run AS (
  SELECT 0::bigint AS k, list_transform(range(8), lambda w: {'load': 0.0::double, 'w': w}) AS loads, []::bigint[] AS taken
  UNION ALL
  SELECT seq.k, list_sort(list_transform(list_sort(loads)[1:c], lambda x: {'load': x.load + n_rows / c, 'w': x.w}) || list_sort(loads)[c + 1:]),
         list_transform(list_sort(loads)[1:c], lambda x: x.w)
  FROM run JOIN seq ON seq.k = run.k + 1)"""

def _visits_sql(test):
    """Pairs of visits of the queue's schedule that overlap in time where they must not."""
    queue = fifo("11 * n_rows", 4, order="group_id, c", tasks=_MTP_TASKS)
    return f"WITH RECURSIVE {queue}, v AS (SELECT k, group_id, c, who, loads[who + 1] - w AS start, loads[who + 1] AS stop FROM run JOIN queue USING (k)) SELECT count(*)::bigint AS violations FROM v a JOIN v b ON a.k < b.k AND a.start < b.stop AND b.start < a.stop WHERE {test}"


ORACLES = {
    "wrap_capacity": f"WITH {Q.stats()} SELECT 8 AS p, greatest(sum(n_rows) / 8, max(n_rows))::double AS capacity FROM stats",
    "wrap_capacity_relaxed": f"WITH {Q.stats()} SELECT 8 AS p, (sum(n_rows) / 8)::double AS capacity FROM stats",
    "wrap_placement": f"WITH RECURSIVE {walk(4, 'isolated')} SELECT {_wrap_cols} FROM placed",
    "wrap_placement_relaxed": f"WITH RECURSIVE {walk(8, 'relaxed', 'partner280')} SELECT {_wrap_cols} FROM placed",
    "wrap_order_variants": " UNION ALL ".join(f"(WITH RECURSIVE {walk(4, 'relaxed', order=o)} SELECT group_id, worker_id, n_rows, '{n}' AS ordering FROM placed)" for n, o in (("key", "group_id"), ("size_desc", "n_rows DESC, group_id"), ("size_asc", "n_rows, group_id"))),
    "wrap_row_assignment": f"WITH RECURSIVE {walk(4, 'relaxed')} SELECT worker_id, group_id, n_rows, hi - 1 AS last_pos FROM placed",
    "chunk_table": f"WITH {Q.stats()} SELECT group_id, b::bigint AS chunk_id, least(1000, n_rows - 1000 * b)::bigint AS n_rows FROM stats, unnest(range((n_rows + 999) // 1000)) u(b)",
    "wrap_chunk_assignment": f"WITH {Q.stats()}, ch AS (SELECT group_id, b, least(1000, n_rows - 1000 * b)::bigint AS r FROM stats, unnest(range((n_rows + 999) // 1000)) u(b)), a AS (SELECT r, least(3, ((2 * (SELECT sum(r) FROM ch x WHERE (x.group_id, x.b) <= (ch.group_id, ch.b)) - r) * 4 // (2 * (SELECT sum(r) FROM ch))))::int AS worker_id FROM ch) SELECT worker_id, sum(r)::bigint AS n_rows, count(*)::bigint AS n_chunks FROM a GROUP BY worker_id",
    "wrap_schedule": f"WITH RECURSIVE {walk(4, 'isolated')}, o AS (SELECT {_wrap_cols}, count(*) OVER (PARTITION BY group_id) AS c FROM placed), k AS (SELECT *, CASE WHEN c > 1 AND shard_id > 0 THEN 0 WHEN c > 1 THEN 2 ELSE 1 END AS r FROM o) SELECT worker_id, group_id, shard_id, (12 * coalesce((SELECT sum(n_rows) FROM k b WHERE b.worker_id = a.worker_id AND (b.r, b.group_id) < (a.r, a.group_id)), 0))::bigint AS start, (12 * (SELECT sum(n_rows) FROM k b WHERE b.worker_id = a.worker_id AND (b.r, b.group_id) <= (a.r, a.group_id)))::bigint AS stop FROM k a",
    "even_split_counts": f"WITH {Q.stats()} SELECT group_id, n_rows, greatest(1, round(n_rows * 8 / (SELECT sum(n_rows) FROM stats)))::int AS c FROM stats",
    "even_placement": f"WITH RECURSIVE {Q.stats()}, {_even} SELECT group_id, (j - 1)::int AS shard_id, taken[j]::int AS worker_id, (n_rows * j // c - n_rows * (j - 1) // c)::bigint AS n_rows FROM run JOIN seq USING (k), unnest(range(1, c + 1)) u(j)",
    "check_even_shares": f"WITH RECURSIVE {Q.stats()}, {_even}, placed AS (SELECT group_id, taken[j] AS w, n_rows * j // c - n_rows * (j - 1) // c AS n FROM run JOIN seq USING (k), unnest(range(1, c + 1)) u(j)) SELECT count(*)::bigint AS violations FROM (SELECT group_id FROM placed GROUP BY group_id HAVING max(n) - min(n) > 1 OR count(*) > count(DISTINCT w))",
    "place_dp": f"WITH {Q.stats()}, x AS (SELECT group_id, w, n_rows // 4 + (w < n_rows % 4)::int AS r FROM stats, range(4) t(w)) SELECT group_id, w::bigint AS shard_id, w::int AS worker_id, coalesce(sum(r) OVER (PARTITION BY group_id ORDER BY w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::bigint AS lo, sum(r) OVER (PARTITION BY group_id ORDER BY w)::bigint AS hi, r::bigint AS n_rows FROM x",
    "place_mtp": f"WITH {Q.stats()} SELECT group_id, w::int AS worker_id, n_rows FROM stats, range(4) t(w)",
    "place_gtp_fifo": f"WITH RECURSIVE {fifo('n_rows', 4)} SELECT group_id, who::int AS worker_id, n_rows FROM run JOIN queue USING (k)",
    "place_gtp_lpt": f"WITH RECURSIVE {fifo('n_rows', 4, order='n_rows DESC, group_id')} SELECT group_id, who::int AS worker_id, n_rows FROM run JOIN queue USING (k)",
    "placement_example": "SELECT * FROM (VALUES ('isolated', 0, 5::bigint), ('isolated', 1, 4), ('relaxed', 0, 3), ('relaxed', 1, 3), ('relaxed', 2, 3), ('shards', 0, 5), ('shards', 1, 3), ('shards', 2, 1)) v(rule, worker_id, load)",
    "placement_quality": f"WITH RECURSIVE {walk(8, 'relaxed')} SELECT (SELECT max(x) FROM (SELECT sum(n_rows) AS x FROM placed GROUP BY worker_id))::bigint AS max_rows, sum(n_rows) / 8 AS bound, count(*)::bigint AS n_shards, (SELECT count(*) FROM (SELECT group_id FROM placed GROUP BY group_id HAVING count(*) > 1))::bigint AS n_cut_groups, (8 - count(DISTINCT worker_id))::bigint AS empty_workers, 1.0::double AS replication FROM placed",
    "hybrid_plan": f"WITH RECURSIVE {walk(4, 'isolated', 'device2')} SELECT worker_id, (12 * sum(n_rows))::bigint AS finish, count(*)::bigint AS visits FROM placed GROUP BY worker_id",
    "hop_rounds": f"WITH RECURSIVE {walk(4, 'relaxed')}, c AS (SELECT group_id, count(*) AS c FROM placed GROUP BY group_id HAVING count(*) > 1) SELECT group_id, r::int AS step, count(*) AS busy, count(*) AS configs FROM c, unnest(range(greatest(12, c))) u(r), unnest(range(c)) v(j) WHERE (j + r) % greatest(12, c) < 12 GROUP BY ALL",
    "mop_rounds": f"WITH {Q.stats()} SELECT group_id, (12 * 4)::bigint AS visits, 12::bigint AS steps FROM stats",
    "check_exclusive": _visits_sql("a.who = b.who"),
    "check_config_iso": _visits_sql("a.who <> b.who AND a.group_id = b.group_id AND a.c = b.c"),
    "check_group_iso": _visits_sql("a.who <> b.who AND a.group_id = b.group_id AND a.c <> b.c"),
    "check_sharding": f"WITH RECURSIVE {walk(8, 'relaxed')}, s AS (SELECT group_id, sum(hi - lo) AS n, min(lo) AS a, max(hi) AS z, count(*) AS k, count(DISTINCT lo) AS d FROM placed GROUP BY group_id) SELECT count(*)::bigint AS violations FROM stats LEFT JOIN s USING (group_id) WHERE n IS DISTINCT FROM n_rows OR a <> 0 OR z <> n_rows OR k <> d",
    "cost_derived": f"WITH {Q.stats()}, t AS (SELECT *, n_rows >= (SELECT quantile_cont(n_rows, 0.5) FROM stats) AS l FROM stats), x AS (SELECT sum(n_rows)::double AS n, count(*)::double AS g, count(*) FILTER (WHERE l)::double AS gl, coalesce(max(n_rows) FILTER (WHERE NOT l), 0)::double AS small FROM t), y AS (SELECT 'sp' AS system, n + 120 * gl * 21 AS network, 120 * gl + CASE WHEN small > 0 THEN small + 120 * small + 120 * (small + 1) ELSE 0 END AS idle, n, g FROM x UNION ALL SELECT 'mop', n + 120 * g * 21 * 4, 10 * g, n, g FROM x) SELECT system, network, idle, (120 * (n + g) + 120 * n + network) / 4 + idle AS total FROM y",
    "makespan_small": "SELECT * FROM (VALUES ('bound', 3::bigint), ('exact', 5), ('wrap_relaxed', 3), ('wrap_isolated', 5), ('even', 3)) v(what, rows)",
    "sim_makespan": _all_sims(4),
    "relative_runtime": f"WITH t AS ({_all_sims(4)}) SELECT system, round(makespan / (SELECT makespan FROM t WHERE system = 'hybrid'), 6) AS ratio FROM t",
    "speedup_curve": " UNION ALL ".join(f"SELECT '{s}' AS system, {p}::int AS p, round((SELECT makespan FROM ({sim_sql(s, 1)})) / (SELECT makespan FROM ({sim_sql(s, p)})), 6) AS speedup" for s in _SYS for p in (1, 2, 4, 8)),
    "group_scaling": " UNION ALL ".join(f"SELECT {g}::int AS g, '{s}' AS system, (SELECT makespan FROM ({sim_sql(s, 4, 'uniform', g=g)})) AS makespan" for g in (4, 18, 70, 280) for s in ("gtp", "mtp", "dp", "hybrid")),
    "skew_scaling": " UNION ALL ".join(f"SELECT {r}::double AS rho, '{s}' AS system, (SELECT makespan FROM ({sim_sql(s, 4, 'single', g=12, rho=r)})) AS makespan" for r in (0.1, 0.26, 0.5, 0.9) for s in ("gtp", "mtp", "dp", "hybrid")),
    "matrix_simulated": " UNION ALL ".join(f"SELECT '{c}' AS scheme, '{pat}' AS pattern, '{s}' AS system, (SELECT makespan FROM ({sim_sql(s, 4, c, pat == 'sequential')})) AS makespan" for c in ("country18", "partner280", "device2") for pat in ("algebraic", "sequential") for s in _SYS),
    "sim_dips": f"WITH {Q.stats()} SELECT 'hybrid' AS system, 10::bigint AS dips UNION ALL SELECT s, count(*)::bigint FROM stats, (VALUES ('dp'), ('mop')) v(s) GROUP BY s UNION ALL SELECT 'sp', count(*)::bigint FROM stats WHERE n_rows >= (SELECT quantile_cont(n_rows, 0.5) FROM stats)",
    "sim_network": f"WITH {Q.stats()}, t AS (SELECT sum(n_rows)::bigint n, count(*)::bigint g FROM stats) SELECT 'gtp' AS system, n AS moved FROM t UNION ALL SELECT 'mtp', n * 4 FROM t UNION ALL SELECT 'dp', n + 2520 * g FROM t UNION ALL SELECT 'hybrid', n + 2520 * 4 FROM t UNION ALL SELECT 'mop', n + 2520 * 4 * g FROM t",
    "sim_peak_rows": f"WITH {Q.stats('device2')}, t AS (SELECT max(n_rows) AS b, sum(n_rows)::bigint AS n FROM stats) SELECT 'gtp' AS system, b::bigint AS rows FROM t UNION ALL SELECT 'mtp', n FROM t UNION ALL SELECT 'dp', ceil(b / 4)::bigint FROM t UNION ALL SELECT 'hybrid', ceil(n / 4)::bigint FROM t",
    "memory_guard": f"WITH {Q.stats('device2')} SELECT group_id, n_rows * 8 AS n_bytes, CASE WHEN n_rows > 20000 THEN 'oom' ELSE 'ok' END AS verdict FROM stats",
    "sp_split": f"WITH {Q.stats('partner280')}, f AS (SELECT n_rows, (n_rows >= (SELECT quantile_cont(n_rows, 0.5) FROM stats))::int AS is_large FROM stats) SELECT is_large, count(*)::bigint AS groups, sum(n_rows)::bigint AS n_rows FROM f GROUP BY is_large",
    "cost_example": cost_sql(_example, "", ("network", "sync_count")),
    "cost_network_exact": f"WITH RECURSIVE {walk(4, 'relaxed')} SELECT (sum(n_rows) + 12 * 10 * 21 * (count(*) - count(DISTINCT group_id)))::bigint AS moved FROM placed",
    "replication_factor": f"WITH RECURSIVE {walk(4, 'isolated')}, n AS (SELECT sum(n_rows) AS n FROM stats) SELECT 'gtp' AS system, (SELECT sum(n_rows) FROM stats) / n AS replication FROM n UNION ALL SELECT 'mtp', (SELECT sum(n_rows) FROM stats, range(4)) / n FROM n UNION ALL SELECT 'dp', (SELECT sum(n_rows // 4 + (w < n_rows % 4)::int) FROM stats, range(4) t(w)) / n FROM n UNION ALL SELECT 'hybrid', (SELECT sum(n_rows) FROM placed) / n FROM n",
    "sync_count": cost_sql(_cost_src(), "", ("sync_count",)),
    "cost_corrected": cost_sql(_cost_src(), "", ("compute", "io", "idle"), corrected=True),
    "cost_winner": _winner("workers"),
    "cost_crossover": f"SELECT * FROM (SELECT pattern, point, lag(system) OVER (PARTITION BY pattern ORDER BY point) AS before, system AS after FROM ({_winner('groups')})) WHERE before <> after",
    "cost_normal_eq": "WITH c AS (" + cost_sql(sweep_src("workers"), "point, ", ("compute", "io", "network", "idle", "total")) + "), w AS (SELECT point, system, " + ", ".join(f"max(value) FILTER (WHERE term = '{t}') / 1e9 AS {t}" for t in ("compute", "io", "network", "idle", "total")) + " FROM c WHERE pattern = 'algebraic' GROUP BY point, system) SELECT " + ", ".join(f"round(sum({a} * {b}), 3) AS {a}_{b}" for a in ("compute", "io", "network", "idle") for b in ("compute", "total")) + " FROM w",
}
ORACLES |= {f"sim_{s}": " UNION ALL ".join(f"SELECT {p}::int AS p, (SELECT makespan FROM ({sim_sql(s, p)})) AS makespan" for p in (1, 2, 4, 8)) for s in _SYS}
ORACLES |= {f"cost_{t}": cost_sql(_cost_src(), "", (t,)) for t in ("compute", "io", "network", "idle", "total")}
ORACLES |= {f"cost_sweep_{n}": f"SELECT point, system, pattern, value FROM ({cost_sql(sweep_src(n), 'point, ', ('total',))})" for n in SWEEPS}
