"""A cross-section of the queries against their SQL, on the smallest tables."""

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
NAMES = ("group_stats", "holdout_exact", "hashed_features", "wrap_placement", "even_placement", "wrap_schedule", "sim_sp", "cost_total", "cost_winner", "bgd_epoch2", "fit_mtp", "accum_partials", "auc", "asof_model", "cube_groups", "best_per_group", "hybrid_lr", "gbdt_round1", "accum_hist", "sgd_minibatch_trace", "adam_trace", "dp_minibatch_grad", "normal_equations", "epoch_units", "check_log", "hop_visits", "mask_iou", "model_roundtrip", "udtf_place_wrap", "stream_sliding", "cost_derived", "check_group_iso")


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def plain(v):
    return repr(round(v + 0.0, 6)) if isinstance(v, float) else str(float(v)) if type(v).__name__ == "Decimal" else str(v)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, duck, name):
    df = entry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(tuple(plain(x) for x in r) for r in df.select(cols).collect())
    rel = duck.sql(entry.oracle_sql()[name])
    at = [[d[0] for d in rel.description].index(c) for c in cols]
    assert got == sorted(tuple(plain(r[i]) for i in at) for r in rel.fetchall())


@pytest.mark.parametrize("name, seed", [("shuffle_order", "order0:"), ("reshuffle_order", "order0:3:")])
def test_order_has_every_row(spark, duck, name, seed):
    from hashlib import md5

    from groupfit.queries.spec import lines

    groups = {}
    for r in lines(spark, SF).select("group_id", "row_key").collect():
        groups.setdefault(r.group_id, []).append(r.row_key)
    place = lambda k: (int(md5((seed + k).encode()).hexdigest()[:8], 16), k)
    got = {tuple(r) for r in entry.queries()[name](spark, SF).select("group_id", "pos", "row_key").collect()}
    assert got == {(g, i, k) for g, keys in groups.items() for i, k in enumerate(sorted(keys, key=place))}
    assert got == set(duck.sql(f"SELECT group_id, pos, row_key FROM ({entry.oracle_sql()[name]})").fetchall())


def test_linear_gradients_round_what_fractions_give(spark, duck):
    """Sums that end on a five in the fifth decimal go away from zero, whatever order their rows are added in."""
    from decimal import ROUND_HALF_UP, Decimal
    from fractions import Fraction

    from groupfit.queries import sqltext as Q
    from groupfit.queries.methods import VALID

    want, ties = {}, 0
    rows = duck.sql(f"WITH {Q.click()} SELECT group_id, q, d, t, y FROM click WHERE NOT ({VALID})").fetchall()
    for g, q, d, t, y in rows:
        x = (Fraction(q, 50), Fraction(d, 10), Fraction(t, 8), Fraction(1))
        gap = x[0] / 2 - x[1] / 4 + x[2] + Fraction(1, 10) - y
        for k, v in enumerate(x):
            want[g, k] = want.get((g, k), 0) + gap * v
    for at, v in want.items():
        ties += (v * 20_000).denominator == 1 and (v * 20_000) % 2 == 1
        want[at] = float((Decimal(v.numerator) / v.denominator).quantize(Decimal("0.0001"), ROUND_HALF_UP))
    assert ties
    assert {(r.group_id, r.k): r.value for r in entry.queries()["linreg_gradient"](spark, SF).collect()} == want


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_grouped_models_beat_one_for_all(spark):
    found = {r.scope: r.accuracy for r in entry.queries()["population_vs_grouped"](spark, SF).collect()}
    assert found["grouped"] > found["population"] + 0.1
