"""The workloads' frames: what their plans do for each row."""

from __future__ import annotations

from pyspark.sql import functions as F

from groupfit.functions.storage import compiled
from groupfit.queries.learning import binned_matrix
from groupfit.sources import frames as S

SF = "/root/testdata/sf0.001"


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_groups_are_looked_up(spark):
    """No row tries all intervals of a scheme, and a condition on its label does not hash it for each of them."""
    for df in (S.click_matrix(spark, SF, "partner280"), binned_matrix(spark, SF, "device2")):
        assert "NestedLoop" not in plan(df.where("y is not null"))


def test_groups_are_those_of_the_intervals(spark):
    for scheme in ("country18", "partner280", "city44", "device2", "uniform", "single"):
        width, rows = S.shares(scheme)
        got = S.skewed_groups(spark.range(3000), F.col("id").cast("string"), scheme)
        u = (S.h32(F.concat(F.lit(f"{scheme}:"), F.col("id").cast("string"))) % width).alias("u")
        found = got.select("id", "group_id", u).collect()
        assert sorted(r.id for r in found) == list(range(3000)) and got.columns == ["id", "group_id"]
        limits = {g: (lo, hi) for g, lo, hi in rows}
        assert all(limits[r.group_id][0] <= r.u < limits[r.group_id][1] for r in found)


def test_categories_count_in_their_buckets(spark):
    """Against the plain count of each row's buckets, with a category that is null."""
    raw = spark.createDataFrame([("a", "b", "c", "d", "e"), ("x", "x", "x", "x", "x"), ("a", None, "c", "d", "e")], ", ".join(f"{c} string" for c in S.CATEGORIES))
    rows = raw.select(*(S.bucket(c).alias(c) for c in S.CATEGORIES)).withColumns({c: F.lit(1).cast("long") for c in S.NAMES})
    for r in rows.select(*S.CATEGORIES, S.features().alias("x")).collect():
        found = [r[c] for c in S.CATEGORIES]
        assert len(r.x) == S.WIDTH and r.x[4:-1] == [None if None in found else float(found.count(k)) for k in range(S.BUCKETS)]


def test_long_code_is_cut_only_meanwhile(spark):
    name = "spark.sql.codegen.hugeMethodLimit"
    before = spark.conf.get(name)
    with compiled(spark):
        assert spark.conf.get(name) == "8000"
    assert spark.conf.get(name) == before
