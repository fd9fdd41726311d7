"""Pieces of DuckDB SQL that several oracles begin with."""

from __future__ import annotations

from groupfit.sources.frames import BUCKETS, CATEGORIES, shares

ROW_KEY = "concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, cast(round(l_extendedprice * 100) as bigint))"


def h32(x: str) -> str:
    return f"('0x' || substr(md5({x}), 1, 8))::bigint"


def skew_map(scheme: str, **kw) -> tuple[int, str]:
    width, rows = shares(scheme, **kw)
    return width, "(VALUES " + ", ".join(str(r) for r in rows) + ") AS m(group_id, lo, hi)"


def grouped(scheme: str = "country18", **kw) -> str:
    """CTE ``grouped``: line items with row_key and group_id."""
    width, values = skew_map(scheme, **kw)
    return f"""keyed AS (SELECT *, {ROW_KEY} AS row_key FROM lineitem),
grouped AS MATERIALIZED (SELECT keyed.*, m.group_id::bigint AS group_id FROM keyed JOIN {values}
  ON {h32(f"'{scheme}:' || row_key")} % {width} >= m.lo AND {h32(f"'{scheme}:' || row_key")} % {width} < m.hi)"""


def stats(scheme: str = "country18", **kw) -> str:
    """CTEs ``grouped`` and ``stats``."""
    return grouped(scheme, **kw) + ",\nstats AS MATERIALIZED (SELECT group_id, count(*)::bigint AS n_rows FROM grouped GROUP BY group_id)"


def click(scheme: str = "country18", **kw) -> str:
    """CTE ``click``: integer features, categories and the planted target."""
    return grouped(scheme, **kw) + f""",
plain AS (
  SELECT row_key, group_id, l_quantity::bigint AS q, round(l_discount * 100)::bigint AS d, round(l_tax * 100)::bigint AS t,
         round(l_extendedprice * 100)::bigint AS c, p_brand, p_type, o_orderpriority, l_returnflag, l_linestatus
  FROM grouped JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey),
click AS MATERIALIZED (
  SELECT *, ((1 - 2 * (group_id % 2)) * (2 * q - 51) + 3 * (d - 5) + {h32("'noise:' || row_key")} % 41 - 20 > 0)::int AS y FROM plain)"""


def matrix(scheme: str = "country18", **kw) -> str:
    """CTE ``matrix``: x as a list of doubles, y, is_valid."""
    found = ", ".join(h32(f"'{c}=' || {c}") + f" % {BUCKETS}" for c in CATEGORIES)
    return click(scheme, **kw) + f""",
matrix AS MATERIALIZED (
  SELECT row_key, group_id, [q / 50.0, d / 10.0, t / 8.0, c / 1.1e7]::double[]
         || list_transform(range({BUCKETS}), lambda b: len(list_filter([{found}], lambda v: v = b))::double) || [1.0]::double[] AS x,
         y::double AS y, {h32("'valid:' || row_key")} % 100 < 10 AS is_valid
  FROM click)"""
