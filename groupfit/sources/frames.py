"""The tables, and the frames that the workloads start from."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from groupfit.functions.keys import cents, h32, row_key
from groupfit.functions.storage import apart
from groupfit.operators.grouping import assign_groups

NAMES = ("q", "d", "t", "c")
CATEGORIES = ("p_brand", "p_type", "o_orderpriority", "l_returnflag", "l_linestatus")
BUCKETS = 16
#: Width of a feature vector: numbers, hashed categories, one.
WIDTH = len(NAMES) + BUCKETS + 1


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spread(rows: DataFrame) -> DataFrame:
    """Rows of a scan, dealt to all cores where the scan has fewer splits than there are: small tables only."""
    spark = rows.sparkSession
    cores = spark.sparkContext.defaultParallelism
    return rows.repartition(cores) if rows._jdf.queryExecution().toRdd().getNumPartitions() < cores else rows


def shares(scheme: str, g: int = 4, rho: float = 0.26) -> tuple[int, list[tuple[int, int, int]]]:
    """(width, [(group, lo, hi)]): intervals of a hash that give a skewed grouping.

    ``country18``, ``partner280``, ``city44`` and ``device2`` stand for the groupings of the experiments; ``uniform`` has g
    equal groups, ``single`` gives group 1 the share rho.
    """
    if scheme == "country18":
        weights = [2600, 1400, 1000, 800, 700, 600, 500, 450, 400, 350, 300, 250, 200, 150, 120, 90, 60, 30]
    elif scheme == "partner280":
        weights = [20_000 // j for j in range(1, 281)]
    elif scheme == "city44":
        weights = [1000 // (j + 5) for j in range(1, 45)]
    elif scheme == "device2":
        weights = [4600, 4400, *[100] * 10]
    elif scheme == "uniform":
        weights = [1] * g
    elif scheme == "single":
        first = int(rho * 10_000)
        weights = [first, *[(10_000 - first) // (g - 1)] * (g - 1)]
    else:
        raise ValueError(f"no scheme {scheme}")
    out, lo = [], 0
    for k, w in enumerate(weights, 1):
        out.append((k, lo, lo + w))
        lo += w
    return lo, out


def skewed_groups(df: DataFrame, key: Column, scheme: str, **kw) -> DataFrame:
    """df with group_id, by a key's hash. The scheme's intervals are a row for each value in them, so that a row finds its own
    by a look-up: a range join would try all intervals for each row, and hash it anew each time for conditions pushed there."""
    width, rows = shares(scheme, **kw)
    intervals = df.sparkSession.sql("SELECT * FROM VALUES " + ", ".join(f"({g}L, {lo}L, {hi}L)" for g, lo, hi in rows) + " AS t(group_id, _lo, _hi)")
    values = intervals.select("group_id", F.explode(F.sequence("_lo", F.col("_hi") - 1)).alias("_u"))
    # A hash that is never null is not taken again where the planner would look for nulls; a null key's is in no interval.
    return df.withColumn("_u", F.coalesce(h32(F.concat(F.lit(f"{scheme}:"), key)) % width, F.lit(-1).cast("long"))).join(F.broadcast(values), "_u").drop("_u")


def click_rows(spark: SparkSession, sf_dir: str, scheme: str = "country18", hashed: bool = False, **kw) -> DataFrame:
    """Line items with integer features, categories, group_id and the planted target y.

    ``scheme`` is one of shares', or ``supplier``, or ``nation_segment`` for the 125 groups of nation and market segment. The
    sign of the strongest coefficient alternates by group, so that one model for all is poor. With ``hashed`` the categories
    are their buckets, which are taken where the tables are read, so once for a part or an order.
    """
    category = lambda c: bucket(c).alias(c) if hashed else F.col(c)
    lines = spread(table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_discount", "l_tax", "l_extendedprice", "l_returnflag", "l_linestatus"))
    lines = lines.select("l_orderkey", "l_partkey", "l_suppkey", row_key().alias("row_key"), F.col("l_quantity").cast("long").alias("q"), cents("l_discount").alias("d"), cents("l_tax").alias("t"), cents("l_extendedprice").alias("c"), category("l_returnflag"), category("l_linestatus"))
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), category("o_orderpriority"), "o_custkey")
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), category("p_brand"), category("p_type"))
    rows = apart(apart(lines).join(orders, "l_orderkey").join(parts, "l_partkey"))
    if scheme == "supplier":
        rows = rows.withColumn("group_id", F.col("l_suppkey").cast("long"))
    elif scheme == "nation_segment":
        who = table(spark, sf_dir, "customer").join(table(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
        who = assign_groups(who.select("c_custkey", "n_name", "c_mktsegment"), "n_name", "c_mktsegment")
        rows = rows.join(who.select(F.col("c_custkey").alias("o_custkey"), "group_id"), "o_custkey")
    else:
        rows = apart(skewed_groups(rows, F.col("row_key"), scheme, **kw))
    return planted(rows.drop("l_orderkey", "l_partkey", "l_suppkey", "o_custkey"))


def planted(rows: DataFrame) -> DataFrame:
    z = (1 - 2 * (F.col("group_id") % 2)) * (2 * F.col("q") - 51) + 3 * (F.col("d") - 5) + F.coalesce(h32(F.concat(F.lit("noise:"), "row_key")), F.lit(0).cast("long")) % 41 - 20
    return rows.withColumn("y", (z > 0).cast("int"))


def bucket(name: str, buckets: int = BUCKETS) -> Column:
    """The bucket of a category by a portable hash."""
    return (h32(F.concat(F.lit(f"{name}="), F.col(name))) % buckets).cast("int")


def features() -> Column:
    """Four numbers in [0, 1], counts of hashed categories, one, from rows with ``hashed``.

    The counts are three bits each of one long: a comparison for each bucket and category makes code too long to be compiled.
    """
    counts = sum((F.call_function("shiftleft", F.lit(1).cast("long"), 3 * F.col(c)) for c in CATEGORIES[1:]), F.call_function("shiftleft", F.lit(1).cast("long"), 3 * F.col(CATEGORIES[0])))
    hashed = [F.shiftright(counts, 3 * k).bitwiseAND(F.lit(7).cast("long")).cast("double") for k in range(BUCKETS)]
    return F.array(F.col("q") / 50.0, F.col("d") / 10.0, F.col("t") / 8.0, F.col("c") / 1.1e7, *hashed, F.lit(1.0))


def write_chunks(rows: DataFrame, path: str, row_bytes: int, chunk_bytes: int = 25 << 20) -> DataFrame:
    """Write rows (group_id, row_key, …) as small files in group and random order, and tell what is where: (file, group_id,
    n_rows). Cuts between files are places to cut a group at; a range of the sort order is a task, so no group is one."""
    order = h32(F.concat(F.lit("order0:"), "row_key"))
    tasks = rows.sparkSession.sparkContext.defaultParallelism
    dealt = rows.withColumn("_u", order).repartitionByRange(tasks, "group_id", "_u").sortWithinPartitions("group_id", "_u").drop("_u")
    dealt.write.option("maxRecordsPerFile", max(1, chunk_bytes // row_bytes)).parquet(path)
    back = rows.sparkSession.read.schema(dealt.schema).parquet(path)
    return back.groupBy(F.regexp_extract(F.col("_metadata.file_name"), r"part-\d+-.*", 0).alias("file"), "group_id").agg(F.count(F.lit(1)).alias("n_rows"))


def click_matrix(spark: SparkSession, sf_dir: str, scheme: str = "country18", **kw) -> DataFrame:
    """row_key, group_id, x array<double>, y double, is_valid: what learners take."""
    rows = apart(click_rows(spark, sf_dir, scheme, hashed=True, **kw))
    return rows.select("row_key", "group_id", features().alias("x"), F.col("y").cast("double").alias("y"), (h32(F.concat(F.lit("valid:"), "row_key")) % 100 < 10).alias("is_valid"))


#: Vowels, whose class is 1; letters are 2, numbers 3, spaces 4, punctuation 5, line feeds 6, the rest 7.
VOWELS = "aeiouéèêöüäóíáúAEIOUÉÈÊÖÜÄÓÍÁÚ"


def char_classes(text: Column) -> Column:
    """A text of equal length whose characters are the classes, 1 to 7, of the given text's: a few passes over the whole."""
    one = F.translate(text, "".join(map(chr, range(1, 7))) + VOWELS + " \n", "\x07" * 6 + "\x01" * len(VOWELS) + "\x04\x06")
    for pattern, code in ((r"\p{L}", 2), (r"\p{N}", 3), (r"\p{P}", 5), (r"[^\x01-\x07]", 7)):
        one = F.regexp_replace(one, pattern, chr(code))
    return one


def last_words(text: Column) -> Column:
    """A text of equal length in which the letters of each last word of a sentence are the character 1, nothing else is.

    Read from its end, a text has a mark before such a word: a match goes on from the one before, so the pass is linear.
    """
    back = F.regexp_replace(F.reverse(F.translate(text, "\x01", "\x07")), r"(?<=[.!?])\p{L}|(?!^)\G\p{L}", "\x01")
    return F.reverse(back)


def char_windows(spark: SparkSession, sf_dir: str, width: int = 64, scheme: str = "city44") -> DataFrame:
    """doc_id, window_id, group_id, classes array<int>, mask array<int>: text as rows of character classes.

    The mask marks characters of the last word of a sentence, so a position's label depends on what follows it. Texts are
    coded as a whole and cut after, so the work of a row is linear in its length. An empty text has one empty window.
    """
    docs = skewed_groups(spread(table(spark, sf_dir, "documents").select("doc_id", "text").where("text is not null")), F.col("doc_id").cast("string"), scheme)
    cut = lambda c: F.regexp_extract_all(c, F.lit(f"(?s).{{1,{width}}}"), F.lit(0))
    some = F.when(F.col("text") == "", F.array(F.struct(F.lit("").alias("c"), F.lit("").alias("m")))).otherwise(F.arrays_zip(cut(char_classes(F.col("text"))).alias("c"), cut(last_words(F.col("text"))).alias("m")))
    rows = docs.select("doc_id", "group_id", F.posexplode(some).alias("window_id", "w"))
    codes = lambda c, f: F.transform(F.split(F.rpad(F.col(f"w.{c}"), width, "\x00"), ""), f)
    return rows.select("doc_id", "window_id", "group_id", codes("c", F.ascii).alias("classes"), codes("m", lambda x: (x == "\x01").cast("int")).alias("mask"))
