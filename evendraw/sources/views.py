"""Base tables with row ids and join keys as longs, and the derived views.

Every definition is deterministic and can be said in SQL as well (see ``sql_views``)."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.rng import draw

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events")
#: Lines of one order are numbered below this.
LINES = 4096


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A Parquet table by name; sources in other formats go through ``read``."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema=None, **options) -> DataFrame:
    """Any Spark source: parquet, orc, csv, json, jdbc, or a table's name."""
    if kind == "table":
        return spark.table(path)
    reader = spark.read.format(kind).options(**options)
    reader = reader.schema(schema) if schema is not None else reader
    return reader.load() if kind == "jdbc" else reader.load(path)


def register(spark: SparkSession, sf_dir: str) -> None:
    """All tables and views as temporary views."""
    for name in TABLES:
        table(spark, sf_dir, name).createOrReplaceTempView(name)
    for name in ("follows", "popular"):
        VIEWS[name](spark, sf_dir).createOrReplaceTempView(name)


def _keyed(name: str, rid: str, *keys: str) -> Callable[[SparkSession, str], DataFrame]:
    def view(spark: SparkSession, sf_dir: str) -> DataFrame:
        df = table(spark, sf_dir, name)
        return df.withColumns({k: F.col(k).cast("long") for k in dict.fromkeys((rid, *keys))}).withColumn("rid", F.col(rid))

    return view


def lineitem_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines of an order numbered in an order that all columns decide; the natural
    key repeats, so the number is part of the row id."""
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice", "l_quantity", "l_discount", "l_tax")
    return table(spark, sf_dir, "lineitem").withColumn("rid", F.col("l_orderkey") * LINES + F.row_number().over(w) - 1)


def follows(spark: SparkSession, sf_dir: str, share: float = 1.0) -> DataFrame:
    """A follower graph with skewed in-degrees, from the events; share < 1 keeps a
    hashed fraction of its edges (the down-sampled graphs of the size sweep)."""
    events = table(spark, sf_dir, "events").select("event_id", "user_id", F.get_json_object("props", "$.k").cast("long").alias("k"))
    n = events.agg((F.max("user_id") + 1).alias("n"))
    dst = F.expr("pmod(k * k * k * n div 1000000 + event_id % 7, n)")
    edges = events.join(F.broadcast(n)).select(F.col("user_id").alias("src"), dst.alias("dst")).filter("src <> dst").distinct()  # n is one row
    edges = edges.withColumn("rid", F.col("src") * F.lit(2**31) + F.col("dst"))
    return edges if share >= 1 else edges.filter(draw("md5", "edge", F.col("src"), F.col("dst")) < int(share * 2**52))


def popular(spark: SparkSession, sf_dir: str, share: float = 1.0, edges: DataFrame | None = None) -> DataFrame:
    """Edges of the users whose in-degree reaches the discrete 0.9 quantile; edges: the
    graph, if it is there already."""
    f = follows(spark, sf_dir, share) if edges is None else edges
    degrees = f.groupBy("dst").agg(F.count(F.lit(1)).alias("d"))
    # the discrete quantile from the histogram of degrees: one row per degree, not per user
    histogram = degrees.groupBy("d").agg(F.count(F.lit(1)).alias("c"))
    upto = Window.partitionBy(F.lit(0)).orderBy("d")
    q = histogram.withColumn("upto", F.sum("c").over(upto)).withColumn("n", F.sum("c").over(Window.partitionBy(F.lit(0)))).filter("upto >= 0.9 * n").agg(F.min("d").alias("q"))
    stars = degrees.join(F.broadcast(q), F.col("d") >= F.col("q")).select(F.col("dst").alias("src"))
    return f.join(stars, "src", "left_semi")


def lineitem_zipf(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines dealt to orders log-uniformly: about Zipf(1) lines per order."""
    n = table(spark, sf_dir, "orders").agg(F.count(F.lit(1)).cast("double").alias("n"))
    u = draw("md5", "zipf", F.col("l_orderkey"), F.col("l_linenumber"), F.col("l_partkey"), F.col("l_suppkey")) / F.lit(float(2**52))
    return lineitem_id(spark, sf_dir).join(F.broadcast(n)).withColumn("l_orderkey", F.floor(F.exp(F.log("n") * u)).cast("long") - 1).drop("n")


RETURN_EPOCH, WINDOW_DAYS = "1995-01-02", 200


def lineitem_ret(spark: SparkSession, sf_dir: str, threshold: float | None = None) -> DataFrame:
    """Lines with a return label y: likelier in every other 200-day window, by the
    customer's parity, and for the dearest lines (above the 0.99 quantile of the
    discounted price unless a threshold is given)."""
    lines = lineitem_id(spark, sf_dir).withColumn("net", F.col("l_extendedprice") * (1 - F.col("l_discount")))
    if threshold is None:
        threshold = lines.approxQuantile("net", [0.99], 0.0005)[0]
    owner = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), F.col("o_custkey"))
    window = F.floor(F.datediff("l_shipdate", F.lit(RETURN_EPOCH).cast("date")) / WINDOW_DAYS)
    parity = F.pmod(draw("md5", "parity", F.col("o_custkey")), F.lit(2))
    p = 0.10 + F.when(F.pmod(window, F.lit(2)) == parity, 0.50).otherwise(0.0) + F.when(F.col("net") >= threshold, 0.30).otherwise(0.0)
    flipped = draw("md5", "return", F.col("rid")) / F.lit(float(2**52))
    return lines.join(owner, "l_orderkey").withColumn("y", (flipped < p).cast("int")).drop("net", "o_custkey")


VIEWS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "region": _keyed("region", "r_regionkey"),
    "nation": _keyed("nation", "n_nationkey", "n_regionkey"),
    "customer": _keyed("customer", "c_custkey", "c_nationkey"),
    "supplier": _keyed("supplier", "s_suppkey", "s_nationkey"),
    "part": _keyed("part", "p_partkey"),
    "orders": _keyed("orders", "o_orderkey", "o_custkey"),
    "lineitem": lineitem_id,
    "follows": follows,
    "popular": popular,
    "lineitem_zipf": lineitem_zipf,
    "lineitem_ret": lineitem_ret,
}

#: The views that the oracles use, as SQL common table expressions.
SQL_VIEWS = {
    "li": f"""select *, l_orderkey * {LINES} + row_number() over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice, l_quantity, l_discount, l_tax) - 1 as rid from lineitem""",
    "follows": """select distinct src, dst, src * 2147483648 + dst as rid from (
      select user_id as src, ((k * k * k * n // 1000000) + event_id % 7) % n as dst
      from (select event_id, user_id, (props::json->>'k')::bigint as k, (select max(user_id) + 1 from events) as n from events)) where src <> dst""",
    "popular": """select * from follows where src in (select dst from (select dst, count(*) as d from follows group by dst)
      where d >= (select quantile_disc(d, 0.9) from (select count(*) as d from follows group by dst)))""",
}


def sql_with(*names: str) -> str:
    return "with " + ",\n".join(f"{n} as ({SQL_VIEWS[n]})" for n in names)
