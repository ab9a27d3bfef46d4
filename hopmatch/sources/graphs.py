"""Data graphs from the given tables. Each builder's DuckDB twin stands in ``graph_sql.py``."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import DataGraph
from ..plans.lineage import materialise
from .nearest import nearest

EVENT_TYPES = ("click", "error", "purchase", "signup", "view")


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _edges(rows: DataFrame) -> DataFrame:
    return rows.filter("src <> dst").select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).distinct()


def copurchase(spark: SparkSession, sf_dir: str, least_discount: float = 0.0) -> DataGraph:
    """Parts; within an order's returned lines, each part -> the next one."""
    parts = read(spark, sf_dir, "part").select(F.col("p_partkey").alias("vid"), "p_brand", "p_type", "p_size", "p_retailprice")
    lines = read(spark, sf_dir, "lineitem").filter((F.col("l_returnflag") == "R") & (F.col("l_discount") >= least_discount))
    order = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey")
    return DataGraph(parts, _edges(lines.select(F.col("l_partkey").alias("src"), F.lead("l_partkey").over(order).alias("dst"))))


def handoffs(events: DataFrame, gap: float) -> DataFrame:
    """Edges between the users of consecutive events at most ``gap`` seconds (up to a day) apart. The global order is never
    sorted in one place: within each day rows are ordered, and the first event of a day also closes the day before."""
    e = events.select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    e = e.withColumn("day", F.floor(F.col("us") / F.lit(86_400_000_000)))
    first = e.groupBy("day").agg(F.min(F.struct("us", "event_id", "user_id")).alias("f"))
    closing = first.select((F.col("day") - 1).alias("day"), "f.us", "f.event_id", "f.user_id", F.lit(True).alias("closing"))
    both = e.select("day", "us", "event_id", "user_id", F.lit(False).alias("closing")).unionByName(closing)
    order = Window.partitionBy("day").orderBy("us", "event_id")
    nexts = both.select("closing", F.col("user_id").alias("src"), F.lead("user_id").over(order).alias("dst"), (F.lead("us").over(order) - F.col("us")).alias("apart"))
    return _edges(nexts.filter((~F.col("closing")) & (F.col("apart") <= int(gap * 1_000_000))))


def handoff(spark: SparkSession, sf_dir: str, gap: float = 20) -> DataGraph:
    """Users of events, with counts by type and cents."""
    events = read(spark, sf_dir, "events")
    counts = [F.count(F.when(F.col("event_type") == t, 1)).cast("long").alias(f"n_{t}") for t in EVENT_TYPES]
    cents = F.sum(F.round(F.col("value") * 100).cast("long")).alias("sum_cents")
    users = events.groupBy(F.col("user_id").alias("vid")).agg(*counts, F.count("*").alias("n"), cents)
    users = users.withColumns({f"above_{t}": F.col("sum_cents") - t * 100 * F.col("n") for t in (55, 58)})
    return DataGraph(users, handoffs(events, gap))


def coshop(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Customers with nation and region; both directions between customers of one part, order month and return flag."""
    region = read(spark, sf_dir, "region")
    nation = read(spark, sf_dir, "nation").join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
    people = read(spark, sf_dir, "customer").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
    people = people.select(F.col("c_custkey").alias("vid"), "c_mktsegment", "c_acctbal", "n_name", "r_name", "r_regionkey")
    # a small file of orders is still many rows: they are not sent through the driver
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_orderdate", "o_custkey").hint("merge")
    bought = read(spark, sf_dir, "lineitem").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    bought = bought.select("l_partkey", F.date_trunc("month", "o_orderdate").alias("month"), "l_returnflag", "o_custkey").distinct()
    key = ["l_partkey", "month", "l_returnflag"]
    pairs = bought.withColumnRenamed("o_custkey", "src").join(bought.withColumnRenamed("o_custkey", "dst"), key)
    return DataGraph(people, _edges(pairs))


def trade(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Regions, nations, suppliers, parts and customers (ids key * 8 + 0..4) with coloured edges."""
    r, n, s, p, c = (read(spark, sf_dir, t) for t in ("region", "nation", "supplier", "part", "customer"))
    nothing = {"segment": "string", "p_type": "string", "balance": "double"}

    def kind(df: DataFrame, key: str, code: int, name: str, **own: str) -> DataFrame:
        return df.select((F.col(key).cast("long") * 8 + code).alias("vid"), F.lit(name).alias("kind"), *[(F.col(own[k]) if k in own else F.lit(None)).cast(t).alias(k) for k, t in nothing.items()])

    vertices = kind(r, "r_regionkey", 0, "region").unionByName(kind(n, "n_nationkey", 1, "nation")).unionByName(kind(s, "s_suppkey", 2, "supplier", balance="s_acctbal"))
    vertices = vertices.unionByName(kind(p, "p_partkey", 3, "part", p_type="p_type")).unionByName(kind(c, "c_custkey", 4, "customer", segment="c_mktsegment", balance="c_acctbal"))
    lines = read(spark, sf_dir, "lineitem").filter("l_returnflag = 'R'")
    urgent = read(spark, sf_dir, "orders").filter("o_orderpriority = '1-URGENT'")

    def edge(df: DataFrame, src: str, a: int, dst: str, b: int, color: str) -> DataFrame:
        return df.select((F.col(src).cast("long") * 8 + a).alias("src"), (F.col(dst).cast("long") * 8 + b).alias("dst"), F.lit(color).alias("color")).distinct()

    edges = edge(lines.join(urgent, F.col("l_orderkey") == F.col("o_orderkey")), "o_custkey", 4, "l_partkey", 3, "bought")
    edges = edges.unionByName(edge(lines.filter("l_linestatus = 'F' and l_discount >= 0.08"), "l_partkey", 3, "l_suppkey", 2, "supplied_by"))
    edges = edges.unionByName(edge(s, "s_suppkey", 2, "s_nationkey", 1, "located_in")).unionByName(edge(n, "n_nationkey", 1, "n_regionkey", 0, "part_of"))
    return DataGraph(vertices, edges.unionByName(edge(c.filter("c_acctbal >= 9000"), "c_nationkey", 1, "c_custkey", 4, "home_of")))


def docshare(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Documents with labels (undefined for many); both directions between documents of a line shared by 2 to 10."""
    docs = read(spark, sf_dir, "documents")
    labels = read(spark, sf_dir, "labels").select("doc_id", "quality", "toxic")
    vertices = docs.select("doc_id", "lang", "source", "n_chars").join(labels, "doc_id", "left").withColumnRenamed("doc_id", "vid")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).select("doc_id", F.trim("line").alias("line")).filter(F.length("line") > 20).distinct()
    shared = lines.groupBy("line").agg(F.count("*").alias("n")).filter("n between 2 and 10").select("line")
    lines = lines.join(shared, "line")
    pairs = lines.withColumnRenamed("doc_id", "src").join(lines.withColumnRenamed("doc_id", "dst"), "line")
    return DataGraph(vertices, _edges(pairs))


def doctrail(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Documents; each -> the next id of its source, and of its language and size class."""
    docs = read(spark, sf_dir, "documents").select(F.col("doc_id").alias("vid"), "lang", "source", "n_chars")
    by_source = Window.partitionBy("source").orderBy("vid")
    by_size = Window.partitionBy("lang", F.floor(F.col("n_chars") / 500)).orderBy("vid")
    ends = docs.select(F.col("vid").alias("src"), F.lead("vid").over(by_source).alias("a"), F.lead("vid").over(by_size).alias("b")).select("src", F.explode(F.array("a", "b")).alias("dst"))
    return DataGraph(docs, _edges(ends))


def dense_ids(values: DataFrame, column: str) -> DataFrame:
    """Distinct values of ``column`` and their place in order, from 0: range partitions are ranked apart, then shifted by the
    sizes of those before, so no task sorts everything."""
    parts = materialise(values.select(column).distinct().repartitionByRange(column).withColumn("part", F.spark_partition_id()), "ranked")
    before = parts.groupBy("part").count().withColumn("before", F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    rank = F.row_number().over(Window.partitionBy("part").orderBy(column)) - 1
    # one row for each partition
    return parts.withColumn("rank", rank).join(F.broadcast(before.select("part", "before")), "part").select(column, (F.col("rank") + F.col("before")).cast("long").alias("id"))


def weblinks(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Pages, hosts and link targets (ids * 4 + 0..2): page -> host, host -> page, page -> target."""
    pages = read(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", r"^https?://([^/]+)", 1).alias("host"), F.regexp_extract("html", r'<html lang="([a-z]+)"', 1).alias("lang"), F.expr("regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)").alias("hrefs"))
    links = pages.select("page_id", F.explode("hrefs").alias("target"))
    hosts, targets = dense_ids(pages, "host"), dense_ids(links, "target")
    none = F.lit(None)
    vertices = pages.select((F.col("page_id") * 4).alias("vid"), F.lit("page").alias("kind"), "lang", none.cast("int").alias("path_length"))
    vertices = vertices.unionByName(hosts.select((F.col("id") * 4 + 1).alias("vid"), F.lit("host").alias("kind"), none.cast("string").alias("lang"), none.cast("int").alias("path_length")))
    vertices = vertices.unionByName(targets.select((F.col("id") * 4 + 2).alias("vid"), F.lit("target").alias("kind"), none.cast("string").alias("lang"), F.length("target").alias("path_length")))
    at = pages.select("page_id", "host").join(hosts, "host").select((F.col("page_id") * 4).alias("p"), (F.col("id") * 4 + 1).alias("h"))
    out = links.join(targets, "target").select((F.col("page_id") * 4).alias("src"), (F.col("id") * 4 + 2).alias("dst"))
    edges = at.select(F.col("p").alias("src"), F.col("h").alias("dst")).unionByName(at.select(F.col("h").alias("src"), F.col("p").alias("dst"))).unionByName(out)
    return DataGraph(vertices, _edges(edges))


def knn(spark: SparkSession, sf_dir: str, m: int = 3) -> DataGraph:
    """Vectors; each -> its ``m`` nearest by cosine (ties by id)."""
    rows = read(spark, sf_dir, "embeddings")
    return DataGraph(rows.select(F.col("vec_id").alias("vid"), "label"), materialise(_edges(nearest(rows, m)), "nearest"))


def dialog(spark: SparkSession, sf_dir: str) -> DataGraph:
    """Turns; each -> the next one, also from a conversation's last to the first of the next conversation id."""
    turns = read(spark, sf_dir, "conversations").select((F.col("conv_id") * 100 + F.col("turn")).alias("vid"), "conv_id", "turn", "role", F.length("text").cast("long").alias("len"))
    order = Window.partitionBy("conv_id").orderBy("turn")
    inner = turns.select(F.col("vid").alias("src"), F.lead("vid").over(order).alias("dst"))
    ends = turns.groupBy("conv_id").agg(F.min("vid").alias("first"), F.max("vid").alias("last"))
    across = ends.select((F.col("conv_id") + 1).alias("conv_id"), F.col("last").alias("src")).join(ends.select("conv_id", F.col("first").alias("dst")), "conv_id").select("src", "dst")
    return DataGraph(turns.select("vid", "turn", "role", "len"), _edges(inner.unionByName(across)))


def geo(spark: SparkSession, sf_dir: str, most: int = 2) -> DataGraph:
    """Nations; a customers' nation -> the suppliers' nations it gets most quantity from."""
    nation = read(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("vid"), "n_name", F.col("n_regionkey").alias("region"))
    volume = read(spark, sf_dir, "lineitem").join(read(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(read(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey"))
    volume = volume.join(read(spark, sf_dir, "supplier"), F.col("l_suppkey") == F.col("s_suppkey")).filter("c_nationkey <> s_nationkey")
    volume = volume.groupBy(F.col("c_nationkey").alias("src"), F.col("s_nationkey").alias("dst")).agg(F.sum(F.col("l_quantity").cast("long")).alias("q"))
    order = Window.partitionBy("src").orderBy(F.col("q").desc(), "dst")
    return DataGraph(nation, _edges(volume.withColumn("k", F.row_number().over(order)).filter(F.col("k") <= most)))


def synth(spark: SparkSession, n: int, e: int, labels: int) -> DataGraph:
    """Random graph by multiply-and-add modulo 2**32; about ``e`` distinct edges without self loops."""
    vertices = spark.range(n).select(F.col("id").alias("vid"), ((F.col("id") * 7919) % labels).alias("label"))
    x = (F.col("id") * 1103515245 + 12345) % (1 << 32)
    rows = spark.range(e).select(x.alias("x")).withColumn("y", (F.col("x") * 69069 + 1) % (1 << 32))
    return DataGraph(vertices, _edges(rows.select((F.floor(F.col("x") / 256) % n).alias("src"), (F.floor(F.col("y") / 256) % n).alias("dst"))))


def drawn(spark: SparkSession, sf_dir: str, labels: int) -> DataGraph:
    """``synth`` over given keys: parts with labels, and for each order an edge between two of them drawn from its key."""
    parts = read(spark, sf_dir, "part").select("p_partkey").distinct()
    places = dense_ids(parts, "p_partkey")
    n = places.count()
    vertices = places.select(F.col("id").alias("vid"), (F.pmod(F.col("p_partkey"), F.lit(1 << 32)) * 7919 % labels).alias("label"))
    x = (F.pmod(F.col("o_orderkey"), F.lit(1 << 32)) * 1103515245 + 12345) % (1 << 32)
    rows = read(spark, sf_dir, "orders").select(x.alias("x")).withColumn("y", (F.col("x") * 69069 + 1) % (1 << 32))
    return DataGraph(vertices, _edges(rows.select((F.floor(F.col("x") / 256) % n).alias("src"), (F.floor(F.col("y") / 256) % n).alias("dst"))))


BUILDERS: dict[str, Callable[..., DataGraph]] = {f.__name__: f for f in (copurchase, handoff, coshop, trade, docshare, doctrail, weblinks, knn, dialog, geo)}
