"""Graphs over the given tables; recipes and sizes are in FIXTURES.md."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..model import HIERARCHY, Graph

#: Node ids of ``supply`` are kind * KIND + key.
KIND = 10**15
CUSTOMER, ORDER, SHIPMENT, PART, SUPPLIER, NATION, REGION = range(1, 8)
EXAMPLE_EDGES = [(0, 1), (1, 2), (1, 3), (1, 4), (2, 5), (2, 6), (4, 7), (4, 8), (7, 2), (8, 1)]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, format: str = "csv", src: str = "src", dst: str = "dst", **options) -> DataFrame:
    """(src, dst) of a csv, json, orc, parquet or text file; a text file has two numbers a line, split by white space."""
    if format == "text":
        parts = F.split(F.trim("value"), r"\s+")
        lines = spark.read.text(path).filter(~F.col("value").startswith("#") & (F.trim("value") != ""))
        return lines.select(parts[0].cast("long").alias("src"), parts[1].cast("long").alias("dst"))
    reader = spark.read.format(format).options(**options)
    if format in ("csv", "json"):
        reader = reader.schema(f"`{src}` long, `{dst}` long")
        if format == "csv":
            reader = reader.option("header", options.get("header", "true"))
    return reader.load(path).select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"))


def example(spark: SparkSession) -> Graph:
    """Nine nodes (0 the root, 1 to 8 the letters A to H) and ten edges."""
    return Graph.from_rows(spark, EXAMPLE_EDGES, name="example")


def ring_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """The worked example's features once for every five customer keys: a root (CUSTOMER * KIND + the group) leads to each
    customer of the group, each customer to the next one, the last to the first."""
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("c"), F.expr("c_custkey div 5").alias("g")).distinct()
    w = Window.partitionBy("g").orderBy("c")
    n = c.select("c", _id(CUSTOMER, F.col("g")).alias("root"), F.coalesce(F.lead("c").over(w), F.first("c").over(w)).alias("next"))
    edges = n.select(F.col("root").alias("src"), F.col("c").alias("dst")).unionByName(n.select(F.col("c").alias("src"), F.col("next").alias("dst")))
    return Graph(edges.select(F.explode(F.array("src", "dst")).alias("node_id")).distinct(), edges, name="rings")


def random_graph(spark: SparkSession, sf_dir: str, size: int | None = None) -> Graph:
    """About two edges for each node, spread evenly.  size: only so many nodes."""
    orders, parts = table(spark, sf_dir, "orders"), table(spark, sf_dir, "part")
    n = F.lit(size) if size else F.col("n")
    counts = orders.agg(F.count(F.lit(1)).alias("n")).join(F.broadcast(parts.agg(F.count(F.lit(1)).alias("p"))))
    lines = table(spark, sf_dir, "lineitem").filter("l_quantity <= 25").select("l_orderkey", "l_partkey", "l_linenumber")
    if size:
        lines, orders = lines.filter(F.col("l_orderkey") < size), orders.filter(F.col("o_orderkey") < size)
    edges = lines.join(F.broadcast(counts)).select(F.col("l_orderkey").alias("src"), ((F.col("l_partkey") + F.col("p") * F.col("l_linenumber")) % n).alias("dst"))
    return Graph(orders.select(F.col("o_orderkey").alias("node_id")), edges.distinct(), name="random")


def skewed_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """Few nodes have very many edges."""
    o = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("a"), F.col("o_custkey").alias("c"))
    both = o.select("a", "c", F.explode(F.array((F.col("a") * 31 + F.col("c") * 7919) % 1000, (F.col("a") * 17 + F.col("c") * 104729) % 1000)).alias("u"))
    ends = both.select("a", "c", F.expr("(a * u * u * u) div 1000000000").alias("b")).filter("a <> b")
    back = F.col("c") % 5 == 0
    edges = ends.select(F.when(back, F.col("b")).otherwise(F.col("a")).alias("src"), F.when(back, F.col("a")).otherwise(F.col("b")).alias("dst"))
    return Graph(o.select(F.col("a").alias("node_id")), edges.distinct(), name="skewed")


def _id(kind: int, key) -> F.Column:
    return (F.lit(kind * KIND) + F.col(key).cast("long") if isinstance(key, str) else F.lit(kind * KIND) + key).cast("long")


def _shipments(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").filter("l_quantity >= 45").select("l_orderkey", "l_partkey", "l_suppkey", "l_returnflag")
    key = (F.col("l_orderkey") * 20_000 + F.col("l_partkey")) * 1_000 + F.col("l_suppkey")
    return lines.withColumn("shipment", _id(SHIPMENT, key))


def supply_graph(spark: SparkSession, sf_dir: str, cyclic: bool = False) -> Graph:
    """Customers, orders, shipments, parts, suppliers, nations and regions, with concepts and names."""
    t = lambda name: table(spark, sf_dir, name)
    ship = _shipments(spark, sf_dir)
    edges = [
        t("orders").select(_id(CUSTOMER, "o_custkey").alias("src"), _id(ORDER, "o_orderkey").alias("dst")),
        ship.select(_id(ORDER, "l_orderkey").alias("src"), F.col("shipment").alias("dst")),
        ship.select(F.col("shipment").alias("src"), _id(PART, "l_partkey").alias("dst")),
        ship.select(F.col("shipment").alias("src"), _id(SUPPLIER, "l_suppkey").alias("dst")),
        t("supplier").select(_id(SUPPLIER, "s_suppkey").alias("src"), _id(NATION, "s_nationkey").alias("dst")),
        t("nation").select(_id(NATION, "n_nationkey").alias("src"), _id(REGION, "n_regionkey").alias("dst")),
    ]
    if cyclic:
        edges.append(t("customer").select(_id(NATION, "c_nationkey").alias("src"), _id(CUSTOMER, "c_custkey").alias("dst")))
    joined = lambda a, *c: F.concat(F.lit(a), F.concat_ws("|", *c))
    row = lambda df, i, concept, name, number=F.lit(None): df.select(i.alias("node_id"), concept.alias("concept"), name.cast("string").alias("name"), number.cast("double").alias("amount"))
    nodes = [
        row(t("customer"), _id(CUSTOMER, "c_custkey"), joined("seg:", "c_mktsegment"), F.col("c_name"), F.col("c_acctbal")),
        row(t("orders"), _id(ORDER, "o_orderkey"), joined("sp:", "o_orderstatus", "o_orderpriority"), F.col("o_orderpriority"), F.col("o_totalprice")),
        row(ship.groupBy("shipment").agg(F.min("l_returnflag").alias("f")), F.col("shipment"), joined("flag:", "f"), F.col("f")),
        row(t("part"), _id(PART, "p_partkey"), joined("tb:", "p_type", "p_brand"), F.col("p_name"), F.col("p_retailprice")),
        row(t("supplier"), _id(SUPPLIER, "s_suppkey"), F.lit("supplier"), F.col("s_name"), F.col("s_acctbal")),
        row(t("nation"), _id(NATION, "n_nationkey"), F.lit("nation"), F.col("n_name")),
        row(t("region"), _id(REGION, "r_regionkey"), F.lit("region"), F.col("r_name")),
    ]
    union = lambda frames: frames[0] if len(frames) == 1 else frames[0].unionByName(union(frames[1:]))
    return Graph(union(nodes), union(edges).distinct(), concept_edges(spark, sf_dir), "supply_cyclic" if cyclic else "supply")


# The upper levels of the concept hierarchy.
TOP_CONCEPTS = [
    ("entity", "agent"), ("entity", "thing"), ("entity", "place"), ("entity", "interaction"), ("agent", "customer"), ("agent", "supplier"),
    ("thing", "order"), ("thing", "product"), ("place", "region"), ("place", "nation"), ("interaction", "shipment"),
]


def concept_edges(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The concept hierarchy: parts belong to a type and a brand, orders to a status and a priority."""
    lit, col, cat = F.lit, F.col, F.concat
    part, orders = table(spark, sf_dir, "part").select("p_type", "p_brand").distinct(), table(spark, sf_dir, "orders").select("o_orderstatus", "o_orderpriority").distinct()
    both = lambda p, a, b: cat(lit(p), col(a), lit("|"), col(b))
    made = [
        (table(spark, sf_dir, "customer"), lit("customer"), cat(lit("seg:"), col("c_mktsegment"))),
        (part, lit("product"), cat(lit("type:"), col("p_type"))),
        (part, lit("product"), cat(lit("brand:"), col("p_brand"))),
        (part, cat(lit("type:"), col("p_type")), both("tb:", "p_type", "p_brand")),
        (part, cat(lit("brand:"), col("p_brand")), both("tb:", "p_type", "p_brand")),
        (orders, lit("order"), cat(lit("status:"), col("o_orderstatus"))),
        (orders, lit("order"), cat(lit("prio:"), col("o_orderpriority"))),
        (orders, cat(lit("status:"), col("o_orderstatus")), both("sp:", "o_orderstatus", "o_orderpriority")),
        (orders, cat(lit("prio:"), col("o_orderpriority")), both("sp:", "o_orderstatus", "o_orderpriority")),
        (table(spark, sf_dir, "lineitem"), lit("shipment"), cat(lit("flag:"), col("l_returnflag"))),
    ]
    out = spark.createDataFrame(TOP_CONCEPTS, HIERARCHY)
    for df, parent, child in made:
        out = out.unionByName(df.select(parent.alias("parent"), child.alias("child")).distinct())
    return out.distinct()


def handover_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """Users of consecutive error events.  Its recipe orders all error events by time: one sequence."""
    e = table(spark, sf_dir, "events").filter("event_type = 'error'").select("user_id", "ts", "event_id", "value")
    after = e.withColumn("dst", F.lead("user_id").over(Window.orderBy("ts", "event_id")))
    edges = after.filter("value < 20 and dst is not null").select(F.col("user_id").alias("src"), "dst").distinct()
    return Graph(edges.select(F.explode(F.array("src", "dst")).alias("node_id")).distinct(), edges, name="handover")


def chain_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """Each event leads to its user's next one."""
    e = table(spark, sf_dir, "events").select("user_id", "ts", "event_id")
    after = e.select(F.col("event_id").alias("src"), F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")).alias("dst"))
    return Graph(e.select(F.col("event_id").alias("node_id")), after.filter("dst is not null"), name="chain")


def colink_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """Pages that share a link target, from the smaller id to the larger."""
    pages = table(spark, sf_dir, "pages").select("page_id", "html")
    links = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="/([^"]*)"'), F.lit(1))).alias("target")).distinct()
    edges = links.alias("x").join(links.alias("y"), (F.col("x.target") == F.col("y.target")) & (F.col("x.page_id") < F.col("y.page_id"))).select(F.col("x.page_id").alias("src"), F.col("y.page_id").alias("dst"))
    return Graph(pages.select(F.col("page_id").alias("node_id")), edges.distinct(), name="colink")


def colink_chains(spark: SparkSession, sf_dir: str) -> Graph:
    """As colink_graph for what reaches what: of the pages that share a target each leads to the next one only, through which it
    reaches the others.  Edges grow with the links, those of colink_graph with the square of the pages of a target."""
    pages = table(spark, sf_dir, "pages").select("page_id", "html")
    links = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="/([^"]*)"'), F.lit(1))).alias("target")).distinct()
    after = links.select(F.col("page_id").alias("src"), F.lead("page_id").over(Window.partitionBy("target").orderBy("page_id")).alias("dst"))
    return Graph(pages.select(F.col("page_id").alias("node_id")), after.filter("dst is not null").distinct(), name="colink_chains")


def place_tree(spark: SparkSession, sf_dir: str) -> Graph:
    """A tree: root 0, regions, nations, customers (ids as in ``supply``)."""
    t = lambda name: table(spark, sf_dir, name)
    edges = t("region").select(F.lit(0).cast("long").alias("src"), _id(REGION, "r_regionkey").alias("dst"))
    edges = edges.unionByName(t("nation").select(_id(REGION, "n_regionkey").alias("src"), _id(NATION, "n_nationkey").alias("dst")))
    edges = edges.unionByName(t("customer").select(_id(NATION, "c_nationkey").alias("src"), _id(CUSTOMER, "c_custkey").alias("dst")))
    return Graph(edges.select(F.explode(F.array("src", "dst")).alias("node_id")).distinct(), edges, name="places")
