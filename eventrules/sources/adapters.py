"""Temporal graphs over the given tables.

Labels come from the columns an edge is made of, so no edge is joined with a node table unless its
label lives there.  Duplicate rows make one edge."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from eventrules.functions.clock import tick
from eventrules.graph import EDGE_COLUMNS, STATIC_COLUMNS, Horizon, TemporalGraph, node_id
from eventrules.sources.store import load

USER, ITEM, NATION, REGION, SUPPLIER, PART, CUSTOMER, ORDER, CONVERSATION, ROLE = range(1, 11)

# The windows of the given tables.
ACTIVITY_ORIGIN, ACTIVITY_DAYS, ACTIVITY_HOURS = "2024-01-01", 30, 720
SHIPPING_ORIGIN, SHIPPING_MONTHS = "1995-01-01", 83
TRADE_ORIGIN, TRADE_DAYS, TRADE_MONTHS, TRADE_QUARTERS = "1995-01-01", 2405, 80, 27


def _edge(src: Column, src_label: Column, elabel: Column, dst: Column, dst_label: Column, t: Column | None = None) -> list[Column]:
    parts = [src.alias("src"), src_label.alias("src_label"), elabel.alias("elabel"), dst.alias("dst"), dst_label.alias("dst_label")]
    return parts if t is None else [*parts, t.cast("int").alias("t")]


def activity(spark: SparkSession, directory: str, grain: str = "day", *, item_classes: int | None = None, segments: bool = False, places: bool = False) -> TemporalGraph:
    """Users and the items they act on, edge label = kind of act; by day or hour.

    ``item_classes``: items are labelled by class (key div 100/classes) instead of alike;
    ``segments``: users carry their market segment; ``places``: static user-nation-region edges."""
    events = load(spark, directory, "events")
    key = F.get_json_object("props", "$.k").cast("int")
    user_label, item_label = F.lit("user"), F.lit("item")
    if item_classes:
        item_label = F.concat(F.lit("item:"), (F.floor(key / (100 // item_classes))).cast("string"))
    if segments:
        people = load(spark, directory, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
        events = events.join(people, "user_id")
        user_label = F.concat(F.lit("user:"), F.col("c_mktsegment"))
    edges = events.select(*_edge(node_id(USER, F.col("user_id")), user_label, F.col("event_type"), node_id(ITEM, key), item_label, tick(F.col("ts"), grain, ACTIVITY_ORIGIN))).dropDuplicates()
    static = None
    if places:
        nation, region = load(spark, directory, "nation"), load(spark, directory, "region")
        users = load(spark, directory, "events").select(F.col("user_id").alias("c_custkey")).distinct()
        lives = load(spark, directory, "customer").join(users, "c_custkey").join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
        static = lives.select(*_edge(node_id(USER, F.col("c_custkey")), F.lit("user") if not segments else F.concat(F.lit("user:"), F.col("c_mktsegment")), F.lit("lives_in"), node_id(NATION, F.col("n_nationkey")), F.lit("nation")))
        inside = nation.join(F.broadcast(region), F.col("n_regionkey") == F.col("r_regionkey"))
        static = static.unionByName(inside.select(*_edge(node_id(NATION, F.col("n_nationkey")), F.lit("nation"), F.lit("in_region"), node_id(REGION, F.col("r_regionkey")), F.concat(F.lit("region:"), F.col("r_name"))))).dropDuplicates()
    ticks = {"day": ACTIVITY_DAYS, "hour": ACTIVITY_HOURS, "minute": ACTIVITY_HOURS * 60}[grain]
    return TemporalGraph(edges.select(*EDGE_COLUMNS), Horizon(ticks, grain, ACTIVITY_ORIGIN), static)


def shipping(spark: SparkSession, directory: str, *, flags: bool = False, places: bool = False) -> TemporalGraph:
    """Suppliers and the kinds of part they ship, by month of shipping."""
    lines = load(spark, directory, "lineitem").select("l_partkey", "l_suppkey", "l_returnflag", "l_shipdate")
    parts = load(spark, directory, "part").select(F.col("p_partkey").alias("l_partkey"), "p_type")
    label = F.concat(F.lit("ship:"), F.col("l_returnflag")) if flags else F.lit("ship")
    edges = lines.join(parts, "l_partkey").select(*_edge(node_id(SUPPLIER, F.col("l_suppkey")), F.lit("supplier"), label, node_id(PART, F.col("l_partkey")), F.concat(F.lit("part:"), F.col("p_type")), tick(F.col("l_shipdate"), "month", SHIPPING_ORIGIN))).dropDuplicates()
    static = None
    if places:
        static = load(spark, directory, "supplier").select(*_edge(node_id(SUPPLIER, F.col("s_suppkey")), F.lit("supplier"), F.lit("based_in"), node_id(NATION, F.col("s_nationkey")), F.lit("nation"))).dropDuplicates()
    return TemporalGraph(edges.select(*EDGE_COLUMNS), Horizon(SHIPPING_MONTHS, "month", SHIPPING_ORIGIN), static)


def trade(spark: SparkSession, directory: str, grain: str = "quarter", *, fills: bool = False, places: bool = False) -> TemporalGraph:
    """Customers place orders; with ``fills`` suppliers fill them; with ``places`` both live in nations."""
    orders = load(spark, directory, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderdate")
    t = tick(F.col("o_orderdate"), grain, TRADE_ORIGIN)
    edges = orders.select(*_edge(node_id(CUSTOMER, F.col("o_custkey")), F.lit("customer"), F.concat(F.lit("place:"), F.col("o_orderstatus")), node_id(ORDER, F.col("o_orderkey")), F.lit("order"), t))
    if fills:
        lines = load(spark, directory, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_suppkey").dropDuplicates()
        edges = edges.unionByName(orders.join(lines, "o_orderkey").select(*_edge(node_id(SUPPLIER, F.col("l_suppkey")), F.lit("supplier"), F.lit("fills"), node_id(ORDER, F.col("o_orderkey")), F.lit("order"), t)))
    static = None
    if places:
        static = load(spark, directory, "customer").select(*_edge(node_id(CUSTOMER, F.col("c_custkey")), F.lit("customer"), F.lit("lives_in"), node_id(NATION, F.col("c_nationkey")), F.lit("nation")))
        static = static.unionByName(load(spark, directory, "supplier").select(*_edge(node_id(SUPPLIER, F.col("s_suppkey")), F.lit("supplier"), F.lit("based_in"), node_id(NATION, F.col("s_nationkey")), F.lit("nation")))).select(*STATIC_COLUMNS).dropDuplicates()
    ticks = {"day": TRADE_DAYS, "month": TRADE_MONTHS, "quarter": TRADE_QUARTERS}[grain]
    return TemporalGraph(edges.select(*EDGE_COLUMNS).dropDuplicates(), Horizon(ticks, grain, TRADE_ORIGIN), static)


def turns(spark: SparkSession, directory: str) -> TemporalGraph:
    """Conversations and who speaks at each turn."""
    talk = load(spark, directory, "conversations").where("role is not null and conv_id is not null")
    edges = talk.select(*_edge(node_id(CONVERSATION, F.col("conv_id")), F.lit("conversation"), F.col("role"), node_id(ROLE, F.pmod(F.crc32("role"), F.lit(1 << 31))), F.lit("role"), F.col("turn") + 1)).dropDuplicates()
    return TemporalGraph(edges.select(*EDGE_COLUMNS), Horizon(8, "turn"))


def contacts(graph: TemporalGraph) -> DataFrame:
    """User-user edges at the ticks at which two users touch the same item, both directions: quadratic
    in an item's users of one tick, so meant for fine grains."""
    touch = graph.edges.select("src", "src_label", "dst", "t").distinct()
    other = touch.select(F.col("src").alias("dst2"), F.col("src_label").alias("label2"), "dst", "t")
    met = touch.join(other, ["dst", "t"]).where("src <> dst2")
    return met.select("src", "src_label", F.lit("meets").alias("elabel"), F.col("dst2").alias("dst"), F.col("label2").alias("dst_label"), "t").dropDuplicates()
