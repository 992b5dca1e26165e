"""The given tables, read as universes of peers."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from peerplan.functions.hashing import happens, happens_sql

CONSENT = 0.9


@dataclass(frozen=True)
class Tables:
    spark: SparkSession
    folder: str

    def __getattr__(self, name: str) -> DataFrame:
        if name.startswith("_"):
            raise AttributeError(name)
        return self.spark.read.parquet(f"{self.folder}/{name}.parquet")


def money(c: Column | str) -> Column:
    return (F.col(c) if isinstance(c, str) else c).cast("decimal(18,2)")


def persons(t: Tables) -> DataFrame:
    """One row per peer: (peer_id, nation, segment, balance, consent)."""
    return t.customer.select(
        F.col("c_custkey").alias("peer_id"), F.col("c_nationkey").alias("nation"), F.col("c_mktsegment").alias("segment"),
        money("c_acctbal").alias("balance"), happens(CONSENT, "consent", F.col("c_custkey")).alias("consent"),
    )


PERSONS_SQL = f"""persons AS (
  SELECT c_custkey AS peer_id, c_nationkey AS nation, c_mktsegment AS segment, CAST(c_acctbal AS DECIMAL(18,2)) AS balance,
         {happens_sql(CONSENT, "'consent'", "c_custkey")} AS consent FROM customer)"""


def person_orders(t: Tables) -> DataFrame:
    """One row per order with its peer: (peer_id, orderkey, status, priority, total, region)."""
    place = t.nation.join(F.broadcast(t.region), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", F.col("r_name").alias("region"))
    peers = t.customer.select("c_custkey", "c_nationkey").join(F.broadcast(place), F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("c_custkey").alias("peer_id"), "region")
    orders = t.orders.select(F.col("o_custkey").alias("peer_id"), F.col("o_orderkey").alias("orderkey"), F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"), money("o_totalprice").alias("total"))
    return orders.join(peers, "peer_id").select("peer_id", "orderkey", "status", "priority", "total", "region")


ORDERS_SQL = """person_orders AS (
  SELECT o_custkey AS peer_id, o_orderkey AS orderkey, o_orderstatus AS status, o_orderpriority AS priority, CAST(o_totalprice AS DECIMAL(18,2)) AS total, r_name AS region
  FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"""


def person_folders(t: Tables) -> DataFrame:
    """One row per peer with all its orders and their lines nested."""
    lines = t.lineitem.groupBy("l_orderkey").agg(F.sort_array(F.collect_list(F.struct(F.col("l_partkey").alias("partkey"), F.col("l_quantity").alias("qty"), money("l_extendedprice").alias("price")))).alias("lines"))
    orders = t.orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left").select(F.col("o_custkey").alias("peer_id"), F.struct(F.col("o_orderkey").alias("orderkey"), F.col("o_orderstatus").alias("status"), money("o_totalprice").alias("total"), F.col("o_orderpriority").alias("priority"), "lines").alias("o"))
    return persons(t).join(orders.groupBy("peer_id").agg(F.sort_array(F.collect_list("o")).alias("orders")), "peer_id", "left")


def crowd_events(t: Tables) -> DataFrame:
    """The crowd universe: (peer_id, event_id, ts, type, value, place); ten places by the events' code."""
    code = F.get_json_object("props", "$.k").cast("int")
    return t.events.select(F.col("user_id").alias("peer_id"), "event_id", F.col("ts"), F.col("event_type").alias("type"), "value", F.floor(code / 10).cast("int").alias("place"))


EVENTS_SQL = """crowd AS (
  SELECT user_id AS peer_id, event_id, ts, event_type AS type, value, CAST(floor(CAST(json_extract(props, '$.k') AS INTEGER) / 10) AS INTEGER) AS place FROM events)"""


def word_baskets(t: Tables) -> DataFrame:
    """One basket per order: the sorted distinct words of its parts' names."""
    words = t.lineitem.select("l_orderkey", "l_partkey").join(t.part.select("p_partkey", "p_name"), F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", F.explode(F.split("p_name", " ")).alias("w"))
    return words.groupBy(F.col("l_orderkey").alias("basket_id")).agg(F.sort_array(F.collect_set("w")).alias("items"))


BASKETS_SQL = """baskets AS (
  SELECT l_orderkey AS basket_id, list_sort(list_distinct(flatten(list(string_split(p_name, ' '))))) AS items
  FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1)"""


def event_points(t: Tables) -> DataFrame:
    """Two coordinates per event, standardised over the table: log of the value, hour of the day."""
    raw = t.events.select(F.col("event_id").alias("point_id"), F.ln(1 + F.col("value")).alias("a"), F.hour("ts").cast("double").alias("b"))
    m = raw.agg(*[f(c).alias(f"{n}_{c}") for c in "ab" for n, f in (("m", F.avg), ("s", F.stddev_pop))])
    return raw.join(F.broadcast(m)).select("point_id", *[F.round((F.col(c) - F.col(f"m_{c}")) / F.col(f"s_{c}"), 6).alias(f"x{i}") for i, c in enumerate("ab")])


POINTS_SQL = """raw_points AS (SELECT event_id AS point_id, ln(1 + value) AS a, CAST(hour(ts) AS DOUBLE) AS b FROM events),
points AS (SELECT point_id, round((a - (SELECT avg(a) FROM raw_points)) / (SELECT stddev_pop(a) FROM raw_points), 6) AS x0,
                  round((b - (SELECT avg(b) FROM raw_points)) / (SELECT stddev_pop(b) FROM raw_points), 6) AS x1 FROM raw_points)"""
