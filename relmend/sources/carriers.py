"""The given tables in the roles of linked records and of sensor readings."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from relmend.functions.keys import pack_key
from relmend.plans.template import Template, cadence, grid, lineage
from relmend.sources.tables import read_table

SLOT_SECONDS, SLOTS = 600, 4320


@dataclass(frozen=True)
class Lineage:
    """``entity(eid, born, died)`` and ``kin(eid, kin_eid, role)`` with the template that suits their scale."""

    entity: DataFrame
    kin: DataFrame
    template: Template
    stride: int


@dataclass(frozen=True)
class Grid:
    """``reading(nid, epoch, sensor, a1, a2, ..)`` and ``links(src_nid, dst_nid)``."""

    reading: DataFrame
    links: DataFrame
    template: Template


def epoch_from_ts(ts: Column, origin: str, seconds: int) -> Column:
    """Whole steps of ``seconds`` since ``origin``."""
    return F.floor((F.unix_timestamp(ts.cast("timestamp")) - F.unix_timestamp(F.lit(origin).cast("timestamp"))) / seconds).cast("long")


def ancestors(stride: int, eid: str = "eid") -> Column:
    """The two ancestors' keys of an event, as an array of (role, key)."""
    return F.array(F.struct(F.lit("P1").alias("role"), (F.col(eid) - stride).alias("kin_eid")), F.struct(F.lit("P2").alias("role"), (F.col(eid) - stride - max(1, stride // 10)).alias("kin_eid")))


def activity(spark: SparkSession, folder: str) -> Lineage:
    """Events as individuals: born in their 10-minute slot, died at the same user's next event, two ancestors a stride before."""
    events = read_table(spark, folder, "events").select("event_id", "user_id", "ts")
    stride = max(1, events.count() // 154)
    slot = epoch_from_ts(F.col("ts"), "2024-01-01", SLOT_SECONDS)
    following = F.lead("born").over(Window.partitionBy("user_id").orderBy("eid"))
    entity = events.select(F.col("event_id").cast("long").alias("eid"), "user_id", slot.alias("born")).withColumn("died", following).drop("user_id")
    kin = events.select(F.col("event_id").cast("long").alias("eid")).withColumn("k", F.explode(ancestors(stride))).select("eid", "k.kin_eid", "k.role").where("kin_eid >= 0")
    return Lineage(entity, kin, lineage(gen=(4, 80) if stride < 20 else (15, 45)), stride)


def orders_cadence(spark: SparkSession, folder: str) -> Lineage:
    """Orders as individuals: born in the month of the order, ancestors are the customer's two orders before."""
    orders = read_table(spark, folder, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    month = ((F.year("o_orderdate") - 1995) * 12 + F.month("o_orderdate") - 1).cast("long")
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    rows = orders.select(F.col("o_orderkey").cast("long").alias("eid"), month.alias("born"), F.lag("o_orderkey", 1).over(w).alias("p1"), F.lag("o_orderkey", 2).over(w).alias("p2"))
    kin = rows.select("eid", F.explode(F.array(F.struct(F.lit("P1").alias("role"), F.col("p1").alias("k")), F.struct(F.lit("P2").alias("role"), F.col("p2").alias("k")))).alias("x")).where("x.k is not null").select("eid", F.col("x.k").cast("long").alias("kin_eid"), "x.role")
    return Lineage(rows.select("eid", "born"), kin, cadence(), 1)


def meter_readings(spark: SparkSession, folder: str) -> DataFrame:
    """Running totals of each user at the end of each day before: (nid, epoch, sensor, a1 events, a2 value, a3 purchases, a4 errors)."""
    events = read_table(spark, folder, "events").select("user_id", "ts", "value", "event_type")
    day = F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date"))
    daily = events.groupBy(F.col("user_id").cast("long").alias("sensor"), (day + 1).cast("long").alias("epoch")).agg(
        F.count("*").alias("n"), F.sum(F.col("value").cast("double")).alias("v"), F.count_if(F.col("event_type") == "purchase").alias("p"), F.count_if(F.col("event_type") == "error").alias("e")
    )
    cells = daily.select("sensor").distinct().withColumn("epoch", F.explode(F.sequence(F.lit(1).cast("long"), F.lit(30).cast("long"))))
    so_far = Window.partitionBy("sensor").orderBy("epoch").rowsBetween(Window.unboundedPreceding, 0)
    total = lambda c: F.coalesce(F.sum(c).over(so_far), F.lit(0)).cast("double")
    full = cells.join(daily, ["sensor", "epoch"], "left")
    return full.select(pack_key(["epoch", "sensor"], [16, 40]).alias("nid"), "epoch", "sensor", total("n").alias("a1"), F.round(total("v"), 6).alias("a2"), total("p").alias("a3"), total("e").alias("a4"))


def meters(spark: SparkSession, folder: str) -> Grid:
    from relmend.plans.graph import links_by_locality

    reading = meter_readings(spark, folder)
    sensors = reading.select("sensor").distinct()
    nearby = sensors.select(F.col("sensor").alias("s1"), F.explode(F.array(F.col("sensor") - 1, F.col("sensor"), F.col("sensor") + 1)).alias("s2")).withColumn("distance", F.abs(F.col("s1") - F.col("s2")).cast("double"))
    nearby = nearby.join(sensors.select(F.col("sensor").alias("s2")), "s2", "left_semi").select("s1", "s2", "distance")
    return Grid(reading, links_by_locality(reading, nearby, 1.0, 1), grid())


def price_strip(spark: SparkSession, folder: str) -> Grid:
    """Parts as sensors on a line; neighbours are up to three keys away."""
    part = read_table(spark, folder, "part").select(F.col("p_partkey").cast("long").alias("nid"), F.col("p_retailprice").cast("double").alias("a1"), F.col("p_size").cast("double").alias("a2"))
    steps = F.explode(F.array(*[F.lit(d) for d in (-3, -2, -1, 1, 2, 3)]))
    links = part.select(F.col("nid").alias("dst_nid"), steps.alias("d")).select((F.col("dst_nid") + F.col("d")).alias("src_nid"), "dst_nid")
    links = links.join(part.select(F.col("nid").alias("src_nid")), "src_nid", "left_semi")
    return Grid(part.withColumns({"epoch": F.lit(0).cast("long"), "sensor": F.col("nid")}), links.select("src_nid", "dst_nid"), grid())


def document_measures(spark: SparkSession, folder: str) -> Grid:
    """Documents as sensors; each one's neighbours are the ones before and after it among those of the same first 40 characters."""
    docs = read_table(spark, folder, "documents").select(F.col("doc_id").cast("long").alias("nid"), F.substring("text", 1, 40).alias("start"), F.col("n_chars").cast("double").alias("a1"), F.size(F.split("text", " ")).cast("double").alias("a2"))
    w = Window.partitionBy("start").orderBy("nid")
    pairs = docs.select("nid", F.lag("nid").over(w).alias("other")).where("other is not null")
    links = pairs.select(F.col("nid").alias("src_nid"), F.col("other").alias("dst_nid")).unionByName(pairs.select(F.col("other").alias("src_nid"), F.col("nid").alias("dst_nid")))
    return Grid(docs.select("nid", "a1", "a2").withColumns({"epoch": F.lit(0).cast("long"), "sensor": F.col("nid")}), links, grid())
