"""Unrolling a template over the data: variables and links."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmend.plans.template import Template


def build_variables(df: DataFrame, key: str, attributes: tuple[str, ...], prior_sd: float | None = None) -> DataFrame:
    """(nid, attr, initial, is_missing), a row per attribute; with ``prior_sd`` a Gaussian around each known value is given too."""
    columns = [F.col(key).cast("long").alias("nid"), *(F.col(a).cast("double").alias(a) for a in attributes)]
    out = df.select(*columns).unpivot(["nid"], list(attributes), "attr", "initial").withColumn("is_missing", F.col("initial").isNull())
    return out if prior_sd is None else out.withColumn("prior_sd", F.when(~F.col("is_missing"), F.lit(float(prior_sd))))


def links_from_roles(kin: DataFrame, roles: tuple[str, ...]) -> DataFrame:
    """Both directions of a relationship table's links: (src_nid, dst_nid, role, direction); 1 leads from the ancestor to the child."""
    chosen = kin.where(F.col("role").isin(*roles))
    down = chosen.select(F.col("kin_eid").alias("src_nid"), F.col("eid").alias("dst_nid"), "role", F.lit(1).alias("direction"))
    up = chosen.select(F.col("eid").alias("src_nid"), F.col("kin_eid").alias("dst_nid"), "role", F.lit(-1).alias("direction"))
    return down.unionByName(up)


def links_by_locality(reading: DataFrame, nearby: DataFrame, max_distance: float, window: int) -> DataFrame:
    """Readings of sensors at most ``max_distance`` apart and ``window`` epochs apart: (src_nid, dst_nid), none with itself.

    Epochs fall into buckets as wide as the window, so a reading meets three buckets by an equality join and a band is
    checked on what meets: no product of readings is formed.
    """
    width = max(1, window)
    bucket = F.floor(F.col("epoch") / width)
    near = nearby.where(F.col("distance") <= max_distance).select("s1", "s2").distinct()
    src = reading.select(F.col("nid").alias("src_nid"), F.col("sensor").alias("s2"), F.col("epoch").alias("src_epoch"), bucket.alias("b"))
    dst = reading.select(F.col("nid").alias("dst_nid"), F.col("sensor").alias("s1"), F.col("epoch").alias("dst_epoch"), F.explode(F.array(bucket - 1, bucket, bucket + 1)).alias("b"))
    pairs = dst.join(near, "s1").join(src, ["s2", "b"])
    return pairs.where((F.abs(F.col("src_epoch") - F.col("dst_epoch")) <= window) & (F.col("src_nid") != F.col("dst_nid"))).select("src_nid", "dst_nid")


def unroll(template: Template, entity: DataFrame, kin: DataFrame | None, key: str = "eid") -> DataFrame:
    """Links between variables, in both directions: (src, dst, edge, sign), a variable being nid * variables + its place.

    ``edge`` is the place of the template's edge; sign 1 leads from its start to its end, -1 back.
    """
    n, parts = len(template.variables), []
    for i, e in enumerate(template.components):
        a, b = template.names[e.src], template.names[e.dst]
        if e.via is None:
            rows = entity.select((F.col(key) * n + a).alias("x"), (F.col(key) * n + b).alias("y"))
        else:
            rows = kin.where(F.col("role").isin(*e.via)).select((F.col("kin_eid") * n + a).alias("x"), (F.col("eid") * n + b).alias("y"))
        both = F.explode(F.array(F.struct(F.col("x").alias("src"), F.col("y").alias("dst"), F.lit(1).alias("sign")), F.struct(F.col("y").alias("src"), F.col("x").alias("dst"), F.lit(-1).alias("sign"))))
        parts.append(rows.select(both.alias("l")).select("l.src", "l.dst", F.lit(i).alias("edge"), "l.sign"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def check_links(entity: DataFrame, kin: DataFrame, key: str = "eid") -> DataFrame:
    """One row: links without an entity at an end, links to oneself, and repeated links."""
    ids = entity.select(F.col(key).alias("id")).distinct()
    ends = kin.withColumn("link", F.monotonically_increasing_id())
    lost = ends.join(ids, ends["kin_eid"] == ids["id"], "left_anti").select("link").union(ends.join(ids, ends["eid"] == ids["id"], "left_anti").select("link")).distinct()
    dangling = lost.agg(F.count("*").alias("dangling"))
    own = kin.agg(F.count_if(F.col("eid") == F.col("kin_eid")).alias("self_links"))
    twice = kin.groupBy("eid", "kin_eid", "role").count().agg(F.coalesce(F.sum(F.col("count") - 1), F.lit(0)).alias("duplicates"))
    return dangling.crossJoin(own).crossJoin(twice)  # three single rows
