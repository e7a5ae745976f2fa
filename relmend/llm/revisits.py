"""WARC revisit resolution: an as-of join of not-modified records to the latest earlier full response of the same URL."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from relmend.llm.asof import latest_before

# Headers that a not-modified answer may renew, and query parameters that only track.
PERMITTED = ("cache-control", "content-location", "date", "etag", "expires", "last-modified", "vary")
TRACKING = "(?:utm_[a-z]+|ref|gclid|fbclid|sessionid)"
CELL = 4096


def canonical_url(url: Column) -> Column:
    """Scheme and host in lower case, http as https, no default port, fragment, tracking parameter or slash at the end."""
    u = F.regexp_replace(F.trim(url), "#.*$", "")
    host = F.regexp_replace(F.lower(F.regexp_extract(u, "^[A-Za-z]+://([^/?]*)", 1)), ":(?:80|443)$", "")
    rest = F.regexp_extract(u, "^[A-Za-z]+://[^/?]*(.*)$", 1)
    rest = F.regexp_replace(rest, f"([?&]){TRACKING}=[^&]*", "$1")
    rest = F.regexp_replace(F.regexp_replace(F.regexp_replace(rest, "&+", "&"), "[?]&", "?"), "[?&]+$", "")
    return F.when(host != "", F.concat(F.lit("https://"), host, F.regexp_replace(rest, "/+$", ""))).otherwise(u)


def resolve_revisits(records: DataFrame, width: int = CELL) -> DataFrame:
    """Not-modified records with what they stand for.

    ``records``: record_id long, url string, at long (capture order), status int, headers map<string,string> (names in
    lower case). Status 304 is a revisit, 200 a full response. Returns a row per revisit: record_id, url_key, refers_to
    (the latest earlier full response, else null), outcome and headers. Outcome: ``resolved`` where the entity tags are
    equal (weakly), or, with a tag missing, where last-modified is; ``changed`` where they differ or neither can be
    compared; ``orphan`` without an earlier response. Headers are those of the response, with the permitted ones renewed,
    where resolved, else the record's own. Null URLs are orphans; responses of equal ``at`` are not earlier; among
    responses at one time the largest record_id stands; repeated rows are resolved each.
    """
    rows = records.select("record_id", F.col("at").cast("long").alias("at"), "status", "headers", canonical_url(F.col("url")).alias("url_key"))
    offer = F.struct(F.col("at"), F.col("record_id").alias("id"), F.col("headers")["etag"].alias("etag"), F.col("headers")["last-modified"].alias("modified"), F.to_json("headers").alias("kept"))
    out = latest_before(rows, "url_key", "at", F.col("status") == 200, offer, width, "full").where("status = 304")
    weak = lambda c: F.regexp_replace(c, "^W/", "")
    tag, day = F.col("headers")["etag"], F.col("headers")["last-modified"]
    same = F.when(tag.isNotNull() & F.col("full.etag").isNotNull(), weak(tag) == weak(F.col("full.etag"))).otherwise(F.coalesce(day == F.col("full.modified"), F.lit(False)))
    outcome = F.when(F.col("full").isNull(), "orphan").when(same, "resolved").otherwise("changed")
    kept = F.coalesce(F.from_json("full.kept", "map<string,string>"), F.create_map().cast("map<string,string>"))
    renewed = F.map_filter("headers", lambda k, _: k.isin(*PERMITTED))
    merged = F.map_concat(F.map_filter(kept, lambda k, _: ~F.coalesce(F.map_contains_key(renewed, k), F.lit(False))), F.coalesce(renewed, F.create_map().cast("map<string,string>")))
    return out.withColumn("outcome", outcome).select("record_id", "url_key", "at", F.col("full.id").alias("refers_to"), "outcome", F.when(F.col("outcome") == "resolved", merged).otherwise(F.col("headers")).alias("headers"))


def captures(pages: DataFrame) -> DataFrame:
    """Crawl records made of the pages: the order is page_id, two of three are full responses, and the validators come from the URL."""
    url = canonical_url(F.col("url"))
    third = F.pmod(F.col("page_id"), F.lit(3))
    tag = F.concat(F.lit('"'), F.substring(F.md5(F.concat_ws("|", url, F.when(F.pmod(F.col("page_id"), F.lit(7)) == 0, "new").otherwise("old"))), 1, 8), F.lit('"'))
    headers = F.create_map(F.lit("etag"), tag, F.lit("date"), F.col("page_id").cast("string"), F.lit("content-type"), F.when(third == 1, "none").otherwise("text/html"))
    return pages.select(F.col("page_id").alias("record_id"), "url", F.col("page_id").alias("at"), F.when(third == 1, 304).otherwise(200).alias("status"), headers.alias("headers"))


def revisit_digest(pages: DataFrame) -> DataFrame:
    out = resolve_revisits(captures(pages))
    return out.select(F.col("record_id").alias("page_id"), "url_key", "refers_to", "outcome", F.col("headers")["etag"].alias("etag"), F.col("headers")["date"].alias("date"), F.col("headers")["content-type"].alias("content_type"))


ORACLE = r"""
WITH u AS (SELECT page_id, regexp_replace(trim(url, ' '), '#.*$', '') AS u FROM pages),
p AS (SELECT page_id, u, regexp_replace(lower(regexp_extract(u, '^[A-Za-z]+://([^/?]*)', 1)), ':(?:80|443)$', '') AS host,
   regexp_replace(regexp_extract(u, '^[A-Za-z]+://[^/?]*(.*)$', 1), '([?&])(?:utm_[a-z]+|ref|gclid|fbclid|sessionid)=[^&]*', '\1', 'g') AS rest FROM u),
k AS (SELECT page_id, CASE WHEN host <> '' THEN 'https://' || host || regexp_replace(regexp_replace(regexp_replace(regexp_replace(rest, '&+', '&', 'g'), '[?]&', '?', 'g'), '[?&]+$', ''), '/+$', '') ELSE u END AS url_key FROM p),
c AS (SELECT *, '"' || substr(md5(concat_ws('|', url_key, CASE WHEN page_id % 7 = 0 THEN 'new' ELSE 'old' END)), 1, 8) || '"' AS etag FROM k),
r AS (SELECT c.*, f.page_id AS refers_to, f.etag AS full_etag FROM c ASOF LEFT JOIN (SELECT * FROM c WHERE page_id % 3 <> 1) f ON c.url_key = f.url_key AND c.page_id > f.page_id WHERE c.page_id % 3 = 1)
SELECT page_id, url_key, refers_to, CASE WHEN refers_to IS NULL THEN 'orphan' WHEN etag = full_etag THEN 'resolved' ELSE 'changed' END AS outcome,
   etag, CAST(page_id AS VARCHAR) AS date, CASE WHEN refers_to IS NOT NULL AND etag = full_etag THEN 'text/html' ELSE 'none' END AS content_type FROM r
"""
