"""Not-modified revisits of web captures, resolved to the response they confirm.

A record has record_id, url, kind ('response' or 'revisit'), ts (any orderable
type), headers (array of structs name, value; names in lower case) and digest
(of the payload).  A revisit belongs to the latest earlier response of its
canonical URL, in the order of ts, record_id and kind.  Its validators are
checked: the entity tag by weak comparison if it has one, else the date of last
modification, else the payload digest.  The resolved headers are the
response's, updated by those the revisit may change: not those that describe
the stored body or a single connection.

The as-of join cuts time into ``BUCKETS`` ranges at quantiles.  Inside a bucket
of a URL a window finds the latest response; each bucket's last response is
carried forward over the URL's buckets.  So a URL with a third of all records
is spread over many tasks, and the carrying sees one row for each bucket.

Records without URL or time confirm nothing and resolve to nothing.  Null
headers are none.  Repeated revisits are resolved one by one.  An empty table
gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from partialsky.llm.support import table

BUCKETS, LAG = 64, 1000
#: Headers that a not-modified answer does not change.
KEPT = ("connection", "content-encoding", "content-length", "content-range", "content-type", "keep-alive", "proxy-authenticate", "proxy-authorization", "te", "trailer", "transfer-encoding", "upgrade")
_TRACKING = "^(utm_[a-z]+|fbclid|gclid|sessionid|phpsessid)(=|$)"


def canonical_url(url: Column) -> Column:
    """Host in lower case without scheme, www, default port; path without closing slash; query sorted, without tracking; no fragment."""
    bare = F.regexp_replace(F.regexp_replace(F.trim(url), "#.*$", ""), "^[A-Za-z][A-Za-z0-9+.-]*://", "")
    host = F.regexp_replace(F.regexp_replace(F.lower(F.regexp_extract(bare, "^[^/?]*", 0)), ":(80|443)$", ""), "^www[0-9]*[.]", "")
    path = F.regexp_replace(F.regexp_extract(bare, "^[^/?]*([^?]*)", 1), "/+$", "")
    query = F.filter(F.split(F.regexp_extract(bare, "[?](.*)$", 1), "&"), lambda x: (x != "") & ~F.lower(x).rlike(_TRACKING))
    return F.concat(host, path, F.when(F.size(query) > 0, F.concat(F.lit("?"), F.array_join(F.array_sort(query), "&"))).otherwise(F.lit("")))


def header(headers: Column, name: str) -> Column:
    """The first value of a header, null if there is none."""
    return F.get(F.filter(headers, lambda h: h["name"] == name), F.lit(0))["value"]


def merged(response: Column, revisit: Column) -> Column:
    """The stored headers after a not-modified answer, ordered by name and value."""
    new = F.filter(revisit, lambda h: ~h["name"].isin(*KEPT))
    names = F.transform(new, lambda h: h["name"])
    return F.array_sort(F.concat(F.filter(response, lambda h: ~F.array_contains(names, h["name"])), new))


def resolve(records: DataFrame) -> DataFrame:
    """A row for each revisit: record_id, canonical_url, ts, target_id, target_ts, status and headers.

    status is resolved, validator_mismatch, unverified (nothing to check by) or no_response; headers are merged where resolved or unverified, else the revisit's own.
    """
    none = F.array().cast("array<struct<name:string,value:string>>")
    url = canonical_url(F.col("url"))
    r = records.select("record_id", "kind", "ts", F.coalesce("headers", none).alias("headers"), "digest", url.alias("canonical_url"))
    usable = F.col("canonical_url").isNotNull() & F.col("ts").isNotNull()
    r = r.withColumn("_key", F.when(usable, F.col("canonical_url")).otherwise(F.concat(F.lit("#"), F.xxhash64("record_id", "headers").cast("string"))))
    r = r.withColumn("_response", F.when(usable & (F.col("kind") == "response"), F.struct(F.col("record_id").alias("id"), "ts", "headers", "digest")))
    at = F.unix_micros("ts") if dict(records.dtypes)["ts"].startswith("timestamp") else F.col("ts")
    bounds = r.agg(F.sort_array(F.array_distinct(F.coalesce(F.percentile_approx(at, [k / BUCKETS for k in range(1, BUCKETS)], 1000), F.array()))).alias("b")).first()[0]
    cut = F.array(*(F.lit(b) for b in bounds)) if bounds else F.array().cast("array<bigint>")
    r = r.withColumn("_bucket", F.coalesce(F.size(F.filter(cut, lambda b: b < at)), F.lit(0)))
    inside = Window.partitionBy("_key", "_bucket").orderBy("ts", "record_id", "kind").rowsBetween(Window.unboundedPreceding, -1)
    near = r.withColumn("_near", F.last("_response", ignorenulls=True).over(inside))
    last = r.groupBy("_key", "_bucket").agg(F.max_by("_response", F.when(F.col("_response").isNotNull(), F.struct("ts", "record_id"))).alias("_last"))
    over = Window.partitionBy("_key").orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    carried = last.select("_key", "_bucket", F.last("_last", ignorenulls=True).over(over).alias("_carried"))
    found = near.where("kind = 'revisit'").join(carried, ["_key", "_bucket"], "left").withColumn("_target", F.when(usable, F.coalesce("_near", "_carried")))
    weak = lambda e: F.regexp_replace(e, "^W/", "")
    stored = F.col("_target.headers")
    tag, date, digest = header(F.col("headers"), "etag"), header(F.col("headers"), "last-modified"), F.col("digest")
    same = F.when(tag.isNotNull(), weak(tag).eqNullSafe(weak(header(stored, "etag")))).when(date.isNotNull(), date.eqNullSafe(header(stored, "last-modified"))).when(digest.isNotNull(), digest.eqNullSafe(F.col("_target.digest")))
    status = F.when(F.col("_target").isNull(), "no_response").when(same.isNull(), "unverified").when(same, "resolved").otherwise("validator_mismatch")
    out = found.withColumn("status", status)
    headers = F.when(F.col("status").isin("resolved", "unverified"), merged(stored, F.col("headers"))).otherwise(F.array_sort("headers"))
    return out.select("record_id", "canonical_url", "ts", F.col("_target.id").alias("target_id"), F.col("_target.ts").alias("target_ts"), "status", headers.alias("headers"))


def captures(pages: DataFrame) -> DataFrame:
    """A crawl made of pages (page_id, url, html): a response for each at its id, and a revisit LAG later that found it not modified."""
    digest = F.md5(F.coalesce("html", F.lit("")).cast("binary"))
    pair = lambda name, value: F.struct(F.lit(name).alias("name"), value.cast("string").alias("value"))
    tag = F.concat(F.lit('"'), digest, F.lit('"'))
    full = F.array(pair("content-length", F.octet_length(F.coalesce("html", F.lit("")))), pair("content-type", F.lit("text/html")), pair("date", F.col("page_id")), pair("etag", tag))
    bare = F.array(pair("cache-control", F.lit("max-age=60")), pair("content-length", F.lit(0)), pair("date", F.col("page_id") + LAG), pair("etag", F.concat(F.lit("W/"), tag)))
    response = F.struct((2 * F.col("page_id")).alias("record_id"), F.col("url"), F.lit("response").alias("kind"), F.col("page_id").alias("ts"), full.alias("headers"), digest.alias("digest"))
    revisit = F.struct((2 * F.col("page_id") + 1).alias("record_id"), F.concat(F.col("url"), F.lit("#again")).alias("url"), F.lit("revisit").alias("kind"), (F.col("page_id") + LAG).alias("ts"), bare.alias("headers"), F.lit(None).cast("string").alias("digest"))
    return pages.select(F.explode(F.array(response, revisit)).alias("r")).select("r.*")


def op3_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = resolve(captures(table(spark, sf_dir, "pages").select("page_id", "url", "html")))
    lines = F.array_join(F.transform("headers", lambda h: F.concat(h["name"], F.lit(": "), h["value"])), "\n")
    return got.withColumn("headers", lines)


def _url_sql(url: str) -> str:
    bare = f"regexp_replace(regexp_replace(trim({url}), '#.*$', ''), '^[A-Za-z][A-Za-z0-9+.-]*://', '')"
    host = f"regexp_replace(regexp_replace(lower(regexp_extract({bare}, '^[^/?]*')), ':(80|443)$', ''), '^www[0-9]*[.]', '')"
    path = f"regexp_replace(regexp_extract({bare}, '^[^/?]*([^?]*)', 1), '/+$', '')"
    query = f"array_to_string(list_sort(list_filter(string_split(regexp_extract({bare}, '[?](.*)$', 1), '&'), lambda x: x <> '' AND NOT regexp_matches(lower(x), '{_TRACKING}'))), '&')"
    return f"{host} || {path} || CASE WHEN {query} = '' THEN '' ELSE '?' || {query} END"


SQL = f"""
WITH p AS (
  SELECT page_id, {_url_sql("url")} AS canonical_url, md5(coalesce(html, '')) AS digest, strlen(coalesce(html, '')) AS size FROM pages
), j AS (
  SELECT v.page_id, v.canonical_url, v.digest AS own, r.page_id AS target, r.digest AS stored, r.size
  FROM (SELECT *, (page_id + {LAG})::HUGEINT * 10000000000 + 2 * page_id + 1 AS o FROM p) v
  ASOF LEFT JOIN (SELECT *, page_id::HUGEINT * 10000000000 + 2 * page_id AS o FROM p) r ON v.canonical_url = r.canonical_url AND v.o >= r.o
)
SELECT 2 * page_id + 1 AS record_id, canonical_url, page_id + {LAG} AS ts, 2 * target AS target_id, target AS target_ts,
  CASE WHEN target IS NULL THEN 'no_response' WHEN own = stored THEN 'resolved' ELSE 'validator_mismatch' END AS status,
  'cache-control: max-age=60' || chr(10) || CASE WHEN own = stored THEN 'content-length: ' || size || chr(10) || 'content-type: text/html' ELSE 'content-length: 0' END
    || chr(10) || 'date: ' || (page_id + {LAG}) || chr(10) || 'etag: W/"' || own || '"' AS headers
FROM j
"""
