"""Operator 10, not-modified revisits of a web archive resolved to earlier full responses.

Records have an id, a URL, a time, a kind, validators and headers.  Each revisit looks, among the
records of its canonical URL, for the latest full response strictly before it: an as-of join.  It is
done in two steps so that no URL needs one task: records are cut into time slices; within (URL,
slice) a window finds the latest response, and what is found before the slice comes from a second
window over one row for each URL and slice.  Then validators are checked (entity tags by weak
comparison; else the modification time; else the payload digest), and for resolved revisits the
headers that a not-modified response may update replace those of the full response, whatever the case
of their names.

Defined results: a revisit without an earlier response, with a null URL or with a null time is
`missing`; one whose validator differs is `changed`; one without any validator that both sides have
is `unchecked`; responses of one time are ordered by id; repeated records give repeated results; an
empty table gives no row; other columns do not matter.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from leakscope.llm.base import buckets_for, table

#: Headers that a not-modified response may update.
PERMITTED = ("cache-control", "content-location", "date", "etag", "expires", "vary")


def canonical_url(url: Column) -> Column:
    """Without scheme, user, `www.`, default port, fragment, tracking parameters and final slash; parameters sorted."""
    u = F.regexp_replace(F.trim(url), "#.*$", "")
    u = F.regexp_replace(u, "^[A-Za-z][A-Za-z0-9+.-]*://", "")
    head = F.regexp_extract(u, "^([^?]*)", 1)
    query = F.regexp_extract(u, r"\?(.*)$", 1)
    host = F.lower(F.regexp_extract(head, "^([^/]*)", 1))
    host = F.regexp_replace(F.regexp_replace(F.regexp_replace(host, "^.*@", ""), "^www[.]", ""), ":(80|443)$", "")
    path = F.regexp_replace(F.regexp_extract(head, "^[^/]*(/.*)$", 1), "/+$", "")
    kept = F.filter(F.array_sort(F.split(query, "&")), lambda p: (p != "") & ~p.rlike("^(utm_[a-z]+|ref|fbclid|gclid)="))
    return F.concat(host, path, F.when(F.size(kept) > 0, F.concat(F.lit("?"), F.array_join(kept, "&"))).otherwise(""))


def bare_tag(tag: Column) -> Column:
    """An entity tag for weak comparison."""
    return F.regexp_replace(tag, "^W/", "")


def header(headers: Column, name: str) -> Column:
    """The value of a header whatever the case of its name; null if there is none."""
    return F.get(F.map_values(F.map_filter(headers, lambda k, v: F.lower(k) == name.lower())), 0)


def slice_width_of(records: DataFrame, bytes_each: int = 16 << 20) -> float:
    """Equal slices of the records' time, in proportion to their size."""
    times = records.agg(F.min("ts").alias("first"), F.max("ts").alias("last")).first()
    if times["first"] is None:
        return 1.0
    return max(1.0, (float(times["last"]) - float(times["first"])) / buckets_for(records, bytes_each, 16))


def resolve(records: DataFrame, slice_width: float | None = None) -> DataFrame:
    """One row for each revisit of `records` (record_id, url, ts, kind, etag, last_modified, digest,
    headers map): its id, time, URL, the full response's id, the outcome and the merged headers.

    The width of the time slices decides nothing but how the work is cut.
    """
    slice_width = slice_width_of(records) if slice_width is None else slice_width
    r = records.select(
        "record_id", canonical_url(F.col("url")).alias("_url"), "ts", "kind", "etag", "last_modified", "digest", "headers",
        F.floor(F.col("ts") / slice_width).cast("long").alias("_slice"),
    )
    full = F.when(
        (F.col("kind") == "response") & F.col("_url").isNotNull() & F.col("ts").isNotNull(),
        F.struct("ts", "record_id", "etag", "last_modified", "digest", F.map_entries("headers").alias("headers")),
    )
    inside = Window.partitionBy("_url", "_slice").orderBy("ts").rangeBetween(Window.unboundedPreceding, -1)
    earlier = Window.partitionBy("_url").orderBy("_slice").rowsBetween(Window.unboundedPreceding, -1)
    lasts = r.groupBy("_url", "_slice").agg(F.max(full).alias("_last"))
    lasts = lasts.select(F.col("_url").alias("_u"), F.col("_slice").alias("_s"), F.max("_last").over(earlier).alias("_before"))
    near = r.withColumn("_near", F.max(full).over(inside)).where(F.col("kind") == "revisit")
    met = near.join(lasts, (F.col("_url") == F.col("_u")) & (F.col("_slice") == F.col("_s")), "left")
    met = met.withColumn("_full", F.when(F.col("ts").isNotNull() & F.col("_url").isNotNull(), F.coalesce("_near", "_before")))
    both = lambda c: F.col(c).isNotNull() & F.col(f"_full.{c}").isNotNull()
    outcome = (
        F.when(F.col("_full").isNull(), "missing")
        .when(both("etag"), F.when(bare_tag(F.col("etag")) == bare_tag(F.col("_full.etag")), "resolved").otherwise("changed"))
        .when(both("last_modified"), F.when(F.col("last_modified") >= F.col("_full.last_modified"), "resolved").otherwise("changed"))
        .when(both("digest"), F.when(F.col("digest") == F.col("_full.digest"), "resolved").otherwise("changed"))
        .otherwise("unchecked")
    )
    new = F.map_filter(F.coalesce("headers", F.create_map().cast("map<string,string>")), lambda k, v: F.lower(k).isin(*PERMITTED) & v.isNotNull())
    old = F.map_from_entries(F.coalesce(F.col("_full.headers"), F.array().cast("array<struct<key:string,value:string>>")))
    replaced = F.transform(F.map_keys(new), F.lower)
    rest = F.map_filter(old, lambda k, v: ~F.array_contains(replaced, F.lower(k)))
    return met.withColumn("outcome", outcome).select(
        "record_id", F.col("_url").alias("canonical_url"), "ts", F.col("_full.record_id").alias("full_id"), F.col("_full.ts").alias("full_ts"), "outcome",
        F.when(F.col("outcome") == "resolved", F.map_concat(rest, new)).alias("merged_headers"),
    )


def capture_records(pages: DataFrame) -> DataFrame:
    """Archive records by rule from (page_id, url, html): a full response for each page, and a later
    not-modified answer under another form of the URL, with one of five kinds of validators."""
    p = F.col("page_id")
    tag = F.concat(F.lit('"'), F.substring(F.md5(F.coalesce("html", F.lit(""))), 1, 16), F.lit('"'))
    base = pages.select(
        "page_id", "url", (p * 10).alias("t"), tag.alias("tag"), F.md5(F.coalesce("url", F.lit(""))).alias("other"),
        F.octet_length(F.coalesce("html", F.lit(""))).cast("string").alias("size"), (p * 10 - p % 7).alias("modified"),
    ).withColumn("again", F.col("t") + 5 + 10 * ((p * 48271) % 50021))
    lit = F.lit
    response = base.select(
        F.concat(lit("r"), p).alias("record_id"), "url", F.col("t").alias("ts"), lit("response").alias("kind"), F.col("tag").alias("etag"),
        F.col("modified").alias("last_modified"), F.md5("tag").alias("digest"),
        F.create_map(lit("date"), F.col("t").cast("string"), lit("etag"), F.col("tag"), lit("content-length"), F.col("size"), lit("server"), lit("origin"),
                     lit("cache-control"), F.concat(lit("max-age="), (p % 5 * 60).cast("string"))).alias("headers"),
    )
    form = p % 5
    etag = F.when(form == 0, F.col("tag")).when(form == 1, F.concat(lit("W/"), F.col("tag"))).when(form == 3, F.concat(lit('"'), F.substring("other", 1, 16), lit('"')))
    revisit = base.select(
        F.concat(lit("v"), p), F.concat(F.regexp_replace("url", "^http:", "https:"), lit("#again")), "again", lit("revisit"), etag,
        F.when(form == 2, F.col("modified")), F.when(form == 4, F.md5("tag")),
        F.create_map(lit("Date"), F.col("again").cast("string"), lit("Expires"), (F.col("again") + 60).cast("string"), lit("content-length"), lit("0"), lit("server"), lit("edge")),
    )
    return response.union(revisit)


def op10_not_modified_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = resolve(capture_records(table(spark, sf_dir, "pages")))
    merged = lambda name: header(F.col("merged_headers"), name).alias(name.replace("-", "_"))
    return got.select(
        F.substring("record_id", 2, 20).cast("long").alias("page_id"), "canonical_url", F.col("ts").alias("revisit_ts"),
        F.substring("full_id", 2, 20).cast("long").alias("full_page_id"), "outcome",
        *map(merged, ("date", "expires", "etag", "server", "content-length", "cache-control")),
    )


def _canonical_sql(url: str) -> str:
    u = f"regexp_replace(regexp_replace(trim({url}), '#.*$', ''), '^[A-Za-z][A-Za-z0-9+.-]*://', '')"
    head, query = f"regexp_extract({u}, '^([^?]*)', 1)", f"regexp_extract({u}, '\\?(.*)$', 1)"
    host = f"regexp_replace(regexp_replace(regexp_replace(lower(regexp_extract({head}, '^([^/]*)', 1)), '^.*@', ''), '^www[.]', ''), ':(80|443)$', '')"
    path = f"regexp_replace(regexp_extract({head}, '^[^/]*(/.*)$', 1), '/+$', '')"
    kept = f"list_filter(list_sort(string_split({query}, '&')), lambda p: p <> '' AND NOT regexp_matches(p, '^(utm_[a-z]+|ref|fbclid|gclid)='))"
    return f"{host} || {path} || CASE WHEN len({kept}) > 0 THEN '?' || array_to_string({kept}, '&') ELSE '' END"


OP10_SQL = f"""
WITH p AS (SELECT page_id, url, page_id * 10 AS t, '"' || substr(md5(coalesce(html, '')), 1, 16) || '"' AS tag,
    md5(coalesce(url, '')) AS other, CAST(octet_length(encode(coalesce(html, ''))) AS VARCHAR) AS size, page_id * 10 - page_id % 7 AS modified,
    page_id * 10 + 5 + 10 * ((page_id * 48271) % 50021) AS again FROM pages),
f AS (SELECT page_id, {_canonical_sql("url")} AS cu, t, tag, modified, size FROM p),
v AS (SELECT page_id, {_canonical_sql("regexp_replace(url, '^http:', 'https:') || '#again'")} AS cu, again,
    CASE page_id % 5 WHEN 0 THEN tag WHEN 1 THEN tag WHEN 3 THEN '"' || substr(other, 1, 16) || '"' END AS tag,
    CASE WHEN page_id % 5 = 2 THEN modified END AS modified, CASE WHEN page_id % 5 = 4 THEN md5(tag) END AS digest FROM p),
m AS (SELECT v.page_id, v.cu, v.again, f.page_id AS fid, f.t, f.tag AS ftag, f.size, f.page_id % 5 * 60 AS age,
    CASE WHEN f.page_id IS NULL THEN 'missing'
      WHEN v.tag IS NOT NULL THEN CASE WHEN v.tag = f.tag THEN 'resolved' ELSE 'changed' END
      WHEN v.digest IS NOT NULL THEN CASE WHEN v.digest = md5(f.tag) THEN 'resolved' ELSE 'changed' END
      WHEN v.modified >= f.modified THEN 'resolved' ELSE 'changed' END AS outcome
  FROM v ASOF LEFT JOIN f ON v.cu = f.cu AND v.again > f.t)
SELECT page_id, cu AS canonical_url, again AS revisit_ts, fid AS full_page_id, outcome,
  CASE WHEN outcome = 'resolved' THEN CAST(again AS VARCHAR) END AS date, CASE WHEN outcome = 'resolved' THEN CAST(again + 60 AS VARCHAR) END AS expires,
  CASE WHEN outcome = 'resolved' THEN ftag END AS etag, CASE WHEN outcome = 'resolved' THEN 'origin' END AS server,
  CASE WHEN outcome = 'resolved' THEN size END AS content_length, CASE WHEN outcome = 'resolved' THEN 'max-age=' || age END AS cache_control FROM m
"""
