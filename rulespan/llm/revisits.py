"""Not-modified revisits of web captures, resolved by an as-of join.

A revisit (status 304) stands for the latest earlier full response (status 200) of the same
canonical URL; "earlier" is by time, then record_id. Its validators are checked in this order: an
ETag it carries must equal the response's; else a Last-Modified time must; else a payload digest
must; with none of them the response is taken. `state` is full, resolved, mismatch (the response
fails the check) or unmatched (there is none). A resolved revisit has the response's payload and
its headers, overridden by those of its own headers that a 304 may update.

Canonical URL: scheme, user part, fragment, a leading www. and a trailing slash go, as does port 80
of http or no scheme and port 443 of https; the host is in lower case; query parameters are sorted,
tracking ones dropped.

The join is a window over time slices: the last response of each (URL, slice) is found by an
aggregate, carried over empty slices, and opens the next slice, so a URL with very many captures
is spread over its slices. Payloads stay out of the windows. Native functions only.

A null URL matches nothing, and such rows are dealt over the slices by record_id; null times sort
first; equal times go by record_id. Repeated rows give
repeated results. Other columns are ignored. Empty tables give an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SLICES = 64
# Headers that a 304 response may update, and tracking parameters.
PERMITTED = ("cache-control", "content-location", "date", "etag", "expires", "last-modified", "vary")
TRACKING = r"^(utm_[^=]*|ref|fbclid|gclid)(=|$)"


def canonical_url(url: Column) -> Column:
    bare = F.regexp_replace(F.regexp_replace(F.trim(url), "#.*$", ""), "^[A-Za-z][A-Za-z0-9+.-]*://", "")
    named = F.regexp_replace(F.lower(F.regexp_extract(bare, "^([^/?]*)", 1)), "^[^@]*@", "")
    port = F.when(F.lower(F.trim(url)).startswith("https://"), F.regexp_replace(named, ":443$", "")).otherwise(F.regexp_replace(named, ":80$", ""))
    host = F.regexp_replace(port, "^www[.]", "")
    rest = F.regexp_replace(bare, "^[^/?]*", "")
    path = F.regexp_replace(F.regexp_extract(rest, "^([^?]*)", 1), "/+$", "")
    query = F.array_sort(F.filter(F.split(F.regexp_replace(F.regexp_extract(rest, "([?].*)$", 1), "^[?]", ""), "&"), lambda x: (x != "") & ~x.rlike(TRACKING)))
    return F.concat(host, path, F.when(F.size(query) > 0, F.concat(F.lit("?"), F.array_join(query, "&"))).otherwise(""))


def resolve(captures: DataFrame, slices: int = SLICES) -> DataFrame:
    """captures: record_id, url, ts (long), status, etag, last_modified, digest, headers
    (map<string,string>, lower-case names), n_payload."""
    own = ["record_id", "ts", "status", "etag", "last_modified", "digest", "headers", "n_payload"]
    rows = captures.select(canonical_url(F.col("url")).alias("canonical_url"), *own)
    low, high = rows.agg(F.min("ts"), F.max("ts")).first()
    width = max(1, ((high or 0) - (low or 0)) // slices + 1)
    spread = F.pmod(F.xxhash64("record_id"), F.lit(slices * 64).cast("bigint"))  # rows without a URL meet nothing
    slice_of = F.floor((F.coalesce("ts", F.lit(low or 0)) - F.lit(low or 0)) / width).cast("bigint")
    rows = rows.withColumn("slice", F.when(F.col("canonical_url").isNull(), spread).otherwise(slice_of))
    known = F.when((F.col("status") == 200) & F.col("canonical_url").isNotNull(), F.struct("record_id", "etag", "last_modified", "digest", "headers", "n_payload"))
    rows = rows.withColumn("response", known)
    ends = rows.where(F.col("response").isNotNull()).groupBy("canonical_url", "slice").agg(F.max_by("response", F.struct(F.coalesce("ts", F.lit(-(2**62))), "record_id")).alias("carried"))
    opening = F.last("carried", True).over(Window.partitionBy("canonical_url").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1))
    places = rows.select("canonical_url", "slice").distinct().join(ends, ["canonical_url", "slice"], "left").withColumn("opening", opening).select("canonical_url", "slice", "opening")
    before = Window.partitionBy("canonical_url", "slice").orderBy(F.col("ts").asc_nulls_first(), "record_id").rowsBetween(Window.unboundedPreceding, -1)
    met = rows.withColumn("inner", F.last("response", True).over(before)).join(places, ["canonical_url", "slice"], "left")
    source = F.coalesce("inner", "opening")
    met = met.withColumn("source", F.when(F.col("status") == 304, source))
    s = F.col("source")
    checked = F.coalesce(
        F.when(F.col("etag").isNotNull(), F.coalesce(F.col("etag") == s.etag, F.lit(False)))
        .when(F.col("last_modified").isNotNull(), F.coalesce(F.col("last_modified") == s.last_modified, F.lit(False)))
        .when(F.col("digest").isNotNull(), F.coalesce(F.col("digest") == s.digest, F.lit(False))),
        F.lit(True),
    )
    state = F.when(F.col("status") != 304, "full").when(s.isNull(), "unmatched").when(checked, "resolved").otherwise("mismatch")
    met = met.withColumn("state", state)
    fresh = F.map_filter(F.coalesce("headers", F.create_map().cast("map<string,string>")), lambda k, v: k.isin(*PERMITTED))
    kept = F.map_filter(F.coalesce(s.headers, F.create_map().cast("map<string,string>")), lambda k, v: ~F.array_contains(F.map_keys(fresh), k))
    merged = F.when(F.col("state") == "resolved", F.map_concat(kept, fresh)).otherwise(F.col("headers"))
    return met.select(
        "record_id",
        "canonical_url",
        "state",
        F.when(F.col("state").isin("resolved", "mismatch"), s.record_id).otherwise(F.when(F.col("state") == "full", F.col("record_id"))).alias("source_id"),
        F.when(F.col("state") == "resolved", s.n_payload).when(F.col("state") == "full", F.col("n_payload")).alias("n_payload"),
        merged.alias("headers"),
    )


def captures_of(pages: DataFrame) -> DataFrame:
    """A crawl made of `pages`: a full response of each page at time page_id, and a 304 of the same URL
    1,000 later. By page_id modulo 4 the 304 carries an ETag, a Last-Modified time, a payload digest or
    nothing to check; every seventh one is outdated."""
    html = F.coalesce("html", F.lit(""))
    base = pages.select("page_id", "url", F.md5(html).alias("md5"), F.length(html).cast("bigint").alias("n"), F.sha1(html.cast("binary")).alias("sha1"))
    page, kind = F.col("page_id"), F.pmod(F.col("page_id"), F.lit(4))
    text = lambda c: c.cast("string")
    full = base.select((page * 2).alias("record_id"), "url", page.alias("ts"), F.lit(200).alias("status"), F.col("md5").alias("etag"), text(page).alias("last_modified"), F.col("sha1").alias("digest"), F.col("n").alias("n_payload"), F.create_map(F.lit("content-length"), text(F.col("n")), F.lit("content-type"), F.lit("text/html"), F.lit("date"), text(page)).alias("headers"))
    said = lambda k, value: F.when(kind == k, F.when(page % 7 == 0, F.lit("outdated")).otherwise(value))
    validators = (said(0, F.col("md5")).alias("etag"), said(1, text(page)).alias("last_modified"), said(2, F.col("sha1")).alias("digest"))
    revisit = base.select((page * 2 + 1).alias("record_id"), "url", (page + 1000).alias("ts"), F.lit(304).alias("status"), *validators, F.lit(None).cast("bigint").alias("n_payload"), F.create_map(F.lit("cache-control"), F.lit("max-age=60"), F.lit("content-length"), F.lit("0"), F.lit("date"), text(page + 1000)).alias("headers"))
    return full.unionByName(revisit)


def op9_revisit_resolution(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = resolve(captures_of(spark.read.parquet(f"{sf_dir}/pages.parquet")))
    text = F.array_join(F.array_sort(F.transform(F.map_entries("headers"), lambda e: F.concat(e.key, F.lit("="), e.value))), ";")
    return out.withColumn("headers", text)


OP9_SQL = r"""
with p as (select page_id, url, md5(coalesce(html, '')) as md5, sha1(coalesce(html, '')) as sha1, cast(length(coalesce(html, '')) as bigint) as n,
  lower(trim(url)) like 'https://%' as tls, regexp_replace(regexp_replace(trim(url), '#.*$', ''), '^[A-Za-z][A-Za-z0-9+.-]*://', '') as bare from pages),
p2 as (select *, regexp_replace(lower(regexp_extract(bare, '^([^/?]*)', 1)), '^[^@]*@', '') as named from p),
q as (select *, regexp_replace(case when tls then regexp_replace(named, ':443$', '') else regexp_replace(named, ':80$', '') end, '^www[.]', '') as host,
  regexp_replace(bare, '^[^/?]*', '') as rest from p2),
r as (select *, regexp_replace(regexp_extract(rest, '^([^?]*)', 1), '/+$', '') as path,
  list_sort(list_filter(string_split(regexp_replace(regexp_extract(rest, '([?].*)$', 1), '^[?]', ''), '&'), lambda x: x <> '' and not regexp_matches(x, '^(utm_[^=]*|ref|fbclid|gclid)(=|$)'))) as args from q),
u as (select page_id, md5, sha1, n, host || path || case when len(args) > 0 then '?' || array_to_string(args, '&') else '' end as canonical_url,
  case when page_id % 7 = 0 then 'outdated' end as old, page_id % 4 as kind from r),
c as (select page_id * 2 as record_id, canonical_url, page_id as ts, 200 as status, md5 as etag, cast(page_id as varchar) as changed, sha1 as digest, n from u
  union all select page_id * 2 + 1, canonical_url, page_id + 1000, 304, case when kind = 0 then coalesce(old, md5) end,
  case when kind = 1 then coalesce(old, cast(page_id as varchar)) end, case when kind = 2 then coalesce(old, sha1) end, null from u),
w as (select *, last_value(case when status = 200 then {'id': record_id, 'etag': etag, 'changed': changed, 'digest': digest, 'n': n} end ignore nulls)
  over (partition by canonical_url order by ts nulls first, record_id rows between unbounded preceding and 1 preceding) as s from c),
z as (select *, case when status = 200 then 'full' when s is null then 'unmatched'
  when case when etag is not null then etag = s.etag when changed is not null then changed = s.changed when digest is not null then digest = s.digest else true end then 'resolved' else 'mismatch' end as state from w)
select record_id, canonical_url, state,
  case when state = 'full' then record_id when state in ('resolved', 'mismatch') then s.id end as source_id,
  case when state = 'full' then n when state = 'resolved' then s.n end as n_payload,
  case when state = 'full' then 'content-length=' || n || ';content-type=text/html;date=' || ts
    when state = 'resolved' then 'cache-control=max-age=60;content-length=' || s.n || ';content-type=text/html;date=' || ts
    else 'cache-control=max-age=60;content-length=0;date=' || ts end as headers
from z
"""
