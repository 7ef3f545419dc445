"""WARC revisit resolution: a not-modified record is joined, as of its time, to the latest earlier full response of its URL.

The as-of join is one sort by (canonical URL, time, record id) in ranges. A URL with very many records spans several ranges,
so no task holds it whole; what it carries from one range to the next is one record, found from a table with one row for each
URL that a range's border cuts.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import cut

#: Headers of a not-modified response that replace those of the stored one (RFC 9110, 15.4.5), as fixed values.
PERMITTED = ("cache-control", "content-location", "date", "etag", "expires", "last-modified", "vary")
#: Query parameters that do not change a resource.
TRACKING = r"(?i)^(utm_[a-z]+|ref|fbclid|gclid)(=|$)"


def canonical_url(url: Column) -> Column:
    """URL without scheme, default port, fragment, tracking parameters and closing slash; host in small letters, parameters sorted. Null stays null."""
    bare = F.regexp_replace(F.regexp_replace(F.trim(url), r"#.*$", ""), r"^[A-Za-z][A-Za-z0-9+.-]*://", "")
    host = F.regexp_replace(F.lower(F.regexp_extract(bare, r"^[^/?]*", 0)), r":(80|443)$", "")
    rest = F.regexp_replace(bare, r"^[^/?]*", "")
    path = F.regexp_replace(F.regexp_extract(rest, r"^[^?]*", 0), r"/+$", "")
    query = F.regexp_extract(rest, r"\?(.*)$", 1)
    kept = F.array_join(F.array_sort(F.filter(F.split(query, "&"), lambda p: (p != "") & ~p.rlike(TRACKING))), "&")
    return F.concat(host, path, F.when(kept != "", F.concat(F.lit("?"), kept)).otherwise(F.lit("")))


def _opaque(etag: Column) -> Column:
    """An entity tag for weak comparison."""
    return F.regexp_replace(etag, r"^W/", "")


def resolve(records: DataFrame, parts: int | None = None) -> DataFrame:
    """One row per not-modified record (status 304): record_id, canonical, outcome, source_id, digest, n_bytes, headers.

    records: record_id long, url string, ts long, status int, headers map<string,string> with names in small letters, digest
    string, n_bytes long; other columns are ignored. Full responses have status 200. A record at the same time as a full
    response comes after it if its id is higher. outcome is `no_earlier` (no URL, or no full response before it),
    `mismatch` (the latest one has another entity tag, or another modification time where no tags are given),
    `unverifiable` (nothing to compare) or `resolved`; only then digest, n_bytes and merged headers are given: the stored
    ones, replaced by those that a not-modified response may change.
    """
    spark = records.sparkSession
    n = parts or max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    full = F.when(F.col("status") == 200, F.struct("record_id", "ts", "headers", "digest", "n_bytes"))
    rows = records.select("record_id", canonical_url(F.col("url")).alias("canonical"), "ts", "status", "headers", full.alias("full"))
    rows = rows.where("status in (200, 304)")
    ranged = rows.repartitionByRange(n, "canonical", "ts", "record_id").withColumn("part", F.spark_partition_id())
    laid = cut(ranged, "revisit-ranges")

    before = Window.partitionBy("part", "canonical").orderBy("ts", "record_id").rowsBetween(Window.unboundedPreceding, -1)
    here = laid.withColumn("earlier", F.last("full", ignorenulls=True).over(before))
    # URLs in more than one range: at most one for each border between ranges
    ends = laid.where("canonical is not null").groupBy("canonical", "part").agg(F.max_by("full", F.when(F.col("full").isNotNull(), F.struct("ts", "record_id"))).alias("last"))
    cut_urls = laid.where("canonical is not null").groupBy("canonical").agg(F.countDistinct("part").alias("k")).where("k > 1").select("canonical")
    across = Window.partitionBy("canonical").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)
    carried = cut(ends.join(cut_urls, "canonical").select("canonical", "part", F.last("last", ignorenulls=True).over(across).alias("carried")), "revisit-carried")
    out = here.where("status = 304").join(carried, ["canonical", "part"], "left")

    source = F.when(F.col("canonical").isNotNull(), F.coalesce("earlier", "carried"))
    old, new = F.col("source.headers"), F.col("headers")
    tag, stamp = new["etag"], new["last-modified"]
    outcome = (
        F.when(F.col("source").isNull(), "no_earlier")
        .when(tag.isNotNull() & old["etag"].isNotNull(), F.when(_opaque(tag) == _opaque(old["etag"]), "resolved").otherwise("mismatch"))
        .when(stamp.isNotNull() & old["last-modified"].isNotNull(), F.when(stamp == old["last-modified"], "resolved").otherwise("mismatch"))
        .otherwise("unverifiable")
    )
    may = F.map_filter(F.coalesce(new, F.create_map().cast("map<string,string>")), lambda k, v: k.isin(*PERMITTED) & v.isNotNull())
    stays = F.map_filter(F.coalesce(old, F.create_map().cast("map<string,string>")), lambda k, v: ~F.map_contains_key(F.col("may"), k))
    done = F.col("outcome") == "resolved"
    return (
        out.withColumn("source", source)
        .withColumn("outcome", outcome)
        .withColumn("may", may)
        .select(
            "record_id", "canonical", "outcome",
            F.col("source.record_id").alias("source_id"),
            F.when(done, F.col("source.digest")).alias("digest"),
            F.when(done, F.col("source.n_bytes")).alias("n_bytes"),
            F.when(done, F.map_concat(stays, F.col("may"))).alias("headers"),
        )
    )


def captures(pages: DataFrame) -> DataFrame:
    """A crawl's records from pages: full responses of each page's URL and visits of it, in other spellings, that were not modified.

    Times follow page_id. In turn: a response with an entity tag and a modification time; visits that repeat the tag weakly
    (every seventh another one), the time alone (every fifth another one), and neither; for every second page a newer response
    with a time but no tag; a visit with the first tag, and for every third page the newer time. A page without content has no
    response.
    """
    some = pages.select("page_id", F.regexp_replace("url", "#.*$", "").alias("url"), F.md5(F.col("html").cast("binary")).alias("md5"), F.octet_length("html").cast("long").alias("size"))
    page, none = F.col("page_id"), F.lit(None)
    tag, stamp = F.concat(F.lit('"'), F.coalesce("md5", F.lit("")), F.lit('"')), lambda mark: F.concat(F.lit(mark), page.cast("string"))

    def record(k: int, status: int, etag: Column = none, modified: Column = none, digest: Column = none, size: Column = none) -> Column:
        ts = page * 100 + 10 * k
        named = {
            "etag": etag, "last-modified": modified, "date": ts.cast("string"), "cache-control": F.lit("max-age=60" if status == 304 else None),
            "content-type": F.lit("text/html" if status == 200 else None), "content-length": F.lit("0") if status == 304 else size.cast("string"),
        }
        every = F.create_map(*[x for name, v in named.items() for x in (F.lit(name), v.cast("string"))])
        return F.struct(
            (page * 8 + k).alias("record_id"), F.concat("url", F.lit("#again" if k else "")).alias("url"), ts.alias("ts"), F.lit(status).alias("status"),
            F.map_filter(every, lambda _, v: v.isNotNull()).alias("headers"), digest.cast("string").alias("digest"), size.cast("long").alias("n_bytes"),
        )

    records = [
        record(0, 200, tag, stamp("m"), F.col("md5"), F.col("size")),
        record(1, 304, F.concat(F.lit("W/"), F.when(page % 7 == 0, F.lit('"other"')).otherwise(tag))),
        record(2, 304, modified=F.when(page % 5 == 0, F.lit("other")).otherwise(stamp("m"))),
        record(3, 304),
        record(4, 200, modified=stamp("n"), digest=F.md5(F.concat("md5", F.lit("again"))), size=F.col("size") + 1),
        record(5, 304, F.concat(F.lit("W/"), tag), F.when(page % 3 == 0, stamp("n"))),
    ]
    there = F.col("size") > 0
    kept = F.filter(F.array(*records), lambda r: (r["status"] == 304) | (F.coalesce(there, F.lit(False)) & ((r["record_id"] % 8 == 0) | (page % 2 == 0))))
    return some.select(F.explode(kept).alias("r")).select("r.*")


def headers_text(headers: Column) -> Column:
    """Headers as `name: value` lines in the order of their names."""
    return F.array_join(F.transform(F.array_sort(F.map_entries(headers)), lambda e: F.concat(e["key"], F.lit(": "), e["value"])), "\n")


SQL = r"""
WITH c AS (
  SELECT page_id, md5(html) AS digest, strlen(html) AS n_bytes, regexp_replace(trim(url, ' '), '#.*$', '') AS u FROM pages),
p AS (SELECT *, regexp_replace(u, '^[A-Za-z][A-Za-z0-9+.-]*://', '') AS bare FROM c),
q AS (SELECT *, regexp_replace(lower(regexp_extract(bare, '^[^/?]*')), ':(80|443)$', '') AS host, regexp_replace(bare, '^[^/?]*', '') AS rest FROM p),
k AS (SELECT *, list_sort(list_filter(string_split(regexp_extract(rest, '\?(.*)$', 1), '&'), lambda x: x <> '' AND NOT regexp_matches(x, '(?i)^(utm_[a-z]+|ref|fbclid|gclid)(=|$)'))) AS kept FROM q),
url AS (SELECT page_id, digest, n_bytes, host || regexp_replace(regexp_extract(rest, '^[^?]*'), '/+$', '')
        || CASE WHEN len(kept) > 0 THEN '?' || array_to_string(kept, '&') ELSE '' END AS canonical FROM k),
f AS (SELECT page_id * 8 AS source_id, canonical, page_id * 100 AS ts, digest, n_bytes, '"' || digest || '"' AS tag, 'm' || page_id AS stamp FROM url WHERE n_bytes > 0
      UNION ALL SELECT page_id * 8 + 4, canonical, page_id * 100 + 40, md5(digest || 'again'), n_bytes + 1, NULL, 'n' || page_id FROM url WHERE n_bytes > 0 AND page_id % 2 = 0),
r AS (SELECT page_id * 8 + k AS record_id, canonical, page_id * 100 + 10 * k AS ts,
        CASE WHEN k = 1 AND page_id % 7 = 0 THEN '"other"' WHEN k IN (1, 5) THEN '"' || coalesce(digest, '') || '"' END AS tag,
        CASE WHEN k = 2 AND page_id % 5 = 0 THEN 'other' WHEN k = 2 THEN 'm' || page_id WHEN k = 5 AND page_id % 3 = 0 THEN 'n' || page_id END AS stamp
      FROM url, (VALUES (1), (2), (3), (5)) v(k)),
j AS (SELECT r.*, f.source_id, f.digest, f.n_bytes, f.tag AS old_tag, f.stamp AS old_stamp FROM r ASOF LEFT JOIN f ON r.canonical = f.canonical AND r.ts >= f.ts),
o AS (SELECT *, CASE WHEN source_id IS NULL THEN 'no_earlier' WHEN tag IS NOT NULL AND old_tag IS NOT NULL THEN CASE WHEN tag = old_tag THEN 'resolved' ELSE 'mismatch' END
        WHEN stamp IS NOT NULL AND old_stamp IS NOT NULL THEN CASE WHEN stamp = old_stamp THEN 'resolved' ELSE 'mismatch' END ELSE 'unverifiable' END AS outcome FROM j)
SELECT record_id, canonical, outcome, coalesce(source_id, -1) AS source_id,
       CASE WHEN outcome = 'resolved' THEN digest ELSE '' END AS digest, CASE WHEN outcome = 'resolved' THEN n_bytes ELSE -1 END AS n_bytes,
       CASE WHEN outcome = 'resolved' THEN 'cache-control: max-age=60' || chr(10) || 'content-length: ' || n_bytes || chr(10) || 'content-type: text/html' || chr(10) || 'date: ' || ts
            || coalesce(chr(10) || 'etag: ' || coalesce('W/' || tag, old_tag), '') || coalesce(chr(10) || 'last-modified: ' || coalesce(stamp, old_stamp), '') ELSE '' END AS headers
FROM o
"""
