"""Web archive records: resolving not-modified revisits, in DataFrame functions only.

A revisit record stands for a page that the server called unmodified. It is joined as of its time to the
latest earlier full response under the same canonical address; validators are compared and the headers
that a not-modified answer may replace are merged into those of the response.

The as-of join never puts one address into one task: records of equal address and time are folded
first, then running values are taken inside time slices of an address and carried over from slice to
slice; the number of slices grows with the records. Only the folded rows take part; bodies stay where they are and are named by record id.

Edge cases: records without address or time resolve to nothing; of several responses at the same time the
one with the largest id counts, and only strictly earlier ones; missing headers are empty; repeated
revisits resolve alike; an empty table gives no rows; extra columns of the input don't reach the result.
"""

from __future__ import annotations

from math import ceil, sqrt

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import keep, read

#: Headers that a not-modified answer must not replace.
FIXED_HEADERS = ("content-encoding", "content-length", "content-range", "content-type", "connection", "keep-alive", "transfer-encoding", "trailer", "upgrade")
PARTS = r"^\s*([A-Za-z][A-Za-z0-9+.-]*)://([^/?#\s]*)([^?#\s]*)(\?[^#\s]*)?"
#: An address's records are cut by time into this many slices at least, and one more for every so many records.
SLICES = 64
SLICE_RECORDS = 1_000_000


def canonical_url(url: Column) -> Column:
    """Host, path and sorted query: no scheme, default port, leading www, fragment or closing slash."""
    host = F.regexp_replace(F.lower(F.regexp_extract(url, PARTS, 2)), r"(^www\.|:80$|:443$)", "")
    path = F.regexp_replace(F.regexp_extract(url, PARTS, 3), r"/+$", "")
    query = F.array_join(F.array_sort(F.split(F.substring(F.regexp_extract(url, PARTS, 4), 2, 1 << 30), "&")), "&")
    whole = F.concat(host, F.when(path == "", "/").otherwise(path), F.when(query == "", "").otherwise(F.concat(F.lit("?"), query)))
    return F.when(F.regexp_extract(url, PARTS, 1) == "", F.trim(F.regexp_replace(url, "#.*$", ""))).otherwise(whole)


def _strong(tag: Column) -> Column:
    return F.regexp_replace(tag, "^W/", "")


def validation(revisit: Column, response: Column) -> Column:
    """By entity tag if both have one (weak comparison), else by modification time, else assumed."""
    a, b = revisit["etag"], response["etag"]
    c, d = revisit["last-modified"], response["last-modified"]
    return (
        F.when(a.isNotNull() & b.isNotNull(), F.when(_strong(a) == _strong(b), "resolved").otherwise("mismatch"))
        .when(c.isNotNull() & d.isNotNull(), F.when(c == d, "resolved").otherwise("mismatch"))
        .otherwise("assumed")
    )


def merged_headers(revisit: Column, response: Column) -> Column:
    fresh = F.map_filter(revisit, lambda k, v: ~k.isin(*FIXED_HEADERS) & v.isNotNull())
    return F.map_concat(F.map_filter(response, lambda k, _: ~F.map_contains_key(fresh, k)), fresh)


def slice_of(time: Column, cuts: list[int]) -> Column:
    """How many of the sorted cuts are not after ``time``: first the group of cuts, then the place inside that group."""
    if not cuts:
        return F.lit(0)
    step = ceil(sqrt(len(cuts)))
    groups = [cuts[k : k + step] for k in range(0, len(cuts), step)]

    def longs(values: list[int]) -> Column:
        return F.array(*[F.lit(int(v)).cast("long") for v in values])

    def passed(values: Column) -> Column:
        return F.size(F.filter(values, lambda c: c <= time))

    group = passed(longs([g[0] for g in groups]))
    inside = F.get(F.array(*[longs(g) for g in groups]), group - 1)
    return F.when(group == 0, F.lit(0)).otherwise((group - 1) * step + passed(inside))


def resolve_revisits(records: DataFrame, slices: int | None = None) -> DataFrame:
    """Records (record_id, kind, uri, time bigint, status, headers map with lower-case names) -> one row per revisit.

    Result: record_id, url, time, refers_to, refers_to_time, outcome (resolved, mismatch, assumed or no_earlier)
    and headers (merged where the outcome is resolved or assumed, else the revisit's own).
    """
    no_headers = F.create_map().cast("map<string,string>")
    light = records.select("record_id", "kind", canonical_url(F.col("uri")).alias("url"), "time", "status", F.coalesce("headers", no_headers).alias("headers"))
    full = (F.col("kind") == "response") & F.col("status").between(200, 299)
    revisit = F.col("kind") == "revisit"
    light = keep(light.filter(full | revisit), "revisit-records")
    found = F.max(F.when(full, F.struct("record_id", "time", F.array_sort(F.map_entries("headers")).alias("headers"))))
    folded = light.filter(F.col("url").isNotNull() & F.col("time").isNotNull()).groupBy("url", "time").agg(found.alias("own"))
    slices = slices or max(SLICES, ceil(light.count() / SLICE_RECORDS))
    cuts = light.agg(F.percentile_approx("time", [k / slices for k in range(1, slices)], max(10_000, 4 * slices))).first()[0] or []
    folded = folded.withColumn("slice", slice_of(F.col("time"), sorted(set(cuts))))

    cell = Window.partitionBy("url", "slice").orderBy("time").rowsBetween(Window.unboundedPreceding, -1)
    inside = folded.withColumn("near", F.last("own", ignorenulls=True).over(cell))
    ends = folded.groupBy("url", "slice").agg(F.max_by("own", F.when(F.col("own").isNotNull(), F.col("time"))).alias("end"))
    before = Window.partitionBy("url").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    carried = ends.select("url", "slice", F.last("end", ignorenulls=True).over(before).alias("far"))
    as_of = inside.join(carried, ["url", "slice"]).select("url", "time", F.coalesce("near", "far").alias("response"))

    asked = light.filter(revisit).join(as_of, ["url", "time"], "left")
    response_headers = F.map_from_entries(F.col("response")["headers"])
    outcome = F.when(F.col("response").isNull(), "no_earlier").otherwise(validation(F.col("headers"), response_headers))
    return asked.withColumn("outcome", outcome).select(
        "record_id",
        "url",
        "time",
        F.col("response")["record_id"].alias("refers_to"),
        F.col("response")["time"].alias("refers_to_time"),
        "outcome",
        F.when(F.col("outcome").isin("resolved", "assumed"), merged_headers(F.col("headers"), response_headers)).otherwise(F.col("headers")).alias("headers"),
    )


def capture_log(pages: DataFrame) -> DataFrame:
    """A crawl's records from the page table: two captures of each page, and a visit that the server called unmodified.

    The second capture brings changed content for even pages, failed for some, and is as old as the first for others.
    Visits come under other spellings of the address, before, between or after the captures; some carry a weak, a
    changed or no entity tag. Everything follows from ``page_id``, so that SQL can repeat it.
    """
    n = F.col("page_id")
    html = F.coalesce("html", F.lit(""))

    def digest_tag(text: Column) -> Column:
        return F.concat(F.lit('"'), F.substring(F.md5(text.cast("binary")), 1, 16), F.lit('"'))

    def headers(**fields: Column) -> Column:
        entries = [F.struct(F.lit(k.replace("_", "-")).alias("key"), v.cast("string").alias("value")) for k, v in fields.items()]
        return F.map_from_entries(F.filter(F.array(*entries), lambda e: e["value"].isNotNull()))

    def record(number: int, kind: str, uri: Column, time: Column, status: Column, fields: Column) -> DataFrame:
        record_id = (n * 3 + number).alias("record_id")
        return pages.select(record_id, F.lit(kind).alias("kind"), uri.alias("uri"), time.alias("time"), status.alias("status"), fields.alias("headers"))

    def capture(number: int, time: Column, tag: Column, size: Column, failed: Column) -> DataFrame:
        fields = headers(etag=tag, last_modified=time - 500, content_type=F.lit("text/html"), content_length=size, expires=time)
        return record(number, "response", F.col("url"), time, failed, fields)

    at = n * 1000
    tag, size = digest_tag(html), F.octet_length(html)
    changed = digest_tag(F.concat(html, F.lit("+")))
    again = F.when(n % 31 == 0, at).otherwise(at + 9000 + (n % 5) * 1000)
    first = capture(0, at, F.when(n % 11 != 0, tag), size, F.when(n % 17 == 0, 404).otherwise(200))
    second = capture(1, again, F.when(n % 2 == 0, changed).otherwise(tag), F.when(n % 2 == 0, size + 1).otherwise(size), F.when(n % 23 == 0, 500).otherwise(200))

    later = F.when(n % 13 == 0, at - 7).otherwise(at + 500 + (n % 29) * 1000)
    held = F.when(n % 4 == 0, changed).otherwise(tag)
    sent = F.when(n % 7 == 0, F.lit('"changed"')).when(n % 5 == 0, F.concat(F.lit("W/"), held)).otherwise(held)
    fields = headers(etag=sent, last_modified=F.when(n % 19 != 0, at - 500), content_length=F.lit("0"), expires=at + 90, date=later)
    spelled = F.concat(F.regexp_replace("url", "^http", "HTTP"), F.when(n % 3 == 0, "#again").otherwise(""))
    visit = record(2, "revisit", spelled, later, F.lit(304), fields)
    return first.unionByName(second).unionByName(visit)


def op3_revisits(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = resolve_revisits(capture_log(read(spark, sf_dir, "pages")))
    listed = F.array_join(F.transform(F.array_sort(F.map_entries("headers")), lambda e: F.concat(e["key"], F.lit("="), e["value"])), "|")
    return found.select("record_id", "url", "time", "refers_to", "refers_to_time", "outcome", listed.alias("headers"))


_URL = r"""CASE WHEN regexp_extract(u, '{p}', 1) = '' THEN trim(regexp_replace(u, '#.*$', ''))
  ELSE regexp_replace(lower(regexp_extract(u, '{p}', 2)), '(^www\.|:80$|:443$)', '', 'g')
    || CASE WHEN regexp_replace(regexp_extract(u, '{p}', 3), '/+$', '') = '' THEN '/' ELSE regexp_replace(regexp_extract(u, '{p}', 3), '/+$', '') END
    || CASE WHEN length(regexp_extract(u, '{p}', 4)) <= 1 THEN '' ELSE '?' || array_to_string(list_sort(string_split(substr(regexp_extract(u, '{p}', 4), 2), '&')), '&') END
  END""".replace("{p}", PARTS)

OP3_SQL = rf"""
WITH p AS (
  SELECT page_id AS n, url AS u, strlen(coalesce(html, '')) AS size, page_id * 1000 AS at_,
         '"' || substr(md5(coalesce(html, '')), 1, 16) || '"' AS tag, '"' || substr(md5(coalesce(html, '') || '+'), 1, 16) || '"' AS changed FROM pages
), p2 AS (
  SELECT *, CASE WHEN n % 31 = 0 THEN at_ ELSE at_ + 9000 + (n % 5) * 1000 END AS again FROM p
), r AS (
  SELECT n * 3 AS rid, {_URL} AS url, at_ AS t, CASE WHEN n % 11 <> 0 THEN tag END AS etag, at_ - 500 AS lm, size FROM p2 WHERE n % 17 <> 0
  UNION ALL
  SELECT n * 3 + 1, {_URL}, again, CASE WHEN n % 2 = 0 THEN changed ELSE tag END, again - 500, CASE WHEN n % 2 = 0 THEN size + 1 ELSE size END FROM p2 WHERE n % 23 <> 0
), q AS (
  SELECT n * 3 + 2 AS record_id, {_URL} AS url, CASE WHEN n % 13 = 0 THEN at_ - 7 ELSE at_ + 500 + (n % 29) * 1000 END AS t,
         CASE WHEN n % 7 = 0 THEN '"changed"' WHEN n % 4 = 0 THEN changed ELSE tag END AS etag, CASE WHEN n % 7 <> 0 AND n % 5 = 0 THEN 'W/' ELSE '' END AS weak,
         CASE WHEN n % 19 <> 0 THEN at_ - 500 END AS lm, at_ + 90 AS ex
  FROM p2
), j AS (
  SELECT q.*, r.rid, r.t AS rt, r.etag AS r_etag, r.lm AS r_lm, r.size,
         row_number() OVER (PARTITION BY q.record_id ORDER BY r.t DESC NULLS LAST, r.rid DESC) AS k
  FROM q LEFT JOIN r ON q.url = r.url AND r.t < q.t
), o AS (
  SELECT *, CASE WHEN rid IS NULL THEN 'no_earlier' WHEN r_etag IS NOT NULL THEN CASE WHEN etag = r_etag THEN 'resolved' ELSE 'mismatch' END
                 WHEN lm IS NOT NULL THEN CASE WHEN lm = r_lm THEN 'resolved' ELSE 'mismatch' END ELSE 'assumed' END AS outcome
  FROM j WHERE k = 1
)
SELECT record_id, url, t AS time, rid AS refers_to, rt AS refers_to_time, outcome,
       CASE WHEN outcome IN ('resolved', 'assumed')
            THEN 'content-length=' || size || '|content-type=text/html|date=' || t || '|etag=' || weak || etag || '|expires=' || ex || '|last-modified=' || coalesce(lm, r_lm)
            ELSE 'content-length=0|date=' || t || '|etag=' || weak || etag || '|expires=' || ex || CASE WHEN lm IS NULL THEN '' ELSE '|last-modified=' || lm END END AS headers
FROM o
"""
