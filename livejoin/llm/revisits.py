"""Resolution of not-modified revisits in web archives.

A revisit record says that a page was asked for again and had not changed. It is resolved by the latest earlier full response of the same canonical url, provided its validators agree: the entity tag if the revisit has one, else the modification date. Of the revisit's headers those go into the result that a 304 answer may update; all others are the response's.

The join is one pass over the records of a url in time order. A url with very many records isn't given to one task: its time line is cut at quantiles, each piece is searched alone, and the last response of each piece is handed on to the pieces after it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from livejoin.llm.common import table
from livejoin.llm.urls import LOWER, UPPER

#: Headers that a 304 answer may update.
PERMITTED = ("cache-control", "content-location", "date", "etag", "expires", "vary")
PIECES = 256


def canonical(url: Column) -> Column:
    """Host in lower case without its default port and a leading www., then path and query without a trailing slash and fragment; scheme dropped. Null stays null, text without :// is kept but for its fragment."""
    bare = F.regexp_replace(F.regexp_replace(url, r"(?s)#.*$", ""), r"(?s)^[^:/?#]*://", "")
    host = F.regexp_replace(F.regexp_replace(F.translate(F.regexp_extract(bare, r"(?s)^[^/?]*", 0), UPPER, LOWER), r":(80|443)$", ""), r"^www\.", "")
    return F.concat(host, F.regexp_replace(F.regexp_extract(bare, r"(?s)^[^/?]*(.*)$", 1), r"/$", ""))


def resolve_revisits(records: DataFrame, split_rows: int = 200_000) -> DataFrame:
    """One row per revisit of records(record_id, url, ts long, kind, etag, last_modified, headers map<string,string>): (record_id, canonical, ts, resolved_id, outcome, headers).

    kind is 'response' or 'revisit'; other records are passed over. outcome is resolved, validator_mismatch, no_validator (the revisit has neither tag nor date) or no_earlier_response; resolved_id and headers are null unless resolved. Of responses at one time the greatest record_id counts as the latest; one at the revisit's own time isn't earlier. A null url or time has no earlier response, and null headers are none. Repeated rows are repeated; an empty table gives an empty result; other columns are not read.
    """
    text = "string"
    rows = records.where(F.col("kind").isin("response", "revisit")).select(
        F.col("record_id").cast(text).alias("record_id"), canonical(F.col("url")).alias("canonical"), F.col("ts").cast("long").alias("ts"), (F.col("kind") == "response").alias("full"), "etag", "last_modified", F.coalesce("headers", F.create_map().cast("map<string,string>")).alias("headers")
    )
    lost = rows.where(~F.col("full") & (F.col("canonical").isNull() | F.col("ts").isNull()))
    rows = rows.where(F.col("canonical").isNotNull() & F.col("ts").isNotNull())
    counts = rows.groupBy("canonical").agg(F.count("*").alias("n")).where(F.col("n") > split_rows).select("canonical")
    cuts = rows.select("canonical", "ts").join(counts, "canonical").groupBy("canonical").agg(F.percentile_approx("ts", [k / PIECES for k in range(1, PIECES)], 10_000).alias("cuts"))
    rows = rows.join(cuts, "canonical", "left").withColumn("piece", F.when(F.col("cuts").isNull(), 0).otherwise(F.size(F.filter("cuts", lambda c: c <= F.col("ts"))))).withColumn("hot", F.col("cuts").isNotNull()).drop("cuts")
    response = F.struct("ts", "record_id", "etag", "last_modified", "headers")
    within = Window.partitionBy("canonical", "piece").orderBy("ts", "full", "record_id").rowsBetween(Window.unboundedPreceding, 0)
    found = rows.withColumn("near", F.last(F.when(F.col("full"), response), ignorenulls=True).over(within)).where(~F.col("full"))
    ends = rows.where("hot AND full").groupBy("canonical", "piece").agg(F.max_by(response, F.struct("ts", "record_id")).alias("end"))
    # Each piece's last response is handed on; a url has 256 pieces at most.
    handed = ends.groupBy("canonical").agg(F.collect_list(F.struct("piece", "end")).alias("ends"))
    at = found.join(handed, "canonical", "left")
    before = F.array_max(F.transform(F.filter("ends", lambda e: e["piece"] < F.col("piece")), lambda e: e["piece"]))
    carried = F.when(F.col("ends").isNotNull(), F.get(F.filter("ends", lambda e: e["piece"] == F.col("before")), F.lit(0))["end"])
    at = at.withColumn("before", before).withColumn("earlier", F.coalesce("near", carried)).select("record_id", "canonical", "ts", "etag", "last_modified", "headers", "earlier")
    at = at.unionByName(lost.select("record_id", "canonical", "ts", "etag", "last_modified", "headers"), allowMissingColumns=True)
    agrees = F.when(F.col("etag").isNotNull(), F.col("etag").eqNullSafe(F.col("earlier.etag"))).when(F.col("last_modified").isNotNull(), F.col("last_modified").eqNullSafe(F.col("earlier.last_modified")))
    outcome = F.when(F.col("earlier").isNull(), "no_earlier_response").when(agrees.isNull(), "no_validator").when(agrees, "resolved").otherwise("validator_mismatch")
    permitted = F.map_filter("headers", lambda k, _: F.lower(k).isin(*PERMITTED))
    names = F.transform(F.map_keys(permitted), lambda k: F.lower(k))
    merged = F.map_concat(F.map_filter("earlier.headers", lambda k, _: ~F.array_contains(names, F.lower(k))), permitted)
    at = at.withColumn("outcome", outcome)
    solved = F.col("outcome") == "resolved"
    return at.select("record_id", "canonical", "ts", F.when(solved, F.col("earlier.record_id")).alias("resolved_id"), "outcome", F.when(solved, merged).alias("headers"))


def capture_log(pages: DataFrame) -> DataFrame:
    """The pages as an archive: each was fetched in full, and asked for again later under a variant of its url; some before it was fetched at all, some with another tag, a date only, or nothing to compare."""
    i = F.col("page_id")
    tag = F.concat(F.lit('"'), F.md5(F.col("html").cast("binary")), F.lit('"'))
    date = F.concat(F.lit("day "), (i % 1000).cast("string"))
    full = pages.select(
        F.concat(F.lit("r"), i.cast("string")).alias("record_id"), "url", (i * 10).alias("ts"), F.lit("response").alias("kind"), tag.alias("etag"), date.alias("last_modified"),
        F.create_map(F.lit("Content-Type"), F.lit("text/html"), F.lit("Content-Length"), F.octet_length("html").cast("string"), F.lit("ETag"), tag, F.lit("Date"), (i * 10).cast("string")).alias("headers"),
    )
    again = pages.select(
        F.concat(F.lit("v"), i.cast("string")).alias("record_id"),
        F.concat(F.regexp_replace("url", "^https?:", "HTTP:"), F.when(F.col("url").contains("#"), "").otherwise("#again")).alias("url"),
        F.when(i % 11 == 0, i * 10 - 5).otherwise(i * 10 + 10 * (i % 7) + 5).alias("ts"),
        F.lit("revisit").alias("kind"),
        F.when(i % 6 == 0, '"other"').when(i % 10 == 3, None).when(i % 10 == 7, None).otherwise(tag).alias("etag"),
        F.when(i % 10 == 7, None).otherwise(date).alias("last_modified"),
        F.create_map(F.lit("date"), (i * 10 + 5).cast("string"), F.lit("Cache-Control"), F.lit("max-age=60"), F.lit("Content-Length"), F.lit("0")).alias("headers"),
    )
    return full.unionByName(again)


def op3_warc_revisits(spark, sf_dir: str) -> DataFrame:
    found = resolve_revisits(capture_log(table(spark, sf_dir, "pages")))
    header = lambda name: F.col("headers")[name]
    return found.select("record_id", "canonical", "ts", "resolved_id", "outcome", header("Content-Type").alias("content_type"), header("Content-Length").alias("content_length"), header("date").alias("date"), header("Cache-Control").alias("cache_control"), header("ETag").alias("etag"))


_CANONICAL = rf"""regexp_replace(regexp_replace(translate(regexp_extract(b, '^[^/?]*', 0, 's'), '{UPPER}', '{LOWER}'), ':(80|443)$', ''), '^www\.', '') || regexp_replace(regexp_extract(b, '^[^/?]*(.*)$', 1, 's'), '/$', '')"""
ORACLE = rf"""
WITH p AS (SELECT page_id AS i, html, '"' || md5(html) || '"' AS tag, 'day ' || (page_id % 1000) AS day, regexp_replace(regexp_replace(url, '#.*$', '', 's'), '^[^:/?#]*://', '', 's') AS b FROM pages),
c AS (SELECT *, {_CANONICAL} AS canonical FROM p),
s AS (SELECT canonical, i * 10 AS ts, 'r' || i AS id, tag, day, strlen(html) AS size FROM c),
v AS (SELECT canonical, CASE WHEN i % 11 = 0 THEN i * 10 - 5 ELSE i * 10 + 10 * (i % 7) + 5 END AS ts, 'v' || i AS id, i,
  CASE WHEN i % 6 = 0 THEN '"other"' WHEN i % 10 IN (3, 7) THEN NULL ELSE tag END AS tag, CASE WHEN i % 10 = 7 THEN NULL ELSE day END AS day FROM c),
j AS (SELECT v.*, s.id AS rid, s.tag AS rtag, s.day AS rday, s.size FROM v ASOF LEFT JOIN s ON v.canonical = s.canonical AND v.ts > s.ts),
o AS (SELECT *, CASE WHEN rid IS NULL THEN 'no_earlier_response' WHEN tag IS NULL AND day IS NULL THEN 'no_validator'
  WHEN CASE WHEN tag IS NOT NULL THEN tag = rtag ELSE day = rday END THEN 'resolved' ELSE 'validator_mismatch' END AS outcome FROM j)
SELECT id AS record_id, canonical, ts, CASE WHEN outcome = 'resolved' THEN rid END AS resolved_id, outcome, CASE WHEN outcome = 'resolved' THEN 'text/html' END AS content_type,
  CASE WHEN outcome = 'resolved' THEN cast(size AS varchar) END AS content_length, CASE WHEN outcome = 'resolved' THEN cast(i * 10 + 5 AS varchar) END AS date,
  CASE WHEN outcome = 'resolved' THEN 'max-age=60' END AS cache_control, CASE WHEN outcome = 'resolved' THEN rtag END AS etag FROM o
"""
