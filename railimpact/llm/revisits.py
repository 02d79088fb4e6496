"""WARC revisit resolution: an as-of join by canonical URL to the latest earlier full response.

A revisit record says "not modified" and carries headers without a body.  It resolves to the latest response
of the same canonical URL strictly before it; the validators (entity tag, then payload digest) must agree
where both sides state them; then the response's headers are taken, with those that a not-modified answer
may replace laid over them.

No task holds a URL: captures are cut into blocks of time, each block finds its latest response by a window,
blocks hand the last response on through a table with one row per block, and a revisit takes the nearest.

Defined cases: a null or empty URL has a null canonical form and its revisits are orphans; captures at the
same instant do not see each other; of several responses at one instant the largest record_id counts;
repeated rows are resolved each, and a repeated response counts once (of responses equal in record_id and
instant, the largest by tag, digest and headers); null headers count as none; empty in, empty out; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

# Headers that a not-modified answer may update, and query parameters that do not name content.
UPDATABLE = ("cache-control", "content-location", "date", "etag", "expires", "vary", "last-modified")
TRACKING = ("utm_[a-z]+", "ref", "fbclid", "gclid", "sessionid")


def canonical_url(url: Column) -> Column:
    """Lower-case host without www. or m. and default port, no scheme, fragment, tracking parameter or last slash."""
    u = F.regexp_replace(F.trim(url), "#.*$", "")
    u = F.regexp_replace(u, "^[A-Za-z][A-Za-z0-9+.-]*://", "")
    host = F.regexp_replace(F.regexp_replace(F.lower(F.regexp_extract(u, "^([^/?]*)", 1)), "^(www|m)\\.", ""), ":(80|443)$", "")
    rest = F.regexp_replace(u, "^[^/?]*", "")
    rest = F.regexp_replace(rest, f"(?<=[?&])({'|'.join(TRACKING)})=[^&]*(&|$)", "")
    rest = F.regexp_replace(F.regexp_replace(rest, "[?&]+$", ""), "/+$", "")
    return F.when(F.length(u) > 0, F.concat(host, rest))


def resolve_revisits(records: DataFrame, span: int = 1 << 16) -> DataFrame:
    """records(record_id long, ts long, url string, kind 'response'|'revisit', etag, digest string, headers map<string,string>).

    Per revisit: record_id, canonical_url, resolved_id, status (resolved, validator_mismatch, orphan), headers.
    """
    r = records.select("record_id", "ts", canonical_url(F.col("url")).alias("canonical_url"), "kind", "etag", "digest", F.coalesce("headers", F.create_map().cast("map<string,string>")).alias("headers"), F.floor(F.col("ts") / span).alias("block"))
    slim = F.when(F.col("kind") == "response", F.struct("ts", "record_id"))
    keyed = r.where("canonical_url IS NOT NULL")
    last = keyed.groupBy("canonical_url", "block").agg(F.max(slim).alias("own"))
    before = Window.partitionBy("canonical_url").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    carried = last.withColumn("carried", F.last("own", ignorenulls=True).over(before)).select("canonical_url", "block", "carried")
    inside = Window.partitionBy("canonical_url", "block").orderBy("ts").rangeBetween(Window.unboundedPreceding, -1)
    near = keyed.withColumn("near", F.max(slim).over(inside)).where("kind = 'revisit'").drop("kind")
    near = near.join(carried, ["canonical_url", "block"], "left").withColumn("at", F.coalesce("near", "carried")).withColumn("target", F.col("at.record_id"))
    whole = F.struct("etag", "digest", F.to_json("headers").alias("text"), F.map_entries("headers").alias("headers"))
    one = r.where("kind = 'response'").groupBy("record_id", "ts").agg(F.max(whole).alias("x"))
    one = one.select("record_id", "ts", "x.etag", "x.digest", F.map_from_entries("x.headers").alias("headers"))
    base = one.select(F.col("record_id").alias("base_id"), F.col("ts").alias("base_ts"), F.col("etag").alias("base_etag"), F.col("digest").alias("base_digest"), F.col("headers").alias("base_headers"))
    got = near.withColumn("at_ts", F.col("at.ts")).join(base, F.expr("target = base_id AND at_ts = base_ts"), "left")
    agree = F.coalesce(F.col("etag") == F.col("base_etag"), F.col("digest") == F.col("base_digest"), F.lit(True))
    status = F.when(F.col("target").isNull(), "orphan").when(agree, "resolved").otherwise("validator_mismatch")
    over = F.map_filter("headers", lambda k, v: F.lower(k).isin(*UPDATABLE) & v.isNotNull())
    merged = F.map_concat(F.map_filter("base_headers", lambda k, v: ~F.array_contains(F.map_keys(over), k)), over)
    out = got.select("record_id", "canonical_url", F.when(status != "orphan", F.col("target")).alias("resolved_id"), status.alias("status"), F.when(status == "resolved", merged).alias("headers"))
    lost = r.where("canonical_url IS NULL AND kind = 'revisit'").select("record_id", "canonical_url", F.lit(None).cast("long").alias("resolved_id"), F.lit("orphan").alias("status"), F.lit(None).cast("map<string,string>").alias("headers"))
    return out.unionByName(lost)


def page_records(pages: DataFrame) -> DataFrame:
    """Captures from pages(page_id, url, html): each page is a full response, and is asked for again later.

    The response of page p is record 2p at instant 4p.  Its revisit is record 2p+1: at instant 4p+2, but every
    seventh page's comes before any of its own responses (4p-1), and every fifth page's states another tag.
    A null html is the empty payload; a page without a page_id has no place in time and makes no record.
    """
    p = pages.where("page_id IS NOT NULL").select(F.col("page_id").cast("long").alias("p"), "url", F.coalesce("html", F.lit("")).alias("html"))
    p = p.select("p", "url", F.md5("html").alias("tag"), F.octet_length("html").cast("string").alias("bytes"))
    text = lambda c: c.cast("string")
    one = p.select((2 * F.col("p")).alias("record_id"), (4 * F.col("p")).alias("ts"), "url", F.lit("response").alias("kind"), F.col("tag").alias("etag"), F.col("tag").alias("digest"), F.create_map(F.lit("content-length"), F.col("bytes"), F.lit("etag"), F.col("tag"), F.lit("date"), text(4 * F.col("p"))).alias("headers"))
    ts = F.when(F.col("p") % 7 == 3, 4 * F.col("p") - 1).otherwise(4 * F.col("p") + 2)
    tag = F.when(F.col("p") % 5 == 4, F.concat(F.lit("w-"), "tag")).otherwise(F.col("tag"))
    two = p.select((2 * F.col("p") + 1).alias("record_id"), ts.alias("ts"), "url", F.lit("revisit").alias("kind"), tag.alias("etag"), F.lit(None).cast("string").alias("digest"), F.create_map(F.lit("content-length"), F.lit("0"), F.lit("etag"), tag, F.lit("date"), text(ts)).alias("headers"))
    return one.unionByName(two)
