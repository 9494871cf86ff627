"""URL filters by a temporal list join; DataFrame functions only.

A list is a log of dated entries: (pattern, verdict, action, at), where a pattern is a host (which covers its
subdomains) or a host and the first segment of a path, and the action adds or removes it.  Entries become validity
intervals: an added one holds from its time until the next entry on the same pattern.  A capture, a URL with its
time of fetching, is held against the entries that were active then (from <= fetched < until): its candidate
patterns are the suffixes of its host and the host with the first path segment; the longest active pattern decides,
`allow` before `block` on ties.  Times are dates or timestamps, compared to the microsecond; a date is its midnight.

The join is an equi-join on (pattern, period of the time axis) with the interval as a condition on top: intervals
are spread over the periods they touch, so a pattern with a long history makes no more than its matches.  Every
capture under a top-level domain asks for that domain: keys of over a thousandth of all look-ups, of which there
can't be more than a thousand, are broadcast first; where the list has nothing under them their look-ups end there,
else they are salted.

Nulls: a null or hostless URL, or a null time, has no candidates: verdict `keep`; such rows join nothing.  List rows
with a null pattern, action or time are ignored; of entries on one pattern at one time the removal comes last.
Repeated list rows count once; repeated captures repeat in the result.  All columns of the captures are kept, but
those named verdict, pattern or since give way to the result's.  Empty tables: no captures give none, an empty list
keeps all.  URLs may be of any length.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from appprov.llm.common import renamed, written

PERIOD = 64 * 86_400_000_000  # microseconds
HOT, SALTS = 1000, 32


def host_of(url: Column) -> Column:
    """Host in lower case without user, port or a trailing dot; null where there is none."""
    found = F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.\-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1)
    return F.nullif(F.regexp_replace(F.lower(found), r"\.+$", ""), F.lit(""))


def segment_of(url: Column) -> Column:
    """First segment of the path; null where there is none."""
    return F.nullif(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.\-]*://[^/?#]*/([^/?#]+)", 1), F.lit(""))


def micros(time: Column) -> Column:
    return F.unix_micros(time.cast("timestamp"))


def intervals(entries: DataFrame) -> DataFrame:
    """(pattern, verdict, since, starts, ends): one interval per entry that adds; times as given, then in microseconds; ends is null while it still holds."""
    dated = entries.where("pattern is not null and action is not null and at is not null").select(F.lower("pattern").alias("pattern"), "verdict", "action", F.col("at").alias("since"), micros(F.col("at")).alias("starts")).distinct()
    order = Window.partitionBy("pattern").orderBy("starts", "action", "verdict")  # add < remove
    return dated.withColumn("ends", F.lead("starts").over(order)).where((F.col("action") == "add") & (F.col("ends").isNull() | (F.col("starts") < F.col("ends")))).drop("action")


def period(at: Column) -> Column:
    return F.floor(at / PERIOD).cast("int")


def active_entries(asked: DataFrame, lists: DataFrame) -> DataFrame:
    """(_patterns, _at, _best): of each look-up the entry that decides it."""
    horizon = asked.agg(F.max("_at").alias("horizon"))
    last = F.coalesce(F.col("ends") - 1, F.col("horizon"))
    spread = lists.crossJoin(F.broadcast(horizon)).where(last >= F.col("starts")).withColumn("period", F.explode(F.sequence(period(F.col("starts")), period(last)))).drop("horizon")
    probes = asked.withColumn("pattern", F.explode("_patterns")).withColumn("period", period(F.col("_at")))
    key = ["pattern", "period"]
    counts = probes.groupBy(*key).agg(F.count("*").alias("n"))
    share = counts.agg(F.floor(F.sum("n") / HOT).alias("share"))
    hot = counts.crossJoin(F.broadcast(share)).where("n > share and n > 100").select(*key).join(spread.select(*key, F.lit(True).alias("listed")).distinct(), key, "left")
    hot = F.broadcast(hot.select(*key, F.coalesce("listed", F.lit(False)).alias("listed")))  # fewer than HOT rows
    salt = F.when(F.col("listed"), F.pmod(F.xxhash64("_patterns"), F.lit(SALTS)).cast("int")).otherwise(0)
    probes = probes.join(hot, key, "left").where("coalesce(listed, true)").withColumn("salt", salt).drop("listed")
    salts = F.when(F.col("listed"), F.sequence(F.lit(0), F.lit(SALTS - 1))).otherwise(F.array(F.lit(0)))
    spread = spread.join(hot, key, "left").withColumn("salt", F.explode(salts)).drop("listed")
    active = probes.join(spread, [*key, "salt"]).where((F.col("starts") <= F.col("_at")) & (F.col("ends").isNull() | (F.col("_at") < F.col("ends"))))
    return active.groupBy("_patterns", "_at").agg(F.min(F.struct((-F.length("pattern")).alias("n"), "verdict", "pattern", "since")).alias("_best"))


def filter_urls(captures: DataFrame, entries: DataFrame) -> DataFrame:
    """All columns of captures (page_id, url, fetched, ...) and verdict (keep, block, allow), pattern and since of what decided."""
    rows, inner = renamed(captures, ("verdict", "pattern", "since"))
    url, at = F.col(inner["url"]), micros(F.col(inner["fetched"]))
    host, segment = host_of(url), segment_of(url)
    labels = F.split(host, r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda k: F.array_join(F.slice(labels, -k, k), "."))
    patterns = F.array_distinct(F.array_compact(F.concat(suffixes, F.array(F.concat(host, F.lit("/"), segment)))))
    keyed = rows.withColumn("_at", at).withColumn("_patterns", F.when(host.isNotNull() & at.isNotNull(), patterns))
    # one look-up for each (candidates, time) that occurs, not for each capture
    asked = written(keyed.where("_patterns is not null").select("_patterns", "_at").distinct(), "urls-asked")
    best = active_entries(asked, intervals(entries)).withColumn("_apart", F.lit(0).cast("long"))
    # rows without candidates find nothing; a number of their own keeps them from meeting under one key
    apart = F.when(F.col("_patterns").isNull(), F.monotonically_increasing_id()).otherwise(0)
    out = keyed.withColumn("_apart", apart).join(best, ["_patterns", "_at", "_apart"], "left")
    return out.select(*(F.col(c).alias(n) for n, c in inner.items()), F.coalesce("_best.verdict", F.lit("keep")).alias("verdict"), F.col("_best.pattern").alias("pattern"), F.col("_best.since").alias("since"))


def hashed(text: Column, n: int) -> Column:
    """A number below n from a text, the same in other SQL engines."""
    return F.pmod(F.conv(F.substring(F.md5(text), 1, 7), 16, 10).cast("long"), F.lit(n)).cast("int")


def page_captures(pages: DataFrame) -> DataFrame:
    """The pages with a day of fetching, which the table lacks: of 2023, by a hash of the URL."""
    return pages.select("page_id", "url", F.date_add(F.lit("2023-01-01").cast("date"), hashed(F.col("url"), 365)).alias("fetched"))


def page_list(pages: DataFrame) -> DataFrame:
    """A dated list over the table's own hosts.

    Every third host was blocked on a day of its own, released after 90 days and, every second one of them, blocked
    again 60 days later; the section `en` of every fifth host is allowed from the middle of the year on.
    """
    hosts = pages.select(host_of(F.col("url")).alias("host")).where("host is not null").distinct()
    first = F.date_add(F.lit("2023-01-01").cast("date"), hashed(F.col("host"), 200))
    entry = lambda pattern, verdict, action, at: F.struct(pattern.alias("pattern"), F.lit(verdict).alias("verdict"), F.lit(action).alias("action"), at.alias("at"))
    host = F.col("host")
    blocked = F.when(
        hashed(F.concat(host, F.lit("#")), 3) == 0,
        F.array(entry(host, "block", "add", first), entry(host, "block", "remove", F.date_add(first, 90))),
    )
    again = F.when((hashed(F.concat(host, F.lit("#")), 3) == 0) & (hashed(F.concat(host, F.lit("+")), 2) == 0), F.array(entry(host, "block", "add", F.date_add(first, 150))))
    allowed = F.when(hashed(F.concat(host, F.lit("!")), 5) == 0, F.array(entry(F.concat(host, F.lit("/en")), "allow", "add", F.lit("2023-07-01").cast("date"))))
    return hosts.select(F.explode(F.flatten(F.array_compact(F.array(blocked, again, allowed)))).alias("e")).select("e.*")


def op1_sql() -> str:
    """The same over `pages` in DuckDB: for each capture, the latest entry of each candidate pattern, compared directly."""
    number = "(('0x' || substr(md5({0}), 1, 7))::BIGINT % {1})::INT"
    n = lambda text, m: number.format(text, m)
    return f"""
WITH c AS (
  SELECT page_id, url, DATE '2023-01-01' + {n('url', 365)} AS fetched,
         nullif(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#:]+)', 1), '') AS host,
         nullif(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*/([^/?#]+)', 1), '') AS segment
  FROM pages),
h AS (SELECT DISTINCT host, DATE '2023-01-01' + {n('host', 200)} AS first FROM c WHERE host IS NOT NULL),
e AS (
  SELECT host AS pattern, 'block' AS verdict, 'add' AS action, first AS at FROM h WHERE {n("host || '#'", 3)} = 0
  UNION ALL SELECT host, 'block', 'remove', first + 90 FROM h WHERE {n("host || '#'", 3)} = 0
  UNION ALL SELECT host, 'block', 'add', first + 150 FROM h WHERE {n("host || '#'", 3)} = 0 AND {n("host || '+'", 2)} = 0
  UNION ALL SELECT host || '/en', 'allow', 'add', DATE '2023-07-01' FROM h WHERE {n("host || '!'", 5)} = 0),
latest AS (
  SELECT c.page_id, c.url, e.pattern, e.verdict, e.action, e.at,
         row_number() OVER (PARTITION BY c.page_id, c.url, e.pattern ORDER BY e.at DESC, e.action DESC) AS k
  FROM c JOIN e ON e.at <= c.fetched AND (e.pattern = c.host OR c.host LIKE '%.' || e.pattern OR e.pattern = c.host || '/' || c.segment)),
best AS (
  SELECT *, row_number() OVER (PARTITION BY page_id, url ORDER BY length(pattern) DESC, verdict) AS first_
  FROM latest WHERE k = 1 AND action = 'add')
SELECT c.page_id, c.url, CAST(c.fetched AS DATE) AS fetched, coalesce(b.verdict, 'keep') AS verdict, b.pattern, CAST(b.at AS DATE) AS since
FROM c LEFT JOIN best b ON b.page_id = c.page_id AND b.url = c.url AND b.first_ = 1"""
