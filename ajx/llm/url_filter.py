"""URL filters with dated lists: validity intervals and an as-of join.

A list is a log of events (key, action, day): `add` puts a host or domain on the list,
`remove` takes it off.  Per key the log becomes intervals [day, next day), an `add` on a
listed key changes nothing, and of several events on one day the last by action order
(add, then remove) holds.  A capture is blocked if its host, or a domain above it, has an
interval that covers the fetch day.

Captures with the same host and day are one row of the join, so a host with a large share
of all captures costs one row a day, and the verdict comes back by a join in which hot
hosts are split by a salt, the hash of the url.  Null urls, urls without a host and null days match nothing and
are not blocked.  Repeated captures each keep their row.  Empty captures give an empty
result, an empty list blocks nothing.  Columns named host, n_active and blocked are
replaced by the ones made here; all others are carried through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ajx.llm.common import table

HOST = r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]+)"
SALTS = 16
#: Query parameters: the first day of the crawl, its length, and the fixed part of the list.
FIRST_DAY, DAYS = 19_700, 365
LIST = (
    ("spam-farm.example.org", "add", 19_650),
    ("casino-win.example.net", "add", 19_720),
    ("casino-win.example.net", "remove", 19_850),
    ("casino-win.example.net", "add", 19_950),
    ("example.com", "add", 20_040),
    ("example.com", "remove", 20_050),
)


def host_of(url: Column) -> Column:
    return F.nullif(F.lower(F.regexp_extract(url, HOST, 1)), F.lit(""))


def intervals(events: DataFrame) -> DataFrame:
    """events(key, action, day) -> key, since, until (null: still listed)."""
    last = events.filter("key is not null and day is not null and action in ('add', 'remove')").groupBy("key", "day").agg(F.max("action").alias("action"))
    order = Window.partitionBy("key").orderBy("day")
    changed = last.withColumn("before", F.lag("action", 1, "remove").over(order)).filter("action <> before")
    spans = changed.withColumn("until", F.lead("day").over(order)).filter("action = 'add'")
    return spans.select("key", F.col("day").alias("since"), "until")


def suffixes(host: Column) -> Column:
    """The host and the domains above it, down to two labels; a host of one label is its own."""
    parts = F.split(host, r"\.")
    return F.transform(
        F.sequence(F.lit(1), F.greatest(F.size(parts) - 1, F.lit(1))),
        lambda i: F.array_join(F.slice(parts, i, F.size(parts)), "."),
    )


def blocked_captures(captures: DataFrame, events: DataFrame, url_col: str = "url", day_col: str = "fetch_day") -> DataFrame:
    """captures with host, n_active (list entries that cover the capture) and blocked."""
    salt = F.pmod(F.xxhash64(F.col(url_col)), F.lit(SALTS)).cast("int")
    rows = captures.withColumns({"host": host_of(F.col(url_col)), "__salt": salt})
    asked = rows.select(F.col("host").alias("__h"), F.col(day_col).alias("__d")).filter("__h is not null and __d is not null").distinct()
    probes = asked.select("__h", "__d", F.explode(suffixes(F.col("__h"))).alias("key"))
    active = probes.join(intervals(events), "key").filter("since <= __d and (until is null or __d < until)")
    hits = active.groupBy("__h", "__d").agg(F.count("*").alias("__n"))
    salted = hits.withColumn("__s", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    on = (F.col("host") == F.col("__h")) & (F.col(day_col) == F.col("__d")) & (F.col("__salt") == F.col("__s"))
    n = F.coalesce("__n", F.lit(0)).cast("long")
    return rows.join(salted, on, "left").withColumns({"n_active": n, "blocked": n > 0}).drop("__h", "__d", "__s", "__n", "__salt")


def op5_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """`pages` has no dates and no list comes with it: a capture's day follows from page_id, and the list is LIST plus
    hosts chosen by their md5, each added and (some) removed on days that follow from the host."""
    pages = table(spark, sf_dir, "pages").select("page_id", "url", (F.lit(FIRST_DAY) + F.pmod("page_id", F.lit(DAYS))).cast("int").alias("fetch_day"))
    hosts = pages.select(host_of(F.col("url")).alias("key")).filter("key is not null").distinct()
    digest = F.md5(F.col("key").cast("binary"))
    chosen = hosts.filter(F.substring(digest, 1, 1) < "4").withColumn("day", F.lit(FIRST_DAY) + F.pmod(F.length("key") * 13, F.lit(DAYS)))
    adds = chosen.select("key", F.lit("add").alias("action"), F.col("day").cast("int").alias("day"))
    drops = chosen.filter(F.substring(F.md5(F.col("key").cast("binary")), 1, 1) < "2").select("key", F.lit("remove").alias("action"), (F.col("day") + 90).cast("int").alias("day"))
    events = spark.createDataFrame(list(LIST), "key string, action string, day int").unionByName(adds).unionByName(drops)
    return blocked_captures(pages, events).select("page_id", "url", "host", "fetch_day", "n_active", "blocked")


OP5_SQL = r"""
WITH captures AS (
  SELECT page_id, url, nullif(lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]+)', 1)), '') AS host,
         CAST(19700 + page_id % 365 AS INTEGER) AS fetch_day FROM pages),
chosen AS (SELECT DISTINCT host AS key, md5(host) AS m, CAST(19700 + (length(host) * 13) % 365 AS INTEGER) AS day FROM captures
           WHERE host IS NOT NULL AND substr(md5(host), 1, 1) < '4'),
events AS (
  SELECT * FROM (VALUES ('spam-farm.example.org', 'add', 19650), ('casino-win.example.net', 'add', 19720),
    ('casino-win.example.net', 'remove', 19850), ('casino-win.example.net', 'add', 19950),
    ('example.com', 'add', 20040), ('example.com', 'remove', 20050)) AS t(key, action, day)
  UNION ALL SELECT key, 'add', day FROM chosen
  UNION ALL SELECT key, 'remove', day + 90 FROM chosen WHERE substr(m, 1, 1) < '2'),
asked AS (SELECT DISTINCT host, fetch_day FROM captures WHERE host IS NOT NULL),
probes AS (
  SELECT host, fetch_day, array_to_string(list_slice(string_split(host, '.'), CAST(i AS BIGINT), CAST(len(string_split(host, '.')) AS BIGINT)), '.') AS key
  FROM (SELECT host, fetch_day, unnest(range(1, greatest(len(string_split(host, '.')) - 1, 1) + 1)) AS i FROM asked)),
latest AS (
  SELECT host, fetch_day, p.key, arg_max(action, struct_pack(d := e.day, a := action)) AS action
  FROM probes p JOIN events e ON e.key = p.key AND e.day <= fetch_day GROUP BY ALL),
hits AS (SELECT host, fetch_day, count(*) AS n FROM latest WHERE action = 'add' GROUP BY ALL)
SELECT page_id, url, c.host, c.fetch_day, coalesce(n, 0) AS n_active, coalesce(n, 0) > 0 AS blocked
FROM captures c LEFT JOIN hits h ON h.host = c.host AND h.fetch_day = c.fetch_day
"""
