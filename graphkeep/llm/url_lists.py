"""URL filters: an as-of join of captures with dated list entries.

DataFrame functions only. Additions and removals of a list entry become validity intervals, and a
key's intervals its timeline, one row of the list (at most one interval a day and verdict). A
capture is judged by the entries that were active when it was fetched: it offers its host, each
parent domain and each path prefix as keys, so every match is an equality that yields one row, and
the interval of the timeline that holds the capture's time decides. Captures are made distinct by
URL and time before the join, so a hot host or a page fetched over and over costs one row; Spark's
skew join splits what remains.

Of the entries active for a capture the most specific one decides: a path before a host, a longer
key before a shorter one, and at equal keys "allow" before "block".

Defined results: a null URL, one without a host or a null time gets verdict "unknown"; a capture
that no entry covers gets "keep"; every row of captures is returned, repeated ones too, with its
other columns; an empty list keeps all. An entry's changes are ordered by day; of several on one
day the last by action name (so "remove" after "add") holds; null keys or days are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphkeep.llm.common import table

HOST = r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)"
PATH = r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*(/[^?#]*)"


def host(url: Column) -> Column:
    return F.lower(F.regexp_extract(url, HOST, 1))


def path(url: Column) -> Column:
    return F.regexp_extract(url, PATH, 1)


def keys(url: Column) -> Column:
    """Array of the keys under which a list may hold the URL: host, parent domains, host + path prefixes."""
    h, p = host(url), path(url)
    labels = F.split(h, r"\.")
    domains = F.transform(
        F.sequence(F.lit(1), F.size(labels)),
        lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."),
    )
    steps = F.filter(F.split(p, "/"), lambda s: s != "")
    paths = F.when(
        F.size(steps) > 0,
        F.transform(
            F.sequence(F.lit(1), F.size(steps)),
            lambda i: F.concat(h, F.lit("/"), F.array_join(F.slice(steps, F.lit(1), i), "/")),
        ),
    ).otherwise(F.array().cast("array<string>"))
    return F.when(h != "", F.array_distinct(F.concat(domains, paths))).otherwise(F.array().cast("array<string>"))


def intervals(changes: DataFrame) -> DataFrame:
    """(key, verdict, valid_from, valid_to) from changes (key, verdict, action, day).

    action is "add" or "remove"; an interval is open at its end, null there means still valid.
    """
    clean = changes.select("key", "verdict", "action", "day").where("key IS NOT NULL AND day IS NOT NULL")
    per_day = clean.groupBy("key", "verdict", "day").agg(F.max("action").alias("action"))
    entry = Window.partitionBy("key", "verdict").orderBy("day")
    following = per_day.withColumn("valid_to", F.lead("day").over(entry))
    return following.where("action = 'add'").select("key", "verdict", F.col("day").alias("valid_from"), "valid_to")


def timelines(changes: DataFrame) -> DataFrame:
    """(key, spans): each key's validity intervals in order of time."""
    span = F.struct("valid_from", "valid_to", "verdict")
    return intervals(changes).groupBy("key").agg(F.array_sort(F.collect_list(span)).alias("spans"))


def judge(captures: DataFrame, changes: DataFrame, url: str = "url", fetched: str = "fetched_on") -> DataFrame:
    """captures with url_verdict ("keep", "block", "allow", "unknown") and url_entry, the key that decided."""
    seen = captures.select(F.col(url).alias("j_url"), F.col(fetched).alias("j_at")).distinct()
    known = seen.where("j_url IS NOT NULL AND j_at IS NOT NULL").withColumn("j_keys", keys(F.col("j_url")))
    offered = known.select("j_url", "j_at", F.explode("j_keys").alias("j_key"))
    lines = timelines(changes)
    at = F.col("j_at")
    active = F.filter("spans", lambda s: (at >= s["valid_from"]) & (s["valid_to"].isNull() | (at < s["valid_to"])))
    best = F.array_max(F.transform(active, lambda s: F.struct((s["verdict"] == "allow").alias("allow"), s["verdict"].alias("verdict"))))
    hits = offered.join(lines, F.col("j_key") == F.col("key")).withColumn("best", best).where("best IS NOT NULL")
    rank = F.struct(
        F.contains("key", F.lit("/")).alias("is_path"),
        F.length("key").alias("long"),
        F.col("best.allow").alias("allow"),
        F.col("key").alias("key"),
        F.col("best.verdict").alias("verdict"),
    )
    decided = hits.groupBy("j_url", "j_at").agg(F.max(rank).alias("j_top"))
    joined = captures.drop("url_verdict", "url_entry").join(
        decided, (F.col(url) == F.col("j_url")) & (F.col(fetched) == F.col("j_at")), "left"
    )
    unknown = F.col(url).isNull() | F.col(fetched).isNull() | (host(F.col(url)) == "")
    verdict = F.when(unknown, "unknown").otherwise(F.coalesce(F.col("j_top.verdict"), F.lit("keep")))
    return joined.withColumn("url_verdict", verdict).withColumn("url_entry", F.col("j_top.key")).drop("j_url", "j_at", "j_top")


def captures_of(pages: DataFrame) -> DataFrame:
    """The table has no fetch times: page n counts as fetched on day n mod 360 of 2024."""
    day = F.date_add(F.lit("2024-01-01").cast("date"), F.pmod("page_id", F.lit(360)).cast("int"))
    return pages.select("page_id", "url", day.alias("fetched_on"))


def sample_changes(pages: DataFrame) -> DataFrame:
    """A dated list made by rule from the hosts of pages, since no list is given.

    By the first digit of its hash a host is blocked for good from day 60 (0), from 30 to 200 (1),
    twice, from 10 to 100 and from 250 on (2), or its registered domain is blocked from day 150 but
    the host allowed from day 240 (3).
    """
    hosts = pages.select(host(F.col("url")).alias("h")).where("h <> ''").distinct()
    digit = F.substring(F.md5("h"), 1, 1)
    domain = F.substring_index("h", ".", -3)

    def change(key: Column, verdict: str, action: str, day: int) -> Column:
        at = F.date_add(F.lit("2024-01-01").cast("date"), day)
        return F.struct(key.alias("key"), F.lit(verdict).alias("verdict"), F.lit(action).alias("action"), at.alias("day"))

    h = F.col("h")
    by_digit = {
        "0": [change(h, "block", "add", 60)],
        "1": [change(h, "block", "add", 30), change(h, "block", "remove", 200)],
        "2": [change(h, "block", "add", 10), change(h, "block", "remove", 100), change(h, "block", "add", 250)],
        "3": [change(domain, "block", "add", 150), change(h, "allow", "add", 240)],
    }
    rows = F.lit(None)
    for d, changes in by_digit.items():
        rows = F.when(digit == d, F.array(*changes)).otherwise(rows)
    return hosts.select(F.explode(rows).alias("c")).select("c.*")


def report(pages: DataFrame) -> DataFrame:
    judged = judge(captures_of(pages), sample_changes(pages))
    return judged.select("page_id", "url", "fetched_on", "url_verdict", "url_entry")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(table(spark, sf_dir, "pages").select("page_id", "url"))


#: The report, for DuckDB.
SQL = r"""
WITH cap AS (
  SELECT page_id, url, CAST(DATE '2024-01-01' + CAST(page_id % 360 AS INTEGER) AS DATE) AS fetched_on,
    lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)', 1)) AS h,
    list_filter(string_split(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*(/[^?#]*)', 1), '/'), lambda x: x <> '') AS steps
  FROM pages),
hosts AS (SELECT DISTINCT h, substr(md5(h), 1, 1) AS d,
    array_to_string(string_split(h, '.')[-3:], '.') AS dom FROM cap WHERE h <> ''),
iv AS (
  SELECT h AS key, 'block' AS verdict, 60 AS a, 9999 AS b FROM hosts WHERE d = '0'
  UNION SELECT h, 'block', 30, 200 FROM hosts WHERE d = '1'
  UNION SELECT h, 'block', 10, 100 FROM hosts WHERE d = '2'
  UNION SELECT h, 'block', 250, 9999 FROM hosts WHERE d = '2'
  UNION SELECT dom, 'block', 150, 9999 FROM hosts WHERE d = '3'
  UNION SELECT h, 'allow', 240, 9999 FROM hosts WHERE d = '3'),
k AS (
  SELECT page_id, url, fetched_on, array_to_string(string_split(h, '.')[i:], '.') AS key
    FROM cap, unnest(range(1, len(string_split(h, '.')) + 1)) r(i) WHERE h <> ''
  UNION SELECT page_id, url, fetched_on, concat(h, '/', array_to_string(steps[1:i], '/'))
    FROM cap, unnest(range(1, len(steps) + 1)) r(i) WHERE h <> ''),
hit AS (SELECT k.page_id, k.key, iv.verdict,
    row_number() OVER (PARTITION BY k.page_id ORDER BY contains(k.key, '/') DESC, length(k.key) DESC, (verdict = 'allow') DESC) AS r
  FROM k JOIN iv ON k.key = iv.key AND datediff('day', DATE '2024-01-01', fetched_on) >= a AND datediff('day', DATE '2024-01-01', fetched_on) < b)
SELECT c.page_id, c.url, c.fetched_on,
  CASE WHEN c.url IS NULL OR c.h = '' THEN 'unknown' ELSE coalesce(hit.verdict, 'keep') END AS url_verdict,
  hit.key AS url_entry
FROM cap c LEFT JOIN hit ON c.page_id = hit.page_id AND hit.r = 1
"""
