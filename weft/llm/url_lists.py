"""Temporal list join for URL filtering (operator 3), in DataFrame functions.

Dated list entries (list, pattern, day, added or dropped) become validity intervals: an entry holds from
its day until the next entry for the same list and pattern. Each capture asks for the patterns that its
URL can match (its host and all parent domains, and the host with the head of its path), and an as-of
join keeps the entries whose interval holds the fetch time. A block entry counts unless an allow entry
is at least as specific.

The join is on the pattern, with the interval as a condition: a popular host is a frequent key on the
captures' side only, which adaptive execution splits; matches are grouped by capture. The page bodies
are not read.

Edge cases: null and unreadable URLs match nothing and are kept; several entries of one day for a pattern:
dropping wins; repeated captures are judged alike and grouped by row content; a null id is carried; other
columns are ignored; empty captures give an empty result, and without entries all are kept.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Days from the first fetch day on over which the stand-in fetch times of the given pages are spread.
SPAN_DAYS = 360


def intervals(entries: DataFrame) -> DataFrame:
    """entries(list, pattern, day, active) to (list, pattern, valid_from, valid_to) of the days on which a pattern is listed."""
    day = entries.groupBy("list", "pattern", "day").agg(F.min(F.col("active").cast("int")).alias("active"))
    later = Window.partitionBy("list", "pattern").orderBy("day")
    spans = day.withColumn("valid_to", F.coalesce(F.lead("day").over(later), F.lit("9999-12-31").cast("date")))
    return spans.where("active = 1").select("list", "pattern", F.col("day").alias("valid_from"), "valid_to")


def patterns(url: F.Column | str):
    """Host, parent domains (two labels at least) and host with the first step of the path, lower case; no port or user."""
    url = F.col(url) if isinstance(url, str) else url
    authority = F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1)
    host = F.lower(F.regexp_extract(authority, r"^(?:[^@]*@)?([^:]*)", 1))
    labels = F.split(host, r"\.")
    parents = F.transform(F.sequence(F.lit(1), F.greatest(F.size(labels) - 1, F.lit(1))), lambda k: F.concat_ws(".", F.slice(labels, k, F.size(labels))))
    step = F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*/([^/?#]+)", 1)
    with_path = F.when(step != "", F.array(F.concat_ws("/", host, step))).otherwise(F.array().cast("array<string>"))
    return F.when(host == "", F.array().cast("array<string>")).otherwise(F.array_distinct(F.concat(parents, with_path)))


def judge(captures: DataFrame, entries: DataFrame) -> DataFrame:
    """captures(page_id, url, fetched) to page_id, url, fetched, blocked, lists (names of the block lists that hold)."""
    valid = intervals(entries)
    rows = captures.select("page_id", "url", "fetched")
    asked = rows.distinct().select("*", F.explode(patterns("url")).alias("pattern"))
    held = asked.join(valid, "pattern").where((F.col("valid_from") <= F.col("fetched")) & (F.col("fetched") < F.col("valid_to")))
    depth = F.size(F.split("pattern", r"[./]"))
    best = held.groupBy("page_id", "url", "fetched").agg(
        F.max(F.when(F.col("list") != "allow", depth)).alias("block_depth"), F.max(F.when(F.col("list") == "allow", depth)).alias("allow_depth"),
        F.array_join(F.array_sort(F.collect_set(F.when(F.col("list") != "allow", F.col("list")))), ",").alias("lists"),
    )
    same = F.col("a.page_id").eqNullSafe(F.col("b.page_id")) & F.col("a.url").eqNullSafe(F.col("b.url")) & F.col("a.fetched").eqNullSafe(F.col("b.fetched"))
    out = rows.alias("a").join(best.alias("b"), same, "left")
    blocked = F.coalesce(F.col("block_depth") > F.coalesce("allow_depth", F.lit(0)), F.lit(False))
    return out.select("a.page_id", "a.url", "a.fetched", blocked.alias("blocked"), F.coalesce("lists", F.lit("")).alias("lists"))


# Stand-ins: the given tables hold neither fetch times nor lists, so both are derived from the pages by fixed rules.

def with_fetch_day(pages: DataFrame) -> DataFrame:
    """Fetch day of a page: 2024-01-01 and as many days as its id modulo SPAN_DAYS."""
    return pages.select("page_id", "url", F.date_add(F.lit("2024-01-01").cast("date"), F.pmod("page_id", F.lit(SPAN_DAYS)).cast("int")).alias("fetched"))


def derived_entries(pages: DataFrame) -> DataFrame:
    """Entries for the hosts of the pages, by the first digits of a digest of the pattern: some hosts are listed as spam
    or malware from a day on, some of these dropped later and added again, some hosts' paths allowed, and some parent domains of
    hosts (two labels at least) listed for good."""
    host = F.lower(F.regexp_extract("url", r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]*)", 1))
    step = F.regexp_extract("url", r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*/([^/?#]+)", 1)
    base = pages.select(host.alias("host"), step.alias("step")).where("host != ''").distinct()
    hosts = base.select(F.col("host").alias("pattern"), F.lit("spam").alias("first")).distinct()
    paths = base.where("step != ''").select(F.concat_ws("/", "host", "step").alias("pattern"), F.lit("allow").alias("first")).distinct()
    labels = F.split("host", r"\.")
    above = F.when(F.size(labels) > 2, F.transform(F.sequence(F.lit(2), F.greatest(F.size(labels) - 1, F.lit(2))), lambda k: F.concat_ws(".", F.slice(labels, k, F.size(labels)))))
    domains = base.select(F.explode(above).alias("pattern")).distinct().join(hosts, "pattern", "left_anti").withColumn("first", F.lit("domain"))
    number = lambda at: F.conv(F.substring(F.md5("pattern"), at, 4), 16, 10).cast("int")
    day = lambda at, plus: F.date_add(F.lit("2024-01-01").cast("date"), F.pmod(number(at), F.lit(SPAN_DAYS)).cast("int") + plus)
    every = hosts.unionByName(paths).unionByName(domains).withColumn("kind", F.pmod(number(1), F.lit(6)) + F.when(F.col("first") == "domain", F.lit(2)).otherwise(F.lit(0)))
    name = F.when(F.col("first") == "allow", F.lit("allow")).when(number(13) % 2 == 0, F.lit("malware")).otherwise(F.lit("spam"))
    listed = every.where("kind < 3").withColumn("list", name)
    parts = [listed.select("list", "pattern", day(5, 0).alias("day"), F.lit(True).alias("active"))]
    parts.append(listed.where("kind < 2").select("list", "pattern", day(5, 40).alias("day"), F.lit(False).alias("active")))
    parts.append(listed.where("kind < 1").select("list", "pattern", day(5, 90).alias("day"), F.lit(True).alias("active")))
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def _sql() -> str:
    url = "^[A-Za-z][A-Za-z0-9+.-]*://"
    number = lambda at: f"CAST('0x' || substr(md5(pattern), {at}, 4) AS INT)"
    day = lambda plus: f"CAST(DATE '2024-01-01' + CAST({number(5)} % {SPAN_DAYS} + {plus} AS INT) AS DATE)"
    entry = lambda kind, plus, on: f"SELECT list, pattern, {day(plus)} AS day, {on} AS active FROM listed WHERE kind < {kind}"
    return f"""
WITH raw AS (SELECT page_id, url, CAST(DATE '2024-01-01' + CAST(page_id % {SPAN_DAYS} AS INT) AS DATE) AS fetched,
  lower(regexp_extract(url, '{url}(?:[^/?#@]*@)?([^/?#:]*)', 1)) AS host, regexp_extract(url, '{url}[^/?#]*/([^/?#]+)', 1) AS step FROM pages),
hosts AS (SELECT DISTINCT host, string_split(host, '.') AS labels FROM raw WHERE host != ''),
pats AS (SELECT host AS pattern, 'spam' AS first FROM hosts UNION SELECT DISTINCT host || '/' || step, 'allow' FROM raw WHERE host != '' AND step != ''
  UNION SELECT p, 'domain' FROM (SELECT unnest(list_transform(range(2, len(labels)), lambda k: array_to_string(labels[k:], '.'))) AS p FROM hosts) WHERE p NOT IN (SELECT host FROM hosts)),
listed AS (SELECT CASE WHEN first = 'allow' THEN 'allow' WHEN {number(13)} % 2 = 0 THEN 'malware' ELSE 'spam' END AS list, pattern, {number(1)} % 6 + CASE WHEN first = 'domain' THEN 2 ELSE 0 END AS kind FROM pats),
entries AS ({entry(3, 0, 1)} UNION ALL {entry(2, 40, 0)} UNION ALL {entry(1, 90, 1)}),
valid AS (SELECT list, pattern, day AS valid_from, coalesce(lead(day) OVER (PARTITION BY list, pattern ORDER BY day), DATE '9999-12-31') AS valid_to, active
  FROM (SELECT list, pattern, day, min(active) AS active FROM entries GROUP BY ALL)),
asked AS (SELECT page_id, url, fetched, unnest(list_distinct(list_concat(
  list_transform(range(1, greatest(len(string_split(host, '.')), 2)), lambda k: array_to_string(string_split(host, '.')[k:], '.')),
  CASE WHEN step != '' THEN [host || '/' || step] ELSE [] END))) AS pattern FROM raw WHERE host != ''),
held AS (SELECT page_id, url, fetched, list, len(string_split_regex(pattern, '[./]')) AS depth FROM asked JOIN valid USING (pattern) WHERE active = 1 AND valid_from <= fetched AND fetched < valid_to),
best AS (SELECT page_id, max(depth) FILTER (list != 'allow') AS b, coalesce(max(depth) FILTER (list = 'allow'), 0) AS a,
  coalesce(string_agg(DISTINCT list, ',' ORDER BY list) FILTER (list != 'allow'), '') AS lists FROM held GROUP BY 1)
SELECT raw.page_id, raw.url, raw.fetched, coalesce(b > a, false) AS blocked, coalesce(lists, '') AS lists FROM raw LEFT JOIN best ON raw.page_id = best.page_id"""


SQL = _sql()
