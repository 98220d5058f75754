"""URL filters: a temporal join of captures with dated block lists.

Entries say what a list decided for a domain from a day on: ``block``, ``allow`` or ``clear`` (no
longer listed).  Sorted by day, each entry holds until the next of its domain: a validity interval.
Every capture is evaluated against the entries in force when it was fetched, for its host and every
parent domain; the longest domain decides.

Only DataFrame functions are used.  Captures are first reduced to distinct (host, day) pairs, so a host
with a third of all captures is judged once a day; verdicts go back by a join on (host, day) that AQE
can split.  Defined cases: a url that is null or has no host matches no entry and is not blocked; a
null day matches nothing; entries of one domain and day: the one whose action sorts last wins;
repeated captures give repeated rows; empty tables give empty results; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

BROADCAST_MOST = 200_000


def host_of(url: Column) -> Column:
    """Lower-case host without user, port and trailing dot; empty if there is none."""
    authority = F.regexp_extract(F.coalesce(url, F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)", 1)
    return F.rtrim(F.regexp_replace(F.regexp_replace(F.lower(authority), "^.*@", ""), ":[0-9]*$", ""), F.lit("."))


def intervals(entries: DataFrame) -> DataFrame:
    """domain, action, since, until (exclusive, null: still in force) of a list of dated entries."""
    one = entries.where("domain is not null and since is not null").groupBy(F.lower("domain").alias("domain"), "since").agg(F.max("action").alias("action"))
    following = F.lead("since").over(Window.partitionBy("domain").orderBy("since"))
    return one.withColumn("until", following).where("action <> 'clear'")


def judge(pages: DataFrame, entries: DataFrame) -> DataFrame:
    """page_id, host, fetched, blocked, rule_domain, rule_since for every capture.

    ``pages``: page_id, url, fetched (date).  ``entries``: domain, action, since (date).
    """
    captures = pages.select("page_id", host_of(F.col("url")).alias("host"), "fetched")
    rules = intervals(entries)
    few = rules.limit(BROADCAST_MOST + 1).count() <= BROADCAST_MOST
    distinct = captures.where("host <> '' and fetched is not null").select("host", "fetched").distinct()
    labels = F.split("host", r"\.")
    parents = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    asked = distinct.select("host", "fetched", F.explode(parents).alias("domain"))
    valid = (F.col("since") <= F.col("fetched")) & (F.col("until").isNull() | (F.col("fetched") < F.col("until")))
    hits = asked.join(F.broadcast(rules) if few else rules, "domain").where(valid)
    best = F.max_by(F.struct("action", "domain", "since"), F.length("domain")).alias("rule")
    verdicts = hits.groupBy("host", "fetched").agg(best)
    return captures.join(verdicts, ["host", "fetched"], "left").select(
        "page_id", "host", F.col("fetched").cast("string").alias("fetched"),
        F.coalesce(F.col("rule.action") == "block", F.lit(False)).alias("blocked"),
        F.col("rule.domain").alias("rule_domain"), F.col("rule.since").cast("string").alias("rule_since"),
    )


#: Captures carry no day in the given table: page ``n`` counts as fetched on day ``n mod 366`` of 2024.
FIRST_DAY, DAYS = "2024-01-01", 366
#: The dated list of the registered query is derived from the hosts that occur, so it grows with them: a number
#: from the digest of a host says whether it is blocked (and cleared later), allowed, or its parent domain blocked,
#: and from which day; every other domain is written in capitals.
BLOCKED, ALLOWED, PARENT, CAPITALS = 3, 7, 5, 2


def dated_entries(pages: DataFrame) -> DataFrame:
    """domain, action, since of the list that the registered query uses."""
    hosts = pages.select(host_of(F.col("url")).alias("host")).where("host <> ''").distinct()
    v = F.conv(F.substring(F.md5("host"), 1, 5), 16, 10).cast("int")
    own = lambda action, day: F.struct(F.col("host").alias("domain"), F.lit(action).alias("action"), day.alias("day"))
    parent = F.struct(F.substring_index("host", ".", -2).alias("domain"), F.lit("block").alias("action"), F.pmod(v, F.lit(300)).alias("day"))
    none = F.array().cast("array<struct<domain:string,action:string,day:int>>")
    when = lambda n, *rows: F.when(F.pmod(v, F.lit(n)) == 0, F.array(*rows)).otherwise(none)
    day = F.pmod(v, F.lit(DAYS))
    rows = F.concat(when(BLOCKED, own("block", day), own("clear", day + F.pmod(v, F.lit(97)) + 1)), when(ALLOWED, own("allow", day)), when(PARENT, parent))
    made = hosts.select(F.explode(rows).alias("e"), (F.pmod(v, F.lit(CAPITALS)) == 0).alias("big"))
    return made.select(F.when(F.col("big"), F.upper("e.domain")).otherwise(F.col("e.domain")).alias("domain"), "e.action", F.date_add(F.lit(FIRST_DAY).cast("date"), F.col("e.day")).alias("since"))


def sql() -> str:
    host = "rtrim(regexp_replace(regexp_replace(lower(regexp_extract(coalesce(url, ''), '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)', 1)), '^.*@', ''), ':[0-9]*$', ''), '.')"
    return f"""WITH captures AS (SELECT page_id, {host} AS host, DATE '{FIRST_DAY}' + CAST(page_id % {DAYS} AS INT) AS fetched FROM pages),
hosts AS (SELECT DISTINCT host, CAST('0x' || substr(md5(host), 1, 5) AS INT) AS v FROM captures WHERE host <> ''),
listed AS (
  SELECT v, host AS domain, 'block' AS action, v % {DAYS} AS day FROM hosts WHERE v % {BLOCKED} = 0
  UNION ALL SELECT v, host, 'clear', v % {DAYS} + v % 97 + 1 FROM hosts WHERE v % {BLOCKED} = 0
  UNION ALL SELECT v, host, 'allow', v % {DAYS} FROM hosts WHERE v % {ALLOWED} = 0
  UNION ALL SELECT v, array_to_string(list_slice(string_split(host, '.'), -2, -1), '.'), 'block', v % 300 FROM hosts WHERE v % {PARENT} = 0),
entries AS (SELECT CASE WHEN v % {CAPITALS} = 0 THEN upper(domain) ELSE domain END AS domain, action, DATE '{FIRST_DAY}' + CAST(day AS INT) AS since FROM listed),
one AS (SELECT lower(domain) AS domain, since, max(action) AS action FROM entries GROUP BY ALL),
rules AS (SELECT * FROM (SELECT *, lead(since) OVER (PARTITION BY domain ORDER BY since) AS until FROM one) WHERE action <> 'clear'),
hits AS (
  SELECT c.page_id, r.*, row_number() OVER (PARTITION BY c.page_id ORDER BY length(r.domain) DESC) AS nth
  FROM captures c JOIN rules r ON (c.host = r.domain OR ends_with(c.host, '.' || r.domain)) AND r.since <= c.fetched AND (r.until IS NULL OR c.fetched < r.until))
SELECT c.page_id, c.host, CAST(c.fetched AS VARCHAR) AS fetched, coalesce(h.action = 'block', false) AS blocked, h.domain AS rule_domain, CAST(h.since AS VARCHAR) AS rule_since
FROM captures c LEFT JOIN hits h ON h.page_id = c.page_id AND h.nth = 1"""


def dated_pages(pages: DataFrame) -> DataFrame:
    day = F.date_add(F.lit(FIRST_DAY).cast("date"), F.pmod("page_id", F.lit(DAYS)).cast("int"))
    return pages.select("page_id", "url", day.alias("fetched"))
