"""URL filters with a dated list: every capture is judged by the entries that were active when it was fetched.

Dated entries (a host pattern, a day, an action) become validity intervals: an entry holds until the next one of its
pattern.  A pattern covers its host and all hosts below it, and the longest active pattern decides.  For each
distinct host the intervals of its suffixes are laid into one timeline without overlaps, so the as-of join from captures
to timelines finds one row at most and needs no aggregate.  DataFrame functions only.

Edge cases: a null or unparsable url has a null host and no verdict; a null fetch time matches nothing; of entries of one
pattern on one day the last action in alphabetical order holds; entries with a null pattern, day or action are ignored;
repeated captures are each answered; an empty list gives every capture the verdict `none`; columns of the captures that are
named like an answer (host, verdict, pattern, listed_since) give way to it, whatever their names' case."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from driftgrid.llm.common import cut

HOST = r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)"
END = "9999-12-31"
ANSWERS = ("host", "verdict", "pattern", "listed_since")


def host_of(url: str):
    h = F.regexp_replace(F.lower(F.regexp_extract(F.col(url), HOST, 1)), r"\.+$", "")
    return F.when(h != "", h)


def intervals(entries: DataFrame) -> DataFrame:
    """(pattern, action, since, until) from (pattern, day, action); `remove` ends an interval and starts none."""
    day = Window.partitionBy("pattern").orderBy("since")
    rows = entries.select(F.lower("pattern").alias("pattern"), F.col("day").cast("date").alias("since"), "action").dropna()
    rows = rows.groupBy("pattern", "since").agg(F.max("action").alias("action"))
    rows = rows.withColumn("until", F.coalesce(F.lead("since").over(day), F.lit(END).cast("date")))
    return rows.filter("action <> 'remove'").select("pattern", "action", "since", "until")


def timelines(hosts: DataFrame, spans: DataFrame) -> DataFrame:
    """(host, since, until, action, pattern) without overlaps, for distinct hosts."""
    label = F.split("host", r"\.")
    suffix = F.transform(F.sequence(F.lit(1), F.size(label)), lambda i: F.array_join(F.slice(label, i, F.size(label)), "."))
    covered = hosts.select("host", F.explode(suffix).alias("pattern")).join(spans, "pattern")
    covered = covered.select("host", "pattern", "action", "since", "until", F.length("pattern").alias("depth"))
    turns = covered.select("host", F.explode(F.array("since", "until")).alias("from_day")).distinct()
    turns = turns.withColumn("to_day", F.lead("from_day").over(Window.partitionBy("host").orderBy("from_day"))).dropna()
    inside = turns.join(covered, "host").filter("since <= from_day and from_day < until")
    best = inside.groupBy("host", "from_day", "to_day").agg(F.max_by(F.struct("action", "pattern", "since"), "depth").alias("b"))
    return best.select("host", "from_day", "to_day", F.col("b.action").alias("action"), F.col("b.pattern").alias("pattern"), F.col("b.since").alias("listed_since"))


def judge(captures: DataFrame, entries: DataFrame, url: str = "url", fetched: str = "fetched") -> DataFrame:
    """The captures' other columns with host, verdict (the action in force, or `none`), pattern and listed_since."""
    given = [c for c in captures.columns if c.lower() not in ANSWERS]
    asked = captures.select(*[F.col(f"`{c}`") for c in given], host_of(url).alias("host"))
    # a table of its own, so that Spark can split a crowded host's captures in the join
    lines = cut(timelines(asked.select("host").dropna().distinct(), intervals(entries)), "timelines")
    lines = lines.select(F.col("host").alias("_h"), F.col("from_day").alias("_f"), F.col("to_day").alias("_t"), F.col("action").alias("_a"), "pattern", "listed_since")
    day = F.col(fetched).cast("date")
    out = asked.join(lines, (F.col("host") == F.col("_h")) & (F.col("_f") <= day) & (day < F.col("_t")), "left")
    return out.withColumn("verdict", F.coalesce("_a", F.lit("none"))).drop("_h", "_f", "_t", "_a")


def fetch_day(page_id: str = "page_id"):
    """The given pages carry no fetch time: a day of 2024 by id."""
    return F.expr(f"date_add(DATE'2024-01-01', CAST(pmod({page_id} * 37, 366) AS INT))")


def dated_list(pages: DataFrame) -> DataFrame:
    """A dated list over the hosts of all pages, by a digest of each host: its own entry or its parent's; most are listed,
    some delisted later, some listed again or allowed within a blocked parent."""
    h = pages.select(host_of("url").alias("host")).dropna().distinct()
    h = h.withColumn("d", F.conv(F.substring(F.md5("host"), 1, 6), 16, 10).cast("long"))
    parent = F.expr("substring(host, instr(host, '.') + 1)")
    h = h.withColumn("pattern", F.when(F.expr("d % 4 = 0"), parent).otherwise(F.col("host")))
    at = lambda days: F.expr(f"date_add(DATE'2024-01-01', CAST({days} AS INT))")
    entry = lambda when, days, action: F.when(F.expr(when), F.struct(at(days).alias("day"), action.alias("action")))
    entries = F.array(  # one scan of the pages
        entry("d % 5 <> 0", "d % 200", F.when(F.expr("d % 7 = 0"), "allow").otherwise("block")),
        entry("d % 3 <> 1", "d % 200 + 20 + d % 90", F.lit("remove")),
        entry("d % 3 = 2", "d % 50 + 310", F.lit("block")))
    return h.select("pattern", F.explode(entries).alias("e")).filter("e is not null").select("pattern", "e.day", "e.action")


def judge_sql() -> str:
    host = f"nullif(regexp_replace(lower(regexp_extract(url, '{HOST}', 1)), '\\.+$', ''), '')"
    return f"""
WITH cap AS (
  SELECT page_id, {host} AS host, CAST(DATE '2024-01-01' + CAST(((page_id * 37) % 366 + 366) % 366 AS INTEGER) AS DATE) AS fetched FROM pages
), h AS (
  SELECT host, CAST('0x' || substr(md5(host), 1, 6) AS BIGINT) AS d FROM (SELECT DISTINCT host FROM cap WHERE host IS NOT NULL)
), p AS (SELECT *, CASE WHEN d % 4 = 0 THEN substr(host, instr(host, '.') + 1) ELSE host END AS pattern FROM h
), entry AS (
  SELECT pattern, CAST(DATE '2024-01-01' + CAST(d % 200 AS INTEGER) AS DATE) AS day, CASE WHEN d % 7 = 0 THEN 'allow' ELSE 'block' END AS action FROM p WHERE d % 5 <> 0
  UNION ALL SELECT pattern, DATE '2024-01-01' + CAST(d % 200 + 20 + d % 90 AS INTEGER), 'remove' FROM p WHERE d % 3 <> 1
  UNION ALL SELECT pattern, DATE '2024-01-01' + CAST(d % 50 + 310 AS INTEGER), 'block' FROM p WHERE d % 3 = 2
), one AS (SELECT pattern, day AS since, max(action) AS action FROM entry GROUP BY ALL
), span AS (SELECT *, coalesce(lead(since) OVER (PARTITION BY pattern ORDER BY since), DATE '{END}') AS until FROM one
), hit AS (
  SELECT c.page_id, s.*, row_number() OVER (PARTITION BY c.page_id ORDER BY length(s.pattern) DESC) AS rk
  FROM cap c JOIN span s ON s.action <> 'remove' AND (c.host = s.pattern OR ends_with(c.host, '.' || s.pattern)) AND s.since <= c.fetched AND c.fetched < s.until
)
SELECT c.page_id, c.host, CAST(c.fetched AS VARCHAR) AS fetched, coalesce(t.action, 'none') AS verdict, t.pattern, CAST(t.since AS VARCHAR) AS listed_since
FROM cap c LEFT JOIN hit t ON t.page_id = c.page_id AND t.rk = 1"""
