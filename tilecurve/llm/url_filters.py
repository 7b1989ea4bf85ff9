"""URL filters with dated lists.

A list is a set of dated entries (pattern, listed_on, action); a pattern is a host or a parent
domain.  Successive entries of a pattern become validity intervals [valid_from, valid_to), and
an as-of join gives every capture the interval that held when it was fetched, of the most
specific pattern that matches its host.

Entries with a null pattern, date or action are ignored; of several entries of one pattern on
one date the alphabetically last action holds.  Captures with a null or host-less url, or a
null fetch time, get the verdict 'none'.  Every parent domain of two labels or more is probed,
so a host of any length is judged; the most specific match is the longest pattern, and two
patterns of one length cannot both match a host.  Numeric (IPv4) hosts have no parents, and
IPv6 hosts in brackets stand for themselves.  Repeated captures are evaluated once and returned as often as they
came.  Columns of other names are ignored; urls are read whole, however long.  Empty lists and
tables are allowed.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tilecurve.llm.common import table

EPOCH = "2024-01-01"


def host_of(url: Column) -> Column:
    """The lower-case host of a url, without user, port and final dot; null if there is none."""
    host = F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?(\[[^\]/?#]+\]|[^/?#:@\[\]]+)", 1)
    return F.nullif(F.regexp_replace(F.lower(host), r"\.$", ""), F.lit(""))


#: numeric addresses: their labels are no domains
ADDRESS = r"^([0-9]+(\.[0-9]+)*|\[.*)$"


def suffixes(host: Column) -> Column:
    """The host and all its parent domains of two labels or more; an address has none."""
    labels = F.split(host, r"\.")
    n = F.size(labels)
    longer = F.when(
        (n > 2) & ~host.rlike(ADDRESS),
        F.transform(F.sequence(F.lit(1), n - 1), lambda k: F.array_join(F.slice(labels, k, n), ".")),
    ).otherwise(F.array(host))
    return F.array_distinct(F.concat(F.array(host), longer))


def validity_intervals(entries: DataFrame) -> DataFrame:
    """pattern, action, valid_from, valid_to (null: still valid); entries that repeat the action held merge."""
    dated = (
        entries.where("pattern IS NOT NULL AND listed_on IS NOT NULL AND action IS NOT NULL")
        .groupBy(F.lower("pattern").alias("pattern"), "listed_on")
        .agg(F.max("action").alias("action"))
    )
    by = Window.partitionBy("pattern").orderBy("listed_on")
    changed = dated.withColumn("held", F.lag("action").over(by)).where(~F.col("action").eqNullSafe(F.col("held")))
    return changed.select("pattern", "action", F.col("listed_on").alias("valid_from"), F.lead("listed_on").over(by).alias("valid_to"))


def as_of(captures: DataFrame, intervals: DataFrame) -> DataFrame:
    """captures: page_id, url, fetched_on.  Returns page_id, host, fetched_on, verdict, pattern, valid_from, valid_to.

    The join is on the pattern with the interval as residual, so a host with a third of all
    captures is split by Spark's skew handling; intervals of a pattern do not overlap, so a
    capture meets one row for each of its few patterns at most.
    """
    once = captures.groupBy("page_id", "url", "fetched_on").agg(F.count("*").alias("copies"))
    keyed = once.withColumn("host", host_of(F.col("url")))
    probes = keyed.where("host IS NOT NULL AND fetched_on IS NOT NULL").select(
        "page_id", "url", "fetched_on", F.explode(suffixes(F.col("host"))).alias("pattern")
    )
    met = probes.join(intervals, "pattern").where("fetched_on >= valid_from AND (valid_to IS NULL OR fetched_on < valid_to)")
    chosen = met.groupBy("page_id", "url", "fetched_on").agg(
        F.max(F.struct(F.length("pattern").alias("specific"), "pattern", "action", "valid_from", "valid_to")).alias("hit")
    )
    on = [F.col(f"k.{c}").eqNullSafe(F.col(f"c.{c}")) for c in ("page_id", "url", "fetched_on")]
    full = keyed.alias("k").join(chosen.alias("c"), on, "left")
    return full.select(
        F.col("k.page_id").alias("page_id"),
        F.col("k.host").alias("host"),
        F.col("k.fetched_on").alias("fetched_on"),
        F.coalesce(F.col("hit.action"), F.lit("none")).alias("verdict"),
        F.col("hit.pattern").alias("pattern"),
        F.col("hit.valid_from").alias("valid_from"),
        F.col("hit.valid_to").alias("valid_to"),
        F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("copy"),
    ).drop("copy")


def _number(c: Column, at: int) -> Column:
    return F.conv(F.substring(F.md5(c), at, 6), 16, 10).cast("long")


def dated_captures(pages: DataFrame) -> DataFrame:
    """The pages table has no fetch time; the day comes from the digest of page_id."""
    day = _number(F.coalesce(F.col("page_id").cast("string"), F.lit("")), 1) % 120
    return pages.select("page_id", "url", F.date_add(F.lit(EPOCH).cast("date"), day.cast("int")).alias("fetched_on"))


def derived_list(pages: DataFrame) -> DataFrame:
    """Dated entries for the hosts and parent domains seen, by the digest of the pattern.

    Every pattern but a quarter is blocked for a while; half of those come back later; parent
    domains carry an allowance instead.
    """
    seen = pages.select(host_of(F.col("url")).alias("host")).distinct().where("host IS NOT NULL")
    labelled = seen.select("host", F.explode(suffixes(F.col("host"))).alias("pattern"))
    patterns = labelled.groupBy("pattern").agg(F.max(F.col("pattern") == F.col("host")).alias("is_host"))
    k = _number(F.col("pattern"), 1)
    start = (k % 60).cast("int")
    length = (F.lit(10) + _number(F.col("pattern"), 7) % 40).cast("int")
    action = F.when(F.col("is_host"), F.lit("block")).otherwise(F.lit("allow"))
    first = F.lit(EPOCH).cast("date")
    changes = F.array(
        F.struct(F.date_add(first, start).alias("listed_on"), action.alias("action")),
        F.struct(F.date_add(first, start + length).alias("listed_on"), F.lit("none").alias("action")),
        F.struct(F.date_add(first, F.when(k % 2 == 0, F.lit(110))).alias("listed_on"), action.alias("action")),
    )
    return patterns.where(k % 4 != 0).select("pattern", F.explode(changes).alias("e")).select("pattern", "e.listed_on", "e.action")


def op2_temporal_list_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return as_of(dated_captures(pages), validity_intervals(derived_list(pages)))


_SQL = f"""
WITH p AS (SELECT page_id, url, nullif(regexp_replace(lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?(\\[[^\\]/?#]+\\]|[^/?#:@\\[\\]]+)', 1)), '\\.$', ''), '') AS host,
  DATE '{EPOCH}' + CAST(CAST('0x' || substr(md5(coalesce(CAST(page_id AS VARCHAR), '')), 1, 6) AS BIGINT) % 120 AS INTEGER) AS fetched_on FROM pages),
y AS (SELECT host, string_split(host, '.') AS labels FROM (SELECT DISTINCT host FROM p WHERE host IS NOT NULL)),
x AS (SELECT host, host AS pattern FROM y UNION SELECT host, array_to_string(list_slice(labels, k, len(labels)), '.')
  FROM (SELECT host, labels, unnest(range(2, len(labels))) AS k FROM y WHERE NOT regexp_full_match(host, '[0-9]+(\\.[0-9]+)*|\\[.*'))),
pat AS (SELECT pattern, max(CAST(pattern = host AS INTEGER)) AS is_host, CAST('0x' || substr(md5(pattern), 1, 6) AS BIGINT) AS a, CAST('0x' || substr(md5(pattern), 7, 6) AS BIGINT) AS b FROM x GROUP BY pattern),
act AS (SELECT *, CASE WHEN is_host = 1 THEN 'block' ELSE 'allow' END AS act FROM pat WHERE a % 4 <> 0),
ent AS (SELECT pattern, DATE '{EPOCH}' + CAST(a % 60 AS INTEGER) AS d, act FROM act
  UNION ALL SELECT pattern, DATE '{EPOCH}' + CAST(a % 60 + 10 + b % 40 AS INTEGER), 'none' FROM act
  UNION ALL SELECT pattern, DATE '{EPOCH}' + 110, act FROM act WHERE a % 2 = 0),
one AS (SELECT pattern, d, max(act) AS act FROM ent GROUP BY 1, 2),
iv AS (SELECT pattern, act, d AS valid_from, lead(d) OVER (PARTITION BY pattern ORDER BY d) AS valid_to FROM one),
hit AS (SELECT p.page_id, iv.*, row_number() OVER (PARTITION BY p.page_id ORDER BY length(iv.pattern) DESC) AS rn FROM p JOIN x ON x.host = p.host JOIN iv ON iv.pattern = x.pattern AND fetched_on >= valid_from AND (valid_to IS NULL OR fetched_on < valid_to))
SELECT p.page_id, p.host, p.fetched_on, coalesce(act, 'none') AS verdict, pattern, valid_from, valid_to FROM p LEFT JOIN hit ON hit.page_id IS NOT DISTINCT FROM p.page_id AND rn = 1"""

QUERIES = {"op2_temporal_list_join": op2_temporal_list_join}
SQL = {"op2_temporal_list_join": _SQL}
