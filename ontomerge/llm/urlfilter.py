"""URL filters with dated lists.

Entries of a list (scope, key, action, date) become validity intervals: an entry holds until the next one for its key.
A capture asks for the keys of its URL, host suffixes and a path prefix, and meets for each the interval in force at
the time of the fetch. Intervals and captures are joined on key and month, so that a host with a third of all captures,
or a key with a long history, is dealt to many tasks; within a month the join keeps the interval that holds at the time.
The months come from the captures: an interval is written for those months only in which its key is asked for, so any
date is matched and an open end or a stray year costs nothing. Both sides of the join are plain shuffles, so that Spark
splits the captures of a hot key and month further where they are many.
The most specific key decides: path prefix, then the longest host suffix. DataFrame code only.

Defined cases: a null URL, one without a host, or a null time matches nothing and is allowed; several entries of a key
on one day count as the last in the order of actions (allow, block, clear); `clear` ends what held; an entry holds from the
start of its day (UTC); repeated captures each get a row; empty tables give no rows or no matches; extra columns of the
captures are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

FAR = "9999-12-31"
ACTIONS = ("allow", "block", "clear")


def host_of(url: Column) -> Column:
    """Lower-case host without port and user, empty where there is none."""
    return F.lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://([^/?#@]*@)?([^/?#:]+)", 2))


def keys_of(url: Column, host: Column) -> Column:
    """Structs (rank, scope, key), the more specific the higher the rank: suffixes of two labels and more, then host/segment."""
    labels = F.split(host, r"\.")
    suffix = F.transform(F.sequence(F.lit(2), F.greatest(F.size(labels), F.lit(2))), lambda n: F.struct(n.alias("rank"), F.when(n == F.size(labels), F.lit("host")).otherwise(F.lit("domain")).alias("scope"), F.array_join(F.slice(labels, F.greatest(-n, -F.size(labels)), n), ".").alias("key")))
    segment = F.regexp_extract(F.coalesce(url, F.lit("")), r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]+/([^/?#]+)", 1)
    path = F.array(F.struct(F.lit(1000).alias("rank"), F.lit("prefix").alias("scope"), F.concat(host, F.lit("/"), segment).alias("key")))
    return F.when(host == "", F.array().cast("array<struct<rank:int,scope:string,key:string>>")).when(segment == "", suffix).otherwise(F.concat(suffix, path))


def intervals(entries: DataFrame) -> DataFrame:
    """(key, action, valid_from, valid_to): dates, the end not included. A key's history is at most one row a day."""
    daily = entries.where("key is not null and listed_on is not null").groupBy(F.lower("key").alias("key"), "listed_on").agg(F.max("action").alias("action"))
    until = F.lead("listed_on").over(Window.partitionBy("key").orderBy("listed_on"))
    spans = daily.select("key", "action", F.col("listed_on").alias("valid_from"), F.coalesce(until, F.lit(FAR).cast("date")).alias("valid_to"))
    return spans.where("action <> 'clear'")


def by_month(spans: DataFrame, asked: DataFrame) -> DataFrame:
    """Intervals once for each month that they share with the months in which their key is asked for (key, month)."""
    months = asked.where("month is not null").select("key", "month").distinct()
    met = months.join(spans, "key").where("valid_from <= last_day(month) and valid_to > month")
    return met.select("key", "month", "action", "valid_from", "valid_to")


def judged(captures: DataFrame, entries: DataFrame) -> DataFrame:
    """One row per capture (page_id, url, fetched_at): page_id, host, scope, key, action, listed_on, allowed."""
    host = host_of(F.col("url"))
    asked = captures.select(F.monotonically_increasing_id().alias("row"), "page_id", "url", "fetched_at").withColumn("host", host)
    asked = asked.select("row", "page_id", "host", "fetched_at", F.explode_outer(keys_of(F.col("url"), F.col("host"))).alias("k"))
    asked = asked.select("row", "page_id", "host", "fetched_at", "k.rank", "k.scope", "k.key", F.trunc(F.col("fetched_at").cast("date"), "month").alias("month"))
    spans = by_month(intervals(entries), asked)
    day = F.col("fetched_at").cast("date")
    asof = (F.col("valid_from") <= day) & (day < F.col("valid_to"))
    met = asked.alias("a").join(spans.alias("s"), (F.col("a.key") == F.col("s.key")) & (F.col("a.month") == F.col("s.month")) & asof, "left")
    found = F.when(F.col("action").isNotNull(), F.struct("rank", "scope", F.col("a.key").alias("key"), "action", "valid_from"))
    best = met.groupBy("row", "page_id", "host").agg(F.max(found).alias("m"))
    return best.select(
        "page_id", F.nullif("host", F.lit("")).alias("host"), "m.scope", "m.key", "m.action", F.date_format("m.valid_from", "yyyy-MM-dd").alias("listed_on"),
        (F.coalesce("m.action", F.lit("allow")) == "allow").alias("allowed"),
    )
