"""URL filter with dated lists, in DataFrame functions only.

List entries (key, action, time) become validity intervals: an entry holds from its time
to that of the key's next entry; ``remove`` ends the one before it. A key is ``d:`` and a
domain (which covers its subdomains) or ``p:`` and a host with leading path segments.
Each capture gives the keys that could match it, no longer than the longest key counted
in the list, and an as-of join finds those active at its fetch time. The longest key
decides; at equal length deny.

A hot host doesn't gather its captures in one task: the list side is broadcast when its
counted intervals fit, and joined with salted keys, the list copied to each salt, where
they don't. Null or unparseable URLs match nothing and are kept (verdict ``keep``). An
entry repeated at the same time counts once; of different actions at one time deny
stands over allow and allow over remove. Captures that repeat are judged one by one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

BROADCAST_INTERVALS = 500_000
SALTS = 32


def url_host(url: Column) -> Column:
    return F.lower(F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]+)", 1))


def url_path(url: Column) -> Column:
    return F.regexp_extract(url, r"^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*(/[^?#]*)", 1)


def capture_keys(url: Column, labels: Column | int, segments: Column | int) -> Column:
    """Keys that could match a list whose longest keys have so many labels and segments:
    the host's last 1 to ``labels`` labels, and 1 to ``segments`` leading path segments."""
    none = F.array().cast("array<string>")
    up_to = lambda n, key: F.when(n >= 1, F.transform(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), key)).otherwise(none)
    host = url_host(url)
    names = F.split(host, r"\.")
    steps = F.filter(F.split(url_path(url), "/"), lambda s: s != "")
    domains = up_to(F.least(F.size(names), F.lit(labels)), lambda k: F.concat(F.lit("d:"), F.array_join(F.slice(names, F.size(names) - k + 1, k), ".")))
    paths = up_to(F.least(F.size(steps), F.lit(segments)), lambda k: F.concat(F.lit("p:"), host, F.lit("/"), F.array_join(F.slice(steps, 1, k), "/")))
    return F.when(host != "", F.concat(domains, paths)).otherwise(none)


def longest_keys(key: Column) -> list[Column]:
    """Aggregates: the most labels of a domain key and the most segments of a path key."""
    most = lambda mark, n: F.coalesce(F.max(F.when(F.startswith(key, F.lit(mark)), n)), F.lit(0))
    return [most("d:", F.size(F.split(key, r"\."))).alias("labels"), most("p:", F.size(F.split(key, "/")) - 1).alias("segments")]


def validity(entries: DataFrame) -> DataFrame:
    """(list_key, action, valid_from, valid_to) of dated entries (list_key, action, at)."""
    strength = F.when(F.col("action") == "deny", 3).when(F.col("action") == "allow", 2).otherwise(1)
    at_once = entries.where("list_key is not null and at is not null").groupBy("list_key", "at").agg(F.max(F.struct(strength.alias("s"), F.col("action").alias("action")))["action"].alias("action"))
    spans = at_once.withColumn("valid_to", F.lead("at").over(W.partitionBy("list_key").orderBy("at")))
    return spans.where("action <> 'remove'").select("list_key", "action", F.col("at").alias("valid_from"), "valid_to")


def filter_captures(captures: DataFrame, entries: DataFrame, key: str = "page_id", url: str = "url", at: str = "fetched_at") -> DataFrame:
    """(key, url, at, verdict, rule): verdict ``deny``, ``allow`` or ``keep`` (no entry active)."""
    spans = validity(entries)
    counted = spans.agg(F.count("*").alias("n"), *longest_keys(F.col("list_key"))).first()
    fits = counted["n"] <= BROADCAST_INTERVALS
    rows = captures.select(key, url, at)
    # the as-of join runs on distinct (keys, time), so that repeated captures cost once
    asked = rows.select(F.explode(capture_keys(F.col(url), counted["labels"], counted["segments"])).alias("list_key"), F.col(url).alias("__url"), F.col(at).alias("__at"))
    if fits:
        hit = asked.join(F.broadcast(spans), "list_key")
    else:
        salted = asked.withColumn("__salt", F.pmod(F.xxhash64("__url", "__at"), F.lit(SALTS)).cast("int"))
        copies = spans.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        hit = salted.join(copies, ["list_key", "__salt"])
    active = hit.where((F.col("valid_from") <= F.col("__at")) & (F.col("valid_to").isNull() | (F.col("__at") < F.col("valid_to"))))
    weight = F.struct(F.char_length("list_key").alias("n"), (F.col("action") == "deny").alias("deny"), F.col("list_key").alias("rule"), F.col("action").alias("action"))
    best = active.groupBy("__url", "__at").agg(F.max(weight).alias("best"))
    joined = rows.join(best, rows[url].eqNullSafe(best["__url"]) & rows[at].eqNullSafe(best["__at"]), "left")
    return joined.select(key, url, at, F.coalesce("best.action", F.lit("keep")).alias("verdict"), F.col("best.rule").alias("rule"))
