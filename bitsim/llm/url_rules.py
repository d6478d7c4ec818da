"""URL filters by a sort-merge range join over reversed-host keys (DataFrame functions only).

A rule is (verdict, host, path): it fits a url whose host is the rule's host or a subdomain of it
and whose path starts with the rule's path. Written as a reversed-host key (``org.example.``) all
hosts under a rule are one interval of the sorted keys, and all paths under a rule's path are one
interval of the sorted paths, so both tests are the same range join. Each is one sorted sweep: the
intervals' begin and end events are merged with the urls' keys in one window order, and the stack
of open intervals is kept as one column for each nesting level (the last push or pop of a level is
its state). The first sweep gives each url the stack of rule hosts above it; one further sweep per
level finds the deepest path of that host. The longest fitting rule (host and path
together) wins, of equally long ones the one with the longer host.

A sweep is partitioned by (top label or rule host, salt): urls are dealt over the salts, and only
the rules' events are repeated for each salt, so one host may hold any share of the rows.

Defined results: a null url or one without ``://`` has empty host and path and fits no rule; a url
that fits no rule gets the ``default`` verdict and a null rule; repeated rows stay repeated; other
columns of the input are neither read nor returned; an empty input gives an empty result. Of rules
with equal (host, path) the verdict that sorts last (``block`` before ``allow`` in strictness) holds.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

def split_url(url: Column) -> tuple[Column, Column]:
    """(host, path): host after the first ``://``, A-Z lower-cased; path up to ``?``, ``#`` or the end."""
    url = F.coalesce(url, F.lit(""))
    at = F.locate("://", url)
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    host = F.regexp_extract(rest, r"(?s)^([^/?#]*)", 1)
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return F.translate(host, upper, upper.lower()), F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)


def host_key(host: Column) -> Column:
    """Reversed-host key: ``www.example.org`` -> ``org.example.www.``; the empty host keeps an empty key."""
    labels = F.concat(F.array_join(F.reverse(F.split(host, r"\.")), "."), F.lit("."))
    return F.when(host == "", F.lit("")).otherwise(labels)


def top_label(host: Column) -> Column:
    return F.regexp_extract(host, r"(?s)([^.]*)$", 1)


def _events(intervals: DataFrame, group: str, prefix: str, payload: str) -> DataFrame:
    """Push and pop events of the intervals of all strings with a prefix, with their nesting level.

    Keys are bytes: ``prefix`` and ``prefix`` + 0xFF, which no UTF-8 text reaches.
    """
    low = F.encode(F.col(prefix), "utf-8")
    both = F.array(
        F.struct(low.alias("key"), F.lit(0).alias("kind"), F.lit(1).alias("step")),
        F.struct(F.concat(low, F.unhex(F.lit("FF"))).alias("key"), F.lit(2).alias("kind"), F.lit(-1).alias("step")),
    )
    rows = intervals.select(F.col(group).alias("grp"), F.col(payload).alias("payload"), F.explode(both).alias("e"))
    order = Window.partitionBy("grp").orderBy("e.key", "e.kind").rowsBetween(Window.unboundedPreceding, 0)
    opened = F.sum("e.step").over(order)
    return rows.select("grp", "payload", "e.key", "e.kind", "e.step", F.when(F.col("e.step") > 0, opened).otherwise(opened + 1).alias("level"))


def sweep(points: DataFrame, group: str, key: str, intervals: DataFrame, iv_group: str, iv_prefix: str, iv_payload: str, salt: Column, salts: int, levels: int, out: str) -> DataFrame:
    """Adds array column ``out``: payloads of the intervals open at each point's key, outermost first.

    Intervals are prefixes, distinct within their group, nested at most ``levels`` deep.
    """
    names = points.columns
    events = _events(intervals, iv_group, iv_prefix, iv_payload)
    shape = points.schema
    merged = points.select(
        F.struct(*names).alias("row"), F.col(group).alias("grp"), F.encode(F.col(key), "utf-8").alias("key"),
        F.lit(1).alias("kind"), salt.cast("int").alias("salt"), F.lit(None).cast("int").alias("level"), F.lit(None).cast("int").alias("step"), F.lit(None).cast("string").alias("payload"),
    ).unionByName(
        events.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1)))).withColumn("row", F.lit(None).cast(shape)).withColumn("level", F.col("level").cast("int"))
    )
    order = Window.partitionBy("grp", "salt").orderBy("key", "kind").rowsBetween(Window.unboundedPreceding, 0)
    for n in range(1, levels + 1):
        touched = F.when(F.col("level") == n, F.struct(F.when(F.col("step") > 0, F.col("payload")).alias("payload")))
        merged = merged.withColumn(f"open_{n}", F.last(touched, ignorenulls=True).over(order))
    stack = F.array(*(F.col(f"open_{n}.payload") for n in range(1, levels + 1)))
    return merged.where("kind = 1").select("row.*", F.filter(stack, lambda x: x.isNotNull()).alias(out))


def nesting(prefixes: list[str]) -> int:
    """Largest number of prefixes in the list that are prefixes of one of them."""
    deepest, stack = 0, []
    for p in sorted(set(prefixes)):
        while stack and not p.startswith(stack[-1]):
            stack.pop()
        stack.append(p)
        deepest = max(deepest, len(stack))
    return deepest


def apply_url_rules(pages: DataFrame, rules: list[tuple[str, str, str]], id_col: str = "page_id", url_col: str = "url", default: str = "allow", salts: int | None = None) -> DataFrame:
    """(id, host, path, rule, verdict) for each row of ``pages``; ``rules``: (verdict, host, path) triples."""
    spark = pages.sparkSession
    salts = salts or max(16, int(spark.conf.get("spark.sql.shuffle.partitions")))
    host, path = split_url(F.col(url_col))
    urls = pages.select(F.col(id_col), host.alias("host"), path.alias("path"))
    urls = urls.withColumn("salt_of", F.pmod(F.xxhash64(id_col, "host", "path"), F.lit(salts)).cast("int")).withColumn("top", top_label(F.col("host"))).withColumn("hkey", host_key(F.col("host")))
    known: dict[tuple[str, str], str] = {}
    for verdict, h, p in sorted(rules):
        known[h, p] = verdict
    table = spark.createDataFrame([(h, p, v) for (h, p), v in known.items()], "host string, path string, verdict string")
    hosts = table.select("host").distinct().select("host", top_label(F.col("host")).alias("top"), host_key(F.col("host")).alias("hkey"))
    keys = [".".join(reversed(h.split("."))) + "." for h, _ in known]
    levels = nesting(keys)
    found = sweep(urls, "top", "hkey", hosts, "top", "hkey", "host", F.col("salt_of"), salts, levels, "hosts") if known else urls.withColumn("hosts", F.array().cast("array<string>"))
    by_host: dict[str, list[str]] = {}
    for h, p in known:
        by_host.setdefault(h, []).append(p)
    paths = max(map(nesting, by_host.values()), default=0)
    rule_rows = table.select("host", "path", F.concat_ws("\n", "verdict", "host", "path").alias("payload"))
    found = found.withColumn("best", F.lit(None).cast("string"))
    for n in range(levels):
        found = found.withColumn("at", F.try_element_at("hosts", F.lit(n + 1)))
        found = sweep(found, "at", "path", rule_rows, "host", "path", "payload", F.col("salt_of"), salts, paths, "open")
        here = F.try_element_at("open", F.lit(-1))
        rule_length = lambda c: F.length(F.substring_index(c, "\n", -2))
        found = found.withColumn("best", F.when(F.col("best").isNull() | (rule_length(here) >= rule_length(F.col("best"))), F.coalesce(here, F.col("best"))).otherwise(F.col("best"))).drop("open", "at")
    parts = F.split("best", "\n")
    return found.select(
        F.col(id_col), "host", "path", F.concat(parts[1], parts[2]).alias("rule"),
        F.coalesce(parts[0], F.lit(default)).alias("verdict"),
    )
