"""URL rules by a sort-merge range join on reversed-host keys; DataFrame functions only.

A rule is a host and a path prefix. The key of a rule is its host's labels in reverse order, then the path; the
urls that it fits have a key that starts so, for one of their host suffixes, which is an interval
of the byte order. Rules of one host nest or are disjoint. Sorted, their interval ends are swept with a
stack, which tells for each stretch between two ends the innermost rule. A second sweep, over urls and
ends together in key order, gives each url the stretch that it stands in. Hosts with very many urls are
swept in up to `salts` parts, each with a copy of the host's rules. Among the suffixes of a host the longest
rule (host and path) wins, then the longest host.

Null url or one without "://": host and path are empty, no rule. Repeated rows come back as often as
they came. Two rules with the same host and path: block wins. Rules with a null are passed over; no rules: every url gets `default`.
An empty table of pages gives no rows. Extra columns are ignored, whatever their names. Long urls are compared whole.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import parallelism, read_table

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: The rules of the registered query.
RULES = [("allow", "org", "/"), ("block", "example.org", "/es/"), ("block", "example.org", "/en/1"), ("allow", "com", "/fr/"), ("block", "com", "/de/")]


def rule_table(spark: SparkSession, rules: list[tuple[str, str, str]]) -> DataFrame:
    """(verdict, host, path) rules as a table."""
    if not rules:
        return spark.sql("select '' as verdict, '' as host, '' as path where false")
    rows = ", ".join("(" + ", ".join("'" + x.replace("\\", "\\\\").replace("'", "\\'") + "'" for x in r) + ")" for r in rules)
    return spark.sql(f"select * from values {rows} as t(verdict, host, path)")


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host (A-Z in lower case) and path."""
    at = F.locate("://", F.coalesce(url, F.lit("")))
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise("")
    return F.translate(F.regexp_extract(rest, "^([^/?#]*)", 1), _UPPER, _LOWER), F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)


def _reversed_labels(host: Column) -> Column:
    return F.reverse(F.split(host, "\\."))


def _stretches(rules: DataFrame) -> DataFrame:
    """(area, key, top): from this key on, up to the next one of the area, `top` is the innermost rule."""
    rules = rules.filter("host is not null and path is not null and verdict is not null").groupBy("host", "path").agg(F.max("verdict").alias("verdict"))
    area = F.concat_ws(".", _reversed_labels(F.col("host")))
    key = F.concat(area, "path").cast("binary")
    rule = F.struct(F.concat("host", "path").alias("rule"), "verdict", F.length("host").alias("host_length"))
    ends = F.array(F.struct(key.alias("key"), F.lit(1).alias("opens"), rule.alias("rule")), F.struct(F.concat(key, F.unhex(F.lit("FF"))).alias("key"), F.lit(-1).alias("opens"), rule.alias("rule")))
    ends = rules.select(area.alias("area"), F.explode(ends).alias("end")).select("area", "end.*")
    # The stack of active rules: its height runs along the sorted ends, and its top is the last rule that was opened at this height.
    sweep = Window.partitionBy("area").orderBy("key").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    ends = ends.withColumn("height", F.sum("opens").over(sweep))
    level = Window.partitionBy("area", "height").orderBy("key").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    top = F.last(F.when(F.col("opens") == 1, F.col("rule")), ignorenulls=True).over(level)
    return ends.select("area", "key", top.alias("top"))


def judge(pages: DataFrame, rules: DataFrame, *, id_col: str = "page_id", url_col: str = "url", default: str = "allow", salts: int | None = None, per_part: int = 2_000) -> DataFrame:
    """page id, host, path, rule and verdict of every row; rules: (verdict, host, path). per_part: urls of a host that are swept together, at least."""
    salts = salts or 4 * parallelism(pages.sparkSession)
    host, path = url_parts(F.col("_url"))
    once = pages.select(F.col(id_col).alias("_id"), F.col(url_col).alias("_url")).groupBy("_id", "_url").agg(F.count("*").alias("_n"))
    once = once.select("_id", "_url", "_n", host.alias("host"), path.alias("path"))
    areas = rules.filter("host is not null and path is not null and verdict is not null").select(F.concat_ws(".", _reversed_labels(F.col("host"))).alias("area")).distinct()
    deepest = rules.agg(F.max(F.size(F.split("host", "\\.")))).first()[0] or 0

    labels = _reversed_labels(F.col("host"))
    suffixes = F.transform(F.sequence(F.lit(1), F.least(F.size(labels), F.lit(max(deepest, 1)))), lambda k: F.concat_ws(".", F.slice(labels, F.lit(1), k)))
    keyed = once.select("*", F.explode(suffixes).alias("area")).join(areas, "area", "left_semi")
    # An area's rules go to as many parts as its urls fill; counts are a row for each area.
    sizes = keyed.groupBy("area").agg(F.least(F.lit(salts), F.ceil(F.count("*") / per_part)).cast("int").alias("parts"))
    keyed = keyed.join(sizes, "area").withColumn("salt", F.pmod(F.xxhash64("_id", "_url"), "parts").cast("int")).drop("parts")
    urls = keyed.select("area", "salt", F.concat("area", "path").cast("binary").alias("key"), F.lit(1).alias("kind"), F.lit(None).cast("struct<top:struct<rule:string,verdict:string,host_length:int>>").alias("event"), "_id", "_url", "_n", "host", "path")
    nothing = [F.lit(None).cast(t).alias(c) for c, t in urls.select("_id", "_url", "_n", "host", "path").dtypes]
    events = _stretches(rules).join(sizes, "area").select("area", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("salt"), "key", F.lit(0).alias("kind"), F.struct("top").alias("event"), *nothing)
    order = Window.partitionBy("area", "salt").orderBy("key", "kind").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    swept = urls.unionByName(events).withColumn("at", F.last("event", ignorenulls=True).over(order)).filter("kind = 1")
    fits = swept.select("_id", "_url", "_n", "host", "path", F.col("at.top").alias("top"))
    plain = once.select("_id", "_url", "_n", "host", "path", F.lit(None).cast("struct<rule:string,verdict:string,host_length:int>").alias("top"))
    rank = F.struct(F.coalesce(F.length("top.rule"), F.lit(-1)), F.coalesce(F.col("top.host_length"), F.lit(-1)))
    best = fits.unionByName(plain).groupBy("_id", "_url").agg(F.max("_n").alias("_n"), F.first("host").alias("host"), F.first("path").alias("path"), F.max(F.struct(rank.alias("rank"), "top")).alias("best"))
    result = best.select(F.col("_id").alias(id_col), "host", "path", F.col("best.top.rule").alias("rule"), F.coalesce("best.top.verdict", F.lit(default)).alias("verdict"), "_n")
    return result.withColumn("_copy", F.explode(F.sequence(F.lit(1).cast("bigint"), "_n"))).drop("_n", "_copy")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(read_table(spark, sf_dir, "pages"), rule_table(spark, RULES))


ORACLE = """
WITH parts AS (
  SELECT page_id, CASE WHEN strpos(coalesce(url, ''), '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages
), split AS (
  SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path, row_number() OVER () AS row_id FROM parts
), rules(verdict, host, path) AS (
  VALUES ('allow', 'org', '/'), ('block', 'example.org', '/es/'), ('block', 'example.org', '/en/1'), ('allow', 'com', '/fr/'), ('block', 'com', '/de/')
), fits AS (
  SELECT s.row_id, arg_max(r.host || r.path, length(r.host || r.path)) AS rule, arg_max(r.verdict, length(r.host || r.path)) AS verdict
  FROM split s JOIN rules r ON (s.host = r.host OR ends_with(s.host, '.' || r.host)) AND starts_with(s.path, r.path) GROUP BY s.row_id
)
SELECT s.page_id, s.host, s.path, f.rule, coalesce(f.verdict, 'allow') AS verdict FROM split s LEFT JOIN fits f USING (row_id)
"""
