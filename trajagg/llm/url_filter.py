"""URL rules as a sort-merge range join over reversed-host keys.

A host becomes the key ``label.label. ... .`` with its labels reversed and a closing dot, so that a rule's host and all its
subdomains are one interval of keys: from the rule's own key to the same key with its last dot raised to ``/``.
Those intervals nest or are disjoint.  A sweep over the sorted keys therefore needs the stack of open rules only, and
that stack changes at interval ends only: each rule host yields two boundary rows that carry the stack valid from there on.
The sweep takes the last boundary at or before each url; among the rules of its stack whose path opens the url's path,
the longest one (host and path together, then the longer host, then text order) decides.

Urls and boundaries are sorted together by ranges of the key; equal keys are dealt on by a hash of the url's row, so that a host with a third of all
urls is many runs.  Each run is swept by itself and starts with the last stack of the runs before it (a window over a row for each run), so boundaries stand
once, however many there are.  All of it is DataFrame code on the JVM.

Edge cases: a null url or one without ``://`` has an empty host and path, fits no rule and gets the default verdict, as does an
empty host; rules with an empty host fit no url; repeated rules with different verdicts: block wins; an empty rule list gives
the default everywhere; repeated rows stay; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import lower_ascii, shuffle_partitions, stored

DEFAULT = "allow"
RULES = [("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block")]


def parts(url):
    """(host, path) columns of a url column."""
    rest = F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + 3, F.length(url)))
    host = lower_ascii(F.coalesce(F.regexp_extract(rest, r"^[^/?#]*", 0), F.lit("")))
    path = F.coalesce(F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1), F.lit(""))
    return host, path


def reversed_key(host):
    return F.concat(F.array_join(F.reverse(F.split(host, r"\.", -1)), "."), F.lit("."))


def boundaries(rules: DataFrame) -> DataFrame:
    """``key, stack``: the rules open from ``key`` on, for both ends of each rule host's interval."""
    rules = rules.filter("host <> ''").groupBy("host", "path").agg(F.max("verdict").alias("verdict"))
    labels = F.split("host", r"\.", -1)
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    chain = rules.select("host").distinct().select("host", F.explode(suffixes).alias("above"))
    own = rules.select(F.col("host").alias("above"), F.struct(F.length(F.concat("host", "path")).alias("len"), F.length("host").alias("hlen"), F.concat("host", "path").alias("rule"), "path", "verdict").alias("r"))
    stacks = chain.join(own, "above").groupBy("host").agg(
        F.collect_list("r").alias("opened"), F.collect_list(F.when(F.col("above") != F.col("host"), F.col("r"))).alias("closed")
    )
    key = reversed_key(F.col("host"))
    end = F.concat(F.array_join(F.reverse(labels), "."), F.lit("/"))
    return stacks.select(key.alias("key"), F.col("opened").alias("stack")).unionByName(stacks.select(end.alias("key"), F.col("closed").alias("stack")))


def judge_urls(urls: DataFrame, rules: DataFrame, id_col: str = "page_id", url_col: str = "url", default: str = DEFAULT) -> DataFrame:
    """``id, host, path, rule, verdict`` for each row.  ``rules``: host, path (with its first slash), verdict."""
    host, path = parts(F.col(url_col))
    rows = urls.select(F.col(id_col).alias("id"), host.alias("host"), path.alias("path"), F.xxhash64(id_col, url_col).alias("deal"))
    marks = boundaries(rules)
    stack_type = marks.schema["stack"].dataType
    rows = rows.select(reversed_key(F.col("host")).alias("key"), F.lit(1).alias("is_url"), "deal", "id", "host", "path", F.lit(None).cast(stack_type).alias("stack"))
    marks = marks.select("key", F.lit(0).alias("is_url"), *(F.lit(None).cast(rows.schema[c].dataType).alias(c) for c in ("deal", "id", "host", "path")), "stack")
    # runs of the sorted whole: equal keys are dealt on by a hash, so a host of very many urls is many runs
    runs = rows.unionByName(marks).repartitionByRange(4 * shuffle_partitions(urls.sparkSession), "key", "is_url", "deal").withColumn("run", F.spark_partition_id())
    runs = stored(runs, "url-runs")
    held = runs.groupBy("run").agg(F.max(F.when(F.col("is_url") == 0, F.struct("key", "stack"))).alias("last"))  # a row for each run
    before = F.last("last", ignorenulls=True).over(Window.orderBy("run").rowsBetween(Window.unboundedPreceding, -1))
    held = held.select(F.col("run").alias("of"), before["stack"].alias("entering"))
    sweep = Window.partitionBy("run").orderBy("key", "is_url").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    swept = runs.withColumn("open", F.last("stack", ignorenulls=True).over(sweep)).filter("is_url = 1").join(held, F.col("run") == F.col("of"))
    fits = F.filter(F.coalesce("open", "entering"), lambda r: F.startswith(F.col("path"), r["path"]))
    best = F.array_max(F.transform(fits, lambda r: F.struct(r["len"].alias("len"), r["hlen"].alias("hlen"), r["rule"].alias("rule"), r["verdict"].alias("verdict"))))
    return swept.withColumn("best", best).select(
        F.col("id").alias(id_col), "host", "path", F.col("best.rule").alias("rule"), F.coalesce("best.verdict", F.lit(default)).alias("verdict")
    )


def filter_urls(urls: DataFrame, rules: DataFrame, **how) -> DataFrame:
    """The judged rows that are allowed."""
    return judge_urls(urls, rules, **how).filter("verdict = 'allow'")


def op2_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    return judge_urls(pages, spark.createDataFrame(RULES, "host string, path string, verdict string"))


ORACLE = r"""
WITH rest AS (
  SELECT page_id, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS r FROM pages),
p AS (
  SELECT page_id, translate(regexp_extract(r, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(r, '^[^/?#]*([^?#]*)', 1) AS path FROM rest),
rules(rhost, rpath, rv) AS (VALUES ('com', '/', 'allow'), ('example.com', '/en/', 'block'),
  ('www.example.com', '/en/', 'allow'), ('net', '/es/', 'block'), ('net', '/fr/', 'block')),
m AS (
  SELECT p.page_id, p.host, p.path, rhost || rpath AS rule, rv,
         row_number() OVER (PARTITION BY p.page_id ORDER BY length(rhost || rpath) DESC NULLS LAST) AS k
  FROM p LEFT JOIN rules ON (host = rhost OR ends_with(host, '.' || rhost)) AND starts_with(path, rpath))
SELECT page_id, host, path, rule, coalesce(rv, 'allow') AS verdict FROM m WHERE k = 1
"""
