"""URL filters by hashed host-suffix and path-prefix expressions (built-in functions only)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from disclosure.llm.common import join_groups, lower_ascii, materialise, picked, table

#: Rules up to this many are broadcast; more are joined by a shuffle on the hash prefix.
BROADCAST_RULES = 200_000
PREFIX_HEX = 8
#: Fixed values of the query's rule set: (host, path, verdict).
QUERY_RULES = [
    ("com", "/", "allow"),
    ("example.com", "/en/", "block"),
    ("www.example.com", "/en/", "allow"),
    ("net", "/es/", "block"),
    ("net", "/fr/", "block"),
]
_PARTS = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def url_host(url: Column) -> Column:
    """Host of a url: what follows the first `://`, A-Z lower-cased; empty where there is none."""
    return F.coalesce(lower_ascii(F.regexp_extract(url, _PARTS, 1)), F.lit(""))


def url_path(url: Column) -> Column:
    """Path of a url up to `?` or `#`; empty where there is no `://`."""
    return F.coalesce(F.regexp_extract(url, _PARTS, 2), F.lit(""))


def filter_urls(pages: DataFrame, rules: DataFrame, id_col: str = "page_id", url_col: str = "url", default: str = "allow") -> DataFrame:
    """Judge every row of `pages` by `rules(host, path, verdict)`.

    A rule fits its host and all subdomains where the url's path starts with the rule's path; the
    longest fitting rule (host and path together) wins, of equal ones `block` beats `allow`.
    Every url is expanded into (host suffix, path prefix) expressions; only prefixes of lengths
    that occur among the rules are made. Expressions meet rules on the first digits of their
    SHA-256, then the whole digest is compared. Null urls have empty host and path and take
    `default`; rows that repeat are judged one by one; other columns of `pages` are not read.
    Rules that are null in a field are ignored; an empty rule table gives `default` everywhere; an
    empty table of pages gives no rows. Urls of any length are cut into as many suffixes as the host
    has labels. Where the rules are too many to broadcast, equal expressions are first counted and
    meet the rules once; what common ones found is broadcast back, so no suffix is a heavy key.
    """
    digest = lambda text: F.sha2(text.cast("binary"), 256)
    named_rules = picked(rules, host="host", path="path", verdict="verdict")
    clean = named_rules.select(lower_ascii(F.col("host")).alias("r_host"), F.col("path").alias("r_path"), F.col("verdict").alias("r_verdict")).na.drop()
    facts = clean.agg(F.count("*").alias("n"), F.array_sort(F.collect_set(F.length("r_path"))).alias("lengths")).first()
    lengths = facts["lengths"] or [0]
    fit = F.struct(F.length(F.concat("r_host", "r_path")).alias("n"), F.col("r_verdict").alias("v"), F.concat("r_host", "r_path").alias("rule")).alias("fit")
    named = clean.select(digest(F.concat_ws("\n", "r_host", "r_path")).alias("r_digest"), fit).withColumn("h", F.substring("r_digest", 1, PREFIX_HEX))
    own = picked(pages, id=id_col, url=url_col)
    base = own.select("id", url_host(F.col("url")).alias("u_host"), url_path(F.col("url")).alias("u_path")).withColumn("row", F.monotonically_increasing_id())
    few = facts["n"] <= BROADCAST_RULES
    if not few:
        base = materialise(base, "pages")  # read again below, under the same row numbers
    labels = F.split("u_host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.concat_ws(".", F.slice(labels, i, F.size(labels))))
    prefixes = F.array_distinct(F.array_compact(F.array(*[F.when(F.length("u_path") >= n, F.substring("u_path", 1, n)) for n in lengths])))
    pairs = F.flatten(F.transform(suffixes, lambda s: F.transform(prefixes, lambda p: F.concat_ws("\n", s, p))))
    if few:
        # the first array element stands for "no rule", so that every page keeps a row
        exprs = base.withColumn("expr", F.explode(F.concat(F.array(F.lit("")), pairs)))
        keyed = exprs.withColumn("digest", digest(F.col("expr"))).withColumn("h", F.substring("digest", 1, PREFIX_HEX)).drop("expr")
        met = keyed.join(F.broadcast(named), "h", "left").withColumn("fit", F.when(F.col("digest") == F.col("r_digest"), F.col("fit")))
        best = met.groupBy("row").agg(F.first("id").alias("id"), F.first("u_host").alias("host"), F.first("u_path").alias("path"), F.max("fit").alias("best"))
    else:
        exprs = base.select("row", F.explode(pairs).alias("expr")).select("row", digest(F.col("expr")).alias("digest"))
        counted = materialise(exprs.groupBy("digest").agg(F.count("*").alias("n")), "expressions")
        hits = counted.withColumn("h", F.substring("digest", 1, PREFIX_HEX)).join(named, "h").where(F.col("digest") == F.col("r_digest"))
        hits = materialise(hits.groupBy("digest").agg(F.max("fit").alias("fit"), F.first("n").alias("n")), "rule-hits")
        total = counted.agg(F.sum("n")).first()[0] or 0
        found = join_groups(exprs, hits, "digest", "n", total, counted).groupBy("row").agg(F.max("fit").alias("best"))
        best = base.join(found, "row", "left").select("row", "id", F.col("u_host").alias("host"), F.col("u_path").alias("path"), "best")
    return best.select(
        F.col("id").alias(id_col), "host", "path", F.col("best.rule").alias("rule"),
        F.coalesce(F.col("best.v"), F.lit(default)).alias("verdict"),
    )


def op2_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All `pages` judged by the query's rules."""
    rules = spark.createDataFrame(QUERY_RULES, "host string, path string, verdict string")
    return filter_urls(table(spark, sf_dir, "pages"), rules)


SQL = {
    "op2_url_filter": r"""
WITH rules(rhost, rpath, v) AS (VALUES ('com','/','allow'), ('example.com','/en/','block'), ('www.example.com','/en/','allow'), ('net','/es/','block'), ('net','/fr/','block')),
cut AS (
  SELECT page_id, url, strpos(url, '://') AS pos,
         substr(url, strpos(url, '://') + 3) AS tail FROM pages),
parts AS (
  SELECT page_id,
    CASE WHEN url IS NULL OR pos = 0 THEN '' ELSE translate(regexp_extract(tail, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') END AS host,
    CASE WHEN url IS NULL OR pos = 0 THEN '' ELSE regexp_extract(tail, '^[^/?#]*([^?#]*)', 1) END AS path
  FROM cut),
met AS (
  SELECT p.page_id, p.host, p.path, r.rhost || r.rpath AS rule, r.v,
         row_number() OVER (PARTITION BY p.page_id ORDER BY length(r.rhost || r.rpath) DESC) AS k
  FROM parts p LEFT JOIN rules r
    ON (p.host = r.rhost OR ends_with(p.host, '.' || r.rhost)) AND starts_with(p.path, r.rpath))
SELECT page_id, host, path, rule, coalesce(v, 'allow') AS verdict FROM met WHERE k = 1
""",
}
