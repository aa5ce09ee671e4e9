"""URL filtering by host-suffix and path-prefix expressions.

Every url expands into the pairs of a host suffix at a label boundary and a
path prefix of a length that occurs in the rules.  The SHA-256 of an expression
is cut to four bytes for an equi-join with the rules; the full digest then
confirms a hit, and the longest rule decides (of equal lengths the one with the
longer host, then block before allow).  Only suffixes of as many labels, and
prefixes of as many characters, as some rule has are tried, so a url costs the
same however many labels it has.  Sites (host and path) are judged once each;
hot sites and hot expressions are joined apart (``kit.hot_join``).

Cases: a null url, or one without ``://``, has an empty host and path and gets
the default verdict; so does a url that no rule fits.  Ties among rules are
settled as above; repeated rules count once; repeated rows are each judged; very
long urls are read whole; an empty table of pages or rules gives an empty result
or the default verdict; extra columns stay.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, functions as F

from .kit import hot_join, stored, taken_name

#: The rules of the contract, (verdict, host, path).
RULES = [
    ("allow", "com", "/"),
    ("block", "example.com", "/en/"),
    ("allow", "www.example.com", "/en/"),
    ("block", "net", "/es/"),
    ("block", "net", "/fr/"),
]
BROADCAST_RULES = 100_000  # more rules are joined by shuffle
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_and_path(url: Column) -> tuple[Column, Column]:
    url = F.coalesce(url, F.lit(""))
    rest = F.regexp_extract(url, r"(?s)^.*?://(.*)$", 1)
    host = F.translate(F.regexp_extract(rest, r"(?s)^([^/?#]*)", 1), _UPPER, _LOWER)
    return host, F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)


def judge(pages: DataFrame, rules: list[tuple[str, str, str]] | DataFrame = RULES, url_col: str = "url", default: str = "allow") -> DataFrame:
    """pages with host, path, rule and verdict; rules: (verdict, host, path) rows or a table of them."""
    spark = pages.sparkSession
    if not isinstance(rules, DataFrame):
        rules = spark.createDataFrame(rules, "verdict string, host string, path string")
    host, path, rule, verdict, key, site, row, weight = taken_name(pages, "host", "path", "rule", "verdict", "_prefix", "_site", "_rules", "_weight")
    # How long the rules' paths are and how many labels their hosts have; such numbers are few whatever the number of rules.
    rules = rules.where("verdict IS NOT NULL AND host IS NOT NULL AND path IS NOT NULL").dropDuplicates(["verdict", "host", "path"])
    lengths = sorted(r[0] for r in rules.select(F.length("path")).distinct().collect())
    counts = sorted(r[0] for r in rules.select(F.size(F.split("host", r"\."))).distinct().collect())
    text = F.concat("host", "path")
    prefix = lambda digest: F.conv(F.substring(digest, 1, 8), 16, 10).cast("long")
    own = F.sha2(F.concat_ws("\n", "host", "path"), 256)
    hit = F.struct(F.length(text).alias("n"), F.length("host").alias("h"), (F.col("verdict") == "block").alias("b"), text.alias("rule"), F.col("verdict").alias("verdict"))
    table = rules.select(prefix(own).alias(key), own.alias("digest"), hit.alias("hit"))
    h, p = host_and_path(F.col(url_col))
    split = pages.withColumns({host: h, path: p}).withColumn(site, F.concat_ws("\n", host, path))
    # Distinct sites are judged once: a hot host meets the rules a single time for each path.
    sites = split.where(F.col(host) != "").groupBy(F.col(host).alias("h"), F.col(path).alias("p")).agg(F.count(F.lit(1)).alias("w"))
    labels = F.length("h") - F.length(F.replace("h", F.lit("."), F.lit(""))) + 1
    suffixes = [F.when(labels >= n, F.substring_index("h", ".", -n)) for n in counts]
    prefixes = [F.when(F.length("p") >= n, F.substring("p", 1, n)) for n in lengths]
    tried = sites.select("h", "p", "w", F.explode(F.array_compact(F.array(*suffixes)) if suffixes else F.array().cast("array<string>")).alias("s"), F.array_compact(F.array(*prefixes) if prefixes else F.array().cast("array<string>")).alias("q"))
    tried = tried.select("h", "p", "w", "s", F.explode("q").alias("q")).withColumn("d", F.sha2(F.concat_ws("\n", "s", "q"), 256)).withColumn(key, prefix("d"))
    if rules.limit(BROADCAST_RULES + 1).count() <= BROADCAST_RULES:
        found = tried.join(F.broadcast(table), key).where("d = digest").select("h", "p", "w", "hit")
    else:
        by_key = table.groupBy(key).agg(F.collect_list(F.struct("digest", "hit")).alias("of_key")).join(tried.groupBy(key).agg(F.count(F.lit(1)).alias("n")), key)
        met = hot_join(tried, stored(by_key, "rules"), key, "n", ["h", "p"]).where("of_key is not null")
        found = met.select("h", "p", "w", "d", F.explode("of_key").alias("e")).where("d = e.digest").select("h", "p", "w", "e.hit")
    best = found.groupBy("h", "p").agg(F.max("hit").alias(row), F.first("w").alias(weight))
    best = stored(best.select(F.concat_ws("\n", "h", "p").alias(site), weight, row), "sites")
    spread = [c for c, t in pages.dtypes if c != url_col and not t.startswith("map")] or [url_col]
    cols = [F.col(c) for c in pages.columns]
    judged = hot_join(split, best, site, weight, spread)
    return judged.select(*cols, host, path, F.col(f"{row}.rule").alias(rule), F.coalesce(F.col(f"{row}.verdict"), F.lit(default)).alias(verdict))


def url_filter(spark, sf_dir: str) -> DataFrame:
    """op6: the five rules of the contract over all pages; urls without a rule are allowed."""
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    return judge(pages).select("page_id", "host", "path", "rule", "verdict")


def oracle() -> str:
    values = ", ".join(f"('{v}', '{h}', '{p}')" for v, h, p in RULES)
    return rf"""
WITH cut AS (
  SELECT page_id, coalesce(url, '') AS url, strpos(coalesce(url, ''), '://') AS mark FROM pages
), rest AS (
  SELECT page_id, CASE WHEN mark > 0 THEN substr(url, mark + 3) ELSE '' END AS r FROM cut
), parts AS (
  SELECT page_id,
         translate(regexp_extract(r, '^([^/?#]*)', 1), '{_UPPER}', '{_LOWER}') AS host,
         regexp_extract(r, '^[^/?#]*([^?#]*)', 1) AS path
  FROM rest
), rules(verdict, host, path) AS (VALUES {values}
), fits AS (
  SELECT p.page_id, u.host || u.path AS rule, u.verdict,
         row_number() OVER (PARTITION BY p.page_id ORDER BY length(u.host || u.path) DESC, length(u.host) DESC, u.verdict DESC) AS k
  FROM parts p JOIN rules u
    ON (p.host = u.host OR ends_with(p.host, '.' || u.host)) AND starts_with(p.path, u.path)
)
SELECT p.page_id, p.host, p.path, f.rule, coalesce(f.verdict, 'allow') AS verdict
FROM parts p LEFT JOIN (SELECT * FROM fits WHERE k = 1) f USING (page_id)
"""
