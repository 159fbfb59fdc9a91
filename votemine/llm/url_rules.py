"""URL filters: host-suffix and path-prefix expressions joined to hashed rules.

Every distinct (page, url) is expanded into the suffixes of its host and the prefixes of its
path that some rule could have (only label counts and path lengths that occur among the
rules), each expression is joined to the rules on the first four bytes of its SHA-256, and a
match counts once the full digests agree. The longest expression wins; at equal length a
block wins over an allow. The rules are broadcast while they are few (`broadcast_rules`);
beyond that they are shuffled by the hash prefix and adaptive skew handling splits hot keys.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from votemine.llm.common import ascii_lower

#: The rules of the registered query.
RULES = [
    ("org", "/", "allow"),
    ("example.org", "/es/", "block"),
    ("example.org", "/en/1", "block"),
    ("com", "/fr/", "allow"),
    ("com", "/de/", "block"),
]
URL_RE = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def host_of(url: Column) -> Column:
    return F.coalesce(ascii_lower(F.regexp_extract(url, URL_RE, 1)), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, URL_RE, 2), F.lit(""))


def rules_frame(spark: SparkSession, rules: list[tuple[str, str, str]]) -> DataFrame:
    return spark.createDataFrame(rules, "host string, path string, action string")


def _hash_prefix(digest: Column) -> Column:
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long")


def judge_urls(pages: DataFrame, rules: DataFrame, default: str = "allow", broadcast_rules: int = 200_000) -> DataFrame:
    """page_id, host, path, rule, verdict for every row of `pages(page_id, url)`.

    Null urls and urls without `://` have empty host and path, no rule and the default verdict.
    Repeated rows give a row each, null ids stay; other columns are ignored. No rules: all default.
    """
    ruled = (
        rules.where("host is not null and path is not null")
        .select(F.concat("host", "path").alias("rule"), F.col("action"), F.size(F.split("host", r"\.")).alias("labels"), F.length("path").alias("chars"))
        .groupBy("rule").agg(F.max("action").alias("action"), F.max("labels").alias("labels"), F.max("chars").alias("chars"))
        .withColumn("digest", F.sha2("rule", 256)).withColumn("key", _hash_prefix(F.col("digest")))
    )
    shape = ruled.agg(F.count("*").alias("n"), F.collect_set("labels").alias("labels"), F.collect_set("chars").alias("chars")).first()
    labels = F.array(*[F.lit(x) for x in sorted(shape["labels"])]).cast("array<int>")
    chars = F.array(*[F.lit(x) for x in sorted(shape["chars"])]).cast("array<int>")

    once = pages.select("page_id", "url").groupBy("page_id", "url").agg(F.count("*").alias("copies"))
    split = once.withColumn("host", host_of(F.col("url"))).withColumn("path", path_of(F.col("url"))).withColumn("parts", F.split("host", r"\."))
    tails = F.transform(
        F.filter(labels, lambda k: k <= F.size("parts")),
        lambda k: F.array_join(F.slice("parts", F.size("parts") - k + 1, k), "."),
    )
    heads = F.transform(F.filter(chars, lambda n: n <= F.length("path")), lambda n: F.substring(F.col("path"), F.lit(1), n))
    made = F.flatten(F.transform(tails, lambda t: F.transform(heads, lambda p: F.concat(t, p))))
    expanded = (
        split.select("page_id", "url", "copies", F.explode_outer(made).alias("expression"))
        .withColumn("seen", F.sha2("expression", 256))
        .withColumn("seen_key", _hash_prefix(F.col("seen")))
    )
    book = ruled.select("key", "digest", "rule", "action")
    if shape["n"] <= broadcast_rules:
        book = F.broadcast(book)
    hit = expanded.join(book, F.col("seen_key") == F.col("key"), "left").withColumn("good", F.coalesce(F.col("digest") == F.col("seen"), F.lit(False)))
    best = hit.groupBy("page_id", "url").agg(
        F.max("copies").alias("copies"),
        F.max(F.when(F.col("good"), F.struct(F.length("rule").alias("long"), F.col("action").alias("action"), F.col("rule").alias("rule")))).alias("won"),
    )
    return best.select(
        "page_id",
        host_of(F.col("url")).alias("host"),
        path_of(F.col("url")).alias("path"),
        F.col("won.rule").alias("rule"),
        F.coalesce(F.col("won.action"), F.lit(default)).alias("verdict"),
        F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))).alias("copy"),
    ).drop("copy")


def _sql() -> str:
    book = ", ".join(f"('{h}{p}', '{h}', '{p}', '{a}')" for h, p, a in RULES)
    return f"""
WITH book(rule, rhost, rpath, action) AS (VALUES {book}),
cut AS (
  SELECT page_id, url,
    coalesce(translate(regexp_extract(url, '^.*?://([^/?#]*)([^?#]*)', 1, 's'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') AS host,
    coalesce(regexp_extract(url, '^.*?://([^/?#]*)([^?#]*)', 2, 's'), '') AS path, row_number() OVER () AS rid
  FROM pages),
fit AS (
  SELECT rid, rule, action, row_number() OVER (PARTITION BY rid ORDER BY length(rule) DESC, action DESC) AS pick
  FROM cut JOIN book ON (host = rhost OR host LIKE '%.' || rhost) AND starts_with(path, rpath))
SELECT page_id, host, path, rule, coalesce(action, 'allow') AS verdict
FROM cut LEFT JOIN (SELECT * FROM fit WHERE pick = 1) USING (rid)
"""


SQL = _sql()
