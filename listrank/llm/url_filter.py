"""URL filters: pattern rules fetched by their rarest literal token (DataFrame functions only).

Every rule is a regular expression over ``host + path`` with a list of literal tokens that any match
must contain. A rule is filed under the one of its tokens that the fewest URLs of the table hold. A
URL's tokens fetch the rules filed under them, and only those run their regular expressions.

Two kinds of rules: host rules (host, path prefix; a fitting rule with the longest text decides)
and word rules (the method's own verdict where no host rule fits: any match blocks).

Defined results: null or odd URLs have an empty host and path, fetch nothing and are allowed;
repeated rows get equal verdicts; null page ids stay null; an empty table gives none; further
columns, whatever their names, are not read. ``path`` may contain any character but '?' and '#'.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise

#: Rules that are broadcast at once; more are taken in so many shards, one after another.
SHARD = 50_000
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
SPLIT = "[^a-z0-9]+"

#: (verdict, rule): host without a slash, then the path prefix.
HOST_RULES = (("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/"))
#: Words that block a URL when they stand alone between non-alphanumeric characters.
WORDS = ("casino", "poker", "betting", "jackpot", "roulette", "porn", "xxx", "escort", "viagra", "cialis", "payday", "replica", "torrent", "warez")


def literal_tokens(text: str) -> list[str]:
    return [t for t in re.split(SPLIT, text.lower()) if t]


def host_rule(verdict: str, text: str) -> tuple[str, str, str, int, list[str]]:
    """(rule, verdict, pattern, weight, tokens) of a host rule; only whole tokens of it are literals of a URL."""
    host, slash, path = text.partition("/")
    pattern = rf"^(?:[^/]*\.)?{re.escape(host)}{re.escape(slash + path)}"
    sure = literal_tokens(host) + literal_tokens(path.rpartition("/")[0] if not path.endswith("/") else path)
    return text, verdict, pattern, len(text), sure


def word_rule(word: str) -> tuple[str, str, str, int, list[str]]:
    return f"word:{word}", "block", rf"(?:^|[^a-z0-9]){re.escape(word)}(?:[^a-z0-9]|$)", 0, [word]


def default_rules() -> list[tuple[str, str, str, int, list[str]]]:
    return [host_rule(*r) for r in HOST_RULES] + [word_rule(w) for w in WORDS]


def lower_ascii(column: Column) -> Column:
    return F.translate(column, UPPER, LOWER)


def split_url(url: Column) -> tuple[Column, Column]:
    """(host, path) of a URL; both empty without '://'."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substr(url, at + 3)).otherwise("")
    rest = F.coalesce(rest, F.lit(""))
    head = F.substring_index(F.substring_index(rest, "#", 1), "?", 1)  # neither '?' nor '#' belongs to host or path
    host = F.substring_index(head, "/", 1)
    return lower_ascii(host), F.substr(head, F.length(host) + 1)


def _frame(spark: SparkSession, rules) -> DataFrame:
    return spark.createDataFrame(list(rules), "rule string, verdict string, pattern string, weight int, tokens array<string>")


def index_rules(subjects: DataFrame, rules: DataFrame) -> DataFrame:
    """``rules`` with ``token``: the literal token that the fewest rows of ``subjects`` (column tokens) contain."""
    wanted = rules.select(F.explode("tokens").alias("token")).distinct()
    seen = subjects.select(F.explode("tokens").alias("token")).join(F.broadcast(wanted), "token", "left_semi").groupBy("token").agg(F.count(F.lit(1)).alias("n"))
    each = rules.withColumn("token", F.explode("tokens")).join(F.broadcast(wanted.join(seen, "token", "left").fillna(0, ["n"])), "token")
    rarest = each.groupBy("rule", "verdict", "pattern", "weight").agg(F.min(F.struct("n", "token")).alias("least"))
    return rarest.select("rule", "verdict", "pattern", "weight", F.col("least.token").alias("token"))


def judge(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", rules: list[tuple[str, str, str, int, list[str]]] | None = None) -> DataFrame:
    """(id, url, host, path, rule, verdict, words) for every row of ``pages``."""
    rules = default_rules() if rules is None else rules
    if any(not r[4] for r in rules):
        raise ValueError("a rule needs a literal token")
    host, path = split_url(F.col(url_col))
    subjects = pages.select(F.col(id_col).alias("id"), F.col(url_col).alias("url"), host.alias("host"), path.alias("path")).withColumn("subject", F.concat("host", "path"))
    subjects = subjects.withColumn("low", lower_ascii(F.col("subject"))).withColumn("tokens", F.array_distinct(F.filter(F.split("low", SPLIT), lambda t: t != "")))
    subjects = subjects.withColumn("row_no", F.monotonically_increasing_id())
    if len(rules) > SHARD:
        subjects = materialise(subjects)  # every shard reads it, by row_no
    # host rules compare the path as it stands, word rules in lower case
    fits = F.when(F.col("weight") > 0, F.expr("rlike(subject, pattern)")).otherwise(F.expr("rlike(low, pattern)"))
    found = None
    for at in range(0, max(1, len(rules)), SHARD):
        index = index_rules(subjects, _frame(pages.sparkSession, rules[at : at + SHARD]))
        # the first shard keeps rows that fetch nothing
        met = subjects.withColumn("token", F.explode_outer("tokens")).join(F.broadcast(index), "token", "inner" if at else "left").withColumn("fits", F.coalesce(fits, F.lit(False)))
        met = met.where("fits") if at else met
        found = met if found is None else found.unionByName(met)
    judged = found.groupBy("row_no").agg(
        F.first("id").alias("id"), F.first("url").alias("url"), F.first("host").alias("host"), F.first("path").alias("path"),
        F.max(F.when(F.col("fits") & (F.col("weight") > 0), F.struct("weight", "rule", "verdict"))).alias("best"),
        F.max(F.when(F.col("fits") & (F.col("weight") <= 0), F.col("rule"))).alias("word"),
    )
    return judged.select(
        F.col("id").alias(id_col), F.col("url").alias(url_col), "host", "path", F.col("best.rule").alias("rule"),
        F.coalesce("best.verdict", F.when(F.col("word").isNotNull(), "block").otherwise("allow")).alias("verdict"), F.col("word"),
    )


def verdicts(pages: DataFrame) -> DataFrame:
    """The contract's row per page."""
    return judge(pages).select("page_id", "host", "path", "rule", "verdict")


def oracle() -> str:
    """The same verdicts in DuckDB's SQL."""
    cases = sorted(HOST_RULES, key=lambda r: -len(r[1]))

    def fit(text: str) -> str:
        host, _, path = text.partition("/")
        return f"(host = '{host}' OR ends_with(host, '.{host}')) AND starts_with(path, '/{path}')"

    rule = " ".join(f"WHEN {fit(t)} THEN '{t}'" for _, t in cases)
    said = " ".join(f"WHEN {fit(t)} THEN '{v}'" for v, t in cases)
    return f"""
WITH cut AS (SELECT page_id, CASE WHEN strpos(url, '://') > 0 THEN substr(url, strpos(url, '://') + 3) ELSE '' END AS rest FROM pages),
head AS (SELECT page_id, regexp_extract(coalesce(rest, ''), '^[^?#]*') AS head FROM cut),
parts AS (SELECT page_id, translate(regexp_extract(head, '^[^/]*'), '{UPPER}', '{LOWER}') AS host, substr(head, length(regexp_extract(head, '^[^/]*')) + 1) AS path FROM head)
SELECT page_id, host, path, CASE {rule} ELSE NULL END AS rule,
  CASE {said} WHEN regexp_matches(translate(host || path, '{UPPER}', '{LOWER}'), '(^|[^a-z0-9])({'|'.join(WORDS)})([^a-z0-9]|$)') THEN 'block' ELSE 'allow' END AS verdict
FROM parts"""
