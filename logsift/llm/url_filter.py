"""URL filters: pattern rules found by their rarest literal token.

A rule has a regular expression over ``host + path`` and the literal tokens that
any matching URL must hold whole. Token counts over all URLs tell which of its
tokens is the rarest; the index maps that token to the rule. The tokens of a URL
fetch candidate rules and only these run their expression. All of it is
DataFrame operations; URLs that no rule's token occurs in never meet a regular
expression.

Null and malformed URLs (no ``://``) have an empty host and path and fit no rule;
repeated URLs are judged once; an empty table gives no rows; other columns of the
input are neither read nor clash.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Rules up to this number are sent to all executors; more are joined by token.
BROADCAST_RULES = 20_000


@dataclass(frozen=True)
class Rule:
    name: str
    verdict: str
    regex: str
    tokens: tuple[str, ...]
    rank: int  # of several rules that match, the highest rank wins, then the smallest name


def tokens_of(literal: str) -> list[str]:
    return re.findall("[a-z0-9]+", literal.lower())


def host_rule(verdict: str, host: str, path: str, rank: int | None = None) -> Rule:
    """Fits the host and its subdomains where the URL's path starts with path; longer rules win."""
    inner = path[: path.rfind("/") + 1]  # what follows the last slash may go on in the URL, so it is no whole token
    found = tuple(tokens_of(host) + tokens_of(inner))
    return Rule(host + path, verdict, r"^(?:[^\n]*\.)?" + re.escape(host) + r"\n" + re.escape(path), found, 1_000_000 + len(host + path) if rank is None else rank)


def word_rule(verdict: str, token: str, rank: int = 0) -> Rule:
    """Fits a URL that holds the token between delimiters, in host or path."""
    return Rule(f"*{token}*", verdict, rf"(?i)(?:^|[^a-z0-9]){re.escape(token)}(?:[^a-z0-9]|$)", (token.lower(),), rank)


#: The rules that the registered query is asked for.
HOST_RULES = [host_rule("allow", "org", "/"), host_rule("block", "example.org", "/es/"), host_rule("block", "example.org", "/en/1"), host_rule("allow", "com", "/fr/"), host_rule("block", "com", "/de/")]
#: General rules below them: sections that hold no prose, and unwanted kinds of site.
WORD_RULES = [word_rule("block", x) for x in ("ads", "adserver", "banner", "casino", "checkout", "gambling", "login", "poker", "porn", "signin", "tracker", "xxx")]


def split_url(url) -> tuple:
    """(host, path) as columns."""
    at = F.locate("://", url)
    rest = F.when(at > 0, F.expr("substring(url, locate('://', url) + 3)")).otherwise(F.lit(""))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), UPPER, LOWER)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.coalesce(host, F.lit("")), F.coalesce(path, F.lit(""))


def judge(urls: DataFrame, rules: list[Rule], default: str = "allow") -> DataFrame:
    """urls: a column url. One row per distinct URL that a rule fits: url, rule, verdict, rank."""
    spark = urls.sparkSession
    host, path = split_url(F.col("url"))
    parts = urls.select("url").where("url is not null").distinct().select("url", host.alias("host"), path.alias("path"))
    words = F.array_distinct(F.filter(F.split(F.lower(F.concat_ws("/", "host", "path")), "[^a-z0-9]+"), lambda t: t != ""))
    tokens = parts.select("url", F.concat_ws("\n", "host", "path").alias("line"), F.explode(words).alias("token"))
    table = spark.createDataFrame([(r.name, r.verdict, r.regex, r.rank, list(r.tokens)) for r in rules], "rule string, verdict string, regex string, rank int, tokens array<string>")
    small = (lambda x: F.broadcast(x)) if sum(len(r.tokens) for r in rules) <= BROADCAST_RULES else (lambda x: x)
    literal = table.select("*", F.explode("tokens").alias("token")).drop("tokens")
    seen = tokens.select("token").join(small(literal.select("token").distinct()), "token", "left_semi").groupBy("token").count()
    counted = literal.join(seen, "token", "left").fillna(0, ["count"])
    # a rule with a token that no URL holds can match nothing; it stays in the index under that token
    index = counted.groupBy("rule", "verdict", "regex", "rank").agg(F.min(F.struct("count", "token")).alias("least")).select("rule", "verdict", "regex", "rank", F.col("least.token").alias("token"))
    fits = tokens.join(small(index), "token").where(F.expr("line rlike regex"))
    if bare := [(r.name, r.verdict, r.regex, r.rank) for r in rules if not r.tokens]:  # no token leads to them, so every URL is held against them
        every = parts.select("url", F.concat_ws("\n", "host", "path").alias("line"))
        more = every.crossJoin(F.broadcast(spark.createDataFrame(bare, "rule string, verdict string, regex string, rank int"))).where(F.expr("line rlike regex"))
        fits = fits.select("url", "rule", "verdict", "rank").union(more.select("url", "rule", "verdict", "rank"))
    best = F.max_by(F.struct("rule", "verdict", "rank"), F.struct("rank", F.col("rule")))
    return fits.groupBy("url").agg(best.alias("best")).select("url", "best.*")


def filter_pages(pages: DataFrame, rules: list[Rule], default: str = "allow") -> DataFrame:
    """page_id, url, host, path, rule (null where none fits), verdict; one row per row of pages."""
    host, path = split_url(F.col("url"))
    base = pages.select("page_id", "url", host.alias("host"), path.alias("path"))
    return base.join(judge(base, rules, default), "url", "left").select("page_id", "url", "host", "path", "rule", F.coalesce("verdict", F.lit(default)).alias("verdict"))


def op5_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    got = filter_pages(spark.read.parquet(f"{sf_dir}/pages.parquet"), HOST_RULES + WORD_RULES)
    named = F.col("rule").isin([r.name for r in HOST_RULES])
    return got.select("page_id", "host", "path", F.when(named, F.col("rule")).alias("rule"), "verdict")


_LIST = ", ".join(f"'{r.tokens[0]}'" for r in WORD_RULES)
ORACLE = f"""
with u as (
  select page_id, case when position('://' in url) > 0 then substr(url, position('://' in url) + 3) else '' end as rest from pages),
p as (
  select page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), '{UPPER}', '{LOWER}') as host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) as path from u),
r as (
  select *, case
    when (host = 'example.org' or ends_with(host, '.example.org')) and starts_with(path, '/en/1') then 'example.org/en/1'
    when (host = 'example.org' or ends_with(host, '.example.org')) and starts_with(path, '/es/') then 'example.org/es/'
    when (host = 'com' or ends_with(host, '.com')) and starts_with(path, '/fr/') then 'com/fr/'
    when (host = 'com' or ends_with(host, '.com')) and starts_with(path, '/de/') then 'com/de/'
    when (host = 'org' or ends_with(host, '.org')) and starts_with(path, '/') then 'org/' end as rule
  from p)
select page_id, coalesce(host, '') as host, coalesce(path, '') as path, rule,
  case when rule in ('org/', 'com/fr/') then 'allow' when rule is not null then 'block'
       when list_has_any(string_split_regex(lower(host || '/' || path), '[^a-z0-9]+'), [{_LIST}]) then 'block'
       else 'allow' end as verdict
from r
"""
