"""URL rules indexed by their rarest literal token.

A rule is a regular expression over ``host + path`` with the literal tokens (maximal runs of a-z, 0-9) that
every URL it fits must hold as whole tokens.  The corpus says which of a rule's tokens is rarest; the rule is
filed under that one.  A URL's own tokens fetch the rules filed under them, and only those run their
expressions.  Of the address rules that fit, the longest wins; where none fits, the method's own pattern rules
decide (block if one fits), and a URL that nothing fits is allowed.

Null URLs and URLs without ``://`` have an empty host and path, fit no rule and are allowed.  Repeated rows are
judged each on its own.  DataFrame functions only; with few rules the plan has no shuffle but the token counts'.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import bounded

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Up to this many rules travel inside the plan; more are joined by token.
INLINE_RULES = 2_000


@dataclass(frozen=True)
class Rule:
    name: str
    pattern: str
    tokens: tuple[str, ...]
    verdict: str
    weight: int  # length of the address, or 0 for a pattern rule


def address_rule(verdict: str, host: str, path: str) -> Rule:
    """Fits ``host`` and its subdomains where the path starts with ``path``."""
    whole = path if path.endswith("/") else path.rpartition("/")[0]  # a last part that is cut off is no whole token
    tokens = tuple(dict.fromkeys(re.findall("[a-z0-9]+", host.lower()) + re.findall("[a-z0-9]+", whole.lower())))
    return Rule(host + path, rf"^(?:[^/]*\.)?{_quote(host)}{_quote(path)}", tokens, verdict, len(host + path))


def pattern_rule(name: str, pattern: str, tokens: tuple[str, ...]) -> Rule:
    return Rule(name, pattern, tokens, "block", 0)


def _quote(s: str) -> str:
    return re.sub(r"([^A-Za-z0-9/_])", r"\\\1", s)


#: The address rules that the query applies.
ADDRESS_RULES = (
    address_rule("allow", "com", "/"),
    address_rule("block", "example.com", "/en/"),
    address_rule("allow", "www.example.com", "/en/"),
    address_rule("block", "net", "/es/"),
    address_rule("block", "net", "/fr/"),
)
#: The method's own rules: names of link farms and of shops that live on copied pages.
PATTERN_RULES = (
    pattern_rule("spam-farm", r"^(?:[^/]*\.)?spam-farm\.", ("spam", "farm")),
    pattern_rule("cheap-pills", r"^(?:[^/]*\.)?cheap-pills\.", ("cheap", "pills")),
    pattern_rule("casino", r"^(?:[^/]*[.-])?casino[.-]", ("casino",)),
    pattern_rule("doubleclick", r"^(?:[^/]*\.)?doubleclick\.", ("doubleclick",)),
    pattern_rule("affiliate", r"/affiliate/", ("affiliate",)),
)


def url_host(url: Column) -> Column:
    return F.coalesce(F.translate(F.regexp_extract(url, r"://([^/?#]*)", 1), UPPER, LOWER), F.lit(""))


def url_path(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"://[^/?#]*([^?#]*)", 1), F.lit(""))


def url_tokens(target: Column) -> Column:
    split = F.split(F.translate(target, UPPER, LOWER), "[^a-z0-9]+")
    return F.array_distinct(F.filter(split, lambda t: t != ""))


def rarest_tokens(urls: DataFrame, rules: tuple[Rule, ...], tokens: str) -> DataFrame:
    """(rule number, token): the token of each rule that the fewest URLs hold (the first by name of equals)."""
    spark = urls.sparkSession
    wanted = sorted({t for r in rules for t in r.tokens})
    held = urls.select(F.explode(F.array_intersect(F.col(tokens), F.array(*map(F.lit, wanted)))).alias("token"))
    counts = held.groupBy("token").agg(F.count(F.lit(1)).alias("n"))
    values = ", ".join(f"({i}, '{t}')" for i, r in enumerate(rules) for t in r.tokens)
    pairs = spark.sql(f"SELECT * FROM VALUES {values} AS r(rule_no, token)")
    seen = pairs.join(F.broadcast(counts), "token", "left")  # at most one row for each token of a rule
    return seen.groupBy("rule_no").agg(F.min_by("token", F.struct(F.coalesce("n", F.lit(0)), F.col("token"))).alias("token"))


def judge_urls(pages: DataFrame, url: str = "url", keys: tuple[str, ...] = ("page_id",), rules: tuple[Rule, ...] = (*ADDRESS_RULES, *PATTERN_RULES)) -> DataFrame:
    """``keys``, host, path, rule (the address rule that won, or null), verdict, pattern (the method's rule that
    fits, or null) and n_tried (expressions run) for every row of ``pages``."""
    spark = pages.sparkSession
    ids = [F.col(f"`{k}`") for k in keys]
    own = pages.select(*ids, url_host(F.col(f"`{url}`")).alias("host"), url_path(F.col(f"`{url}`")).alias("path"))
    own = own.withColumn("_target", F.concat("host", "path")).withColumn("_tokens", url_tokens(F.col("_target")))
    index = rarest_tokens(own, rules, "_tokens")
    struct = "struct(r.name as name, r.pattern as pattern, r.verdict as verdict, r.weight as weight)"
    if len(rules) <= INLINE_RULES:
        filed: dict[str, list[Rule]] = {}
        for row in index.collect():  # one row for each rule
            filed.setdefault(row["token"], []).append(rules[row["rule_no"]])
        lit = lambda r: F.struct(F.lit(r.name).alias("name"), F.lit(r.pattern).alias("pattern"), F.lit(r.verdict).alias("verdict"), F.lit(r.weight).alias("weight"))
        file = F.create_map(*[x for t, rs in sorted(filed.items()) for x in (F.lit(t), F.array(*map(lit, rs)))])
        known = F.array_intersect("_tokens", F.array(*map(F.lit, sorted(filed))))
        tried = own.withColumn("_tried", F.flatten(F.transform(known, lambda t: F.element_at(file, t))))
        fits = tried.withColumn("_fit", F.filter("_tried", lambda r: F.regexp_like(F.col("_target"), r["pattern"])))
        n_tried = F.size("_tried")
    else:
        rows = spark.createDataFrame([(i, r.name, r.pattern, r.verdict, r.weight) for i, r in enumerate(rules)], "rule_no int, name string, pattern string, verdict string, weight int")
        side, _ = bounded(index.join(rows, "rule_no"))
        marked = own.withColumn("_row", F.monotonically_increasing_id())
        cand = marked.select("_row", "_target", F.explode("_tokens").alias("token")).join(side.alias("r"), "token")
        got = cand.groupBy("_row").agg(F.count(F.lit(1)).alias("_n"), F.expr(f"collect_list(if(regexp_like(_target, r.pattern), {struct}, null))").alias("_fit"))
        fits = marked.join(got, "_row", "left").withColumn("_fit", F.coalesce("_fit", F.expr("array()").cast(got.schema["_fit"].dataType)))
        n_tried = F.coalesce("_n", F.lit(0))
    best = fits.select(
        "*",
        F.array_max(F.transform(F.filter("_fit", lambda r: r["weight"] > 0), lambda r: F.struct(r["weight"].alias("w"), r["name"].alias("name"), r["verdict"].alias("verdict")))).alias("_best"),
        F.array_min(F.transform(F.filter("_fit", lambda r: r["weight"] == 0), lambda r: r["name"])).alias("pattern"),
    )
    verdict = F.coalesce(F.col("_best.verdict"), F.when(F.col("pattern").isNotNull(), F.lit("block")).otherwise(F.lit("allow")))
    return best.select(*ids, "host", "path", F.col("_best.name").alias("rule"), verdict.alias("verdict"), "pattern", n_tried.cast("int").alias("n_tried"))
