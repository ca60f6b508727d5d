"""URL filters: pattern rules found through their rarest literal token.

Each rule owns a regular expression and the literal tokens that any URL it matches must hold. The rule is filed under
the one of its tokens that is rarest in the corpus; the tokens of a URL fetch the rules filed under them, and only
those run their expressions. Rules without a literal token are tried on every URL. Everything is a DataFrame
expression without a shuffle: the rule index is a literal of checked size.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Rules that travel inside the plan; more are a table.
PLAN_RULES = 1_000
SPLIT = "[^a-z0-9]+"


@dataclass(frozen=True)
class Rule:
    """A verdict for the URLs that match `pattern` (searched in host + path); `name` is what is reported."""

    name: str
    verdict: str
    pattern: str
    tokens: tuple[str, ...]
    rank: int
    explicit: bool = False


def _quote(s: str) -> str:
    return "".join(c if c.isalnum() or c in "/-_" else f"\\{c}" for c in s)


def site_rule(site: str, verdict: str) -> Rule:
    """`host/path`: that host and its subdomains, paths that start with the path."""
    host, _, path = site.partition("/")
    path = "/" + path
    whole = [t for t in re.split(SPLIT, host.lower()) if t]
    tail = re.split(SPLIT, path.lower())
    whole += [t for t in tail[:-1] if t]  # the last one may be the start of a longer token
    return Rule(site, verdict, rf"^([^/]*\.)?{_quote(host.lower())}{_quote(path)}", tuple(dict.fromkeys(whole)), len(site), True)


def host_word_rule(word: str, verdict: str = "block") -> Rule:
    """A run of dash-joined words anywhere in the host, as in advertising and spam hosts."""
    return Rule(f"*{word}*", verdict, rf"^([^/]*[./-])?{_quote(word)}([.-][^/]*)?(/|$)", tuple(t for t in re.split(SPLIT, word.lower()) if t), len(word))


#: Fixed values of the contract: host and path of each rule.
SITE_RULES = (site_rule("net/", "block"), site_rule("example.net/en/", "allow"), site_rule("example.com/de/", "block"), site_rule("org/fr/", "allow"))
#: The method's own rules, for URLs that no site rule fits: words in hosts of advertising, gambling, pharmacy and other spam.
WORDS = (
    "spam-farm", "cheap-pills", "casino", "adserver", "click-bait", "free-money",
    "adclick", "adnetwork", "adtrack", "banner-ads", "popunder", "clickserver", "doubleclick", "trackingpixel",
    "online-casino", "poker-bonus", "slot-machines", "sports-betting", "online-pharmacy", "buy-pills", "replica-watches",
    "payday-loans", "get-rich", "work-from-home", "free-ringtones", "link-farm", "seo-backlinks", "warez", "keygen", "phishing",
)
WORD_RULES = tuple(host_word_rule(w) for w in WORDS)


def host_of(url: Column) -> Column:
    """After the first :// up to / ? # or the end, A-Z lower-cased; empty for null or where there is no ://."""
    rest = F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1)
    return F.translate(rest, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def token_counts(df: DataFrame, rules: tuple[Rule, ...]) -> dict[str, int]:
    """In how many URLs each literal token of the rules occurs; bounded by the rules, counted over all rows."""
    wanted = sorted({t for r in rules for t in r.tokens})
    if not wanted:
        return {}
    own = F.array_intersect(F.split(F.lower(F.concat("host", "path")), SPLIT), F.array(*[F.lit(t) for t in wanted]))
    return {r["t"]: r["n"] for r in df.select(F.explode(own).alias("t")).groupBy("t").agg(F.count("*").alias("n")).collect()}


def index_rules(rules: tuple[Rule, ...], counts: dict[str, int]) -> dict[str, list[int]]:
    """Rule numbers under their rarest token; those without one under the empty string."""
    out: dict[str, list[int]] = {}
    for k, r in enumerate(rules):
        out.setdefault(min(r.tokens, key=lambda t: (counts.get(t, 0), t), default=""), []).append(k)
    return out


def _tokens() -> Column:
    return F.array_distinct(F.split(F.lower(F.concat("host", "path")), SPLIT))


def _joined(parts: DataFrame, rules: tuple[Rule, ...], place: dict[int, int]) -> DataFrame:
    """(host, path, won) of the distinct URLs that a rule fits. The rules' tokens are counted, and each rule filed under its
    rarest one, by joins; a frequent token brings few rules, as they are filed elsewhere."""
    spark = parts.sparkSession
    flat = [(place[k], r.name, r.verdict, r.pattern, r.explicit, list(dict.fromkeys(r.tokens))) for k, r in enumerate(rules)]
    table = spark.createDataFrame(flat, "place int, name string, verdict string, pattern string, explicit boolean, tokens array<string>")
    counts = parts.select(F.explode(_tokens()).alias("token")).groupBy("token").agg(F.count("*").alias("n"))
    filed = table.select("place", F.explode("tokens").alias("token")).join(counts, "token", "left").groupBy("place").agg(F.min_by("token", F.struct(F.coalesce("n", F.lit(0)), "token")).alias("token"))
    index = table.drop("tokens").join(filed, "place", "left").withColumn("token", F.coalesce("token", F.lit("")))
    urls = parts.select("host", "path").distinct()
    asked = urls.withColumn("token", F.explode(F.array_distinct(F.concat(_tokens(), F.array(F.lit(""))))))
    fits = asked.join(index, "token").where(F.regexp_like(F.concat("host", "path"), F.col("pattern")))
    return fits.groupBy("host", "path").agg(F.min_by(F.struct("name", "verdict", "explicit"), "place").alias("won"))


def filter_urls(df: DataFrame, url_col: str = "url", keep: tuple[str, ...] = ("page_id",), rules: tuple[Rule, ...] = SITE_RULES + WORD_RULES, default: str = "allow", plan_rules: int = PLAN_RULES) -> DataFrame:
    """Host, path, the rule that decides (null if none of the explicit ones) and the verdict, for each row.

    Among the rules that fit, explicit ones go before the method's own; the longest wins, then the earlier. A URL that
    is null, empty or without :// has an empty host and path and gets the default verdict. URLs of any length are read
    whole. Rows repeat as given, and only the URL and the kept columns are read, so that extra columns don't matter. There
    may be any number of rules; more than plan_rules are joined, with the same result.
    """
    parts = df.select(*keep, host_of(df[url_col]).alias("host"), path_of(df[url_col]).alias("path"))
    order = sorted(range(len(rules)), key=lambda k: (not rules[k].explicit, -rules[k].rank, k))
    place = {k: n for n, k in enumerate(order)}
    if len(rules) > plan_rules:
        out = parts.join(_joined(parts, rules, place), ["host", "path"], "left")
        return out.select(*keep, "host", "path", F.when(F.col("won.explicit"), F.col("won.name")).alias("rule"), F.coalesce(F.col("won.verdict"), F.lit(default)).alias("verdict"))
    index = index_rules(rules, token_counts(parts, rules))
    always = F.array(*[F.lit(place[k]) for k in index.pop("", [])]).cast("array<int>")
    if index:
        fetch = F.create_map(*[x for t, ks in sorted(index.items()) for x in (F.lit(t), F.array(*[F.lit(place[k]) for k in ks]).cast("array<int>"))])
        hits = F.concat(always, F.flatten(F.filter(F.transform(_tokens(), lambda t: F.try_element_at(fetch, t)), lambda x: x.isNotNull())))
    else:
        hits = always
    table = F.array(*[F.struct(F.lit(rules[k].name).alias("name"), F.lit(rules[k].verdict).alias("verdict"), F.lit(rules[k].pattern).alias("pattern"), F.lit(rules[k].explicit).alias("explicit")) for k in order])
    fits = F.filter(F.transform(F.array_sort(hits), lambda k: F.get(table, k)), lambda r: F.regexp_like(F.concat("host", "path"), r["pattern"]))
    out = parts.withColumn("won", F.try_element_at(fits, F.lit(1)) if rules else F.lit(None).cast("struct<name:string,verdict:string,pattern:string,explicit:boolean>"))
    return out.select(*keep, "host", "path", F.when(F.col("won.explicit"), F.col("won.name")).alias("rule"), F.coalesce(F.col("won.verdict"), F.lit(default)).alias("verdict"))
