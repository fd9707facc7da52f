"""URL filter with DataFrame functions only: pattern rules indexed by their rarest literal token.

Each rule is a regular expression together with the tokens (runs of a-z, 0-9) that every
url it fits must hold. Over all urls the tokens of rules are counted once; a rule is then
filed under its rarest token. A url's tokens fetch the rules filed under them from a table
of buckets, and only those rules run their expressions. The table has a row for each rule,
is a constant of the plan, and is refused beyond ``MOST_RULES``. Everything is a projection:
no exchange besides the count, and a hot host costs no more than its rows.

Host rules (host, path) fit a host and its subdomains where the path starts with theirs; the
longest that fits wins. Patterns stand in a small notation: ``^`` is a separator or an end,
``*`` any text. A url that no host rule fits is blocked if a pattern fits, else allowed.

Defined results: a null url, or one without "://", has empty host and path, fits no host
rule, and is allowed unless a pattern fits; repeated rows are judged each; rules with no
literal token are tested on every url; other columns are ignored.
"""

from __future__ import annotations

import json
import re
import string
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .line_dedup import ascii_lower

MOST_RULES = 100_000


@dataclass(frozen=True)
class HostRule:
    action: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path

    def regex(self) -> str:
        return rf"(?s)^(?:[^/]*\.)?{re.escape(self.name)}"

    def tokens(self) -> list[str]:
        """Host labels and path parts; a part that the rule leaves open at its end is no token."""
        closed = self.path if self.path[-1:] in ("", "/") else self.path.rpartition("/")[0]
        return _tokens(self.host) + _tokens(re.sub(r"[A-Za-z0-9]+$", "", closed))


@dataclass(frozen=True)
class Pattern:
    text: str

    @property
    def name(self) -> str:
        return self.text

    def regex(self) -> str:
        parts = {"^": r"(?:[^a-z0-9]|^|$)", "*": ".*"}
        return "(?s)" + "".join(parts.get(c) or re.escape(c) for c in self.text)

    def tokens(self) -> list[str]:
        return re.findall(r"(?<![a-z0-9*])(?<!^)[a-z0-9]+(?![a-z0-9*])(?!$)", self.text)


def _tokens(text: str) -> list[str]:
    return [t for t in re.split("[^a-z0-9]+", text.lower()) if t]


# The host rules of the query, then words of gambling, adult, pharmacy, piracy and advertising sites.
HOST_RULES = [HostRule("allow", "com", "/"), HostRule("block", "example.com", "/en/"), HostRule("allow", "www.example.com", "/en/"), HostRule("block", "net", "/es/"), HostRule("block", "net", "/fr/")]
WORDS = ["adserver", "adult", "bets", "betting", "casino", "doubleclick", "gambling", "jackpot", "pills", "poker", "porn", "sex", "slots", "torrent", "viagra", "warez", "xxx"]
PATTERNS = [Pattern(f"^{w}^") for w in WORDS]


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host and path; both empty where there is no "://"."""
    rest = F.when(F.instr(url, "://") > 0, F.substring_index(F.substr(url, F.instr(url, "://") + 3), "#", 1))
    rest = F.substring_index(rest, "?", 1)
    host = F.substring_index(rest, "/", 1)
    return F.coalesce(ascii_lower(host), F.lit("")), F.coalesce(F.substr(rest, F.length(host) + 1), F.lit(""))


def url_tokens(url: Column) -> Column:
    return F.array_remove(F.array_distinct(F.split(ascii_lower(F.coalesce(url, F.lit(""))), "[^a-z0-9]+", -1)), "")


def rare_tokens(pages: DataFrame, rules: list) -> dict[str, str]:
    """Each rule's rarest token over all urls ('' if it has none); counts of rule tokens only are gathered."""
    wanted = sorted({t for r in rules for t in r.tokens()})
    words = pages.sparkSession.createDataFrame([(w,) for w in wanted], "token string")
    seen = pages.select(F.explode(url_tokens(F.col("url"))).alias("token")).join(F.broadcast(words), "token", "left_semi")
    n = {r.token: r.n for r in seen.groupBy("token").agg(F.count("*").alias("n")).collect()} if wanted else {}
    return {r.name: min(((n.get(t, 0), t) for t in r.tokens()), default=(0, ""))[1] for r in rules}


_RULE = "struct<token:string,name:string,regex:string,action:string,size:int,of_host:boolean>"


def judge(pages: DataFrame, host_rules: list[HostRule] | None = None, patterns: list[Pattern] | None = None) -> DataFrame:
    """page_id, host, path, rule, verdict."""
    host_rules = HOST_RULES if host_rules is None else host_rules
    patterns = PATTERNS if patterns is None else patterns
    if len(host_rules) + len(patterns) > MOST_RULES:
        raise ValueError(f"more than {MOST_RULES} rules")
    spark = pages.sparkSession
    rare = rare_tokens(pages, [*host_rules, *patterns])
    rows = [{"token": rare[r.name], "name": r.name, "regex": r.regex(), "action": getattr(r, "action", "block"), "size": len(r.name), "of_host": isinstance(r, HostRule)} for r in [*host_rules, *patterns]]
    size = max(1, 2 * len(rows))
    place = dict(spark.createDataFrame([(t,) for t in sorted({r["token"] for r in rows})] or [("",)], "t string").select("t", F.pmod(F.xxhash64("t"), F.lit(size)).cast("int")).collect())
    table: list[list[dict]] = [[] for _ in range(size)]
    for r in rows:
        table[place[r["token"]]].append(r)
    buckets = F.from_json(F.lit(json.dumps(table)), f"array<array<{_RULE}>>")
    tokens = F.concat(F.array(F.lit("")), url_tokens(F.col("url")))
    fetched = F.flatten(F.transform(tokens, lambda t: F.filter(F.get(buckets, F.pmod(F.xxhash64(t), F.lit(size)).cast("int")), lambda r: r["token"] == t)))
    host, path = url_parts(F.col("url"))
    parts = pages.select("page_id", host.alias("host"), path.alias("path"), ascii_lower(F.coalesce("url", F.lit(""))).alias("__low"), fetched.alias("__fetched"))
    fits = F.filter("__fetched", lambda r: F.rlike(F.when(r["of_host"], F.concat("host", "path")).otherwise(F.col("__low")), r["regex"]))
    best = F.array_max(F.transform(F.filter("__fits", lambda r: r["of_host"]), lambda r: F.struct(r["size"].alias("size"), r["name"].alias("name"), r["action"].alias("action"))))
    out = parts.select("page_id", "host", "path", fits.alias("__fits")).select("page_id", "host", "path", best.alias("__best"), F.exists("__fits", lambda r: ~r["of_host"]).alias("__bad"))
    return out.select("page_id", "host", "path", F.col("__best.name").alias("rule"), F.coalesce("__best.action", F.when(F.col("__bad"), "block").otherwise("allow")).alias("verdict"))


_LOW = f"translate(%s, '{string.ascii_uppercase}', '{string.ascii_lowercase}')"
ORACLE = f"""
WITH p AS (SELECT page_id, coalesce(url, '') AS url, CASE WHEN instr(url, '://') > 0 THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
q AS (SELECT page_id, url, {_LOW % "regexp_extract(rest, '^[^/?#]*')"} AS host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM p),
r AS (SELECT *, CASE
  WHEN (host = 'www.example.com' OR ends_with(host, '.www.example.com')) AND starts_with(path, '/en/') THEN 'www.example.com/en/'
  WHEN (host = 'example.com' OR ends_with(host, '.example.com')) AND starts_with(path, '/en/') THEN 'example.com/en/'
  WHEN (host = 'net' OR ends_with(host, '.net')) AND starts_with(path, '/es/') THEN 'net/es/'
  WHEN (host = 'net' OR ends_with(host, '.net')) AND starts_with(path, '/fr/') THEN 'net/fr/'
  WHEN (host = 'com' OR ends_with(host, '.com')) AND starts_with(path, '/') THEN 'com/' END AS rule FROM q)
SELECT page_id, host, path, rule, CASE
  WHEN rule IN ('com/', 'www.example.com/en/') THEN 'allow' WHEN rule IS NOT NULL THEN 'block'
  WHEN regexp_matches({_LOW % "url"}, '(^|[^a-z0-9])({"|".join(WORDS)})([^a-z0-9]|$)') THEN 'block' ELSE 'allow' END AS verdict
FROM r
"""
