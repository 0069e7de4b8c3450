r"""URL filters: pattern rules reached through their rarest literal token.

A rule is a regular expression over the canonical url (lower-case host followed by the path) or, with
``on="url"``, over the whole url, with a verdict and a rank. Every rule is filed under one literal token that each url it can match
must contain as a whole token; of the tokens a rule offers, the one that the fewest urls contain is taken, so
that few urls fetch it. A url's tokens fetch candidate rules from the index, and only these run
their regular expression. A rule with no whole literal token is a candidate for every url.

With up to ``MOST_RULES`` rules the whole judgement is one projection of Spark expressions: no shuffle, no Python. The index is then a literal table
in which a token's checksum gives the place of its rules. Longer lists are a table of rules, and ``judge_by_join`` does the same by
joins on the token. ``rules_from`` reads a list from a table; ``without_token`` names the rules that every url has to try.

Nulls: a null url or one without ``://`` has an empty host and path; it is allowed. Repeated rows and ids are judged one by one.
"""

from __future__ import annotations

import re
import zlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import pick

MOST_RULES = 20_000


@dataclass(frozen=True)
class Rule:
    """``name`` is reported; ``tokens`` are literal tokens (lower case) that a matching url must have whole."""

    name: str
    regex: str
    verdict: str
    rank: int
    tokens: tuple[str, ...]
    base: bool = False


def place_rule(host: str, path: str, verdict: str) -> Rule:
    """A rule for a host, its subdomains, and all paths that start with ``path``; the longest such rule wins."""
    text = host + path
    whole = re.findall(r"[a-z0-9]+", host)
    # A token of the path is whole only if something other than a token character follows it within the rule.
    whole += [m[1].lower() for m in re.finditer(r"(?<![A-Za-z0-9])([A-Za-z0-9]+)(?=[^A-Za-z0-9])", path)]
    quoted = re.sub(r"([^A-Za-z0-9/_-])", r"\\\1", text)
    return Rule(text, rf"^(?:[^/]*\.)?{quoted}", verdict, 1000 + len(text), tuple(dict.fromkeys(whole)), True)


def pattern_rule(name: str, regex: str, verdict: str, tokens: tuple[str, ...], rank: int = 0) -> Rule:
    return Rule(name, regex, verdict, rank, tokens)


#: The stated place rules: fixed values.
PLACE_RULES = (
    place_rule("com", "/en/", "block"),
    place_rule("example.com", "/en/7", "allow"),
    place_rule("net", "/de/", "allow"),
    place_rule("example.net", "/de/8", "block"),
    place_rule("org", "/es/", "block"),
)
#: Method rules used where no place rule fits: advertising and tracking hosts and paths; an exception outranks a block.
PATTERN_RULES = (
    pattern_rule("ads-track-host", r"^(?:[^/]*\.)?ads-track\.", "block", ("ads", "track")),
    pattern_rule("ad-server-host", r"^(?:[^/]*\.)?adserver\.", "block", ("adserver",)),
    pattern_rule("click-host", r"^(?:[^/]*\.)?doubleclick\.", "block", ("doubleclick",)),
    pattern_rule("pixel-path", r"/pixel(?:/|\.gif$)", "block", ("pixel",)),
    pattern_rule("banner-path", r"/banner/[0-9]+x[0-9]+/", "block", ("banner",)),
    pattern_rule("banners-path", r"/banners/[0-9]+x[0-9]+/", "block", ("banners",)),
    pattern_rule("consent-exception", r"^(?:[^/]*\.)?ads-track\.[^/]*/consent/", "allow", ("consent",), 1),
)


def with_parts(pages: DataFrame, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """page_id, url, host, path."""
    base = pick(pages, page_id=id_col, url=url_col)
    # All that follows the first "://": empty where there is none.
    rest = F.when(F.instr("url", "://") > 0, F.expr("substr(url, instr(url, '://') + 3)")).otherwise(F.lit(""))
    step = base.select("page_id", "url", F.coalesce(rest, F.lit("")).alias("rest"))
    host = F.regexp_extract("rest", r"(?s)^[^/?#]*", 0)
    lowered = F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    return step.select("page_id", "url", lowered.alias("host"), F.regexp_extract("rest", r"(?s)^[^/?#]*([^?#]*)", 1).alias("path"))


def url_tokens(text: Column) -> Column:
    return F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(r"[a-z0-9]+"), F.lit(0)))


def token_counts(parts: DataFrame, rules) -> dict[str, int]:
    """In how many urls each literal token of the rules occurs: one row per token of the rule list comes back."""
    literals = sorted({t for r in rules for t in r.tokens})
    if not literals:
        return {}
    hit = parts.select(F.explode(F.array_intersect(url_tokens(F.concat("host", "path")), F.array(*[F.lit(t) for t in literals]))).alias("token"))
    return {r.token: r["n"] for r in hit.groupBy("token").agg(F.count(F.lit(1)).alias("n")).collect()}


def index(rules, counts: dict[str, int]) -> tuple[dict[str, list[Rule]], list[Rule]]:
    """Rules by their rarest token, and the rules that have none."""
    if len(rules) > MOST_RULES:
        raise ValueError(f"{len(rules)} rules; at most {MOST_RULES} fit a literal index")
    filed: dict[str, list[Rule]] = {}
    loose: list[Rule] = []
    for r in rules:
        if r.tokens:
            filed.setdefault(min(r.tokens, key=lambda t: (counts.get(t, 0), t)), []).append(r)
        else:
            loose.append(r)
    return filed, loose


def _literal(rules: list[Rule]) -> Column:
    if not rules:
        return F.expr("cast(array() as array<struct<rank:int,name:string,regex:string,verdict:string,base:boolean>>)")
    return F.array(*[
        F.struct(F.lit(r.rank).alias("rank"), F.lit(r.name).alias("name"), F.lit(r.regex).alias("regex"), F.lit(r.verdict).alias("verdict"), F.lit(r.base).alias("base")) for r in rules
    ])


RULE_TYPE = "array<struct<rank:int,name:string,regex:string,verdict:string,base:boolean>>"


def fetched(filed: dict[str, list[Rule]], tokens: str) -> Column:
    """The rules filed under any of the url's tokens: one look in a literal table for each token that has rules."""
    if not filed:
        return F.expr(f"cast(array() as {RULE_TYPE})")
    size = 1 << len(filed).bit_length()
    places: list[list[str]] = [[] for _ in range(size)]
    for t in sorted(filed):
        places[zlib.crc32(t.encode()) % size].append(t)
    empty = F.expr(f"cast(array() as array<struct<token:string,rules:{RULE_TYPE}>>)")
    table = F.array(*[F.array(*[F.struct(F.lit(t).alias("token"), _literal(filed[t]).alias("rules")) for t in ts]) if ts else empty for ts in places])
    known = F.array(*[F.lit(t) for t in sorted(filed)])

    def look(t: Column) -> Column:
        here = F.element_at(table, (F.pmod(F.crc32(t.cast("binary")), F.lit(size)) + 1).cast("int"))
        return F.flatten(F.transform(F.filter(here, lambda e: e["token"] == t), lambda e: e["rules"]))

    return F.flatten(F.transform(F.array_intersect(tokens, known), look))


def without_token(rules) -> list[str]:
    """Names of the rules that offer no token: each of them runs on every url."""
    return [r.name for r in rules if not r.tokens]


def rules_from(table: DataFrame) -> list[Rule]:
    """A rule list from ``table(name, regex, verdict, rank, tokens, base)``; longer ones than ``MOST_RULES`` go to ``judge_by_join`` as they are."""
    rows = table.select("name", "regex", "verdict", "rank", "tokens", "base").limit(MOST_RULES + 1).collect()
    if len(rows) > MOST_RULES:
        raise ValueError(f"over {MOST_RULES} rules: use judge_by_join")
    return [Rule(r["name"], r["regex"], r["verdict"], r["rank"], tuple(r["tokens"] or ()), bool(r["base"])) for r in rows]


def rule_table(spark, rules) -> DataFrame:
    return spark.createDataFrame([(r.name, r.regex, r.verdict, r.rank, list(r.tokens), r.base) for r in rules], "name string, regex string, verdict string, rank int, tokens array<string>, base boolean")


def decided(step: DataFrame) -> DataFrame:
    """The verdict from ``matched``, the matching rules from the highest rank down."""
    placed = F.try_element_at(F.filter("matched", lambda r: r["base"]), F.lit(1))
    first = F.try_element_at(F.col("matched"), F.lit(1))
    step = step.select("page_id", "host", "path", "matched", placed.alias("placed"), first.alias("first"))
    return step.select("page_id", "host", "path", F.col("placed.name").alias("rule"), F.coalesce("placed.verdict", "first.verdict", F.lit("allow")).alias("verdict"), F.col("matched.name").alias("matched"))


def judge(pages: DataFrame, rules=PLACE_RULES + PATTERN_RULES, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """page_id, host, path, rule (of a fitting place rule), verdict, matched (names of all rules that match)."""
    parts = with_parts(pages, id_col, url_col)
    filed, loose = index(rules, token_counts(parts, rules))
    text = F.concat("host", "path")
    step = parts.select("page_id", "host", "path", text.alias("subject"), url_tokens(text).alias("tokens"))
    step = step.select("page_id", "host", "path", "subject", F.concat(fetched(filed, "tokens"), _literal(loose)).alias("candidates"))
    matched = F.filter("candidates", lambda r: F.rlike(F.col("subject"), r["regex"]))
    return decided(step.select("page_id", "host", "path", F.sort_array(matched, asc=False).alias("matched")))


def judge_by_join(pages: DataFrame, rules: DataFrame, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """As ``judge``, for a table of rules of any length: each different url text meets the rules filed under its tokens by a join, once.

    A rule without tokens is filed under the empty token, which every url has."""
    parts = with_parts(pages, id_col, url_col).withColumn("subject", F.concat("host", "path"))
    subjects = parts.select("subject").distinct()
    tokens = subjects.select("subject", F.explode(F.concat(url_tokens(F.col("subject")), F.array(F.lit("")))).alias("token"))
    offers = rules.select("name", F.explode(F.when(F.size(F.coalesce("tokens", F.array())) > 0, F.col("tokens")).otherwise(F.array(F.lit("")))).alias("token"))
    counts = tokens.join(offers.select("token").distinct(), "token", "left_semi").groupBy("token").agg(F.count(F.lit(1)).alias("n"))
    filed = offers.join(counts, "token").groupBy("name").agg(F.min(F.struct("n", "token")).alias("least")).select("name", "least.token")
    listed = rules.join(filed, "name").select("token", F.struct(F.col("rank").cast("int").alias("rank"), "name", "regex", "verdict", "base").alias("rule"))
    hits = tokens.join(listed, "token").where(F.rlike("subject", F.col("rule.regex"))).groupBy("subject").agg(F.sort_array(F.collect_list("rule"), asc=False).alias("matched"))
    step = parts.join(hits, "subject", "left")
    return decided(step.withColumn("matched", F.coalesce("matched", F.expr(f"cast(array() as {RULE_TYPE})"))))


def op9_url_filter(spark, sf_dir: str) -> DataFrame:
    """Query: the verdict on every page."""
    return judge(spark.read.parquet(f"{sf_dir}/pages.parquet")).select("page_id", "host", "path", "rule", "verdict")


OP9_SQL = r"""
with a as (
  select page_id, coalesce(case when instr(url, '://') > 0 then substr(url, instr(url, '://') + 3) else '' end, '') as rest from pages
), b as (
  select page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as host,
         regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) as path from a
), r(h, p, v) as (values ('com','/en/','block'), ('example.com','/en/7','allow'), ('net','/de/','allow'), ('example.net','/de/8','block'), ('org','/es/','block')),
c as (
  select b.page_id, max_by(h || p, length(h || p)) as rule, max_by(v, length(h || p)) as v
  from b join r on (b.host = r.h or ends_with(b.host, '.' || r.h)) and starts_with(b.path, r.p) group by 1
)
select b.page_id, b.host, b.path, c.rule,
  coalesce(c.v, case
    when regexp_matches(host || path, '^([^/]*\.)?ads-track\.[^/]*/consent/') then 'allow'
    when regexp_matches(host || path, '^([^/]*\.)?ads-track\.') or regexp_matches(host || path, '^([^/]*\.)?(adserver|doubleclick)\.')
      or regexp_matches(host || path, '/pixel(/|\.gif$)') or regexp_matches(host || path, '/banners?/[0-9]+x[0-9]+/') then 'block'
    else 'allow' end) as verdict
from b left join c on b.page_id = c.page_id
"""
