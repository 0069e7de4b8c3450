"""Quality rules whose cutoffs carry a statistical guarantee.

Every rule turns a text into one number; a text is turned away if the number reaches the rule's cutoff.
Cutoffs are not guessed: for each stratum (language) and rule, the labelled holdout is read once and the
share of good texts lost at each candidate cutoff is tested with the exact binomial law. The cutoffs of a
rule are tested from the mildest to the strictest, and the walk ends at the first that is not certified, so
they need no correction among themselves; strata times rules are corrected by Bonferroni. Of the certified
cutoffs the one with the best gain (junk caught minus good texts lost) holds. With confidence
``1 - delta``, in no stratum does the sum over the rules lose more than ``alpha`` of the good texts.

All text work is done by Spark's own expressions; only counts by stratum, rule and level (at most
``(MOST_STRATA + 1) * rules * cutoffs * 2`` rows) come to the driver.

Nulls: a null text has no words and fails the base rule; a null language is a stratum of its own; null labels are ignored.
Repeated ids: labels are reduced to one verdict an id (bad if any is bad). Empty tables give empty results.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import pick, settle, store

#: A stratum has at least one in so many of the labelled rows; the others share one. So there are no more than this.
MOST_STRATA = 256

#: Rules: a ratio of two features, and candidate cutoffs from the mildest to the strictest.
RULES: dict[str, tuple[str, tuple[float, ...]]] = {
    "symbols": ("n_symbols / greatest(word_chars, 1)", (0.5, 0.4, 0.3, 0.25, 0.2, 0.15, 0.1, 0.07, 0.05, 0.03)),
    "capitals": ("n_upper / greatest(word_chars, 1)", (0.95, 0.9, 0.8, 0.7, 0.6, 0.5, 0.4, 0.3, 0.2)),
    "repeats": ("n_repeat_words / greatest(n_words, 1)", (0.2, 0.15, 0.1, 0.07, 0.05)),
    "lines": ("n_dup_lines / greatest(n_lines, 1)", (0.9, 0.7, 0.5, 0.4, 0.3, 0.2, 0.1)),
    "long_words": ("word_chars / greatest(n_words, 1)", (40.0, 30.0, 25.0, 20.0, 16.0, 14.0, 12.0)),
}


def features(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", stratum_col: str = "lang") -> DataFrame:
    """One narrow row per row of ``docs``: counts of words, characters, symbols, capitals, repeated lines and windows."""
    base = pick(docs, doc_id=id_col, text=text_col, stratum=stratum_col)
    text = F.coalesce(F.col("text"), F.lit(""))
    step = base.select(
        "doc_id",
        "stratum",
        F.filter(F.split(text, r"[\x20\x09-\x0D]+", -1), lambda w: w != "").alias("words"),
        F.filter(F.split(text, "\n", -1), lambda x: x.rlike(r"[^\x20\x09-\x0D]")).alias("rows"),
        (F.length(text) - F.length(F.regexp_replace(text, r"[#*$%&|<>]+", ""))).cast("long").alias("n_symbols"),
        (F.length(text) - F.length(F.regexp_replace(text, r"\p{Lu}+", ""))).cast("long").alias("n_upper"),
    )
    step = step.select(
        "doc_id",
        "stratum",
        "n_symbols",
        "n_upper",
        F.size("words").cast("long").alias("n_words"),
        F.length(F.array_join("words", "")).cast("long").alias("word_chars"),
        F.size("rows").cast("long").alias("n_lines"),
        (F.size("rows") - F.size(F.array_distinct("rows"))).cast("long").alias("n_dup_lines"),
        F.expr(
            "if(size(words) < 5, array(), transform(sequence(0, size(words) - 5), "
            "i -> xxhash64(words[i], words[i + 1], words[i + 2], words[i + 3], words[i + 4])))"
        ).alias("windows"),
    )
    counted = [c for c in step.columns if c != "windows"]
    # Only texts with some repeated window pay for the sort.
    step = step.select(
        *counted,
        F.expr(
            "if(size(array_distinct(windows)) = size(windows), array(), "
            "sort_array(transform(windows, (h, i) -> named_struct('h', h, 'i', i))))"
        ).alias("sorted"),
    )
    step = step.select(
        *counted,
        F.expr(
            "array_sort(transform(filter(sorted, (x, k) -> (k > 0 and sorted[k - 1].h = x.h) "
            "or (k + 1 < size(sorted) and sorted[k + 1].h = x.h)), x -> x.i))"
        ).alias("at"),
    )
    return step.select(
        *counted,
        F.expr(
            "aggregate(at, named_struct('c', 0L, 'e', 0L), (a, i) -> named_struct('c', a.c + i + 5 - greatest(i, a.e), 'e', i + 5L), a -> a.c)"
        ).alias("n_repeat_words"),
    )


def base_failed():
    return (F.col("n_words") < 10) | (F.lit(100) * F.col("n_repeat_words") > F.lit(20) * F.col("n_words"))


def binomial_tail(k: int, n: int, p: float) -> float:
    """P(X <= k) for X ~ Binomial(n, p), exactly up to rounding; terms fall off geometrically away from the mean."""
    if k >= n:
        return 1.0
    if k > n * p:
        return 1.0  # never small enough to certify anything
    log_term = math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1) + k * math.log(p) + (n - k) * math.log1p(-p)
    term = total = math.exp(log_term)
    for j in range(k, 0, -1):
        term *= j * (1 - p) / ((n - j + 1) * p)
        total += term
        if term < total * 1e-17:
            break
    return min(1.0, total)


@dataclass
class Cutoffs:
    """Certified cutoffs: ``by_stratum[stratum][rule]``; stratum None is the null language and ``other`` the pooled small ones."""

    alpha: float
    delta: float
    by_stratum: dict[str | None, dict[str, float]] = field(default_factory=dict)
    other: dict[str, float] = field(default_factory=dict)
    tests: int = 0


def level_columns(rules=None):
    """For each rule, its level: the place of the mildest cutoff that the score reaches, or the number of cutoffs if it reaches none."""
    out = []
    for name, (ratio, cuts) in (rules or RULES).items():
        level = F.lit(len(cuts))
        for j in range(len(cuts) - 1, -1, -1):
            level = F.when(F.expr(ratio) >= F.lit(cuts[j]), F.lit(j)).otherwise(level)
        out.append(F.struct(F.lit(name).alias("rule"), level.cast("int").alias("level")))
    return out


def certify(features_df: DataFrame, labels: DataFrame, alpha: float = 0.05, delta: float = 0.05, id_col: str = "doc_id", label_col: str = "quality", rules=None) -> Cutoffs:
    """Cutoffs by stratum from all labelled rows. Texts that fail the base rule are no part of the holdout."""
    rules = rules or RULES
    verdicts = pick(labels, doc_id=id_col, quality=label_col).where("doc_id is not null and quality is not null").groupBy("doc_id").agg(F.min("quality").alias("quality"))
    known = features_df.where(~base_failed()).select("doc_id", "stratum", F.array(*level_columns(rules)).alias("levels")).join(verdicts, "doc_id")
    counts = (
        known.select("stratum", (F.col("quality") > 0).alias("good"), F.inline("levels"))
        .groupBy("stratum", "rule", "level", "good")
        .agg(F.count(F.lit(1)).alias("n"))
    )
    # A stratum holds at least 1/MOST_STRATA of the labelled rows, else it is pooled: this bounds what comes to the driver.
    totals = counts.groupBy("stratum").agg(F.sum("n").alias("of"))
    grand = totals.agg(F.sum("of").alias("all"))
    big = totals.crossJoin(grand).where(F.col("of") * MOST_STRATA >= F.col("all")).select(F.col("stratum").alias("s"), F.lit(True).alias("own"))
    bounded = (
        counts.join(big, counts.stratum.eqNullSafe(big.s), "left")
        .select(F.when(F.col("own"), F.col("stratum")).alias("stratum"), F.coalesce("own", F.lit(False)).alias("own"), "rule", "level", "good", "n")
        .groupBy("stratum", "own", "rule", "level", "good")
        .agg(F.sum("n").alias("n"))
    )
    table: dict[tuple, dict[str, dict[bool, list[int]]]] = {}
    for r in bounded.collect():
        cuts = rules[r.rule][1]
        hist = table.setdefault((r.stratum, r.own), {}).setdefault(r.rule, {True: [0] * (len(cuts) + 1), False: [0] * (len(cuts) + 1)})
        hist[r.good][r.level] += r.n
    out = Cutoffs(alpha, delta, tests=max(1, len(table) * len(rules)))
    share = alpha / len(rules)
    for (stratum, own), hists in table.items():
        chosen: dict[str, float] = {}
        for rule, hist in hists.items():
            n, lost, caught, best = sum(hist[True]), 0, 0, 0
            for j, cut in enumerate(rules[rule][1]):
                lost, caught = lost + hist[True][j], caught + hist[False][j]
                if binomial_tail(lost, n, share) > delta / out.tests:
                    break
                if caught - lost > best:
                    best, chosen[rule] = caught - lost, cut
        if own:
            out.by_stratum[stratum] = chosen
        else:
            out.other = chosen
    return out


def verdict(cutoffs: Cutoffs, rules=None):
    """Column: true if the text stays. Compiles to comparisons with literals, by stratum."""
    rules = rules or RULES

    def fails(chosen: dict[str, float]):
        out = F.lit(False)
        for rule, cut in chosen.items():
            out = out | (F.expr(rules[rule][0]) >= F.lit(cut))
        return out

    rejected = fails(cutoffs.other)
    for stratum, chosen in cutoffs.by_stratum.items():
        rejected = F.when(F.col("stratum").eqNullSafe(F.lit(stratum).cast("string")), fails(chosen)).otherwise(rejected)
    return ~base_failed() & ~rejected


def judge(docs: DataFrame, labels: DataFrame, alpha: float = 0.05, delta: float = 0.05) -> DataFrame:
    """Features, base verdict and the certified verdict of every row of ``docs`` (doc_id, text, lang)."""
    table = settle(features(docs))
    cutoffs = certify(table, labels, alpha, delta)
    return table.select("*", base_failed().alias("base_failed"), verdict(cutoffs).alias("kept"))


def op5_quality_rules(spark, sf_dir: str) -> DataFrame:
    """Query: the digest of all documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return judge(docs, labels).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def filtered(docs: DataFrame, labels: DataFrame, alpha: float = 0.05, delta: float = 0.05) -> DataFrame:
    """The rows of ``docs`` (with all their columns) that are kept.

    Rows and their features are written once; the cutoffs come from the feature columns alone, the verdict is then read beside
    each row, so no row has to be joined with its verdict and repeated or null ids are no problem.
    """
    measured, _ = store(with_features(docs))
    cutoffs = certify(measured.withColumn("doc_id", F.col("doc_id.doc_id")), labels, alpha, delta)
    return measured.where(verdict(cutoffs)).select(*[F.col(f"doc_id.{c}").alias(c) for c in docs.columns])


def with_features(docs: DataFrame) -> DataFrame:
    packed = docs.select(F.struct(*docs.columns).alias("row"), "text", "lang")
    return features(packed, "row")


def _sql() -> str:
    """The whole query in DuckDB's SQL: features, exact binomial tests over the labelled rows, cutoffs, verdicts. (Pooling of strata
    with under 1/256 of the labels is left out; no given language is that rare.)"""
    space = r"\x20\x09-\x0D"
    cuts = ", ".join(f"('{name}', {list(cut)})" for name, (_, cut) in RULES.items())
    score = "case rule " + " ".join(f"when '{name}' then {ratio}" for name, (ratio, _) in RULES.items()) + " end"
    share, tests = 0.05 / len(RULES), len(RULES)
    return f"""
with w as (
  select doc_id, lang as stratum, coalesce(text, '') as text, regexp_extract_all(coalesce(text, ''), '[^{space}]+') as words,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^{space}]')) as rows_ from documents
), g as (
  select doc_id, i, list_slice(words, i, i + 4) as gram from (select doc_id, words, unnest(range(1, len(words) - 3)) as i from w)
), c as (
  select doc_id, i, count(*) over (partition by doc_id, gram) as n from g
), rep as (
  select doc_id, sum(least(5, coalesce(nxt - i, 5))) as n from (select doc_id, i, lead(i) over (partition by doc_id order by i) as nxt from c where n > 1) group by 1
), f as (
  select w.doc_id, stratum, cast(len(words) as bigint) as n_words, cast(length(array_to_string(words, '')) as bigint) as word_chars,
         cast(length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) as bigint) as n_symbols,
         cast(length(text) - length(regexp_replace(text, '\\p{{Lu}}', '', 'g')) as bigint) as n_upper, cast(len(rows_) as bigint) as n_lines,
         cast(len(rows_) - len(list_distinct(rows_)) as bigint) as n_dup_lines, cast(coalesce(rep.n, 0) as bigint) as n_repeat_words from w left join rep on rep.doc_id = w.doc_id
), b as (select *, n_words < 10 or 100 * n_repeat_words > 20 * n_words as base_failed from f),
r(rule, cuts) as (values {cuts}),
l as (select doc_id, min(quality) > 0 as good from labels where doc_id is not null and quality is not null group by 1),
s as (select stratum, rule, cuts, good, len(list_filter(cuts, lambda z: z > ({score}))) as level from b join l on l.doc_id = b.doc_id cross join r where not base_failed),
m as (select {tests} * count(*) as m from (select distinct stratum from s)),
h as (
  select stratum, rule, j, cuts[j + 1] as cut, count(*) filter (good) as n, count(*) filter (good and level <= j) as lost, count(*) filter (not good and level <= j) as caught
  from (select *, unnest(range(0, len(cuts))) as j from s) group by stratum, rule, j, cuts
), p as (
  select *, case when lost >= n or lost > n * {share} then 1.0 else list_sum(list_transform(range(0, lost + 1),
    lambda x: exp(lgamma(n + 1) - lgamma(x + 1) - lgamma(n - x + 1) + x * ln({share}) + (n - x) * ln(1 - {share})))) end as p from h
), ok as (select *, bool_and(p.p <= 0.05 / m) over (partition by stratum, rule order by j) as certified from p cross join m),
best as (select stratum, rule, arg_min(cut, j - 1000 * (caught - lost)) as cut from ok where certified and caught > lost group by 1, 2),
bad as (select distinct doc_id from b join best on b.stratum is not distinct from best.stratum where ({score}) >= best.cut)
select b.doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, not base_failed and bad.doc_id is null as kept
from b left join bad on bad.doc_id = b.doc_id
"""


OP5_SQL = _sql()
