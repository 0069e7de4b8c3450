r"""Personal data by weak supervision, with Spark expressions only.

Base spans follow four stated patterns and always stay. On top, loose patterns propose candidates (opaque tokens, contacts
written in other ways). Labelers vote on each candidate (yes, no, abstain): patterns of its form, gazetteers of
telling words before it, and its context. Expectation-maximisation over the counts of vote
patterns estimates how reliable each labeler is and how likely each candidate is personal data; with these soft
labels a logistic regression over span features is trained, and it decides. Votes and features are small sets, so what comes to
the driver are counts by vote pattern (3**5 at most) and by feature tuple (``prod(LEVELS)`` at most), over all documents.

Places are code points, ends exclusive. Java's regular expressions recurse on repeated groups, so the patterns
are written with possessive repeats that match the same strings without recursion.

Nulls: a null text is empty and has no spans. Repeated rows and ids are judged row by row. Empty tables give empty results.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import pick, settle, store

#: The base kinds in their order, then the kinds that the method adds.
KINDS = ("email", "ip", "card", "phone", "secret", "contact")

#: Same matches as the stated patterns (fixed values); a match of "card" is a whole chain of 12 to 19 digits.
BASE = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"(?<![0-9])(?<![0-9][\x20-])[0-9](?:[\x20-]?[0-9]){11,18}+(?![\x20-]?[0-9])",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Loose proposals.
LOOSE = {
    "secret": r"[A-Za-z0-9_+/=-]{16,}+",
    "contact": r"(?<![0-9+(.-])\(?[0-9]{3}\)?[\x20.-][0-9]{3}[\x20.-][0-9]{4}(?![0-9.-])|(?<![A-Za-z0-9])[A-Za-z0-9._-]{2,40}+ ?[\[(]at[\])] ?[A-Za-z0-9-]{2,40}+ ?[\[(]dot[\])] ?[A-Za-z]{2,10}+",
}
#: Gazetteers: words before a span that announce a secret or a contact.
TELLING = ("token", "secret", "key", "apikey", "password", "passwd", "pwd", "bearer", "credential", "auth", "phone", "tel", "call", "fax", "mobile", "mail", "email", "contact", "telefon", "correo", "courriel")

LABELERS = ("form", "gazetteer", "assignment", "digits", "monotony")
#: Features and how many levels each has.
LEVELS = {"kind": 2, "length": 5, "digits": 5, "capitals": 3, "before": 4, "after": 4, "telling": 2, "hex": 2}
BLOCK = 128


def _located(df: DataFrame, columns: dict[str, tuple[str, Column]]) -> DataFrame:
    """Adds, per kind, an array of (s, e, m, left, next) for all matches; ``columns``: kind -> (pattern, cheap test of the text).

    Starts are running sums over matches and the gaps between them, by blocks of ``BLOCK`` so that a text with very many
    matches costs little more than one pass.
    """
    kept = df.columns
    empty = F.expr("cast(array() as array<string>)")
    df = df.select(*kept, *[F.when(test, F.regexp_extract_all("text", F.lit(p), F.lit(0))).otherwise(empty).alias(f"m_{k}") for k, (p, test) in columns.items()])
    df = df.select("*", *[F.when(F.size(f"m_{k}") > 0, F.split("text", p, -1)).otherwise(empty).alias(f"g_{k}") for k, (p, _) in columns.items()])
    df = df.select("*", *[F.expr(f"transform(m_{k}, (x, i) -> length(g_{k}[i]) + length(x))").alias(f"a_{k}") for k in columns])
    df = df.select("*", *[F.expr(f"if(size(a_{k}) = 0, array(), transform(sequence(0, size(a_{k}) - 1, {BLOCK}), b -> aggregate(slice(a_{k}, b + 1, {BLOCK}), 0, (t, x) -> t + x)))").alias(f"b_{k}") for k in columns])
    df = df.select("*", *[F.expr(f"transform(b_{k}, (x, i) -> aggregate(slice(b_{k}, 1, i), 0, (t, y) -> t + y))").alias(f"c_{k}") for k in columns])
    spans = [
        F.expr(
            f"transform(transform(m_{k}, (x, i) -> named_struct('m', x, 'i', i, 's', c_{k}[cast(i / {BLOCK} as int)] + length(g_{k}[i]) + aggregate(slice(a_{k}, i - i % {BLOCK} + 1, i % {BLOCK}), 0, (t, y) -> t + y))), "
            f"z -> named_struct('s', z.s, 'e', z.s + length(z.m), 'm', z.m, 'left', right(g_{k}[z.i], 24), 'next', left(g_{k}[z.i + 1], 1)))"
        ).alias(k)
        for k in columns
    ]
    return df.select(*kept, *spans)


def _digits(x: str) -> str:
    return f"regexp_replace({x}, '[^0-9]', '')"


#: What a match must also satisfy.
_LUHN = (
    "aggregate(sequence(0, length(d) - 1), 0, (t, i) -> t + if(i % 2 = 0, cast(substring(d, length(d) - i, 1) as int), "
    "cast(substring(d, length(d) - i, 1) as int) * 2 - if(cast(substring(d, length(d) - i, 1) as int) > 4, 9, 0))) % 10 = 0"
)
_VALID = {
    "email": "true",
    "ip": "forall(split(x.m, '[.]'), p -> coalesce(try_cast(p as int) <= 255, false))",
    "card": f"exists(array({_digits('x.m')}), d -> {_LUHN})",
    "phone": f"length({_digits('x.m')}) between 9 and 15",
}


def spans(docs: DataFrame) -> DataFrame:
    """doc_id, base (valid base spans: s, k, e), candidates (kind, s, e, votes, features); ``docs`` has doc_id and text."""
    text = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    wanted = {
        "email": (BASE["email"], F.contains("text", F.lit("@"))),
        "ip": (BASE["ip"], F.lit(True)),
        "card": (BASE["card"], F.lit(True)),
        "phone": (BASE["phone"], F.contains("text", F.lit("+"))),
        "secret": (LOOSE["secret"], F.lit(True)),
        "contact": (LOOSE["contact"], F.lit(True)),
    }
    found = _located(text, wanted).drop("text")
    base = [F.expr(f"transform(filter({k}, x -> {_VALID[k]}), x -> named_struct('s', x.s, 'k', {i}, 'e', x.e))") for i, k in enumerate(KINDS[:4])]
    loose = F.concat(*[F.expr(f"transform({k}, x -> named_struct('k', {i}, 's', x.s, 'e', x.e, 'm', x.m, 'left', x.left, 'next', x.next))") for i, k in enumerate(KINDS) if i > 3])
    found = found.select("doc_id", F.array_sort(F.concat(*base)).alias("base"), loose.alias("loose"))
    return found.select("doc_id", "base", F.expr(f"transform(transform(loose, x -> {_MEASURED}), x -> {_JUDGED})").alias("candidates"))


_WORDS = "|".join(TELLING)
_MEASURED = (
    "named_struct('k', x.k, 's', x.s, 'e', x.e, 'm', x.m, 'n', length(x.m), 'd', length(regexp_replace(x.m, '[^0-9]', '')), "
    "'u', length(regexp_replace(x.m, '[^A-Z]', '')), 'l', length(regexp_replace(x.m, '[^a-z]', '')), "
    f"'t', x.left rlike '(?i)(?:{_WORDS})[^A-Za-z]*$', 'a', x.left rlike '[=:][ ]?[\"\\']?$', 'left', x.left, 'next', x.next, "
    "'hex', x.m rlike '^[0-9a-f]{24,}$' or x.m rlike '^[0-9A-F]{24,}$', 'flat', x.m rlike '^(.)\\\\1*$' or x.m rlike '^[_+/=-]+$')"
)
_JUDGED = (
    "named_struct('k', x.k, 's', x.s, 'e', x.e, 'votes', array("
    # form: the shape of a key or of a written-out contact; a mere word or number is no secret
    "if(x.k = 5 or x.hex or (x.n >= 20 and x.d >= 3 and x.u >= 3 and x.l >= 3), 1, if(x.d = 0 or x.d = x.n, -1, 0)), "
    "if(x.t, 1, 0), "
    "if(x.a, 1, if(x.next = '@' or x.next = '.', -1, 0)), "
    "if(x.d = 0, -1, if(x.d * 5 >= x.n and x.d < x.n, 1, 0)), "
    "if(x.flat, -1, if(x.u + x.l = x.n and x.u <= 1, -1, 0))), "
    "'f', array(x.k - 4, case when x.n < 20 then 0 when x.n < 28 then 1 when x.n < 36 then 2 when x.n < 48 then 3 else 4 end, "
    "case when x.d = 0 then 0 when x.d * 10 < x.n then 1 when x.d * 3 < x.n then 2 when x.d < x.n then 3 else 4 end, "
    "case when x.u = 0 then 0 when x.u * 2 < x.n then 1 else 2 end, "
    "case when x.left rlike '[\"\\']$' then 1 when x.left rlike '[=:][ ]?$' then 2 when x.left rlike '[A-Za-z0-9]$' then 3 else 0 end, "
    "case when x.next in ('\"', '\\'') then 1 when x.next = '@' then 2 when x.next rlike '[.,;:)]' then 3 else 0 end, "
    "if(x.t, 1, 0), if(x.hex, 1, 0)))"
)


def reliabilities(patterns: list[tuple[tuple[int, ...], int]], rounds: int = 30) -> tuple[float, list[dict[int, tuple[float, float]]], dict[tuple[int, ...], float]]:
    """Expectation-maximisation for labelers that vote 1, 0 or -1 independently given the truth.

    Returns the share of true spans, each labeler's chance of every vote given (true, false), and the posterior of each pattern.
    Starts from the vote majority; smoothing keeps every chance above zero.
    """
    n_labelers = len(LABELERS)
    belief = {v: 1 / (1 + math.exp(-2.0 * sum(v))) for v, _ in patterns}
    share, chance = 0.5, [{x: (1 / 3, 1 / 3) for x in (-1, 0, 1)} for _ in range(n_labelers)]
    for _ in range(rounds):
        yes = sum(belief[v] * n for v, n in patterns)
        total = sum(n for _, n in patterns)
        share = (yes + 1) / (total + 2)
        chance = []
        for j in range(n_labelers):
            odds = {}
            for x in (-1, 0, 1):
                a = sum(belief[v] * n for v, n in patterns if v[j] == x)
                b = sum((1 - belief[v]) * n for v, n in patterns if v[j] == x)
                odds[x] = ((a + 1) / (yes + 3), (b + 1) / (total - yes + 3))
            chance.append(odds)
        for v in belief:
            a = math.log(share) + sum(math.log(chance[j][v[j]][0]) for j in range(n_labelers))
            b = math.log(1 - share) + sum(math.log(chance[j][v[j]][1]) for j in range(n_labelers))
            belief[v] = 1 / (1 + math.exp(min(700.0, b - a)))
    return share, chance, belief


def train(rows: list[tuple[tuple[int, ...], float, float]], rounds: int = 300, rate: float = 1.0, ridge: float = 1e-3) -> tuple[float, list[list[float]]]:
    """Logistic regression over one-hot levels: rows of (levels, weight, soft label). Returns the intercept and weights by feature and level."""
    sizes = list(LEVELS.values())
    bias, weight = 0.0, [[0.0] * s for s in sizes]
    total = sum(n for _, n, _ in rows) or 1.0
    for _ in range(rounds):
        g0, g = 0.0, [[0.0] * s for s in sizes]
        for f, n, y in rows:
            z = bias + sum(weight[j][x] for j, x in enumerate(f))
            d = n * (1 / (1 + math.exp(-max(-30.0, min(30.0, z)))) - y) / total
            g0 += d
            for j, x in enumerate(f):
                g[j][x] += d
        bias -= rate * g0
        for j, s in enumerate(sizes):
            for x in range(s):
                weight[j][x] -= rate * (g[j][x] + ridge * weight[j][x])
    return bias, weight


def classifier(found: DataFrame) -> Column | None:
    """The trained decision on a candidate ``x``, as SQL over its features; None if there are no candidates at all."""
    each = found.select(F.explode("candidates").alias("c")).select("c.votes", "c.f")
    counts = [(tuple(r.votes), tuple(r.f), r["n"]) for r in each.groupBy("votes", "f").agg(F.count(F.lit(1)).alias("n")).collect()]
    if not counts:
        return None
    patterns: dict[tuple[int, ...], int] = {}
    for v, _, n in counts:
        patterns[v] = patterns.get(v, 0) + n
    _, _, belief = reliabilities(sorted(patterns.items()))
    soft: dict[tuple[int, ...], list[float]] = {}
    for v, f, n in counts:
        x = soft.setdefault(f, [0.0, 0.0])
        x[0] += n
        x[1] += n * belief[v]
    rows = [(f, n, y / n) for f, (n, y) in sorted(soft.items())]
    bias, weight = train(rows)
    lists = [f"array({', '.join(f'{w!r}D' for w in ws)})[x.f[{j}]]" for j, ws in enumerate(weight)]
    return f"{bias!r}D + {' + '.join(lists)} >= 0"


def detect(docs: DataFrame, text_col: str = "text", id_col: str = "doc_id") -> DataFrame:
    """doc_id, base, added (arrays of s, k, e sorted by s, k) of every row."""
    found = settle(spans(pick(docs, doc_id=id_col, text=text_col)))
    return found.select("doc_id", "base", _added(classifier(found)).alias("added"))


def _added(decision: str | None) -> Column:
    if decision is None:
        return F.expr("cast(array() as array<struct<s:int,k:int,e:int>>)")
    return F.expr(f"array_sort(transform(filter(candidates, x -> {decision}), x -> named_struct('s', x.s, 'k', x.k, 'e', x.e)))")


def written(column: str) -> Column:
    names = ", ".join(f"'{k}'" for k in KINDS)
    return F.expr(f"array_join(transform({column}, x -> concat_ws(':', array({names})[x.k], x.s, x.e)), ',')")


def op2_personal_data(spark, sf_dir: str) -> DataFrame:
    """Query: counts and spans of every document."""
    got = detect(spark.read.parquet(f"{sf_dir}/documents.parquet")).select("doc_id", "base", F.array_sort(F.concat("base", "added")).alias("all"))
    counts = [F.expr(f"cast(size(filter(base, x -> x.k = {i})) as long)").alias(f"n_{k}") for i, k in enumerate(KINDS[:4])]
    return got.select("doc_id", *counts, F.sha2(written("base").cast("binary"), 256).alias("base_sha256"), written("all").alias("spans"))


def redacted(docs: DataFrame, columns: tuple[str, ...]) -> DataFrame:
    """``docs`` with every span replaced by its kind in brackets; n_chars follows the new text.

    Rows and their spans are written once; the classifier reads the candidates alone, and the texts are then rewritten where they are, without a join.
    """
    packed = pick(docs, *columns).select(F.struct(*columns).alias("doc_id"), "text")
    marked, _ = store(spans(packed))
    decision = classifier(marked.select("candidates"))
    found = marked.select(F.col("doc_id").alias("row"), F.array_sort(F.concat("base", _added(decision))).alias("all"))
    # Spans that start before the end of those before them are dropped from cutting: the furthest end counts.
    found = found.select(
        "row",
        F.expr(
            "aggregate(all, cast(array() as array<struct<s:int,k:int,e:int>>), (t, x) -> if(size(t) > 0 and element_at(t, -1).e > x.s, "
            "if(element_at(t, -1).e >= x.e, t, concat(slice(t, 1, size(t) - 1), array(named_struct('s', element_at(t, -1).s, 'k', element_at(t, -1).k, 'e', x.e)))), concat(t, array(x))))"
        ).alias("cut"),
    )
    names = ", ".join(f"'[{k.upper()}]'" for k in KINDS)
    text = F.expr(
        f"concat(array_join(transform(cut, (x, i) -> concat(substring(row.text, if(i = 0, 0, cut[i - 1].e) + 1, x.s - if(i = 0, 0, cut[i - 1].e)), array({names})[x.k])), ''), "
        "substring(row.text, element_at(cut, -1).e + 1))"
    )
    found = found.select("row", F.when(F.size("cut") > 0, text).otherwise(F.col("row.text")).alias("text"))
    out = {"text": F.col("text"), "n_chars": F.length("text").cast("long")}
    return found.select(*[out.get(c, F.col(f"row.{c}")).alias(c) for c in columns])
