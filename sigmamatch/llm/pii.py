"""Personal data by weak supervision, in DataFrame expressions only.

Spans come from patterns: four base kinds, which always stay, and wider candidates (identity numbers,
bank accounts, local phone numbers, names, street addresses) that lie in no base span.  Three labelers
vote on every candidate (yes, no, abstain): the strict form of its kind, a gazetteer of known codes and
names, and the words just before it.  Votes are counted by pattern in one aggregate (at most 27 a
kind), and expectation-maximisation on these counts gives each labeler's reliability for each kind and
each pattern's posterior.  The posteriors weigh the counts of a naive Bayes classifier, by kind, over
the votes, the length and the share of digits (a second aggregate, at most some thousand rows), which
decides on the wider candidates; accepted ones are added to the base spans.

Positions: matches are put between two marks that no pattern reads, and the marked text is split into
characters; the k-th match begins at its mark's place less the 2k marks before it.  That is one pass
over the text whatever the number of matches; lengths are code points.  Marks that a text holds
itself are first replaced by another character that no pattern reads.  Patterns repeat single
characters with a look ahead rather than groups of varying length, so the JVM matches them without
recursion and in linear time; they find what the plain ones find.

Defined results: null text counts as empty; spans are code points, end exclusive; repeated rows
repeat; an empty table gives an empty result; other columns are not read.  Nothing is shuffled but
the two small aggregates, so hot sources and copies cost what other rows cost.
"""

from __future__ import annotations

import functools
import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, stored

# The base patterns, in the order in which kinds are listed, in possessive form.
BASE = {
    "email": r"(?:(?<![A-Za-z0-9._%+-])|\G)[A-Za-z0-9._%+-]++@(?=[A-Za-z0-9-]++\.[A-Za-z0-9-])[A-Za-z0-9-](?:(?!\.(?![A-Za-z0-9-]))[A-Za-z0-9.-])*+",
    "ip": r"(?:(?<![0-9])|\G)[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    # whole runs of 14 to 19 digits; shorter and longer runs fail anyway
    "card": r"(?<![0-9])(?<![0-9][\x20-])[0-9](?:[\x20-]?[0-9]){13,18}+(?![\x20-]?[0-9])",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
# Wider candidates.
WIDE = {
    "national_id": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){2,7}(?:\x20?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "local_phone": r"(?<![0-9+(.-])(?:\([0-9]{3}\)\x20?|[0-9]{3}[.-])[0-9]{3}[.-][0-9]{4}(?![0-9-])",
    "name": r"(?<![\p{L}])(?:Mr|Mrs|Ms|Miss|Dr|Prof|Herr|Frau|Sr|Sra|Señor|Señora|Mme|Monsieur|Madame)\.?\x20\p{Lu}\p{Ll}++(?:\x20\p{Lu}\p{Ll}++)?",
    "address": r"(?<![\p{L}\p{N}])(?:[1-9][0-9]{0,4}\x20(?:\p{Lu}\p{Ll}++\x20){1,3}(?:Street|St|Avenue|Ave|Road|Rd|Lane|Boulevard|Drive)(?!\p{L})|\p{Lu}\p{Ll}*?(?:straße|strasse|weg|platz)\x20[1-9][0-9]{0,3}(?![0-9])|(?:Calle|Avenida|Rue|Avenue)\x20(?:de\x20|la\x20|du\x20|des\x20)*\p{Lu}\p{Ll}++,?\x20[1-9][0-9]{0,3}(?![0-9]))",
}
#: A character that every match of a kind holds; texts without it aren't searched.
HOLDS = {"email": "@", "phone": "+", "national_id": "-"}
KINDS = [*BASE, *WIDE]
# Gazetteers (country codes of bank accounts, endings of host names, dialling codes).
IBAN_COUNTRIES = "AD AE AL AT AZ BA BE BG BH BR CH CR CY CZ DE DK EE ES FI FO FR GB GE GI GL GR HR HU IE IL IS IT KW KZ LB LI LT LU LV MC MD ME MK MT NL NO PK PL PT QA RO RS SA SE SI SK SM TN TR UA".split()
HOST_ENDINGS = "com org net edu gov info io de fr es uk eu it nl ch at be us ca au jp example test".split()
DIAL_CODES = "1 7 20 27 30 31 32 33 34 36 39 40 41 43 44 45 46 47 48 49 51 52 54 55 56 57 60 61 62 63 64 65 66 81 82 84 86 90 91 92 98".split()
# Common given names.
GIVEN_NAMES = "Anna Maria Peter Paul Michael Thomas John James Robert David William Mary Linda Susan Sarah Emma Sophie Marie Jean Pierre Claire Camille Hans Karl Klaus Jürgen Ursula Sabine Stefan Juan José Carlos Luis Carmen Lucía Pablo Elena".split()
# Words that announce a kind.
CONTEXT = {
    "email": r"e-?mail|mail|contact|kontakt|correo|courriel|write",
    "ip": r"\bip\b|address|server|host|login|from",
    "card": r"card|credit|visa|master|karte|tarjeta|carte|pay",
    "phone": r"phone|tel|call|mobile|fax|ruf|llam|appel",
    "national_id": r"ssn|social|security|tax|\bid\b",
    "iban": r"iban|account|konto|bank|cuenta|compte",
    "local_phone": r"phone|tel|call|mobile|fax",
    "name": r"dear|by|from|with|contact|name|patient|signed|von|liebe|geehrte|por|par",
    "address": r"address|live|living|office|located|visit|\bat\b|adresse|wohn|direcci|domicil|habite",
}
MARKS = "\ufffe\uffff"
BEFORE = 40
ROUNDS, SMOOTH, ACCEPT = 40, 0.5, 0.5


def matches(text: Column, pattern: str, holds: str | None = None) -> Column:
    """array<struct<s, e, m, before>> of the leftmost non-overlapping matches of a pattern without groups."""
    none = F.array().cast("array<struct<s:int,e:int,m:string,before:string>>")
    plain = F.when(text.rlike(f"[{MARKS}]"), F.translate(text, MARKS, "\ufffd\ufffd")).otherwise(text)
    chars = F.split(F.regexp_replace(plain, pattern, MARKS[0] + "$0" + MARKS[1]), "")
    # marks alternate: a match's two are at 2k and 2k + 1
    marks = lambda chars: F.filter(F.transform(chars, lambda c, i: F.when(c.isin(*MARKS), i)), lambda i: i.isNotNull())

    def spans(chars: Column, at: Column) -> Column:
        def span(m: Column, k: Column) -> Column:
            lo, hi = F.get(at, 2 * k), F.get(at, 2 * k + 1)
            width = F.least(lo, F.lit(BEFORE))
            before = F.translate(F.array_join(F.slice(chars, lo - width + 1, width), ""), MARKS, "")
            return F.struct((lo - 2 * k).alias("s"), (hi - 2 * k - 1).alias("e"), m.alias("m"), before.alias("before"))

        return F.transform(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), span)

    found = let(chars, lambda chars: let(marks(chars), lambda at: spans(chars, at)))
    there = text.rlike(pattern)
    return F.when(text.contains(holds) & there if holds else there, found).otherwise(none)


def _digits(m: Column) -> Column:
    return F.regexp_replace(m, "[^0-9]", "")


def _luhn(m: Column) -> Column:
    d = F.reverse(_digits(m))
    total = F.aggregate(
        F.sequence(F.lit(1), F.length(d)), F.lit(0),
        lambda acc, i: acc + F.when(i % 2 == 1, F.substring(d, i, F.lit(1)).cast("int")).otherwise(
            F.element_at(F.array(*[F.lit(x) for x in (0, 2, 4, 6, 8, 1, 3, 5, 7, 9)]), F.substring(d, i, F.lit(1)).cast("int") + 1)
        ),
    )
    return total % 10 == 0


def _holds(kind: str, m: Column) -> Column:
    """What a match of the base pattern must also be."""
    if kind == "ip":
        value = lambda p: F.regexp_replace(p, "^0+(?=[0-9])", "")
        return F.forall(F.split(m, r"\."), lambda p: F.when(F.length(value(p)) <= 3, value(p).cast("int") <= 255).otherwise(False))
    if kind == "card":
        return _luhn(m)
    if kind == "phone":
        return F.length(_digits(m)).between(10, 15)
    return F.lit(True)


def _strict(kind: str, m: Column) -> Column:
    """The regex labeler: 1 yes, -1 no."""
    if kind == "email":
        ok = m.rlike(r"^[A-Za-z0-9][A-Za-z0-9._%+-]*@[A-Za-z0-9][A-Za-z0-9.-]*\.[A-Za-z]{2,}$")
    elif kind == "ip":
        ok = ~m.rlike(r"^0|\.0[0-9]")
    elif kind == "card":
        ok = m.rlike(r"^[0-9]{14,19}$|^[0-9]{4}([ -])[0-9]{4}\1[0-9]{4}\1[0-9]{2,7}$")
    elif kind == "phone":
        ok = m.rlike(r"^\+[0-9]{1,3}[ ().-]*[0-9].*$") & ~m.rlike(r"[().-]{3}| {2}")
    elif kind == "national_id":
        ok = ~m.rlike(r"^(?:000|666|9)|-00-|-0000$")
    elif kind == "iban":
        ok = F.length(F.regexp_replace(m, " ", "")).between(15, 32)
    elif kind == "name":
        ok = m.rlike(r"\x20\p{L}{2,}$")
    elif kind == "address":
        ok = m.rlike(r"[0-9]")
    else:
        ok = m.rlike(r"^\(?[2-9]")
    return F.when(ok, 1).otherwise(-1)


def _gazetteer(kind: str, m: Column) -> Column:
    """The gazetteer labeler: 1 known, -1 unknown, 0 where there is no list."""
    lit = lambda words: F.array(*[F.lit(w) for w in words])
    if kind == "email":
        return F.when(F.array_contains(lit(HOST_ENDINGS), F.lower(F.regexp_extract(m, r"\.([A-Za-z]+)$", 1))), 1).otherwise(-1)
    if kind == "iban":
        return F.when(F.array_contains(lit(IBAN_COUNTRIES), F.substring(m, 1, 2)), 1).otherwise(-1)
    if kind == "phone":
        d = _digits(m)
        return F.when(d.rlike("^(?:" + "|".join(DIAL_CODES) + ")"), 1).otherwise(-1)
    if kind == "ip":
        return F.when(m.rlike(r"^(?:0|127|255)\."), -1).otherwise(1)
    if kind == "card":
        return F.when(_digits(m).rlike("^(?:4|5[1-5]|2[2-7]|3[47]|6)"), 1).otherwise(-1)
    if kind == "name":
        return F.when(m.rlike(r"\x20(?:" + "|".join(GIVEN_NAMES) + r")(?:\x20|$)"), 1).otherwise(0)
    return F.lit(0)


def _context(kind: str, before: Column) -> Column:
    """The context labeler: 1 if a word that announces the kind stands just before, else 0."""
    return F.when(F.lower(before).rlike(CONTEXT[kind]), 1).otherwise(0)


def _candidates_of(k: int, text: Column) -> Column:
    kind = KINDS[k]
    found = matches(text, BASE.get(kind) or WIDE[kind], HOLDS.get(kind))
    if kind in BASE:
        found = F.filter(found, lambda x: _holds(kind, x["m"]))
    return F.transform(found, lambda x: F.struct(
        x["s"].alias("s"), F.lit(k).alias("k"), x["e"].alias("e"),
        F.lit(kind in BASE).alias("base"),
        _strict(kind, x["m"]).alias("v1"), _gazetteer(kind, x["m"]).alias("v2"), _context(kind, x["before"]).alias("v3"),
        F.least(F.floor((x["e"] - x["s"]) / 4), F.lit(12)).cast("int").alias("len"),
        F.floor(4 * F.length(_digits(x["m"])) / F.greatest(F.length(x["m"]), F.lit(1))).cast("int").alias("dig"),
    ))


def candidates(text: Column) -> Column:
    """array<struct<s, k, e, base, v1, v2, v3, len, dig>> over all kinds, by start; k is the kind's number.

    A wider candidate inside a base span is left out: the base span says more.
    """
    base = F.struct(*[_candidates_of(k, text).alias(f"b{k}") for k in range(len(BASE))])
    wide = F.concat(*[_candidates_of(k, text) for k in range(len(BASE), len(KINDS))])

    def both(base: Column, wide: Column) -> Column:
        kinds = [base[f"b{k}"] for k in range(len(BASE))]
        outside = F.filter(wide, lambda w: ~functools.reduce(lambda x, y: x | y, [_overlaps(b, w) for b in kinds]))
        return F.array_sort(F.concat(*kinds, F.when(F.size(wide) > 0, outside).otherwise(wide)))

    return let(base, lambda base: let(wide, lambda wide: both(base, wide)))


def _overlaps(spans: Column, w: Column) -> Column:
    """Whether one of the spans of one kind, which are in order and apart, meets w: by halving."""

    def step(at: Column, _: Column) -> Column:
        mid = F.floor((at["lo"] + at["hi"]) / 2).cast("int")
        right = F.get(spans, mid)["s"] < w["e"]
        nearer = F.when(right, F.struct((mid + 1).alias("lo"), at["hi"].alias("hi"))).otherwise(F.struct(at["lo"].alias("lo"), mid.alias("hi")))
        return F.when(at["lo"] < at["hi"], nearer).otherwise(at)

    start = F.struct(F.lit(0).alias("lo"), F.size(spans).alias("hi"))
    before = F.aggregate(F.sequence(F.lit(0), F.lit(30)), start, step, lambda at: at["lo"])
    return F.coalesce(F.get(spans, before - 1)["e"] > w["s"], F.lit(False))


def reliabilities(patterns: list[tuple[int, int, int, int, int]]) -> tuple[dict[tuple[int, int, int, int], float], dict[tuple[int, int], dict[str, float]]]:
    """EM on (kind, v1, v2, v3, count): posterior by kind and votes; hit and false alarm rates by labeler and kind."""
    kinds = sorted({k for k, *_ in patterns})
    rates = {(j, k): {"hit": 0.8, "alarm": 0.3} for j in range(3) for k in kinds}
    prior = {k: 0.6 for k in kinds}
    post: dict[tuple[int, int, int, int], float] = {}
    for _ in range(ROUNDS):
        for k, *votes, _n in patterns:
            p, q = math.log(prior[k]), math.log(1 - prior[k])
            for j, v in enumerate(votes):
                if v:
                    r = rates[j, k]
                    p += math.log(r["hit"] if v > 0 else 1 - r["hit"])
                    q += math.log(r["alarm"] if v > 0 else 1 - r["alarm"])
            post[(k, *votes)] = 1 / (1 + math.exp(q - p))
        for (j, k), r in rates.items():
            yes = [(post[(k, *v)], n, v[j]) for kk, *v, n in patterns if kk == k and v[j]]
            true, false = sum(p * n for p, n, _ in yes), sum((1 - p) * n for p, n, _ in yes)
            hit = (sum(p * n for p, n, v in yes if v > 0) + 4 * SMOOTH) / (true + 5 * SMOOTH)
            alarm = (sum((1 - p) * n for p, n, v in yes if v > 0) + SMOOTH) / (false + 5 * SMOOTH)
            r["hit"], r["alarm"] = min(0.999, max(hit, 0.501)), min(max(alarm, 0.001), 0.499)  # labelers are better than chance
        for k in prior:
            mine = [(post[(kk, *v)], n) for kk, *v, n in patterns if kk == k]
            prior[k] = min(0.99, max(0.01, (sum(p * n for p, n in mine) + SMOOTH) / (sum(n for _, n in mine) + 2 * SMOOTH)))
    return post, rates


FEATURES = ("v1", "v2", "v3", "len", "dig")


def train(docs: DataFrame, text: str = "text") -> dict:
    """Weights of the span classifier: by kind, log odds for each value of each feature, and the intercept."""
    body = F.coalesce(F.col(text).cast("string"), F.lit(""))
    rows = docs.select(F.explode(candidates(body)).alias("c")).select("c.*").groupBy("k", *FEATURES).agg(F.count("*").alias("n"))
    table = [tuple(int(r[c]) for c in ("k", *FEATURES, "n")) for r in stored(rows, "votes").collect()]  # bounded by the features' values
    counts: dict[tuple[int, int, int, int], int] = {}
    for k, v1, v2, v3, _, _, n in table:
        counts[k, v1, v2, v3] = counts.get((k, v1, v2, v3), 0) + n
    post, rates = reliabilities([(*key, n) for key, n in sorted(counts.items())])
    yes: dict[tuple[int, str, int], float] = {}
    no: dict[tuple[int, str, int], float] = {}
    good, bad = {k: 1.0 for k, *_ in table}, {k: 1.0 for k, *_ in table}
    for k, *values, n in table:
        p = post[(k, *values[:3])]
        good[k], bad[k] = good[k] + p * n, bad[k] + (1 - p) * n
        for name, value in zip(FEATURES, values, strict=True):
            yes[k, name, value] = yes.get((k, name, value), 0) + p * n
            no[k, name, value] = no.get((k, name, value), 0) + (1 - p) * n
    odds = {key: math.log((yes[key] + SMOOTH) / (good[key[0]] + 1)) - math.log((no[key] + SMOOTH) / (bad[key[0]] + 1)) for key in sorted(yes)}
    return {"odds": odds, "start": {k: math.log(good[k] / bad[k]) for k in good}, "rates": rates, "posterior": post}


def _score(model: dict, c: Column) -> Column:
    """Log odds of a wider candidate."""
    out = F.lit(-1.0)
    for k, start in model["start"].items():
        if KINDS[k] in BASE:
            continue
        own = F.lit(float(start))
        for name in FEATURES:
            value = F.lit(0.0)
            for (kk, n, v), w in model["odds"].items():
                if (kk, n) == (k, name):
                    value = F.when(c[name] == v, F.lit(float(w))).otherwise(value)
            own = own + value
        out = F.when(c["k"] == k, own).otherwise(out)
    return out


def find(docs: DataFrame, model: dict | None = None, text: str = "text") -> DataFrame:
    """One row per document: counts of the base kinds, digest of the base spans, all spans."""
    model = model or train(docs, text)
    least = math.log(ACCEPT / (1 - ACCEPT))
    slim = docs.select(F.col("doc_id").cast("long"), candidates(F.coalesce(F.col(text).cast("string"), F.lit(""))).alias("c"))
    kept = F.filter("c", lambda c: c["base"] | (_score(model, c) > least))
    names = F.array(*[F.lit(k) for k in KINDS])
    line = lambda spans: F.concat_ws(",", F.transform(spans, lambda c: F.concat_ws(":", F.element_at(names, c["k"] + 1), c["s"].cast("string"), c["e"].cast("string"))))
    base = F.filter("c", lambda c: c["base"])
    count = lambda k: F.size(F.filter("c", lambda c: c["k"] == k)).cast("long").alias(f"n_{KINDS[k]}")
    return slim.select(
        "doc_id", *[count(k) for k in range(len(BASE))], F.sha2(line(base), 256).alias("base_sha256"), line(kept).alias("spans")
    )
