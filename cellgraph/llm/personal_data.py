"""Personal data by weak supervision, in built-in functions.

Candidates are the matches of fixed patterns (email, ip, card, phone) and of wider ones (local phone numbers,
social security numbers, spelled-out addresses, introduced names).  Four labelers vote on each candidate:

* form: does it obey the strict rules of its kind;
* gazetteer: known domains, card issuers, calling codes, given names, and reserved or sample values;
* context: words before it that announce its kind, or another kind of number;
* shape: repeated or counting digits.

Votes with kind, length class and edges are counted over the whole table; there are at most a few thousand
such patterns, however large the table.  On their counts, expectation-maximisation estimates each labeler's
reliability (how often it votes yes, no or not at all on true and on false candidates), and a logistic span
classifier is trained on the posteriors.  It decides which wider candidates become spans.  Base spans that pass
their own checks always stay.

Defined results: null and empty texts have no spans; a table without candidates has a model that adds none;
spans are in code points, end exclusive; other columns are kept.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cellgraph.llm.spans import cut_out, joined, located, tagged

# Patterns.  A run that cannot begin a match is entered at its first character only, and what is
# repeated never steps back, so long runs cost what they are long; the matches are those of the plain patterns.
EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]+)++"
IP = r"(?:\G|(?<![0-9]))[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
CARD = r"[0-9](?:[\x20-]?[0-9])++"
PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
OCTETS = r"^0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]?[0-9])(?:\.0*(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[0-9]?[0-9])){3}$"
LOCAL_PHONE = r"(?<![0-9+.-])(?:\([0-9]{3}\)\x20?|[0-9]{3}[\x20.-])[0-9]{3}[\x20.-][0-9]{4}(?![0-9.-])"
SSN = r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"
SPELLED = r"(?i)(?<![a-z0-9._%+-])[a-z0-9._%+-]{1,64}\x20?(?:\(at\)|\[at\]|\x20at\x20)\x20?[a-z0-9-]{1,63}\x20?(?:\(dot\)|\[dot\]|\x20dot\x20)\x20?[a-z]{2,10}(?![a-z])"
NAMED = r"(?:(?i:my name is|name:|je m'appelle|ich heiße|me llamo)\x20|(?:Mr|Mrs|Ms|Dr)\.\x20)\p{Lu}\p{L}{1,30}(?:\x20\p{Lu}\p{L}{1,30})?"
BASE = ("email", "ip", "card", "phone")
KINDS = (*BASE, "localphone", "ssn", "spelled", "name")

# What the labelers know.
DOMAINS = ("com", "org", "net", "edu", "gov", "info", "io", "de", "fr", "es", "uk", "it", "nl", "eu", "ch", "at")
GIVEN_NAMES = ("james", "mary", "john", "anna", "robert", "maria", "michael", "laura", "david", "sarah", "peter", "julia", "thomas", "marie", "jean", "pierre", "hans", "klaus", "jose", "carmen", "juan", "luis", "sofia", "emma")
FORM = {
    "email": r"^[A-Za-z0-9][A-Za-z0-9._%+-]*@(?:[A-Za-z0-9][A-Za-z0-9-]*\.)+[A-Za-z]{2,}$",
    "ip": r"^(?:[1-9][0-9]{0,2})(?:\.(?:0|[1-9][0-9]{0,2})){3}$",
    "card": r"^(?:[3-6][0-9]{13,18}|[3-6][0-9]{3}(?:[ -][0-9]{4}){3})$",
    "phone": r"^\+[1-9][0-9]{0,2}[ .-]?\(?[0-9]",
    "localphone": r"^(?:\([2-9][0-9]{2}\) ?|[2-9][0-9]{2}[ .-])[2-9][0-9]{2}[ .-][0-9]{4}$",
    "ssn": r"^(?!000|666|9)[0-9]{3}-(?!00)[0-9]{2}-(?!0000)[0-9]{4}$",
    "spelled": r"(?i)[(\[]at[)\]].*[(\[]dot[)\]]",
    "name": r"\p{Lu}\p{L}+ \p{Lu}\p{L}+$",
}
GOOD = {
    "email": rf"(?i)\.(?:{'|'.join(DOMAINS)})$",
    "ip": r"^$",
    "card": r"^(?:4|5[1-5]|2[2-7]|3[47]|6011|65)",
    "phone": r"^\+(?:1|7|20|27|3[0-469]|4[0-9]|5[1-8]|6[0-6]|8[1246]|9[0-58])",
    "localphone": r"^\(?(?:2[0-9]{2}|3[0-4][0-9]|4[0-9]{2}|6[0-9]{2}|7[0-9]{2}|9[0-9]{2})",
    "ssn": r"^$",
    "spelled": rf"(?i)(?:{'|'.join(DOMAINS)})$",
    "name": rf"(?i)\b(?:{'|'.join(GIVEN_NAMES)})\b",
}
POOR = {
    "email": r"(?i)@example\.|^(?:noreply|no-reply|test|user|name)@",
    "ip": r"^(?:0|10|127|255)\.|^192\.168\.|^172\.(?:1[6-9]|2[0-9]|3[01])\.",
    "card": r"^4111[ -]?1111|^5555[ -]?5555",
    "phone": r"555[ -]?01[0-9]{2}$",
    "localphone": r"555[ .-]01[0-9]{2}$",
    "ssn": r"^078-05-1120$|^123-45-6789$",
    "spelled": r"(?i)^(?:meet|look|arrive)",
    "name": r"(?i)\b(?:the|and|der|die|les|los)\b",
}
NEAR = {
    "email": r"e-?mail|contact|write to|reach|correo|courriel",
    "ip": r"\bip\b|address|host|server|login|client",
    "card": r"card|visa|credit|payment|carte|karte|tarjeta",
    "phone": r"phone|call|tel|mobile|fax|cell",
    "localphone": r"phone|call|tel|mobile|fax|cell",
    "ssn": r"ssn|social|security|tax",
    "spelled": r"e-?mail|contact|write|reach",
    "name": r"hello|hi|signed|regards|contact|patient|customer",
}
AGAINST = r"version|v\.|isbn|issn|doi|order|invoice|ticket|part no|serial|item|section|chapter|figure"
ODD_SHAPE = r"^[^0-9]*([0-9])(?:[^0-9]*\1){6,}|123456|987654"
BEFORE = 40
#: Largest length of each of the four length classes but the last.
LENGTHS = (11, 16, 22)


def luhn(digits: Column) -> Column:
    """The check sum of a string of digits is a multiple of ten."""
    even = F.length(digits) % 2

    def add(total: Column, i: Column) -> Column:
        d = F.substring(digits, i + 1, F.lit(1)).cast("int")
        twice = F.when(d > 4, 2 * d - 9).otherwise(2 * d)
        return total + F.when(i % 2 == even, twice).otherwise(d)

    return F.aggregate(F.sequence(F.lit(0), F.length(digits) - 1), F.lit(0), add) % 10 == 0


def _digits(s: Column) -> Column:
    return F.regexp_replace(s, "[^0-9]", "")


def _is_card(s: Column) -> Column:
    d = _digits(s)
    return F.when(F.length(d).between(14, 19), F.transform(F.array(d), luhn)[0]).otherwise(F.lit(False))


def with_candidates(docs: DataFrame, text_col: str) -> DataFrame:
    """``row`` (all columns of ``docs``), ``text`` and, for each kind, c_<kind>: array of (start, end, match)."""
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    text = F.col("text")
    none = F.lit([]).cast("array<string>")
    every = lambda pattern, test=None: (F.regexp_extract_all(text, F.lit(pattern), F.lit(0)) if test is None else F.when(test, F.regexp_extract_all(text, F.lit(pattern), F.lit(0))).otherwise(none))
    digit, has = text.rlike("[0-9]{2}"), lambda c: F.contains(text, F.lit(c))
    patterns = {"email": EMAIL, "ip": IP, "card": CARD, "phone": PHONE, "localphone": LOCAL_PHONE, "ssn": SSN, "spelled": SPELLED, "name": NAMED}
    tests = {  # each holds wherever its pattern matches; a card may have a space or hyphen after every digit
        "email": has("@"), "ip": text.rlike(r"[0-9]\.[0-9]"), "card": text.rlike(r"[0-9][\x20-]?[0-9]"), "phone": has("+"), "localphone": digit, "ssn": text.rlike("[0-9]-[0-9]"),
        "spelled": text.rlike(r"(?i)[(\[\x20]at[)\]\x20]") & text.rlike(r"(?i)[(\[\x20]dot[)\]\x20]"),
        "name": text.rlike(r"(?i)my name is|name:|je m'appelle|ich heiße|me llamo") | text.rlike(r"\b(?:Mr|Mrs|Ms|Dr)\."),
    }
    found = rows.select("row", "text", *[every(patterns[k], tests[k]).alias(f"m_{k}") for k in KINDS])
    good = {"ip": lambda s: s.match.rlike(OCTETS), "card": lambda s: _is_card(s.match), "phone": lambda s: F.length(_digits(s.match)).between(10, 15)}
    spans = {k: located(text, patterns[k], F.col(f"m_{k}")) for k in KINDS}
    kept = found.select("row", "text", *[(F.filter(s, good[k]) if k in good else s).alias(f"c_{k}") for k, s in spans.items()])
    # A wider candidate that touches a base span is no candidate.
    taken = F.concat(*[F.col(f"c_{k}") for k in BASE])
    free = lambda k: F.filter(f"c_{k}", lambda s: ~F.exists(taken, lambda b: (b.start < s.end) & (s.start < b.end)))
    return kept.select("row", "text", *[F.col(f"c_{k}") for k in BASE], *[free(k).alias(f"c_{k}") for k in KINDS[len(BASE) :]])


def _features(kind: str, text: Column, s: Column) -> Column:
    """Kind number, votes (0 no, 1 none, 2 yes), length class, edges of a candidate."""
    vote = lambda yes, no: F.when(no, 0).when(yes, 2).otherwise(1)
    before = F.lower(F.substring(text, F.greatest(s.start - BEFORE, F.lit(0)) + 1, F.least(s.start, F.lit(BEFORE))))
    after = F.substring(text, s.end + 1, F.lit(1))
    size = F.length(s.match)
    return F.struct(
        F.lit(KINDS.index(kind)).alias("kind"),
        F.when(s.match.rlike(FORM[kind]), 2).otherwise(0).alias("form"),
        vote(s.match.rlike(GOOD[kind]), s.match.rlike(POOR[kind])).alias("gazetteer"),
        vote(before.rlike(NEAR[kind]), before.rlike(AGAINST)).alias("context"),
        F.when(s.match.rlike(ODD_SHAPE), 0).otherwise(1).alias("shape"),
        sum((size > n).cast("int") for n in LENGTHS).alias("length"),
        (before.rlike(r"[\p{L}\p{N}]$").cast("int") + 2 * after.rlike(r"^[\p{L}\p{N}]").cast("int")).alias("edges"),
    )


FEATURES = ("kind", "form", "gazetteer", "context", "shape", "length", "edges")
LABELERS = FEATURES[1:5]
LEVELS = {"kind": len(KINDS), "form": 3, "gazetteer": 3, "context": 3, "shape": 3, "length": len(LENGTHS) + 1, "edges": 4}


@dataclass(frozen=True)
class SpanModel:
    """``bias`` and a weight for each level of each feature; reliabilities of the labelers by name."""

    bias: float
    weights: dict[str, tuple[float, ...]]
    reliability: dict[str, tuple[tuple[float, ...], tuple[float, ...]]]

    def score(self, f: Column) -> Column:
        total = F.lit(self.bias)
        for name, w in self.weights.items():
            total = total + F.get(F.array(*[F.lit(x) for x in w]), f[name])
        return 1 / (1 + F.exp(-total))


def posteriors(patterns: list[tuple[tuple[int, ...], int]], rounds: int = 50) -> tuple[list[float], dict]:
    """Expectation-maximisation on counted vote patterns: probability of each, and the labelers' vote rates.

    Starts from labelers that are right somewhat more often than wrong; a share of each kind is true.
    """
    rates = {name: ([0.15, 0.35, 0.5], [0.5, 0.35, 0.15]) for name in LABELERS}
    share = [0.7 if k < len(BASE) else 0.4 for k in range(len(KINDS))]
    post: list[float] = []
    for _ in range(rounds):
        post = []
        for p, _n in patterns:
            yes, no = math.log(share[p[0]]), math.log(1 - share[p[0]])
            for name, v in zip(LABELERS, p[1:5], strict=True):
                yes += math.log(rates[name][0][v])
                no += math.log(rates[name][1][v])
            post.append(1 / (1 + math.exp(min(700.0, no - yes))))
        for i, name in enumerate(LABELERS):
            # A prior of a few votes keeps rates off 0 and 1 and ties the two classes to their meaning.
            yes, no = [1.5, 3.5, 5.0], [5.0, 3.5, 1.5]
            for (p, n), q in zip(patterns, post, strict=True):
                yes[p[1 + i]] += n * q
                no[p[1 + i]] += n * (1 - q)
            rates[name] = ([x / sum(yes) for x in yes], [x / sum(no) for x in no])
        for k in range(len(KINDS)):
            own = [(n, q) for (p, n), q in zip(patterns, post, strict=True) if p[0] == k]
            share[k] = (sum(n * q for n, q in own) + (7 if k < len(BASE) else 4)) / (sum(n for n, _ in own) + 10)
    return post, rates


def fit_span_model(docs: DataFrame, text_col: str = "text", steps: int = 200) -> SpanModel:
    """Count patterns over all of ``docs``, estimate reliabilities, train the span classifier."""
    t = F.col("text")
    found = with_candidates(docs.select(text_col), text_col)
    # Each part of the list is made from one kind's own array; the table that is counted has a row for each candidate.
    of_kind = lambda k: F.transform(f"c_{k}", lambda s: _features(k, t, s))
    features = F.concat(*map(of_kind, KINDS))
    counted = found.where(F.size(F.concat(*[F.transform(f"c_{k}", lambda s: s.start) for k in KINDS])) > 0).select(F.explode(features).alias("f")).groupBy(*[F.col("f")[c].alias(c) for c in FEATURES]).count()
    patterns = sorted((tuple(r[:-1]), r[-1]) for r in counted.collect())  # at most the product of LEVELS
    post, rates = posteriors(patterns)
    total = sum(n for _, n in patterns) or 1
    weights, bias = {c: [0.0] * LEVELS[c] for c in FEATURES}, 0.0
    for step in range(steps if patterns else 0):
        rate = 4.0 / (1 + step / 50)
        slope, by = 0.0, {c: [0.0] * LEVELS[c] for c in FEATURES}
        for (p, n), q in zip(patterns, post, strict=True):
            z = bias + sum(weights[c][v] for c, v in zip(FEATURES, p, strict=True))
            g = n / total * (1 / (1 + math.exp(-max(-50.0, min(50.0, z)))) - q)
            slope += g
            for c, v in zip(FEATURES, p, strict=True):
                by[c][v] += g
        bias -= rate * slope
        for c in FEATURES:
            weights[c] = [w - rate * (g + 1e-4 * w) for w, g in zip(weights[c], by[c], strict=True)]
    if not patterns:
        bias = -10.0
    return SpanModel(bias, {c: tuple(w) for c, w in weights.items()}, rates)


def find_personal_data(docs: DataFrame, model: SpanModel, text_col: str = "text", least: float = 0.5, prefix: str = "") -> DataFrame:
    """``docs`` with an array of (start, end, match) for each of ``KINDS``, named prefix + kind; columns of these names are replaced."""
    names = {k: f"{prefix}{k}" for k in KINDS}
    keep = [c for c in docs.columns if c.lower() not in names.values()]
    found = with_candidates(docs, text_col)
    likely = lambda k: F.filter(f"c_{k}", lambda s: F.transform(F.array(_features(k, F.col("text"), s)), model.score)[0] >= least)
    added = {k: likely(k) for k in KINDS[len(BASE) :]}
    return found.select(*[F.col("row").getField(c).alias(c) for c in keep], *[F.col(f"c_{k}").alias(names[k]) for k in BASE], *[F.when(F.size(f"c_{k}") > 0, added[k]).otherwise(F.col(f"c_{k}")).alias(names[k]) for k in added])


def mask(docs: DataFrame, model: SpanModel | None = None, text_col: str = "text") -> DataFrame:
    """``docs`` with every span replaced by its kind in brackets; null texts stay null."""
    model = model or fit_span_model(docs, text_col)
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), F.col(text_col).alias("text"))
    found = find_personal_data(rows, model)
    marked = lambda k: F.transform(k, lambda s: F.struct(s.start.alias("start"), s.end.alias("end"), F.lit(f"[{k.upper()}]").alias("mark")))
    whole = F.when(F.col("text").isNotNull(), cut_out(F.col("text"), F.concat(*map(marked, KINDS))))
    return found.select(*[whole.alias(c) if c == text_col else F.col("doc").getField(c).alias(c) for c in docs.columns])


def op8_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    found = find_personal_data(docs, fit_span_model(docs))
    tags = {k: tagged(F.col(k), i) for i, k in enumerate(KINDS)}
    base = F.concat(*[tags[k] for k in BASE])
    return found.select(
        "doc_id",
        *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS],
        F.sha2(joined(base, KINDS), 256).alias("base_sha256"),
        joined(F.concat(*tags.values()), KINDS).alias("spans"),
    )
