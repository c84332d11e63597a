"""Secret scan: fixed patterns, and sliding-window Shannon entropy over candidate strings.

A candidate is a run of key characters.  Its class (hex, alnum, base64) gives window and threshold; the window
moves by one character, the counts of the character that leaves and of the one that enters change, and the
entropy follows from the running sum of c * log2(c).  A candidate whose largest window entropy reaches the
threshold becomes a span of kind ``entropy`` unless an allow-list pattern is all of it or a base span holds it.
Everything is built-in functions; each row is scanned on its own, so no key can be hot.

Defined results: null and empty texts have no spans; spans are in code points, end exclusive; further columns
of the input are ignored by ``op4_secret_scan`` and kept by ``find_secrets``, whatever their names; repeated rows are
each scanned; an empty table gives an empty result; long texts cost about what they are long.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cellgraph.llm.spans import SPAN, cut_out, joined, located, outside, tagged

# The base patterns with the length that a match (or its group) must have.
ASSIGN = r"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ASSIGN_VALUE = r"""^(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)$"""
ACCESS = r"AKIA[A-Z0-9]{14,}"
HEX = r"[0-9a-f]{16,}"
KINDS = ("assign", "access", "hex", "entropy")

# Classes of candidate strings, window in characters, least entropy in bits.
CLASSES = (("hex", r"^[0-9A-Fa-f]+$", 20, 3.0), ("alnum", r"^[A-Za-z0-9]+$", 20, 3.6), ("base64", r"", 24, 3.9))
CANDIDATE = r"[A-Za-z0-9+/_=-]{20,}"
#: A candidate with both a digit and a letter; words and plain numbers are no keys.
MIXED = r"^(?=[^0-9]*[0-9])(?=[^A-Za-z]*[A-Za-z])"

# Whole values that look random and are no secret.
ALLOW = (
    r"(?i)^[0-9a-f]{8}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{4}-[0-9a-f]{12}$",
    r"(?i)^(?:example|placeholder|changeme|your|my|dummy|sample|test|key|token|secret|password|value|here|x{2,}|0+|1234567(?:890?)?|abcdefg[h-z]*|[_/+=-])+$",
    r"^(.{1,4})\1+.{0,3}$",
    r"^[a-z]+([_/-][a-z0-9]{1,12}){2,}$",
    r"^[0-9]{4}-?[0-9]{2}-?[0-9]{2}[T_-][0-9]+$",
)


def window_entropy(s: Column, width: int) -> Column:
    """Largest Shannon entropy (bits) over the windows of ``width`` characters (the whole string if shorter)."""
    xlog = lambda c: F.when(c > 1, c * F.log2(c)).otherwise(F.lit(0.0))

    def over(z: Column) -> Column:
        codes, w = z.codes, F.least(F.lit(width), F.size(z.codes))

        def step(state: Column, i: Column) -> Column:
            new, old = F.get(codes, i), F.when(i >= w, F.get(codes, i - w)).otherwise(F.lit(-1))
            n_new, n_old = F.get(state.counts, new), F.get(state.counts, old)
            drop = F.when(old >= 0, xlog(n_old - 1) - xlog(n_old)).otherwise(F.lit(0.0))
            same = old == new
            total = F.when(same, state.total).otherwise(state.total + drop + xlog(n_new + 1) - xlog(n_new))
            counts = F.when(same, state.counts).otherwise(F.transform(state.counts, lambda c, j: c + F.when(j == new, 1).when(j == old, -1).otherwise(0)))
            return F.transform(F.array(total), lambda t: F.struct(counts.alias("counts"), t.alias("total"), F.greatest(state.best, F.when(i >= w - 1, F.log2(w) - t / w).otherwise(F.lit(0.0))).alias("best")))[0]

        start = F.struct(F.array_repeat(F.lit(0), 128).alias("counts"), F.lit(0.0).alias("total"), F.lit(0.0).alias("best"))
        return F.aggregate(F.sequence(F.lit(0), F.size(codes) - 1), start, step, lambda st: st.best)

    codes = F.transform(F.split(s, ""), lambda c: F.ascii(c))
    return F.transform(F.array(F.struct(F.filter(codes, lambda c: c > 0).alias("codes"))), over)[0]


def is_random(s: Column) -> Column:
    """The entropy test of a candidate's class, without the allow list."""
    test = F.lit(False)
    for _, pattern, width, least in reversed(CLASSES):
        high = window_entropy(s, width) >= least
        test = F.when(s.rlike(pattern), high).otherwise(test) if pattern else high
    return test


def allowed(s: Column) -> Column:
    test = F.lit(False)
    for pattern in ALLOW:
        test = test | s.rlike(pattern)
    return test


def find_secrets(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` with assign, access, hex, entropy: arrays of (start, end, match); columns of these names are replaced."""
    none = F.lit([]).cast("array<string>")
    kept = [c for c in docs.columns if c.lower() not in KINDS]
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    text = F.col("text")
    found = rows.select(
        "row",
        "text",
        F.regexp_extract_all(text, F.lit(ASSIGN), F.lit(0)).alias("m_assign"),
        F.when(F.contains(text, F.lit("AKIA")), F.regexp_extract_all(text, F.lit(ACCESS), F.lit(0))).otherwise(none).alias("m_access"),
        F.regexp_extract_all(text, F.lit(HEX), F.lit(0)).alias("m_hex"),
        F.regexp_extract_all(text, F.lit(CANDIDATE), F.lit(0)).alias("m_cand"),
    )
    # Where no candidate can pass, its positions are not needed.
    found = found.withColumn("hit", F.exists("m_cand", lambda s: s.rlike(MIXED)))
    base = found.select(
        "row", "text", "m_cand", "hit",
        F.filter(located(text, ASSIGN, F.col("m_assign")), lambda s: F.length(F.regexp_extract(s.match, ASSIGN_VALUE, 1)) >= 12).alias("assign"),
        located(text, ACCESS, F.col("m_access")).alias("access"),
        located(text, HEX, F.col("m_hex")).alias("hex"),
    )
    # A candidate inside a base span is that span; one that only overlaps some stays, as the rest of it is a secret too.
    likely = F.filter(located(text, CANDIDATE, F.col("m_cand")), lambda s: s.match.rlike(MIXED) & ~allowed(s.match) & is_random(s.match))
    base = base.withColumn("likely", F.when(F.col("hit"), likely).otherwise(F.lit([]).cast(SPAN)))
    extra = outside(F.col("likely"), F.concat("assign", "access", "hex"))
    return base.select(*[F.col("row").getField(c).alias(c) for c in kept], "assign", "access", "hex", extra.alias("entropy"))


def redact(docs: DataFrame, text_col: str = "text", mark: str = "[SECRET]") -> DataFrame:
    """``docs`` with every found secret replaced, whole texts rebuilt from the pieces between spans; null texts stay null."""
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), F.col(text_col).alias("text"))
    spans = F.concat(*[F.transform(k, lambda s: F.struct(s.start.alias("start"), s.end.alias("end"), F.lit(mark).alias("mark"))) for k in KINDS])
    whole = F.when(F.col("text").isNotNull(), cut_out(F.col("text"), spans, cover=True))
    return find_secrets(rows).select(*[whole.alias(c) if c == text_col else F.col("doc").getField(c).alias(c) for c in docs.columns])


def op4_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = find_secrets(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    tags = {k: tagged(F.col(k), i) for i, k in enumerate(KINDS)}
    base = F.concat(*[tags[k] for k in KINDS[:3]])
    return found.select(
        "doc_id",
        *[F.size(k).cast("long").alias(f"n_{k}") for k in KINDS],
        F.sha2(joined(base, KINDS), 256).alias("base_sha256"),
        joined(F.concat(base, tags["entropy"]), KINDS).alias("spans"),
    )
