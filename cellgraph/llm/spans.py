"""Where patterns stand in a text, with built-in functions alone.

``regexp_extract_all`` gives the matches of a pattern and ``split`` the pieces between them; both walk the text
leftmost and without overlap, so their lengths, added up alternately, are the code-point offsets of the matches.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

SPAN = "array<struct<start:int,end:int,match:string>>"
CHUNK = 64


def located(text: Column, pattern: str, matches: Column) -> Column:
    """``matches`` (all of ``pattern`` in ``text``) with start and end.

    Two levels of running sums: a text of n matches costs n * CHUNK + (n / CHUNK)**2 list steps.
    """
    gaps = F.split(text, F.lit(pattern), -1)
    # Lambdas see one struct of both lists, so that neither is computed anew for each element.
    both = F.array(F.struct(gaps.alias("g"), matches.alias("m")))

    def spans(b: Column) -> Column:
        n = F.size(b.m)

        def chunk(state: Column, c: Column) -> Column:
            piece = F.aggregate(
                F.sequence(c * CHUNK, F.least(c * CHUNK + CHUNK, n) - 1),
                F.struct(state.at.alias("at"), F.lit([]).cast(SPAN).alias("out")),
                lambda acc, i: _step(acc, F.get(b.g, i), F.get(b.m, i)),
            )
            return F.transform(F.array(piece), lambda p: F.struct(p.at.alias("at"), F.concat(state.out, p.out).alias("out")))[0]

        start = F.struct(F.lit(0).alias("at"), F.lit([]).cast(SPAN).alias("out"))
        return F.aggregate(F.sequence(F.lit(0), F.floor((n - 1) / CHUNK).cast("int")), start, chunk, lambda s: s.out)

    return F.when(F.size(matches) > 0, F.flatten(F.transform(both, spans))).otherwise(F.lit([]).cast(SPAN))


def _step(acc: Column, gap: Column, match: Column) -> Column:
    start = acc.at + F.length(gap)
    end = start + F.length(match)
    return F.struct(end.alias("at"), F.concat(acc.out, F.array(F.struct(start.alias("start"), end.alias("end"), match.alias("match")))).alias("out"))


def tagged(spans: Column, kind_no: int) -> Column:
    """(start, kind number, end): sorts by start, then kind as listed."""
    return F.transform(spans, lambda s: F.struct(s.start.alias("start"), F.lit(kind_no).alias("kind"), s.end.alias("end")))


def joined(spans: Column, kinds: Sequence[str]) -> Column:
    """kind:start:end of tagged spans, sorted and comma-joined."""
    names = F.array(*[F.lit(k) for k in kinds])
    return F.array_join(F.transform(F.array_sort(spans), lambda s: F.concat_ws(":", F.get(names, s.kind), s.start.cast("string"), s.end.cast("string"))), ",")


def keep(spans: Column, test: Callable[[Column], Column]) -> Column:
    return F.filter(spans, lambda s: test(s.match))


def scan(items: Column, zero: Column, step: Callable[[Column, Column], Column], made: Callable[[Column, Column], Column], kind: str) -> Column:
    """What ``made(state, item)`` gives for each item of an array, ``state`` being what ``step`` has made of the items before.

    Two levels, as in ``located``: lists of CHUNK results are built and joined, so n items cost n * CHUNK + (n / CHUNK)**2 list steps.
    """

    def run(b: Column) -> Column:
        n = F.size(b.items)
        none = F.lit([]).cast(f"array<{kind}>")
        one = lambda st, x: F.struct(step(st.at, x).alias("at"), F.concat(st.out, F.array(made(st.at, x))).alias("out"))

        def chunk(st: Column, c: Column) -> Column:
            part = F.aggregate(F.slice(b.items, c * CHUNK + 1, F.lit(CHUNK)), F.struct(st.at.alias("at"), none.alias("out")), one)
            return F.transform(F.array(part), lambda p: F.struct(p.at.alias("at"), F.concat(st.out, p.out).alias("out")))[0]

        return F.aggregate(F.sequence(F.lit(0), F.floor((n - 1) / CHUNK).cast("int")), F.struct(b.zero.alias("at"), none.alias("out")), chunk, lambda st: st.out)

    whole = F.flatten(F.transform(F.array(F.struct(items.alias("items"), zero.alias("zero"))), run))
    return F.when(F.size(items) > 0, whole).otherwise(F.lit([]).cast(f"array<{kind}>"))


def outside(spans: Column, taken: Column) -> Column:
    """``spans`` that no span of ``taken`` covers; one walk along both, in order."""
    own = F.transform(spans, lambda s: F.struct(s.start.alias("start"), F.lit(1).alias("own"), s.end.alias("end"), s.match.alias("match")))
    other = F.transform(taken, lambda s: F.struct(s.start.alias("start"), F.lit(0).alias("own"), s.end.alias("end"), F.lit("").alias("match")))
    # Spans that begin before: the largest end of taken ones so far decides.
    reach = lambda at, s: F.when(s.own == 0, F.greatest(at, s.end)).otherwise(at)
    free = lambda at, s: F.struct(s.start.alias("start"), s.end.alias("end"), s.match.alias("match"), ((s.own == 1) & (at < s.end)).alias("free"))
    kept = F.filter(scan(F.array_sort(F.concat(own, other)), F.lit(-1), reach, free, "struct<start:int,end:int,match:string,free:boolean>"), lambda s: s.free)
    plain = F.transform(kept, lambda s: F.struct(s.start.alias("start"), s.end.alias("end"), s.match.alias("match")))
    return F.when((F.size(spans) > 0) & (F.size(taken) > 0), plain).otherwise(spans)


#: Code points in a page of a long text.
PAGE = 2048


def paged(text: Column) -> Column:
    """The text in pages, so that a stretch of it is found without a walk from its beginning."""
    return F.transform(F.sequence(F.lit(0), F.floor(F.length(text) / PAGE).cast("int")), lambda i: F.substring(text, i * PAGE + 1, F.lit(PAGE)))


def stretch(pages: Column, start: Column, end: Column) -> Column:
    """Code points from ``start`` to ``end`` of a paged text."""
    a, b = F.floor(start / PAGE).cast("int"), F.floor(end / PAGE).cast("int")
    first = F.substring(F.coalesce(F.get(pages, a), F.lit("")), start - a * PAGE + 1, F.lit(PAGE))
    last = F.substring(F.coalesce(F.get(pages, b), F.lit("")), F.lit(1), end - b * PAGE)
    inner = F.substring(F.coalesce(F.get(pages, a), F.lit("")), start - a * PAGE + 1, end - start)
    middle = F.when(b > a + 1, F.array_join(F.slice(pages, a + 2, b - a - 1), "")).otherwise(F.lit(""))
    return F.when(end <= start, F.lit("")).when(a == b, inner).otherwise(F.concat(first, middle, last))


def cut_out(text: Column, spans: Column, cover: bool = False) -> Column:
    """``text`` with each (start, end, mark) of ``spans`` replaced by its mark; of overlapping spans the first start wins, and
    then the longer one.  With ``cover`` the rest of the others goes too, without a mark of its own.
    """
    ordered = F.array_sort(F.transform(spans, lambda s: F.struct(s.start.alias("start"), (-s.end).alias("minus_end"), s.mark.alias("mark"))))
    hit = lambda at, s: s.start >= at
    step = lambda at, s: F.when(hit(at, s), -s.minus_end).otherwise(F.greatest(at, -s.minus_end) if cover else at)

    def cut(z: Column) -> Column:
        made = lambda at, s: F.when(hit(at, s), F.concat(stretch(z.pages, at, s.start), s.mark)).otherwise(F.lit(""))
        pieces = F.array_join(scan(z.spans, F.lit(0), step, made, "string"), "")
        return F.concat(pieces, stretch(z.pages, F.aggregate(z.spans, F.lit(0), step), z.n))

    whole = F.transform(F.array(F.struct(paged(text).alias("pages"), F.length(text).alias("n"), ordered.alias("spans"))), cut)[0]
    return F.when(F.size(spans) > 0, whole).otherwise(text)
