"""Where regular expressions match inside texts, as Spark SQL expressions.

Spark's own functions return what matched, not where. Cutting the text at the
matches gives what lies between, and the lengths of both give the positions.
"""

from __future__ import annotations


def literal(text: str) -> str:
    """A SQL string literal."""
    return "'" + text.replace("\\", "\\\\").replace("'", "\\'") + "'"


#: Matches that are added up one by one; more go by slices.
SLICE = 256
_NONE = "cast(array() as array<struct<s:int,e:int,m:string>>)"


def find_spans(text: str, pattern: str, needs: str | None = None) -> str:
    """SQL for array<struct<s, e, m>>: the matches of ``pattern``, leftmost first and
    not overlapping, in code points, end exclusive. ``needs`` is a cheaper pattern
    that every text with a match contains. Patterns never match the empty string.
    """
    p = literal(pattern)
    # There is one piece more than matches: the text after the last, whose b is NULL. Adding
    # to an array copies it, so matches are added up in slices, and the slices then joined.
    pieces = f"""zip_with(split({text}, {p}, -1), regexp_extract_all({text}, {p}, 0),
        (a, b) -> named_struct('a', length(a), 'n', length(b), 'b', b))"""
    slices = f"transform(sequence(0, (size(w) - 1) div {SLICE}), i -> slice(w, i * {SLICE} + 1, {SLICE}))"
    found = f"""transform(array({pieces}), w -> aggregate({slices}, named_struct('p', 0, 'o', {_NONE}),
        (all, part) -> aggregate(part, named_struct('p', all.p, 'o', {_NONE}),
            (acc, x) -> case when x.b is null then acc else named_struct(
                'p', acc.p + x.a + x.n,
                'o', concat(acc.o, array(named_struct('s', acc.p + x.a, 'e', acc.p + x.a + x.n, 'm', x.b)))) end,
            acc -> named_struct('p', acc.p, 'o', concat(all.o, acc.o))),
        all -> all.o))[0]"""
    return f"case when {text} rlike {literal(needs or pattern)} then {found} else {_NONE} end"
