"""Matches of a regular expression with their places, from built-in functions alone.

`split` gives the gaps between matches and `regexp_extract_all` the matches; running sums of both
lengths are the places, in code points. Both walk the text once, left to right, without overlap.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

SPANS = "array<struct<start:int,end:int,text:string,tail:string>>"


def quoted(s: str) -> str:
    """A SQL string literal."""
    return "'" + s.replace("\\", "\\\\").replace("'", "\\'") + "'"


def matches(text: str, pattern: str, tail: int = 0, only_if: str = "true") -> Column:
    """array of (start, end, text of the match, text of group `tail`) over the column named.
    only_if: a cheap SQL test without which there is no match."""
    p = quoted(pattern)
    found = f"regexp_extract_all({text}, {p}, 0)"
    tails = found if tail == 0 else f"regexp_extract_all({text}, {p}, {tail})"
    walk = (
        f"aggregate(zip_with(split({text}, {p}, -1), zip_with({found}, {tails}, (m, t) -> struct(m, t)), (g, x) -> struct(length(g) as g, x.m as m, x.t as t)), "
        f"named_struct('at', 0, 'out', cast(array() as {SPANS})), "
        "(a, x) -> named_struct('at', a.at + x.g + coalesce(length(x.m), 0), 'out', if(x.m is null, a.out, "
        "concat(a.out, array(named_struct('start', a.at + x.g, 'end', a.at + x.g + length(x.m), 'text', x.m, 'tail', x.t))))), "
        "a -> a.out)"
    )
    # two matches at least cost the walk; no match ends after one look
    return F.expr(f"if(({only_if}) and regexp_like({text}, {p}), {walk}, cast(array() as {SPANS}))")


def listed(kinds: list[str], by_start: bool) -> Column:
    """kind:start:end of the span columns named by kind, comma-joined: by start and then the order
    of the kinds, or by kind first."""
    def part(i: int, k: str) -> Column:
        keys = ("start", "kind") if by_start else ("kind", "start")
        return F.transform(k, lambda s: F.struct(*[(s["start"] if x == "start" else F.lit(i)).alias(x) for x in keys], s["end"].alias("end"), F.concat_ws(":", F.lit(k), s["start"], s["end"]).alias("shown")))

    parts = [part(i, k) for i, k in enumerate(kinds)]
    return F.array_join(F.transform(F.array_sort(F.concat(*parts)), lambda s: s["shown"]), ",")
