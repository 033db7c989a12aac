"""SQL with two more clauses:  SELECT … FROM … WHERE … GUIDE BY <condition> RESPOND WITH fn(args), …

The two clauses are cut off outside quotes and parentheses; the rest is left to Spark's own parser.  Ranges
on explored columns become the box, other predicates stay as a filter, among them those that join several
relations.  The aggregate may be count, sum or avg of a column; stops are where it changes.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import answer, contour, feedback, grid, stops
from ..operators.domain import Bounds, bounds


@dataclass
class GuidedQuery:
    base: str
    table: str
    aggregate: str
    box: dict[str, tuple[float | None, float | None]] = field(default_factory=dict)
    rest: list[str] = field(default_factory=list)
    guide: str | None = None
    respond: dict[str, tuple[str, tuple]] = field(default_factory=dict)


def _mask(text: str) -> str:
    """The text with quoted and parenthesised parts blanked, of the same length."""
    out, depth, quote = [], 0, ""
    for ch in text:
        if quote:
            out.append(" ")
            if ch == quote:
                quote = ""
        elif ch in "'\"`":
            quote = ch
            out.append(" ")
        else:
            depth += (ch == "(") - (ch == ")")
            out.append(" " if depth or ch == ")" else ch)
    return "".join(out)


def _cut(text: str, pattern: str) -> tuple[str, str | None]:
    m = re.search(pattern, _mask(text), re.IGNORECASE)
    return (text[: m.start()], text[m.end() :].strip()) if m else (text, None)


def _split(text: str, pattern: str) -> list[str]:
    out, last = [], 0
    for m in re.finditer(pattern, _mask(text), re.IGNORECASE):
        out.append(text[last : m.start()].strip())
        last = m.end()
    return [x for x in (*out, text[last:].strip()) if x]


_NUM = r"(-?\d+(?:\.\d+)?(?:[eE][+-]?\d+)?)"
_COL = r"`?([A-Za-z_]\w*)`?"


def _range(part: str) -> tuple[str, float | None, float | None] | None:
    part = part.strip().strip("()").strip()
    if m := re.fullmatch(rf"{_NUM}\s*<=?\s*{_COL}\s*<=?\s*{_NUM}", part):
        return m[2], float(m[1]), float(m[3])
    if m := re.fullmatch(rf"{_COL}\s+between\s+{_NUM}\s+and\s+{_NUM}", part, re.IGNORECASE):
        return m[1], float(m[2]), float(m[3])
    if m := re.fullmatch(rf"{_COL}\s*(<=?|>=?)\s*{_NUM}", part):
        return (m[1], None, float(m[3])) if m[2][0] == "<" else (m[1], float(m[3]), None)
    if m := re.fullmatch(rf"{_NUM}\s*(<=?|>=?)\s*{_COL}", part):
        return (m[3], float(m[1]), None) if m[2][0] == "<" else (m[3], None, float(m[1]))
    return None


def parse(text: str, dims: tuple[str, ...] | None = None) -> GuidedQuery:
    """Cut a guided query into its parts.  dims: the explored columns (None: every ranged one)."""
    text = text.strip().rstrip(";")
    base, respond = _cut(text, r"\brespond\s+with\b")
    base, guide = _cut(base, r"\bguide\s+by\b")
    head, where = _cut(base, r"\bwhere\b")
    m = re.fullmatch(r"\s*select\s+(.*?)\s+from\s+(.+?)\s*", head, re.IGNORECASE | re.DOTALL)
    if not m:
        raise ValueError("expected SELECT … FROM … [WHERE …] [GUIDE BY …] [RESPOND WITH …]")
    q = GuidedQuery("", m[2], m[1], guide=guide)
    if where:
        joined = re.sub(r"(\bbetween\b\s+\S+\s+)and\b", r"\1&&", where, flags=re.IGNORECASE)
        for part in _split(joined, r"\band\b"):
            part = part.replace("&&", "and")
            got = _range(part)
            if got and (dims is None or got[0] in dims):
                lo, hi = q.box.get(got[0], (None, None))
                q.box[got[0]] = (got[1] if got[1] is not None else lo, got[2] if got[2] is not None else hi)
            else:
                q.rest.append(part)
    for call in _split(respond or "", ","):
        c = re.fullmatch(r"(\w+)\s*\((.*)\)", call, re.DOTALL)
        if not c:
            raise ValueError(f"not a feedback call: {call}")
        args = tuple(float(a) for a in re.split(r"\s*,\s*", c[2].strip()) if re.fullmatch(_NUM, a))
        q.respond[c[1].lower()] = (c[1], args)
    q.base = base.strip()
    return q


def _aggregate(text: str) -> tuple[str, str | None]:
    """count, sum or avg and its column; anything else is guided by counts."""
    m = re.match(r"\s*(count|sum|avg)\s*\(\s*([^)]*?)\s*\)", text, re.IGNORECASE)
    if not m or m[1].lower() == "count":
        return "count", None
    return m[1].lower(), m[2].strip("`")


def _histogram(cells: DataFrame, box, known: Bounds, n: int, kind: str, column: str | None) -> DataFrame:
    if kind == "count":
        return answer.grid_histograms(cells, box, known, n)
    total = answer.grid_histograms(cells.drop("freq").withColumnRenamed(f"sum_{column}", "freq"), box, known, n)
    if kind == "sum":
        return total
    rows = answer.grid_histograms(cells, box, known, n).withColumnRenamed("val", "n")
    return total.join(rows, ["dim", "bin"]).select("dim", "bin", F.try_divide("val", "n").alias("val"))


def run(spark: SparkSession, text: str, dims: tuple[str, ...], n: int = 20, domain: Bounds | None = None, method: str = "grid", moved: str | None = None, k: int | str = "gap") -> DataFrame:
    """(dim, bin, pos, val, delta, a column for each feedback): stops under the query's box, by a summary of its relations.

    method: grid, or contour (counts only; k clusters; columns dim, pos, delta, where delta is the density).  Of a grid the dimension that
    moved has no stops.
    """
    q = parse(text, dims)
    where = f" where {' and '.join(q.rest)}" if q.rest else ""
    rows = spark.sql(f"select * from {q.table}{where}")
    known = domain or bounds(rows, dims)
    box = {d: (lo if lo is not None else known[d][0], hi if hi is not None else known[d][1]) for d, (lo, hi) in q.box.items()}
    kind, column = _aggregate(q.aggregate)
    if method == "contour":
        if kind != "count":
            raise ValueError("a contour summary keeps counts only; use a grid")
        hists = contour.fit(rows, dims, known, n, k).hists
        found = stops.contour_stops(contour.edges(hists, known, n), contour.density(hists, contour.edges(hists, known, n, edge="outer"))).withColumnRenamed("density", "delta")
    else:
        cells = grid.build(rows, dims, known, n, [column] if column else [])
        hist = answer.dense(_histogram(cells, box, known, n, kind, column), grid.edges(spark, known, n))
        found = stops.delta(hist, "bins", "total", "abs")
        if moved:
            found = found.where(F.col("dim") != moved)
    if q.guide:
        found = stops.by_rule(found, q.guide)
    return feedback.apply(found, {k: v for k, v in q.respond.items()})


def count(spark: SparkSession, text: str) -> DataFrame:
    """The aggregate of the query itself, exactly (its guidance clauses set aside)."""
    plain = re.sub(rf"{_NUM}\s*(<=?)\s*{_COL}\s*(<=?)\s*{_NUM}", lambda m: f"{m[1]} {m[2]} {m[3]} AND {m[3]} {m[4]} {m[5]}", parse(text).base)
    return spark.sql(plain)
