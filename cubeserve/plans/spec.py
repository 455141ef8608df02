"""A query: aggregates over dimensions and time, conjunctive filters, a time range."""

import re
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, functions as F

from ..functions.expressions import cut

#: How each stored measure is re-aggregated.
AGAIN = {"min_cents": F.min, "max_cents": F.max}


@dataclass(frozen=True)
class QuerySpec:
    """measures: (alias, 'count' | 'sum' | 'min' | 'max' | 'avg', column); filters: (column, op, value), op one of = in >= <.

    The range is half open; None leaves an end open. grain groups by time as well.
    """

    group: tuple[str, ...] = ()
    measures: tuple[tuple[str, str, str], ...] = (("n_lines", "sum", "n_lines"),)
    filters: tuple[tuple, ...] = ()
    lo: str | None = None
    hi: str | None = None
    grain: str | None = None
    extra: dict = field(default_factory=dict, compare=False)


OPS = {"=": lambda c, v: c == v, "in": lambda c, v: c.isin(*v), ">=": lambda c, v: c >= v, "<": lambda c, v: c < v}

_CALL = re.compile(r"^(count|sum|min|max|avg)\s*\(\s*(\*|\w+)\s*\)(?:\s+as\s+(\w+))?$", re.I)
_WHERE = re.compile(r"^(\w+)\s*(=|>=|<|in)\s*(.+)$", re.I)


def parse_query(text: str, time: str = "ship_ts", counted: str = "n_lines") -> QuerySpec:
    """SELECT dims and aggregates FROM any WHERE conjunction GROUP BY dims; nothing else (no joins, no subqueries)."""
    m = re.match(r"^\s*select\s+(.+?)\s+from\s+\w+(?:\s+where\s+(.+?))?(?:\s+group\s+by\s+(.+?))?\s*;?\s*$", text, re.I | re.S)
    if not m:
        raise ValueError("not a roll-up query")
    measures = []
    for item in re.split(r",(?![^()]*\))", m[1]):
        call = _CALL.match(item.strip())
        if call:
            kind, column = call[1].lower(), call[2]
            alias = call[3] or f"{kind}_{'all' if column == '*' else column}"
            measures.append((alias, "sum", counted) if kind == "count" else (alias, kind, column))
    filters, lo, hi = [], None, None
    for part in re.split(r"\s+and\s+", m[2] or "", flags=re.I):
        if part.strip():
            w = _WHERE.match(part.strip())
            if not w:
                raise ValueError(f"filter {part!r}")
            column, op, value = w[1], w[2].lower(), w[3].strip()
            literal = lambda v: v[1:-1] if v[0] in "'\"" else float(v) if "." in v else int(v)
            if column == time:
                lo, hi = (literal(value), hi) if op == ">=" else (lo, literal(value)) if op == "<" else (lo, hi)
            else:
                filters.append((column, op, tuple(literal(v.strip()) for v in value.strip("() ").split(",")) if op == "in" else literal(value)))
    group = tuple(g.strip() for g in (m[3] or "").split(",") if g.strip())
    return QuerySpec(group, tuple(measures), tuple(filters), lo, hi)


def required_columns(spec: QuerySpec) -> set[str]:
    """Grouped and filtered dimensions; a view must carry all of them."""
    return {*spec.group, *(c for c, *_ in spec.filters)}


def conditions(spec: QuerySpec) -> Column:
    out = F.lit(True)
    for column, op, value in spec.filters:
        out = out & OPS[op](F.col(column), value)
    return out


def in_range(time: Column, lo, hi) -> Column:
    out = F.lit(True)
    if lo is not None:
        out = out & (time >= F.lit(lo).cast("timestamp_ntz"))
    if hi is not None:
        out = out & (time < F.lit(hi).cast("timestamp_ntz"))
    return out


def rewrite_measures(spec: QuerySpec) -> tuple[list[tuple[str, Column]], list[Column]]:
    """(partial aggregates, final projection): counts become sums of stored counts, averages two sums."""
    partial, final = [], []
    for alias, kind, column in spec.measures:
        if kind == "avg":
            partial += [(f"{alias}__sum", F.sum, column), (f"{alias}__n", F.sum, "n_lines")]
            final.append(F.round(F.try_divide(F.col(f"{alias}__sum").cast("double"), F.col(f"{alias}__n").cast("double")), 6).alias(alias))
        else:
            partial.append((alias, {"count": F.sum, "sum": F.sum, "min": F.min, "max": F.max}[kind], column))
            final.append(F.col(alias))
    return partial, final


def aggregate(rows: DataFrame, spec: QuerySpec, time: str, final: bool = True) -> DataFrame:
    """The query over rows that hold its dimensions, measures and time (a view or the wide frame)."""
    partial, last = rewrite_measures(spec)
    period = [cut(F.col(time), spec.grain).alias("period")] if spec.grain else []
    kept = rows.where(conditions(spec) & in_range(F.col(time), spec.lo, spec.hi))
    out = kept.groupBy(*period, *spec.group).agg(*[f(c).alias(a) for a, f, c in partial])
    return out.select(*(["period"] if spec.grain else []), *spec.group, *last) if final else out


def finish(fragments: DataFrame, spec: QuerySpec) -> DataFrame:
    """Final aggregation over fragments' partial results."""
    partial, last = rewrite_measures(spec)
    keys = [*(["period"] if spec.grain else []), *spec.group]
    return fragments.groupBy(*keys).agg(*[f(a).alias(a) for a, f, _ in partial]).select(*keys, *last)
