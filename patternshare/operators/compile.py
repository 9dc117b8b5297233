"""Patterns to plans: joins over a layout's scans, or SQL text."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Const, OptionalQuery, PatternQuery, TriplePattern, Var, variable_components, variables
from ..plans.cost import Statistics
from ..sources.layouts import Layout
from ..sources.triples import predicate_sql


def order_patterns(ps: Sequence[TriplePattern], stats: Statistics | None = None, known: Iterable[str] = ()) -> list[int]:
    """The most selective pattern first, then always that which multiplies the rows before least, of those that share a
    variable with them; without statistics, the one of most constants.  known: variables that are bound at the beginning."""
    if stats is None:
        weight = lambda t: (-sum(isinstance(x, Const) for x in t.terms()),)
    else:
        weight = lambda t: (stats.rows(t),)
    left, out, known = list(range(len(ps))), [], set(known)
    while left:
        near = [i for i in left if known & set(ps[i].vars())] or left
        joined = stats is not None and bool(known & set(ps[near[0]].vars()))
        i = min(near, key=lambda i: ((stats.matches(ps[i], known),) if joined else (), weight(ps[i]), i))
        left.remove(i)
        out.append(i)
        known |= set(ps[i].vars())
    return out


def compile_core(ps: Sequence[TriplePattern], layout: Layout, stats: Statistics | None = None, start: DataFrame | None = None, broadcast_rows: float = 0) -> DataFrame:
    """Joined bindings, a column for each variable; start: bindings to begin with.

    Parts without a shared variable are joined inside first and multiplied last.  A pattern without variables is an
    existence test.  The plan leaves join strategies to Spark; broadcast_rows > 0 hints scans estimated under it.
    """
    if start is None:
        parts = [_conjunction([ps[i] for i in part], layout, stats, None, broadcast_rows) for part in variable_components(ps)]
        tests = [p for p in parts if not p.columns]
        parts = [p for p in parts if p.columns]
        out = parts[0] if parts else layout.scan(ps[0]).limit(1)
        for p in parts[1:]:
            out = out.crossJoin(p)
        for t in tests if parts else []:
            out = out.join(t.withColumn("_one", F.lit(1)).limit(1), how="left_semi")
        return out
    linked, apart = [], []
    known = set(start.columns)
    groups = [[ps[i] for i in g] for g in variable_components(ps)]
    for g in groups:
        (linked if known & set(variables(g)) else apart).append(g)
    out = start
    for g in linked:
        out = _conjunction(g, layout, stats, out, broadcast_rows)
    for g in apart:
        other = compile_core(g, layout, stats)
        out = out.crossJoin(other) if other.columns else out.join(other.withColumn("_one", F.lit(1)).limit(1), how="left_semi")
    return out


def _conjunction(ps: Sequence[TriplePattern], layout: Layout, stats: Statistics | None, start: DataFrame | None, broadcast_rows: float) -> DataFrame:
    out = start
    left = [ps[i] for i in order_patterns(ps, stats, start.columns if start is not None else ())]
    while left:
        df, taken = layout.scan_star(left)
        if stats and broadcast_rows and len(taken) == 1 and stats.rows(left[0]) <= broadcast_rows:
            df = F.broadcast(df)
        left = [t for i, t in enumerate(left) if i not in taken]
        if out is None:
            out = df
        else:
            on = [c for c in out.columns if c in df.columns]
            out = out.join(df, on=on) if on else out.crossJoin(df)
    return out


def evaluate(q: PatternQuery, layout: Layout, stats: Statistics | None = None) -> DataFrame:
    """The answers of a basic query by itself, duplicates kept."""
    df = compile_core(q.patterns, layout, stats)
    return df.select(*q.select)


def _conjunction_sql(ps: Sequence[TriplePattern], select: Sequence[str] | None = None, table: Callable[[str], str] = predicate_sql) -> str:
    froms, wheres, at = [], [], {}
    for i, t in enumerate(ps):
        if not isinstance(t.p, Const):
            raise ValueError("SQL text needs constant predicates")
        froms.append(f"({table(t.p.lex)}) t{i}")
        wheres.append(f"t{i}.o IS NOT NULL")
        for col, x in (("s", t.s), ("o", t.o)):
            ref = f"t{i}.{col}"
            if isinstance(x, Const):
                wheres.append(f"{ref} = '{x.lex.replace(chr(39), chr(39) * 2)}'")
            elif x.name in at:
                wheres.append(f"{at[x.name]} = {ref}")
            else:
                at[x.name] = ref
    cols = ", ".join(f"{at[v]} AS {v}" for v in (select if select is not None else at)) or "1 AS one"
    return f"SELECT {cols} FROM {', '.join(froms)} WHERE {' AND '.join(wheres)}"


def to_sql(q: PatternQuery | OptionalQuery, semantics: str = "independent", table: Callable[[str], str] = predicate_sql) -> str:
    """DuckDB SQL over the given tables; for a basic query, table may give other SQL of a predicate's (s, o)."""
    if isinstance(q, PatternQuery):
        return _conjunction_sql(q.patterns, q.select, table)
    core_vars = variables(q.core)
    core = _conjunction_sql(q.core)
    new = [[v for v in variables(b) if v not in core_vars] for b in q.branches]
    pick = lambda own: ", ".join((v if v in own else f"CAST(NULL AS VARCHAR) AS {v}") for v in q.select)
    if semantics == "independent":
        parts = [f"SELECT {pick({*core_vars, *n})} FROM ({_conjunction_sql([*q.core, *b])})" for b, n in zip(q.branches, new, strict=True)]
        none = " AND ".join("NOT EXISTS (SELECT 1 FROM ({}) b WHERE {})".format(_conjunction_sql(b), " AND ".join(f"b.{v} = c.{v}" for v in variables(b) if v in core_vars) or "true") for b in q.branches)
        return " UNION ALL ".join([*parts, f"SELECT {pick(set(core_vars))} FROM ({core}) c WHERE {none}"])
    joins = "".join(" LEFT JOIN ({}) b{} ON {}".format(_conjunction_sql(b), i, " AND ".join(f"b{i}.{v} = c.{v}" for v in variables(b) if v in core_vars) or "true") for i, b in enumerate(q.branches))
    if semantics == "chained":
        refs = {v: f"c.{v}" for v in core_vars} | {v: f"b{i}.{v}" for i, n in enumerate(new) for v in n}
        return f"SELECT {', '.join(f'{refs[v]} AS {v}' for v in q.select)} FROM ({core}) c{joins}"
    parts = []
    for b, n in zip(q.branches, new, strict=True):
        cond = " AND ".join(f"b.{v} = c.{v}" for v in variables(b) if v in core_vars) or "true"
        own = ", ".join(f"c.{v}" if v in core_vars else f"b.{v}" if v in n else f"CAST(NULL AS VARCHAR) AS {v}" for v in q.select)
        parts.append(f"SELECT {own} FROM ({core}) c LEFT JOIN ({_conjunction_sql(b)}) b ON {cond}")
    return " UNION ".join(parts)
