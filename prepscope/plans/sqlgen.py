"""Steps as SQL text: WITH chains or views, with steps that are staged, and with derived columns folded or chained."""

from __future__ import annotations

import re
from collections.abc import Callable, Collection, Iterable

from .expr import Expr, quote
from .plan import Step, StepList

SOURCE_VIEW = "src_{}"


def body(step: Step) -> str:
    """The text of a step; sources and steps of foreign code read a view that the executor registers."""
    if step.op == "read" or "{opaque}" in step.sql:
        return step.sql.replace("{source}", SOURCE_VIEW.format(step.rel)) if step.op == "read" else f"SELECT * FROM {SOURCE_VIEW.format(step.rel)}"
    return step.sql


def chained(step: Step, logic: str) -> list[tuple[str, str]]:
    """Relations of an assign step without folding: one for each node of the expression tree, joined by the identifiers.

    A join repeats a source's rows, so only all identifiers together name a row.
    """
    (name, expr), parent = next(iter(step.trees.items())), step.parents[0].rel
    keys = [t.column for t in step.tids.values() if t.kind == "scalar"]
    ids = ", ".join(keys)
    on = lambda a, b: " AND ".join(f"{a}.{k} IS NOT DISTINCT FROM {b}.{k}" for k in keys)
    out: list[tuple[str, str]] = []

    def emit(e) -> str:
        kids = [x for x in e.args if isinstance(x, Expr)]
        if e.op in ("col", "lit", "sql") or not kids:
            node = f"{step.rel}_n{len(out)}"
            out.append((node, f"SELECT {e.sql(logic)} AS v, {ids} FROM {parent}"))
            return node
        names = [emit(k) for k in kids]
        node, at = f"{step.rel}_n{len(out)}", iter(range(len(kids)))
        flat = Expr(e.op, tuple(Expr("sql", (f"t{next(at)}.v",)) if isinstance(x, Expr) else x for x in e.args))
        joins = "".join(f" JOIN {n} t{i} ON {on(f't{i}', 't0')}" for i, n in enumerate(names) if i)
        out.append((node, f"SELECT {flat.sql(logic)} AS v, {', '.join(f't0.{k}' for k in keys)} FROM {names[0]} t0{joins}"))
        return node

    last = emit(expr)
    columns = ", ".join(f"r.v AS {quote(c)}" if c == name else f"l.{quote(c)}" for c in step.columns)
    hidden = "".join(f", l.{c}" for c in [*(t.column for t in step.tids.values()), *step.carried.values()])
    out.append((step.rel, f"SELECT {columns}{hidden} FROM {parent} l JOIN {last} r ON {on('l', 'r')}"))
    return out


def relations(steps: StepList, target: Step, staged: Collection[int] = (), fold: str = "same_source", logic: str = "library") -> list[tuple[str, str]]:
    """(name, text) of what the target needs; a staged step is a relation that exists already, and so is all before it."""
    need, todo = set(), [target]
    while todo:
        s = todo.pop()
        if s.id in need:
            continue
        need.add(s.id)
        if s.id not in staged:
            todo.extend(s.parents)
    out: list[tuple[str, str]] = []
    for s in steps:
        if s.id not in need or s.id in staged:
            continue
        if fold == "none" and s.op == "assign" and s.trees and any(t.kind == "scalar" for t in s.tids.values()):
            out += chained(s, logic)
        else:
            if s.plain_sql:
                out.append((s.plain_rel, s.plain_sql))
            out.append((s.rel, body(s)))
    return out


def select(target: Step, hidden: bool = False) -> str:
    cols = [*target.columns, *((t.column for t in target.tids.values()) if hidden else ()), *(target.carried.values() if hidden else ())]
    return f"SELECT {', '.join(map(quote, cols))} FROM {target.rel if hidden else target.plain_rel}"


def with_chain(rel: Iterable[tuple[str, str]], query: str) -> str:
    rel = list(rel)
    return (f"WITH {',\n'.join(f'{n} AS ({t})' for n, t in rel)}\n" if rel else "") + query


def views(rel: Iterable[tuple[str, str]]) -> list[str]:
    return [f"CREATE OR REPLACE TEMPORARY VIEW {n} AS {t}" for n, t in rel]


def source_histogram(source: Step, column: str) -> str:
    """Counts of a column in its source."""
    c = quote(column)
    return f"SELECT 'source' AS step, '{column}' AS `column`, CAST({c} AS STRING) AS value, count(1) AS cnt FROM {source.rel} GROUP BY CAST({c} AS STRING)"


def histogram(step: Step, column: str, source: Step, vector: Callable[[Step, str], bool]) -> str:
    """Counts of a sensitive column at a step: carried, restored by the identifier, or summed from count vectors."""
    label = f"'{step.name}' AS step, '{column}' AS `column`"
    if column in step.carried:
        h = step.carried[column]
        if vector(step, h):
            return f"SELECT {label}, x.value AS value, CAST(sum(x.cnt) AS BIGINT) AS cnt FROM {step.rel} LATERAL VIEW explode({h}) AS x GROUP BY x.value"
        tid = step.tids.get(source_of(source))
        where = f" WHERE {quote(tid.column)} IS NOT NULL" if tid and tid.kind == "scalar" else ""
        return f"SELECT {label}, CAST({h} AS STRING) AS value, count(1) AS cnt FROM {step.rel}{where} GROUP BY CAST({h} AS STRING)"
    name = source_of(source)
    t = step.tids[name]
    current = f"(SELECT explode({t.column}) AS t FROM {step.rel})" if t.kind == "array" else f"(SELECT {t.column} AS t FROM {step.rel})"
    return f"SELECT {label}, CAST(o.{quote(column)} AS STRING) AS value, count(1) AS cnt FROM {current} c JOIN {source.rel} o ON c.t = o.{source.tids[name].column} GROUP BY CAST(o.{quote(column)} AS STRING)"


def source_of(source: Step) -> str:
    return next(iter(source.tids))


def ansi(text: str) -> str:
    """The same text for a second engine (DuckDB): quotes and type names."""
    text = re.sub(r"`((?:[^`]|``)*)`", lambda m: '"' + m[1].replace("``", "`").replace('"', '""') + '"', text)
    return re.sub(r"\bAS STRING\)", "AS VARCHAR)", text).replace("TEMPORARY VIEW", "TEMP VIEW")
