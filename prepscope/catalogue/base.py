"""How queries are entered, and pieces of oracle text."""

from __future__ import annotations

from collections.abc import Callable

QUERIES: dict[str, Callable] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def enter(fn: Callable) -> Callable:
        QUERIES[name] = fn
        if sql is not None:
            ORACLES[name] = sql
        return fn

    return enter


def counts(column: str, rel: str, where: str = "") -> str:
    return f"select cast({column} as varchar) as value, count(*)::bigint as cnt from {rel}{' where ' + where if where else ''} group by 1"


def ratio_rows(column: str, before: str, after: str, step: str | None = None, sign: int = 1) -> str:
    """One column's comparison of two (value, cnt) queries."""
    head = f"'{step}' as step, " if step else ""
    after_total = f"(select coalesce(sum(cnt), 0)::double from ({after}))"
    diff = "ratio_after - ratio_before" if sign > 0 else "-(ratio_after - ratio_before)"
    return f"""select {head}'{column}' as "column", value, cnt_before, cnt_after, ratio_before, ratio_after, {diff} as change from (
    select b.value, b.cnt as cnt_before, coalesce(a.cnt, 0)::bigint as cnt_after, b.cnt::double / (select sum(cnt)::double from ({before})) as ratio_before,
    case when {after_total} > 0 then coalesce(a.cnt, 0)::double / {after_total} else 0.0::double end as ratio_after
    from ({before}) b left join ({after}) a on b.value is not distinct from a.value)"""


def union(*parts: str) -> str:
    return " union all ".join(parts)
