"""Expression trees of derived columns, with one text for Spark and DuckDB and the null rules of dataframe libraries."""

from __future__ import annotations

import re
from dataclasses import dataclass
from typing import Any


def quote(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def literal(v: Any) -> str:
    if v is None:
        return "NULL"
    if isinstance(v, bool):
        return "TRUE" if v else "FALSE"
    if isinstance(v, float):
        if v != v:
            return "NULL"
        return f"CAST('{v!r}' AS DOUBLE)"
    if isinstance(v, int):
        return str(v)
    if hasattr(v, "isoformat"):
        return f"TIMESTAMP '{v.isoformat(sep=' ')}'" if hasattr(v, "hour") else f"DATE '{v.isoformat()}'"
    return "'" + str(v).replace("\\", "\\\\").replace("'", "\\'") + "'"


@dataclass(frozen=True)
class Expr:
    """``op`` over ``args``: 'col' (a name), 'lit' (a value), or an operator over expressions."""

    op: str
    args: tuple

    def sql(self, logic: str = "library") -> str:
        if self.op == "col":
            return quote(self.args[0])
        if self.op == "lit":
            return literal(self.args[0])
        if self.op == "sql":
            return f"({self.args[0]})"
        a = [x.sql(logic) if isinstance(x, Expr) else x for x in self.args]
        if self.op in _COMPARE:
            plain = f"({a[0]} {_COMPARE[self.op]} {a[1]})"
            if logic == "sql":
                return plain
            return f"coalesce({plain}, {'TRUE' if self.op == 'ne' else 'FALSE'})"
        if self.op in _ARITHMETIC:
            return f"({a[0]} {_ARITHMETIC[self.op]} {a[1]})"
        if self.op == "div":
            return f"(CAST({a[0]} AS DOUBLE) / nullif(CAST({a[1]} AS DOUBLE), CAST('0.0' AS DOUBLE)))"
        if self.op == "floordiv":
            return f"floor(CAST({a[0]} AS DOUBLE) / nullif(CAST({a[1]} AS DOUBLE), CAST('0.0' AS DOUBLE)))"
        if self.op == "mod":  # the sign of the divisor, as in Python
            return f"(((({a[0]}) % nullif({a[1]}, 0)) + ({a[1]})) % nullif({a[1]}, 0))"
        if self.op == "pow":
            return f"power({a[0]}, {a[1]})"
        if self.op == "neg":
            return f"(- {a[0]})"
        if self.op == "and":
            return f"({a[0]} AND {a[1]})"
        if self.op == "or":
            return f"({a[0]} OR {a[1]})"
        if self.op == "not":
            return f"(NOT {a[0]})"
        if self.op == "isin":
            values = [v for v in self.args[1] if v is not None]
            plain = f"({a[0]} IN ({', '.join(literal(v) for v in values)}))" if values else "FALSE"
            plain = plain if logic == "sql" else f"coalesce({plain}, FALSE)"
            return f"({plain} OR {a[0]} IS NULL)" if len(values) < len(self.args[1]) else plain
        if self.op == "isnull":
            return f"({a[0]} IS NULL)"
        if self.op == "cast":
            return f"CAST({a[0]} AS {self.args[1]})"
        if self.op == "trycast":
            return f"TRY_CAST({a[0]} AS {self.args[1]})"
        if self.op == "case":
            return f"CASE WHEN {a[0]} THEN {a[1]} ELSE {a[2]} END"
        if self.op == "fn":
            return f"{self.args[0]}({', '.join(x.sql(logic) for x in self.args[1:])})"
        raise ValueError(self.op)

    def operators(self) -> set[str]:
        return {self.op}.union(*(x.operators() for x in self.args if isinstance(x, Expr)))

    def texts(self) -> list[tuple[str, str]]:
        """(operator, text) of all parts that are SQL text."""
        own = [("sql", self.args[0])] if self.op == "sql" else []
        return own + [t for x in self.args if isinstance(x, Expr) for t in x.texts()]

    def columns(self) -> list[str]:
        """Names of the columns it reads; of text, those in back quotes."""
        if self.op == "col":
            return [self.args[0]]
        if self.op == "sql":
            return list(dict.fromkeys(re.findall(r"`([^`]+)`", self.args[0])))
        return list(dict.fromkeys(c for x in self.args if isinstance(x, Expr) for c in x.columns()))


_COMPARE = {"gt": ">", "ge": ">=", "lt": "<", "le": "<=", "eq": "=", "ne": "<>"}
_ARITHMETIC = {"add": "+", "sub": "-", "mul": "*"}


def col(name: str) -> Expr:
    return Expr("col", (name,))


def as_expr(v: Any) -> Expr:
    return v if isinstance(v, Expr) else Expr("lit", (v,))
