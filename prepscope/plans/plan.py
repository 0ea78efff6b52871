"""Steps, the list they form, the registry of script objects and the graph with its results."""

from __future__ import annotations

import uuid
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from typing import Any

from pyspark.sql import DataFrame


@dataclass(frozen=True)
class CodeRef:
    """Where in the script a step comes from."""

    line: int
    column: int = 0
    end_line: int = 0
    end_column: int = 0
    text: str = ""

    def __str__(self) -> str:
        return f"line {self.line}" + (f": {self.text}" if self.text else "")


@dataclass(frozen=True)
class Tid:
    """An identifier of one source within a relation: hidden column, and whether it holds one identifier, an array or nothing but counts."""

    column: str
    kind: str = "scalar"


@dataclass
class Step:
    id: int
    name: str
    op: str
    parents: tuple[Step, ...]
    df: DataFrame
    sql: str
    row_changing: bool
    tids: dict[str, Tid] = field(default_factory=dict)
    carried: dict[str, str] = field(default_factory=dict)
    code: CodeRef | None = None
    columns: tuple[str, ...] = ()
    #: derived columns of this step: name -> expression tree
    trees: dict[str, Any] = field(default_factory=dict)
    #: name of the step as a relation in SQL text: unlike ``name``, no other pipeline of the session has it
    rel: str = ""
    #: what rows must meet to stay, where the step only removes rows
    cond: str | None = None
    #: old name -> new name
    renamed: dict[str, str] = field(default_factory=dict)
    #: of an aggregate: its keys, whether null keys go, and the relation without count vectors (frame and text)
    keys: tuple[str, ...] = ()
    dropna: bool = False
    plain: DataFrame | None = None
    plain_sql: str = ""

    #: makes the frame when it is first asked for, where ``df`` is given as None
    make: Callable[[], DataFrame] | None = None

    def __post_init__(self):
        if self.df is None and self.make is not None:
            del self.df

    def __getattr__(self, name: str):
        if name != "df":
            raise AttributeError(name)
        self.df = self.make()
        return self.df

    @property
    def plain_rel(self) -> str:
        """The relation without count vectors."""
        return f"{self.rel}_plain" if self.plain_sql else self.rel

    def __hash__(self) -> int:
        return self.id

    def __eq__(self, other) -> bool:
        return self is other


class StepList:
    """All steps in order; runnable at any prefix."""

    def __init__(self):
        self.steps: list[Step] = []
        self.tag = uuid.uuid4().hex[:10]

    def append(self, op: str, parents: tuple[Step, ...], df: DataFrame, sql: str, **more) -> Step:
        code = more.get("code")
        n = len(self.steps)
        name = f"q{n:03d}_{op}" + (f"_{code.line}" if code else "")
        step = Step(n, name, op, parents, df, sql, more.pop("row_changing", False), rel=f"{name}_{self.tag}", **more)
        self.steps.append(step)
        return step

    def reachable(self, target: Step) -> list[Step]:
        """Steps that the target needs, in order; all others are left out of what is emitted."""
        need, todo = set(), [target]
        while todo:
            s = todo.pop()
            if s.id not in need:
                need.add(s.id)
                todo.extend(s.parents)
        return [s for s in self.steps if s.id in need]

    def query(self, upto: int) -> Step:
        return self.steps[upto]

    def uses(self, targets: list[Step]) -> dict[int, int]:
        """How often each step is read, by other steps that are needed and by the targets themselves."""
        need = {s.id for t in targets for s in self.reachable(t)}
        count = {i: 0 for i in need}
        for s in self.steps:
            if s.id in need:
                for p in s.parents:
                    count[p.id] += 1
        for t in targets:
            count[t.id] += 1
        return count

    def __iter__(self) -> Iterator[Step]:
        return iter(self.steps)

    def __len__(self) -> int:
        return len(self.steps)


class Registry:
    """What is known of a script object, by its identity; two objects may go by one name.  Objects are held, so identities are not reused."""

    def __init__(self):
        self._of: dict[int, tuple[Any, Any]] = {}

    def put(self, obj: Any, entry: Any) -> None:
        self._of[id(obj)] = (obj, entry)

    def get(self, obj: Any) -> Any:
        held = self._of.get(id(obj))
        return held[1] if held and held[0] is obj else None

    def __contains__(self, obj: Any) -> bool:
        return self.get(obj) is not None


@dataclass
class PipelineDag:
    """Steps as nodes, with what the inspections found at each, and how each check went."""

    steps: StepList
    inspections: dict[int, dict[str, Any]] = field(default_factory=dict)
    checks: dict[Any, Any] = field(default_factory=dict)

    def edges(self) -> list[tuple[int, int]]:
        return [(p.id, s.id) for s in self.steps for p in s.parents]
