"""Running the steps of a pipeline, and its inspections, in several modes."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass, field
from functools import reduce
from typing import Any

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import sources
from .inspect import ratios
from .inspect.checks import BiasCheck, CheckOutcome
from .operators.frame import Pipeline, TrackedFrame
from .plans import sqlgen
from .plans.plan import PipelineDag, Step


@dataclass
class MaterialisePolicy:
    """Which steps to stage, decided on the finished graph: those read at least ``uses`` times, except plain scans."""

    uses: int = 2
    enabled: bool = True

    def choose(self, pipe: Pipeline, targets: Sequence[Step]) -> list[Step]:
        if not self.enabled:
            return []
        count = pipe.steps.uses(list(targets))
        return [s for s in pipe.steps if count.get(s.id, 0) >= self.uses and s.op != "read"]


@dataclass
class RunResult:
    dag: PipelineDag
    checks: dict[Any, CheckOutcome] = field(default_factory=dict)
    histograms: list[dict] = field(default_factory=list)
    compared: list[dict] = field(default_factory=list)
    final: DataFrame | None = None
    queries: int = 0

    @property
    def inspections(self) -> dict[int, dict[str, Any]]:
        return self.dag.inspections

    def top_offenders(self, k: int = 5) -> list[dict]:
        return sorted(self.compared, key=lambda r: (-abs(r["change"]), r["step"], r["column"], str(r["value"])))[:k]


def is_vector(step: Step, hidden: str) -> bool:
    return step.plain is not None or isinstance(step.df.schema[hidden].dataType, T.ArrayType)


#: Steps that keep, drop or recompute the rows of one parent, one by one.
_FOLDED = ("select", "dropna", "sample", "split", "assign", "project", "rename")


class Runner:
    """mode: 'fused' (DataFrames, one query for everything), 'cte' or 'view' (SQL text, one query for each step and column).

    ``materialize`` stages the steps that the policy chooses ('auto': in the modes 'fused' and 'view'); ``barrier`` stages every step as it comes.
    In 'fused' mode the policy looks at passes instead of steps: all filters and projections after a step are inspected in one pass over that step's rows,
    and an aggregate in a pass over its input, so only a step that several passes read is staged.

    Names in the session's catalogue are the pipeline's own, and last only while a query is being built.
    """

    def __init__(self, pipe: Pipeline, mode: str = "fused", materialize: bool | str = "auto", barrier: bool = False, fold: str = "same_source", policy: MaterialisePolicy | None = None):
        if mode not in ("fused", "cte", "view"):
            raise ValueError(mode)
        self.pipe, self.mode, self.barrier, self.fold = pipe, mode, barrier, fold
        on = mode != "cte" if materialize == "auto" else bool(materialize)
        self.policy = policy or MaterialisePolicy(enabled=on)
        self.staged: dict[int, DataFrame] = {}
        self.queries = 0

    # ---- text

    def _register(self, steps: Sequence[Step]) -> list[str]:
        """Views that a text reads: sources, steps of foreign code, and staged steps."""
        names = []

        def view(df: DataFrame, name: str) -> None:
            df.createOrReplaceTempView(name)
            names.append(name)

        for s in {s.id: s for s in steps}.values():
            if s.op == "read":
                view(self.pipe.raw[s.id], sqlgen.SOURCE_VIEW.format(s.rel))
            elif "{opaque}" in s.sql:
                view(s.df, sqlgen.SOURCE_VIEW.format(s.rel))
            if s.id in self.staged:
                view(self.staged[s.id], s.rel)
                if s.plain_sql:
                    view(self.staged[s.id], s.plain_rel)
        return names

    def text(self, target: Step, query: str | None = None, also: Sequence[Step] = ()) -> str | list[str]:
        """The text of a query over a step: one WITH chain, or a list of views and the query."""
        rel = sqlgen.relations(self.pipe.steps, target, self.staged, self.fold, self.pipe.null_logic)
        for s in also:
            have = {n for n, _ in rel}
            rel += [r for r in sqlgen.relations(self.pipe.steps, s, self.staged, self.fold, self.pipe.null_logic) if r[0] not in have]
        query = query or sqlgen.select(target)
        return sqlgen.with_chain(rel, query) if self.mode != "view" else [*sqlgen.views(rel), query]

    def sql(self, target: Step, query: str | None = None, also: Sequence[Step] = ()) -> DataFrame:
        names = self._register(self.pipe.steps.reachable(target) + [x for s in also for x in self.pipe.steps.reachable(s)])
        text = self.text(target, query, also)
        try:
            if isinstance(text, list):
                for line in text[:-1]:
                    names.append(line.split()[5])
                    self.pipe.spark.sql(line)
                text = text[-1]
            return self.pipe.spark.sql(text)
        finally:  # the query is resolved by now
            for n in reversed(names):
                self.pipe.spark.catalog.dropTempView(n)

    def inspection_text(self, frame: TrackedFrame, columns: Sequence[str], steps: str = "row_changing") -> dict[tuple[str, str], str | list[str]]:
        """(step, column) -> text of the histogram that would run; nothing runs."""
        where, out = self._sources(columns), {}
        for c in columns:
            src = where[c]
            out["source", c] = self.text(src, sqlgen.source_histogram(src, c))
        for s, cs in self._seen(frame.step, columns, steps):
            for c in cs:
                out[s.name, c] = self.text(s, sqlgen.histogram(s, c, where[c], is_vector), also=[where[c]])
        return out

    # ---- staging

    def _stage(self, s: Step) -> None:
        if s.id not in self.staged:
            self.staged[s.id] = sources.stage(self._current(s), s.name)
            self.queries += 1

    def _current(self, s: Step) -> DataFrame:
        """A step with its hidden columns, on top of what is staged."""
        if s.id in self.staged:
            return self.staged[s.id]
        if self.mode == "fused" and self.fold == "same_source" and not any(x.id in self.staged for x in self.pipe.steps.reachable(s)):
            return s.df
        return self.sql(s, sqlgen.select(s, hidden=True))

    def prepare(self, targets: Sequence[Step]) -> None:
        chosen = [s for t in targets for s in self.pipe.steps.reachable(t) if s.op != "read"] if self.barrier else self.policy.choose(self.pipe, targets)
        for s in sorted(set(chosen), key=lambda s: s.id):  # early ones first, as later ones read them
            self._stage(s)

    # ---- results

    def final(self, frame: TrackedFrame) -> DataFrame:
        if self.mode == "fused" and self.fold == "same_source" and not self.barrier:
            return frame.df
        self.prepare([frame.step])
        return self.sql(frame.step)

    def row_changing(self, target: Step, steps: str = "row_changing") -> list[Step]:
        return [s for s in self.pipe.steps.reachable(target) if s.op != "read" and (steps == "all" or s.row_changing)]

    def _sources(self, columns: Sequence[str]) -> dict[str, Step]:
        out = {}
        for c in columns:
            s = self.pipe.found.get(c)
            if s is None:
                raise KeyError(f"{c} was not declared sensitive, or no source has it")
            out[c] = self.pipe.origin[s.source]
        return out

    def _seen(self, target: Step, columns: Sequence[str], steps: str) -> list[tuple[Step, list[str]]]:
        """The steps to inspect, with the columns that can be seen at each."""
        found = self.pipe.found
        return [(s, [c for c in columns if found[c].source in s.tids or c in s.carried]) for s in self.row_changing(target, steps)]

    def histograms(self, frame: TrackedFrame, columns: Sequence[str], steps: str = "row_changing", restore: str = "original") -> tuple[DataFrame, list[str]]:
        """(step, column, value, cnt) of the sources (as step 'source') and of every inspected step; and the steps' names in order.

        ``restore``: values of a column that the pipeline still has and may have changed: 'original' ones, or 'current' ones where there are any ('auto' says the same).
        """
        if restore not in ("original", "current", "auto"):
            raise ValueError(restore)
        where, seen = self._sources(columns), self._seen(frame.step, columns, steps)
        order = [s.name for s, cs in seen if cs]
        self.tracked = {s.name: cs for s, cs in seen if cs}
        if restore != "original":
            parts = [self._by_step(s, [c for c in cs if c not in s.columns or s.op == "groupby"]) for s, cs in seen]
            parts = [p for own in parts for p in own]
            parts += [ratios.histogram(self._current(s), now, s.name) for s, cs in seen if (now := [c for c in cs if c in s.columns and s.op != "groupby"])]
            parts += [ratios.histogram(src.df, [c for c in columns if where[c] is src], "source") for src in {where[c].id: where[c] for c in columns}.values()]
            return reduce(DataFrame.unionAll, parts), order
        if self.mode == "fused":
            return self._fused(columns, where, seen), order
        parts = []
        self.prepare([s for s, cs in seen if cs for _ in cs])
        for c in columns:
            parts.append(self.sql(where[c], sqlgen.source_histogram(where[c], c)))
            self.queries += 1
        for s, cs in seen:
            for c in cs:
                parts.append(self.sql(s, sqlgen.histogram(s, c, where[c], is_vector), also=[where[c]]))
                self.queries += 1
        return reduce(DataFrame.unionAll, parts), order

    def _by_step(self, s: Step, columns: Sequence[str]) -> list[DataFrame]:
        """Histograms of one step, in queries of its own."""
        from .inspect import restore

        parts, now = [], self._current(s)
        own = {c: self.pipe.found[c].source for c in columns}
        plain = {c: s.carried[c] for c in columns if c in s.carried and not is_vector(s, s.carried[c])}
        for source in dict.fromkeys(own[c] for c in plain):
            t = s.tids.get(source)
            df = now.where(F.col(f"`{t.column}`").isNotNull()) if t and t.kind == "scalar" else now
            parts.append(ratios.histogram(df, {c: h for c, h in plain.items() if own[c] == source}, s.name))
        vectors = {c: s.carried[c] for c in columns if c in s.carried and is_vector(s, s.carried[c])}
        if vectors:
            parts.append(restore.by_vector(now, vectors, s.name))
        for c in columns:
            if c not in s.carried:
                t, o = s.tids[own[c]], self.pipe.origin[own[c]]
                by = restore.by_unnest if t.kind == "array" else restore.by_join
                parts.append(by(now, t.column, o.df, o.tids[own[c]].column, [c], s.name))
        return parts

    # ---- one pass for many steps

    def _scalar(self, s: Step, columns: Sequence[str]) -> bool:
        return all(c in s.carried and not is_vector(s, s.carried[c]) for c in columns)

    def _node(self, s: Step, columns: Sequence[str]) -> Step | None:
        """The step on whose rows ``s`` can be counted: itself, or for an aggregate its input, as every input row is in one group."""
        node = s.parents[0] if s.op == "groupby" else s
        return node if self._scalar(node, columns) else None

    def _way(self, s: Step) -> list[Step]:
        """From the nearest step that is not folded to ``s``."""
        out = [s]
        while out[-1].op in _FOLDED and len(out[-1].parents) == 1:
            out.append(out[-1].parents[0])
        return out[::-1]

    def _fused(self, columns: Sequence[str], where: dict[str, Step], seen: list[tuple[Step, list[str]]]) -> DataFrame:
        ways: dict[int, list[Step]] = {}
        own: dict[int, list[tuple[Step, list[str]]]] = {}  # node -> what is counted on its rows
        apart: list[tuple[Step, list[str]]] = []
        for s, cs in seen:
            node = self._node(s, cs) if cs else None
            if node is not None:
                ways[node.id] = self._way(node)
                own.setdefault(node.id, []).append((s, cs))
            elif cs:
                apart.append((s, cs))
        for c in columns:
            ways.setdefault(where[c].id, [where[c]])
        passes: list[list[Step]] = []  # a way that is the start of a longer one is in that one's pass
        for w in sorted(ways.values(), key=len, reverse=True):
            if not any(x[: len(w)] == w for x in passes):
                passes.append(w)
        passes.sort(key=lambda w: w[-1].id)
        anchors = [w[0] for w in passes] + [s for s, _ in apart]
        self.prepare(anchors)
        done: set[int] = set()
        parts = []
        for w in passes:
            parts += self._pass(w, own, [c for c in columns if where[c] is w[0]], done)
        for s, cs in apart:
            parts += self._by_step(s, cs)
        return reduce(DataFrame.unionAll, parts)

    def _pass(self, way: list[Step], own: dict[int, list[tuple[Step, list[str]]]], source_columns: list[str], done: set[int]) -> list[DataFrame]:
        """One scan for all that is counted on the way: a filter becomes a flag that holds while all filters so far do."""
        df, alive, made = self._current(way[0]), None, 0
        counted: list[tuple[str, list[str], str | None]] = []
        hidden: dict[str, str] = {}

        def flag(cond: Column) -> str:
            nonlocal df, made
            name = f"__flag{made}"
            made += 1
            df = df.withColumn(name, F.coalesce(cond if alive is None else F.when(F.col(alive), cond), F.lit(False)))
            return name

        for s in way:
            if s is not way[0]:
                flags = [c for c in df.columns if c.startswith("__flag")]
                keep = [F.col(f"`{t.column}`") for t in s.tids.values()] + [F.col(f"`{h}`") for h in s.carried.values()] + [F.col(f) for f in flags]
                if s.cond is not None:
                    alive = flag(F.expr(s.cond))
                elif s.op == "assign":  # not evaluated on rows that are gone
                    for c, tree in s.trees.items():
                        value = F.expr(tree.sql(self.pipe.null_logic))
                        df = df.withColumn(c, value if alive is None else F.when(F.col(alive), value))
                elif s.op == "rename":
                    df = df.withColumnsRenamed(s.renamed)
                else:
                    df = df.select(*(F.col(f"`{c}`") for c in s.columns), *keep)
            if s.id in done:
                continue
            done.add(s.id)
            if source_columns and s is way[0]:
                counted.append(("source", source_columns, None))
                hidden |= {c: s.carried.get(c, c) for c in source_columns}
            for x, cs in own.get(s.id, ()):
                mark = alive
                if x is not s and x.dropna:
                    mark = flag(reduce(Column.__and__, [F.col(f"`{k}`").isNotNull() for k in x.keys]))
                counted.append((x.name, cs, mark))
                hidden |= {c: s.carried[c] for c in cs}
        if not counted:
            return []
        guards = {}
        for c in hidden:
            t = way[-1].tids.get(self.pipe.found[c].source)
            guards[c] = t.column if t and t.kind == "scalar" and way[0].op != "read" else None
        return [ratios.histogram_of_steps(df, hidden, counted, guards)]

    def compared(self, frame: TrackedFrame, columns: Sequence[str], baseline: str = "source", steps: str = "row_changing", keep: str = "original", restore: str = "original") -> DataFrame:
        """Every inspected step against the source, or the step before."""
        hist, order = self.histograms(frame, columns, steps, restore)
        return ratios.compare_steps(hist, "source", baseline, order, keep, self.tracked)

    def run(self, frame: TrackedFrame, checks: Sequence[Any] = (), columns: Sequence[str] = (), steps: str = "row_changing", restore: str = "original") -> RunResult:
        """Inspect, then check.  The driver receives steps x values rows, once."""
        columns = list(dict.fromkeys([*columns, *(c for k in checks if isinstance(k, BiasCheck) for c in k.columns)]))
        result = RunResult(PipelineDag(self.pipe.steps))
        if columns:
            hist, order = self.histograms(frame, columns, steps, restore)
            rows = [r.asDict() for r in hist.collect()]
            result.histograms = rows
            result.compared = compare_rows(rows, order, self.tracked)
            by_name = {s.name: s for s in self.pipe.steps}
            for r in result.compared:
                result.dag.inspections.setdefault(by_name[r["step"]].id, {}).setdefault("ratios", []).append(r)
            for k in checks:
                if isinstance(k, BiasCheck):
                    out = k.evaluate(result.compared, order)
                    for o in out.offenders:
                        o["code"] = by_name[o["step"]].code
                    result.checks[id(k)] = out
                    result.dag.checks[id(k)] = out
        result.final = self.final(frame)
        result.queries = self.queries
        return result


def compare_rows(rows: list[dict], order: Sequence[str], tracked: dict[str, list[str]]) -> list[dict]:
    """The compact table's comparison on the driver; columns are compared where they can be seen."""
    table: dict[tuple, dict] = {}
    for r in rows:
        cell = table.setdefault((r["step"], r["column"]), {})
        cell[r["value"]] = cell.get(r["value"], 0) + r["cnt"]
    out = []
    for s in order:
        for c in tracked[s]:
            before = table.get(("source", c), {})
            after = table.get((s, c), {})
            n, m = sum(before.values()), sum(after.values())
            if not before:
                continue
            for v in before:
                a, b = after.get(v, 0), before[v]
                rb, ra = b / n if n else 0.0, a / m if m else 0.0
                out.append({"step": s, "column": c, "value": v, "cnt_before": b, "cnt_after": a, "ratio_before": rb, "ratio_after": ra, "change": ra - rb})
    return out


def present(column: Column | str) -> Column:
    return F.col(column) if isinstance(column, str) else column
