"""A lazily applied list of steps over an input that is never changed."""

from __future__ import annotations

import json
from collections.abc import Callable, Sequence
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.domains import DomainLibrary
from ..functions.text import to_text
from ..operators.detect import Check, audit
from ..operators import split  # noqa: F401  it adds a step
from ..operators.structure import SAMPLE, Inferred, infer_all, matches
from ..operators.transforms import Add, Copy, Drop, Fold, Format, Select, Step, from_json


@dataclass(frozen=True)
class Pipeline:
    steps: tuple[Step, ...] = ()
    undone: tuple[tuple[int, Step], ...] = ()

    def then(self, *steps: Step) -> "Pipeline":
        return Pipeline((*self.steps, *steps))

    def apply(self, df: DataFrame) -> DataFrame:
        if df.isStreaming and any(not s.is_row_local for s in self.steps):
            raise ValueError("a stream takes only steps that work on single rows")
        for step in self.steps:
            df = step.apply(df)
        return df

    def prefix(self, n: int) -> "Pipeline":
        return Pipeline(self.steps[:n])

    def undo(self, which: int = -1) -> "Pipeline":
        """Without one step, not only the last; refused if a later step may read a column that only it made."""
        at = which % len(self.steps)
        rest = self.steps[:at] + self.steps[at + 1 :]
        gone = self.steps[at]
        made = {c.lower() for c in gone.makes - gone.reads}
        for step in rest[at:]:
            lost = step.mentions & made
            if lost:
                raise ValueError(f"{type(step).__name__} needs {sorted(lost)}, made by the step to undo")
            made -= {c.lower() for c in step.makes}
        return Pipeline(rest, (*self.undone, (at, gone)))

    def redo(self) -> "Pipeline":
        if not self.undone:
            raise ValueError("nothing to redo")
        at, step = self.undone[-1]
        return Pipeline((*self.steps[:at], step, *self.steps[at:]), self.undone[:-1])

    # --- macros and programs ---

    def to_macro(self) -> str:
        return json.dumps([s.to_json() for s in self.steps], indent=1)

    @staticmethod
    def from_macro(text: str) -> "Pipeline":
        return Pipeline(tuple(map(from_json, json.loads(text))))

    def to_sql(self, view: str, columns: Sequence[str]) -> str:
        """One query with a common table expression a step. With a view like '{name}', for spark.sql(..., name=df), other braces are doubled."""
        parts, before, source = [], list(columns), "\0"
        for k, step in enumerate(self.steps):
            text = step.sql(source, before)
            if text is None:
                raise ValueError(f"{type(step).__name__} has no SQL")
            parts.append(f"step_{k} AS ({text})")
            before, source = step.columns(before), f"step_{k}"
        text = f"WITH {', '.join(parts)} SELECT * FROM {source}" if parts else "SELECT * FROM \0"
        if view.startswith("{") and view.endswith("}"):
            text = text.replace("{", "{{").replace("}", "}}")
        return text.replace("\0", view)

    def to_script(self, name: str = "transform") -> str:
        """A Python module with a function from DataFrame to DataFrame."""
        lines = ["from shapeclean.operators.split import SplitByExample", "from shapeclean.operators.transforms import *", "", "", f"def {name}(df):"]
        for s in self.steps:
            entry = s.to_json()
            args = ", ".join(f"{k}={tuple(v) if isinstance(v, list) else v!r}" for k, v in entry.items() if k != "step")
            lines.append(f"    df = {entry['step']}({args}).apply(df)")
        return "\n".join([*lines, "    return df", ""])

    def explain(self) -> str:
        return "\n".join(f"{k}: {type(s).__name__} ({'row by row' if s.is_row_local else 'over rows'}{'' if type(s).__name__ != 'FormatUdf' else ', Arrow'})" for k, s in enumerate(self.steps))

    # --- views and checks ---

    def preview(self, df: DataFrame, n: int = 20) -> DataFrame:
        """The display path: the steps after the last one that may drop rows are applied to n rows only."""
        k = max((k + 1 for k, s in enumerate(self.steps) if not s.keeps_rows), default=0)
        return Pipeline(self.steps[k:]).apply(self.prefix(k).apply(df).limit(n)).limit(n)

    def reinfer(self, df: DataFrame, key: str, library: DomainLibrary, columns: Sequence[str] | None = None, sample: int = SAMPLE, **options) -> dict[str, Inferred]:
        """Structures of columns of the latest view, by default those that the last step made, from a sample of its rows."""
        seen = self.apply(df)
        wanted = columns if columns is not None else [c for c in seen.columns if self.steps and c in self.steps[-1].makes]
        return infer_all(seen, list(wanted), library, key, sample, **options) if wanted else {}

    def audit_inferred(self, df: DataFrame, key: str, library: DomainLibrary, columns: Sequence[str] | None = None, sample: int = SAMPLE, **options) -> DataFrame:
        """Infers, parses and detects on the latest view: a row per value that its column's structure doesn't parse."""
        found = self.reinfer(df, key, library, columns, sample, **options)
        return self.audit(df, key, lambda seen: [Check("structure", c, ~matches(to_text(seen, c), x.structure)) for c, x in found.items()])

    def audit(self, df: DataFrame, key: str, checks: Callable[[DataFrame], Sequence[Check]], sample: float | None = None) -> DataFrame:
        """The detection path: the checks on the latest view, all of it or a share of its rows by key."""
        seen = self.apply(df)
        if sample is not None:
            seen = seen.where(F.pmod(F.xxhash64(key), F.lit(1_000_000)) < int(sample * 1_000_000))
        return audit(seen, key, checks(seen))

    def trace(self, df: DataFrame, key: str, checks: Callable[[DataFrame], Sequence[Check]]) -> DataFrame:
        """(row_key, column, kind, first_step, last_step): after which steps an anomaly is there; step 0 is the input.

        checks is asked for each view's own tests. A scan a prefix, in one union; the rows are reduced by partial aggregates.
        """
        parts = []
        for n in range(len(self.steps) + 1):
            seen = self.prefix(n).apply(df)
            found = checks(seen)
            if found:
                parts.append(audit(seen, key, found).withColumn("step", F.lit(n)))
        union = parts[0]
        for part in parts[1:]:
            union = union.unionByName(part)
        return union.groupBy("row_key", "column", "kind").agg(F.min("step").alias("first_step"), F.max("step").alias("last_step"))

    def simplify(self) -> "Pipeline":
        """Fewer steps with the same result; see the rules below."""
        steps, changed = list(self.steps), True
        while changed:
            changed = False
            for rule in (_drop_unused, _copy_then_drop, _fuse_selects, _select_first):
                found = rule(steps)
                if found is not None:
                    steps, changed = found, True
        return Pipeline(tuple(steps))


def _drop_unused(steps: list[Step]) -> list[Step] | None:
    """A column that is added, copied or formatted, and dropped before any step reads it."""
    for i, step in enumerate(steps):
        made = step.name if isinstance(step, (Add, Copy)) else step.column if isinstance(step, Format) and step.to is None else None
        if made is None:
            continue
        for j in range(i + 1, len(steps)):
            later = steps[j]
            if isinstance(later, Drop) and later.column == made:
                return steps[:i] + steps[i + 1 :] if isinstance(step, Format) else steps[:i] + steps[i + 1 : j] + steps[j + 1 :]
            if made.lower() in later.mentions or made in later.makes or not later.is_row_local:
                break
    return None


def _copy_then_drop(steps: list[Step]) -> list[Step] | None:
    """A copy of a copy of which the first is dropped at once is a copy of the original."""
    for i in range(len(steps) - 2):
        a, b, c = steps[i : i + 3]
        if isinstance(a, Copy) and isinstance(b, Copy) and isinstance(c, Drop) and b.column == a.name == c.column:
            return steps[:i] + [Copy(a.column, b.name)] + steps[i + 3 :]
    return None


def _fuse_selects(steps: list[Step]) -> list[Step] | None:
    for i in range(len(steps) - 1):
        a, b = steps[i], steps[i + 1]
        if isinstance(a, Select) and isinstance(b, Select):
            uses = tuple(dict.fromkeys((*a.uses, *b.uses))) if a.uses and b.uses else ()
            return steps[:i] + [Select(f"({a.predicate}) AND ({b.predicate})", uses)] + steps[i + 2 :]
    return None


def _select_first(steps: list[Step]) -> list[Step] | None:
    """A selection moves before a fold or a format of columns that it doesn't read."""
    for i in range(len(steps) - 1):
        a, b = steps[i], steps[i + 1]
        if isinstance(b, Select) and isinstance(a, (Format, Fold)):
            touched = {c.lower() for c in a.makes | (frozenset(a.folded) if isinstance(a, Fold) else frozenset())}
            if not touched & b.mentions:
                return steps[:i] + [b, a] + steps[i + 2 :]
    return None


class SnapshotHistory:
    """The other way to undo: each step's result is written, and undo goes back to the file before it."""

    def __init__(self, df: DataFrame, folder: str):
        self.folder, self.paths = folder, []
        self.keep(df)

    def keep(self, df: DataFrame) -> None:
        path = f"{self.folder}/version-{len(self.paths)}"
        df.write.mode("overwrite").parquet(path)
        self.paths.append(path)
        self.spark = df.sparkSession

    def latest(self) -> DataFrame:
        return self.spark.read.parquet(self.paths[-1])

    def then(self, step: Step) -> None:
        self.keep(step.apply(self.latest()))

    def undo(self) -> None:
        self.paths.pop()


def loop(df: DataFrame, key: str, repairs: Sequence[tuple[str, Sequence[Step]]], checks: Callable[[DataFrame], Sequence[Check]], folder: str | None = None) -> tuple[Pipeline, list[str]]:
    """Audits and repairs until an audit finds nothing to repair: (the steps, the passes over the data in order, 'audit' or 'transform').

    repairs: steps by the kind of anomaly that they remove. Integrated, every audit sees the latest view, whose steps are in its plan.
    With a folder the two tools are apart: an audit reads the file that the last transform wrote, and each round of repairs is a
    transform that reads that file and writes the next.
    """
    done, passes, used = Pipeline(), [], set()
    history = SnapshotHistory(df, folder) if folder else None
    while True:
        passes.append("audit")
        seen = Pipeline().audit(history.latest(), key, checks) if history else done.audit(df, key, checks)
        kinds = {r["kind"] for r in seen.select("kind").distinct().collect()}
        todo = [(k, steps) for k, steps in repairs if k in kinds and k not in used]
        if not todo:
            return done, passes
        steps = tuple(s for _, found in todo for s in found)
        used.update(k for k, _ in todo)
        done = done.then(*steps)
        if history:
            passes.append("transform")
            history.keep(Pipeline(steps).apply(history.latest()))


__all__ = ["Pipeline", "SnapshotHistory", "loop", "replace"]
