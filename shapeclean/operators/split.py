"""Split by example: structures inferred from marked pieces, three search orders, and lowering to one regular expression.

All orders find their candidates by one helper: a constant by text search, a slot of fixed length by windows, a slot at a free end of the
text pinned there, any other by all its lengths. What they do is counted: text searches, membership tests, nodes of the recursion.
"""

from __future__ import annotations

import json
from collections.abc import Iterable, Iterator, Sequence
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.domains import DomainLibrary, from_entry, to_entry
from .structure import Inferred, Slot, Structure, infer_from_values
from .transforms import STEPS, Step, literal, quoted

BUDGET = 200_000
#: Characters of a value up to which an expression with several free texts is tried, whose time grows with a power of the length.
MAX_VALUE = 4_000


@dataclass
class Counter:
    finds: int = 0
    tests: int = 0
    nodes: int = 0
    budget: int = BUDGET

    def spend(self) -> None:
        if self.finds + self.tests + self.nodes > self.budget:
            raise OutOfBudget


class OutOfBudget(Exception):
    pass


@dataclass(frozen=True)
class SplitSpec:
    """A structure per piece, and the bits that the example pieces take under it (the fewer, the more specific)."""

    pieces: tuple[Structure, ...]
    bits: tuple[float, ...] = ()

    @cached_property
    def order(self) -> tuple[int, ...]:
        return tuple(sorted(range(len(self.pieces)), key=lambda k: (self.bits[k] if self.bits else 0, k)))

    @property
    def is_native(self) -> bool:
        """Whether one regular expression can do: at most one free-text slot in a row, and every slot told by its pattern."""
        slots = [s for p in self.pieces for s in p.slots]
        free = [s.domain.kind == "free" and s.const is None for s in slots]
        return all(p.is_native for p in self.pieces) and not any(a and b for a, b in zip(free, free[1:]))

    @property
    def max_value(self) -> int | None:
        """Characters up to which the expression is tried: no bound with at most one free text, which is linear."""
        free = sum(s.domain.kind == "free" and s.const is None for p in self.pieces for s in p.slots)
        return MAX_VALUE if free > 1 else None

    def to_json(self) -> str:
        slots = [[{"domain": to_entry(s.domain), "const": s.const, "length": s.length} for s in p.slots] for p in self.pieces]
        return json.dumps({"pieces": slots, "bits": list(self.bits)}, sort_keys=True)

    @staticmethod
    def from_json(text: str) -> "SplitSpec":
        entry = json.loads(text)
        pieces = tuple(Structure(tuple(Slot(from_entry(s["domain"]), s["const"], s["length"]) for s in p)) for p in entry["pieces"])
        return SplitSpec(pieces, tuple(entry["bits"]))

    def pattern(self, lazy: bool = True) -> str:
        return "^" + "".join("(" + "".join(f"(?:{s.regex(lazy)})" for s in p.slots) + ")" for p in self.pieces) + "$"

    def simplify(self) -> tuple[str, tuple]:
        """('fixed', lengths) or ('delimiters', texts) where that is all there is to it, else ('structures', ())."""
        one = [p.slots[0] if len(p.slots) == 1 else None for p in self.pieces]
        if all(s is not None and (s.const is not None or s.length is not None) for s in one):
            return "fixed", tuple(len(s.const) if s.const is not None else s.length for s in one)
        marks = one[1::2]
        if len(one) % 2 and len(one) > 1 and all(s is not None and s.const is not None for s in marks):
            return "delimiters", tuple(s.const for s in marks)
        return "structures", ()


def infer_split(examples: Sequence[Sequence[str]], library: DomainLibrary, free_text: str = "one", min_recall: float = 1.0) -> SplitSpec:
    """From values that are cut into the same number of pieces."""
    if len({len(x) for x in examples}) != 1:
        raise ValueError("every example needs the same number of pieces")
    found: list[Inferred] = [infer_from_values(list(column), library, free_text=free_text, min_recall=min_recall) for column in zip(*examples)]
    structures = tuple(x.structure for x in found)
    return SplitSpec(structures, tuple(specificity(s, column) for s, column in zip(structures, zip(*examples))))


def specificity(structure: Structure, pieces: Sequence[str]) -> float:
    """Bits of the example pieces under their structure; pieces that don't fit count as free text."""
    return sum(best[0] if (best := structure.cheapest(p)) is not None else 7.0 * len(p) for p in pieces)


# --- searches -------------------------------------------------------------------------------------------------------------


def spans(structure: Structure, text: str, at_start: bool, at_end: bool, counter: Counter, naive: bool = False) -> Iterator[tuple[int, int]]:
    """Candidate places of the structure in the text; pinned where it is first or last in what is left."""
    n, const, fixed = len(text), structure.const, structure.length
    accepts = structure.accepts

    def fits(a: int, b: int) -> bool:
        counter.tests += 1
        counter.spend()
        return bool(accepts(text[a:b]))

    if at_start and at_end:
        if fits(0, n):
            yield 0, n
    elif const is not None and not naive:
        counter.finds += 1
        if at_start:
            if text.startswith(const):
                yield 0, len(const)
        elif at_end:
            if text.endswith(const):
                yield n - len(const), n
        else:
            a = text.find(const)
            while a >= 0:
                yield a, a + len(const)
                counter.finds += 1
                a = text.find(const, a + 1)
    elif fixed is not None and not naive:
        for a in [0] if at_start else [n - fixed] if at_end else range(n - fixed + 1):
            if 0 <= a <= n - fixed and fits(a, a + fixed):
                yield a, a + fixed
    else:
        for a in [0] if at_start else range(n):
            for b in [n] if at_end else range(a + 1, n + 1):
                if a < b and fits(a, b):
                    yield a, b


def search(text: str, pieces: Sequence[Structure], order: Sequence[int], counter: Counter, limit: int = 2, naive: bool = False) -> list[list[str]]:
    """Up to `limit` splits: the first piece of `order` among those left is placed, then the text on either side of it is split."""
    first: dict[tuple[int, int], int] = {}
    nothing: tuple[list[str], ...] = ([],)

    def sides(text: str, low: int, high: int) -> Iterable[list[str]]:
        """The splits of what is left on one side; a single piece takes all of it, and no piece nothing, for the outer ones are pinned."""
        if high - low > 1:
            return within(text, low, high)
        if high == low:
            return nothing
        counter.nodes += 1
        counter.tests += 1
        counter.spend()
        return ([text],) if pieces[low].accepts(text) else ()

    def within(text: str, low: int, high: int) -> Iterator[list[str]]:
        counter.nodes += 1
        counter.spend()
        k = first.get((low, high))
        if k is None:
            k = first[low, high] = next(x for x in order if low <= x < high)
        for a, b in spans(pieces[k], text, k == low, k == high - 1, counter, naive):
            for left in sides(text[:a], low, k):
                for right in sides(text[b:], k + 1, high):
                    yield [*left, text[a:b], *right]

    out: list[list[str]] = []
    for found in within(text, 0, len(pieces)):
        if found not in out:
            out.append(found)
        if len(out) >= limit:
            break
    return out


def split_left_right(text: str, spec: SplitSpec, counter: Counter | None = None, **options) -> list[list[str]]:
    return search(text, spec.pieces, range(len(spec.pieces)), counter or Counter(), **options)


def split_most_specific_first(text: str, spec: SplitSpec, counter: Counter | None = None, **options) -> list[list[str]]:
    return search(text, spec.pieces, spec.order, counter or Counter(), **options)


def split_least_specific_first(text: str, spec: SplitSpec, counter: Counter | None = None, **options) -> list[list[str]]:
    return search(text, spec.pieces, spec.order[::-1], counter or Counter(), **options)


def split_ordered(text: str, spec: SplitSpec, order: Sequence[int], counter: Counter | None = None, **options) -> list[list[str]]:
    return search(text, spec.pieces, order, counter or Counter(), **options)


ORDERS = {"left_right": split_left_right, "most_specific": split_most_specific_first, "least_specific": split_least_specific_first}

# --- on DataFrames --------------------------------------------------------------------------------------------------------


def split_native(value: Column, spec: SplitSpec) -> tuple[Column, Column]:
    """(pieces, status) by one regular expression, evaluated lazily and greedily: they differ where a split is ambiguous.

    The pieces are the lazy ones: the shortest early free text. Null is 'missing'; a value longer than spec.max_value is 'too long'.
    """
    lazy, greedy, n = spec.pattern(), spec.pattern(lazy=False), len(spec.pieces)
    mark = "\x01"
    cut = lambda pattern: F.regexp_replace(value, pattern, mark.join(f"${k}" for k in range(1, n + 1)))
    fits = value.rlike(lazy)
    short = F.length(value) <= spec.max_value if spec.max_value else F.lit(True)
    state = F.when(value.isNull(), "missing").when(~short, "too long").when(~fits, "none").when(cut(lazy) == cut(greedy), "unique").otherwise("ambiguous")
    return F.when(short & fits, F.split(cut(lazy), mark)), state


def split_searched(value: Column, spec: SplitSpec, order: str = "most_specific", limit: int = 2, budget: int = BUDGET, naive: bool = False) -> Column:
    """A struct of pieces, status, finds, tests and nodes, by a search in Arrow batches; 'budget' where it ran out."""
    import pandas as pd

    run_one = ORDERS[order]

    def run(values):
        rows = []
        for v in values:
            counter = Counter(budget=budget)
            if v is None:
                rows.append((None, "missing", 0, 0, 0))
                continue
            try:
                found = run_one(v, spec, counter, limit=limit, naive=naive)
                state = "none" if not found else "unique" if len(found) == 1 else "ambiguous"
            except OutOfBudget:
                found, state = [], "budget"
            rows.append((found[0] if found else None, state, counter.finds, counter.tests, counter.nodes))
        return pd.DataFrame(rows, columns=["pieces", "status", "finds", "tests", "nodes"])

    return F.pandas_udf(run, "pieces array<string>, status string, finds long, tests long, nodes long")(value)


def split_by_example(df: DataFrame, column: str, spec: SplitSpec, names: Sequence[str], keep_status: str | None = None) -> DataFrame:
    """The column's pieces as new columns at the end: by one regular expression where that can do, else most specific first.

    Values that are too long for the expression go to the search, in a branch of their own.
    """
    out = [F.get("__p", F.lit(k)).alias(n) for k, n in enumerate(names)]
    rest = [F.col(quoted(c)) for c in df.columns if c != column]

    def made(rows: DataFrame, parts: Column, state: Column) -> DataFrame:
        return rows.select(*rest, parts.alias("__p"), state.alias("__s")).select(*rest, *out, *([F.col("__s").alias(keep_status)] if keep_status else []))

    def searched(rows: DataFrame) -> DataFrame:
        found = split_searched(F.col(quoted(column)), spec)
        return rows.select(*rest, found.alias("__x")).select(*rest, F.col("__x.pieces").alias("__p"), F.col("__x.status").alias("__s")).select(*rest, *out, *([F.col("__s").alias(keep_status)] if keep_status else []))

    if not spec.is_native:
        return searched(df)
    if spec.max_value is None:
        return made(df, *split_native(F.col(quoted(column)), spec))
    is_long = F.coalesce(F.length(quoted(column)) > spec.max_value, F.lit(False))
    return made(df.where(~is_long), *split_native(F.col(quoted(column)), spec)).unionByName(searched(df.where(is_long)))


@dataclass(frozen=True)
class SplitByExample(Step):
    """A column becomes the pieces that examples showed, at the end; spec is a SplitSpec as JSON. status names a column for how each value was split."""

    column: str
    names: tuple[str, ...]
    spec: str
    status: str | None = None

    @staticmethod
    def taught(column: str, names: Sequence[str], examples: Sequence[Sequence[str]], library: DomainLibrary, status: str | None = None) -> "SplitByExample":
        return SplitByExample(column, tuple(names), infer_split(examples, library).to_json(), status)

    @property
    def reads(self):
        return frozenset({self.column})

    @property
    def makes(self):
        return frozenset(self.names) | ({self.status} - {None})

    def columns(self, before):
        return [c for c in before if c != self.column] + [*self.names, *([self.status] if self.status else [])]

    def apply(self, df):
        self._known(df)
        return split_by_example(df, self.column, SplitSpec.from_json(self.spec), self.names, self.status)

    def sql(self, view, before):
        spec = SplitSpec.from_json(self.spec)
        if not spec.is_native or spec.max_value is not None:
            return None
        value, n, mark = f"CAST({quoted(self.column)} AS STRING)", len(spec.pieces), "\x01"
        lazy, greedy = literal(spec.pattern()), literal(spec.pattern(lazy=False))
        cut = lambda pattern: f"regexp_replace({value}, {pattern}, '{mark.join(f'${k}' for k in range(1, n + 1))}')"
        pieces = f"if({value} rlike {lazy}, split({cut(lazy)}, '{mark}'), NULL)"
        state = f"CASE WHEN {value} IS NULL THEN 'missing' WHEN NOT {value} rlike {lazy} THEN 'none' WHEN {cut(lazy)} = {cut(greedy)} THEN 'unique' ELSE 'ambiguous' END"
        made = [f"get({pieces}, {k}) AS {quoted(x)}" for k, x in enumerate(self.names)] + ([f"{state} AS {quoted(self.status)}"] if self.status else [])
        return f"SELECT {', '.join([*(quoted(c) for c in before if c != self.column), *made])} FROM {view}"


STEPS["SplitByExample"] = SplitByExample


def suggest_delimiters(df: DataFrame, column: str) -> DataFrame:
    """Punctuation characters that occur equally often in every line: (delimiter, per_line, n_lines)."""
    marks = F.explode(F.array_distinct(F.expr(rf"regexp_extract_all(`{column}`, '[^A-Za-z0-9]', 0)")))
    total = df.select(F.count(column).alias("total"))
    each = df.select(F.col(column).alias("__v"), marks.alias("delimiter")).withColumn("per_line", F.length("__v") - F.length(F.replace(F.col("__v"), F.col("delimiter"), F.lit(""))))
    counts = each.groupBy("delimiter").agg(F.min("per_line").alias("per_line"), F.max("per_line").alias("most"), F.count("*").alias("n_lines"))
    return counts.crossJoin(F.broadcast(total)).where("per_line = most and n_lines = total").select("delimiter", F.col("per_line").cast("long"), "n_lines")
