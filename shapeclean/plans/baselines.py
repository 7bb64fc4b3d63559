"""What the methods are compared with, and the measures over them."""

from __future__ import annotations

import itertools
import time
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.domains import ANY, Domain, DomainLibrary, regex
from ..operators.split import ORDERS, Counter, OutOfBudget, SplitSpec, split_native
from ..operators.structure import Structure, description_length, infer_from_values, matches
from .pipeline import Pipeline, SnapshotHistory


def character_class_library() -> DomainLibrary:
    """Abstract character classes only: sees the basic pattern, no codes or dates."""
    return DomainLibrary((ANY, regex("Letters", "[A-Za-z]+{q}", "word", 20, lambda n: 52.0**n), regex("Digits", "[0-9]+{q}", "number", 10, lambda n: 10.0**n), regex("Other", "[^A-Za-z0-9]+{q}", "punctuation", 40, lambda n: 66.0**n)))


def literal_versus_domains(values: Sequence[str]) -> dict[str, float]:
    """Bits of a literal string as the structure where words and integers aren't domains, against free text."""
    literal = Structure.of(*(Domain(c, members=frozenset({c}), rank=1) for c in values[0]))
    return {"literal": description_length(literal, values, 128).total, "free": description_length(Structure.of(ANY), values, 128).total}


def ranked(values: Sequence[str], library: DomainLibrary, **options) -> list[tuple[str, float, float]]:
    """(structure, bits, recall) of the best candidates."""
    return [(str(s), d.total, d.recall) for s, d in infer_from_values(values, library, keep=10, **options).ranking]


def brute_force_splits(text: str, pieces: Sequence[Structure]) -> list[list[str]]:
    """All splits, by trying all positions; for short texts."""
    out = []
    for cuts in itertools.combinations(range(1, len(text)), len(pieces) - 1):
        at = (0, *cuts, len(text))
        parts = [text[a:b] for a, b in zip(at, at[1:])]
        if all(p.parses(x, 1) for p, x in zip(pieces, parts)):
            out.append(parts)
    return out


def search_costs(values: Sequence[str], spec: SplitSpec, limit: int = 2, naive: bool = False, budget: int = 200_000) -> dict[str, dict[str, float]]:
    """Per order: microseconds, text searches, tests and nodes a value, and the values that ran out of budget; after one value that isn't timed."""
    out = {}
    for name, run in ORDERS.items():
        for v in values[:1]:
            try:
                run(v, spec, Counter(budget=budget), limit=limit, naive=naive)
            except OutOfBudget:
                pass
        counts, began, stopped = [], time.perf_counter(), 0
        for v in values:
            counter = Counter(budget=budget)
            try:
                run(v, spec, counter, limit=limit, naive=naive)
            except OutOfBudget:
                stopped += 1
            counts.append(counter)
        us, n = (time.perf_counter() - began) * 1e6, max(len(values), 1)
        out[name] = {"us": us / n, "finds": sum(c.finds for c in counts) / n, "tests": sum(c.tests for c in counts) / n, "nodes": sum(c.nodes for c in counts) / n, "stopped": stopped}
    return out


def native_seconds(df: DataFrame, column: str, spec: SplitSpec) -> float:
    """Wall time of the regular expression split over all rows, without keeping the result."""
    parts, state = split_native(F.col(column), spec)
    began = time.perf_counter()
    df.select(parts.alias("p"), state.alias("s")).write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began


def eager_seconds(df: DataFrame, pipeline: Pipeline, folder: str) -> float:
    """Wall time with each step's result written before the next."""
    began, history = time.perf_counter(), SnapshotHistory(df, folder)
    for step in pipeline.steps:
        history.then(step)
    return time.perf_counter() - began


def compiled_seconds(df: DataFrame, pipeline: Pipeline, folder: str) -> float:
    began = time.perf_counter()
    pipeline.apply(df).write.mode("overwrite").parquet(f"{folder}/compiled")
    return time.perf_counter() - began


def undo_bytes(pipeline: Pipeline, sizes: Sequence[int]) -> tuple[int, int]:
    """(logical, physical): the macro's bytes, and those of all versions."""
    return len(pipeline.to_macro().encode()), sum(sizes)


def cross_column_precision(df: DataFrame, columns: Sequence[str], structures: dict[str, Structure]) -> DataFrame:
    """(structure, column, n, matched): how often a column's structure matches the values of the others. One scan."""
    pairs = [(s, c) for s in structures for c in columns]
    counted = df.agg(*(F.count(F.col(c)).alias(f"n{k}") for k, (_, c) in enumerate(pairs)), *(F.sum(F.coalesce(matches(F.col(c), structures[s]), F.lit(False)).cast("long")).alias(f"m{k}") for k, (s, c) in enumerate(pairs)))
    rows = F.array(*(F.struct(F.lit(s).alias("structure"), F.lit(c).alias("column"), F.col(f"n{k}").alias("n"), F.col(f"m{k}").alias("matched")) for k, (s, c) in enumerate(pairs)))
    return counted.select(F.explode(rows).alias("x")).select("x.*")


def sample_sweep(values: Sequence[str], library: DomainLibrary, sizes: Sequence[int] = (10, 30, 100, 300, 1000)) -> list[tuple[int, str]]:
    """The structure chosen from the first s values of a sample, for each s."""
    return [(s, str(Structure.of(*(x.domain for x in infer_from_values(values[:s], library).structure.slots)))) for s in sizes]


def timed(run: Callable[[], object]) -> float:
    began = time.perf_counter()
    run()
    return time.perf_counter() - began
