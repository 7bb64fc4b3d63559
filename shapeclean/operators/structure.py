"""Structures of string columns: enumeration, description length, choice, parameters, and lowering to Columns."""

from __future__ import annotations

import math
import re
import statistics
from collections.abc import Callable, Iterable, Sequence
from dataclasses import dataclass, field, replace
from functools import cached_property, lru_cache

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.domains import ALPHABET, ANY, Domain, DomainLibrary, compiled_form
from ..functions.text import to_text

SAMPLE, MAX_STRUCTURES, MAX_SLOTS, MAX_LENGTH = 100, 10_000, 6, 400


@dataclass(frozen=True)
class Slot:
    """A domain and what its pieces have in common: a constant value, a constant length, or the mean and deviation of numbers."""

    domain: Domain
    const: str | None = None
    length: int | None = None
    mean: float | None = field(default=None, compare=False)
    stddev: float | None = field(default=None, compare=False)

    def match(self, piece: str) -> bool:
        if self.const is not None:
            return piece == self.const
        return (self.length is None or len(piece) == self.length) and self.domain.match(piece)

    def bits(self, length: int) -> float:
        return 0.0 if self.const is not None else self.domain.log2_count(length)

    def regex(self, lazy: bool = False) -> str:
        return re.escape(self.const) if self.const is not None else self.domain.regex(lazy, self.length)

    @property
    def is_native(self) -> bool:
        """Whether the regular expression alone tells members."""
        if self.const is not None:
            return True
        fixed = self.length is None or self.domain.members is not None or self.domain.regex(False, self.length) != self.domain.regex()
        return self.domain.is_native and (self.domain.pattern is not None or self.domain.members is not None) and fixed

    def __str__(self) -> str:
        more = f"'{self.const}'" if self.const is not None else f"len {self.length}" if self.length is not None else ""
        return f"{self.domain.name}({more})" if more else self.domain.name


@dataclass(frozen=True)
class Structure:
    slots: tuple[Slot, ...]

    @staticmethod
    def of(*domains: Domain) -> "Structure":
        return Structure(tuple(Slot(d) for d in domains))

    @property
    def names(self) -> tuple[str, ...]:
        return tuple(s.domain.name for s in self.slots)

    @property
    def rank(self) -> tuple:
        return tuple(s.domain.rank for s in self.slots)

    @property
    def is_native(self) -> bool:
        return all(s.is_native for s in self.slots)

    def __str__(self) -> str:
        return " ".join(map(str, self.slots))

    @cached_property
    def const(self) -> str | None:
        """The only value, if all slots are constant."""
        return "".join(s.const for s in self.slots) if all(s.const is not None for s in self.slots) else None

    @cached_property
    def length(self) -> int | None:
        """Of all values, if every slot's is known."""
        known = [len(s.const) if s.const is not None else s.length for s in self.slots]
        return None if None in known else sum(known)

    @cached_property
    def accepts(self) -> Callable[[str], object]:
        """A test of whole values, true or not: one compiled expression where that can tell, else a parse."""
        if self.is_native:
            return re.compile(compiled_form("".join(s.regex() for s in self.slots))).fullmatch
        return lambda value: bool(self.parses(value, 1))

    def parses(self, value: str, limit: int = 2) -> list[list[str]]:
        """Up to `limit` ways to cut the value into the slots, the shortest first pieces first."""
        found: list[list[str]] = []
        dead: set[tuple[int, int]] = set()

        def walk(k: int, at: int, done: list[str]) -> bool:
            if k == len(self.slots):
                if at == len(value):
                    found.append(list(done))
                return at == len(value)
            if (k, at) in dead:
                return False
            slot, any_ = self.slots[k], False
            ends = [at + len(slot.const)] if slot.const is not None else [at + slot.length] if slot.length is not None else range(at + 1, len(value) + 1)
            if k == len(self.slots) - 1:
                ends = [len(value)]
            for end in ends:
                if at < end <= len(value) and slot.match(value[at:end]):
                    done.append(value[at:end])
                    any_ = walk(k + 1, end, done) or any_
                    done.pop()
                    if len(found) >= limit:
                        return True
            if not any_:
                dead.add((k, at))
            return any_

        walk(0, 0, [])
        return found

    def cheapest(self, value: str) -> tuple[float, list[str]] | None:
        """Bits and pieces of the parse with the fewest bits."""
        n = len(value)

        @lru_cache(maxsize=None)
        def best(k: int, at: int) -> tuple[float, tuple[str, ...]] | None:
            if k == len(self.slots):
                return (0.0, ()) if at == n else None
            slot, out = self.slots[k], None
            ends = [n] if k == len(self.slots) - 1 else [at + len(slot.const)] if slot.const is not None else range(at + 1, n + 1)
            for end in ends:
                if at < end <= n and slot.match(value[at:end]) and (rest := best(k + 1, end)) is not None:
                    cost = slot.bits(end - at) + rest[0]
                    if out is None or cost < out[0] - 1e-12:
                        out = (cost, (value[at:end], *rest[1]))
            return out

        found = best(0, 0)
        return None if found is None else (found[0], list(found[1]))


# --- enumeration ----------------------------------------------------------------------------------------------------------


class TooManyStructures(ValueError):
    pass


def enumerate_structures(value: str, library: DomainLibrary, prune: bool = True, free_text: str = "alone", max_slots: int | None = None, max_structures: int = MAX_STRUCTURES) -> set[tuple[str, ...]]:
    """Names of the domains of every structure that matches the value, less redundant neighbours.

    Free text stands for a whole value ('alone'), or for at most one slot of a structure of at most `max_slots` ('one'). The suffixes'
    structures are kept by start and domain before it, so equal suffixes are enumerated once. A value of over MAX_LENGTH characters
    gives free text alone: its structures are those that shorter values of the sample give.
    """
    n = len(value)
    if not n:
        return set()
    if max_slots is None:
        max_slots = MAX_SLOTS if free_text == "one" else n
    others = [d for d in library.domains if d.kind != "free"]
    free = [d for d in library.domains if d.kind == "free"]
    if n > MAX_LENGTH:
        return {(d.name,) for d in free}
    ends = [[[j for j in range(i + 1, n + 1) if d.match(value[i:j])] for i in range(n)] for d in others]

    @lru_cache(maxsize=None)
    def suffixes(at: int, before: int, slots: int, free_left: bool) -> frozenset[tuple[str, ...]]:
        if at == n:
            return frozenset({()})
        if not slots:
            return frozenset()
        out: set[tuple[str, ...]] = set()
        for k, d in enumerate(others):
            if prune and before >= 0 and d.redundant_after(others[before]):
                continue
            for j in ends[k][at]:
                out.update((d.name, *rest) for rest in suffixes(j, k, slots - 1, free_left))
            if len(out) > max_structures:
                raise TooManyStructures(f"over {max_structures} structures for a value of {n} characters")
        if free_left:
            for d in free:
                for j in range(at + 1, n + 1):
                    out.update((d.name, *rest) for rest in suffixes(j, -1, slots - 1, False))
        return frozenset(out)

    found = set(suffixes(0, -1, max_slots, free_text == "one"))
    if free_text == "alone":
        found |= {(d.name,) for d in free}
    return found


def candidate_structures(values: Iterable[str], library: DomainLibrary, **options) -> list[tuple[str, ...]]:
    """The union over the values, in order."""
    return sorted({s for v in set(values) if v for s in enumerate_structures(v, library, **options)})


# --- description length ---------------------------------------------------------------------------------------------------


@dataclass(frozen=True)
class DescriptionLength:
    """Bits per value, and their parts: theory (conciseness), recall (unmatched values), lengths and precision (matched values)."""

    total: float
    theory: float
    recall_bits: float
    length_bits: float
    precision_bits: float
    recall: float
    n: int


def description_length(structure: Structure, values: Sequence[str], library_size: int, form: str = "direct", length_code: str = "column", unmatched: str = "mean", theory_const: str = "none", counts: Sequence[int] | None = None) -> DescriptionLength:
    """Of the structure over the column's values (with multiplicities).

    form: 'direct', or 'ratio', which charges every value as free text less what the slots' fractions save; both agree when
    all values match. length_code: a slot's length is coded against the column's longest value, or the slot's longest piece.
    unmatched: as free text of the mean length, or each of its own. theory_const: constants cost nothing ('none'), their text
    ('full'), or their text shared by all values ('amortized'). Of several parses the cheapest counts.
    """
    counts = counts or [1] * len(values)
    n, a = sum(counts), math.log2(ALPHABET)
    if not n:
        return DescriptionLength(0.0, 0.0, 0.0, 0.0, 0.0, 0.0, 0)
    parsed = [structure.cheapest(v) for v in values]
    matched = [(p, c) for p, c in zip(parsed, counts) if p is not None]
    m = sum(c for _, c in matched)
    recall, mean = m / n, sum(len(v) * c for v, c in zip(values, counts)) / n
    theory = len(structure.slots) * math.log2(library_size)
    consts = sum(len(s.const) * a for s in structure.slots if s.const is not None)
    theory += {"none": 0.0, "full": consts, "amortized": consts / n}[theory_const]
    longest = max(map(len, values), default=1) or 1
    open_slots = [k for k, s in enumerate(structure.slots) if s.const is None and s.length is None]
    if length_code == "column":
        lengths = recall * len(open_slots) * math.log2(longest)
    else:
        lengths = recall * sum(math.log2(max((len(p[1][k]) for p, _ in matched), default=1)) for k in open_slots)
    bits = sum(p[0] * c for p, c in matched) / n
    miss = (1 - recall) * mean * a if unmatched == "mean" else sum(len(v) * a * c for v, p, c in zip(values, parsed, counts) if p is None) / n
    if form == "ratio":
        saved = sum((p[0] - sum(map(len, p[1])) * a) * c for p, c in matched) / n
        return DescriptionLength(theory + mean * a + lengths + saved, theory, miss, lengths, mean * a + saved - miss, recall, n)
    return DescriptionLength(theory + miss + lengths + bits, theory, miss, lengths, bits, recall, n)


def value_description_length(value: str, structure: Structure, library_size: int, recall: float) -> float:
    """Of one value, given the probability that a value matches."""
    a, best = math.log2(ALPHABET), structure.cheapest(value)
    fits = best[0] + len(structure.slots) * math.log2(max(len(value), 1)) if best is not None else 0.0
    return len(structure.slots) * math.log2(library_size) + (1 - recall) * len(value) * a + recall * fits


def worked_example(library_size: int) -> float:
    """Three slots for a value of three letters, two and four digits, each length coded against the longest slot."""
    pieces = ((3, 52), (2, 10), (4, 10))
    return 3 * math.log2(library_size) + 3 * math.log2(4) + sum(n * math.log2(size) for n, size in pieces)


def worked_bits(library_size: int, pieces: Sequence[Column], sizes: Sequence[int]) -> Column:
    """The worked example's sum for the texts of the columns, each of an alphabet of that size."""
    lengths = [F.length(p) for p in pieces]
    theory = F.lit(len(pieces) * math.log2(library_size))
    return sum((n * math.log2(size) for n, size in zip(lengths, sizes)), theory + len(pieces) * F.log2(F.greatest(*lengths)))


# --- choice ---------------------------------------------------------------------------------------------------------------


@dataclass(frozen=True)
class Inferred:
    structure: Structure
    score: DescriptionLength
    n_enumerated: int
    ranking: tuple[tuple[Structure, DescriptionLength], ...] = ()


def infer_from_values(values: Sequence[str], library: DomainLibrary, min_recall: float = 0.0, rank: str = "base", free_text: str = "alone", theory_const: str = "none", counts: Sequence[int] | None = None, keep: int = 3, **options) -> Inferred:
    """The structure with the smallest description length, then parameterised; free text is always a candidate.

    rank: 'base' scores the bare structures, 'parameterized' scores them with their constants and lengths. Ties go to narrower domains.
    """
    pairs = [(v, c) for v, c in zip(values, counts or [1] * len(values)) if v]
    values, counts = [v for v, _ in pairs], [c for _, c in pairs]
    free = next((d for d in library.domains if d.kind == "free"), ANY)
    names = candidate_structures(values, library, free_text=free_text, **options)
    scored = []
    for found in {*names, (free.name,)}:
        structure = Structure.of(*(library[x] if x != free.name else free for x in found))
        ranked = parameterize(structure, values) if rank == "parameterized" else structure
        scored.append((description_length(ranked, values, len(library), theory_const=theory_const, counts=counts), structure))
    scored = [x for x in scored if x[0].recall >= min_recall - 1e-12] or [x for x in scored if x[1].names == (free.name,)]
    scored.sort(key=lambda x: (round(x[0].total, 9), x[1].rank, x[1].names))
    score, best = scored[0]
    return Inferred(parameterize(best, values), score, len(names), tuple((s, d) for d, s in scored[:keep]))


def parameterize(structure: Structure, values: Sequence[str]) -> Structure:
    """With constant values, constant lengths and numbers' statistics of the matched values' pieces; a domain's own fit comes first."""
    parsed = [p[1] for v in values if (p := structure.cheapest(v)) is not None]
    if not parsed:
        return structure
    slots = []
    for slot, pieces in zip(structure.slots, zip(*parsed)):
        kinds, lengths = set(pieces), {len(p) for p in pieces}
        domain = slot.domain.fit(list(pieces)) if slot.domain.fit else slot.domain
        numbers = [float(p) for p in pieces] if domain.numeric else []
        slots.append(Slot(
            domain, const=pieces[0] if len(kinds) == 1 and (domain.kind != "free" or len(pieces) > 1) else None, length=len(pieces[0]) if len(lengths) == 1 and len(kinds) > 1 and domain.kind != "free" else None,
            mean=statistics.fmean(numbers) if numbers else None, stddev=statistics.stdev(numbers) if len(numbers) > 1 else None,
        ))
    return Structure(tuple(slots))


def sample_values(df: DataFrame, column: str, key: str, k: int = SAMPLE) -> list[str]:
    """The k values whose keys have the smallest md5: the same rows however the table is partitioned; a top-k, not a sort."""
    return [r[0] for r in sample_rows(df, [column], key, k).select(column).collect()]


def sample_rows(df: DataFrame, columns: Sequence[str], key: str, k: int = SAMPLE) -> DataFrame:
    """k rows for all columns at once."""
    chosen = df.select(F.col(key).cast("string").alias("__key"), *(to_text(df, c).alias(c) for c in columns))
    return chosen.orderBy(F.md5("__key"), "__key").limit(k).drop("__key")


def infer_structure(df: DataFrame, column: str, library: DomainLibrary, key: str, sample: int = SAMPLE, **options) -> Inferred:
    return infer_from_values([v for v in sample_values(df, column, key, sample) if v is not None], library, **options)


def infer_all(df: DataFrame, columns: Sequence[str], library: DomainLibrary, key: str, sample: int = SAMPLE, **options) -> dict[str, Inferred]:
    """For all columns from one sample job."""
    rows = sample_rows(df, columns, key, sample).collect()
    return {c: infer_from_values([r[c] for r in rows if r[c] is not None], library, **options) for c in columns}


def infer_from_shapes(df: DataFrame, column: str, library: DomainLibrary, max_shapes: int = 1000, **options) -> Inferred:
    """From an example of each shape, weighted by how many rows have it; see infer_from_profile."""
    from ..functions.text import shape_profile

    return infer_from_profile(shape_profile(df, column), library, max_shapes, **options)


def infer_from_profile(profile: DataFrame, library: DomainLibrary, max_shapes: int = 1000, keep: int = 3, **options) -> Inferred:
    """From (shape, n, example). Candidates come from the most frequent max_shapes shapes, and are weighed on these.

    Where there are more shapes, recall, total bits and n of the choice and the runners-up are then told by all of them, each by its
    example, in one pass, and the best of these is taken: rows of rare shapes count as much as others.
    """
    rows = profile.orderBy(F.desc("n"), "shape").limit(max_shapes + 1).collect()
    first = infer_from_values([r["example"] for r in rows[:max_shapes]], library, counts=[r["n"] for r in rows[:max_shapes]], keep=max(keep, 10), **options)
    if len(rows) <= max_shapes:
        return replace(first, ranking=first.ranking[:keep])
    ranked = [(s, weighed(s, profile, len(library))) for s, _ in first.ranking]
    ranked.sort(key=lambda x: (round(x[1].total, 9), x[0].rank, x[0].names))
    least = options.get("min_recall", 0.0)
    ranked = [x for x in ranked if x[1].recall >= least - 1e-12] or ranked[:1]
    best, score = ranked[0]
    return Inferred(parameterize(best, [r["example"] for r in rows[:max_shapes]]), score, first.n_enumerated, tuple(ranked[:keep]))


def weighed(structure: Structure, profile: DataFrame, library_size: int) -> DescriptionLength:
    """The direct form over all shapes of a profile, in Arrow batches and one aggregate."""
    def run(values):
        return values.map(lambda v: None if (p := structure.cheapest(v)) is None else p[0])

    bits = F.pandas_udf(run, "double")("example")
    rows = profile.where("example <> ''").select("n", F.length("example").alias("len"), bits.alias("bits"))
    r = rows.agg(F.sum("n").alias("n"), F.sum(F.expr("n * len")).alias("chars"), F.max("len").alias("longest"), F.sum(F.expr("if(bits is null, 0, n)")).alias("hits"), F.sum(F.expr("n * coalesce(bits, 0)")).alias("bits")).first()
    n, a = r["n"] or 0, math.log2(ALPHABET)
    if not n:
        return DescriptionLength(0.0, 0.0, 0.0, 0.0, 0.0, 0.0, 0)
    recall, open_slots = r["hits"] / n, sum(s.const is None and s.length is None for s in structure.slots)
    theory, miss = len(structure.slots) * math.log2(library_size), (1 - r["hits"] / n) * r["chars"] / n * a
    lengths, precision = recall * open_slots * math.log2(r["longest"]), r["bits"] / n
    return DescriptionLength(theory + miss + lengths + precision, theory, miss, lengths, precision, recall, n)


# --- lowering -------------------------------------------------------------------------------------------------------------


def anchored(structure: Structure, lazy: bool = True) -> str:
    """One capturing group a slot."""
    return "^" + "".join(f"({s.regex(lazy)})" for s in structure.slots) + "$"


def matches(value: Column, structure: Structure) -> Column:
    """Whether the value has a parse; null stays null."""
    if structure.is_native:
        return value.rlike(anchored(structure))
    accepts = F.pandas_udf(_matcher(structure), "boolean")
    return accepts(value)


def pieces(value: Column, structure: Structure) -> Column:
    """The parse with the shortest early pieces, as an array; null if there is none."""
    if structure.is_native:
        pattern = anchored(structure)
        groups = [F.regexp_extract(value, pattern, k) for k in range(1, len(structure.slots) + 1)]
        return F.when(value.rlike(pattern), F.array(*groups))
    return F.pandas_udf(_parser(structure), "array<string>")(value)


def status(value: Column, structure: Structure) -> Column:
    """'unique', 'ambiguous', 'none', or 'missing' for null. Natively a parse is unique if the lazy and the greedy one agree."""
    if structure.is_native:
        lazy, greedy, n = anchored(structure), anchored(structure, lazy=False), len(structure.slots)
        same = F.lit(True)
        for k in range(1, n):
            same = same & (F.regexp_extract(value, lazy, k) == F.regexp_extract(value, greedy, k))
        found = F.when(same, "unique").otherwise("ambiguous")
        return F.when(value.isNull(), "missing").when(~value.rlike(lazy), "none").otherwise(found)
    count = F.pandas_udf(_counter(structure), "int")(value)
    return F.when(value.isNull(), "missing").when(count == 0, "none").when(count == 1, "unique").otherwise("ambiguous")


def parse_column(df: DataFrame, column: str, structure: Structure) -> DataFrame:
    """df with parts (array) and status."""
    value = to_text(df, column)
    return df.withColumn("parts", pieces(value, structure)).withColumn("status", status(value, structure))


def _matcher(structure: Structure):
    def run(values):
        return values.map(lambda v: None if v is None else bool(structure.parses(v, 1)))

    return run


def _parser(structure: Structure):
    def run(values):
        return values.map(lambda v: None if v is None else next(iter(structure.parses(v, 1)), None))

    return run


def _counter(structure: Structure):
    def run(values):
        return values.map(lambda v: 0 if v is None else len(structure.parses(v, 2))).astype("int32")

    return run
