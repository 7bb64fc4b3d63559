"""Value domains: membership, cardinality by length, statistics, redundancy, and the libraries that hold them.

A domain is told by a regular expression, a set of members, or any Python function. The first two also give a Column, so that
plans that use them stay in the JVM; a function is applied in Arrow batches.
"""

from __future__ import annotations

import math
import random
import re
import string
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field, replace
from functools import lru_cache

ALPHABET = 128
_TRIALS, _SEED, _PROBES = 2000, 42, (1, 2, 3, 4)


@dataclass(frozen=True)
class Domain:
    """name; the pattern with {q} behind each quantifier ('' for greedy, '?' for lazy), or members, or a function; a check after the pattern.

    count: members of a given length, where known. kind: 'word', 'number', 'punctuation', 'free' or 'other', for redundancy. rank: ties
    between structures go to the lower one.
    """

    name: str
    pattern: str | None = None
    members: frozenset[str] | None = None
    function: Callable[[str], bool] | None = field(default=None, compare=False)
    check: Callable[[str], bool] | None = field(default=None, compare=False)
    count: Callable[[int], float] | None = field(default=None, compare=False)
    kind: str = "other"
    rank: int = 50
    ignore_case: bool = False
    numeric: bool = False
    redundant: Callable[["Domain"], bool] | None = field(default=None, compare=False)
    fit: Callable[[list[str]], "Domain"] | None = field(default=None, compare=False)
    max_length: int | None = None

    @property
    def is_native(self) -> bool:
        return self.function is None and self.check is None and self.max_length is None

    def match(self, value: str) -> bool:
        if not value or self.max_length is not None and len(value) > self.max_length:
            return False
        if self.members is not None:
            return (value.lower() if self.ignore_case else value) in self.members
        if self.pattern is not None and not _compiled(self.regex()).fullmatch(value):
            return False
        if self.function is not None and not self.function(value):
            return False
        return self.check is None or self.check(value)

    def regex(self, lazy: bool = False, length: int | None = None) -> str:
        """Without anchors or capturing groups; of one length where the pattern's form allows it."""
        if self.members is not None:
            words = sorted((m for m in self.members if length is None or len(m) == length), key=lambda m: (-len(m), m))
            body = "|".join(map(re.escape, words)) or "[^\\x00-\\x{10FFFF}]"
            return f"(?i:{body})" if self.ignore_case else f"(?:{body})"
        if self.pattern is None:
            return "(?s:.+?)" if lazy else "(?s:.+)"
        if length is not None and (single := re.fullmatch(r"(\[[^\]]+\])\+\{q\}", self.pattern)):
            return f"{single[1]}{{{length}}}"
        if length is not None and self.pattern == "-?[0-9]+{q}":
            return f"(?:[0-9]{{{length}}}|-[0-9]{{{length - 1}}})" if length > 1 else "[0-9]"
        if length is not None and (pair := re.fullmatch(r"(\[[^\]]+\])(\[[^\]]+\])\*\{q\}", self.pattern)):
            return f"{pair[1]}{pair[2]}{{{length - 1}}}"
        return "(?:" + self.pattern.replace("{q}", "?" if lazy else "") + ")"

    def log2_count(self, length: int) -> float:
        """Bits that tell one member of this length; 0 for one member or fewer."""
        if self.members is not None:
            n = sum(len(m) == length for m in self.members)
        elif self.count is not None:
            try:
                n = self.count(length)
            except OverflowError:
                n = math.inf
            if n == math.inf:
                return length * math.log2(ALPHABET)
        else:
            return max(0.0, length * math.log2(ALPHABET) + math.log2(estimated_fraction(self, length)))
        return math.log2(n) if n > 1 else 0.0

    def redundant_after(self, before: "Domain") -> bool:
        """Whether it adds nothing right after the other one."""
        if self.redundant is not None:
            return self.redundant(before)
        kinds = {self.kind, before.kind}
        names = {self.name, before.name}
        return self.name == before.name or kinds == {"word"} or kinds == {"number"} or kinds == {"word", "number"} and "Identifier" in names

    def update(self, state: "Statistics | None", piece: str) -> "Statistics":
        """The state with one more accepted piece."""
        return (state or Statistics()).plus(piece, float(piece) if self.numeric else None)

    def confidence(self, value: float, mean: float, stddev: float, data_size: int | None = None) -> float:
        """How sure it is that a value so far from the mean is an anomaly; 0 within one deviation.

        Chebyshev's bound 1 - 1/z squared for one value. Of data_size values some lie as far by chance: all of them stay nearer with at
        least the bound's chance to their number's power.
        """
        if not stddev:
            return 0.0 if value == mean else 1.0
        single = max(0.0, 1 - (stddev / (value - mean)) ** 2) if value != mean else 0.0
        return single if data_size is None else single**data_size


def compiled_form(pattern: str) -> str:
    """As Python's expressions write it."""
    return pattern.replace("\\x{10FFFF}", "\U0010ffff")


@lru_cache(maxsize=4096)
def _compiled(pattern: str) -> re.Pattern:
    return re.compile(compiled_form(pattern))


# --- cardinality by trials ------------------------------------------------------------------------------------------------


@lru_cache(maxsize=4096)
def sampled_fraction(domain: Domain, length: int, trials: int = _TRIALS, seed: int = _SEED) -> float:
    """Share of random ASCII strings of this length in the domain; no hit counts as one in trials + 1."""
    rng = random.Random(f"{seed} {length}")
    hits = sum(domain.match("".join(chr(rng.randrange(ALPHABET)) for _ in range(length))) for _ in range(trials))
    return hits / trials if hits else 1 / (trials + 1)


@lru_cache(maxsize=4096)
def extrapolated_line(domain: Domain, probes: tuple[int, ...] = _PROBES) -> tuple[float, float]:
    """Least squares of the binary logarithm of the count on the length, over short lengths: (at 0, per character)."""
    ys = [n * math.log2(ALPHABET) + math.log2(sampled_fraction(domain, n)) for n in probes]
    mx, my = sum(probes) / len(probes), sum(ys) / len(ys)
    slope = sum((x - mx) * (y - my) for x, y in zip(probes, ys)) / sum((x - mx) ** 2 for x in probes)
    return my - slope * mx, slope


def extrapolated_fraction(domain: Domain, length: int, probes: tuple[int, ...] = _PROBES) -> float:
    """Taking the count of members to be exponential in the length."""
    at0, slope = extrapolated_line(domain, probes)
    return min(1.0, 2.0 ** (at0 + slope * length - length * math.log2(ALPHABET)))


def estimated_fraction(domain: Domain, length: int) -> float:
    return sampled_fraction(domain, length) if length <= max(_PROBES) else max(extrapolated_fraction(domain, length), 2.0 ** (-length * math.log2(ALPHABET)))


# --- domains --------------------------------------------------------------------------------------------------------------

ANY = Domain("Any", "(?s:.+{q})", count=lambda n: float(ALPHABET) ** n, kind="free", rank=99)
WORD = Domain("Word", "[A-Za-z]+{q}", count=lambda n: 52.0**n, kind="word", rank=22)
ALL_CAPS = Domain("AllCapsWord", "[A-Z]+{q}", count=lambda n: 26.0**n, kind="word", rank=20)
CAP_WORD = Domain("CapWord", "[A-Z][a-z]*{q}", count=lambda n: 26.0**n, kind="word", rank=21)
INTEGER = Domain("Integer", "-?[0-9]+{q}", count=lambda n: 10.0**n + (10.0 ** (n - 1) if n > 1 else 0), kind="number", rank=10, numeric=True)
DOUBLE = Domain(
    "Double", "-?[0-9]+{q}(?:[.][0-9]+{q})?{q}", kind="number", rank=30, numeric=True,
    count=lambda n: 10.0**n + (10.0 ** (n - 1) if n > 1 else 0) + max(n - 2, 0) * 10.0 ** (n - 1) + max(n - 3, 0) * 10.0 ** (n - 2),
)
PUNCTUATION = Domain("Punctuation", "[^A-Za-z0-9]+{q}", count=lambda n: float(ALPHABET - 62) ** n, kind="punctuation", rank=40)
IDENTIFIER = Domain("Identifier", "[A-Za-z_][A-Za-z0-9_]*{q}", count=lambda n: 53.0 * 63.0 ** (n - 1), kind="word", rank=60)
MONEY = Domain("Money", "[$][0-9][0-9,]*{q}(?:[.][0-9][0-9])?{q}", kind="number", rank=31, count=lambda n: (10 * 11.0 ** (n - 2) if n > 1 else 0) + (1000 * 11.0 ** (n - 5) if n > 4 else 0))
SHORT_INT = Domain("ShortInt", "(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])", kind="number", rank=5, numeric=True, count=lambda n: {1: 10, 2: 90, 3: 156}.get(n, 0))
TIME = Domain("Time", "(?:[01]?[0-9]|2[0-3]):[0-5][0-9]", rank=6, count=lambda n: {4: 600, 5: 1440}.get(n, 0))
EMAIL = Domain("Email", "[A-Za-z0-9._%+-]+{q}@[A-Za-z0-9.-]+{q}[.][A-Za-z]+{q}", rank=7)
PHONE = Domain("Phone", "[+]?[0-9][0-9() .-]{6,}{q}[0-9]", rank=8)
HEX_TOKEN = Domain("HexToken", "[0-9a-f]{32,}{q}", rank=9, count=lambda n: 16.0**n if n >= 32 else 0)
URL = Domain("Url", "https?://[^ \\t\\n]+{q}", rank=9)
LICENSE = Domain("LicenseLine", "(?i:[^\\n]*{q}(?:licen[sc]e|copyright|all rights reserved)[^\\n]*{q})", rank=9)


def _luhn(value: str) -> bool:
    digits = [int(c) for c in reversed(value) if c.isdigit()]
    return sum(d if k % 2 == 0 else (2 * d - 9 if d > 4 else 2 * d) for k, d in enumerate(digits)) % 10 == 0


CARD = Domain("CardNumber", "[0-9]{4}[ -]?[0-9]{4}[ -]?[0-9]{4}[ -]?[0-9]{4}", check=_luhn, kind="number", rank=4, count=lambda n: {16: 1e15, 19: 2e15}.get(n, 0))


def _real_date(value: str) -> bool:
    from datetime import date

    try:
        date(*map(int, value.split("/")))
        return True
    except ValueError:
        return False


DATE = Domain("Date", "[0-9]{4}/(?:0[1-9]|1[0-2])/(?:0[1-9]|[12][0-9]|3[01])", check=_real_date, rank=4, count=lambda n: 365.0 * 10**4 if n == 10 else 0)


#: The built-in domains by name: what a saved program may refer to.
BUILT_IN = {d.name: d for d in (ANY, WORD, ALL_CAPS, CAP_WORD, INTEGER, DOUBLE, PUNCTUATION, IDENTIFIER, MONEY, SHORT_INT, TIME, EMAIL, PHONE, HEX_TOKEN, URL, LICENSE, CARD, DATE)}


def to_entry(domain: Domain) -> dict:
    """As JSON: a name alone for a built-in domain, else its pattern or members."""
    if BUILT_IN.get(domain.name) == domain:
        return {"name": domain.name}
    if domain.function or domain.check:
        raise ValueError(f"{domain.name} is a Python function, which can't be kept in a macro")
    rest = {"kind": domain.kind, "rank": domain.rank, "ignore_case": domain.ignore_case, "numeric": domain.numeric}
    return {"name": domain.name, "pattern": domain.pattern, "members": sorted(domain.members) if domain.members is not None else None, **rest}


def from_entry(entry: dict) -> Domain:
    if set(entry) == {"name"}:
        return BUILT_IN[entry["name"]]
    return Domain(**{**entry, "members": frozenset(entry["members"]) if entry["members"] is not None else None})


def integer_up_to(digits: int) -> Domain:
    """An integer of at most so many digits."""
    return replace(INTEGER, name=f"Integer(len<={digits})", pattern=f"[0-9]{{1,{digits}}}{{q}}", rank=8, count=lambda n: 10.0**n if n <= digits else 0)


def regex(name: str, pattern: str, kind: str = "other", rank: int = 15, count: Callable[[int], float] | None = None) -> Domain:
    return Domain(name, pattern, kind=kind, rank=rank, count=count)


def members(name: str, values: Iterable[str], ignore_case: bool = False, kind: str = "word", rank: int = 12) -> Domain:
    """A dictionary, name list or code set."""
    return Domain(name, members=frozenset(v.lower() if ignore_case else v for v in values), ignore_case=ignore_case, kind=kind, rank=rank)


def function(name: str, accepts: Callable[[str], bool], kind: str = "other", rank: int = 15, count: Callable[[int], float] | None = None) -> Domain:
    """Any membership test; its cardinality is sampled unless given."""
    return Domain(name, function=accepts, kind=kind, rank=rank, count=count)


_CLASSES = ((string.ascii_uppercase, "[A-Z]"), (string.ascii_lowercase, "[a-z]"), (string.digits, "[0-9]"))


def inferred_regex(pieces: list[str]) -> Domain:
    """A domain that accepts the pieces by their common literal start and the union of their runs of character classes."""
    start = pieces[0] if pieces else ""
    for p in pieces:
        while not p.startswith(start):
            start = start[:-1]
    while start and start[-1].isalnum():
        start = start[:-1]
    rests = sorted({p[len(start) :] for p in pieces})
    classes = sorted({next((c for chars, c in _CLASSES if x in chars), re.escape(x)) for rest in rests for x in rest})
    low, high = min(map(len, rests), default=0), max(map(len, rests), default=0)
    merged = "".join(c[1:-1] if c.startswith("[") else c for c in classes)
    size = sum(26 if c in ("[A-Z]", "[a-z]") else 10 if c == "[0-9]" else 1 for c in classes)
    fixed = len(start)
    body = f"[{merged}]{{{low},{high}}}{{q}}" if high else ""
    return Domain("InferredRegex", re.escape(start) + body, rank=14, count=lambda n: float(size) ** (n - fixed) if low <= n - fixed <= high else 0)


@dataclass(frozen=True)
class Statistics:
    """What a domain keeps of its pieces: counts, lengths, a common value, and sums of numbers. States of parts merge in any order."""

    n: int = 0
    low: str | None = None
    high: str | None = None
    shortest: int | None = None
    longest: int | None = None
    total: float = 0.0
    squares: float = 0.0

    def plus(self, piece: str, number: float | None = None) -> "Statistics":
        x = number or 0.0
        return self.merge(Statistics(1, piece, piece, len(piece), len(piece), x, x * x))

    def merge(self, other: "Statistics") -> "Statistics":
        if not self.n or not other.n:
            return self if self.n else other
        return Statistics(
            self.n + other.n, min(self.low, other.low), max(self.high, other.high), min(self.shortest, other.shortest), max(self.longest, other.longest),
            self.total + other.total, self.squares + other.squares,
        )

    @property
    def const(self) -> str | None:
        return self.low if self.n and self.low == self.high else None

    @property
    def length(self) -> int | None:
        return self.shortest if self.n and self.shortest == self.longest else None

    @property
    def mean(self) -> float | None:
        return self.total / self.n if self.n else None

    @property
    def stddev(self) -> float | None:
        return math.sqrt(max(self.squares - self.total * self.total / self.n, 0.0) / (self.n - 1)) if self.n > 1 else None


@dataclass(frozen=True)
class DomainLibrary:
    domains: tuple[Domain, ...]

    @staticmethod
    def default() -> "DomainLibrary":
        """The built-in domains; word and name lists are added from data."""
        return DomainLibrary((ANY, WORD, ALL_CAPS, CAP_WORD, INTEGER, DOUBLE, PUNCTUATION, IDENTIFIER, MONEY))

    def with_domain(self, *more: Domain) -> "DomainLibrary":
        names = {d.name for d in more}
        return DomainLibrary((*(d for d in self.domains if d.name not in names), *more))

    def without(self, *names: str) -> "DomainLibrary":
        return DomainLibrary(tuple(d for d in self.domains if d.name not in names))

    def __getitem__(self, name: str) -> Domain:
        return next(d for d in self.domains if d.name == name)

    def __len__(self) -> int:
        return len(self.domains)
