"""The transforms. Each is an immutable step from a DataFrame to a DataFrame, with its output columns known without a job."""

from __future__ import annotations

import re
from collections.abc import Callable, Sequence
from dataclasses import asdict, dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Columns that an unfold makes without being told their names.
MAX_COLUMNS = 10_000
#: Where a plan holds the name of the table, for Format.demote.
TABLE = "{table}"


@dataclass(frozen=True)
class Step:
    """apply() gives the plan; sql() the same as a SELECT over a view, or None where only Python can say it."""

    @property
    def is_row_local(self) -> bool:
        return True

    @property
    def reads(self) -> frozenset[str]:
        """Columns that have to be there."""
        return frozenset()

    @property
    def expressions(self) -> tuple[str, ...]:
        """The SQL expressions that it holds."""
        return ()

    @property
    def mentions(self) -> frozenset[str]:
        """All names, in lower case, that could be columns that it reads: no column outside of these is read."""
        return frozenset(c.lower() for c in self.reads).union(*map(names_in, self.expressions))

    @property
    def makes(self) -> frozenset[str]:
        """Columns that weren't there before, or not with these values."""
        return frozenset()

    @property
    def keeps_rows(self) -> bool:
        """Whether each row gives at least one row, so that n rows of the result need no more than n of the input."""
        return self.is_row_local

    def columns(self, before: Sequence[str]) -> list[str]:
        raise NotImplementedError

    def apply(self, df: DataFrame) -> DataFrame:
        raise NotImplementedError

    def sql(self, view: str, before: Sequence[str]) -> str | None:
        return None

    def to_json(self) -> dict:
        return {"step": type(self).__name__, **{k: list(v) if isinstance(v, tuple) else v for k, v in asdict(self).items()}}

    def _known(self, df: DataFrame) -> None:
        missing = self.reads - set(df.columns)
        if missing:
            raise ValueError(f"{type(self).__name__} needs {sorted(missing)}; there are {df.columns}")


_TEXT, _NAME = re.compile(r"[rR]'[^']*'|[rR]\"[^\"]*\"|'(?:[^'\\]|\\.)*'|\"(?:[^\"\\]|\\.)*\"", re.S), re.compile(r"`((?:[^`]|``)+)`|([^\W\d]\w*)")


def names_in(expression: str) -> frozenset[str]:
    """Every name in an SQL expression outside its texts, in lower case: columns, and functions and keywords besides."""
    return frozenset((a.replace("``", "`") or b).lower() for a, b in _NAME.findall(_TEXT.sub(" ", expression)))


def quoted(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def literal(value: object) -> str:
    if value is None:
        return "NULL"
    return "r'" + value + "'" if isinstance(value, str) and "\\" in value and "'" not in value else "'" + value.replace("\\", "\\\\").replace("'", "\\'") + "'" if isinstance(value, str) else str(value)


def _select(view: str, items: Sequence[str]) -> str:
    return f"SELECT {', '.join(items)} FROM {view}"


@dataclass(frozen=True)
class Format(Step):
    """A function of a column's values. `to` names the result (default: the column, in its place; otherwise at the end)."""

    column: str
    expression: str
    to: str | None = None

    @staticmethod
    def regex(column: str, pattern: str, replacement: str) -> "Format":
        return Format(column, f"regexp_replace({quoted(column)}, {literal(pattern)}, {literal(replacement)})")

    @staticmethod
    def arith(column: str, operator: str, number: float) -> "Format":
        if operator not in "+-*/%":
            raise ValueError(f"no operator {operator}")
        return Format(column, f"{quoted(column)} {operator} {number}")

    @staticmethod
    def expr(column: str, expression: str) -> "Format":
        return Format(column, expression)

    @staticmethod
    def demote(column: str, template: str = "{column}:{value}", table: str = "") -> "Format":
        """The column's and the table's names become part of its values; a null value stays null."""
        parts, rest = [], template.replace("{column}", column).replace(TABLE, table)
        before, _, after = rest.partition("{value}")
        parts = [literal(before)] * bool(before) + [f"CAST({quoted(column)} AS STRING)"] + [literal(after)] * bool(after)
        return Format(column, f"concat({', '.join(parts)})")

    @property
    def reads(self) -> frozenset[str]:
        return frozenset({self.column})

    @property
    def expressions(self):
        return (self.expression,)

    @property
    def makes(self):
        return frozenset({self.to or self.column})

    def columns(self, before):
        return list(before) if self.to is None or self.to in before else [*before, self.to]

    def apply(self, df):
        self._known(df)
        return df.withColumn(self.to or self.column, F.expr(self.expression))

    def sql(self, view, before):
        to = self.to or self.column
        items = [f"{self.expression} AS {quoted(c)}" if c == to else quoted(c) for c in before]
        return _select(view, items if to in before else [*items, f"{self.expression} AS {quoted(to)}"])


@dataclass(frozen=True)
class FormatUdf(Step):
    """A Python function of a column's values, in Arrow batches: a function from pandas.Series to pandas.Series."""

    column: str
    function: Callable = field(compare=False)
    returns: str = "string"

    @property
    def reads(self):
        return frozenset({self.column})

    @property
    def makes(self):
        return frozenset({self.column})

    def columns(self, before):
        return list(before)

    def apply(self, df):
        self._known(df)
        return df.withColumn(self.column, F.pandas_udf(self.function, self.returns)(F.col(self.column)))

    def to_json(self):
        raise ValueError("a Python function can't be kept in a macro")


@dataclass(frozen=True)
class Add(Step):
    """A new column: a constant, or an SQL expression if is_expression (a serial or random value)."""

    name: str
    value: object = None
    is_expression: bool = False

    @property
    def expressions(self):
        return (str(self.value),) if self.is_expression else ()

    @property
    def makes(self):
        return frozenset({self.name})

    def columns(self, before):
        return [*before, self.name]

    def apply(self, df):
        return df.withColumn(self.name, F.expr(str(self.value)) if self.is_expression else F.lit(self.value))

    def sql(self, view, before):
        value = self.value if self.is_expression else literal(self.value)
        return _select(view, [*map(quoted, before), f"{value} AS {quoted(self.name)}"])


@dataclass(frozen=True)
class Drop(Step):
    column: str

    @property
    def reads(self):
        return frozenset({self.column})

    def columns(self, before):
        return [c for c in before if c != self.column]

    def apply(self, df):
        self._known(df)
        return df.drop(self.column)

    def sql(self, view, before):
        return _select(view, [quoted(c) for c in before if c != self.column])


@dataclass(frozen=True)
class Copy(Step):
    column: str
    name: str

    @property
    def reads(self):
        return frozenset({self.column})

    @property
    def makes(self):
        return frozenset({self.name})

    def columns(self, before):
        return [*before, self.name]

    def apply(self, df):
        self._known(df)
        return df.withColumn(self.name, F.col(self.column))

    def sql(self, view, before):
        return _select(view, [*map(quoted, before), f"{quoted(self.column)} AS {quoted(self.name)}"])


@dataclass(frozen=True)
class Merge(Step):
    """Two columns become one at the end, with glue between. on_null: 'empty' takes null as an empty text, 'null' gives null."""

    left: str
    right: str
    name: str
    glue: str = ""
    on_null: str = "empty"

    @property
    def reads(self):
        return frozenset({self.left, self.right})

    @property
    def makes(self):
        return frozenset({self.name})

    def columns(self, before):
        return [c for c in before if c not in (self.left, self.right)] + [self.name]

    def _expression(self) -> str:
        side = lambda c: f"coalesce(CAST({quoted(c)} AS STRING), '')" if self.on_null == "empty" else f"CAST({quoted(c)} AS STRING)"
        return f"concat({side(self.left)}, {literal(self.glue)}, {side(self.right)})"

    def apply(self, df):
        self._known(df)
        return df.select(*(F.col(quoted(c)) for c in df.columns if c not in (self.left, self.right)), F.expr(self._expression()).alias(self.name))

    def sql(self, view, before):
        return _select(view, [*(quoted(c) for c in before if c not in (self.left, self.right)), f"{self._expression()} AS {quoted(self.name)}"])


@dataclass(frozen=True)
class Split(Step):
    """A column becomes two or more at the end.

    how 'at': at a character position. 'regex': at the first match, which is dropped; without a match all is left and right is null. 'delims':
    at each of the delimiters in turn, alike. 'groups': the capturing groups of a pattern for the whole value, nulls without a match.
    """

    column: str
    names: tuple[str, ...]
    how: str
    by: tuple = ()

    @staticmethod
    def at(column: str, position: int, names: Sequence[str]) -> "Split":
        return Split(column, tuple(names), "at", (position,))

    @staticmethod
    def regex(column: str, pattern: str, names: Sequence[str]) -> "Split":
        return Split(column, tuple(names), "regex", (pattern,))

    @staticmethod
    def delims(column: str, delimiters: Sequence[str], names: Sequence[str]) -> "Split":
        return Split(column, tuple(names), "delims", tuple(delimiters))

    @staticmethod
    def groups(column: str, pattern: str, names: Sequence[str]) -> "Split":
        return Split(column, tuple(names), "groups", (pattern,))

    @property
    def reads(self):
        return frozenset({self.column})

    @property
    def makes(self):
        return frozenset(self.names)

    def columns(self, before):
        return [c for c in before if c != self.column] + list(self.names)

    def _expressions(self) -> list[str]:
        value = f"CAST({quoted(self.column)} AS STRING)"
        if self.how == "at":
            n = int(self.by[0])
            return [f"substring({value}, 1, {n})", f"substring({value}, {n + 1})"]
        if self.how == "regex":
            parts = f"split({value}, {literal(self.by[0])}, 2)"
            return [f"get({parts}, 0)", f"get({parts}, 1)"]
        if self.how == "groups":
            pattern = literal(self.by[0])
            return [f"if({value} rlike {pattern}, regexp_extract({value}, {pattern}, {k}), NULL)" for k in range(1, len(self.names) + 1)]
        out, rest = [], value
        for d in self.by:
            out.append(f"if(locate({literal(d)}, {rest}) > 0, substring({rest}, 1, locate({literal(d)}, {rest}) - 1), {rest})")
            rest = f"if(locate({literal(d)}, {rest}) > 0, substring({rest}, locate({literal(d)}, {rest}) + {len(d)}), NULL)"
        return [*out, rest]

    def apply(self, df):
        self._known(df)
        made = [F.expr(e).alias(n) for e, n in zip(self._expressions(), self.names)]
        return df.select(*(F.col(quoted(c)) for c in df.columns if c != self.column), *made)

    def sql(self, view, before):
        return _select(view, [*(quoted(c) for c in before if c != self.column), *(f"{e} AS {quoted(n)}" for e, n in zip(self._expressions(), self.names))])


@dataclass(frozen=True)
class Divide(Step):
    """Values for which the predicate holds go to the first new column, all others (also where it is null) to the second."""

    column: str
    predicate: str
    names: tuple[str, str]

    @property
    def reads(self):
        return frozenset({self.column})

    @property
    def expressions(self):
        return (self.predicate,)

    @property
    def makes(self):
        return frozenset(self.names)

    def columns(self, before):
        return [c for c in before if c != self.column] + list(self.names)

    def _expressions(self) -> list[str]:
        c = quoted(self.column)
        return [f"CASE WHEN {self.predicate} THEN {c} END", f"CASE WHEN coalesce({self.predicate}, false) THEN NULL ELSE {c} END"]

    def apply(self, df):
        self._known(df)
        return df.select(*(F.col(quoted(c)) for c in df.columns if c != self.column), *(F.expr(e).alias(n) for e, n in zip(self._expressions(), self.names)))

    def sql(self, view, before):
        return _select(view, [*(quoted(c) for c in before if c != self.column), *(f"{e} AS {quoted(n)}" for e, n in zip(self._expressions(), self.names))])


@dataclass(frozen=True)
class Fold(Step):
    """Each row becomes one per folded column, in their order; the value, as text if the types differ, is the last column. With names, the column's name comes before it."""

    folded: tuple[str, ...]
    name: str = "value"
    names_to: str | None = None

    @property
    def reads(self):
        return frozenset(self.folded)

    @property
    def makes(self):
        return frozenset({self.name} | ({self.names_to} - {None}))

    def columns(self, before):
        return [c for c in before if c not in self.folded] + [self.names_to] * (self.names_to is not None) + [self.name]

    def apply(self, df):
        self._known(df)
        kinds = {df.schema[c].dataType for c in self.folded}
        value = (lambda c: F.col(quoted(c))) if len(kinds) == 1 else (lambda c: F.col(quoted(c)).cast("string"))
        entries = F.array(*(F.struct(F.lit(c).alias("k"), value(c).alias("v")) for c in self.folded))
        rest = [F.col(quoted(c)) for c in df.columns if c not in self.folded]
        made = [F.col("__x.v").alias(self.name)]
        if self.names_to is not None:
            made.insert(0, F.col("__x.k").alias(self.names_to))
        return df.select(*rest, F.explode(entries).alias("__x")).select(*(F.col(quoted(c)) for c in df.columns if c not in self.folded), *made)

    def sql(self, view, before):
        rest = [quoted(c) for c in before if c not in self.folded]
        rows = ", ".join(f"{literal(c)}, {quoted(c)}" for c in self.folded)
        made = [f"__k AS {quoted(self.names_to)}"] * (self.names_to is not None) + [f"__v AS {quoted(self.name)}"]
        return f"SELECT {', '.join([*rest, *made])} FROM {view} LATERAL VIEW stack({len(self.folded)}, {rows}) __s AS __k, __v"


@dataclass(frozen=True)
class Unfold(Step):
    """Values of one column become columns that hold the other's values; rows agree on all other columns.

    names: the columns to make, or None to look (one distinct job). duplicates: 'first' takes the smallest of several values, 'error'
    raises, 'collect' keeps them all as an array. rolled_up makes one map column instead, for which the names need not be known.
    Looking for names is refused past MAX_COLUMNS of them; `seen` makes the columns of the values met so far.
    """

    name_column: str
    value_column: str
    names: tuple[str, ...] | None = None
    duplicates: str = "first"
    rolled_up: str | None = None

    @property
    def is_row_local(self):
        return False

    @property
    def reads(self):
        return frozenset({self.name_column, self.value_column})

    @property
    def makes(self):
        return frozenset({self.rolled_up} if self.rolled_up else self.names or ())

    def columns(self, before):
        rest = [c for c in before if c not in self.reads]
        if self.rolled_up:
            return [*rest, self.rolled_up]
        if self.names is None:
            raise ValueError("the columns depend on the data")
        return [*rest, *self.names]

    def apply(self, df):
        self._known(df)
        rest = [c for c in df.columns if c not in self.reads]
        groups = df.groupBy(*(F.col(quoted(c)) for c in rest))
        value, name = F.col(quoted(self.value_column)), F.col(quoted(self.name_column))
        if self.rolled_up:
            entries = groups.agg(F.collect_set(F.struct(name.cast("string").alias("k"), value.alias("v"))).alias("__e"))
            known = F.filter("__e", lambda x: x["k"].isNotNull())
            last = F.aggregate(F.array_sort(known), F.create_map().cast(T.MapType(T.StringType(), df.schema[self.value_column].dataType)), lambda m, x: F.when(F.map_contains_key(m, x["k"]), m).otherwise(F.map_concat(m, F.create_map(x["k"], x["v"]))))
            return entries.select(*(F.col(quoted(c)) for c in rest), last.alias(self.rolled_up))
        if self.duplicates == "error" and df.groupBy(*rest, self.name_column).count().where("count > 1").limit(1).count():
            raise ValueError("several values for a cell")
        found = self.names or self.seen(df).names
        made = F.sort_array(F.collect_list(value)) if self.duplicates == "collect" else F.min(value)
        return groups.pivot(self.name_column, list(found)).agg(made)

    def seen(self, part: DataFrame) -> "Unfold":
        """With the columns of the names in some of the rows, in order, behind those that it has already: as more rows are read, columns are only added."""
        found = part.select(F.col(quoted(self.name_column)).cast("string").alias("n")).where("n is not null").distinct().orderBy("n").limit(MAX_COLUMNS + 1).collect()
        names = tuple(dict.fromkeys((*(self.names or ()), *(r["n"] for r in found))))
        if len(names) > MAX_COLUMNS:
            raise ValueError(f"over {MAX_COLUMNS} columns; roll them up")
        return replace(self, names=names)

    def sql(self, view, before):
        if self.rolled_up or self.names is None or self.duplicates == "collect":
            return None
        rest = [quoted(c) for c in before if c not in self.reads]
        cells = [f"min(CASE WHEN {quoted(self.name_column)} = {literal(n)} THEN {quoted(self.value_column)} END) AS {quoted(n)}" for n in self.names]
        return f"SELECT {', '.join([*rest, *cells])} FROM {view} GROUP BY {', '.join(rest)}"


@dataclass(frozen=True)
class Unroll(Step):
    """A rolled-up column becomes columns of the given names."""

    column: str
    names: tuple[str, ...]

    @property
    def reads(self):
        return frozenset({self.column})

    @property
    def makes(self):
        return frozenset(self.names)

    def columns(self, before):
        return [c for c in before if c != self.column] + list(self.names)

    def apply(self, df):
        self._known(df)
        return df.select(*(F.col(quoted(c)) for c in df.columns if c != self.column), *(F.try_element_at(self.column, F.lit(n)).alias(n) for n in self.names))

    def sql(self, view, before):
        return _select(view, [*(quoted(c) for c in before if c != self.column), *(f"try_element_at({quoted(self.column)}, {literal(n)}) AS {quoted(n)}" for n in self.names)])


@dataclass(frozen=True)
class Select(Step):
    """The rows for which the predicate holds. uses: the columns it reads, so that it can be moved."""

    predicate: str
    uses: tuple[str, ...] = ()

    @property
    def reads(self):
        return frozenset(self.uses)

    @property
    def expressions(self):
        return (self.predicate,)

    @property
    def keeps_rows(self):
        return False

    def columns(self, before):
        return list(before)

    def apply(self, df):
        return df.where(self.predicate)

    def sql(self, view, before):
        return f"SELECT {', '.join(map(quoted, before))} FROM {view} WHERE {self.predicate}"


STEPS = {c.__name__: c for c in (Format, Add, Drop, Copy, Merge, Split, Divide, Fold, Unfold, Unroll, Select)}


def from_json(entry: dict) -> Step:
    entry = dict(entry)
    kind = STEPS[entry.pop("step")]
    return kind(**{k: tuple(v) if isinstance(v, list) else v for k, v in entry.items()})


def flatten(columns: Sequence[str], name: str = "value", names_to: str = "name") -> list[Step]:
    """Column names become data: demote, fold, and split the name off again."""
    return [*(Format.demote(c) for c in columns), Fold(tuple(columns), "__flat"), Split("__flat", (names_to, name), "regex", (":",))]


def unflatten(name_column: str, value_column: str, names: Sequence[str]) -> list[Step]:
    return [Unfold(name_column, value_column, tuple(names))]
