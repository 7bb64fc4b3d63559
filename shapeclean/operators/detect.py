"""Discrepancies: of structure, of a slot's domain, of numbers, of sets, and of several rows together."""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import to_text
from .structure import Structure, matches, pieces

SIGMAS = 2.0
#: Members of a set up to which it is written into the plan; a larger one is joined.
MAX_LITERAL_MEMBERS = 1000


def structural_anomalies(df: DataFrame, column: str, structure: Structure) -> DataFrame:
    """Rows whose value doesn't parse; null is missing, not an anomaly."""
    return df.where(~matches(to_text(df, column), structure))


def slot(df: DataFrame, column: str, structure: Structure, k: int) -> Column:
    """The piece in slot k (from 0), null without a parse."""
    return F.get(pieces(to_text(df, column), structure), k)


def moments(df: DataFrame, number: Column, by: Sequence[str] = ()) -> DataFrame:
    """n, total and total of squares: states that add up over batches and partitions."""
    x = number.cast("double")
    return df.groupBy(*by).agg(F.count(x).alias("n"), F.sum(x).alias("total"), F.sum(x * x).alias("squares"))


def merge_moments(*states: DataFrame, by: Sequence[str] = ()) -> DataFrame:
    union = reduce(DataFrame.unionByName, states)
    return union.groupBy(*by).agg(*(F.sum(c).alias(c) for c in ("n", "total", "squares")))


def from_moments() -> tuple[Column, Column]:
    """Mean and sample deviation of a state."""
    return F.try_divide(F.col("total"), F.col("n")), F.expr("sqrt(greatest(try_divide(squares - total * total / n, n - 1), 0))")


def sigma_anomalies(df: DataFrame, number: Column, k: float = SIGMAS, by: Sequence[str] = ()) -> DataFrame:
    """Rows more than k sample deviations from the mean of all (or of their group), with value, mean, stddev and score.

    One aggregate with partial sums; its single row, or one row a group, is joined back. score is Chebyshev's bound 1 - 1/z squared.
    """
    x = number.cast("double")
    stats = df.groupBy(*by).agg(F.avg(x).alias("mean"), F.stddev_samp(x).alias("stddev"))
    marked = df.withColumn("value", x)
    # Without groups the other side is one row, whatever the size of the input.
    joined = marked.join(stats, list(by)) if by else marked.crossJoin(F.broadcast(stats))
    far = joined.where((F.abs(F.col("value") - F.col("mean")) > k * F.col("stddev")))
    return far.withColumn("score", chebyshev())


def chebyshev(value: str = "value", mean: str = "mean", stddev: str = "stddev", data_size: int | None = None) -> Column:
    """How sure it is that a value so far off is an anomaly; of data_size values, that none of them lies so far by chance."""
    single = F.expr(f"greatest(0D, 1 - coalesce(try_divide({stddev} * {stddev}, ({value} - {mean}) * ({value} - {mean})), 1))")
    return single if data_size is None else F.pow(single, F.lit(data_size))


def membership_anomalies(df: DataFrame, value: Column, allowed: DataFrame | Sequence[str], member: str | None = None) -> DataFrame:
    """Rows whose value isn't in the set: a literal list, or a table's column by an anti join (the planner broadcasts it if it is small)."""
    if isinstance(allowed, DataFrame):
        keys = allowed.select(F.col(member or allowed.columns[0]).alias("__member")).distinct()
        return df.where(value.isNotNull()).withColumn("__value", value).join(keys, F.col("__value") == F.col("__member"), "left_anti").drop("__value")
    if len(allowed) <= MAX_LITERAL_MEMBERS:
        return df.where(~value.isin(list(allowed)))
    return membership_anomalies(df, value, df.sparkSession.createDataFrame([(v,) for v in allowed], "member string"))


def duplicate_anomalies(df: DataFrame, keys: Sequence[str], method: str = "exact") -> DataFrame:
    """Groups of rows that agree on the keys, with their number.

    'exact' shuffles the keys, after partial counts. 'hash64' counts 64-bit hashes first, so that only 16 bytes a row are shuffled, and
    then groups the keys of the suspects. 'bloom' is that with a Bloom filter of the hashes that occur twice, in place of the join
    with them: its bits are an aggregate that each task ors into its own, sized from their number, and ships as one value.
    """
    if method == "exact":
        return df.groupBy(*keys).agg(F.count("*").alias("n_rows")).where("n_rows > 1")
    hashed = df.select(*keys, F.xxhash64(*keys).alias("__h"))
    twice = hashed.groupBy("__h").agg(F.count("*").alias("n")).where("n > 1").select("__h")
    if method == "hash64":
        suspects = hashed.join(twice, "__h", "left_semi")
    elif method == "bloom":
        suspects = hashed.where(_might_hold(twice, "__h"))
    else:
        raise ValueError(f"no method {method}")
    return suspects.groupBy(*keys).agg(F.count("*").alias("n_rows")).where("n_rows > 1")


#: Cells of a Bloom filter for each of its members, and at most; past that it lets more through, and stays right.
CELLS_EACH, MAX_CELLS = 16, 1 << 24


def _might_hold(members: DataFrame, column: str) -> Column:
    """Whether a long is among the members, or else, rarely, not: two cells of a bitmap each, told by two parts of the hash."""
    n = members.count()
    cells = 1 << max(10, min(int(n * CELLS_EACH).bit_length(), MAX_CELLS.bit_length() - 1))
    at = lambda name, part: f"shiftrightunsigned({name}, {part}) & {cells - 1}"
    each = members.select(F.explode(F.expr(f"array({at(column, 0)}, {at(column, 32)})")).alias("cell"))
    words = each.groupBy(F.expr("shiftrightunsigned(cell, 6)").alias("word")).agg(F.expr("bit_or(shiftleft(1L, cast(cell & 63 as int)))").alias("bits"))
    bits = {r["word"]: r["bits"] for r in words.collect()}  # at most MAX_CELLS / 64 rows
    bitmap = members.sparkSession.sparkContext.broadcast(np.array([bits.get(k, 0) for k in range(cells >> 6)], dtype=np.int64))

    def test(values):
        h = values.to_numpy().astype(np.int64).view(np.uint64)
        found = np.ones(len(h), dtype=bool)
        for part in (0, 32):
            cell = (h >> np.uint64(part)) & np.uint64(cells - 1)
            word = bitmap.value[(cell >> np.uint64(6)).astype(np.int64)].view(np.uint64)
            found &= (word >> (cell & np.uint64(63))) & np.uint64(1) == 1
        return values.__class__(found)

    return F.pandas_udf(test, "boolean")(F.col(column))


def near_unique_confidence(df: DataFrame, column: str, data_size: int, sample_share: float) -> DataFrame:
    """Of values seen twice or more in a sample: how sure it is that the column isn't a key, given the size of all data."""
    counts = df.groupBy(column).agg(F.count("*").alias("n_rows")).where("n_rows > 1")
    return counts.withColumn("confidence", 1 - F.pow(F.lit(1 - sample_share), F.least(F.col("n_rows").cast("double") * (F.col("n_rows") - 1) / 2, F.lit(float(data_size)))))


# --- audits ---------------------------------------------------------------------------------------------------------------


class Check:
    """A named row-local test: a boolean Column (null counts as no anomaly), and the column that it is about."""

    def __init__(self, kind: str, column: str, anomaly: Column, value: Column | None = None):
        self.kind, self.column, self.anomaly, self.value = kind, column, anomaly, value if value is not None else F.col(column)


def audit(df: DataFrame, key: str, checks: Sequence[Check], suppress: Column | None = None) -> DataFrame:
    """A row (row_key, column, kind, value) per anomaly: all checks in one projection of one scan."""
    flags = [F.when(F.coalesce(c.anomaly, F.lit(False)), F.struct(F.lit(c.column).alias("column"), F.lit(c.kind).alias("kind"), c.value.cast("string").alias("value"))) for c in checks]
    found = df.select(F.col(key).alias("row_key"), F.explode(F.filter(F.array(*flags), lambda x: x.isNotNull())).alias("x")).select("row_key", "x.*")
    return found.where(~suppress) if suppress is not None else found


def audit_rollup(found: DataFrame) -> DataFrame:
    """Counts by column and kind, by column, and of all, by grouping sets."""
    return found.rollup("column", "kind").agg(F.count("*").alias("n_anomalies"), F.count_distinct("row_key").alias("n_rows"))


def quality_of_detection(found: DataFrame, truth: DataFrame, by: str = "kind") -> DataFrame:
    """Precision, recall and F1 by kind, of (row_key, kind) pairs held against the true ones."""
    f = found.select("row_key", by).distinct().withColumn("f", F.lit(1))
    t = truth.select("row_key", by).distinct().withColumn("t", F.lit(1))
    both = f.join(t, ["row_key", by], "full")
    return _rated(both.groupBy(by).agg(F.count("f").alias("n_found"), F.count("t").alias("n_true"), F.count(F.expr("if(f = 1 and t = 1, 1, null)")).alias("n_hit")), by)


def quality_of_flags(df: DataFrame, marks: Sequence[tuple[str, Column, Column]]) -> DataFrame:
    """The same where each row tells for itself what is found and what is true: (kind, found, truth), all in one scan and one aggregate."""
    cells = [(kind, F.coalesce(found, F.lit(False)), F.coalesce(truth, F.lit(False))) for kind, found, truth in marks]
    counts = [F.struct(F.lit(kind).alias("kind"), F.count_if(f).alias("n_found"), F.count_if(t).alias("n_true"), F.count_if(f & t).alias("n_hit")) for kind, f, t in cells]
    return _rated(df.agg(F.array(*counts).alias("x")).select(F.explode("x").alias("x")).select("x.*"), "kind")


def _rated(counts: DataFrame, by: str) -> DataFrame:
    p, r = F.try_divide("n_hit", "n_found"), F.try_divide("n_hit", "n_true")
    return counts.select(by, "n_found", "n_true", "n_hit", p.alias("precision"), r.alias("recall"), F.try_divide(2 * p * r, p + r).alias("f1"))


def row_id(df: DataFrame, keys: Sequence[str] | None = None) -> Column:
    """A stable id: the keys, or else the hash of all columns; rows that are equal share it."""
    return F.xxhash64(*(keys or df.columns))


def moving_sigma(df: DataFrame, number: str, order: str, partition: Sequence[str], before: int = 50, k: float = SIGMAS) -> DataFrame:
    """Rows more than k deviations from the mean of the rows before them in their partition."""
    frame = Window.partitionBy(*partition).orderBy(order).rowsBetween(-before, -1)
    marked = df.withColumn("mean", F.avg(number).over(frame)).withColumn("stddev", F.stddev_samp(number).over(frame))
    return marked.where(F.abs(F.col(number) - F.col("mean")) > k * F.col("stddev"))
