"""A sorted, scrollable view: a histogram on the sort column, rows by bucket, and a sample of a bucket for a scroll position."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import shape


@dataclass(frozen=True)
class SortedView:
    """bounds: the upper bounds of all buckets but the last, as values of the sort column."""

    df: DataFrame
    column: str
    key: str
    bounds: tuple
    exact: bool = False

    @staticmethod
    def of(df: DataFrame, column: str, key: str, buckets: int = 64, exact: bool = False) -> "SortedView":
        """Bounds by a quantile sketch, in one aggregate; exact percentiles where wanted (tests)."""
        shares = [k / buckets for k in range(1, buckets)]
        kind = "percentile" if exact else "percentile_approx"
        found = df.agg(F.expr(f"{kind}(`{column}`, array({', '.join(f'{s}D' for s in shares)}))")).first()[0] or []
        return SortedView(df, column, key, tuple(sorted(set(found))), exact)

    def refined(self, most: float = 2.0) -> "SortedView":
        """With buckets of over `most` times the mean cut again by a sketch of their own rows: a histogram that follows the data, as rows are added."""
        counts = {r["bucket"]: r["n_rows"] for r in self.histogram().select("bucket", "n_rows").collect()}  # a row a bucket
        mean, bounds = sum(counts.values()) / max(len(self.bounds) + 1, 1), set(self.bounds)
        for bucket, n in counts.items():
            if n > most * mean:
                parts = -(-n // max(int(mean), 1))
                inside = self.tagged().where(F.col("bucket") == bucket).drop("bucket")
                bounds |= set(SortedView.of(inside, self.column, self.key, int(parts), self.exact).bounds)
        return SortedView(self.df, self.column, self.key, tuple(sorted(bounds)), self.exact)

    def bucket(self) -> Column:
        """Number of bounds below the value."""
        if not self.bounds:
            return F.lit(0)
        return F.size(F.filter(F.array(*map(F.lit, self.bounds)), lambda b: b < F.col(self.column)))

    def tagged(self) -> DataFrame:
        return self.df.where(F.col(self.column).isNotNull()).withColumn("bucket", self.bucket())

    def histogram(self) -> DataFrame:
        return self.tagged().groupBy("bucket").agg(F.count("*").alias("n_rows"), F.min(self.column).alias("low"), F.max(self.column).alias("high"))

    def page(self, position: float, rows: int = 20) -> DataFrame:
        """For a scroll position from 0 to 1: rows of its bucket, the same each time, in sort order. A filter and a top-k."""
        wanted = min(int(position * (len(self.bounds) + 1)), len(self.bounds))
        column = F.col(self.column)
        inside = F.lit(True)
        if wanted > 0:
            inside = inside & (column > F.lit(self.bounds[wanted - 1]))
        if wanted < len(self.bounds):
            inside = inside & (column <= F.lit(self.bounds[wanted]))
        chosen = self.df.where(inside).orderBy(F.md5(F.col(self.key).cast("string")), self.key).limit(rows)
        return chosen.orderBy(self.column, self.key)

    def resort(self, column: str) -> "SortedView":
        return SortedView.of(self.df, column, self.key, len(self.bounds) + 1, self.exact)

    def first_screen(self, rows: int = 20) -> DataFrame:
        """Rows as soon as some are read, in no order."""
        return self.df.limit(rows)

    def spool(self, path: str) -> None:
        """By bucket, so that a page reads one folder."""
        self.tagged().repartition(len(self.bounds) + 1, "bucket").write.mode("overwrite").partitionBy("bucket").parquet(path)

    def shapes(self, text: str) -> DataFrame:
        """The most frequent shape of a column in each bucket, to see where it changes along the sort order."""
        counts = self.tagged().groupBy("bucket", shape(F.col(text)).alias("shape")).agg(F.count("*").alias("n_rows"))
        first = F.row_number().over(Window.partitionBy("bucket").orderBy(F.desc("n_rows"), "shape"))
        return counts.withColumn("r", first).where("r = 1").drop("r")
