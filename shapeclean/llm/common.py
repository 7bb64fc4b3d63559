"""What the operators share: reading tables, tables written to the shared folder, connected components."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Bytes of rows, as broadcast_bytes tells them.
MAX_BROADCAST_BYTES = 48 << 20

_local_dir: str | None = None
_tables: list[str] = []


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or a temporary one where that is unset (tests)."""
    global _local_dir
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if _local_dir is None:
        _local_dir = tempfile.mkdtemp(prefix="shapeclean-")
        atexit.register(shutil.rmtree, _local_dir, ignore_errors=True)
    return f"file://{_local_dir}"


def written(df: DataFrame) -> DataFrame:
    """The same rows, stored as Parquet in the shared folder: cuts the lineage, and survives lost executors. See discard."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _tables.append(path)
    return spark.read.schema(df.schema).parquet(path)


def n_written() -> int:
    return len(_tables)


def discard(spark: SparkSession, since: int = 0, keep: int = 0) -> None:
    """Deletes the tables written after the first `since`, but for the last `keep`. What still reads them fails then, so it is for the caller who has stored the result."""
    last = len(_tables) - keep
    for path in _tables[since:last]:
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
    del _tables[since:last]


def _row_bytes(column: Column, kind: T.DataType) -> Column:
    """Eight bytes a fixed value, and what texts and arrays hold besides."""
    if isinstance(kind, (T.StringType, T.BinaryType)):
        return F.coalesce(F.octet_length(column), F.lit(0)) + 16
    if isinstance(kind, T.StructType):
        return sum((_row_bytes(column[f.name], f.dataType) for f in kind), F.lit(16))
    if isinstance(kind, T.ArrayType):
        return F.aggregate(F.coalesce(column, F.array().cast(kind)), F.lit(32).cast("long"), lambda total, x: total + _row_bytes(x, kind.elementType))
    return F.lit(8)


def broadcast_bytes(df: DataFrame) -> int:
    return df.agg(F.sum(sum((_row_bytes(F.col(f"`{f.name}`"), f.dataType) for f in df.schema), F.lit(16)).cast("long"))).first()[0] or 0


def if_small(df: DataFrame) -> DataFrame:
    """For broadcast if its rows take at most MAX_BROADCAST_BYTES; else the planner shuffles both sides. For written tables."""
    return F.broadcast(df) if broadcast_bytes(df) <= MAX_BROADCAST_BYTES else df


def fresh(df: DataFrame, *names: str) -> list[str]:
    """The names, each lengthened until no column of df has it in any case."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name in taken:
            name += "_"
        out.append(name)
    return out


def hash_cut(share: float) -> int:
    """The 64-bit hash up to which a share of all hashes lies."""
    return min(int(min(1.0, share) * 2**64) - 2**63, 2**63 - 1)


def components(edges: DataFrame) -> DataFrame:
    """Connected components of the edges (u, v): a row (node, label) per node, label the smallest node of its component.

    Alternates the large-star and small-star steps; the number of rounds grows with the logarithm of the component's size.
    Each step joins two written tables, so that a node with very many links is split by the adaptive skew join.
    """
    star = edges.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    star, before = written(star), None
    while (now := _digest(star)) != before:
        before = now
        both = star.unionByName(star.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = written(both.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("m")))
        large = written(both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct())
        least = written(large.groupBy("u").agg(F.min("v").alias("m")))
        moved = large.join(least, "u").where("v <> m").select(F.greatest("v", "m").alias("u"), F.least("v", "m").alias("v"))
        star = written(moved.unionByName(least.withColumnRenamed("m", "v")).distinct())
    roots = star.select(F.col("v").alias("node"), F.col("v").alias("label")).distinct()
    return star.select(F.col("u").alias("node"), F.col("v").alias("label")).unionByName(roots)


def _digest(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first())
