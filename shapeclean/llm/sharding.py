"""Sharding down a weighted hash tree: region, rack, shard.

At each level a document draws a hash for every child, turns it into an exponential variate with the child's weight as rate, and
descends to the smallest. A child's draw depends only on the document and the child, so when a weight changes, a document either
keeps its child or moves into (or out of) the one whose weight changed: movement stays in subtrees whose weights change.
"""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import written

RACKS_IN_REGION, SHARDS_IN_RACK = 3, 4


@dataclass(frozen=True)
class Leaf:
    region: int
    rack: int
    shard: int
    weight: float = 1.0


def grid(shards: int, racks_in_region: int = RACKS_IN_REGION, shards_in_rack: int = SHARDS_IN_RACK) -> list[Leaf]:
    """Full racks and regions of equal weight; the last may be part full."""
    return [Leaf(k // (racks_in_region * shards_in_rack), k // shards_in_rack, k) for k in range(shards)]


def grown(tree: Sequence[Leaf]) -> list[Leaf]:
    """With one more shard, in a rack and region of its own: only that region's weight changes, so documents move only into the new shard."""
    return [*tree, Leaf(max(x.region for x in tree) + 1, max(x.rack for x in tree) + 1, max(x.shard for x in tree) + 1)]


def place(key: Column, tree: Sequence[Leaf]) -> Column:
    """The shard of the key (cast to string, so that its type doesn't matter; a null key draws like the empty string)."""
    key = F.coalesce(key.cast("string"), F.lit(""))

    def descend(children: list[tuple[str, float, Column]]) -> Column:
        draws = []
        for name, weight, below in children:
            if weight > 0:
                unit = (F.shiftrightunsigned(F.xxhash64(key, F.lit(name)), 11).cast("double") + 1.0) / float(1 << 53)
                draws.append(F.struct((-F.log(unit) / weight).alias("draw"), F.lit(name).alias("name"), below.alias("shard")))
        return (F.least(*draws) if len(draws) > 1 else draws[0])["shard"]

    def total(leaves: Sequence[Leaf]) -> float:
        return sum(x.weight for x in leaves)

    regions = []
    for region in sorted({x.region for x in tree}):
        in_region = [x for x in tree if x.region == region]
        racks = []
        for rack in sorted({x.rack for x in in_region}):
            in_rack = [x for x in in_region if x.rack == rack]
            shards = [(f"shard {x.shard}", x.weight, F.lit(x.shard)) for x in in_rack]
            racks.append((f"rack {rack}", total(in_rack), descend(shards)))
        regions.append((f"region {region}", total(in_region), descend(racks)))
    return descend(regions)


def shard(docs: DataFrame, tree: Sequence[Leaf], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """A row per document: doc_id, size (UTF-8 bytes and 8), text_crc32, shard, slot (its place in the shard, gapless from 0), grown_shard (with one more shard).

    A null text has no bytes; a null id is placed like an empty key. Rows that repeat share a shard and get a slot each. Slots
    come from counts by shard and input partition, so no shard's rows meet in one task. An empty table gives no rows. Columns other than
    the two named are not read.
    """
    ident, text = F.col(id_col), F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(
        ident.cast("long").alias("doc_id"), (F.octet_length(text).cast("long") + 8).alias("size"), F.crc32(text).alias("text_crc32"),
        place(ident, tree).alias("shard"), place(ident, grown(tree)).alias("grown_shard"), F.spark_partition_id().alias("part"),
        F.monotonically_increasing_id().alias("row"),
    )
    rows = written(rows)
    counts = rows.groupBy("shard", "part").agg(F.count("*").alias("n"))
    before = F.sum("n").over(Window.partitionBy("shard").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))
    starts = written(counts.select(F.col("shard").alias("of_shard"), F.col("part").alias("of_part"), F.coalesce(before, F.lit(0)).alias("before")))
    nth = F.row_number().over(Window.partitionBy("shard", "part").orderBy("row")) - 1
    return rows.withColumn("nth", nth).join(starts, F.expr("shard = of_shard AND part = of_part")).select(
        "doc_id", "size", "text_crc32", "shard", F.expr("before + nth").cast("long").alias("slot"), "grown_shard"
    )
