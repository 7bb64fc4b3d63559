"""Sources as one stream of rows, and sinks."""

from __future__ import annotations

import json
from collections.abc import Iterator
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_lines(spark: SparkSession, path: str) -> DataFrame:
    """Each record one wide column `value`, to be split later."""
    return spark.read.text(path)


def read_source(spark: SparkSession, path: str, metadata: str) -> DataFrame:
    """By a metadata file's JSON: format (csv, json, parquet, orc, text, jdbc), optional schema (as StructType JSON), delimiter, header, options."""
    spec = json.loads(metadata)
    reader = spark.read.format(spec["format"]).options(**spec.get("options", {}))
    if "schema" in spec:
        reader = reader.schema(T.StructType.fromJson(spec["schema"]))
    if spec["format"] == "csv":
        reader = reader.option("sep", spec.get("delimiter", ",")).option("header", str(spec.get("header", False)).lower())
    return reader.load(path) if spec["format"] != "jdbc" else reader.option("url", path).load()


def union_of(*sources: DataFrame) -> DataFrame:
    """Pre-merged: columns by name, null where a source lacks one."""
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), sources)


def write_clean_and_rejected(df: DataFrame, anomalies: DataFrame, key: str, folder: str, partition_by: str | None = None) -> None:
    """Rows without anomalies to folder/clean, the others to folder/rejected with their kinds."""
    kinds = anomalies.groupBy("row_key").agg(F.array_sort(F.collect_set("kind")).alias("kinds"))
    clean = df.join(kinds, df[key] == kinds["row_key"], "left_anti").write.mode("overwrite")
    (clean.partitionBy(partition_by) if partition_by else clean).parquet(f"{folder}/clean")
    df.join(kinds, df[key] == kinds["row_key"]).drop("row_key").write.mode("overwrite").parquet(f"{folder}/rejected")


def write_catalog(spark: SparkSession, inferred: dict, table_name: str, path: str) -> None:
    """(table, column, structure, bits, recall, n) of inferred structures."""
    rows = [(table_name, c, str(x.structure), x.score.total, x.score.recall, x.score.n) for c, x in inferred.items()]
    spark.createDataFrame(rows, "table string, column string, structure string, bits double, recall double, n long").write.mode("append").parquet(path)


class LinesSource(DataSource):
    """Lines of a file or pipe as a Python data source: spark.read.format('text_lines').option('path', ...), by default in UTF-8.

    Bytes that aren't of the encoding fail the read, unless option 'errors' says otherwise ('replace', 'backslashreplace').
    """

    @classmethod
    def name(cls) -> str:
        return "text_lines"

    def schema(self) -> str:
        return "value string"

    def reader(self, schema) -> DataSourceReader:
        return _LinesReader(self.options)


class _LinesReader(DataSourceReader):
    def __init__(self, options):
        self.path, self.encoding, self.errors = options["path"], options.get("encoding", "utf-8"), options.get("errors", "strict")

    def partitions(self):
        return [InputPartition(0)]

    def read(self, partition) -> Iterator[tuple]:
        with open(self.path, encoding=self.encoding, errors=self.errors, newline="\n") as lines:
            for line in lines:
                yield (line.rstrip("\n"),)
