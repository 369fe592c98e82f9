"""Readers of the given tables and of user files, and small literal relations."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")
EVENT_SCHEMA = "sym STRING, ts TIMESTAMP, _corrupt STRING"

#: The worked example's sequence.
TOY = (("C", 0), ("B", 1), ("C", 3), ("E", 3), ("B", 4), ("D", 4), ("E", 4), ("A", 5), ("E", 6), ("F", 6), ("A", 7), ("B", 7), ("D", 7))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def event_log(spark: SparkSession, path: str, kind: str = "parquet", schema: str = EVENT_SCHEMA) -> DataFrame:
    """A user's event log as csv, json, orc, parquet or text lines 'symbol<TAB>timestamp'; rows that can't be read keep their text in _corrupt."""
    reader = spark.read
    if kind in ("csv", "json"):
        reader = reader.schema(schema).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_corrupt")
        return reader.csv(path, header=True) if kind == "csv" else reader.json(path)
    if kind == "text":
        return reader.text(path).select(F.split("value", "\t")[0].alias("sym"), F.try_to_timestamp(F.split("value", "\t")[1]).alias("ts"))
    return reader.format(kind).load(path)


def toy(spark: SparkSession) -> DataFrame:
    """The worked example with symbols A to F as 0 to 5."""
    rows = ", ".join(f"({ord(s) - 65}, {t})" for s, t in TOY)
    return spark.sql(f"SELECT CAST(sym AS INT) AS sym, CAST(t AS BIGINT) AS t FROM VALUES {rows} AS v(sym, t)")
