"""Readers and sinks for tables, basket files and results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given Parquet table; columns and filters of what follows are pushed into its scan."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_any(spark: SparkSession, path: str, kind: str, schema: str | None = None, **options: str) -> DataFrame:
    """Parquet, ORC, JSON, CSV or text by one call; text formats need a schema, nothing is inferred."""
    if kind in ("json", "csv") and schema is None:
        raise ValueError(f"{kind} is read with a schema")
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def read_baskets(spark: SparkSession, path: str, ds: str, separator: str = " ") -> DataFrame:
    """Basket files, one transaction a line: ``ds, tid, items``. Repeated items count once, empty lines are no transactions."""
    line = F.trim(F.col("value"))
    rows = spark.read.text(path).where(line != "")
    tid = F.concat_ws(":", F.input_file_name(), F.monotonically_increasing_id())
    return rows.select(F.lit(ds).alias("ds"), tid.alias("tid"), F.array_sort(F.array_distinct(F.split(line, separator + "+"))).alias("items"))


def write_baskets(tx: DataFrame, path: str, separator: str = " ") -> None:
    tx.select(F.array_join("items", separator).alias("value")).write.text(path)


def write_view(view: DataFrame, path: str, kind: str = "parquet") -> None:
    """A result, a folder for each length of itemset."""
    view.write.partitionBy("len").format(kind).save(path)


def from_rows(spark: SparkSession, rows: dict[str, list]) -> DataFrame:
    """Transactions given as literals: dataset to list of item collections."""
    flat = [(ds, str(i), sorted({str(x) for x in t})) for ds, txs in rows.items() for i, t in enumerate(txs)]
    return spark.createDataFrame(flat, "ds string, tid string, items array<string>")
