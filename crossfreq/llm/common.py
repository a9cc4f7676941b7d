"""Helpers shared by the corpus operators."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from crossfreq.session import cut, shared_folder  # noqa: F401

#: ASCII white space as the contracts define it; Java, Python and RE2 read it alike.
SPACE = r"[\x20\x09-\x0D]+"

#: Rows up to which a table of ids and short keys may be broadcast (about 20 MB); beyond it the join shuffles.
BROADCAST_ROWS = 200_000
#: Bytes of its texts up to which it may.
BROADCAST_BYTES = 32 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def small(df: DataFrame, texts: tuple[str, ...] = ()) -> DataFrame:
    """``df`` marked for broadcast if its rows, and the bytes of its columns ``texts``, fit the bounds, else unchanged (the join then shuffles)."""
    if df.limit(BROADCAST_ROWS + 1).count() > BROADCAST_ROWS:
        return df
    if texts:
        size = df.agg(*[F.coalesce(F.sum(F.octet_length(c)), F.lit(0)) for c in texts]).first()
        if sum(size) > BROADCAST_BYTES:
            return df
    return F.broadcast(df)


def text_of(col: str = "text") -> Column:
    """The text, null read as empty."""
    return F.coalesce(F.col(col).cast("string"), F.lit(""))


def boxed(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """``_row`` (all columns, so that none can clash), ``_i`` and ``_h``: id and xxhash64 of the text."""
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), F.col(id_col).alias("_i"), F.xxhash64(text_of(text_col)).alias("_h"))


def same_row() -> Column:
    """Matches rows of ``boxed`` with a table keyed by ``_id`` and ``_x``."""
    return F.col("_i").eqNullSafe(F.col("_id")) & (F.col("_h") == F.col("_x"))


def without(docs: DataFrame, dropped: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Rows of ``docs`` that are not in ``dropped`` (columns ``_id``, ``_x``: id and xxhash64 of the text)."""
    return boxed(docs, id_col, text_col).join(small(dropped), same_row(), "left_anti").select("_row.*")
