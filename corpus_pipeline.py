"""The corpus pipeline: quality, exact copies, near copies, mixture, packing. Part of the subpackage ``crossfreq.llm``."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

from crossfreq.llm.common import cut, table
from crossfreq.llm.exact import drop_exact_copies
from crossfreq.llm.mixing import mix
from crossfreq.llm.packing import pack
from crossfreq.llm.quality import keep_good
from crossfreq.llm.simhash import drop_near_copies

#: Each takes (spark, docs, sf_dir); all but the last return the columns of documents.
STAGES = [
    ("quality_classifier", lambda spark, docs, sf_dir: keep_good(docs, table(spark, sf_dir, "labels"))),
    ("exact_dedup", lambda spark, docs, sf_dir: drop_exact_copies(docs)),
    ("simhash_near_dedup", lambda spark, docs, sf_dir: drop_near_copies(docs)),
    ("mix_sources", lambda spark, docs, sf_dir: mix(docs)),
    ("best_fit_packing", lambda spark, docs, sf_dir: pack(docs)),
]

#: Trained rules, fingerprints and packing aren't expressible in SQL; the tests hold run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; each result is written to the shared checkpoint folder as Parquet and read again."""
    docs = table(spark, sf_dir, "documents")
    cut(spark.range(1))  # makes sure that there is a checkpoint folder
    base = f"{spark.sparkContext.getCheckpointDir()}/pipeline-{uuid.uuid4().hex}"
    for k, (name, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{k}-{name}")
        docs = spark.read.parquet(f"{base}/{k}-{name}")
    return docs
