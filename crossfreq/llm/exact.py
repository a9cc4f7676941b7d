"""Exact de-duplication by 128-bit content hash with a byte comparison inside each group.

Everything here is DataFrame expressions. Only (id, digest) pairs are shuffled to form the groups. Texts move only for rows whose
digest occurs more than once: a hot group is dealt over several tasks by salting its rows, by their places (so copies of one row part as
well), and copying its representative's text to each salt, so no task holds a whole group.

Defined results. A null text counts as the empty text. Texts that differ only in runs of ASCII white space are equal. Null ids sort
after all others, so such a row stays only if its whole group has none; ``kept`` is then true for each of them. A repeated row
(same id, same text) is the same document: each copy gets the same ``keep_id`` and ``kept``. Other columns are ignored whatever
their names. An empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crossfreq.llm.common import SPACE, cut, small, text_of, without

#: Rows of one group that one task compares at most (on average).
ROWS_PER_SALT = 1000


def normal_text(text: Column) -> Column:
    """Each run of ASCII white space becomes one space."""
    return F.regexp_replace(text, SPACE, " ")


def content_hash(digest: Column) -> Column:
    """128 bits of a text's SHA-256, as 32 hexadecimal digits."""
    return F.substring(digest, 1, 32)


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``_id``, ``_sha`` (of the normal text) and ``_x`` (xxhash64 of the text as it is)."""
    text = text_of(text_col)
    return docs.select(F.col(id_col).alias("_id"), F.sha2(normal_text(text).cast("binary"), 256).alias("_sha"), F.xxhash64(text).alias("_x"))


def unequal_members(docs: DataFrame, keyed: DataFrame, groups: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Members of a hash group whose bytes differ from those of the group's representative: ``_id, _h, _text``.

    Without a hash collision this is empty.
    """
    suspects = cut(keyed.join(groups.where("_n > 1"), "_h").select("_id", "_x", "_h", "_keep", "_n"))
    docs = docs.select(F.col(id_col).alias("_d"), text_of(text_col).alias("_raw"))
    same_row = F.col("_d").eqNullSafe(F.col("_id")) & (F.xxhash64("_raw") == F.col("_x"))
    salts = F.ceil(F.col("_n") / ROWS_PER_SALT).cast("int")
    members = docs.join(small(suspects.dropDuplicates(["_id", "_x"])), same_row).select("_id", "_h", "_keep", "_n", normal_text(F.col("_raw")).alias("_text"))
    first = members.where(F.col("_id").eqNullSafe(F.col("_keep"))).groupBy("_h", "_n").agg(F.min("_text").alias("_first"))
    first = first.select("_h", "_first", F.explode(F.sequence(F.lit(0), salts - 1)).alias("_salt"))
    dealt = members.withColumn("_salt", F.pmod(F.monotonically_increasing_id(), salts).cast("int"))
    return dealt.join(first, ["_h", "_salt"]).where(F.col("_text") != F.col("_first")).select("_id", "_h", "_text")


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", hash_of=content_hash) -> DataFrame:
    """One row per document: ``doc_id, keep_id, group_size, kept, text_sha256`` and ``_x``; see the module's text.

    ``hash_of`` maps the digest column to the group key; a weak one makes collisions, which the byte comparison resolves.
    """
    keyed = cut(digests(docs, id_col, text_col).withColumn("_h", hash_of(F.col("_sha"))))
    # a table of its own: the joins below then read plain exchanges, whose hot partitions adaptive execution can split
    groups = cut(keyed.groupBy("_h").agg(F.min("_id").alias("_keep"), F.count("*").alias("_n")))
    odd = cut(unequal_members(docs, keyed, groups, id_col, text_col))
    out = keyed.join(groups, "_h")
    if odd.limit(1).count():  # a collision: the members that differ form groups by their bytes
        sha = F.sha2(F.col("_text").cast("binary"), 256)
        apart = odd.groupBy("_h", "_text").agg(F.min("_id").alias("_keep2"), F.count("*").alias("_n2")).select("_h", sha.alias("_sha"), "_keep2", "_n2")
        lost = odd.groupBy("_h").agg(F.count("*").alias("_lost"))
        out = out.join(apart, ["_h", "_sha"], "left").join(lost, "_h", "left")
        out = out.withColumn("_keep", F.when(F.col("_n2").isNull(), F.col("_keep")).otherwise(F.col("_keep2")))
        out = out.withColumn("_n", F.coalesce("_n2", F.col("_n") - F.coalesce("_lost", F.lit(0))))
    return out.select(F.col("_id").alias("doc_id"), F.col("_keep").alias("keep_id"), F.col("_n").alias("group_size"), F.col("_id").eqNullSafe(F.col("_keep")).alias("kept"), F.col("_sha").alias("text_sha256"), "_x")


def drop_exact_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``docs`` without the copies; of equal texts the row with the smallest id stays."""
    gone = exact_groups(docs, id_col, text_col).where(~F.col("kept")).select(F.col("doc_id").alias("_id"), "_x").distinct()
    return without(docs, cut(gone), id_col, text_col)
