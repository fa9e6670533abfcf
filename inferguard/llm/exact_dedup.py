"""Exact dedup: skew-safe combining of equal normalised texts.

Three levels, each grouping by digest *and* full normalised content: rows of one task
(map-side), groups of a digest within a salt, and the winners of the salts. Copies of a
hot text shrink to one row per task before anything moves.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ASCII_SPACE, one_of_each, stored, text_rows

#: A group of more than one in so many rows is hot: there are fewer of them than this number, so they can be broadcast.
HOT = 1_000


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", salts: int = 8, hot: int = HOT) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256.

    Texts are equal when identical without ASCII white space; null counts as empty. The most
    code points of the original, then the smallest doc_id stays, a null doc_id last. Of rows that
    repeat doc_id and text one stays; of rows that repeat a doc_id the longest text. No rows: no
    rows. Other columns are not read.
    """
    return _members(docs, id_col, text_col, salts, hot).select("doc_id", "keep_id", "group_size", "kept", F.lower(F.hex("digest")).alias("text_sha256"))


def _members(docs: DataFrame, id_col: str, text_col: str, salts: int, hot: int) -> DataFrame:
    rows = (
        text_rows(docs, id_col, text_col)
        .select("doc_id", F.coalesce("text", F.lit("")).alias("raw"))
        .select("doc_id", F.length("raw").alias("size"), F.xxhash64("raw").alias("sig"), F.translate("raw", ASCII_SPACE, "").alias("content"))
        .select("doc_id", "size", "sig", "content", F.unhex(F.sha2("content", 256)).alias("digest"))
    )
    rank = F.struct((-F.col("size")).alias("short"), F.col("doc_id").isNull().alias("no_id"), "doc_id", "sig")
    salted = rows.groupBy("digest", "content", F.pmod(F.spark_partition_id(), F.lit(salts)).alias("salt")).agg(F.min(rank).alias("best"), F.count("*").alias("n"))
    winners = stored(
        salted.groupBy("digest", "content").agg(F.min("best").alias("best"), F.sum("n").alias("group_size"))
        .select("digest", F.xxhash64("content").alias("second"), F.col("best.doc_id").alias("keep_id"), F.col("best.sig").alias("keep_sig"), "group_size"),
        "winners",
    )
    total = winners.agg(F.sum("group_size")).first()[0] or 0
    many = winners.where(F.col("group_size") > F.lit(total // hot))
    # Content was compared above; the way back needs only what names a class. Members of a hot class meet
    # its winner by broadcast and go on under keys of their own, so no task gets a whole class.
    members = rows.select("doc_id", "sig", "digest", F.xxhash64("content").alias("second"))
    found = ["keep_id", "keep_sig", "group_size"]
    known = F.broadcast(many.select("digest", "second", *[F.col(c).alias(f"hot_{c}") for c in found]))
    near = members.join(known, ["digest", "second"], "left").withColumn("way", F.when(F.col("hot_group_size").isNull(), F.col("digest")).otherwise(F.unhex(F.hex(F.xxhash64("doc_id", "sig")))))
    far = winners.select(F.col("digest").alias("way"), "second", *found)
    every = near.join(far, ["way", "second"], "left")
    at_hot = F.col("hot_group_size").isNotNull()
    every = every.select("doc_id", "sig", "digest", *[F.when(at_hot, F.col(f"hot_{c}")).otherwise(F.col(c)).alias(c) for c in found])
    # Rows alike in id and text: counted, and one of them is the one that stays.
    alike = every.groupBy("doc_id", "sig", "digest", *found).agg(F.count("*").alias("n"))
    best = F.col("doc_id").eqNullSafe(F.col("keep_id")) & (F.col("sig") == F.col("keep_sig"))
    return alike.withColumn("nth", F.explode(F.sequence(F.lit(1), F.col("n").cast("int")))).withColumn("kept", best & (F.col("nth") == 1))


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, all columns: exactly one of each group of equal texts."""
    kept = _members(docs, id_col, text_col, 8, HOT).where("kept")
    return one_of_each(docs, kept.select("doc_id", "sig", "n"), id_col, text_col)
