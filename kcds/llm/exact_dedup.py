"""Exact duplicate removal by 128-bit content hash with a byte comparison inside every group."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from kcds.session import durable


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "min") -> DataFrame:
    """One row per input row: ``doc_id, keep_id, group_size, kept, text_sha256``.

    Rows are grouped by the 128-bit MD5 of the text and, inside each hash group, by the
    bytes themselves, so a hash collision never merges two texts.  ``keep`` names the
    survivor of a group: the smallest (``min``) or largest (``max``) id.

    * null text counts as the empty text; a null id is never the survivor of a group that
      has another id, and a group of null ids only keeps all of its rows (``keep_id`` null);
    * rows that repeat the same id and text are all counted in ``group_size`` and, when
      theirs is the surviving id, all marked ``kept``;
    * an empty table gives an empty result; further columns are ignored.

    Grouping is combined before the shuffle, so a text held by a third of all rows costs
    one row per map task, and rows find their group by a join of hashes (AQE may split a
    hot hash).  The texts cross the network once, at most one copy per task.
    """
    best = {"min": F.min, "max": F.max}[keep]
    text = F.coalesce(F.col(text_col), F.lit(""))
    keyed = docs.select(
        F.col(id_col).cast("long").alias("doc_id"),
        F.unhex(F.md5(text)).alias("h128"),
        F.sha2(text, 256).alias("text_sha256"),
        text.alias("text"),
    )
    by_bytes = keyed.groupBy("h128", "text_sha256", "text").agg(best("doc_id").alias("keep_id"), F.count("*").alias("group_size"))
    groups = durable(
        by_bytes.groupBy("h128", "text_sha256").agg(
            F.count("*").alias("n_texts"), best("keep_id").alias("keep_id"), F.sum("group_size").alias("group_size")
        )
    )
    rows = keyed.select("doc_id", "h128", "text_sha256")
    if groups.where("n_texts > 1").isEmpty():
        out = rows.join(groups.drop("n_texts"), ["h128", "text_sha256"])
    else:  # two texts share both hashes: let the bytes decide
        out = keyed.join(by_bytes, ["h128", "text_sha256", "text"])
    return out.select("doc_id", "keep_id", "group_size", _kept().alias("kept"), "text_sha256")


def _kept() -> Column:
    return F.col("doc_id").eqNullSafe(F.col("keep_id"))


def drop_exact_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", keep: str = "min") -> DataFrame:
    """One row of ``docs`` for each distinct text; its columns are unchanged.

    The row with the smallest (``max``: largest) id stays, one with a null id only where no other
    holds the text; of rows that repeat id and text the one whose other columns come first stays.
    Null and empty texts are equal.  An id that stands on several texts keeps each of them.

    Rows are ranked within (MD5, text), so bytes decide; every map task hands on at most its own
    best row of a group, so a text held by a third of all rows costs one row a task.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("row"), F.unhex(F.md5(text)).alias("h128"), text.alias("text"), F.col(id_col).cast("long").alias("id"))
    others = F.to_json(F.struct(*[F.col("row")[c] for c in docs.columns if c != text_col])) if len(docs.columns) > 1 else F.lit("")
    first = F.col("id").asc_nulls_last() if keep == "min" else F.col("id").desc_nulls_last()
    order = Window.partitionBy("h128", "text").orderBy(first, others)
    return rows.withColumn("place", F.row_number().over(order)).where("place = 1").select("row.*")


def op1_exact_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return exact_dedup(docs, keep="max")


ORACLE = """
SELECT doc_id,
       max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS keep_id,
       count(*) OVER (PARTITION BY coalesce(text, '')) AS group_size,
       doc_id = max(doc_id) OVER (PARTITION BY coalesce(text, '')) AS kept,
       sha256(coalesce(text, '')) AS text_sha256
FROM documents
"""
