"""Exact deduplication by a tree-merge of sorted digest runs; DataFrame functions only.

Every input partition becomes a run: one row per distinct text with its digest, the
largest document id and the number of copies. A round sends ``fan_in`` runs to one place
(run number divided by the fan-in: a binomial tree of that order), spread by the first
digest digits, so the last round is as parallel as the first. There the rows are put in
digest order, the largest id first, and the head of each text's rows survives with the sum
of their copies. A text meets at most ``fan_in`` rows of itself in a merge, as a run holds
it once, however many copies exist. Two rows are merged only if SHA-256, byte length and a
second 64-bit hash all agree; texts themselves do not move.

Results for special inputs: null text counts as empty; an empty table gives no rows;
rows that repeat one doc_id are one document and share ``kept``; a group of only null
ids has a null ``keep_id`` and its rows are kept; further columns are ignored.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from hdvec.llm.common import join_hot, materialise

KEY = ["text_sha256", "n_bytes", "check64"]


def normal(text: Column) -> Column:
    return F.translate(F.coalesce(text, F.lit("")), string.ascii_uppercase, string.ascii_lowercase)


def digests(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: id, digest of the text with A-Z lower-cased, length, second hash, run."""
    return docs.select(F.col(id_col).alias("doc_id"), normal(F.col(text_col)).alias("norm")).select(
        "doc_id",
        F.sha2(F.col("norm").cast("binary"), 256).alias("text_sha256"),
        F.octet_length("norm").cast("long").alias("n_bytes"),
        F.xxhash64("norm").alias("check64"),
        F.spark_partition_id().alias("run"),
    )


def merge_runs(rows: DataFrame, fan_in: int = 8) -> DataFrame:
    """(key columns, keep_id, group_size) of all rows, by rounds of merging sorted runs."""
    n_runs = (rows.agg(F.max("run")).first()[0] or 0) + 1
    slot = F.substring("text_sha256", 1, 3).alias("slot")
    runs = rows.groupBy("run", slot, *KEY).agg(F.max("doc_id").alias("keep_id"), F.count(F.lit(1)).alias("group_size"))
    same = Window.partitionBy("run", "slot", *KEY)
    while True:
        sent = runs.withColumn("run", F.expr(f"run div {fan_in}").cast("int")).repartition("run", "slot")
        merged = sent.withColumns({"nth": F.row_number().over(same.orderBy(F.desc_nulls_last("keep_id"))), "group_size": F.sum("group_size").over(same.orderBy(F.desc_nulls_last("keep_id")).rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))})
        runs = merged.where("nth = 1").drop("nth")
        n_runs = -(-n_runs // fan_in)
        if n_runs == 1:
            return runs.select(*KEY, "keep_id", "group_size")


def exact_dedup(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", fan_in: int = 8) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 for every row of ``docs``."""
    rows = materialise(digests(docs, id_col, text_col), "digests")
    groups = materialise(merge_runs(rows, fan_in), "groups")
    return join_hot(rows, groups, KEY, "group_size").select(
        "doc_id", "keep_id", "group_size", F.expr("doc_id <=> keep_id").alias("kept"), "text_sha256"
    )


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that exact_dedup keeps, columns as they are.

    A row goes by its id and its text, so a row with a null or repeated id never takes another text with it.
    """
    dropped = exact_dedup(docs).where(~F.col("kept")).select(F.col("doc_id").alias("_id"), F.col("text_sha256").alias("_sha")).distinct()
    same_text = F.sha2(normal(docs["text"]).cast("binary"), 256) == dropped["_sha"]
    return docs.join(dropped, docs["doc_id"].eqNullSafe(dropped["_id"]) & same_text, "left_anti")
