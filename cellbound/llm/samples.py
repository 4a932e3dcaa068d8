"""Bounded samples of rows for fitting classifiers, by hash of the id."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cellbound.llm.common import crc_fold, text_of


def spot(column) -> F.Column:
    """A number in [0, 1) that depends on the id alone."""
    return F.pmod(F.xxhash64(F.lit("sample"), column), F.lit(1 << 30)) / F.lit(float(1 << 30))


def one_label(labels: DataFrame, label: str, modulus: int, held: int) -> DataFrame:
    """(doc_id, y): one label of each id outside the held-out fold; ids and labels that are null are left out."""
    rows = labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & (crc_fold(F.col("doc_id"), modulus) != held))
    return rows.groupBy("doc_id").agg(F.max(F.col(label).cast("int")).alias("y"))


def labelled_texts(documents: DataFrame, labels: DataFrame, label: str, modulus: int, held: int, bound: int) -> DataFrame:
    """(doc_id, y, text) of about ``bound`` labelled ids outside the held-out fold."""
    own = one_label(labels, label, modulus, held)
    n = own.count()
    share = min(1.0, bound / max(n, 1))
    some = F.broadcast(own.where(spot("doc_id") < share))  # about ``bound`` ids and labels
    rows = documents.where(spot("doc_id") < share).select("doc_id", text_of(documents).alias("text"))
    return rows.join(some, "doc_id")


def any_texts(documents: DataFrame, labels: DataFrame, label: str, modulus: int, held: int, bound: int) -> DataFrame:
    """(doc_id, y, text) of about ``bound`` documents outside the held-out fold; y is null where there is no label."""
    n = documents.count()
    share = min(1.0, bound / max(n, 1))
    own = one_label(labels, label, modulus, held)
    some = F.broadcast(own.where(spot("doc_id") < share))  # labels of the sampled ids
    rows = documents.where((spot("doc_id") < share) & (crc_fold(F.col("doc_id"), modulus) != held)).select("doc_id", text_of(documents).alias("text"))
    return rows.join(some, "doc_id", "left")
