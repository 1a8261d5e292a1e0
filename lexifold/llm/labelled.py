"""A bounded, repeatable sample of labelled documents for fitting classifiers."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .shared import text_or_empty

#: Labelled documents of each class that a classifier is fitted on, at most.
PER_CLASS = 3000


def fold(folds: int, name: str = "doc_id") -> Column:
    """Remainder of crc32 of the id as text; a null id has the fold of the empty text."""
    return F.crc32(F.coalesce(F.col(name).cast("string"), F.lit("")).cast("binary")) % folds


def sample(docs: DataFrame, labels: DataFrame, column: str, folds: int, held_out: int, per_class: int = PER_CLASS) -> DataFrame:
    """(text, y) of at most ``per_class`` ids of each class outside the held-out fold.

    The ids of smallest hash are taken, so reruns agree.  An id with several labels has the
    largest; null labels and null ids are passed over.
    """
    own = labels.where(F.col(column).isNotNull() & F.col("doc_id").isNotNull() & (fold(folds) != held_out))
    own = own.groupBy("doc_id").agg(F.max(F.when(F.col(column) > 0, 1).otherwise(0)).alias("y"))
    parts = [own.where(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(per_class) for y in (0, 1)]
    few = F.broadcast(parts[0].unionByName(parts[1]))  # 2 * per_class rows at most
    return docs.select("doc_id", text_or_empty().alias("text")).join(few, "doc_id").select("text", "y")
