"""A bounded sample of labelled documents, by hash of the id: the same rows whatever the partitioning."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def labelled_sample(docs: DataFrame, labels: DataFrame, most: int) -> DataFrame:
    """Rows (doc_id, text, labels' columns; of several labels of a document, the greatest) of about ``most`` labelled documents at most; its ids fit a broadcast by that bound."""
    named = labels.where("doc_id is not null").groupBy("doc_id").agg(*[F.max(c).alias(c) for c in labels.columns if c != "doc_id"])
    n = named.count()
    share = 1.0 if n <= most else 0.97 * most / n
    mark = F.pmod(F.xxhash64("doc_id", F.lit("sample")), F.lit(1 << 20))
    chosen = named.where(mark < int(share * (1 << 20))).orderBy(mark, "doc_id").limit(most)
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).where("text is not null").join(F.broadcast(chosen), "doc_id")
