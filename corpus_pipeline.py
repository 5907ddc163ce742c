"""The training-data pipeline: quality, near-duplicates, repeated passages, benchmark decontamination, packing.

Every stage takes (spark, docs, sf_dir) and works on all that the stage before kept. All but the last
return the columns of ``documents``; the last returns the pieces of the packed sequences.

Stages act on rows, whatever their ids: a row without an id takes part under a number made of its text (above all
ids, see ``numbered``), rows that share an id are judged by their own texts, and of equal rows one stays. An empty table
gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from weft.llm.bayes_quality import quality
from weft.llm.bwt_dedup import remove_repeats
from weft.llm.common import forget, forget_since, made, shared_dir, stored, table
from weft.llm.decontaminate import clean_documents
from weft.llm.path_join import near_duplicate_classes
from weft.llm.tier_packing import pack

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def numbered() -> Column:
    """doc_id, or for rows without one a number from 2**62 up that equal texts share; ids of the tables are smaller."""
    return F.coalesce(F.col("doc_id").cast("long"), F.lit(1 << 62) + F.pmod(F.xxhash64("text"), F.lit(1 << 61)))


def digest(*columns: str) -> Column:
    return F.md5(F.concat_ws("|", *[F.when(F.col(c).isNull(), F.lit("n")).otherwise(F.concat(F.lit("v"), F.length(c).cast("string"), F.lit(":"), F.col(c).cast("string"))) for c in columns]))


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the quality model rejects go. The verdict depends on a row's text, source and lang alone."""
    rows = docs.withColumn("row_digest", digest("text", "source", "lang"))
    bad = quality(rows, table(spark, sf_dir, "labels"), keys=("row_digest",)).where("not keep").select("row_digest").distinct()
    return rows.join(bad, "row_digest", "left_anti").select(*COLUMNS)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each class of near-duplicates stays: the one with the least id (then text digest, lang, source, n_chars).
    Rows without words are in no class and stay."""
    rows = docs.withColumn("row_id", numbered()).withColumn("text_digest", digest("text"))
    found = near_duplicate_classes(rows.select(F.col("row_id").alias("doc_id"), "text", "text_digest"), keys=("text_digest",))
    named = stored(found.where("class_id is not null").groupBy(F.col("doc_id").alias("row_id"), "text_digest", "class_id").agg(F.count("*").alias("times")), "named", shared_dir(spark))
    first = named.groupBy("class_id").agg(F.min(F.struct("row_id", "text_digest")).alias("first"))
    chosen = first.select("first.row_id", "first.text_digest")
    kept = rows.join(named.join(chosen, ["row_id", "text_digest"], "left_anti").select("row_id", "text_digest"), ["row_id", "text_digest"], "left_anti")
    again = named.where("times > 1").join(chosen, ["row_id", "text_digest"], "left_semi").select("row_id", "text_digest")
    if again.isEmpty():
        return kept.select(*COLUMNS)
    # rows with the id and the text of the chosen one: the first of them
    least = F.min(F.struct("lang", "source", "n_chars", "doc_id", "text")).alias("row")
    several = kept.join(again, ["row_id", "text_digest"], "left_semi").groupBy("row_id", "text_digest").agg(least).select("row.*")
    return kept.join(again, ["row_id", "text_digest"], "left_anti").select(*COLUMNS).unionByName(several.select(*COLUMNS))


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Passages that an earlier document has are cut (a character that a passage cuts stays); a row of which nothing is left goes."""
    rows = docs.select(numbered().alias("doc_id"), "text", "lang", "source", F.col("doc_id").cast("long").alias("own_id"))
    out = remove_repeats(rows, texts=True, keep=("lang", "source", "own_id"))
    left = out.where((F.col("n_removed") == 0) | (F.trim("text") != ""))
    return left.select(F.col("own_id").alias("doc_id"), "text", "lang", "source", F.length("text").cast("long").alias("n_chars"))


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that hold a passage of the benchmark go."""
    return clean_documents(docs, table(spark, sf_dir, "benchmark")).select(*COLUMNS)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    from weft import _tokenizer_assets

    return pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("quality", keep_quality),
    ("near_duplicates", one_of_each_group),
    ("repeated_passages", cut_repeats),
    ("decontamination", decontaminate),
    ("packing", pack_sequences),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pieces of the packed sequences. What a stage wrote on its way goes when its result is written, and that when the next is."""
    where = shared_dir(spark)
    docs = table(spark, sf_dir, "documents")
    for k, (name, stage) in enumerate(STAGES):
        mark = len(made)
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs = stored(docs, name, where)
            forget_since(spark, mark)
            if k:
                forget(spark, where, STAGES[k - 1][0])
    return docs


#: No stage but the last can be told in SQL (trained model, sets of shingles, packing by a tokenizer): tested against brute force.
ORACLE_SQL = None
