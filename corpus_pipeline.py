"""A corpus pipeline out of the training-data operators: documents in, packed token sequences out.

Each stage takes (spark, docs, sf_dir), works on all its predecessor kept and returns a DataFrame that
is written as Parquet and read again as the next stage's docs. All but the last return the columns of
documents. Texts are cut nowhere before the last stage.

Defined results: null and empty texts are scored as one empty line, have no near duplicates, match no
benchmark item and are packed as one end token; rows without a doc_id, or that share one with another text,
are documents of their own; rows that repeat doc_id and text are one document; an empty table gives an empty
one at every stage; further columns, whatever their names, pass through all stages but the last.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from path_by_example.llm.decontamination import without_contamination
from path_by_example.llm.line_crf import fit_from, with_quality
from path_by_example.llm.minhash import near_duplicates
from path_by_example.llm.packing import packed_documents
from path_by_example.llm.storage import free_name, table, written
from path_by_example.llm.surrogates import surrogate_key, with_surrogates


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose lines are good by the line model, learned from labelled rows of the input."""
    model = fit_from(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
    score = free_name(docs, "score")
    return with_quality(docs, model, score=score).filter(F.col(score) >= 0.5).drop(score)


def with_row_keys(docs: DataFrame, key: str) -> DataFrame:
    """``docs`` with a column that is equal for rows of equal doc_id and text only.

    It is the doc_id; texts beyond the first of one doc_id, and texts without one, get numbers above all ids.
    """
    digest, number = free_name(docs, "digest"), free_name(docs, "number")
    named = docs.withColumn(digest, F.md5(F.coalesce(F.col("text"), F.lit(""))))
    each = written(named.select("doc_id", digest).distinct(), "texts")
    first = each.filter("doc_id is not null").groupBy("doc_id").agg(F.min(digest).alias("_first"), F.count(F.lit(1)).alias("_n")).filter("_n > 1")
    more = each.join(first, "doc_id").filter(F.col(digest) != F.col("_first")).select("doc_id", digest).unionByName(each.filter("doc_id is null"))
    top = max(0, each.agg(F.max("doc_id")).first()[0] or 0)
    numbered = written(more.withColumn(number, F.lit(top + 1) + F.monotonically_increasing_id()), "numbers")
    right = numbered.select(F.col("doc_id").alias("_id"), F.col(digest).alias("_digest"), number)
    met = named.join(right, named["doc_id"].eqNullSafe(right["_id"]) & (named[digest] == right["_digest"]), "left")
    return met.select(*docs.columns, F.coalesce(F.col(number), named["doc_id"].cast("long")).alias(key))


def keep_one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of every near-duplicate group, that of the smallest doc_id: five-word shingles, similarity 0.8.

    Rows that share doc_id and text are one document, of which one row stays; rows that share a doc_id alone,
    or have none, are documents of their own.
    """
    key, copy = free_name(docs, "key"), free_name(docs, "copy")
    keyed = written(with_row_keys(docs, key), "keyed")
    groups = written(near_duplicates(keyed.select(F.col(key).alias("doc_id"), "text"), size=5, percent=80), "groups")
    kept = groups.filter("kept").select(F.col("doc_id").alias(key)).distinct()
    rest = [F.col(c) for c, t in docs.dtypes if c not in ("doc_id", "text") and "map<" not in t and "variant" not in t]
    first = Window.partitionBy(key).orderBy(*(rest or [F.lit(0)]))
    return keyed.join(kept, key, "left_semi").withColumn(copy, F.row_number().over(first)).filter(F.col(copy) == 1).select(docs.columns)


def drop_benchmarks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return without_contamination(docs, table(spark, sf_dir, "benchmark"))


def replace_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """n_chars follows the new text."""
    rewritten = with_surrogates(docs, surrogate_key(spark))
    return rewritten.withColumn("n_chars", F.char_length("text").cast("long")) if "n_chars" in docs.columns else rewritten


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packed_documents(docs)


STAGES = [
    ("quality", keep_good),
    ("near_duplicates", keep_one_of_each),
    ("decontamination", drop_benchmarks),
    ("personal_data", replace_personal_data),
    ("packing", pack_sequences),
]

#: The line model, the latent space and the surrogates can't be written in SQL; operators are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = written(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
