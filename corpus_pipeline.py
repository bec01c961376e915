"""The corpus pipeline: from raw documents to packed training sequences.

Each stage takes what the one before kept and returns documents with the same columns, the last one their packed pieces.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from pairweave.llm import mixing, packing, personal, quality, simhash
from pairweave.llm.common import apart, load, narrow, shared_folder, word_count, written_out
from pairweave.llm.queries import vocabulary


def row_key(docs: DataFrame) -> Column:
    """A row's own key, of all its columns: rows without an id or with a shared one are told apart, rows alike in all are not."""
    return F.xxhash64(*(f"`{f.name}`" for f in docs.schema.fields if not isinstance(f.dataType, T.MapType)))


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose quality score reaches 0.5; a document in doubt stays if it is more likely good than bad.

    The classifier is fitted on labelled documents of the input. Every row goes by its own text alone, whatever its id,
    in one pass without a shuffle.
    """
    model = quality.learn(docs, load(spark, sf_dir, "labels"))
    return quality.rate(docs, model, docs.columns, "__score").filter("__score >= 0.5").drop("__score")


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document, that of the smallest id, of each group of near copies: five-word shingles, similarity 0.8 or more.

    A document without an id stays only if none of its group has one. Of rows alike in all columns one stays.
    """
    keyed = docs.withColumn("__row", row_key(docs))
    named = keyed.select(F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", F.col("__row").alias("row")).alias("id"), "text")
    groups = simhash.near_copies(named, width=5, similarity=0.8, id_col="id")
    told = groups.groupBy(F.col("id.row").alias("__row")).agg(F.min(F.col("id") == F.col("component_id")).alias("__stays"), F.count("*").alias("__alike"))
    told = narrow(told.filter("not __stays or __alike > 1"))
    some, others = apart(keyed, told, "__row")
    out = others.unionByName(some.join(told, "__row", "left_anti"))
    alike = told.filter("__stays").select("__row")
    if not alike.isEmpty():
        out = out.unionByName(some.join(alike.hint("shuffle_hash"), "__row", "left_semi").dropDuplicates(["__row"]))
    return out.select(*docs.columns)


def mask_personal(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with personal data replaced by its kind; n_chars follows the text."""
    clean = personal.redact(docs, personal.train(personal.sample_texts(docs)))
    return clean.withColumn("n_chars", F.coalesce(F.length("text"), F.lit(0)).cast(docs.schema["n_chars"].dataType)).select(*docs.columns)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them; those that it leaves out go. Rows alike in all columns are taken as often as the mix takes them together."""
    keyed = docs.withColumn("__key", row_key(docs))
    taken = mixing.mix(keyed.withColumn("__size", word_count("text")), "__size", share=1.5, cap=2.0, weights=(5, 2, 1), id_col="__key")
    taken = taken.groupBy(F.col("doc_id").alias("__key")).agg(F.sum("copies").alias("__n"), F.count("*").alias("__alike"))
    taken = narrow(taken.filter("__n > 0"))
    out = keyed.join(taken, "__key")
    most = taken.filter("__alike > 1").agg(F.max("__n")).first()[0]
    if most:
        out = out.filter("__alike = 1").unionByName(out.filter("__alike > 1").dropDuplicates(["__key"]))
    return written_out(out, most or 0, "__n", "__at").select(*docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of the packed sequences. Repeated rows are packed each on their own."""
    return packing.pack(packing.pieces(docs, vocabulary("word_bpe_49k.json"), 4096, end_id=2), 4096)


STAGES = [("quality classifier", keep_good), ("simhash near-dedup", drop_copies), ("personal data", mask_personal), ("source mixing", mix), ("packing", pack)]

#: Models, random rounding and tokens are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; what a stage returns is written to the shared folder and read again."""
    folder, name = shared_folder(spark), spark.sql("select uuid()").first()[0]
    docs = load(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k < len(STAGES) - 1:
            docs.write.mode("overwrite").parquet(path := f"{folder}/pipeline-{name}/{k}")
            docs = spark.read.parquet(path)
    return docs
