"""A training-data pipeline over the documents table, stage by stage."""

from __future__ import annotations

from nested_boxes import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from nested_boxes.llm import decontaminate, language, minhash, packing, pseudonyms
from nested_boxes.llm.queries import DEMO_KEY
from nested_boxes.llm.textcore import everything, fresh, named, table


def known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of a language; texts without a letter go, and the label is the predicted one."""
    profiles = language.learn(docs.where(~language.held_out()))
    names = fresh(docs, "predicted"), fresh(docs, "score")
    known = language.identify(docs, profiles, names=names).where(named(names[0]) != "und")
    return known.select(*(named(names[0]).alias(c) if c == "lang" else named(c) for c in docs.columns))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return minhash.keep_one(docs)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.remove_leaks(docs, decontaminate.phrase_sets(table(spark, sf_dir, "benchmark")))


def private_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pseudonyms.hide_private(docs, DEMO_KEY, kinds_as=fresh(docs, "kinds")).select(*everything(docs))


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("language", known_language),
    ("near_duplicates", near_duplicates),
    ("decontamination", without_benchmark),
    ("private_data", private_data),
    ("packing", packed),
]

#: SQL can express neither the tokenizer nor the near duplicates.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written as Parquet in the checkpoint folder and read again; a stage's input goes when its output is there."""
    import uuid

    from nested_boxes.llm.textcore import remove_folder, shared_folder

    folder = f"{shared_folder(spark)}/pipeline-{uuid.uuid4().hex}"
    docs, before = table(spark, sf_dir, "documents"), None
    for number, (name, stage) in enumerate(STAGES):
        after = f"{folder}/{number}_{name}"
        stage(spark, docs, sf_dir).write.parquet(after)
        docs = spark.read.parquet(after)
        if before is not None:
            remove_folder(spark, before)
        before = after
    return docs
