"""A training corpus made from ``documents``: five stages, each written and read again by whoever runs them.

The toxicity stage drops documents that its model rejects, line dedup rewrites texts, near-dedup keeps
one document of each group (shingles of five words, similarity 0.8), decontamination drops documents
that hold a window of a benchmark item, and the last stage returns ids and decoded texts.

Defined results: a null text counts as empty, is scored by the model's bias and passes the other stages as it is. A null
or repeated doc_id stands for its own row: of equal rows near-dedup keeps one. Ties between ids cannot arise, as
the smallest id and then the text decide. An empty table passes every stage as an empty table.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from corecomm.llm import line_dedup, minmax, phrase_index, pieces, toxicity
from corecomm.llm.queries import model_file
from corecomm.plans.scratch import discard, kept, materialise, scope


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    model = toxicity.fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return toxicity.score_texts(docs, model).where(F.col("predicted") == 0).select(*docs.columns)


def drop_shared_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return line_dedup.dedup_lines(docs).withColumn("n_chars", F.length("text").cast("long")).select(*docs.columns)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return minmax.keep_one(docs, percent=80, shingle=5)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return phrase_index.without_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    done = pieces.encode_decode(docs, model_file())
    return done.select("doc_id", "lang", "source", (F.octet_length("ids") / 4).cast("long").alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [("toxicity", drop_toxic), ("line dedup", drop_shared_lines), ("near-dedup", drop_near_copies), ("decontamination", drop_contaminated), ("encoding", encode)]

#: The model of the first stage and the encoder of the last one are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (name, stage) in enumerate(STAGES):
        if i == len(STAGES) - 1:
            return stage(spark, docs, sf_dir)
        with scope():  # what a stage has written on its way goes when its result is there
            after = kept(materialise(stage(spark, docs, sf_dir), name.replace(" ", "-")))
        discard(docs)
        docs = after
    return docs
