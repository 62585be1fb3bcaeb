"""Corpus preparation: each stage's rows are written as Parquet and read again as the next one's documents.

Near-dedup and mixing name rows by id and text, so that null and repeated ids are treated like any other.
Columns beyond those that a stage needs are carried through, whatever their names; empty tables give empty results.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from twoscan.llm import langid, mixing, pieces, similar, toxicity
from twoscan.llm.queries import tokenizer_path
from twoscan.session import sent_if_small, stage

#: Least share of a text's n-grams that its language must claim: texts of learned languages, mixed ones too, reach 0.4 on
#: the given tables, invented words of a related spelling 0.28, other alphabets next to 0.
LEAST_CLAIMED = 0.3
MOST_TOXIC = 0.7
#: Names of helper columns that no table uses.
A, B, C = "_pipeline_a", "_pipeline_b", "_pipeline_c"


def language_id(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Language ID: texts without letters, and those of whose n-grams no learned language claims enough, go.

    Null and empty texts have no letters. Very long texts are judged whole, repeated rows alike.
    """
    found = langid.predict(docs, langid.train(docs), names=(A, B, C))
    return found.where((F.col(A) != "und") & (F.col(C) >= LEAST_CLAIMED)).select(*docs.columns)


def toxicity_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Toxicity: documents that score ``MOST_TOXIC`` or more go; the labels of the input folder train the model.

    Every row is scored by its whole text alone, so repeated rows and null ids fare alike; without labels all stay.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = toxicity.train(toxicity.labelled(docs, labels))
    return toxicity.score(docs, model, name=A).where(F.col(A) < MOST_TOXIC).select(*docs.columns)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """SimHash near-dedup: of texts that share 0.8 or more of their 5-word shingles the one with the smallest id stays, once.

    Most texts are alone, so only the others' digests meet the documents. A text whose ids are all null goes after
    named ones; among equal ids the digest decides. Of rows that agree in id and text any one stays.
    """
    found = stage(similar.groups(docs), "groups")
    first = F.min(F.struct(F.col("least").isNull().alias("unnamed"), "least", "digest")).alias("first")
    one = found.groupBy("component").agg(first).select("component", F.col("first.digest").alias("stays"))
    judged = found.join(one, "component").withColumn("stays", F.col("digest") == F.col("stays")).where("NOT stays OR rows > 1")
    judged = sent_if_small(stage(judged.select(F.col("digest").alias(A), F.col("stays").alias(B), F.col("least").alias(C)), "judged"))
    keyed = docs.withColumn(A, similar.digest("text"))
    alone = keyed.join(judged, A, "left_anti")
    again = keyed.join(judged.where(B), A).where(F.col("doc_id").eqNullSafe(F.col(C))).dropDuplicates([A])
    return alone.select(*docs.columns).unionByName(again.select(*docs.columns))


def source_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Mixing: a document stands as often as its source's epochs say, once more if the drawn rest takes half of it.

    Texts without words take nothing of a budget and go; ties in key fall to the row's name.
    """
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    # Ids may be null or stand on several texts, so rows are named by id and text; near-dedup left each such pair once.
    keyed = docs.withColumn(A, F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(":"), F.hex(similar.digest("text"))))
    weights = sent_if_small(stage(mixing.quality_weights(labels).groupBy("doc_id").agg(F.max("weight").alias("weight")), "weights"))
    named = stage(keyed.select("doc_id", A).join(weights, "doc_id").select(A, "weight"), "named-weights")
    return mixing.repeats(keyed, named, id=A).select(*docs.columns)


def sentencepiece_ids(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """SentencePiece encoding and decoding: token ids of each row, with digests of the ids and of what they decode to.

    Null texts are encoded like empty ones, by the end id alone; no text is cut.
    """
    return pieces.encode_documents(docs, pieces.read_model(spark, tokenizer_path()))


STAGES = [
    ("language ID", language_id),
    ("toxicity", toxicity_filter),
    ("SimHash near-dedup", near_duplicates),
    ("mixing sources", source_mix),
    ("SentencePiece", sentencepiece_ids),
]

#: Classifiers, fingerprints and token ids have no SQL form; the tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, step in STAGES[:-1]:
        docs = stage(step(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
