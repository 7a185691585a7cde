"""The training-data pipeline: five stages over documents.

Every stage is a function of (spark, docs, sf_dir) that returns a DataFrame; ``run`` writes each result to the shared folder and
rereads it as the next stage's documents.  All but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from triplegrid.llm import decontamination, mixing, near_dup, quality_classifier, token_shards
from triplegrid.llm.common import fresh_path


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier does not reject; learns on labels of rows outside the held-out fifth."""
    model = quality_classifier.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), ~quality_classifier.held_out())
    return quality_classifier.scored(docs, model).where(F.col("score") >= quality_classifier.THRESHOLD).select("_doc.*")


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate group (five-word shingles, similarity 0.8): that of the smallest id; rows without an id stay."""
    return near_dup.representatives(docs, words=5, percent=80).select(*docs.columns)


def decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of which less than a twentieth lies in benchmark windows."""
    found = decontamination.judged(decontamination.hits(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"), keep_text=True))
    return found.where(~F.col("contaminated")).select("key.*").select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents repeated as often as the mix takes them."""
    return mixing.repeated(mixing.mix(docs))


#: Pieces a generation that the encoder remembers: beside what earlier stages left in an executor there is room for fewer than alone.
REMEMBER = 100_000


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Per document, read back from the wavelet-matrix shards: doc_id, start, n_tokens, ids_crc32."""
    return token_shards.shards(spark, docs, remember=REMEMBER)


STAGES = [
    ("quality classifier", keep_quality),
    ("MinHash near-dedup", drop_near_duplicates),
    ("benchmark decontamination", decontaminate),
    ("mixing sources to target weights", mix_sources),
    ("token-ID / binary output", encode_tokens),
]

#: The classifier and the tokenizer are beyond SQL.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        path = fresh_path(spark, f"stage{k}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
