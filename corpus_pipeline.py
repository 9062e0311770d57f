"""From documents to token ids: toxic texts go, one of each group of near copies stays, personal data is masked, sources
are mixed to their weights, and the mix is encoded.

Each stage takes (spark, docs, sf_dir) and works on all that the one before it kept; all but the last return the columns
of ``documents``. No stage samples or cuts texts. SQL cannot express the stages; tests hold them against brute force.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from procnet.llm import bpe, minhash, mixing, pii, toxicity
from procnet.llm.queries import table, tokenizer_path
from procnet.ship import checkpoints, ship


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that the classifier does not reject; labels are learnt from the corpus' own training fold."""
    ready(spark)
    labels = table(spark, sf_dir, "labels").where(~toxicity.held_out(F.col("doc_id")))
    return toxicity.keep_clean(docs, *toxicity.fit(docs, labels))


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ready(spark)
    return minhash.keep_one(docs, words=5, similarity=0.8)


def mask_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ready(spark)
    return pii.redact(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    ready(spark)
    return mixing.take(docs)


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row per document taken, repeats included, with its ids and their digests."""
    ready(spark)
    return bpe.encode(docs, tokenizer_path(), with_ids=True)


STAGES = [
    ("toxicity", drop_toxic),
    ("near duplicates", drop_near_copies),
    ("personal data", mask_personal_data),
    ("source mix", mix_sources),
    ("byte pair encoding", encode),
]
ORACLE_SQL = None


def ready(spark: SparkSession) -> None:
    ship(spark)
    checkpoints(spark)


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages in turn; each one's rows are written to the shared checkpoint folder and read again."""
    ready(spark)
    folder = f"{spark.sparkContext.getCheckpointDir()}/pipeline-{uuid.uuid4().hex}"
    docs = table(spark, sf_dir, "documents")
    for i, (_, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{folder}/{i}")
        docs = spark.read.parquet(f"{folder}/{i}")
    return docs
