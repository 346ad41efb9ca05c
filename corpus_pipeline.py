"""The corpus pipeline: toxicity, exact deduplication, near-deduplication, mixing, SentencePiece encoding.

Each stage takes (spark, docs, sf_dir) and works on all that the stage before kept; its result is written as Parquet and read
again as the next one's docs. The first two stages drop rows, the third keeps the document with the least id of each group,
the fourth repeats documents as the mix takes them, and the last returns every row of the mix with its piece ids.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from geobulk.llm import exact_dedup, mixing, pieces, sketch_dedup, toxicity
from geobulk.llm.common import materialise, table

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.ordinary(docs, table(spark, sf_dir, "labels"))


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return exact_dedup.deduplicate(docs)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return sketch_dedup.deduplicate(docs)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.sample(docs)


def encode_pieces(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    coded = pieces.encode(docs)
    n_units, ids = coded.columns[-2:]  # the names of what was added, whatever columns the documents bring
    return coded.select("doc_id", "source", "lang", F.col(n_units).alias("n_units"), F.size(ids).cast("long").alias("n_pieces"), F.col(ids).alias("ids"))


STAGES: list[tuple[str, Stage]] = [
    ("toxicity", drop_toxic),
    ("exact dedup", drop_copies),
    ("near dedup", drop_near_copies),
    ("mixing", mix_sources),
    ("sentencepiece", encode_pieces),
]

#: Class-conditional language models and lattices have no SQL form: the test holds every stage's rows against likelihoods by brute
#: force, the DuckDB answers of the stages' operators, and best paths over whole texts.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
