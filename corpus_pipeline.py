"""From raw documents to token ids, in stages that each read what the one before has written.

Defined cases, in every stage: rows are told apart by id and text, so rows that share an id, or have none, are judged each by
its own text; a null text counts as empty, is clean, equals other empty ones, and has no tokens; texts are read whole; of equal
or near texts one row stays, by id, where a null id ranks below all others for exact copies and last for near ones; null languages and
sources are values of their own; columns besides those of documents are left out; an empty table gives no rows.
"""

from __future__ import annotations

from pagesieve import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from pagesieve.llm import block_names, byte_bpe, mixing, near_copies, toxicity
from pagesieve.storage import materialise

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 6: documents that it predicts to be toxic go."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    return toxicity.keep_clean(docs, labels).select(*COLUMNS)


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 8: of equal texts the document with the largest id stays."""
    return block_names.keep_one(docs).select(*COLUMNS)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 4 and minimum hashes for what it can't file: of near copies (0.8 of five-word shingles) the document with the smallest id stays."""
    return near_copies.keep_one(docs).select(*COLUMNS)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 2: documents are sampled to flatter shares of sources, languages and forms."""
    return mixing.sample(docs).select(*COLUMNS)


def encode_texts(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Operator 3: ids and digests of the ids and of what they decode to."""
    ranks = byte_bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
    return byte_bpe.decoded_digest(byte_bpe.encode(docs, ranks, _tokenizer_assets.PATTERN), ranks)


STAGES = [
    ("toxicity", drop_toxic),
    ("exact dedup", drop_copies),
    ("SimHash near-dedup", drop_near_copies),
    ("mixing sources to target weights", mix_sources),
    ("byte-level BPE encoding and decoding", encode_texts),
]

#: SQL can express neither the nearest labelled examples nor the raking.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
