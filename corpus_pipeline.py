"""A corpus pipeline of five stages, each one operator of ``extentflow.llm`` over all that its predecessor kept.

A stage is a function of (spark, docs, sf_dir). Its result is written as Parquet and read again as the next stage's docs; all but the
last return the columns of ``documents``. Stages: toxic documents go; later copies of repeated line runs are cut out;
one document of each near-duplicate group stays; sources are repeated to their target weights; what is left is packed.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from extentflow.llm import linededup, mixing, packing, simhash, toxicity
from extentflow.llm.common import discard, scratch, table
from extentflow.llm.queries import tokenizer_path

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of an expected severity of ``toxicity.REJECT_AT`` or more go; null and empty texts stay. Columns of ``documents`` only, also below."""
    model = toxicity.fit(docs, table(spark, sf_dir, "labels"))
    return toxicity.drop_toxic(docs, model).select(*COLUMNS)


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines of later copies of runs of at least ``linededup.MIN_WORDS`` words are cut out of the texts; every row stays, n_chars as it was."""
    return linededup.dedup_lines(docs).select(*COLUMNS)


def dedup_near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of texts linked by SimHash, at 2 or fewer differing bits, or by sets of five-word shingles alike at 0.8 or more; rows without an id stay."""
    return simhash.keep_one(docs, similarity=0.8).select(*COLUMNS)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Each document as many times as a Poisson distribution with its source's rate says, none included, in global hash order."""
    return mixing.mix(docs).select(*COLUMNS)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of token sequences of up to 4096 ids; a null text is empty and has its end id only."""
    return packing.pack(docs, tokenizer_path())


STAGES = [
    ("toxicity", drop_toxic),
    ("line dedup", dedup_lines),
    ("near duplicates", dedup_near),
    ("mixing", mix_sources),
    ("packing", pack),
]

ORACLE_SQL = None  # model, fingerprints and tokenizer have no SQL form; tests hold each stage against brute force


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on ``documents``; each result but the last is written, and deleted once the next one is."""
    docs, written = table(spark, sf_dir, "documents"), []
    for name, stage in STAGES[:-1]:
        docs = scratch(stage(spark, docs, sf_dir), name.replace(" ", "-"))
        discard(*written)
        written = [docs]
    return STAGES[-1][1](spark, docs, sf_dir)
