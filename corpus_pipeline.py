"""The corpus pipeline: toxicity, line dedup, near-duplicate removal, personal data, packing.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as the next one's
docs.  All but the last return the columns of documents; their text and length are those after the stage's decisions.

Defined results: rows of null text stay (an empty text to every operator); of a group of near-duplicates the row of the smallest id
stays, of rows of equal id and text one, of different texts of one id each is judged for itself; an empty table gives an empty result at every stage; extra columns are carried along.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from minweave.llm import line_dedup, near_copies, packing, pii, toxicity
from minweave.llm.common import materialize, table
from minweave.llm.components import components
from minweave.llm.simhash_dedup import near_duplicates


def _measured(docs: DataFrame, columns: list[str]) -> DataFrame:
    """The columns of documents, n_chars as it now is."""
    if "n_chars" in columns:
        docs = docs.withColumn("n_chars", F.coalesce(F.length("text"), F.lit(0)).cast("long"))
    return docs.select(columns)


def toxicity_filter(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rejected documents go."""
    return toxicity.keep_clean(docs, table(spark, sf_dir, "labels"))


def line_dedup_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Lines with an earlier equal or near line go."""
    return _measured(line_dedup.dedup(docs), docs.columns)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays; groups are linked by fingerprints within 3 bits and by a Jaccard similarity of 0.8 over five-word shingles.

    Fingerprint groups are found by deletion variants; the five-word sets add the near copies whose fingerprints are further apart, and what either
    links is one group.  A document is a row's id and text together, so texts that share an id are judged each on its own.
    """
    keyed = docs.withColumn("__key", F.xxhash64("doc_id", "text"))
    texts = keyed.select("__key", "text")
    alike = near_duplicates(texts, "__key").select(F.col("doc_id").alias("u"), F.col("component_id").alias("v"))
    close = near_copies.near_copies(texts, "__key").select(F.col("doc_id").alias("u"), F.col("component_id").alias("v"))
    groups = components(alike.unionByName(close)).withColumnsRenamed({"node": "__key"})
    placed = keyed.select("__key", "doc_id").distinct().join(groups, "__key", "left").withColumn("component", F.coalesce("component", "__key"))
    first = placed.groupBy("component").agg(F.min(F.struct(F.col("doc_id").isNull().alias("unknown"), "doc_id", "__key")).alias("first"))
    kept = keyed.join(first.select("first.__key"), "__key", "left_semi")
    return kept.dropDuplicates(["__key"]).select(docs.columns)


def redact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Personal data gives way to the name of its kind."""
    return _measured(pii.redact(docs), docs.columns)


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their places in sequences."""
    from minweave import _tokenizer_assets

    return packing.pack(packing.pieces(docs, _tokenizer_assets.path("word_bpe_49k.json")))


STAGES = [
    ("toxicity", toxicity_filter),
    ("line_dedup", line_dedup_stage),
    ("simhash_near_dedup", near_dedup),
    ("pii", redact_stage),
    ("packing", packing_stage),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents."""
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
