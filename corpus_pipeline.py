"""From raw documents to packed sequences: five stages, each written and read again.

Language identification drops what it rejects, exact dedup and the Jaccard join
leave one document of each group, suffix-array dedup cuts repeated passages, and
packing turns what is left into sequences.

A stage takes ``(spark, docs, sf_dir)`` and works on all that its predecessor kept.
All but the last return the columns of ``documents``.

Defined cases: null texts have no language and go in the first stage. Rows with a
null identifier are kept by the filters (nothing is known against them), unless an equal
text with an identifier stays. Empty tables run through to an empty result. Columns
beyond those of ``documents`` are carried along, whatever their names.

Each stage keeps only its decision, identifiers or byte ranges, and deletes what it
wrote on the way; texts move but where they are cut.
"""

from __future__ import annotations

from coupled_spark import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.llm.common import materialise, plain, settle, table, without_ids
from coupled_spark.llm.exact_dedup import drop_copies
from coupled_spark.llm.jaccard import jaccard_components
from coupled_spark.llm.language import identify
from coupled_spark.llm.packing import pack
from coupled_spark.llm.substring import remove_repeats


def language_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that language identification does not reject."""
    rejected = settle(lambda: identify(docs).filter("rejected").select("doc_id"), "rejected")
    return without_ids(docs, rejected)


def exact_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts the document with the largest identifier."""
    return drop_copies(docs)


def jaccard_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of linked documents the one with the smallest identifier."""
    linked = settle(lambda: jaccard_components(docs).filter("doc_id <> component_id").select("doc_id"), "linked")
    return without_ids(docs, linked)


#: Passages of over 50 words are to go. Of 51 words in a row in the documents, 1 in 100 takes less than 250 bytes (English) or
#: 275 (Spanish), the middle one 305 to 341; the shortest benchmark passage of over 50 words has 271.
PASSAGE_BYTES = 256


def substring_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without repeated passages of ``PASSAGE_BYTES`` or more, at whole characters; ``n_chars`` follows the text."""
    cut = remove_repeats(docs, length=PASSAGE_BYTES)
    return cut.withColumn("n_chars", F.length("text").cast("long")).select(*plain(docs.columns))


def packing_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Power-of-two pieces of the documents that are left."""
    return pack(docs, _tokenizer_assets.path("word_bpe_49k.json"))


STAGES = [
    ("language_id", language_stage),
    ("exact_dedup", exact_stage),
    ("jaccard_join", jaccard_stage),
    ("suffix_array_dedup", substring_stage),
    ("packing", packing_stage),
]

#: The first, third and fourth stage learn or iterate: SQL has no words for them.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES:
        docs = materialise(stage(spark, docs, sf_dir), name)
    return docs
