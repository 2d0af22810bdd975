"""A corpus pipeline of five stages over ``documents``, each calling one operator of the subpackage ``llm``.

Every stage takes (spark, docs, sf_dir) and works on all rows its predecessor
kept; all but the last return the columns of ``documents``, and the mixing stage
the place of each document in the mix besides.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from geoindex.llm import jaccard, langid, mixing, packing, toxicity
from geoindex.llm.common import materialise, read_table
from geoindex.llm.queries import vocabulary_path

#: near-duplicate settings of the third stage: words of a shingle, similarity in hundredths
SHINGLE_WORDS, SIMILAR_PERCENT = 5, 80
#: column that carries the mixing stage's decision to the packs
MIX_PLACE = "mix_place"


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents predicted toxic go."""
    return toxicity.keep_clean(docs, read_table(spark, sf_dir, "labels"))


def keep_known_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents of no determined language, or surely of another one than declared, go."""
    return langid.keep_identified(docs)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of every group of linked documents the one with the smallest doc_id stays."""
    return jaccard.keep_representatives(docs, SHINGLE_WORDS, SIMILAR_PERCENT)


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, stored in the order of the mix, with their place in it."""
    return mixing.in_mixed_order(docs, MIX_PLACE)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Best-fit packing of what is left, in the order of the mix."""
    return packing.pack_in_order(docs, vocabulary_path(), MIX_PLACE)


STAGES = [
    ("toxicity", drop_toxic),
    ("language ID", keep_known_language),
    ("n-gram Jaccard join", drop_near_duplicates),
    ("mixing sources to target weights", mix),
    ("best-fit packing", pack),
]
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Apply the stages to ``documents``; each result is written as Parquet and read again."""
    docs = read_table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), name.replace(" ", "-"))
    return STAGES[-1][1](spark, docs, sf_dir)
