"""The corpus pipeline: quality rules, near duplicates, repeated substrings, personal data, packing.

Each stage takes ``(spark, docs, sf_dir)``, works on all that its predecessor kept and returns the columns of
``documents``; the last one returns the pieces of the packed sequences.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from exemplar.llm.common import documents
from exemplar.llm.minmax_dedup import keep_one_of_each
from exemplar.llm.packing import pack_kept
from exemplar.llm.pii import replace_entities
from exemplar.llm.quality_rules import keep_good
from exemplar.llm.suffix_dedup import drop_repeats
from exemplar.storage import materialize


STAGES = [
    ("quality_rules", keep_good),
    ("near_duplicates", keep_one_of_each),
    ("repeated_substrings", drop_repeats),
    ("personal_data", replace_entities),
    ("packing", pack_kept),
]

#: Learned rules, hashing and packing have no SQL; tests hold the pipeline against its brute-force parts.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on ``documents``, each written as Parquet and read again as the next one's input."""
    docs = documents(spark, sf_dir)
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
