"""A corpus from raw documents: known languages, one of each near-duplicate group, no benchmark passages, target weights, shards."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from hubspan.llm import contamination, language, mixing, sharding, simhash
from hubspan.scratch import clear, mark, stored

#: (name, function of (spark, docs, sf_dir)). All but the last return the columns of documents.
STAGES = [
    ("language_id", language.known_languages),
    ("near_dedup", simhash.keep_first),
    ("decontamination", contamination.clean),
    ("mixing", mixing.to_weights),
    ("sharding", sharding.into_shards),
]

#: The language classifier, the fingerprints and the label propagation are not for SQL; tests compare each stage with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each one's rows written as Parquet and read again for the next; what a stage has read is deleted once its rows are written."""
    docs, began = spark.read.parquet(f"{sf_dir}/documents.parquet"), mark()
    for name, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), name)
        clear(spark, began, but_last=1)
    return STAGES[-1][1](spark, docs, sf_dir)
