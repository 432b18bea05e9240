"""A corpus from raw documents to packed sequences: five stages, each written as Parquet and read back by the next."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from pathfold.llm.langid import keep_recognised
from pathfold.llm.mixing import repeat_by_weight
from pathfold.llm.packing import pack_stage
from pathfold.llm.setjoin import keep_one_of_each
from pathfold.llm.toxicity import drop_toxic
from pathfold.runtime import cut, load

STAGES = [
    ("toxicity", drop_toxic),
    ("language_id", keep_recognised),
    ("ngram_jaccard_join", keep_one_of_each),
    ("source_mixing", repeat_by_weight),
    ("packing", pack_stage),
]

#: Models, tokenisers and packing are beyond SQL; the stages are tested against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs, _ = cut(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
