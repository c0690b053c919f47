"""From raw documents to packed sequences: quality rules, near-duplicates, repeated spans, mixing, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame; its result is written as Parquet into the shared folder and reread
as the next one's docs.  All stages but the last return the columns of documents.
"""

from graphchunk.llm.mixing import mixing_stage
from graphchunk.llm.near_dups import near_dup_stage
from graphchunk.llm.packing import packing_stage
from graphchunk.llm.quality_rules import quality_stage
from graphchunk.llm.substring_dedup import dedup_stage
from graphchunk.plans.storage import materialise

STAGES = [
    ("quality_rules", quality_stage),
    ("near_duplicates", near_dup_stage),
    ("substring_dedup", dedup_stage),
    ("source_mix", mixing_stage),
    ("pattern_packing", packing_stage),
]

#: Robust estimates, similarity groups and packing are beyond SQL; tests compare the stages with brute force.
ORACLE_SQL = None


def run(spark, sf_dir):
    """The whole pipeline over the documents of ``sf_dir``."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = materialise(docs, f"stage-{name}")
    return docs
