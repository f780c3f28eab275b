"""A corpus pipeline of five stages; each works on all that its predecessor kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from zoneroute.llm import bpe_prefix, chosen_path, decontam, pii_info, toxicity_nb
from zoneroute.llm.session_io import stored

STAGES = [
    ("toxicity", toxicity_nb.stage),
    ("near duplicates", chosen_path.stage),
    ("decontamination", decontam.stage),
    ("personal data", pii_info.stage),
    ("byte-level BPE", bpe_prefix.stage),
]

#: The first stage learns weights and the second joins by sampled paths, which SQL can't express; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of a folder; each result is written to the shared folder before the next stage reads it."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for number, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if number < len(STAGES) - 1 and not hasattr(docs, "_written"):
            docs = stored(docs, f"stage-{number}")
    return docs
