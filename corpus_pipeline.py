"""From raw documents to token ids: five stages, each written as Parquet and read again by the next.

Every stage takes (spark, docs, sf_dir) and works on all that its predecessor kept. All but the last return the
columns of documents; the last returns what a trainer reads (doc_id, ids, n_pieces, score).
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from kgraph.llm import jaccard, mixing, pieces, quality, secrets
from kgraph.llm.common import keep, table

STAGES = [
    ("quality rules", quality.stage),  # rejected documents go
    ("n-gram Jaccard join", jaccard.stage),  # one document of each group of near copies stays
    ("secret scans", secrets.stage),  # secrets are masked
    ("source mix", mixing.stage),  # documents repeat or go, as their source's target says
    ("piece encoding", pieces.stage),  # texts become ids
]

#: Hash functions, regular-expression positions and the piece lattice can't be said in SQL; tests/llm holds run() against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents."""
    docs = table(spark, sf_dir, "documents")
    for number, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if number + 1 < len(STAGES):
            docs = keep(docs, f"stage{number}")
    return docs
