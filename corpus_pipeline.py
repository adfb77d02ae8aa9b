"""From raw documents to packed training sequences, in five stages.

Every stage takes (spark, docs, sf_dir) and works on all that its predecessor
kept; its result is written and read again before the next one starts. All but
the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tierflow.llm import decontaminate, near_dup, packing, secret_scan, toxicity
from tierflow.llm.common import removed, scratch, table, written
from tierflow.llm.queries import fold


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents below the toxicity threshold; null and empty texts score 0 and stay."""
    net = toxicity.fit(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "labels"), ~fold(3, 1))
    name, taken = "score", {c.lower() for c in docs.columns}
    while name in taken:  # a column of the same name survives
        name = f"_{name}"
    return toxicity.score(docs, net, name).filter(F.col(name) < toxicity.THRESHOLD).drop(name)


def drop_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of least doc_id of each class of near duplicates. Null, empty and wordless texts are classes of their own and stay; rows without a doc_id stay; of rows that repeat doc_id and text one stays."""
    return near_dup.one_per_class(docs)


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item; null, empty and wordless texts hold none and stay. Repeated rows are judged each."""
    return decontaminate.decontaminated(docs, table(spark, sf_dir, "benchmark"))


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, secrets masked; null and empty texts stay as they are. Repeated rows are masked each."""
    return secret_scan.redact(docs)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row per piece of a packed sequence; null and empty texts are the end id alone. Repeated rows are packed each; no documents, no rows."""
    return packing.pack(docs)


STAGES = [("toxicity", drop_toxic), ("near_duplicates", drop_near_copies), ("decontamination", drop_benchmark), ("secrets", mask_secrets), ("packing", pack)]

# learned scores, similarity of shingles and tokens are beyond SQL
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The stages in turn on ``documents``, each written to the shared folder and read again; a stage's table goes when the next one's is there.

    Null, empty and repeated rows fare as the stages say. An empty table gives no rows.
    """
    docs, base, before = table(spark, sf_dir, "documents"), scratch(spark), None
    for i, (name, stage) in enumerate(STAGES):
        path = f"{base}/{i}-{name}"
        docs = written(stage(spark, docs, sf_dir), path)
        if before:
            removed(spark, before)
        before = path
    return docs
