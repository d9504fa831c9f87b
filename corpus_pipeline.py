"""The corpus pipeline: quality rules, near duplicates, benchmark decontamination, secrets, packing.

Every stage takes (spark, docs, sf_dir), works on all that the one before kept, and returns a
DataFrame; all but the last return the columns of documents. Between stages the rows are written as
Parquet into the shared folder and read again.

Defined results, of every stage: empty tables give empty tables; null and empty texts and null ids are kept by
all stages that don't judge them otherwise (quality scores a null text as an empty one); repeated rows are one group of
near duplicates, so one stays, but rows of null text all stay; ties fall as the operators define it; very long texts
are worked on whole; extra columns pass through up to the last stage, also where names differ by case only.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from fwdshift.llm.common import staged, table
from fwdshift.llm.decontaminate import drop_contaminated
from fwdshift.llm.neardup import drop_near_duplicates
from fwdshift.llm.packing import pack
from fwdshift.llm.quality import keep_good
from fwdshift.llm.secretscan import redact_secrets


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the trees reject go."""
    return keep_good(docs, table(spark, sf_dir, "labels"))


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays."""
    return drop_near_duplicates(docs)


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that contain a benchmark item go."""
    return drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Secrets are replaced in the text; no document goes."""
    return redact_secrets(docs)


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Bins of the pieces of every document left."""
    return pack(docs)


STAGES = [
    ("quality rules", quality),
    ("near duplicates", near_duplicates),
    ("benchmark decontamination", decontamination),
    ("secret scans", secrets),
    ("best-fit packing", packing),
]

#: trained trees and best-fit packing have no SQL; tests/llm compares run() with a brute-force version
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i + 1 < len(STAGES):
            docs = staged(docs, f"pipeline-{name.replace(' ', '-')}")
    return docs
