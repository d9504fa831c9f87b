"""State kept between rounds and updates: Parquet in the folder that all executors share."""

from __future__ import annotations

import os
import tempfile
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN: list[str] = []
COMPACT = 12  # updates after which a layered table is written anew


def shared_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session. Only a local session may lack it; it gets a folder of its own."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    master = spark.sparkContext.master
    if master != "local" and not master.startswith("local["):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not _OWN:
        _OWN.append("file://" + tempfile.mkdtemp(prefix="fwdshift-"))
    return _OWN[0]


def _folder(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/fwdshift-{spark.sparkContext.applicationId}"


def staged(df: DataFrame, label: str = "state") -> DataFrame:
    """Cut lineage by writing the rows and reading them back."""
    path = f"{_folder(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


LOCAL = 20_000  # rows of a difference that the driver hands around itself


def kept(df: DataFrame, label: str = "delta") -> DataFrame:
    """Cut the lineage of a difference: a small one becomes a local table, behind a check of its rows, which costs no files and
    lets the planner see that it is small or empty; a larger one is written like any state."""
    rows = df.limit(LOCAL + 1).toArrow()
    if rows.num_rows > LOCAL:
        return staged(df, label)
    out = df.sparkSession.createDataFrame(rows, df.schema)
    out._kept_rows = rows.num_rows  # known without a job
    return out


def is_empty(df: DataFrame) -> bool:
    n = getattr(df, "_kept_rows", None)
    return df.isEmpty() if n is None else n == 0


def clear(spark: SparkSession) -> None:
    """Delete all that this application staged; states and results not written elsewhere can't be read any more."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(_folder(spark))
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


@dataclass(frozen=True)
class Layered:
    """A state table as a written base and a log of what changed since: rows that replace those of their key, and keys that are gone.

    An update writes the log only, whose size follows the changes since the base was written; after `COMPACT`
    updates the base is written anew.
    """

    base: DataFrame
    key: tuple[str, ...]
    log: DataFrame | None = None  # base's columns and _live; a key that is gone has a row with _live false
    depth: int = 0

    def rows(self) -> DataFrame:
        if self.log is None:
            return self.base
        cols = self.base.columns
        return self.base.join(self.log.select(*self.key).distinct(), list(self.key), "left_anti").select(*cols).unionByName(self.log.where("_live").select(*cols))

    def replaced(self, touched: DataFrame, rows: DataFrame, label: str = "log") -> Layered:
        """All rows whose key is in `touched` go, `rows` come."""
        cols, types = self.base.columns, dict(self.base.dtypes)
        keys = touched.select(*self.key).distinct()
        gone = keys.select(*[F.col(c) if c in self.key else F.lit(None).cast(types[c]).alias(c) for c in cols], F.lit(False).alias("_live"))
        new = gone.unionByName(rows.select(*cols, F.lit(True).alias("_live")))
        if self.log is not None:
            new = self.log.join(keys, list(self.key), "left_anti").select(*cols, "_live").unionByName(new)
        out = Layered(self.base, self.key, kept(new, label), self.depth + 1)
        return out if out.depth < COMPACT else Layered(staged(out.rows(), label), self.key)


def save(df: DataFrame, name: str, ver: int, by: str | None = None) -> str:
    """Store version `ver` of a state table; an own folder a version, so that a rerun replaces it whole."""
    path = f"{shared_dir(df.sparkSession)}/{name}/ver={ver}"
    (df.write.mode("overwrite") if by is None else df.write.mode("overwrite").partitionBy(by)).parquet(path)
    return path


def load(spark: SparkSession, name: str, ver: int) -> DataFrame:
    return spark.read.parquet(f"{shared_dir(spark)}/{name}/ver={ver}")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(os.path.join(sf_dir, f"{name}.parquet"))


def tables(spark: SparkSession, sf_dir: str, *names: str) -> dict[str, DataFrame]:
    return {n: table(spark, sf_dir, n) for n in names}
