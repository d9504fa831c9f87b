"""Shared plumbing: column picking that survives clashing names, the shared folder, cut lineage."""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_OWN: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir. Only a local session may lack it; it gets one of its own."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not _OWN:
        _OWN.append("file://" + tempfile.mkdtemp(prefix="shared-"))
    return _OWN[0]


def _folder(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/corpus-{spark.sparkContext.applicationId}"


CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def staged(df: DataFrame, label: str, clean: bool = False) -> DataFrame:
    """Cut lineage: write `df` as Parquet into the shared folder and read it back. Names may differ by case only.

    clean: the shuffle files behind `df` are large and go once it is written. That is a setting, so the
    write runs in a clone of the session; jobs beside it keep theirs.
    """
    spark = df.sparkSession
    path = f"{_folder(spark)}/{label}-{uuid.uuid4().hex}"
    flat = positional(df)
    if clean:
        own = spark._jsparkSession.cloneSession()
        own.conf().set(CLEANUP, "true")
        spark._jvm.org.apache.spark.sql.classic.Dataset.ofRows(own, flat._jdf.queryExecution().analyzed()).write().parquet(path)
    else:
        flat.write.parquet(path)
    return spark.read.schema(flat.schema).parquet(path).toDF(*df.columns)


def clear(spark: SparkSession) -> None:
    """Delete all that this application staged; results not written yet can't be read any more."""
    path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(_folder(spark))
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(os.path.join(sf_dir, f"{name}.parquet"))


def positional(df: DataFrame) -> DataFrame:
    """The same rows with columns c0, c1, ...: no name can clash or differ by case only."""
    return df.toDF(*[f"c{i}" for i in range(len(df.columns))])


def pick(df: DataFrame, *names: str) -> DataFrame:
    """Only `names` (exact case first, then any case), whatever other columns there are."""
    at = []
    for name in names:
        same = [i for i, c in enumerate(df.columns) if c == name] or [i for i, c in enumerate(df.columns) if c.lower() == name.lower()]
        if not same:
            raise ValueError(f"no column {name} among {df.columns}")
        at.append((same[0], name))
    return positional(df).select(*[F.col(f"c{i}").alias(name) for i, name in at])


def pick_docs(df: DataFrame, *more: str) -> DataFrame:
    """doc_id as BIGINT and text as STRING (and `more`), nothing else."""
    return pick(df, "doc_id", "text", *more).withColumns({"doc_id": F.col("doc_id").cast("bigint"), "text": F.col("text").cast("string")})


def transform_rows(df: DataFrame, change: Callable[[dict[str, Column]], tuple[dict[str, Column], Column | None]]) -> DataFrame:
    """Rewrite or filter whole rows in place, keeping every column and its name.

    `change` gets the columns doc_id, text, n_chars (those that exist) and returns
    replacements by name and a keep condition.
    """
    names = list(df.columns)
    where = {n: next((i for i, c in enumerate(names) if c == n), next((i for i, c in enumerate(names) if c.lower() == n), None)) for n in ("doc_id", "text", "n_chars")}
    flat = positional(df)
    have = {n: F.col(f"c{i}") for n, i in where.items() if i is not None}
    replace, keep = change(have)
    out = flat
    if replace:
        out = out.withColumns({f"x{n}": e for n, e in replace.items()})
    if keep is not None:
        out = out.withColumn("xkeep", keep).where("xkeep")
    cols = []
    for i, c in enumerate(names):
        name = next((n for n, k in where.items() if k == i and n in replace), None)
        cols.append(F.col(f"x{name}" if name else f"c{i}"))
    return out.select(*cols).toDF(*names)


def arrow_rows(batch_fn: Callable[[dict[str, list]], dict[str, list]], schema: pa.Schema):
    """A mapInArrow function from a function over column lists."""

    def run(batches):
        for b in batches:
            out = batch_fn({n: b.column(i).to_pylist() for i, n in enumerate(b.schema.names)})
            if out is not None:
                yield pa.RecordBatch.from_arrays([pa.array(out[f.name], type=f.type) for f in schema], schema=schema)

    return run


def sample_labelled(docs: DataFrame, labels: DataFrame, label: str, rows: int, more: tuple[str, ...] = ()) -> DataFrame:
    """At most `rows` labelled documents, the ones of least hash: (doc_id, text, y, and y_<name> for `more` labels).

    The bound is the documented size of the training sample; nulls in doc_id or the label are left
    out. One row is kept per doc_id, so repeated rows can't tilt the sample.
    """
    names = {"y": label} | {f"y_{m}": m for m in more}
    lab = pick(labels, "doc_id", *dict.fromkeys(names.values())).select(F.col("doc_id").cast("bigint").alias("doc_id"), *[F.col(c).cast("int").alias(n) for n, c in names.items()])
    lab = lab.where("doc_id is not null and y is not null").groupBy("doc_id").agg(*[F.max(n).alias(n) for n in names])
    lab = lab.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    # the sample is bounded by `rows`, so its broadcast doesn't grow with the data
    return pick_docs(docs).where("text is not null").join(F.broadcast(lab), "doc_id").dropDuplicates(["doc_id"])
