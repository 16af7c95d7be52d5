"""Tables in and out: Parquet and other formats, staged gates, routed and stratified files."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def table(spark: SparkSession, sf_dir: str, name: str, schema: StructType | None = None) -> DataFrame:
    reader = spark.read.schema(schema) if schema else spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def glob(spark: SparkSession, path: str, pattern: str) -> DataFrame:
    return spark.read.option("pathGlobFilter", pattern).parquet(path)


def ids(spark: SparkSession, n: int, tasks: int | None = None) -> DataFrame:
    return spark.range(0, n, 1, tasks) if tasks else spark.range(n)


def stream(spark: SparkSession, path: str, schema: StructType, pattern: str = "*.parquet", files: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("pathGlobFilter", pattern).option("maxFilesPerTrigger", files).parquet(path)


_OWN: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir, which driver and executors share; an own one only in local mode."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named
    context = spark.sparkContext
    known = context._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get()
    if not context._jsc.sc().isLocal():
        raise RuntimeError("set spark.checkpoint.dir: executors of a cluster share no local folder")
    if context.applicationId not in _OWN:
        _OWN[context.applicationId] = "file://" + tempfile.mkdtemp(prefix="bandsample-")
    return _OWN[context.applicationId]


def stage_dir(spark: SparkSession) -> str:
    """This application's folder of intermediate tables."""
    return f"{shared_dir(spark)}/bandsample/{spark.sparkContext.applicationId}"


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{stage_dir(spark)}/{name}-{uuid.uuid4().hex}"


def clear(spark: SparkSession) -> None:
    """Delete this application's intermediate tables, when results made from them are written."""
    delete(spark, stage_dir(spark))


def delete(spark: SparkSession, path: str) -> None:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


def list_files(spark: SparkSession, path: str, suffix: str = ".parquet") -> list[str]:
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    found = p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).listFiles(p, True)
    out = []
    while found.hasNext():
        name = found.next().getPath().toString()
        if name.endswith(suffix):
            out.append(name)
    return sorted(out)


def size_of(spark: SparkSession, path: str) -> int:
    """Bytes of all files under a path."""
    p = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(p).getLength()


def write_once(df: DataFrame, name: str = "stage") -> DataFrame:
    """Write to the shared folder and read again: the lineage ends there."""
    spark = df.sparkSession
    path = fresh_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def staged(df: DataFrame, path: str, gate: str = "gate") -> str:
    """Write rows by gate: accepted rows are final output, held rows a side output."""
    df.write.partitionBy(gate).parquet(path)
    return path


def write(df: DataFrame, path: str, files: int | None = None, by: list[str] | None = None, key: Column | None = None) -> str:
    """Write a sample: `files` of about equal size by a hash of the key, or a folder per stratum."""
    if files:
        spread = key if key is not None else F.xxhash64(*[F.col(c) for c in df.columns[:1]])
        df = df.repartition(files, F.pmod(F.hash(spread), F.lit(files)))
    writer = df.write.partitionBy(*by) if by else df.write
    writer.parquet(path)
    return path


def write_routed(accepted: DataFrame, held: DataFrame, path: str, files: int) -> str:
    """Accepted and selected rows go through one exchange to exactly `files` random tasks."""
    both = accepted.withColumn("decided", F.lit(True)).unionByName(held.withColumn("decided", F.lit(False)))
    both.repartitionByRange(files, "u").drop("u", "tie", "decided").write.parquet(path)
    return path


def read_as(df: DataFrame, fmt: str, path: str) -> DataFrame:
    """Write in a format and read back with the same schema."""
    writer = df.write.format(fmt)
    if fmt == "csv":
        writer = writer.option("header", True)
    writer.save(path)
    reader = df.sparkSession.read.format(fmt).schema(df.schema)
    return (reader.option("header", True) if fmt == "csv" else reader).load(path)


def noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()
