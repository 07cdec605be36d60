"""Tables, other file formats, and the shared folder for intermediate tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A table of ``sf_dir``; with ``columns``, only these reach the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir`` of the session.

    Where it is unset on one machine (master ``local``, as in tests), a folder under /tmp is set and used. On a cluster that would
    be another folder on every node, so there it is an error.
    """
    conf = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if conf:
        return conf.rstrip("/")
    if not spark.sparkContext.getCheckpointDir():
        if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir("file:///tmp/checkpoints/entity_engine")
    return spark.sparkContext.getCheckpointDir().rstrip("/")


def materialize(df: DataFrame, tag: str = "table") -> DataFrame:
    """Write ``df`` to the shared folder and read it back.

    The result has no lineage, so a lost executor costs only a re-read. Unlike a
    checkpoint it is columnar and compressed.
    """
    path = f"{shared_dir(df.sparkSession)}/entity_engine/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.stored_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Delete tables of :func:`materialize` that every reader is done with: what was made from them is written itself."""
    for df in tables:
        jvm, conf = df.sparkSession._jvm, df.sparkSession._jsparkSession.sessionState().newHadoopConf()
        path = jvm.org.apache.hadoop.fs.Path(df.stored_at)
        path.getFileSystem(conf).delete(path, True)


def read_records(spark: SparkSession, path: str, fmt: str, schema: T.StructType | str) -> DataFrame:
    """Records from csv, json, orc, text or parquet files under an explicit schema."""
    reader = spark.read.schema(schema)
    if fmt == "csv":
        reader = reader.option("header", "true")
    return reader.format(fmt).load(path)


def write_records(df: DataFrame, path: str, fmt: str) -> None:
    """The counterpart of :func:`read_records`."""
    writer = df.write.mode("overwrite")
    if fmt == "csv":
        writer = writer.option("header", "true")
    writer.format(fmt).save(path)


def save_graph(edges: DataFrame, records: DataFrame, path: str, slices: int = 16) -> None:
    """Adjacency table by bucket slice and record table by record slice."""
    from pyspark.sql import functions as F

    edges.withColumn("slice", F.pmod(F.xxhash64("bucket_id"), F.lit(slices)).cast("int")).write.mode("overwrite").partitionBy("slice").parquet(f"{path}/edges")
    records.withColumn("slice", F.pmod(F.xxhash64("rid"), F.lit(slices)).cast("int")).write.mode("overwrite").partitionBy("slice").parquet(f"{path}/records")


def load_graph(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """(edges, records) as saved by :func:`save_graph`."""
    return spark.read.parquet(f"{path}/edges").drop("slice"), spark.read.parquet(f"{path}/records").drop("slice")


def save_entities(entities: DataFrame, path: str, slices: int = 8) -> None:
    """Write entities by hash slice; only the slices present are replaced."""
    from pyspark.sql import functions as F

    sliced = entities.withColumn("slice", F.pmod(F.xxhash64("entity_id"), F.lit(slices)).cast("int"))
    sliced.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("slice").parquet(path)
