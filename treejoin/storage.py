"""Tables, node stores and lineage cuts."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def checkpoint_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir. Only a session on one machine may do without."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder is None:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        import tempfile

        folder = tempfile.mkdtemp(prefix="treejoin")
        spark.conf.set("spark.checkpoint.dir", folder)
    return folder.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """df with its lineage cut by a copy in the shared checkpoint folder."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(checkpoint_folder(df.sparkSession))
    return df.checkpoint()


def shared_path(spark: SparkSession, name: str) -> str:
    """A folder to make, below one in spark.checkpoint.dir that goes when the application ends."""
    above = f"{checkpoint_folder(spark)}/runs-{spark.sparkContext.applicationId}"
    path = spark._jvm.org.apache.hadoop.fs.Path(above)
    system = path.getFileSystem(spark._jsc.hadoopConfiguration())
    system.mkdirs(path)  # only what exists can be marked
    system.deleteOnExit(path)
    return f"{above}/{name}-{uuid.uuid4().hex}"


def stored(df: DataFrame) -> DataFrame:
    """df written once to the shared folder and read back, for lists that several steps read."""
    path = shared_path(df.sparkSession, "stored")
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def write_nodes(nodes: DataFrame, path: str, buckets: int = 16) -> None:
    """A node store: files by hashed tag, ranged and sorted by (doc, s), so a tag's scan skips other files' row groups."""
    keyed = nodes.withColumn("tag_bucket", F.pmod(F.xxhash64("tag"), F.lit(buckets)).cast("int"))
    keyed.repartitionByRange("tag_bucket", "doc", "s").sortWithinPartitions("tag_bucket", "doc", "s").write.partitionBy("tag_bucket").parquet(path)


def read_tag(spark: SparkSession, path: str, tag: str, buckets: int = 16) -> DataFrame:
    """The nodes of one tag; the partition and the tag are pushed to the scan."""
    bucket = spark.range(1).select(F.pmod(F.xxhash64(F.lit(tag)), F.lit(buckets)).cast("int").alias("b")).first()["b"]
    return spark.read.parquet(path).where((F.col("tag_bucket") == bucket) & (F.col("tag") == tag)).drop("tag_bucket")


def write_covering(lists: DataFrame, table_name: str, buckets: int = 8) -> None:
    """A covering copy of (tag, doc, s, e, level), bucketed by doc and sorted, that joins without an exchange."""
    lists.select("tag", "doc", "s", "e", "level").write.bucketBy(buckets, "doc").sortBy("doc", "s").mode("overwrite").saveAsTable(table_name)
