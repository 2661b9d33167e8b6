"""Sources and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_entity(spark: SparkSession, fmt: str, path: str, schema: StructType | str | None = None, **options) -> DataFrame:
    """Rows from parquet, orc, csv, json or a catalog table. Text formats need a schema: inferring one reads everything twice."""
    if fmt == "table":
        return spark.table(path)
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs an explicit schema")
    reader = spark.read.format(fmt).options(**({"header": "true"} | options if fmt == "csv" else options))
    return (reader.schema(schema) if schema is not None else reader).load(path)


def from_rows(spark: SparkSession, rows: list, schema: str) -> DataFrame:
    """An in-memory source."""
    return spark.createDataFrame(rows, schema)


def stream_entity(spark: SparkSession, path: str, schema: StructType | str, fmt: str = "parquet", files_per_batch: int = 10) -> DataFrame:
    """New files of a folder as a stream."""
    return spark.readStream.format(fmt).schema(schema).option("maxFilesPerTrigger", files_per_batch).load(path)


def write_entity(df: DataFrame, fmt: str, path: str, partition_by: list[str] | None = None, mode: str = "errorifexists") -> None:
    """parquet, orc, csv, json, or noop, which reads everything and writes nothing."""
    writer = df.write.format(fmt).mode("overwrite" if fmt == "noop" else mode)
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.save() if fmt == "noop" else writer.save(path)


def write_bucketed(df: DataFrame, table: str, buckets: int, by: str = "block_id") -> None:
    """A catalog table bucketed and sorted by block: sketches, pairs and cleaning then need no shuffle by block."""
    df.write.bucketBy(buckets, by).sortBy(by).mode("overwrite").saveAsTable(table)


class CleanStore:
    """Objects of cleaned blocks on disk, by entity-set, blocking and data version, for use by later queries."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def _at(self, key: tuple[str, str, str]) -> str:
        return f"{self.path}/set={key[0]}/blocking={key[1]}/version={key[2]}"

    def _there(self, key) -> bool:
        hadoop = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self._at(key))
        return hadoop.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).exists(hadoop)

    def objects(self, key: tuple[str, str, str]) -> DataFrame | None:
        return self.spark.read.parquet(self._at(key)) if self._there(key) else None

    def missing(self, key: tuple[str, str, str], blocks: DataFrame) -> DataFrame:
        """The blocks that no earlier query cleaned."""
        held = self.objects(key)
        wanted = blocks.select("block_id").distinct()
        return wanted if held is None else wanted.join(held.select("block_id").distinct(), "block_id", "left_anti")

    def add(self, key: tuple[str, str, str], objects: DataFrame) -> None:
        objects.write.mode("append").parquet(self._at(key))

    def clean(self, key: tuple[str, str, str], es, blocks: DataFrame) -> DataFrame:
        """The objects of these blocks; only those not in the store are cleaned."""
        from dirtyspj.operators.clean import clean
        from dirtyspj.operators.lineage import checkpointed

        rest = checkpointed(self.missing(key, blocks))
        if not rest.isEmpty():
            self.add(key, clean(es, rest))
        return self.objects(key).join(blocks.select("block_id").distinct(), "block_id", "left_semi")


def profile_blocks(blocked: DataFrame) -> DataFrame:
    """Block sizes: how many blocks of each size there are, with their entities and pairs."""
    sizes = blocked.groupBy("block_id").agg(F.count("*").alias("n"))
    return sizes.groupBy("n").agg(F.count("*").alias("blocks")).withColumn("entities", F.col("n") * F.col("blocks")).withColumn("pairs", (F.col("n") * (F.col("n") - 1) / 2 * F.col("blocks")).cast("bigint"))
