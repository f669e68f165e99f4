"""Reading transactions and writing releases."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from privmine.session import prepare

RELEASABLE = {"size", "itemset", "noisy", "report_est", "extend_est", "run_id"}


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A given table, with the named columns only."""
    df = prepare(spark).read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_baskets(spark: SparkSession, path: str) -> DataFrame:
    """Pairs (tid, item) of text lines ``1 5 9``, one transaction a line; a line's tid is a hash of its file and place.

    Lines without items are transactions without pairs and thus absent.
    """
    lines = spark.read.text(path).withColumn("tid", F.xxhash64(F.col("_metadata.file_path"), F.col("_metadata.file_block_start"), F.monotonically_increasing_id()))
    return lines.select("tid", F.explode(F.filter(F.split("value", r"\s+"), lambda x: x != "")).alias("item"))


def read_pairs(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | StructType | None = None, **options) -> DataFrame:
    """Pairs from csv, json, orc, avro or parquet files; the first two columns are tid and item."""
    reader = spark.read.format(fmt).options(**options)
    df = (reader.schema(schema) if schema else reader).load(path)
    return df.select(F.col(df.columns[0]).cast("long").alias("tid"), F.col(df.columns[1]).cast("string").alias("item"))


def from_sql(spark: SparkSession, query: str) -> DataFrame:
    df = spark.sql(query)
    return df.select(F.col(df.columns[0]).cast("long").alias("tid"), F.col(df.columns[1]).cast("string").alias("item"))


def write_release(df: DataFrame, path: str, run_id: str) -> None:
    """Only noisy columns may leave; a frame with any other column is refused."""
    extra = set(df.columns) - RELEASABLE
    if extra:
        raise ValueError(f"columns that are not released: {sorted(extra)}")
    df.withColumn("run_id", F.lit(run_id)).write.mode("append").partitionBy("run_id", "size").parquet(path)


def write_encoded(tx: DataFrame, path: str, partitions: int) -> None:
    """Transactions at rest, dealt by tid, so that later runs build none anew."""
    tx.repartition(partitions, "tid").write.mode("overwrite").parquet(path)


def register_basket_source(spark: SparkSession) -> None:
    """``spark.read.format("baskets").load(path)`` through Spark's Python data source interface."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.path = options["path"]

        def partitions(self):
            import glob
            import os

            files = sorted(glob.glob(os.path.join(self.path, "*"))) if os.path.isdir(self.path) else [self.path]
            return [InputPartition((k, f)) for k, f in enumerate(files)]

        def read(self, partition):
            number, name = partition.value
            with open(name) as lines:
                for row, line in enumerate(lines):
                    for item in line.split():
                        yield (number << 40) + row, item

    class Baskets(DataSource):
        @classmethod
        def name(cls):
            return "baskets"

        def schema(self):
            return "tid long, item string"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(Baskets)
