"""Sources and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.types import StructType

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load_table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A table's Parquet file or folder; Spark prunes columns and pushes filters to it."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def register_tables(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TABLES) -> None:
    for n in names:
        load_table(spark, sf_dir, n).createOrReplaceTempView(n)


def write_then_read(df: DataFrame, path: str, fmt: str) -> DataFrame:
    """A round trip through CSV, JSON, ORC or Parquet under the frame's own schema; CSV keeps empty strings apart from nulls."""
    extra = {"csv": {"header": "true", "nullValue": "\\N", "emptyValue": ""}}.get(fmt, {})
    df.write.mode("overwrite").format(fmt).options(**extra).save(path)
    return df.sparkSession.read.format(fmt).options(**extra).schema(StructType(list(df.schema))).load(path)


def read_jdbc(spark: SparkSession, url: str, table: str, partition_column: str | None = None, bounds: tuple | None = None, partitions: int = 8) -> DataFrame:
    """A relational server's table, read in ranges of a column. No server is at hand here, so this is not tested."""
    reader = spark.read.format("jdbc").option("url", url).option("dbtable", table)
    if partition_column and bounds:
        reader = reader.option("partitionColumn", partition_column).option("lowerBound", bounds[0]).option("upperBound", bounds[1]).option("numPartitions", partitions)
    return reader.load()


def run_noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


class MidStore:
    """Intermediates on disk: computed once, folded into many base tables; partitioned for pruning by a key."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def save(self, name: str, mid: DataFrame, partition_by: tuple[str, ...] = ()) -> None:
        mid.write.mode("overwrite").partitionBy(*partition_by).parquet(f"{self.path}/{name}")

    def load(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/{name}")
