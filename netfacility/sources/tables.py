"""Loading and writing relations."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netfacility.schemas import EDGES


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A given table, with only the columns asked for reaching the scan."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def simplify(edges: DataFrame) -> DataFrame:
    """No self loops, no weights below one, the least of parallel weights."""
    return edges.where("src <> dst and w >= 1").groupBy("src", "dst").agg(F.min("w").alias("w"))


def reverse(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w")


def to_undirected(edges: DataFrame) -> DataFrame:
    """Both arcs of every edge."""
    return simplify(edges.unionByName(reverse(edges)))


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", directed: bool = True, **options) -> DataFrame:
    """A network from csv, json, parquet, orc or text (lines `src dst w`)."""
    if fmt == "text":
        parts = F.split(F.trim("value"), r"\s+")
        df = spark.read.text(path).select(*[F.get(parts, i).cast("long").alias(n) for i, n in enumerate(("src", "dst", "w"))])
    else:
        df = spark.read.format(fmt).schema(EDGES).options(**options).load(path)
    bad = df.where("src is null or dst is null or w is null or w < 1").limit(1).count()
    if bad:
        raise ValueError(f"{path}: every arc needs two ends and a weight of at least 1")
    return simplify(df) if directed else to_undirected(df)


def from_rows(spark: SparkSession, rows: list[tuple], schema) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def write(df: DataFrame, path: str, fmt: str = "parquet", partition_by: list[str] | None = None, mode: str = "overwrite") -> None:
    writer = df.write.mode(mode).format(fmt)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def write_result(result, path: str, fmt: str = "parquet") -> None:
    """A result's relations under one folder."""
    for name in ("selection", "assignment", "trace"):
        write(getattr(result, name), f"{path}/{name}", fmt)


def cache_net(edges: DataFrame, partitions: int | None = None) -> DataFrame:
    """Arcs dealt by their start and kept: they are read again in every relaxation round."""
    from pyspark import StorageLevel

    dealt = edges.repartition(partitions, "src") if partitions else edges.repartition("src")
    return dealt.persist(StorageLevel.MEMORY_AND_DISK)


def bucket_net(edges: DataFrame, table: str, buckets: int) -> DataFrame:
    """Arcs as a bucketed table: joins on src need no exchange of the arcs."""
    edges.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(table)
    return edges.sparkSession.table(table)
