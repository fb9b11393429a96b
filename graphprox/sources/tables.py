"""Reading tables and edge lists, writing graphs and results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import Graph, from_edges
from ..session import ship

EDGE_SCHEMA = "src bigint, dst bigint, weight double, cap bigint"


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_edges(spark: SparkSession, path: str, format: str = "parquet", directed: bool = False) -> Graph:
    """Edge lists as parquet, orc, json, csv, tsv or text lines "u v [w [cap]]"; a line that begins with # is skipped."""
    if format == "text":
        parts = F.split(F.trim("value"), r"\s+")
        rows = spark.read.text(path).where(~F.col("value").startswith("#")).select(parts.alias("p"))
        rows = rows.select(F.get("p", F.lit(0)).cast("bigint").alias("src"), F.get("p", F.lit(1)).cast("bigint").alias("dst"), F.coalesce(F.get("p", F.lit(2)).cast("double"), F.lit(1.0)).alias("weight"), F.coalesce(F.get("p", F.lit(3)).cast("bigint"), F.lit(1)).alias("cap"))
    elif format in ("csv", "tsv"):
        rows = spark.read.schema(EDGE_SCHEMA).csv(path, sep="," if format == "csv" else "\t", comment="#")
    else:
        rows = spark.read.format(format).schema(EDGE_SCHEMA).load(path)
    rows = rows.fillna({"weight": 1.0, "cap": 1})
    return from_edges(rows, weight="weight", cap="cap", directed=directed)


def save_graph(graph: Graph, table: str, buckets: int = 64) -> None:
    """Arcs as a table bucketed and sorted by source, so that frontier joins do not shuffle them."""
    graph.arcs().write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(table)


def export(df: DataFrame, path: str, format: str = "csv", mode: str = "append") -> None:
    df.write.mode(mode).option("header", True).format(format).save(path)
