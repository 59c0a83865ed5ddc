"""Reading tables and graphs, and writing results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .graphs import EDGE_DDL, VERTEX_DDL, LabeledGraph


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_graph(spark: SparkSession, vertices_path: str, edges_path: str, fmt: str = "parquet", directed: bool = False, **options: str) -> LabeledGraph:
    """A graph from two files of csv, json, parquet, orc or text.

    text holds `id<TAB>label` and `src<TAB>dst[<TAB>elabel]` lines. Columns are read by the schema of graphs; edges
    without an elabel column have none.
    """
    def read(path: str, ddl: str) -> DataFrame:
        if fmt == "text":
            return spark.read.format("csv").schema(ddl).option("sep", "\t").load(path)
        return spark.read.format(fmt).schema(ddl).options(**options).load(path)

    return LabeledGraph.of(read(vertices_path, VERTEX_DDL), read(edges_path, EDGE_DDL), directed)


def graph_from_views(spark: SparkSession, vertices: str, edges: str, directed: bool = False) -> LabeledGraph:
    """A graph from two views or catalog tables."""
    return LabeledGraph.of(spark.table(vertices), spark.table(edges), directed)


def write_matches(df: DataFrame, path: str | None, fmt: str = "parquet", mode: str = "overwrite") -> None:
    """Write a result; fmt noop runs it and keeps nothing."""
    writer = df.write.format(fmt).mode(mode)
    writer.save(path) if path else writer.save()
