"""Edge lists, adjacency lists and adjacency arrays as files; results as files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphscc.model import Graph, SccResult


def edge_list(spark: SparkSession, path: str, sep: str = "\t", kind: str = "long", comment: str = "#") -> Graph:
    """Two columns of text, source and target; other columns and comment lines are skipped."""
    rows = spark.read.csv(path, schema=f"src {kind}, dst {kind}", sep=sep, comment=comment, mode="DROPMALFORMED", enforceSchema=True)
    return Graph(rows)


def adjacency_json(spark: SparkSession, path: str, kind: str = "long") -> Graph:
    """One object a line: {"id": v, "out": [w, ...]}; vertices without successors are kept."""
    rows = spark.read.json(path, schema=f"id {kind}, out array<{kind}>")
    return from_arrays(rows)


def from_arrays(rows: DataFrame, id: str = "id", out: str = "out") -> Graph:
    edges = rows.select(F.col(id).alias("src"), F.explode(out).alias("dst"))
    return Graph(edges, rows.select(F.col(id).alias("id")))


def to_arrays(graph: Graph) -> DataFrame:
    """(id, out): sorted successors of each vertex. A hub's array is as long as its degree."""
    out = graph.edges.where("dst is not null").groupBy(F.col("src").alias("id")).agg(F.sort_array(F.collect_set("dst")).alias("out"))
    empty = F.array().cast(out.schema["out"].dataType)
    return graph.ids().join(out, "id", "left").withColumn("out", F.coalesce("out", empty))


def save_bucketed(graph: Graph, name: str, buckets: int = 64) -> DataFrame:
    """Edges as a table bucketed and sorted by src, so frontier joins need no shuffle of it."""
    graph.edges.write.bucketBy(buckets, "src").sortBy("src").mode("overwrite").saveAsTable(name)
    return graph.edges.sparkSession.table(name)


def save_result(result: SccResult, path: str) -> None:
    """Components and round records below `path`."""
    result.components.write.mode("overwrite").parquet(f"{path}/components")
    if result.rounds:
        spark = result.components.sparkSession
        rows = [(r["round"], k, int(v)) for r in result.rounds for k, v in r.items() if k != "round"]
        spark.createDataFrame(rows, "round int, name string, value long").write.mode("overwrite").partitionBy("round").parquet(f"{path}/counters")
