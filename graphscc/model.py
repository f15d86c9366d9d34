"""Graphs, implicit graphs and results."""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import TYPE_CHECKING

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import MapType

if TYPE_CHECKING:
    from graphscc.operators.successors import Successors


class GraphSchemaError(ValueError):
    """An edge or vertex table does not have the columns a graph needs."""


def checked(df: DataFrame, names: tuple[str, ...]) -> None:
    for name in names:
        if name not in df.columns:
            raise GraphSchemaError(f"column {name!r} is missing; there are {df.columns}")
        if isinstance(df.schema[name].dataType, MapType):
            raise GraphSchemaError(f"column {name!r} is a map, and maps can't be compared")
    kinds = {df.schema[n].dataType.simpleString() for n in names}
    if len(kinds) > 1:
        raise GraphSchemaError(f"columns {names} differ in type: {sorted(kinds)}")


@dataclass(frozen=True)
class Graph:
    """Explicit digraph: an edge table (src, dst) and optionally vertices (id) beside its ends."""

    edges: DataFrame
    vertices: DataFrame | None = None

    def __post_init__(self) -> None:
        checked(self.edges, ("src", "dst"))
        if self.vertices is not None:
            checked(self.vertices, ("id",))

    def ids(self) -> DataFrame:
        """All vertices, each once: ends of edges, loops included, and isolated ones."""
        ends = self.edges.select(F.explode(F.array("src", "dst")).alias("id"))
        every = ends if self.vertices is None else ends.unionByName(self.vertices.select("id"))
        return every.where("id is not null").distinct()

    def simple(self) -> DataFrame:
        """Different edges without loops and nulls."""
        return self.edges.select("src", "dst").where("src <> dst").distinct()

    def reverse(self) -> Graph:
        return Graph(self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")), self.vertices)

    def dropped(self) -> DataFrame:
        """One row: how many edges a null endpoint keeps out of the graph."""
        return self.edges.agg(F.count_if(F.col("src").isNull() | F.col("dst").isNull()).alias("null_edges"))


@dataclass(frozen=True)
class ImplicitGraph:
    """Start vertices and a successor function; edges exist only when asked for."""

    roots: DataFrame
    post: Successors

    def materialize(self, path: str | None = None) -> Graph:
        """Explicit graph of everything reachable; written as Parquet where a path is given."""
        from graphscc.operators.explore import explore

        found = explore(self.roots, self.post)
        edges = self.post.of(found.visited.select("id"))
        if path:
            edges.write.mode("overwrite").parquet(path)
            edges = edges.sparkSession.read.parquet(path)
        return Graph(edges, found.visited.select("id"))


@dataclass
class SccResult:
    """components(vertex, component), where component is the least member, and what it cost."""

    components: DataFrame
    rounds: list[dict] = field(default_factory=list)

    def counters(self) -> dict[str, int]:
        """Rounds, joins and live edges processed over all rounds."""
        return {
            "rounds": len(self.rounds),
            "waves": sum(r.get("waves", 0) for r in self.rounds),
            "live_edges": sum(r.get("edges", 0) for r in self.rounds),
        }

    def sizes(self) -> DataFrame:
        return self.components.groupBy("component").agg(F.count(F.lit(1)).alias("size"))
