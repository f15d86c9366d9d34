"""SQL surface: components of a table argument by a table function, and capped reachability."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql.functions import udtf


@udtf(returnType="vertex long, component long")
class SccOfTable:
    """SELECT * FROM scc(TABLE(edges) PARTITION BY g): each partition's graph, in one task's memory.

    Columns src and dst hold whole numbers; rows with nulls are skipped.
    """

    def __init__(self) -> None:
        self.out: dict[int, list[int]] = {}

    def eval(self, row: Row) -> None:
        if row["src"] is not None and row["dst"] is not None:
            self.out.setdefault(row["src"], []).append(row["dst"])
            self.out.setdefault(row["dst"], [])

    def terminate(self) -> Iterator[tuple[int, int]]:
        from graphscc.kernels.low_link import low_link_search

        for members in low_link_search(self.out.__getitem__, sorted(self.out)):
            least = min(members)
            for v in members:
                yield v, least


def register(spark: SparkSession) -> None:
    spark.udtf.register("scc", SccOfTable)


def reachable_sql(spark: SparkSession, edges: DataFrame, root: int, depth: int) -> DataFrame:
    """(id): what `root` reaches in at most `depth` steps, by a recursive query with a depth cap.

    Recursion in Spark SQL keeps repeats, so this suits small depths; `explore` has no cap.
    """
    edges.createOrReplaceTempView("capped_edges")
    return spark.sql(f"""
        WITH RECURSIVE r(id, depth) AS (
          SELECT CAST({int(root)} AS BIGINT), 0
          UNION ALL
          SELECT DISTINCT CAST(e.dst AS BIGINT), r.depth + 1 FROM r JOIN capped_edges e ON r.id = e.src WHERE r.depth < {int(depth)})
        SELECT DISTINCT id FROM r""")
