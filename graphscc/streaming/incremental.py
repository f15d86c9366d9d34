"""Components of a graph that only grows: sets merge and never split.

Each micro-batch works on the graph contracted so far: new edges are relabelled, the
contracted edges joined to them are decomposed, and the merges are appended. Nothing is final,
since a later edge may close a new cycle. State is a pair of tables per batch and, once both are
written, a commit that names them, all in the folder; a new object on the same folder goes on
from the last commit, and a batch that was committed already changes nothing.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from graphscc.config import SccConfig
from graphscc.model import Graph
from graphscc.plans.phases import contract
from graphscc.plans.scc import scc
from graphscc.session import shared_dir

COMMIT = "number long, version string"


@dataclass
class IncrementalScc:
    """State below `folder`: labels(vertex, component) and edges between components."""

    spark: SparkSession
    folder: str = ""
    cfg: SccConfig = field(default_factory=SccConfig)
    version: str | None = None
    done: int = -1

    def __post_init__(self) -> None:
        self.folder = self.folder or f"{shared_dir(self.spark)}/incremental-{uuid.uuid4().hex}"
        last = self.committed()
        if last is not None:
            self.done, self.version = last

    def committed(self) -> tuple[int, str] | None:
        """Number and folder of the last batch that was committed, if any."""
        try:
            commits = self.spark.read.schema(COMMIT).parquet(f"{self.folder}/commits/*")
            last = commits.orderBy(F.desc("number")).first()
        except AnalysisException as error:
            if error.getCondition() != "PATH_NOT_FOUND":
                raise
            return None
        return (last["number"], last["version"]) if last else None

    def labels(self) -> DataFrame:
        if self.version is None:
            return self.spark.createDataFrame([], "vertex long, component long")
        return self.spark.read.parquet(f"{self.version}/labels")

    def edges(self) -> DataFrame:
        if self.version is None:
            return self.spark.createDataFrame([], "src long, dst long")
        return self.spark.read.parquet(f"{self.version}/edges")

    def add(self, batch: DataFrame, number: int) -> None:
        """Take in a batch of edges (src, dst) of longs; a batch that was taken in already changes nothing."""
        if number <= self.done:
            return
        fresh = batch.select("src", "dst").where("src is not null and dst is not null").distinct()
        known = self.labels()
        moved = known.where("vertex <> component").select(F.col("vertex").alias("node"), F.col("component").alias("root"))
        now = contract(fresh, moved).unionByName(self.edges()).distinct()
        ends = fresh.select(F.explode(F.array("src", "dst")).alias("vertex")).distinct()
        new = ends.join(known.select("vertex"), "vertex", "left_anti").withColumn("component", F.col("vertex"))
        every = known.unionByName(new)
        live = every.select(F.col("component").alias("id")).distinct()
        found = scc(Graph(now, live), cfg=self.cfg).components
        stars = found.where("vertex <> component").select(F.col("vertex").alias("node"), F.col("component").alias("root"))
        to = f"{self.folder}/{number}-{uuid.uuid4().hex}"
        far = stars.select(F.col("node").alias("component"), F.col("root").alias("far"))
        renamed = every.join(far, "component", "left").select("vertex", F.coalesce("far", "component").alias("component"))
        renamed.write.parquet(f"{to}/labels")
        contract(now, stars).write.parquet(f"{to}/edges")
        self.spark.createDataFrame([(number, to)], COMMIT).coalesce(1).write.mode("overwrite").parquet(f"{self.folder}/commits/{number}")
        self.version, self.done = to, number

    def start(self, stream: DataFrame, checkpoint: str, **trigger) -> StreamingQuery:
        """Run on a stream of edges; trigger as for writeStream, for example availableNow=True."""
        writer = stream.writeStream.foreachBatch(lambda df, number: self.add(df, number))
        return writer.option("checkpointLocation", checkpoint).trigger(**(trigger or {"availableNow": True})).start()
