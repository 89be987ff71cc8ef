"""SQL over a graph and its answers: views, and a table function for the k largest of a saved answer."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from walkpush.graph import Graph
from walkpush.walks import WalkIndex


def register(spark: SparkSession, g: Graph, index: WalkIndex | None = None, answer: DataFrame | None = None, prefix: str = "walkpush") -> None:
    """Views <prefix>_edges, _vertices, _walks, _endpoints and _ppr, as far as they are given."""
    g.edges.createOrReplaceTempView(f"{prefix}_edges")
    g.vertices.select("v", "out_deg", "in_deg").createOrReplaceTempView(f"{prefix}_vertices")
    if index is not None:
        index.walks.createOrReplaceTempView(f"{prefix}_walks")
        index.endpoints().createOrReplaceTempView(f"{prefix}_endpoints")
    if answer is not None:
        answer.createOrReplaceTempView(f"{prefix}_ppr")

    @udtf(returnType="rank: int, v: bigint, ppr: double")
    class TopK:
        """The k largest of a list of (ppr, v), ties by id."""

        def eval(self, k: int, listed):
            best = sorted(listed or (), key=lambda x: (-x["ppr"], x["v"]))[:k]
            for i, x in enumerate(best):
                yield i + 1, x["v"], x["ppr"]

    spark.udtf.register(f"{prefix}_top_k", TopK)
