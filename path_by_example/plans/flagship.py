"""The flagship query: a whole answer by example, with the pair chosen from the data."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from path_by_example.operators.graph import LabeledGraph, degrees
from path_by_example.operators.paths import enumerate_paths
from path_by_example.plans.query import Params, exemplar_query
from path_by_example.scratch import written
from path_by_example.sources.graphs import copurchase_graph


def representative_pair(g: LabeledGraph, max_len: int) -> tuple[int, int]:
    """A source of average degree, and the node that most of its bounded paths reach; ties to smaller ids."""
    each = degrees(g)
    mean = each.agg(F.avg("degree")).first()[0]
    s = each.orderBy(F.abs(F.col("degree") - mean), "id").first().id
    reached = enumerate_paths(g, s, max_len).groupBy("v").agg(F.count(F.lit(1)).alias("n"))
    return s, reached.orderBy(F.desc("n"), "v").first().v


def run(spark: SparkSession, sf_dir: str, max_len: int = 4) -> DataFrame:
    g = copurchase_graph(spark, sf_dir)
    g = LabeledGraph(written(g.vertices, "vertices"), written(g.edges, "edges"), g.directed, g.symbols)
    s, t = representative_pair(g, max_len)
    return exemplar_query(g, s, t, Params(max_len=max_len, eta=0.001, z=500))[0]
