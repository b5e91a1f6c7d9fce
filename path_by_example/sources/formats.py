"""Graphs and answers read from and written to files and catalog tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from path_by_example.operators.automaton import Automaton
from path_by_example.operators.graph import LabeledGraph

EDGE_COLUMNS = "src BIGINT, dst BIGINT, label STRING, ts TIMESTAMP"
VERTEX_COLUMNS = "id BIGINT, label STRING"
#: For formats that are text; the others pass over them.
TEXT = {"header": "true", "nullValue": "\\N", "emptyValue": "", "timestampFormat": "yyyy-MM-dd'T'HH:mm:ss.SSSSSS"}
FORMATS = ("parquet", "orc", "json", "csv")


def write_frame(df: DataFrame, path: str, fmt: str = "parquet", partition: str | None = None) -> str:
    if fmt not in FORMATS:
        raise ValueError(f"format must be one of {FORMATS}")
    out = df.write.options(**TEXT).format(fmt)
    (out.partitionBy(partition) if partition else out).save(path)
    return path


def read_frame(spark: SparkSession, path: str, schema: str, fmt: str = "parquet") -> DataFrame:
    """With its schema given: no pass over the data to infer it."""
    return spark.read.schema(schema).options(**TEXT).format(fmt).load(path)


def write_graph(g: LabeledGraph, path: str, fmt: str = "parquet") -> str:
    """Edges are partitioned by label, so an automaton's alphabet prunes files."""
    write_frame(g.vertices, f"{path}/vertices", fmt)
    write_frame(g.edges, f"{path}/edges", fmt, "label")
    return path


def read_graph(spark: SparkSession, path: str, directed: bool = True, symbols: str = "edge", fmt: str = "parquet") -> LabeledGraph:
    vertices = read_frame(spark, f"{path}/vertices", VERTEX_COLUMNS, fmt)
    edges = read_frame(spark, f"{path}/edges", EDGE_COLUMNS, fmt).select("src", "dst", F.coalesce("label", F.lit("")).alias("label"), "ts")
    return LabeledGraph(vertices, edges, directed, symbols)


def save_bucketed_edges(g: LabeledGraph, name: str, buckets: int = 64) -> DataFrame:
    """A catalog table bucketed and sorted by source: hop joins on it need no shuffle of the edges."""
    g.edges.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(name)
    return g.edges.sparkSession.table(name)


def write_dot(m: Automaton, spark: SparkSession, path: str) -> str:
    spark.createDataFrame([(m.dot(),)], "value string").coalesce(1).write.text(path)
    return path


def register_views(g: LabeledGraph, m: Automaton | None = None) -> None:
    """``graph_edges``, ``graph_vertices``, ``graph_steps`` and, with an automaton, its tables, for SQL users."""
    spark = g.edges.sparkSession
    g.edges.createOrReplaceTempView("graph_edges")
    g.vertices.createOrReplaceTempView("graph_vertices")
    g.steps().createOrReplaceTempView("graph_steps")
    if m:
        m.transitions(spark).createOrReplaceTempView("automaton_transitions")
        m.states(spark).createOrReplaceTempView("automaton_states")


def paths_by_sql(spark: SparkSession, s: int, max_len: int) -> DataFrame:
    """(v, path, word, len) from the views, by one recursive statement; for small bounds."""
    return spark.sql(
        """WITH RECURSIVE p(v, path, word, len) AS (
             SELECT cast(:s AS BIGINT), array(cast(:s AS BIGINT)), cast(array() AS array<string>), 0
             UNION ALL
             SELECT e.dst, array_append(p.path, e.dst), concat(p.word, e.word), p.len + 1
             FROM p JOIN graph_steps e ON p.v = e.src WHERE p.len < :n AND NOT array_contains(p.path, e.dst))
           SELECT v, path, word, len FROM p WHERE len > 0""",
        args={"s": s, "n": max_len},
    )
