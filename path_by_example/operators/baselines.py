"""The two methods that answers are compared with."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from path_by_example.operators.automaton import Automaton, Runner
from path_by_example.operators.graph import LabeledGraph, hops
from path_by_example.operators.paths import sources_frame, support_confidence
from path_by_example.operators.ranking import _counters, estimates, finish
from path_by_example.operators.sampling import SAMPLERS


def true_confidences(g: LabeledGraph, m: Automaton, s: int, max_len: int) -> DataFrame:
    """(v, confidence, support, n_sampled) over all bounded paths."""
    exact = support_confidence(g, m, s, max_len)
    return exact.select("v", "confidence", F.col("support").cast("double").alias("support"), F.col("n_paths").alias("n_sampled"))


def exhaustive(g: LabeledGraph, m: Automaton, s: int, t: int | None, k: int, theta: float, max_len: int, include_exemplar: bool = False) -> DataFrame:
    """All bounded paths to all nodes; the k most confident nodes of enough support."""
    skip = [s] if include_exemplar or t is None else [s, t]
    return finish(true_confidences(g, m, s, max_len).filter(~F.col("v").isin(skip)), k, theta)


def uniform_sampling(
    g: LabeledGraph, m: Automaton, s: int, t: int | None, k: int, theta: float, z: int, max_len: int, sampler: str = "walk_count", seed: int = 42, support_mode: str = "scaled",
) -> DataFrame:
    """z paths to every node within max_len hops, in one round and without guidance."""
    source = SAMPLERS[sampler](g, s, max_len)
    nodes = hops(g, sources_frame(g, s), max_len).select(F.col("id").alias("v")).filter(~F.col("v").isin([s] if t is None else [s, t]))
    counters = _counters(source.draw(nodes, z, 1, seed), Runner(m))
    return finish(estimates(counters, source.sizes, support_mode), k, theta)
