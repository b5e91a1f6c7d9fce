"""Ranking of candidates by rounds of sampled paths.

A round draws paths for every node left, adds them to running counters, ranks by confidence and drops the
worst share. It ends when the k best are the same in two rounds in turn, or when dropping would leave no
more than k: then the ranking before the drop stands. Counters are all that is kept of the samples, and
hashes of distinct accepted paths only where support is counted by them.
"""

from __future__ import annotations

import itertools
import math
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from path_by_example.operators.automaton import Automaton, Runner
from path_by_example.operators.graph import LabeledGraph
from path_by_example.operators.order import numbered
from path_by_example.operators.sampling import SAMPLERS
from path_by_example.scratch import removed, written

SUPPORT_WHEN, SUPPORT_MODES = ("last", "each", "none"), ("scaled", "distinct", "draws")


def by_rank():
    return [F.desc("confidence"), F.desc("support"), F.asc("v")]


@dataclass
class Ranked:
    answer: DataFrame
    rounds: int
    trace: list[dict] = field(default_factory=list)
    draws: int = 0
    rejected: int = 0


def _counters(sample: DataFrame, run: Runner, distinct: bool = False) -> DataFrame:
    """(v, tries, draws, hits, simple): weights where the sampler gives them; with ``distinct`` also ``seen``, hashes of accepted paths."""
    weight = F.col("weight") if "weight" in sample.columns else F.lit(1.0)
    hit = F.col("ok") & run.accepts(F.col("word"))
    return sample.groupBy("v").agg(
        F.count(F.lit(1)).cast("double").alias("tries"),
        F.sum(F.when(F.col("ok"), weight).otherwise(0.0)).alias("draws"),
        F.sum(F.when(hit, weight).otherwise(0.0)).alias("hits"),
        F.count_if(F.col("ok")).cast("double").alias("simple"),
        *([F.collect_set(F.when(hit, F.xxhash64("path", "word"))).alias("seen")] if distinct else []),
    )


def update_counters(old: DataFrame | None, new: DataFrame) -> DataFrame:
    """Sums of both; ``fresh`` and ``fresh_simple`` are of the new round alone."""
    new = new.withColumn("fresh", F.col("tries")).withColumn("fresh_simple", F.col("simple"))
    if old is None:
        return new
    both = old.withColumn("fresh", F.lit(0.0)).withColumn("fresh_simple", F.lit(0.0)).unionByName(new)
    seen = [F.array_distinct(F.flatten(F.collect_list("seen"))).alias("seen")] if "seen" in new.columns else []
    return both.groupBy("v").agg(*[F.sum(c).alias(c) for c in ("tries", "draws", "hits", "simple", "fresh", "fresh_simple")], *seen)


def estimates(counters: DataFrame, sizes: DataFrame, mode: str = "scaled") -> DataFrame:
    """(v, confidence, support, n_sampled). ``scaled`` support is confidence times the estimated number of
    paths (walks times the share of tries that were paths), to the nearest whole number, as it estimates a
    count and the threshold is one; ``distinct`` counts distinct accepted paths sampled, ``draws`` accepted draws."""
    base = counters.join(sizes, "v", "left")
    confidence = F.coalesce(F.try_divide("hits", "draws"), F.lit(0.0))
    support = {
        "scaled": F.floor(confidence * F.coalesce(F.col("bound") * F.try_divide("simple", "tries"), F.lit(0.0)) + F.lit(0.5)).cast("double"),
        "distinct": F.size("seen").cast("double") if mode == "distinct" else F.lit(0.0),
        "draws": F.col("hits"),
    }[mode]
    return base.select("v", confidence.alias("confidence"), support.alias("support"), F.col("simple").cast("long").alias("n_sampled"))


def top_k(ranked: DataFrame, k: int) -> list[int]:
    return [r.v for r in ranked.orderBy(*by_rank()).select("v").limit(k).collect()]


def prune(ranked: DataFrame, percent: float, size: int) -> DataFrame:
    """Without the worst ``percent`` of ``size`` nodes, one at least. Rows are numbered range by range, in no single task."""
    left = max(0, size - max(1, math.ceil(size * percent / 100)))
    return numbered(ranked, by_rank(), "_place").filter(F.col("_place") <= left).drop("_place")


def finish(ranked: DataFrame, k: int, theta: float, when: str = "last") -> DataFrame:
    """(rank, v, confidence, support, n_sampled)."""
    kept = ranked if when == "none" else ranked.filter(F.col("support") >= theta - 1e-9)
    best = kept.orderBy(*by_rank()).limit(k)
    return best.withColumn("rank", F.row_number().over(Window.orderBy(*by_rank()))).select("rank", "v", "confidence", "support", "n_sampled")


def rank_candidates(
    g: LabeledGraph, m: Automaton, s: int, nodes: DataFrame, k: int, theta: float, z: int = 1000, percent: float = 20, max_len: int = 4,
    sampler: str = "walk_count", seed: int = 42, support_when: str = "last", support_mode: str = "scaled", max_rounds: int | None = None, skip: tuple[int, ...] = (),
) -> Ranked:
    """``max_rounds``: none, unless a number of rounds is what is asked for (one round is the ablation without iteration)."""
    if support_when not in SUPPORT_WHEN or support_mode not in SUPPORT_MODES:
        raise ValueError("unknown support rule")
    source = SAMPLERS[sampler](g, s, max_len)
    run = Runner(m)
    left = written(nodes.select("v").distinct().filter(~F.col("v").isin([s, *skip])).join(source.sizes.select("v"), "v", "left_semi"), "candidates")
    size = left.count()
    counters, best, trace, ranked, work = None, None, [], None, (0, 0)
    for turn in itertools.count(1):
        if not size or (max_rounds is not None and turn > max_rounds):
            break
        drawn = _counters(source.draw(left, z, turn, seed), run, support_mode == "distinct")
        counters = written(update_counters(counters if counters is None else counters.join(left, "v", "left_semi"), drawn), "counters")
        done = counters.agg(F.sum("fresh").alias("tries"), F.sum("fresh_simple").alias("simple")).first()
        work = (work[0] + int(done.tries), work[1] + int(done.tries - done.simple))
        ranked = written(estimates(counters, source.sizes, support_mode), "ranked")
        allowed = ranked.filter(F.col("support") >= theta - 1e-9) if support_when == "each" else ranked
        kept = written(prune(allowed, percent, allowed.count() if support_when == "each" else size), "kept")
        now = top_k(kept, k)
        n_kept = kept.count()
        trace.append({"turn": turn, "nodes": size, "kept": n_kept, "changed": best is not None and set(now) != set(best)})
        if n_kept <= k:
            break
        ranked = kept
        if turn > 1 and set(now) == set(best):
            break
        best = now
        removed(left)
        left, size = written(kept.select("v"), "candidates"), n_kept
    if ranked is None:
        spark = g.edges.sparkSession
        ranked = spark.createDataFrame([], "v long, confidence double, support double, n_sampled long")
    return Ranked(finish(ranked, k, theta, "last" if support_when == "each" else support_when), len(trace), trace, *work)
