"""What many sources reach on a graph too large to be gathered: every hop is one join of all their frontiers with the moves."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from path_by_example.operators.automaton import Automaton
from path_by_example.operators.compact import CompactGraph, letter_arcs
from path_by_example.operators.graph import LabeledGraph
from path_by_example.operators.walks import BROADCAST_ARCS
from path_by_example.scratch import there, written


#: A source of at most as many moves in reach has them counted through in one task, as arrays; others on frames, with the same result.
TASK_MOVES = 2_000_000


class Reach:
    """Nodes and moves within a number of hops from each source; grown as far as somebody asks."""

    def __init__(self, g: LabeledGraph, sources: tuple[int, ...]):
        self.sources = sources
        self.steps, self.letters = g.lettered()
        spark = g.edges.sparkSession
        start = spark.createDataFrame([(s, s, 0) for s in sources], "source long, id long, hop int")
        self.seen = self.frontier = written(start, "hops")
        self.parts: list[DataFrame] = []
        self.hop, self.whole = 0, False

    def grow(self, most: int) -> None:
        """To ``most`` hops, or until nothing is new: then ``whole``."""
        while self.hop < most and not self.whole:
            self.hop += 1
            out = self.frontier.join(self.steps, F.col("id") == F.col("src")).select("source", "src", "dst", "letter")
            self.parts.append(written(out, "reach"))
            new = self.parts[-1].select("source", F.col("dst").alias("id")).distinct().join(self.seen, ["source", "id"], "left_anti")
            self.frontier = written(new.withColumn("hop", F.lit(self.hop)), "hops")
            self.seen = self.seen.unionByName(self.frontier)
            self.whole = self.frontier.isEmpty()

    def moves(self) -> DataFrame:
        """(source, src, dst, letter): out of all nodes less than ``hop`` hops from a source."""
        found = self.parts[0]
        for part in self.parts[1:]:
            found = found.unionByName(part)
        return found


def reach_of(g: LabeledGraph, sources: tuple[int, ...]) -> Reach:
    """The last one made of the graph where its sources are the same and its files in place."""
    known = g.__dict__.get("_reach")
    if known is None or known.sources != sources or not all(map(there, (known.steps, known.seen, *known.parts[:1]))):
        known = Reach(g, sources)
        object.__setattr__(g, "_reach", known)
    return known


def product_sizes(reach: Reach, asked: list[tuple[int, Automaton]]) -> list[int]:
    """For each (source, automaton) the number of states of the product of graph and automaton that can be reached."""
    while not reach.whole and reach.moves().count() <= TASK_MOVES * len(reach.sources):
        reach.grow(reach.hop + 4)
    if reach.whole and (reach.moves().groupBy("source").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n").alias("n")).first().n or 0) <= TASK_MOVES:
        return _sizes_in_tasks(reach, asked)
    return _sizes_on_frames(reach, asked)


def _sizes_in_tasks(reach: Reach, asked: list[tuple[int, Automaton]]) -> list[int]:
    """All moves that a source reaches are in one task."""
    letters, spark = reach.letters, reach.steps.sparkSession

    def run(own, moves):
        import pandas as pd

        if not len(own):  # a source that no automaton is asked of
            return pd.DataFrame({"k": np.zeros(0, np.int32), "n": np.zeros(0, np.int64)})
        s = int(own["source"].iloc[0])
        c = CompactGraph.of(*(moves[x].to_numpy(kind) for x, kind in (("src", np.int64), ("dst", np.int64), ("letter", np.int32))), letters, (s,))
        return pd.DataFrame({"k": own["k"], "n": [c.product_size(asked[k][1], c.index(s)) for k in own["k"]]})

    rows = spark.createDataFrame([(k, s) for k, (s, _) in enumerate(asked)], "k int, source long")
    parts = max(1, min(len({s for s, _ in asked}), 4 * spark.sparkContext.defaultParallelism))
    own, moves = (df.repartition(parts, "source").groupBy("source") for df in (rows, reach.moves()))
    sizes = {r.k: r.n for r in own.cogroup(moves).applyInPandas(run, "k int, n long").collect()}
    return [sizes[k] for k in range(len(asked))]


def _sizes_on_frames(reach: Reach, asked: list[tuple[int, Automaton]]) -> list[int]:
    """Where all that the sources reach has been found, its moves serve; else those of the whole graph."""
    letters, spark = reach.letters, reach.steps.sparkSession
    steps, on = (reach.moves(), ["source", "src"]) if reach.whole else (reach.steps, ["src"])
    starts = [(k, s, s, q) for k, (s, m) in enumerate(asked) for q in sorted(m.initial)]
    arcs = [(k, *arc) for k, (_, m) in enumerate(asked) for arc in letter_arcs(m, letters)]
    moves = spark.createDataFrame(arcs, "k int, q int, letter int, q2 int")
    if len(arcs) <= BROADCAST_ARCS:
        moves = F.broadcast(moves)
    seen = frontier = written(spark.createDataFrame(starts, "k int, source long, src long, q int"), "product")
    while True:
        ahead = frontier.join(steps, on).join(moves, ["k", "q", "letter"]).select("k", "source", F.col("dst").alias("src"), F.col("q2").alias("q")).distinct()
        frontier = written(ahead.join(seen, ["k", "src", "q"], "left_anti").select(seen.columns), "product")
        if frontier.isEmpty():
            break
        seen = seen.unionByName(frontier)
    sizes = {r.k: r.n for r in seen.groupBy("k").agg(F.count(F.lit(1)).alias("n")).collect()}
    return [sizes.get(k, 0) for k in range(len(asked))]
