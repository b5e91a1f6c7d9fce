"""Labelled graphs as frames, and what is measured on them.

vertices: id BIGINT, label STRING. edges: src BIGINT, dst BIGINT, label STRING, ts TIMESTAMP (may be
null). An undirected edge is two rows. Edges are identified by (src, dst, label), so parallel edges of
different labels are edges of their own. A null label is the symbol ``''``.
"""

from __future__ import annotations

import itertools
from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from path_by_example.functions.hashing import hash_number
from path_by_example.operators.compact import CompactGraph
from path_by_example.scratch import removed, there, written

SYMBOL_MODES = ("node", "edge", "pair", "interleave")
#: A graph of at most as many moves is gathered as arrays of some 25 bytes a move.
COMPACT_MOVES = 10_000_000
#: Moves that pass through the driver at once.
GATHERED_MOVES = 500_000
SEPARATOR = "\x1f"


@dataclass(frozen=True)
class LabeledGraph:
    vertices: DataFrame
    edges: DataFrame
    directed: bool = True
    symbols: str = "edge"

    @staticmethod
    def from_frames(vertices: DataFrame, edges: DataFrame, directed: bool = True, symbols: str = "edge") -> LabeledGraph:
        """Cast to the schema; the rows of an undirected graph are doubled."""
        if symbols not in SYMBOL_MODES:
            raise ValueError(f"symbols must be one of {SYMBOL_MODES}")
        label = lambda df: (F.coalesce(F.col("label").cast("string"), F.lit("")) if "label" in df.columns else F.lit("")).alias("label")
        v = vertices.select(F.col("id").cast("long").alias("id"), label(vertices)).distinct()
        ts = (F.col("ts") if "ts" in edges.columns else F.lit(None)).cast("timestamp").alias("ts")
        e = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), label(edges), ts)
        e = e.filter(F.col("src").isNotNull() & F.col("dst").isNotNull())
        if not directed:
            e = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "label", "ts"))
        e = e.groupBy("src", "dst", "label").agg(F.min("ts").alias("ts"))
        return LabeledGraph(v, e, directed, symbols)

    def steps(self) -> DataFrame:
        """(src, dst, word): the symbols that a move along an edge appends; several rows only for parallel edges."""
        named = self.edges.select("src", "dst", "label")
        if self.symbols == "edge":
            return named.select("src", "dst", F.array("label").alias("word"))
        entered = self.vertices.select(F.col("id").alias("dst"), F.col("label").alias("node"))
        both = named.join(entered, "dst", "left").withColumn("node", F.coalesce("node", F.lit("")))
        word = {
            "node": F.array("node"),
            "pair": F.array(F.concat_ws(":", "label", "node")),
            "interleave": F.array("label", "node"),
        }[self.symbols]
        return both.select("src", "dst", word.alias("word")).distinct()

    def compact(self, most: int = COMPACT_MOVES) -> CompactGraph | None:
        """The graph as arrays, where it has at most ``most`` moves; they are counted before anything is gathered."""
        known = self.__dict__.get("_compact")
        if known is None or known[0] < most:
            moves = self.kept_moves() if self.edges.count() > most else self._moves()
            n = moves.count()
            known = (most, self._gathered(moves, n) if n <= most else None)
            object.__setattr__(self, "_compact", known)
        return known[1]

    def _moves(self) -> DataFrame:
        return self.steps().select("src", "dst", F.concat_ws(SEPARATOR, "word").alias("word"))

    def kept_moves(self) -> DataFrame:
        """(src, dst, word), written once: a larger graph is read from there, a hop of all sources at a time."""
        known = self.__dict__.get("_kept")
        if known is None or not there(known):
            known = written(self._moves(), "moves")
            object.__setattr__(self, "_kept", known)
        return known

    def lettered(self) -> tuple[DataFrame, list[tuple[str, ...]]]:
        """(src, dst, letter) of a graph too large to gather, and its letters in the order of ``compact``."""
        moves = self.kept_moves()
        names = sorted(self._named(r.word) for r in moves.select("word").distinct().collect())
        rows = [(SEPARATOR.join(w), k) for k, w in enumerate(names)]
        numbers = moves.sparkSession.createDataFrame(rows, "word string, letter int")
        return moves.join(F.broadcast(numbers), "word").select("src", "dst", "letter"), names

    def _named(self, word: str) -> tuple[str, ...]:
        return tuple(word.split(SEPARATOR)) if self.symbols == "interleave" else (word,)

    def _gathered(self, moves: DataFrame, n: int) -> CompactGraph:
        """The n moves as arrays: larger graphs are written and come in parts, so that the driver holds one part besides the arrays."""
        parts = max(1, -(-n // GATHERED_MOVES))
        kept = written(moves, "moves") if parts > 1 else moves
        src, dst, letter = np.empty(n, np.int64), np.empty(n, np.int64), np.empty(n, np.int32)
        met: dict[str, int] = {}
        end = 0
        for k in range(parts):
            rows = (kept.filter(F.pmod(F.xxhash64("src", "dst", "word"), F.lit(parts)) == k) if parts > 1 else kept).toArrow()
            codes = rows.column("word").combine_chunks().dictionary_encode()
            own = np.array([met.setdefault(w, len(met)) for w in codes.dictionary.to_pylist()], np.int32)
            here = slice(end, end + rows.num_rows)
            src[here], dst[here] = rows.column("src").to_numpy(), rows.column("dst").to_numpy()
            letter[here] = own[codes.indices.to_numpy()]
            end = here.stop
        if end != n:
            raise RuntimeError(f"{n} moves were counted and {end} gathered")
        if parts > 1:
            removed(kept)
        names = [self._named(w) for w in met]
        order = sorted(range(len(names)), key=names.__getitem__)
        place = np.empty(len(names), np.int32)
        place[order] = np.arange(len(names))
        return CompactGraph.of(src, dst, place[letter] if n else letter, [names[k] for k in order])

    def restricted(self, alphabet: list[str]) -> LabeledGraph:
        """Only edges whose label is in the alphabet of an edge-symbol automaton; the filter reaches the scan."""
        return replace(self, edges=self.edges.filter(F.col("label").isin(alphabet)))


def degrees(g: LabeledGraph) -> DataFrame:
    return g.edges.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("degree"))


def degree_tail(g: LabeledGraph) -> DataFrame:
    """(degree, nodes, at_least): how many nodes have each degree, and at least that degree."""
    from path_by_example.operators.order import numbered

    counts = degrees(g).groupBy("degree").agg(F.count(F.lit(1)).alias("nodes"))
    return numbered(counts, [F.desc("degree")], "_place", {"at_least": "nodes"}).drop("_place")


def label_histogram(g: LabeledGraph, of: str = "vertices") -> DataFrame:
    frame = g.vertices if of == "vertices" else g.edges
    return frame.groupBy("label").agg(F.count(F.lit(1)).alias("n"))


def homophily(g: LabeledGraph) -> DataFrame:
    """(edges, same, share, chance): edges that join equal labels, and what random labels would give."""
    a = g.vertices.select(F.col("id").alias("src"), F.col("label").alias("la"))
    b = g.vertices.select(F.col("id").alias("dst"), F.col("label").alias("lb"))
    met = g.edges.join(a, "src").join(b, "dst").agg(F.count(F.lit(1)).alias("edges"), F.count_if(F.col("la") == F.col("lb")).alias("same"))
    sizes = g.vertices.groupBy("label").agg(F.count(F.lit(1)).alias("n"))
    chance = sizes.agg((F.sum(F.col("n") * F.col("n")) / (F.sum("n") * F.sum("n"))).alias("chance"))
    return met.crossJoin(F.broadcast(chance)).select("edges", "same", (F.try_divide("same", "edges")).alias("share"), "chance")


def hops(g: LabeledGraph, seeds: DataFrame, max_hops: int, direction: str = "out") -> DataFrame:
    """(id, hop): least number of moves from any seed (``seeds``: id), up to ``max_hops``."""
    out = g.edges.select(F.col("src").alias("id"), F.col("dst").alias("next"))
    back = g.edges.select(F.col("dst").alias("id"), F.col("src").alias("next"))
    moves = {"out": out, "in": back, "both": out.unionByName(back)}[direction].distinct()
    seen = written(seeds.select(F.col("id").cast("long").alias("id"), F.lit(0).alias("hop")).distinct(), "hops")
    frontier = seen
    for hop in range(1, max_hops + 1):
        reached = frontier.select("id").join(moves, "id").select(F.col("next").alias("id")).distinct()
        frontier = written(reached.join(seen, "id", "left_anti").withColumn("hop", F.lit(hop)), "hops")
        seen = seen.unionByName(frontier)
    return seen


def sampled_sources(g: LabeledGraph, n: int | None, seed: int = 42) -> DataFrame:
    """n nodes with out-edges in the order of their hash; all when n is None."""
    nodes = g.edges.select(F.col("src").alias("id")).distinct()
    return nodes if n is None else nodes.orderBy(hash_number(F.lit(seed), F.col("id")), "id").limit(n)


def pair_distances(g: LabeledGraph, sources: DataFrame, max_hops: int | None = None) -> DataFrame:
    """(source, id, hop) for pairs reached from the sources: many searches as one frame, until nothing is new."""
    moves = g.edges.select(F.col("src").alias("id"), F.col("dst").alias("next")).distinct()
    seen = written(sources.select(F.col("id").alias("source"), "id", F.lit(0).alias("hop")), "pairs")
    frontier = seen
    for hop in itertools.count(1):
        if max_hops is not None and hop > max_hops:
            break
        reached = frontier.join(moves, "id").select("source", F.col("next").alias("id")).distinct()
        frontier = written(reached.join(seen, ["source", "id"], "left_anti").withColumn("hop", F.lit(hop)), "pairs")
        if frontier.isEmpty():
            break
        seen = seen.unionByName(frontier)
    return seen


def effective_diameter(g: LabeledGraph, q: float = 0.9, sources: int | None = 30, max_hops: int | None = None) -> float:
    """The interpolated q-quantile of distances of reached pairs, from sampled sources."""
    far = pair_distances(g, sampled_sources(g, sources), max_hops).filter("hop > 0")
    return float(far.agg(F.percentile("hop", F.lit(q)).alias("d")).first().d or 0.0)


def snapshot_at(g: LabeledGraph, at) -> LabeledGraph:
    """The graph of edges no later than ``at``."""
    return replace(g, edges=g.edges.filter(F.col("ts") <= F.lit(at).cast("timestamp")))


def snapshot_window(g: LabeledGraph, start, end) -> LabeledGraph:
    return replace(g, edges=g.edges.filter((F.col("ts") > F.lit(start).cast("timestamp")) & (F.col("ts") <= F.lit(end).cast("timestamp"))))


def small_subgraphs(g: LabeledGraph, n_graphs: int = 15, max_nodes: int = 6, seed: int = 42) -> DataFrame:
    """(graph, id): connected neighbourhoods of at most ``max_nodes`` nodes around sampled sources."""
    near = pair_distances(g, sampled_sources(g, n_graphs, seed), 2)
    order = Window.partitionBy("source").orderBy("hop", hash_number(F.lit(seed), F.col("id")), "id")
    first = near.withColumn("r", F.row_number().over(order)).filter(F.col("r") <= max_nodes)
    names = Window.orderBy(hash_number(F.lit(seed), F.col("source")), "source")  # n_graphs rows
    graphs = first.select("source").distinct().withColumn("graph", F.row_number().over(names))
    return first.join(graphs, "source").select("graph", "source", "id", "hop")
