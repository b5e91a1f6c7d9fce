"""Samples of paths from a source to given nodes. All random choices are hashes of seed, round and draw."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from path_by_example.functions.draws import uniform_column
from path_by_example.operators.graph import LabeledGraph
from path_by_example.operators.paths import enumerate_paths, walk_counts
from path_by_example.scratch import written


class HashSampler:
    """The z paths of every node with the smallest hashes, out of all: without replacement within a round."""

    def __init__(self, g: LabeledGraph, s: int, max_len: int):
        self.paths = enumerate_paths(g, s, max_len).select("v", "path", "word")
        self.sizes = self.paths.groupBy("v").agg(F.count(F.lit(1)).cast("double").alias("bound"))

    def draw(self, nodes: DataFrame, z: int, turn: int, seed: int) -> DataFrame:
        """(v, path, word, ok)."""
        text = F.concat_ws("/", F.col("path").cast("array<string>"))
        order = Window.partitionBy("v").orderBy(F.md5(F.concat_ws("|", F.lit(str(seed)), F.lit(str(turn)), text)), text)
        some = self.paths.join(nodes.select("v"), "v", "left_semi").withColumn("r", F.row_number().over(order)).filter(F.col("r") <= z)
        return some.select("v", "path", "word", F.lit(True).alias("ok"))


class WalkCountSampler:
    """Uniform over the bounded paths to each node: walks drawn backward in proportion to forward walk counts,
    those that meet a node twice rejected. All nodes of a round move together, one join a step.

    The ways into a node are rows with their shares of the unit interval. So that a draw meets about one way
    and not all, the interval is cut into as many cells as there are ways, and draws join on the cell: the
    ways of a hub, and the draws that pass it, are spread over its cells.
    """

    def __init__(self, g: LabeledGraph, s: int, max_len: int):
        self.s, self.max_len, self.spark = s, max_len, g.edges.sparkSession
        counts = written(walk_counts(g, s, max_len, avoid_source=True).select("v", "len", "n_walks"), "counts")
        at_start = self.spark.createDataFrame([(s, 0, 1.0)], "v long, len int, n_walks double")
        before = counts.unionByName(at_start).select(F.col("v").alias("u"), (F.col("len") + 1).alias("r"), F.col("n_walks").alias("w"))
        steps = g.steps().select(F.col("src").alias("u"), F.col("dst").alias("x"), "word").filter(F.col("x") != s)
        each = steps.join(before.filter(F.col("r") <= max_len), "u")
        totals = each.groupBy("x", "r").agg(F.sum("w").alias("total"), F.count(F.lit(1)).alias("cells"))
        order = Window.partitionBy("x", "r").orderBy("u", "word").rowsBetween(Window.unboundedPreceding, 0)
        shares = each.join(totals, ["x", "r"]).withColumn("share", F.col("w") / F.col("total")).withColumn("high", F.sum("share").over(order))
        ways = shares.select("x", "r", "u", "word", (F.col("high") - F.col("share")).alias("low"), "high", "cells")
        cell = lambda c: F.least(F.floor(F.col(c) * F.col("cells")), F.col("cells") - 1)
        self.ways = written(ways.select("x", "r", "u", "word", "low", "high", F.explode(F.sequence(cell("low"), cell("high"))).alias("cell")), "ways")
        self.cells = written(totals.select("x", "r", "cells"), "cells")
        lengths = counts.groupBy("v").agg(F.sort_array(F.collect_list(F.struct(F.col("len").alias("r"), F.col("n_walks").alias("w")))).alias("by"))
        self.lengths = written(lengths.select("v", "by", F.aggregate("by", F.lit(0.0), lambda t, y: t + y["w"]).alias("bound")), "lengths")
        self.sizes = self.lengths.select("v", "bound")

    @staticmethod
    def _chosen(options, level):
        """The first option, of at most ``max_len``, at which the running weight passes ``level``."""
        zero = F.struct(level.alias("left"), F.lit(None).cast("int").alias("at"), F.lit(0).alias("i"))
        fold = F.aggregate(
            options, zero,
            lambda a, y: F.struct(
                (a["left"] - y["w"]).alias("left"),
                F.when(a["at"].isNull() & (a["left"] < y["w"]), a["i"] + 1).otherwise(a["at"]).alias("at"),
                (a["i"] + 1).alias("i"),
            ),
        )
        return F.element_at(options, F.coalesce(fold["at"], F.size(options)))

    def draw(self, nodes: DataFrame, z: int, turn: int, seed: int) -> DataFrame:
        """(v, path, word, ok): z tries a node; those not ok are rejected walks."""
        key = lambda k: uniform_column(seed, turn, F.col("v"), F.col("draw"), k)
        tries = nodes.select("v").join(self.lengths, "v").withColumn("draw", F.explode(F.sequence(F.lit(1), F.lit(z))))
        first = self._chosen(F.col("by"), key(0) * F.col("bound"))
        now = tries.select("v", "draw", F.col("v").alias("x"), first["r"].alias("r"), F.array("v").alias("path"), F.array().cast("array<string>").alias("word"), F.lit(True).alias("ok"))
        done = None
        for k in range(1, self.max_len + 1):
            met = now.join(self.cells, ["x", "r"]).withColumn("u01", key(k))
            met = met.withColumn("cell", F.least(F.floor(F.col("u01") * F.col("cells")), F.col("cells") - 1))
            way = self.ways.select("x", "r", "cell", F.col("u").alias("_u"), F.col("word").alias("_word"), "low", "high")
            # rounding may leave a gap under 1 at the end of the last way
            last = F.col("high") >= 1 - 1e-9
            hit = met.join(way, ["x", "r", "cell"]).filter((F.col("u01") >= F.col("low")) & ((F.col("u01") < F.col("high")) | last))
            moved = hit.select(
                "v", "draw", F.col("_u").alias("x"), (F.col("r") - 1).alias("r"), F.array_prepend("path", F.col("_u")).alias("path"),
                F.concat("_word", "word").alias("word"), (F.col("ok") & ~F.array_contains("path", F.col("_u"))).alias("ok"),
            )
            moved = written(moved, "draws")
            over = moved.filter("r = 0 or not ok")
            done = over if done is None else done.unionByName(over)
            now = moved.filter("r > 0 and ok")
        return done.select("v", "path", "word", "ok")


class ForwardSampler:
    """Self-avoiding walks from the source; each prefix is a sample for its end.

    A walker's free moves are rows, of which the one of the least hash is taken, in a partial aggregate.
    ``weight`` plain counts samples alike; inverse_prob weighs a sample by one over its probability.
    """

    def __init__(self, g: LabeledGraph, s: int, max_len: int, weight: str = "plain"):
        self.s, self.max_len, self.weight, self.spark = s, max_len, weight, g.edges.sparkSession
        self.steps = g.steps().select(F.col("src").alias("x"), "dst", F.col("word").alias("_word"))
        self.sizes = walk_counts(g, s, max_len, avoid_source=True).groupBy("v").agg(F.sum("n_walks").alias("bound"))

    def walks(self, n_walkers: int, turn: int, seed: int) -> DataFrame:
        """(v, path, word, weight) of all prefixes."""
        now = self.spark.range(n_walkers).select(
            F.col("id").alias("walker"), F.lit(self.s).cast("long").alias("x"), F.array(F.lit(self.s).cast("long")).alias("path"), F.array().cast("array<string>").alias("word"), F.lit(1.0).alias("weight")
        )
        met = None
        for k in range(self.max_len):
            free = now.join(self.steps, "x").filter(~F.array_contains("path", F.col("dst")))
            lot = F.xxhash64(F.lit(seed), F.lit(turn), F.col("walker"), F.lit(k), F.col("dst"), F.col("_word"))
            drawn = free.groupBy("walker").agg(F.min(F.struct(lot.alias("lot"), "dst", "_word")).alias("w"), F.count(F.lit(1)).alias("n"))
            now = written(now.join(drawn, "walker").select(
                "walker", F.col("w.dst").alias("x"), F.array_append("path", F.col("w.dst")).alias("path"), F.concat("word", "w._word").alias("word"), (F.col("weight") * F.col("n")).alias("weight")
            ), "walkers")
            each = now.select(F.col("x").alias("v"), "path", "word", "weight")
            met = each if met is None else met.unionByName(each)
        return met

    def draw(self, nodes: DataFrame, z: int, turn: int, seed: int) -> DataFrame:
        """(v, path, word, ok): z walks a node of the set, as many in all."""
        walks = self.walks(z * max(1, nodes.count()), turn, seed).join(nodes.select("v"), "v", "left_semi")
        return walks.select("v", "path", "word", F.lit(True).alias("ok"), *([F.col("weight")] if self.weight == "inverse_prob" else []))


SAMPLERS = {"hash": HashSampler, "walk_count": WalkCountSampler, "forward": ForwardSampler}
