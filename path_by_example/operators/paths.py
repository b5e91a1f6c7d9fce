"""Bounded paths from sources, their words, and what an automaton accepts of them.

A path frame holds src, v (its end), path, word, len. One hop is one join of the frontier with the step
table; a path leaves the frontier when its mode forbids its next move. Every hop is written to the scratch
folder, so no hop is computed twice and the lineage stays short.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from path_by_example.operators.automaton import Automaton, Runner
from path_by_example.operators.graph import LabeledGraph, hops
from path_by_example.operators.regex import parse_regex, regex_to_automaton
from path_by_example.scratch import written

MODES = ("simple", "simple_or_cycle", "trail", "walk", "shortest")


def sources_frame(g: LabeledGraph, sources) -> DataFrame:
    """From one id, several ids or a frame (id)."""
    if isinstance(sources, DataFrame):
        return sources.select(F.col("id").cast("long").alias("id"))
    ids = [sources] if isinstance(sources, int) else list(sources)
    return g.edges.sparkSession.createDataFrame([(int(i),) for i in ids], "id long")


def enumerate_paths(
    g: LabeledGraph,
    sources,
    max_len: int,
    mode: str = "simple",
    automaton: Automaton | None = None,
    prune_dead: bool = False,
    hops_to_target: DataFrame | None = None,
) -> DataFrame:
    """All paths of 1 .. max_len edges. With an automaton, ``accepted``; ``prune_dead`` then drops dead words early.

    ``hops_to_target`` (id, hop) keeps only prefixes that can still reach the target in time.
    """
    if mode not in MODES:
        raise ValueError(f"mode must be one of {MODES}")
    run = Runner(automaton) if automaton else None
    steps = g.steps().select(F.col("src").alias("_at"), "dst", F.col("word").alias("_step"))
    if hops_to_target is not None:
        steps = steps.join(hops_to_target.select(F.col("id").alias("dst"), F.col("hop").alias("_togo")), "dst")
    start = sources_frame(g, sources)
    frontier = start.select(
        F.col("id").alias("src"), F.col("id").alias("v"), F.array("id").alias("path"), F.array().cast("array<string>").alias("word"),
        F.lit(0).alias("len"), *([run.start().cast("int").alias("state")] if run else []),
    )
    met: DataFrame | None = None
    for hop in range(1, max_len + 1):
        ahead = frontier.join(steps, F.col("v") == F.col("_at"))
        if mode in ("simple", "shortest"):
            ahead = ahead.filter(~F.array_contains("path", F.col("dst")))
        elif mode == "simple_or_cycle":
            ahead = ahead.filter(((F.col("v") != F.col("src")) | (F.col("len") == 0)) & (~F.array_contains("path", F.col("dst")) | (F.col("dst") == F.col("src"))))
        elif mode == "trail":
            pair = F.transform(F.sequence(F.lit(1), F.size("path") - 1), lambda i: F.array(F.element_at("path", i), F.element_at("path", i + 1)))
            used = F.when(F.col("len") > 0, F.arrays_zip(pair.alias("e"), _pieces("word", "len").alias("w")))
            again = F.exists(used, lambda x: (x["e"] == F.array("v", "dst")) & (x["w"] == F.col("_step")))
            ahead = ahead.filter(~F.coalesce(again, F.lit(False)))
        if hops_to_target is not None:
            ahead = ahead.filter(F.lit(hop) + F.col("_togo") <= max_len)
        state = [F.aggregate("_step", F.col("state"), run.step).alias("state")] if run else []
        following = ahead.select(
            "src", F.col("dst").alias("v"), F.array_append("path", F.col("dst")).alias("path"), F.concat("word", "_step").alias("word"), F.lit(hop).alias("len"), *state
        )
        if run and prune_dead:
            following = following.filter("state >= 0")
        frontier = written(following, "paths")
        met = frontier if met is None else met.unionByName(frontier)
    if met is None:
        met = frontier.filter("false")
    if run:
        met = met.withColumn("accepted", run.is_final(F.col("state"))).drop("state")
    if mode == "shortest":
        least = met.groupBy("src", "v").agg(F.min("len").alias("len"))
        met = met.join(least, ["src", "v", "len"]).select(met.columns)
    return met


def _pieces(word: str, n: str):
    """The word cut into the equal parts that n edges appended."""
    each = F.size(word) / F.col(n)
    return F.transform(F.sequence(F.lit(1), F.col(n)), lambda i: F.slice(word, (F.lit(1) + (i - 1) * each).cast("int"), each.cast("int")))


def paths_between(g: LabeledGraph, s: int, t: int, max_len: int, method: str = "pruned") -> DataFrame:
    """Simple paths from s to t; ``pruned`` by hops left to t, or ``bidirectional`` from both ends."""
    if method == "pruned":
        back = written(hops(g, sources_frame(g, t), max_len, "in"), "hops")
        return enumerate_paths(g, s, max_len, hops_to_target=back).filter(F.col("v") == t)
    from dataclasses import replace

    zero = lambda f: f.select(F.lit(0).alias("len"), F.col("id").alias("v"), F.array("id").alias("path"), F.array().cast("array<string>").alias("word"))
    part = ("len", "v", "path", "word")
    forth = enumerate_paths(g, s, (max_len + 1) // 2).select(*part)
    steps = g.steps()
    turned = _Turned(replace(g), steps.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "word"))
    back = enumerate_paths(turned, t, max_len // 2).select(*part).unionByName(zero(sources_frame(g, t)))
    left = forth.select(F.col("v").alias("mid"), F.col("path").alias("p1"), F.col("word").alias("w1"), F.col("len").alias("n1"))
    right = back.select(F.col("v").alias("mid"), F.col("path").alias("p2"), F.col("word").alias("w2"), F.col("len").alias("n2"))
    both = left.join(right, "mid").filter((F.col("n1") == F.col("n2")) | (F.col("n1") == F.col("n2") + 1))
    rest = F.slice(F.reverse("p2"), 2, F.size("p2"))
    apart = both.filter(~F.arrays_overlap("p1", rest) | (F.size("p2") == 1))
    each = F.when(F.col("n2") > 0, F.flatten(F.reverse(_pieces("w2", "n2")))).otherwise(F.array().cast("array<string>"))
    return apart.select(
        F.lit(s).cast("long").alias("src"), F.lit(t).cast("long").alias("v"), F.concat("p1", rest).alias("path"), F.concat("w1", each).alias("word"), (F.col("n1") + F.col("n2")).alias("len")
    )


class _Turned:
    """A graph read against its edges; words are those of the original moves."""

    def __init__(self, g: LabeledGraph, steps: DataFrame):
        self.edges, self._steps = g.edges, steps

    def steps(self) -> DataFrame:
        return self._steps


def support_confidence(g: LabeledGraph, m: Automaton, s, max_len: int, mode: str = "simple") -> DataFrame:
    """(src, v, n_paths, support, confidence) of all nodes reached."""
    each = enumerate_paths(g, s, max_len, mode, m)
    return each.groupBy("src", "v").agg(F.count(F.lit(1)).alias("n_paths"), F.count_if("accepted").alias("support")).withColumn("confidence", F.col("support") / F.col("n_paths"))


def pair_accepted(g: LabeledGraph, m: Automaton, s, max_len: int) -> DataFrame:
    """(src, v, all_accepted): whether every path of the pair is accepted."""
    return enumerate_paths(g, s, max_len, "simple", m).groupBy("src", "v").agg(F.bool_and("accepted").alias("all_accepted"))


def path_query(g: LabeledGraph, s, regex: str | Automaton, max_len: int, mode: str = "simple") -> DataFrame:
    """(src, v): nodes with an accepted path; with ``walk`` by states alone, in polynomial work."""
    m = regex if isinstance(regex, Automaton) else regex_to_automaton(parse_regex(regex))
    if mode != "walk":
        return enumerate_paths(g, s, max_len, mode, m, prune_dead=True).filter("accepted").select("src", "v").distinct()
    run = Runner(m)
    steps = g.steps().select(F.col("src").alias("v"), "dst", F.col("word").alias("_step"))
    now = sources_frame(g, s).select(F.col("id").alias("src"), F.col("id").alias("v"), run.start().cast("int").alias("state"))
    seen = written(now, "states")
    now = seen
    found = None
    for _ in range(max_len):
        ahead = now.join(steps, "v").select("src", F.col("dst").alias("v"), F.aggregate("_step", F.col("state"), run.step).alias("state")).filter("state >= 0").distinct()
        now = written(ahead.join(seen, ["src", "v", "state"], "left_anti"), "states")
        reached = ahead.filter(run.is_final(F.col("state"))).select("src", "v")
        found = reached if found is None else found.unionByName(reached)
        if now.isEmpty():
            break
        seen = seen.unionByName(now)
    return found.distinct()


def walk_counts(g: LabeledGraph, s, max_len: int, avoid_source: bool = False) -> DataFrame:
    """(src, v, len, n_walks): numbers of walks, an upper bound of the numbers of paths."""
    steps = g.steps().select(F.col("src").alias("_at"), "dst")
    now = sources_frame(g, s).select(F.col("id").alias("src"), F.col("id").alias("v"), F.lit(1.0).alias("n_walks"))
    met = None
    for hop in range(1, max_len + 1):
        ahead = now.join(steps, F.col("v") == F.col("_at"))
        if avoid_source:
            ahead = ahead.filter(F.col("dst") != F.col("src"))
        now = written(ahead.groupBy("src", F.col("dst").alias("v")).agg(F.sum("n_walks").alias("n_walks")), "walks")
        each = now.select("src", "v", F.lit(hop).alias("len"), "n_walks")
        met = each if met is None else met.unionByName(each)
    return met


def words_of(paths: DataFrame) -> DataFrame:
    """(word, n): distinct words and how many paths have each."""
    return paths.groupBy("word").agg(F.count(F.lit(1)).alias("n"))


