"""The experiments, on graphs of the given tables: every function returns (graph, query_id, setting, metric, value).

Queries are drawn by rule and go through all settings as one batch, a task each. Measures are taken on the
frames of all queries at once.
"""

from __future__ import annotations

import hashlib
import itertools
import time
from collections.abc import Callable, Iterable, Iterator
from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from path_by_example.functions.hashing import hash_number
from path_by_example.operators import metrics
from path_by_example.operators.automaton import accept_all
from path_by_example.operators.choose_tail import infer_from_rows
from path_by_example.operators.compact import CompactGraph
from path_by_example.operators.graph import LabeledGraph, sampled_sources, small_subgraphs, snapshot_at
from path_by_example.operators.reach import reach_of
from path_by_example.operators.regex import automaton_to_regex, parse_regex, regex_to_automaton
from path_by_example.plans.batch import METHODS, Counters, Query, answers, compact_infer, compact_rank, compact_reduce, reports, solved, truths, with_changes
from path_by_example.plans.query import Params
from path_by_example.scratch import written

SCHEMA = "graph string, query_id int, setting string, metric string, value double"
KEYS = ("query_id", "setting", "k")
PAIRS = 20

#: Tuned settings, by the graph each stands in for.
TUNED = {
    "g1": Params(eta=0.01, z=2000, d=2), "g2": Params(eta=0.001, z=500, d=2), "g3": Params(eta=0.01, z=2000, d=2),
    "g4": Params(eta=0.01, z=1000, d=2), "g5": Params(eta=0.01, z=1000, d=2), "g7": Params(eta=0.01, z=1000, d=2),
}
#: Bounds of path length of the experiments.
LENGTHS = {"g1": 5, "g2": 5, "g3": 4, "g4": 4, "g5": 6, "g7": 3}


#: Settings that ``grid_search`` finds for these graphs themselves, on 20 queries at sf0.01.
SEARCHED = {
    "g1": replace(TUNED["g1"], eta=0.0001, z=2000, percent=40), "g2": replace(TUNED["g2"], eta=0.0001, z=500, percent=40), "g3": replace(TUNED["g3"], eta=0.001, z=500, percent=40, d=1),
    "g4": replace(TUNED["g4"], eta=0.0001, z=500, d=1), "g5": replace(TUNED["g5"], eta=0.0001, z=500, percent=40), "g7": replace(TUNED["g7"], eta=0.0001, z=500),
}


def tuned(name: str, **changes) -> Params:
    return replace(TUNED[name], max_len=LENGTHS[name], **changes)


def _lot(*parts) -> int:
    return int(hashlib.md5("|".join(map(str, parts)).encode()).hexdigest()[:12], 16)


def compact_sources(g: CompactGraph, seed: int = 42) -> Iterator[int]:
    """Places of nodes with out-edges, in the order of their hash: two numbers a node are held, no objects."""
    able = np.flatnonzero(np.diff(g.out_start) > 0)
    lots = np.fromiter((_lot(seed, g.ids[k]) for k in able), np.int64, len(able))
    return map(int, able[np.lexsort((able, lots))])


def exemplars(g: LabeledGraph, n: int, max_len: int, seed: int = 42) -> list[Query]:
    """Sources in hash order, each with a hash-drawn node it reaches; sources that reach none are passed over."""
    c = g.compact()
    if c is None:
        return exemplars_afar(g, n, max_len, seed)
    found: list[Query] = []
    for s in compact_sources(c, seed):
        near = np.flatnonzero(c.hops(np.array([s]), max_len) > 0)
        if len(near):
            t = min(near.tolist(), key=lambda k, s=s: (_lot(seed, c.ids[s], c.ids[k]), k))
            found.append((len(found), int(c.ids[s]), int(c.ids[t]), None))
        if len(found) == n:
            break
    return found


def exemplars_afar(g: LabeledGraph, n: int, max_len: int, seed: int) -> list[Query]:
    """The same pairs, on frames: n sources at first, and twice as many while too few of them reach a node."""
    take = n
    while True:
        sources = [r.id for r in sampled_sources(g, take, seed).collect()]
        reach = reach_of(g, tuple(sorted(sources)))
        reach.grow(max_len)
        near = reach.seen.filter(F.col("hop").between(1, max_len))
        lot = F.struct(hash_number(F.lit(seed), F.col("source"), F.col("id")).alias("lot"), "id")
        target = {r.source: r.t.id for r in near.groupBy("source").agg(F.min(lot).alias("t")).collect()}
        found = [(s, target[s]) for s in sources if s in target][:n]
        if len(found) == n or len(sources) < take:
            return [(i, s, t, None) for i, (s, t) in enumerate(found)]
        take *= 2


def compared(name: str, g: LabeledGraph, queries: list[Query], settings: dict[str, Params], methods: Iterable[str] = METHODS) -> DataFrame:
    """Times, work and quality of the guided method, and of uniform sampling, against the exhaustive answer."""
    spark = g.edges.sparkSession
    rows = solved(g, queries, settings, None, methods, truth=True)
    sizes = spark.createDataFrame([(s, p.k) for s, p in settings.items()], "setting string, k int")
    keyed = lambda df: df.join(F.broadcast(sizes), "setting")
    truth, exact = written(keyed(answers(rows, "exhaustive")), "truth"), written(keyed(truths(rows)), "exact")
    said = keyed(reports(rows))
    parts = [said.select("query_id", "setting", "metric", "value")]
    # a query without true nodes has no quality
    known = truth.groupBy(*KEYS).agg(F.count(F.lit(1)).cast("double").alias("true_nodes"))
    parts.append(known.select("query_id", "setting", F.lit("true_nodes").alias("metric"), F.col("true_nodes").alias("value")))
    for method in [m for m in methods if m != "exhaustive"]:
        mine = written(keyed(answers(rows, method)), "answer")
        found = metrics.all_metrics(truth, mine, exact, "k", KEYS)
        every = known.select(*KEYS, "true_nodes", F.explode(F.array(*map(F.lit, ("accuracy", "tie_aware_accuracy", "ndcg", "spearman", "kendall", "confidence_similarity")))).alias("metric"))
        # nothing found is no accuracy; ranks of fewer than two shared nodes say nothing
        filled = every.join(found, [*KEYS, "metric"], "left").withColumn("value", F.when(F.col("metric").isin("accuracy", "tie_aware_accuracy", "ndcg"), F.coalesce("value", F.lit(0.0))).otherwise(F.col("value")))
        prefix = "" if method == "guided" else f"{method}_"
        parts.append(filled.filter("value is not null").select("query_id", "setting", F.concat(F.lit(prefix), "metric").alias("metric"), "value"))
        share = filled.filter("metric = 'accuracy'").select("query_id", "setting", F.lit(f"{prefix}share_of_true").alias("metric"), (F.col("value") * F.col("k") / F.col("true_nodes")).alias("value"))
        parts.append(share)
        if method == "guided":
            inside = rows.filter("kind = 'candidate'").select("query_id", "setting", "v")
            held = truth.join(inside, ["query_id", "setting", "v"], "left_semi").groupBy(*KEYS).agg(F.count(F.lit(1)).alias("n"))
            recall = known.join(held, list(KEYS), "left").select("query_id", "setting", F.lit("candidate_recall").alias("metric"), (F.coalesce("n", F.lit(0)) / F.col("true_nodes")).alias("value"))
            parts.append(recall)
    times = said.filter(F.col("metric").isin("seconds", "exhaustive_seconds", "uniform_seconds")).groupBy("query_id", "setting").pivot("metric", ["seconds", "exhaustive_seconds", "uniform_seconds"]).agg(F.first("value"))
    for other in ("exhaustive", "uniform"):
        parts.append(times.filter(f"{other}_seconds is not null").select("query_id", "setting", F.lit(f"log10_speedup_{other}").alias("metric"), F.log10(F.col(f"{other}_seconds") / F.col("seconds")).alias("value")))
    whole = parts[0]
    for one in parts[1:]:
        whole = whole.unionByName(one)
    return written(whole.select(F.lit(name).alias("graph"), "query_id", "setting", "metric", "value"), "compared")


def means(rows: DataFrame) -> DataFrame:
    """(graph, setting, metric, mean, median, n)."""
    return rows.groupBy("graph", "setting", "metric").agg(F.avg("value").alias("mean"), F.percentile("value", F.lit(0.5)).alias("median"), F.count("value").alias("n"))


def overall(name: str, g: LabeledGraph, n: int = PAIRS, **changes) -> DataFrame:
    """Run time by phase and quality of all three methods, at the published settings and at those searched for on these graphs."""
    p = tuned(name, **changes)
    return compared(name, g, exemplars(g, n, p.max_len), {"published": p, "searched": replace(SEARCHED[name], max_len=p.max_len, **changes)})


def crossing(name: str, g: LabeledGraph, lengths: Iterable[int], n: int = 5, methods: Iterable[str] = METHODS) -> DataFrame:
    """Times of all methods as the bound of path length grows, for the same sources and targets."""
    lengths = tuple(lengths)
    return compared(name, g, exemplars(g, n, min(lengths)), with_changes(tuned(name), "max_len", lengths), methods)


def varied(name: str, g: LabeledGraph, field: str, values: Iterable, n: int = PAIRS, **changes) -> DataFrame:
    """One parameter moved, the others at the tuned settings."""
    p = tuned(name, **changes)
    return compared(name, g, exemplars(g, n, p.max_len), with_changes(p, field, values), ("exhaustive", "guided"))


SWEEPS = {
    "k": (5, 10, 20, 50, 100), "theta": (0.1, 0.2, 0.3, 0.4, 0.5), "eta": (0.1, 0.01, 0.001, 0.0001), "d": (1, 2, 3),
    "z": (10, 50, 100, 500, 1000, 2000), "percent": (10, 20, 30, 40, 50), "max_len": (3, 4, 5, 6),
}

ABLATIONS: dict[str, dict] = {
    "whole": {}, "no_candidates": {"walk": "none"}, "plain_walk": {"walk": "plain"}, "one_round": {"max_rounds": 1}, "fixed_tail": {"ell": 1},
    "all_paths": {"sampler": "hash", "z": 1_000_000}, "other_learner": {"learner": "mml"}, "raw_support": {"support_mode": "draws"},
}


def ablations(name: str, g: LabeledGraph, n: int = PAIRS, which: Iterable[str] = tuple(ABLATIONS)) -> DataFrame:
    p = tuned(name)
    return compared(name, g, exemplars(g, n, p.max_len), {a: replace(p, **ABLATIONS[a]) for a in which}, ("exhaustive", "guided"))


def subgraph_survey(name: str, g: LabeledGraph, n_graphs: int = 15, max_nodes: int = 6, max_len: int = 4) -> DataFrame:
    """For small subgraphs: does the inferred language hold the shown words, is it short of everything, how long is its expression?

    Fifteen graphs of six nodes: what is gathered is bounded by the survey's own size.
    """
    spark = g.edges.sparkSession
    shown = small_subgraphs(g, n_graphs, max_nodes).collect()
    c = g.compact()
    rows: list[tuple] = []
    for i in sorted({r.graph for r in shown}):
        ids = np.array(sorted(r.id for r in shown if r.graph == i))
        s = next(r.source for r in shown if r.graph == i)
        source = np.repeat(np.arange(c.n), np.diff(c.out_start))
        inside = np.isin(c.ids[source], ids) & np.isin(c.ids[c.out_dst], ids)
        part = CompactGraph.of(c.ids[source[inside]], c.ids[c.out_dst[inside]], c.out_letter[inside], c.letters)
        found = [(int(part.ids[p[-1]]), part.ids[p].tolist(), tuple(a for x in w for a in part.letters[x])) for nodes, letters, _ in (part.paths(part.index(s), max_len) if part.n else ()) for p, w in zip(nodes, letters.tolist(), strict=True)]
        if not found:
            continue
        ends = sorted({v for v, _, _ in found})
        t = max(ends, key=lambda v: (sum(x == v for x, _, _ in found), -v))
        own = [(p, w) for v, p, w in found if v == t]
        m = infer_from_rows(own).automaton
        letters = {a for _, _, w in found for a in w}
        rows += [
            (name, i, "", "words", float(len({w for _, w in own}))), (name, i, "", "holds_words", float(all(m.accepts(w) for _, w in own))),
            (name, i, "", "short_of_all", float(not accept_all(letters).is_subset(m))), (name, i, "", "expression_chars", float(len(str(automaton_to_regex(m))))),
        ]
    return spark.createDataFrame(rows, SCHEMA)


#: What somebody would write for a few paths, from the tightest to the loosest.
FAMILIES: dict[str, Callable[[str, str, str], str]] = {
    "one": lambda a, b, c: f"{a}", "two": lambda a, b, c: f"{a} {b}", "three": lambda a, b, c: f"{a} {b} {c}", "either_after": lambda a, b, c: f"{a} ({b} | {c})", "either_before": lambda a, b, c: f"({a} | {b}) {c}",
    "optional": lambda a, b, c: f"{a} {b}? {c}", "repeat_then": lambda a, b, c: f"{a}+ {b}", "then_repeat": lambda a, b, c: f"{a} {b}+", "either_repeat": lambda a, b, c: f"({a} | {b})+ {c}", "ends_with": lambda a, b, c: f"({a} | {b} | {c})* {a}",
}


def fitting_expression(words: set[tuple[str, ...]], max_len: int) -> str | None:
    """Of the families over the letters of the words, the expression that holds all of them and as few others as can be."""
    letters = sorted({a for w in words for a in w})
    every = [w for n in range(1, max_len + 1) for w in itertools.product(letters, repeat=n)]
    best: tuple[int, int, str] | None = None
    for k, family in enumerate(FAMILIES.values()):
        for some in itertools.product(letters, repeat=3):
            text = family(*(f'"{x}"' for x in some))
            m = regex_to_automaton(parse_regex(text))
            if all(m.accepts(w) for w in words):
                mark = (sum(m.accepts(w) for w in every), k, text)
                best = min(best or mark, mark)
    return best[2] if best else None


def ground_truth(g: CompactGraph, n: int, max_len: int, seed: int = 42) -> list[tuple[int, int, int, str]]:
    """(query, source, target, expression): pairs by hash whose paths an expression of the families describes, where another node
    than the target has confidence 1 under it, that is all its bounded paths accepted."""
    made: list[tuple[int, int, int, str]] = []
    for s in compact_sources(g, seed):
        near = np.flatnonzero(g.hops(np.array([s]), max_len) > 0)
        if not len(near):
            continue
        t = min(near.tolist(), key=lambda k, s=s: (_lot(seed, g.ids[s], g.ids[k]), k))
        words = {w for _, w in g.paths_between(s, t, max_len)}
        text = fitting_expression(words, max_len) if len({a for w in words for a in w}) <= 5 else None
        if text is None:
            continue
        paths, hits = g.support(regex_to_automaton(parse_regex(text)), s, max_len)
        if any(k not in (s, t) for k in np.flatnonzero((paths > 0) & (hits == paths)).tolist()):
            made.append((len(made), s, t, text))
        if len(made) == n:
            break
    return made


def learner_comparison(name: str, g: LabeledGraph, n: int = 25, max_len: int = 3, learners: tuple[str, ...] = ("tails", "mml")) -> DataFrame:
    """Pairs whose paths follow a known expression. The nodes of confidence 1 are to be found again from the pair alone,
    by the whole method with either learner: precision, recall and the time to infer the automaton."""
    spark = g.edges.sparkSession
    compact = g.compact()
    asked = ground_truth(compact, n, max_len)
    shared = spark.sparkContext.broadcast(compact)
    base = replace(SEARCHED[name], theta=1, k=compact.n)

    def run(batches):
        import pandas as pd

        for batch in batches:
            rows = []
            for i, learner in zip(batch["i"], batch["learner"], strict=True):
                c, p = shared.value, replace(base, learner=learner, max_len=max_len)
                query, s, t, text = asked[i]
                paths, hits = c.support(regex_to_automaton(parse_regex(text)), s, max_len)
                truth = set(np.flatnonzero((paths > 0) & (hits == paths)).tolist()) - {s, t}
                began = time.perf_counter()
                got = compact_infer(c, s, t, p, max_len)
                took = time.perf_counter() - began
                nodes, _, _ = compact_reduce(c, got.automaton, s, p, max_len)
                counters = Counters(c, got.automaton, s, p, max_len)
                nodes = np.setdiff1d(nodes[counters.source.bound[nodes] > 0], [s, t])
                best, _ = compact_rank(counters, nodes, 1)
                answer = {c.index(r[1]) for r in best if r[2] >= 1 - 1e-9}
                hit = len(truth & answer)
                scores = {"recall": hit / len(truth), "seconds": took, "truth": len(truth), "states": got.automaton.n_states, "returned": len(answer)}
                scores |= {"precision": hit / len(answer)} if answer else {}
                rows += [(name, query, learner, k, float(v)) for k, v in scores.items()]
            yield pd.DataFrame(rows, columns=["graph", "query_id", "setting", "metric", "value"]).astype({"query_id": "int32"})

    tasks = [(i, learner) for i in range(len(asked)) for learner in learners]
    rows = written(spark.createDataFrame(tasks, "i int, learner string").repartition(max(1, len(tasks)), "i", "learner").mapInPandas(run, SCHEMA), "learners")
    shared.destroy()
    return rows


def semantic_queries(name: str, g: LabeledGraph, n: int = 2) -> DataFrame:
    """(query_id, source, target, top, confidence, support, regex, dot): six queries, the best node of each. For each of n pairs:
    the pair, the pair turned round, and another target of the same source."""
    p = tuned(name, k=1)
    c = g.compact()
    queries: list[Query] = []
    for _, s, t, _ in exemplars(g, n, 2):
        near = np.flatnonzero(c.hops(np.array([c.index(s)]), 2) > 0)
        other = min((k for k in near.tolist() if c.ids[k] != t), key=lambda k, s=s: (_lot("other", s, c.ids[k]), k), default=None)
        for a, b in ((s, t), (t, s), (s, None if other is None else int(c.ids[other]))):
            if b is not None:
                queries.append((len(queries), a, b, None))
    rows = solved(g, queries, {"": p}, p.max_len)
    spark = g.edges.sparkSession
    named = spark.createDataFrame([(q, s, t) for q, s, t, _ in queries], "query_id int, source long, target long")
    best = answers(rows, "guided").select("query_id", F.col("v").alias("top"), "confidence", "support")
    machines = rows.filter("kind = 'report' and name = 'automaton'").select("query_id", "text").collect()  # six automata
    from path_by_example.operators.automaton import Automaton

    shown = [(r.query_id, str(automaton_to_regex(Automaton.from_json(r.text).minimized())), Automaton.from_json(r.text).dot()) for r in machines]
    return named.join(best, "query_id", "left").join(spark.createDataFrame(shown, "query_id int, regex string, dot string"), "query_id", "left")


def snapshots(name: str, g: LabeledGraph, moments: Iterable[str], n: int = 5) -> DataFrame:
    """The dynamic graph at several moments: nothing is rebuilt between them."""
    whole = None
    for at in moments:
        now = snapshot_at(g, at)
        now = replace(now, edges=written(now.edges, "edges"))
        p = tuned(name)
        rows = compared(name, now, exemplars(now, n, p.max_len), {f"at={at}": p})
        whole = rows if whole is None else whole.unionByName(rows)
    return whole


GRID = {"eta": (0.01, 0.001, 0.0001), "z": (500, 1000, 2000), "percent": (20, 40), "d": (1, 2)}


def grid_search(name: str, g: LabeledGraph, grid: dict[str, Iterable] = GRID, n: int = PAIRS) -> DataFrame:
    """(graph, setting, accuracy, seconds, best): the settings of highest mean accuracy, then of least time, come first."""
    p = tuned(name)
    settings = {}
    for values in itertools.product(*grid.values()):
        changes = dict(zip(grid, values, strict=True))
        settings[" ".join(f"{k}={v}" for k, v in changes.items())] = replace(p, **changes)
    rows = means(compared(name, g, exemplars(g, n, p.max_len), settings, ("exhaustive", "guided")))
    table = rows.filter(F.col("metric").isin("accuracy", "seconds")).groupBy("graph", "setting").pivot("metric", ["accuracy", "seconds"]).agg(F.first("mean")).withColumn("accuracy", F.round("accuracy", 9))
    top = table.orderBy(F.desc("accuracy"), "seconds", "setting").limit(1).select("graph", "setting", F.lit(True).alias("best"))
    return table.join(F.broadcast(top), ["graph", "setting"], "left").withColumn("best", F.coalesce("best", F.lit(False)))


def mean_rounds(rows: DataFrame) -> DataFrame:
    """(graph, setting, rounds): the mean number of rounds a query."""
    return rows.filter("metric = 'rounds'").groupBy("graph", "setting").agg(F.avg("value").alias("rounds"))


