"""Many queries in one job, each in one task: on a graph that fits a broadcast, or on the surroundings of its source.

A query goes through all three methods where they are asked for: exhaustive enumeration, uniform sampling
and the guided method, on the same arrays and in the same task, so that their times compare. What comes
back is one frame keyed by query and setting: answers, true confidences and reports.
"""

from __future__ import annotations

import json
import math
import time
from collections.abc import Iterable
from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from path_by_example.operators.automaton import Automaton, accept_all
from path_by_example.operators.choose_tail import Inferred, infer_from_rows
from path_by_example.operators.compact import DRAWS, Beyond, CompactGraph
from path_by_example.operators.graph import LabeledGraph
from path_by_example.operators.mml import infer_mml_swept
from path_by_example.operators.reach import Reach, product_sizes, reach_of
from path_by_example.operators.regex import parse_regex, regex_to_automaton
from path_by_example.plans.query import Params, Report, draws_a_node, support_count
from path_by_example.scratch import written

METHODS = ("exhaustive", "uniform", "guided")
ROWS = "query_id int, setting string, method string, kind string, rank int, v long, confidence double, support double, n_sampled long, name string, value double, text string"

Query = tuple[int, int, int | None, str | None]
Row = tuple


def compact_infer(g: CompactGraph, s: int, t: int, p: Params, max_len: int) -> Inferred:
    found = list(g.paths_between(s, t, max_len)) if t >= 0 else []
    if p.learner == "tails":
        return infer_from_rows(found, p.folds, p.omega, p.unit, p.search, p.ell)
    words = [w for _, w in found]
    return Inferred(infer_mml_swept(words), 0, len(words), len(set(words)))


def unguided(letters: Iterable[str]) -> Automaton:
    """Of the plain walk: every letter leads on, and no state accepts."""
    every = accept_all(sorted(letters))
    return Automaton(1, every.arcs, every.initial, frozenset())


def compact_reduce(g: CompactGraph, m: Automaton, s: int, p: Params, max_len: int) -> tuple[np.ndarray, int, int | None]:
    """(candidates, number of hubs, number of product states, None on surroundings)."""
    if p.walk == "none":
        return np.flatnonzero(g.hops(np.array([s]), max_len) >= 0), 0, 0
    if p.walk == "plain":
        m = unguided({a for w in g.letters for a in w})
    states, mass, size = g.stationary(m, s, p.beta, p.iters, 1e-9, p.eta if p.walk == "power" else None, p.rule)
    found = g.hubs(g.centrality(states, mass, m.n_states), s, p.eta)
    return np.flatnonzero(g.hops(found, p.d, p.direction) >= 0), len(found), size


class Counters:
    """Draws of every node, summed over rounds."""

    def __init__(self, g: CompactGraph, m: Automaton, s: int, p: Params, max_len: int):
        self.g, self.p = g, p
        self.source = DRAWS[p.sampler](g, s, max_len)
        self.step, self.final = g.table(m)
        self.tries, self.simple, self.hits = (np.zeros(g.n, np.int64) for _ in range(3))

    def add(self, nodes: np.ndarray, z: int, turn: int) -> None:
        for v, ok, state, _ in self.source.draw(nodes, z, turn, self.p.seed, self.step):
            self.tries += np.bincount(v, minlength=self.g.n)
            self.simple += np.bincount(v[ok], minlength=self.g.n)
            self.hits += np.bincount(v[ok & self.final[state]], minlength=self.g.n)

    def ranked(self, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Nodes from best to worst with their confidences and supports."""
        n, hits, tries = self.simple[nodes], self.hits[nodes], self.tries[nodes]
        confidence = np.divide(hits, n, out=np.zeros(len(nodes)), where=n > 0)
        if self.p.support_mode == "draws":
            support = hits.astype(float)
        else:
            support = np.floor(confidence * np.divide(self.source.bound[nodes] * n, tries, out=np.zeros(len(nodes)), where=tries > 0) + 0.5)
        order = np.lexsort((nodes, -support, -confidence))
        return nodes[order], confidence[order], support[order]


def compact_rank(counters: Counters, nodes: np.ndarray, theta: float) -> tuple[list[Row], list[dict]]:
    """The rounds: as on frames."""
    p = counters.p
    z, rounds, best, stood = draws_a_node(p), [], None, None
    each = p.support_when == "each"
    while len(nodes) and (p.max_rounds is None or len(rounds) < p.max_rounds):
        counters.add(nodes, z, len(rounds) + 1)
        ranking = counters.ranked(nodes)
        allowed = ranking[0][ranking[2] >= theta - 1e-9] if each else ranking[0]
        kept = allowed[: max(0, len(allowed) - max(1, math.ceil(len(allowed) * p.percent / 100)))]
        now = set(kept[: p.k].tolist())
        rounds.append({"turn": len(rounds) + 1, "nodes": len(nodes), "kept": len(kept), "changed": best is not None and now != best})
        stood = ranking
        if len(kept) <= p.k:
            break
        inside = np.isin(ranking[0], kept)
        stood = tuple(x[inside] for x in ranking)
        if len(rounds) > 1 and now == best:
            break
        best, nodes = now, kept
    return (finished(counters, stood, theta, p) if stood is not None else []), rounds


def finished(counters: Counters, ranking, theta: float, p: Params) -> list[Row]:
    """(rank, v, confidence, support, n_sampled) of the k best of enough support."""
    nodes, confidence, support = ranking
    enough = np.ones(len(nodes), bool) if p.support_when == "none" else support >= theta - 1e-9
    some = np.flatnonzero(enough)[: p.k]
    g = counters.g
    return [(i + 1, int(g.ids[nodes[k]]), float(confidence[k]), float(support[k]), int(counters.simple[nodes[k]])) for i, k in enumerate(some)]


def walks_bound(g: CompactGraph, s: int, max_len: int) -> float:
    """The number of walks of at most max_len moves, by which the number of paths is bounded."""
    now, total = np.zeros(g.n), 0.0
    now[s] = 1.0
    source = np.repeat(np.arange(g.n), np.diff(g.out_start))
    for _ in range(max_len):
        now = np.bincount(g.out_dst, now[source], g.n) if len(source) else now * 0
        total += now.sum()
    return total


def one_query(g: CompactGraph, query: Query, setting: str, p: Params, max_len: int, methods: Iterable[str], truth: bool) -> list[Row]:
    query_id, source, target, regex = query
    rows: list[Row] = []
    none = (None,) * 5

    def put(method: str, name: str, value: float | None, text: str | None = None) -> None:
        rows.append((query_id, setting, method, "report", *none, name, None if value is None else float(value), text))

    def answered(method: str, some: list[Row]) -> None:
        rows.extend((query_id, setting, method, "answer", *r, None, None, None) for r in some)

    s = g.index(source)
    t = -1 if target is None else g.index(target)
    put("guided", "asked", 1, json.dumps([source, target, regex]))
    if s < 0 or (regex is None and t < 0):
        return rows
    began = time.perf_counter()
    # paths stay near their source; only the walk and the hops from hubs need the whole graph
    near, at = g.around(s, max_len)
    goal = -1 if t < 0 else near.index(target)
    if regex is None:
        got = compact_infer(near, at, goal, p, max_len)
        m, theta = got.automaton, support_count(p.theta, got.n_paths)
        facts = {"n_paths": got.n_paths, "ell": got.ell, "words": got.n_words}
    else:
        m, theta, facts = regex_to_automaton(parse_regex(regex)), max(1, int(p.theta)), {}
    inference = time.perf_counter() - began
    for name, value in {**facts, "states": m.n_states, "theta": theta}.items():
        put("guided", name, value)
    put("guided", "automaton", None, m.to_json())
    skip = [at] if t < 0 or p.include_exemplar else [at, goal]

    if "exhaustive" in methods:
        put("exhaustive", "walks", walks_bound(near, at, max_len))
        began = time.perf_counter()
        paths, hits = near.support(m, at, max_len)
        nodes = np.setdiff1d(np.flatnonzero(paths), skip)
        confidence = hits[nodes] / paths[nodes]
        order = np.lexsort((nodes, -hits[nodes], -confidence))
        best = [k for k in order if hits[nodes[k]] >= theta - 1e-9][: p.k]
        answered("exhaustive", [(i + 1, int(near.ids[nodes[k]]), float(confidence[k]), float(hits[nodes[k]]), int(paths[nodes[k]])) for i, k in enumerate(best)])
        put("exhaustive", "seconds", inference + time.perf_counter() - began)
        put("exhaustive", "paths", paths.sum())
        put("exhaustive", "eligible", (hits[nodes] >= theta - 1e-9).sum())
        if truth:
            reached = np.flatnonzero(paths)
            rows.extend((query_id, setting, "exhaustive", "truth", None, int(near.ids[v]), float(hits[v] / paths[v]), float(hits[v]), int(paths[v]), None, None, None) for v in reached)
    if "uniform" in methods:
        began = time.perf_counter()
        counters = Counters(near, m, at, p, max_len)
        nodes = np.setdiff1d(np.flatnonzero((near.hops(np.array([at]), max_len) >= 0) & (counters.source.bound > 0)), skip)
        counters.add(nodes, draws_a_node(p), 1)
        answered("uniform", finished(counters, counters.ranked(nodes), theta, p))
        put("uniform", "seconds", inference + time.perf_counter() - began)
        put("uniform", "nodes", len(nodes))
        put("uniform", "draws", counters.tries.sum())
    if "guided" in methods:
        began = time.perf_counter()
        nodes, n_hubs, n_states = compact_reduce(g, m, s, p, max_len)
        candidates = time.perf_counter() - began
        began = time.perf_counter()
        counters = Counters(near, m, at, p, max_len)
        inside = np.flatnonzero(np.isin(near.ids, g.ids[nodes]))
        eligible = np.setdiff1d(inside[counters.source.bound[inside] > 0], skip)
        best, rounds = compact_rank(counters, eligible, theta)
        answered("guided", best)
        ranking = time.perf_counter() - began
        for name, value in {
            "seconds_inference": inference, "seconds_candidates": candidates, "seconds_ranking": ranking, "seconds": inference + candidates + ranking,
            "hubs": n_hubs, "candidates": len(nodes), "product_states": n_states, "rounds": len(rounds),
            "draws": counters.tries.sum(), "rejected": (counters.tries - counters.simple).sum(),
        }.items():
            put("guided", name, value)
        put("guided", "trace", None, json.dumps(rounds))
        if truth:
            rows.extend((query_id, setting, "guided", "candidate", None, int(g.ids[v]), None, None, None, None, None, None) for v in nodes)
    return rows


def framed(rows: list[Row]):
    import pandas as pd

    out = pd.DataFrame(rows, columns=[c.split()[0] for c in ROWS.split(", ")])
    return out.astype({"rank": "Int32", "v": "Int64", "n_sampled": "Int64", "query_id": "int32"})


def solved(g: LabeledGraph, queries: list[Query], settings: dict[str, Params], max_len: int | None = None, methods: Iterable[str] = ("guided",), truth: bool = False) -> DataFrame:
    """All queries under all settings: a frame of ``ROWS``, written once."""
    spark = g.edges.sparkSession
    compact = g.compact()
    if compact is None:
        return solved_around(g, queries, settings, max_len, methods, truth)
    shared = spark.sparkContext.broadcast(compact)
    tasks = [(i, name) for i in range(len(queries)) for name in settings]
    methods = tuple(methods)

    def run(batches):
        for batch in batches:
            rows = []
            for i, name in zip(batch["i"], batch["name"], strict=True):
                p = settings[name]
                rows += one_query(shared.value, queries[i], name, p, max_len or p.max_len, methods, truth)
            yield framed(rows)

    asked = spark.createDataFrame(tasks, "i int, name string").repartition(max(1, min(len(tasks), 4 * spark.sparkContext.defaultParallelism)), "i", "name")
    rows = written(asked.mapInPandas(run, ROWS), "solved")
    shared.destroy()  # the rows are written; the arrays would stay in every process
    return rows


#: Hops beyond the longest path that are gathered at first; walks stop when their hubs stay the same, mostly after few steps.
MORE_HOPS = 3


def solved_around(g: LabeledGraph, queries: list[Query], settings: dict[str, Params], max_len: int | None, methods: Iterable[str], truth: bool) -> DataFrame:
    """As ``solved``, on a graph of more moves than are gathered: each task gets the surroundings of its source, found on frames for
    all sources at once. Where a walk goes beyond them, the query is asked again on twice as many hops; product states are counted by ``product_sizes``."""
    if any(p.direction != "out" for p in settings.values()):
        raise ValueError("the graph has too many moves to be gathered: ask for candidates against its moves one by one, on frames")
    spark = g.edges.sparkSession
    methods = tuple(methods)
    reach = reach_of(g, tuple(sorted({q[1] for q in queries})))
    left = [(i, name, queries[i][1]) for i in range(len(queries)) for name in settings]
    most = max(max_len or p.max_len for p in settings.values()) + MORE_HOPS
    done: list[DataFrame] = []
    while left:
        reach.grow(most)
        there = touched(g, reach, {x for q in queries for x in q[1:3] if x is not None})
        run = task_around(queries, settings, max_len, methods, truth, None if reach.whole else reach.hop, reach.letters, there)
        tasks, own = (spark.createDataFrame(left, "i int, name string, source long") for _ in range(2))  # a frame can't meet itself below
        parts = max(1, min(len(left), 4 * spark.sparkContext.defaultParallelism))
        near = reach.moves().join(F.broadcast(own), "source").select("i", "name", "src", "dst", "letter").repartition(parts, "i", "name")
        each = tasks.repartition(parts, "i", "name").groupBy("i", "name").cogroup(near.groupBy("i", "name"))
        rows = written(each.applyInPandas(run, ROWS), "solved")
        again = {(r.query_id, r.setting) for r in rows.filter("kind = 'beyond'").select("query_id", "setting").collect()}
        left = [x for x in left if (queries[x[0]][0], x[1]) in again]
        done.append(rows.filter("kind <> 'beyond' and not (kind = 'report' and name = 'product_states' and value is null)"))
        most *= 2
    rows = done[0]
    for part in done[1:]:
        rows = rows.unionByName(part)
    return rows.unionByName(spark.createDataFrame(product_rows(reach, rows, queries, settings), ROWS))


def touched(g: LabeledGraph, reach: Reach, ends: set[int]) -> set[int]:
    """Those of the ends of queries that some move touches; the whole graph is asked only for ends outside the reach."""

    def among(found: DataFrame, some: set[int]) -> set[int]:
        named = g.edges.sparkSession.createDataFrame([(x,) for x in sorted(some)], "id long")
        return {r.id for r in found.join(F.broadcast(named), "id").distinct().collect()}

    met = among(reach.seen.filter("hop > 0").select("id").unionByName(reach.parts[0].select(F.col("source").alias("id"))), ends)
    rest = ends - met
    return met | (among(g.kept_moves().select(F.explode(F.array("src", "dst")).alias("id")), rest) if rest else set())


def task_around(queries: list[Query], settings: dict[str, Params], max_len: int | None, methods: tuple[str, ...], truth: bool, hop: int | None, letters: list[tuple[str, ...]], there: set[int]):
    """The task of one query under one setting, from the moves around its source."""

    def run(asked, moves):
        rows: list[Row] = []
        src, dst, letter = moves["src"].to_numpy(np.int64), moves["dst"].to_numpy(np.int64), moves["letter"].to_numpy(np.int32)
        for i, name in zip(asked["i"], asked["name"], strict=True):
            p, query = settings[name], queries[i]
            c = CompactGraph.surroundings(src, dst, letter, letters, query[1], hop, tuple(x for x in query[1:3] if x in there))
            try:
                rows += one_query(c, query, name, p, max_len or p.max_len, methods, truth)
            except Beyond:
                rows.append((query[0], name, "guided", "beyond", *(None,) * 8))
        return framed(rows)

    return run


def product_rows(reach: Reach, rows: DataFrame, queries: list[Query], settings: dict[str, Params]) -> list[Row]:
    """The reports of product states that tasks on surroundings leave open: one automaton a query and setting is gathered."""
    source = {q[0]: q[1] for q in queries}
    blank = unguided({a for w in reach.letters for a in w}).to_json()
    machines = rows.filter("kind = 'report' and method = 'guided' and name = 'automaton'").select("query_id", "setting", "text").collect()
    asked = {(r.query_id, r.setting): (source[r.query_id], blank if settings[r.setting].walk == "plain" else r.text) for r in machines if settings[r.setting].walk != "none"}
    each = sorted(set(asked.values()))
    sizes = dict(zip(each, product_sizes(reach, [(s, Automaton.from_json(text)) for s, text in each]), strict=True)) if each else {}
    return [(i, name, "guided", "report", *(None,) * 5, "product_states", float(sizes[key]), None) for (i, name), key in asked.items()]


def answers(rows: DataFrame, method: str) -> DataFrame:
    """(query_id, setting, rank, v, confidence, support, n_sampled)."""
    return rows.filter((F.col("kind") == "answer") & (F.col("method") == method)).select("query_id", "setting", "rank", "v", "confidence", "support", "n_sampled")


def truths(rows: DataFrame) -> DataFrame:
    """(query_id, setting, v, confidence, support, n_sampled) of all nodes, by all paths."""
    return rows.filter("kind = 'truth'").select("query_id", "setting", "v", "confidence", "support", "n_sampled")


def reports(rows: DataFrame) -> DataFrame:
    """(query_id, setting, metric, value)."""
    metric = F.when(F.col("method") == "guided", F.col("name")).otherwise(F.concat_ws("_", "method", "name"))
    return rows.filter("kind = 'report' and value is not null and name <> 'asked'").select("query_id", "setting", metric.alias("metric"), "value")


def report_of(rows: DataFrame, max_len: int) -> Report:
    """The report of the only query of a batch."""
    said = {r.name: (r.value, r.text) for r in rows.filter("kind = 'report' and method = 'guided'").select("name", "value", "text").collect()}
    number = lambda k: int(said.get(k, (0, None))[0] or 0)
    text = said.get("automaton", (None, None))[1]
    return Report(
        max_len, number("n_paths"), number("ell"), number("states"), number("theta"), number("hubs"), number("candidates"), number("rounds"),
        number("product_states"), number("draws"), number("rejected"), Automaton.from_json(text) if text else None,
        {k[8:]: v for k, (v, _) in said.items() if k.startswith("seconds_")}, json.loads(said.get("trace", (None, None))[1] or "[]"),
    )


def with_changes(p: Params, field: str, values: Iterable) -> dict[str, Params]:
    return {f"{field}={v}": replace(p, **{field: v}) for v in values}
