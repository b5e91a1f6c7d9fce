"""The whole method: infer an automaton from one pair, reduce the search, rank what is left."""

from __future__ import annotations

import math
import time
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from path_by_example.operators import baselines, bounds
from path_by_example.operators.automaton import Automaton
from path_by_example.operators.choose_tail import Inferred, infer_from_paths
from path_by_example.operators.compact import CompactGraph
from path_by_example.operators.graph import LabeledGraph, effective_diameter, hops
from path_by_example.operators.mml import infer_mml_swept
from path_by_example.operators.paths import paths_between, sources_frame
from path_by_example.operators.ranking import rank_candidates
from path_by_example.operators.regex import automaton_to_regex, parse_regex, regex_to_automaton
from path_by_example.operators.walks import candidates, centrality, hubs, restart_walk, simulate_walks, stationary
from path_by_example.scratch import written


@dataclass(frozen=True)
class Params:
    k: int = 10
    theta: float = 0.3  # below 1 a share of the exemplar's paths, else a count
    folds: int = 5
    omega: float = 0.8
    unit: str = "path"
    search: str = "binary"
    ell: int | None = None
    learner: str = "tails"
    beta: float = 0.2
    eta: float = 0.01
    d: int = 2
    direction: str = "out"
    walk: str = "power"  # power, simulated, plain; none: all nodes within max_len hops
    rule: str = "either"
    iters: int = 60
    z: int | str = 1000
    percent: float = 20
    max_len: int | None = None
    max_rounds: int | None = None
    sampler: str = "walk_count"
    seed: int = 42
    support_when: str = "last"
    support_mode: str = "scaled"
    include_exemplar: bool = False
    engine: str = "auto"  # compact: one task a query; frames: all executors a query; auto: compact where the graph is small enough


@dataclass
class Report:
    max_len: int = 0
    n_paths: int = 0
    ell: int = 0
    states: int = 0
    theta: int = 0
    hub_nodes: int = 0
    candidate_nodes: int = 0
    rounds: int = 0
    product_states: int = 0
    draws: int = 0
    rejected: int = 0
    automaton: Automaton | None = None
    seconds: dict[str, float] = field(default_factory=dict)
    trace: list[dict] = field(default_factory=list)

    @property
    def regex(self) -> str:
        """The automaton as an expression; worked out when asked for, as it can be long."""
        return str(automaton_to_regex(self.automaton)) if self.automaton else ""


def path_bound(g: LabeledGraph, p: Params) -> int:
    return p.max_len or max(1, math.ceil(effective_diameter(g)))


def support_count(theta: float, n_paths: int) -> int:
    return max(1, math.ceil(theta * n_paths - 1e-9)) if theta < 1 else int(theta)


def draws_a_node(p: Params) -> int:
    return p.z if isinstance(p.z, int) else bounds.z_for_order(0.05, 0.1)


COMPACT_SAMPLERS, COMPACT_WALKS = ("walk_count", "hash"), ("power", "plain", "none")


def compact_of(g: LabeledGraph, p: Params) -> CompactGraph | None:
    """The graph as arrays where the parameters allow it and it is small enough."""
    able = p.sampler in COMPACT_SAMPLERS and p.walk in COMPACT_WALKS and p.support_mode != "distinct"
    if p.engine == "frames" or not able:
        if p.engine == "compact":
            raise ValueError("these parameters need frames")
        return None
    found = g.compact()
    if found is None and p.engine == "compact":
        raise ValueError("the graph has too many moves to be gathered")
    return found


def infer(g: LabeledGraph, s: int, t: int, p: Params, max_len: int) -> Inferred:
    """Phase 1."""
    paths = written(paths_between(g, s, t, max_len).select("path", "word"), "exemplar")
    if p.learner == "tails":
        return infer_from_paths(paths, p.folds, p.omega, p.unit, p.search, ell=p.ell)
    words = [tuple(r.word) for r in paths.select("word").collect()]
    return Inferred(infer_mml_swept(words), 0, len(words), len(set(words)))


def reduce(g: LabeledGraph, m: Automaton, s: int, p: Params, max_len: int) -> tuple[DataFrame, DataFrame | None]:
    """Phase 2a: (candidates, hubs)."""
    if p.walk == "none":
        return hops(g, sources_frame(g, s), max_len).select(F.col("id").alias("v")), None
    if p.walk == "plain":
        phi = restart_walk(g, s, p.beta, p.iters)
    elif p.walk == "simulated":
        phi = centrality(simulate_walks(g, m, s, p.beta, seed=p.seed, rule=p.rule))
    else:
        phi = centrality(stationary(g, m, s, p.beta, p.iters, 1e-9, p.eta, p.rule))
    found = written(hubs(phi, s, p.eta), "hubs")
    return candidates(g, found, p.d, p.direction), found


def _search(g: LabeledGraph, m: Automaton, s: int, t: int | None, p: Params, max_len: int, theta: int, report: Report) -> DataFrame:
    began = time.time()
    nodes, found = reduce(g, m, s, p, max_len)
    nodes = written(nodes.select("v").distinct(), "candidates")
    report.candidate_nodes, report.hub_nodes = nodes.count(), found.count() if found is not None else 0
    report.seconds["candidates"] = time.time() - began
    began = time.time()
    skip = () if t is None or p.include_exemplar else (t,)
    ranked = rank_candidates(g, m, s, nodes, p.k, theta, draws_a_node(p), p.percent, max_len, p.sampler, p.seed, p.support_when, p.support_mode, p.max_rounds, skip)
    answer = written(ranked.answer, "answer")
    report.seconds["ranking"] = time.time() - began
    report.rounds, report.trace, report.draws, report.rejected = ranked.rounds, ranked.trace, ranked.draws, ranked.rejected
    return answer


def _answered(g: LabeledGraph, queries: list[tuple], p: Params, max_len: int, **asked) -> tuple[DataFrame, Report]:
    """One query by the batch: its answer and its report."""
    from path_by_example.plans.batch import answers, report_of, solved

    rows = solved(g, queries, {"": p}, max_len, **asked)
    return answers(rows, "guided").select("rank", "v", "confidence", "support", "n_sampled"), report_of(rows, max_len)


def exemplar_query(g: LabeledGraph, s: int, t: int, params: Params | None = None, **changes) -> tuple[DataFrame, Report]:
    """(rank, v, confidence, support, n_sampled) of the k nodes whose paths from s are most like those to t."""
    p = replace(params or Params(), **changes)
    max_len = path_bound(g, p)
    if compact_of(g, p) is not None:
        return _answered(g, [(0, s, t, None)], p, max_len)
    report = Report(max_len=max_len)
    began = time.time()
    got = infer(g, s, t, p, report.max_len)
    report.n_paths, report.ell, report.states, report.automaton = got.n_paths, got.ell, got.automaton.n_states, got.automaton
    report.theta = support_count(p.theta, got.n_paths)
    report.seconds["inference"] = time.time() - began
    return _search(g, got.automaton, s, t, p, report.max_len, report.theta, report), report


def rank_by_regex(g: LabeledGraph, s: int, regex: str, params: Params | None = None, **changes) -> tuple[DataFrame, Report]:
    """Phases 2a and 2b for a given expression; theta is a count here."""
    p = replace(params or Params(), **changes)
    max_len = path_bound(g, p)
    if compact_of(g, p) is not None:
        return _answered(g, [(0, s, None, regex)], p, max_len)
    m = regex_to_automaton(parse_regex(regex))
    report = Report(max_len=max_len, states=m.n_states, automaton=m, theta=max(1, int(p.theta)))
    return _search(g, m, s, None, p, report.max_len, report.theta, report), report


def exhaustive_query(g: LabeledGraph, s: int, t: int, params: Params | None = None, **changes) -> tuple[DataFrame, DataFrame, Inferred, float]:
    """(answer, true confidences, automaton, seconds) of the exhaustive method, on frames."""
    p = replace(params or Params(), **changes)
    began = time.time()
    max_len = path_bound(g, p)
    got = infer(g, s, t, p, max_len)
    truth = written(baselines.true_confidences(g, got.automaton, s, max_len), "truth")
    skip = [s] if p.include_exemplar else [s, t]
    from path_by_example.operators.ranking import finish

    answer = written(finish(truth.filter(~F.col("v").isin(skip)), p.k, support_count(p.theta, got.n_paths)), "answer")
    return answer, truth, got, time.time() - began


def uniform_query(g: LabeledGraph, s: int, t: int, params: Params | None = None, **changes) -> tuple[DataFrame, float]:
    """(answer, seconds) of uniform sampling, on frames."""
    p = replace(params or Params(), **changes)
    began = time.time()
    max_len = path_bound(g, p)
    got = infer(g, s, t, p, max_len)
    answer = baselines.uniform_sampling(g, got.automaton, s, t, p.k, support_count(p.theta, got.n_paths), draws_a_node(p), max_len, p.sampler, p.seed, p.support_mode)
    return written(answer, "answer"), time.time() - began
