"""The two engines, arrays in one task and frames over all executors, give the same."""

import numpy as np
import pytest

from pyspark.sql import functions as F

from path_by_example.functions.draws import uniform_array, uniform_column
from path_by_example.operators import walks
from path_by_example.operators.automaton import accept_all
from path_by_example.operators.baselines import true_confidences
from path_by_example.operators.compact import DRAWS
from path_by_example.operators.graph import hops
from path_by_example.operators.order import numbered
from path_by_example.operators.paths import paths_between
from path_by_example.operators.regex import parse_regex, regex_to_automaton
from path_by_example.operators.sampling import SAMPLERS
from path_by_example.plans.catalog import built
from path_by_example.plans.query import Params, exemplar_query, exhaustive_query, uniform_query
from path_by_example.plans.batch import answers, solved, truths
from tests.conftest import DATA

M = regex_to_automaton(parse_regex("(click | view)+ (purchase | scroll)?"))


@pytest.fixture(scope="module")
def g4(spark):
    return built(spark, f"{DATA}/sf0.01", "g4")


def test_same_random_numbers(spark):
    rows = spark.range(500).select("id", uniform_column(42, F.col("id"), F.col("id") * -7, 3).alias("u")).toPandas()
    assert np.array_equal(rows.u, uniform_array(42, rows.id.to_numpy(), rows.id.to_numpy() * -7, 3))


def test_same_paths_and_hops(g4):
    c = g4.compact()
    s, t = c.index(15), c.index(12)
    far = c.hops(np.array([s]), 3)
    assert {r.id: r.hop for r in hops(g4, g4.edges.sparkSession.createDataFrame([(15,)], "id long"), 3).collect()} == {int(c.ids[k]): int(far[k]) for k in np.flatnonzero(far >= 0)}
    assert sorted((tuple(r.path), tuple(r.word)) for r in paths_between(g4, 15, 12, 4).collect()) == sorted((tuple(p), w) for p, w in c.paths_between(s, t, 4))
    n, hits = c.support(M, s, 4)
    frames = {r.v: (r.n_sampled, r.support) for r in true_confidences(g4, M, 15, 4).collect()}
    assert frames == {int(c.ids[k]): (n[k], hits[k]) for k in np.flatnonzero(n)}


@pytest.mark.parametrize("rule", walks.RULES)
def test_same_walk(g4, rule):
    c = g4.compact()
    states, mass, _ = c.stationary(M, c.index(15), 0.2, 12, 0, None, rule)
    mine = {(int(c.ids[x // M.n_states]), int(x % M.n_states)): y for x, y in zip(states, mass, strict=True) if y > 0}
    frames = {(r.v, r.q): r.mass for r in walks.stationary(g4, M, 15, 0.2, 12, 0, None, rule).collect() if r.mass > 0}
    assert frames.keys() == mine.keys() and all(abs(frames[k] - mine[k]) < 1e-12 for k in mine) and abs(sum(mine.values()) - 1) < 1e-9


def test_same_stop(g4):
    c = g4.compact()
    every = accept_all(["click", "view", "purchase", "scroll", "signup"])
    states, mass, _ = c.stationary(every, c.index(15), 0.2, 60, 1e-9, 0.01, "either")
    frames = {r.v: r.mass for r in walks.stationary(g4, every, 15, 0.2, 60, 1e-9, 0.01).collect()}
    assert len(frames) == (mass > 0).sum() and all(abs(frames[int(c.ids[x])] - y) < 1e-12 for x, y in zip(states, mass, strict=True) if y > 0)


@pytest.mark.parametrize("sampler", sorted(DRAWS))
def test_same_draws(g4, sampler):
    c = g4.compact()
    source = DRAWS[sampler](c, c.index(15), 4)
    nodes = np.flatnonzero(source.bound > 0)[:25]
    step, final = c.table(M)
    frames = SAMPLERS[sampler](g4, 15, 4)
    bound = {r.v: r.bound for r in frames.sizes.collect()}
    assert all(bound[int(c.ids[k])] == source.bound[k] for k in nodes)
    drawn = frames.draw(frames.sizes.filter(F.col("v").isin([int(c.ids[k]) for k in nodes])), 40, 2, 9).filter("ok").collect()
    mine = []
    for v, ok, state, path in source.draw(nodes, 40, 2, 9, step):
        mine += [tuple(int(c.ids[x]) for x in p if x >= 0) for p, good in zip(path, ok, strict=True) if good]
    assert sorted(tuple(r.path) for r in drawn) == sorted(mine)


def test_same_answers(g4):
    p = Params(max_len=4, z=60, k=5)
    compact, report = exemplar_query(g4, 15, 12, p, engine="compact")
    frames, other = exemplar_query(g4, 15, 12, p, engine="frames")
    rows = lambda df: [(r["rank"], r.v, round(r.confidence, 9), round(r.support, 6), r.n_sampled) for r in df.orderBy("rank").collect()]
    assert rows(compact) == rows(frames)
    for name in ("n_paths", "ell", "states", "theta", "hub_nodes", "candidate_nodes", "rounds", "draws", "rejected", "regex"):
        assert getattr(report, name) == getattr(other, name), name
    both = solved(g4, [(0, 15, 12, None)], {"": p}, 4, ("exhaustive", "uniform"), truth=True)
    truth, exact, _, _ = exhaustive_query(g4, 15, 12, p)
    assert rows(answers(both, "exhaustive")) == rows(truth) and truths(both).count() == exact.count()
    assert rows(answers(both, "uniform")) == rows(uniform_query(g4, 15, 12, p)[0])
    with pytest.raises(ValueError):
        exemplar_query(g4, 15, 12, p, engine="compact", sampler="forward")


def test_numbers_over_ranges(spark):
    rows = spark.range(1000).select((F.col("id") * 7919 % 1000).alias("x"), F.lit(2).alias("w"))
    got = numbered(rows.repartition(7), [F.desc("x")], "n", {"sum": "w"}).collect()
    assert all(r.n == 1000 - r.x and r["sum"] == 2 * r.n for r in got) and len(got) == 1000
    assert numbered(rows.filter("false"), [F.asc("x")], "n").count() == 0


def test_paths_around_a_source_and_walk_that_grows():
    """Paths, draws and supports of the surroundings of a source are those of the whole graph; a walk that stops early counts all states."""
    from path_by_example.operators.compact import CompactGraph
    from path_by_example.operators.graph import COMPACT_MOVES

    rng = np.random.default_rng(3)
    c = CompactGraph.of(rng.integers(0, 4000, 9000), rng.integers(0, 4000, 9000), rng.integers(0, 2, 9000), [("click",), ("view",)])
    s = int(np.flatnonzero(np.diff(c.out_start) > 1)[0])
    near, at = c.around(s, 4)
    assert near.n < c.n and near.ids[at] == c.ids[s]
    for whole, part in zip(c.support(M, s, 4), near.support(M, at, 4), strict=True):
        assert {int(c.ids[k]): int(whole[k]) for k in np.flatnonzero(whole)} == {int(near.ids[k]): int(part[k]) for k in np.flatnonzero(part)}
    states, mass, size = c.stationary(M, s, 0.2, 3, 0, None, "either")
    assert len(states) < size and abs(mass.sum() - 1) < 1e-9 and (np.diff(states) > 0).all()
    _, long, same = c.stationary(M, s, 0.2, 200, 0, None, "either")
    assert same == size == len(long)
    alone = c.index(int(c.ids[np.flatnonzero(np.diff(c.out_start) == 0)[0]]))
    assert c.around(alone, 4) == (c, alone)
    assert COMPACT_MOVES >= 8_200_000  # the commerce graph at six times sf0.1


@pytest.mark.parametrize("sampler", sorted(DRAWS))
def test_source_that_no_move_touches(g4, sampler):
    c = g4.compact()
    assert c.index(-5) == -1 and not c.support(M, -1, 4)[0].any() and not DRAWS[sampler](c, -1, 4).bound.any()


def test_arrays_are_built_within_bounded_memory():
    """At most 50 bytes a move besides the moves given, and 40 a source put in order: the driver's Python shares its memory with Spark."""
    import tracemalloc

    from path_by_example.operators.compact import CompactGraph
    from path_by_example.plans.workloads import _lot, compact_sources

    rng = np.random.default_rng(5)
    n = 300_000
    src, dst, letter = rng.integers(0, n // 4, n), rng.integers(0, n // 4, n), rng.integers(0, 5, n).astype(np.int32)
    tracemalloc.start()
    c = CompactGraph.of(src, dst, letter, [(x,) for x in "abcde"])
    most = tracemalloc.get_traced_memory()[1]
    held = tracemalloc.get_traced_memory()[0]
    tracemalloc.reset_peak()
    sources = compact_sources(c, 7)
    more = tracemalloc.get_traced_memory()[1] - held
    tracemalloc.stop()
    assert most < 50 * n
    able = np.flatnonzero(np.diff(c.out_start)).tolist()
    assert more < 40 * len(able) and list(sources) == sorted(able, key=lambda k: (_lot(7, c.ids[k]), k))
    moves = sorted(zip(src.tolist(), dst.tolist(), letter.tolist(), strict=True))
    assert moves == list(zip(c.ids[np.repeat(np.arange(c.n), np.diff(c.out_start))].tolist(), c.ids[c.out_dst].tolist(), c.out_letter.tolist(), strict=True))
    assert sorted((b, a, x) for a, b, x in moves) == list(zip(c.ids[np.repeat(np.arange(c.n), np.diff(c.in_start))].tolist(), c.ids[c.in_src].tolist(), c.in_letter.tolist(), strict=True))


def test_larger_graphs_are_gathered_in_parts(spark, g4, monkeypatch):
    """No part is much over the bound, the arrays are those of one part, and none is left in a process when the rows are written."""
    import os
    from dataclasses import fields, replace

    from pyspark import SparkContext
    from pyspark.sql import DataFrame

    from path_by_example.operators import graph

    whole, taken, shared = g4.compact(), [], []
    n = len(whole.out_dst)
    arrow, send = type(g4.edges).toArrow, SparkContext.broadcast
    monkeypatch.setattr(graph, "GATHERED_MOVES", n // 4, raising=False)
    monkeypatch.setattr(type(g4.edges), "toArrow", lambda df: (lambda rows: (taken.append(rows.num_rows), rows)[1])(arrow(df)))
    monkeypatch.setattr(SparkContext, "broadcast", lambda sc, x: (lambda b: (shared.append(b), b)[1])(send(sc, x)))
    again = replace(g4)
    parts = again.compact()
    assert sum(taken) == n and max(taken) < n // 2
    assert all(np.array_equal(getattr(whole, f.name), getattr(parts, f.name)) for f in fields(whole))
    rows = solved(again, [(0, 15, 12, None)], {"": Params(max_len=3, z=20, k=5)}, 3)
    assert isinstance(rows, DataFrame) and rows.count() and len(shared) == 1 and not os.path.exists(shared[0]._path)


def test_exhaustive_method_is_never_left_out():
    """Six nodes, all joined: 325 paths from a node, though far over 3e8 walks of up to 14 moves bound them."""
    from path_by_example.operators.compact import CompactGraph
    from path_by_example.plans.batch import one_query, walks_bound

    src, dst = (x.ravel() for x in np.meshgrid(np.arange(6), np.arange(6)))
    apart = src != dst
    c = CompactGraph.of(src[apart], dst[apart], np.zeros(apart.sum(), np.int32), [("a",)])
    assert walks_bound(c, 0, 14) > 3e8
    rows = one_query(c, (0, 0, 1, None), "", Params(theta=0.3), 14, ("exhaustive",), True)
    assert {r[9]: r[10] for r in rows if r[2] == "exhaustive"}["paths"] == 325
    assert sorted(r[5] for r in rows if r[3] == "truth") == [1, 2, 3, 4, 5] and len([r for r in rows if r[3] == "answer"]) == 4


def test_batch_on_a_graph_too_large_to_gather(spark, g4, monkeypatch):
    """Pairs, answers, truth and reports are those of the gathered graph; walks that go beyond what was gathered at first are asked again."""
    from dataclasses import replace

    from path_by_example.operators import reach
    from path_by_example.plans import batch
    from path_by_example.plans.workloads import exemplars

    large = replace(g4)
    object.__setattr__(large, "_compact", (10**12, None))  # as counted and found too large
    asked = exemplars(g4, 3, 3)
    assert exemplars(large, 3, 3) == asked
    asked += [(7, asked[0][1], -5, None), (8, -5, asked[0][2], None), (9, asked[1][1], None, "(click | view)+")]
    p = Params(max_len=3, z=20, k=5)
    settings = {"power": p, "long": replace(p, eta=1e-6, d=3), "plain": replace(p, walk="plain"), "none": replace(p, walk="none"), "hash": replace(p, sampler="hash", max_len=2)}
    monkeypatch.setattr(batch, "MORE_HOPS", 0, raising=False)

    def rows(g):
        found = solved(g, asked, settings, None, ("exhaustive", "uniform", "guided"), truth=True).filter("name is null or name not like '%seconds%'")
        return sorted(repr(tuple(r)) for r in found.collect())

    assert rows(large) == rows(g4)
    known = large.__dict__["_reach"]
    machines = [(s, m) for s in known.sources for m in (M, accept_all(["click", "view"]))]
    sizes = reach.product_sizes(known, machines)
    assert known.hop > 3 and known.whole
    monkeypatch.setattr(reach, "TASK_MOVES", 0)
    assert reach.product_sizes(known, machines) == sizes
    known.whole = False
    assert reach.product_sizes(known, machines) == sizes
