import random

import pytest

from path_by_example.operators.graph import LabeledGraph, effective_diameter, homophily, hops, small_subgraphs
from path_by_example.operators.paths import enumerate_paths, path_query, paths_between, support_confidence, walk_counts
from path_by_example.operators.regex import parse_regex, regex_to_automaton
from path_by_example.operators.walks import candidates, centrality, hub_curve, hubs, product_transitions, restart_walk, simulate_walks, stationary


def graph(spark, edges, labels=None, directed=True, symbols="edge"):
    nodes = sorted({x for e in edges for x in e[:2]})
    v = spark.createDataFrame([(n, (labels or {}).get(n, "")) for n in nodes], "id long, label string")
    return LabeledGraph.from_frames(v, spark.createDataFrame(edges, "src long, dst long, label string"), directed, symbols)


NINE = [(1, 2, "A"), (2, 7, "B"), (2, 3, "A"), (3, 7, "B"), (1, 4, "A"), (4, 8, "B"), (4, 9, "B"), (3, 9, "B"), (1, 5, "C"), (5, 9, "B"), (7, 6, "C")]


def brute(edges, s, n, mode="simple"):
    out = []

    def go(path, word, used):
        for e in edges:
            if e[0] != path[-1] or len(path) > n:
                continue
            ok = {"simple": e[1] not in path, "walk": True, "trail": e not in used, "simple_or_cycle": e[1] not in path or (e[1] == s)}[mode]
            if mode == "simple_or_cycle" and len(path) > 1 and path[-1] == s:
                ok = False
            if ok:
                out.append(([*path, e[1]], [*word, e[2]]))
                go([*path, e[1]], [*word, e[2]], [*used, e])

    go([s], [], [])
    return sorted(map(repr, out))


@pytest.mark.parametrize("mode", ["simple", "walk", "trail", "simple_or_cycle"])
def test_modes_against_brute_force(spark, mode):
    rng = random.Random(5)
    edges = sorted({(rng.randrange(6), rng.randrange(6), rng.choice("AB")) for _ in range(14)})
    edges = [e for e in edges if e[0] != e[1]]
    s = edges[0][0]
    got = enumerate_paths(graph(spark, edges), s, 3, mode).collect()
    assert sorted(repr((r.path, r.word)) for r in got) == brute(edges, s, 3, mode)


def test_pair_methods_agree(spark):
    g = graph(spark, NINE)
    want = [x for x in brute(NINE, 1, 3) if ", 9]" in x]
    for how in ("pruned", "bidirectional"):
        assert sorted(repr((r.path, r.word)) for r in paths_between(g, 1, 9, 3, how).collect()) == want


def test_confidence_of_the_example(spark):
    m = regex_to_automaton(parse_regex("A+ B"))
    got = {r.v: (r.n_paths, r.support, r.confidence) for r in support_confidence(graph(spark, NINE), m, 1, 3).collect()}
    assert got[7] == (2, 2, 1.0) and got[8] == (1, 1, 1.0) and got[9] == (3, 2, pytest.approx(2 / 3))
    assert {r.v for r in path_query(graph(spark, NINE), 1, "A+ B", 3).collect()} == {7, 8, 9}
    assert {r.v for r in path_query(graph(spark, NINE), 1, "A+ B", 3, "walk").collect()} == {7, 8, 9}


def test_symbol_modes_and_parallel_edges(spark):
    edges = [(1, 2, "x"), (1, 2, "y"), (2, 3, "x")]
    labels = {1: "p", 2: "q", 3: None}
    words = {mode: sorted(tuple(r.word) for r in enumerate_paths(graph(spark, edges, labels, symbols=mode), 1, 2).filter("v = 3").collect()) for mode in ("node", "edge", "pair", "interleave")}
    assert words["edge"] == [("x", "x"), ("y", "x")] and words["node"] == [("q", "")]
    assert words["pair"] == [("x:q", "x:"), ("y:q", "x:")] and words["interleave"] == [("x", "q", "x", ""), ("y", "q", "x", "")]


def test_hops_diameter_statistics(spark):
    g = graph(spark, NINE)
    assert {r.id: r.hop for r in hops(g, spark.createDataFrame([(1,)], "id long"), 2).collect()} == {1: 0, 2: 1, 4: 1, 5: 1, 7: 2, 3: 2, 8: 2, 9: 2}
    assert 1 <= effective_diameter(g, sources=None) <= 3
    ring = graph(spark, [(1, 2, ""), (2, 3, "")], {1: "a", 2: "a", 3: "b"})
    assert homophily(ring).first().same == 1
    assert small_subgraphs(g, 3, 4).groupBy("graph").count().agg({"count": "max"}).first()[0] <= 4
    assert {(r.v, r.len): r.n_walks for r in walk_counts(g, 1, 2).collect()}[(9, 2)] == 2


TRIANGLE = [(1, 2, "a"), (1, 3, "a"), (2, 3, "a"), (3, 1, "a"), (3, 4, "a")]


def test_restart_mass(spark):
    phi = {r.v: r.phi for r in restart_walk(graph(spark, TRIANGLE), 1, 0.2, 5, 0).collect()}
    assert phi == {1: pytest.approx(0.39072), 2: pytest.approx(0.16448), 3: pytest.approx(0.32064), 4: pytest.approx(0.12416)}


@pytest.mark.parametrize("rule", ["either", "both", "literal"])
def test_walk_is_a_distribution(spark, rule):
    g = graph(spark, NINE)
    m = regex_to_automaton(parse_regex("A+ B"))
    p = product_transitions(g, m, 1, rule)
    assert all(abs(r.t - 1) < 1e-12 for r in p.groupBy("v", "q").agg({"p": "sum"}).toDF("v", "q", "t").collect())
    mass = stationary(g, m, 1, tol=1e-10, rule=rule)
    assert abs(mass.agg({"mass": "sum"}).first()[0] - 1) < 1e-9
    phi = centrality(mass)
    found = {r.v for r in hubs(phi, 1, 0.01).collect()}
    assert 1 not in found and found
    near = {d: {r.v for r in candidates(g, hubs(phi, 1, 0.01), d).collect()} for d in (0, 1, 2)}
    assert near[0] <= near[1] <= near[2]
    totals = [r.total for r in hub_curve(phi, 1).orderBy("rank").collect()]
    assert totals == sorted(totals)


def test_simulation_is_near_the_iteration(spark):
    g = graph(spark, NINE)
    m = regex_to_automaton(parse_regex("A+ B"))
    exact = {r.v: r.phi for r in centrality(stationary(g, m, 1)).collect()}
    seen = {r.v: r.phi for r in centrality(simulate_walks(g, m, 1, n_walkers=300, steps=20)).collect()}
    assert set(seen) <= set(exact) and all(abs(seen.get(v, 0) - x) < 0.05 for v, x in exact.items())
