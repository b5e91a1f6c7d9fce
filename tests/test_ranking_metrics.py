import math

import pytest

from path_by_example.operators import bounds, metrics
from path_by_example.operators.baselines import exhaustive, true_confidences, uniform_sampling
from path_by_example.operators.ranking import rank_candidates
from path_by_example.operators.regex import parse_regex, regex_to_automaton
from path_by_example.operators.sampling import SAMPLERS
from path_by_example.plans.query import Params, exemplar_query, exhaustive_query, rank_by_regex
from tests.test_graphs_paths import NINE, graph

M = regex_to_automaton(parse_regex("A+ B"))


def answer(spark, rows):
    return spark.createDataFrame([(i + 1, v, c) for i, (v, c) in enumerate(rows)], "rank int, v long, confidence double")


def test_measures_by_hand(spark):
    truth = answer(spark, [(1, 1.0), (2, 0.9), (3, 0.8), (4, 0.7), (5, 0.6)])
    mine = answer(spark, [(2, 0.9), (1, 1.0), (3, 0.8), (9, 0.5), (4, 0.7)])
    true = spark.createDataFrame([(1, 1.0), (2, 0.9), (3, 0.8), (4, 0.7), (5, 0.6), (9, 0.6)], "v long, confidence double")
    value = lambda df: df.first().value
    assert value(metrics.accuracy(truth, mine, 5)) == 0.8
    assert value(metrics.tie_aware_accuracy(truth, mine, true, 5)) == 1.0
    assert value(metrics.spearman(truth, mine)) == pytest.approx(0.8)
    assert value(metrics.kendall(truth, mine)) == pytest.approx(4 / 6)
    assert value(metrics.confidence_similarity(truth, mine, true, 5)) == pytest.approx(1 - (0.1 + 0.1 + 0 + 0.1 + 0.1) / 5)
    gain = lambda xs: sum(x / math.log2(i + 2) for i, x in enumerate(xs))
    assert value(metrics.ndcg(truth, mine, true)) == pytest.approx(gain([0.9, 1.0, 0.8, 0.6, 0.7]) / gain([1.0, 0.9, 0.8, 0.7, 0.6]))
    both = metrics.precision_recall(truth, mine).first()
    assert both.precision == both.recall == 0.8
    nothing = answer(spark, [])
    assert value(metrics.spearman(truth, nothing)) is None and value(metrics.kendall(truth, nothing)) is None
    assert value(metrics.confidence_similarity(truth, nothing, true, 5)) == pytest.approx(0.2)


def test_bounds(spark):
    z = bounds.z_for_order(0.05, 0.1)
    assert spark.range(1).select(bounds.order_tail(0.1, z).alias("p")).first().p <= 0.05
    assert bounds.z_for_lower_tail(1000, 0.5, 0.1) > bounds.z_for_lower_tail(1000, 0.5, 0.1, printed=True)
    assert bounds.order_tail_exact(0.4, 0.5, 500) <= math.exp(-(0.1**2) * 500 / 3)
    assert bounds.rounds_bound_of_first_size(20) == 5 and bounds.rounds_bound(1000, 10, 20) > 5
    p = {r.yes: r.p_value for r in bounds.survey_significance(spark.createDataFrame([(37.0,), (36.0,), (29.0,)], "yes double")).collect()}
    assert p[37.0] == pytest.approx(0.0357, abs=1e-3) and p[36.0] == pytest.approx(0.0660, abs=1e-3) and p[29.0] == pytest.approx(1.0, abs=1e-6)
    assert bounds.cost_terms(spark, 100, 3.0, 4, 5, 50, 10).count() == 6


@pytest.mark.parametrize("name", sorted(SAMPLERS))
def test_samplers_estimate_confidence(spark, name):
    g = graph(spark, NINE)
    nodes = spark.createDataFrame([(7,), (8,), (9,)], "v long")
    got = rank_candidates(g, M, 1, nodes, 1, 1, z=120, max_len=3, sampler=name).answer.collect()
    assert got and got[0].confidence == 1.0
    sample = SAMPLERS[name](g, 1, 3).draw(nodes, 150, 1, 7)
    for v, path, word, ok, *_ in sample.collect():
        assert path[0] == 1 and path[-1] == v and len(word) == len(path) - 1
        assert not ok or len(set(path)) == len(path)


def test_walk_sampler_is_uniform(spark):
    g = graph(spark, [*NINE, (4, 2, "A"), (2, 4, "A")])
    sampler = SAMPLERS["walk_count"](g, 1, 4)
    rows = [tuple(r.path) for r in sampler.draw(spark.createDataFrame([(9,)], "v long"), 1500, 1, 3).filter("ok").collect()]
    share = {p: rows.count(p) / len(rows) for p in set(rows)}
    want = 1 / len(share)
    assert all(abs(x - want) < 4 * math.sqrt(want / len(rows)) for x in share.values())


def test_whole_method_finds_the_exhaustive_answer(spark):
    g = graph(spark, NINE)
    p = Params(k=2, theta=1, max_len=3, z=60, eta=0.001)
    truth, exact, got, _ = exhaustive_query(g, 1, 7, p)
    assert got.automaton.accepts("AAAB") and [r.v for r in truth.orderBy("rank").collect()] == [8, 9]
    mine, report = exemplar_query(g, 1, 7, p)
    assert [r.v for r in mine.orderBy("rank").collect()] == [8, 9]
    assert report.rounds >= 1 and report.candidate_nodes >= 2 and set(report.seconds) == {"inference", "candidates", "ranking"}
    for changed in ({"walk": "none"}, {"walk": "plain"}, {"learner": "mml"}, {"sampler": "hash"}, {"support_mode": "distinct"}, {"support_when": "each"}):
        assert exemplar_query(g, 1, 7, p, **changed)[0].count() >= 1
    regex, _ = rank_by_regex(g, 1, "A+ B", p, theta=1, k=3)
    assert {r.v for r in regex.collect()} >= {7, 8}
    assert {r.v for r in uniform_sampling(g, M, 1, 7, 2, 1, 80, 3).collect()} == {8, 9}
    assert [r.v for r in exhaustive(g, M, 1, 7, 5, 3, 3).collect()] == []
    assert true_confidences(g, M, 1, 3).count() >= 3
