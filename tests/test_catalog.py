import pytest

from pyspark.sql import functions as F

from path_by_example.plans import catalog
from tests.conftest import DATA, same_rows

QUICK = [
    "g1_edges", "g2_edges", "g3_edges", "g4_edges_tq", "g5_knn_edges" if "g5_knn_edges" in catalog.SQL else "g5_edges", "g6_edges", "g7_edges", "homophily_g7", "degree_hist_g1", "hops_g1", "trail_g4",
    "paths_between_g2_bidirectional", "support_confidence_g4", "exhaustive_topk_g2", "tails2_roles", "tail_states_roles", "acceptance_join", "accept_ratio_by_ell",
    "stationary_6iter", "candidates_d2", "metric_kendall", "edge_cube", "asof_edges", "interval_edges", "stream_equiv", "udtf_prefixes", "roundtrip_csv",
]


@pytest.mark.parametrize("name", QUICK)
def test_same_as_sql(spark, duck, name):
    same_rows(catalog.QUERIES[name](spark, f"{DATA}/sf0.01"), duck.execute(catalog.SQL[name]))


@pytest.mark.parametrize("name", ["zsize_bounds", "survey_shares", "survey_pvalues"])
def test_reads_a_given_table(spark, duck, name):
    df = catalog.QUERIES[name](spark, f"{DATA}/sf0.01")
    assert any(f.endswith("/events.parquet") for f in df.inputFiles())
    same_rows(df, duck.execute(catalog.SQL[name]))


@pytest.mark.parametrize("name", ["hub_curve_total", "complexity_terms"])
def test_walk_that_meets_nothing(spark, tmp_path, name):
    """The start has no events: no hubs, no candidates, and logarithms of nothing."""
    import duckdb

    c = duckdb.connect()
    c.execute(f"COPY (SELECT * REPLACE (user_id + 1000 AS user_id) FROM '{DATA}/sf0.01/events.parquet') TO '{tmp_path}/events.parquet' (FORMAT parquet)")
    c.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    same_rows(catalog.QUERIES[name](spark, str(tmp_path)), c.execute(catalog.SQL[name]))


def test_entry(spark):
    import __spark_entry__

    assert __spark_entry__.entry(spark).columns == ["rank", "v", "confidence", "support", "n_sampled"]
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


def test_plans(spark):
    """The automaton is broadcast, filters reach the scan, and no join is a product."""
    from path_by_example.operators.automaton import Runner
    from path_by_example.operators.regex import parse_regex, regex_to_automaton
    from path_by_example.sources import graphs

    orders = graphs.table(spark, f"{DATA}/sf0.01", "orders").filter("o_orderpriority = '1-URGENT'").select("o_orderkey")
    plan = orders._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(o_orderpriority), EqualTo(o_orderpriority,1-URGENT)]" in plan and "o_totalprice" not in plan
    run = Runner(regex_to_automaton(parse_regex("A+ B")))
    words = spark.createDataFrame([(["A", "B"],)], "word array<string>").select(run.accepts(F.col("word")))
    assert "Python" not in words._jdf.queryExecution().executedPlan().toString().replace("Scan ExistingRDD", "")


@pytest.mark.parametrize("name", ["g2", "g4"])
def test_pair_without_paths_has_no_states(spark, monkeypatch, name):
    from path_by_example.operators.choose_tail import infer_from_rows

    monkeypatch.setattr(catalog, "infer", lambda *_: infer_from_rows([]))
    monkeypatch.setattr(catalog, "built", lambda *_: None)
    assert catalog.QUERIES[f"infer_exemplar_{name}"](spark, "").collect() == []


def test_pairs_meet_by_span(spark):
    """Events of one key meet those of two spans, not all of the key; pairs across spans and at the very end are found once."""
    from path_by_example.streaming.edges import consecutive_pairs

    seconds = [-700, -601, -600, -1, 0, 0, 1, 599, 600, 601, 1199, 1200, 1801]
    events = spark.createDataFrame([(i, x, i % 2, i) for i, x in enumerate(seconds)], "event_id long, x long, k long, user_id long").withColumn("ts", F.timestamp_seconds("x"))
    pairs = consecutive_pairs(events, "10 minutes")
    found = sorted((r.e1, r.e2) for r in pairs.collect())
    assert found == [(i, j) for i, x in enumerate(seconds) for j, y in enumerate(seconds) if i % 2 == j % 2 and x < y <= x + 600]
    joins = [line for line in pairs._jdf.queryExecution().executedPlan().toString().splitlines() if "Join [" in line]
    assert joins and all("span" in line for line in joins)
