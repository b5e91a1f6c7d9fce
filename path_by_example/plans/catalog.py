"""Named queries over the given tables, with DuckDB texts that compute the same from the same tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from path_by_example.functions.hashing import duck_hash
from path_by_example.operators import baselines, bounds, metrics
from path_by_example.operators import graph as gr
from path_by_example.operators import paths as pt
from path_by_example.operators import tails as tl
from path_by_example.operators import walks as wk
from path_by_example.operators.automaton import Automaton, accepts
from path_by_example.operators.choose_tail import best_lengths, fold_ratios, fold_words
from path_by_example.operators.ranking import finish
from path_by_example.operators.regex import parse_regex, regex_to_automaton
from path_by_example.plans import workloads as wl
from path_by_example.plans.query import Params, infer, support_count
from path_by_example.scratch import there, written
from path_by_example.sources import graphs as src

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}
TQ = "2024-01-03 00:00:00"


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def add(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            SQL[name] = sql
        return f

    return add


def joined(c: str):
    return F.array_join(F.col(c).cast("array<string>"), "/").alias(c)


# ---- graphs ------------------------------------------------------------------------------------

EDGES = {
    "g1": """SELECT DISTINCT src, dst, '' AS label FROM (
      SELECT l_orderkey AS src, lag(l_orderkey) OVER (PARTITION BY l_partkey ORDER BY o_orderdate, l_orderkey) AS dst
      FROM lineitem JOIN orders ON l_orderkey = o_orderkey) WHERE dst IS NOT NULL AND src <> dst""",
    "g2": """SELECT DISTINCT unnest([a, b]) AS src, unnest([b, a]) AS dst, '' AS label FROM (
      SELECT o_custkey AS a, lag(o_custkey) OVER (ORDER BY o_orderdate, o_orderkey) AS b
      FROM orders WHERE o_orderpriority = '1-URGENT') WHERE b IS NOT NULL AND a <> b""",
    "g3": f"""SELECT DISTINCT * FROM (
      SELECT 2 * {src.TYPE_STEP} + o_custkey AS src, 4 * {src.TYPE_STEP} + o_orderkey AS dst, 'placed' AS label FROM orders
      UNION ALL SELECT 4 * {src.TYPE_STEP} + l_orderkey, 5 * {src.TYPE_STEP} + l_partkey, 'has_part' FROM lineitem
      UNION ALL SELECT 5 * {src.TYPE_STEP} + l_partkey, 3 * {src.TYPE_STEP} + l_suppkey, 'sold_by' FROM lineitem
      UNION ALL SELECT 3 * {src.TYPE_STEP} + s_suppkey, 1 * {src.TYPE_STEP} + s_nationkey, 'based_in' FROM supplier
      UNION ALL SELECT 1 * {src.TYPE_STEP} + n_nationkey, n_regionkey::BIGINT, 'part_of' FROM nation
      UNION ALL SELECT 2 * {src.TYPE_STEP} + c_custkey, 1 * {src.TYPE_STEP} + c_nationkey, 'lives_in' FROM customer)""",
    "g4": f"""SELECT src, dst, label, min(ts) AS ts FROM (
      SELECT lag(user_id) OVER w AS src, user_id AS dst, lag(event_type) OVER w AS label, ts
      FROM (SELECT *, json_extract_string(props, '$.k') AS k FROM events) WHERE k IS NOT NULL
      WINDOW w AS (PARTITION BY k ORDER BY ts, event_id)) WHERE src IS NOT NULL AND src <> dst AND ts <= TIMESTAMP '{TQ}' GROUP BY ALL""",
    "g5": """SELECT DISTINCT unnest([a, b]) AS src, unnest([b, a]) AS dst, '' AS label FROM (
      SELECT x.vec_id AS a, y.vec_id AS b,
             row_number() OVER (PARTITION BY x.vec_id ORDER BY list_cosine_similarity(x.embedding::DOUBLE[], y.embedding::DOUBLE[]) DESC, y.vec_id) AS r
      FROM embeddings x JOIN embeddings y ON x.vec_id <> y.vec_id) WHERE r <= 3""",
    "g6": f"""SELECT DISTINCT unnest([p, w]) AS src, unnest([w, p]) AS dst, '' AS label FROM (
      SELECT page_id AS p, {src.WORD_ID} + {duck_hash("x")} AS w
      FROM (SELECT page_id, unnest(regexp_extract_all(html, '<a href="/([^"]*)"', 1)) AS x FROM pages))""",
    "g7": f"""WITH l AS (SELECT DISTINCT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents),
      k AS (SELECT line, count(*) AS n, min(doc_id) AS centre FROM l WHERE length(line) >= {src.SHARED_LINE_CHARS} GROUP BY line HAVING count(*) > 1),
      m AS (SELECT l.doc_id, l.line, n, centre FROM l JOIN k ON l.line = k.line)
      SELECT DISTINCT x.doc_id AS src, y.doc_id AS dst, '' AS label FROM m x JOIN m y ON x.line = y.line AND x.doc_id <> y.doc_id
      WHERE x.n <= {src.SHARED_LINE_DOCS} OR x.doc_id = x.centre OR y.doc_id = x.centre""",
}
NODES = {
    "g1": "SELECT o_orderkey AS id, o_orderpriority AS label FROM orders",
    "g2": "SELECT c_custkey AS id, c_mktsegment AS label FROM customer",
    "g5": "SELECT vec_id AS id, label::VARCHAR AS label FROM embeddings",
    "g7": "SELECT doc_id AS id, lang AS label FROM documents",
}
#: Moves as (src, dst, a).
STEPS = {g: f"SELECT e.src, e.dst, n.label AS a FROM ({EDGES[g]}) e JOIN ({NODES[g]}) n ON e.dst = n.id" for g in NODES} | {
    g: f"SELECT src, dst, label AS a FROM ({EDGES[g]})" for g in ("g3", "g4")
}


_BUILT: dict[tuple[str, str, str], gr.LabeledGraph] = {}


def built(spark: SparkSession, sf_dir: str, name: str) -> gr.LabeledGraph:
    """A graph of the experiments, written once an application so that loops and later queries scan it and don't rebuild it."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    known = _BUILT.get(key)
    if known is None or not (there(known.vertices) and there(known.edges)):
        g = src.interaction_graph(spark, sf_dir, TQ) if name == "g4" else src.BUILDERS[name](spark, sf_dir)
        known = _BUILT[key] = gr.LabeledGraph(written(g.vertices, "vertices"), written(g.edges, "edges"), g.directed, g.symbols)
    return known


for _g in ("g1", "g2", "g3", "g5", "g6", "g7"):
    query(f"{_g}_edges", f"SELECT src, dst, label FROM ({EDGES[_g]})")(lambda s, d, g=_g: src.BUILDERS[g](s, d).edges.select("src", "dst", "label"))
query("g4_edges_tq", f"SELECT src, dst, label, ts FROM ({EDGES['g4']})")(lambda s, d: src.interaction_graph(s, d, TQ).edges)


@query("degree_tail_g6", f"""WITH d AS (SELECT src, count(*) AS degree FROM ({EDGES['g6']}) GROUP BY src), c AS (SELECT degree, count(*) AS nodes FROM d GROUP BY degree)
SELECT degree, nodes, sum(nodes) OVER (ORDER BY degree DESC)::BIGINT AS at_least FROM c""")
def _degree_tail(s, d):
    return gr.degree_tail(src.page_anchor_graph(s, d))


@query("degree_hist_g1", f"WITH d AS (SELECT src, count(*) AS degree FROM ({EDGES['g1']}) GROUP BY src) SELECT degree, count(*) AS nodes FROM d GROUP BY degree")
def _degree_hist(s, d):
    return gr.degrees(src.BUILDERS["g1"](s, d)).groupBy("degree").agg(F.count(F.lit(1)).alias("nodes"))


@query("label_hist_g2", "SELECT c_mktsegment AS label, count(*) AS n FROM customer GROUP BY 1")
def _labels(s, d):
    return gr.label_histogram(src.copurchase_graph(s, d))


@query("relation_hist_g3", f"SELECT label, count(*) AS n FROM ({EDGES['g3']}) GROUP BY 1")
def _relations(s, d):
    return gr.label_histogram(src.commerce_graph(s, d), "edges")


for _g in ("g2", "g7"):
    query(f"homophily_{_g}", f"""WITH e AS ({EDGES[_g]}), n0 AS ({NODES[_g]}), n AS (SELECT * FROM n0 {"WHERE id IN (SELECT src FROM e)" if _g == "g7" else ""}),
c AS (SELECT sum(k * k) / (sum(k) * sum(k))::DOUBLE AS chance FROM (SELECT count(*) AS k FROM n GROUP BY label))
SELECT count(*) AS edges, count(*) FILTER (a.label = b.label) AS same, round(count(*) FILTER (a.label = b.label) / count(*)::DOUBLE, 9) AS share, round(any_value(chance), 9) AS chance
FROM e JOIN n a ON e.src = a.id JOIN n b ON e.dst = b.id, c""")(
        lambda s, d, g=_g: gr.homophily(src.BUILDERS[g](s, d)).select("edges", "same", F.round("share", 9).alias("share"), F.round("chance", 9).alias("chance"))
    )


def sql_hops(edges: str, seeds: str, n: int) -> str:
    return f"""WITH RECURSIVE e AS ({edges}), h AS (SELECT id::BIGINT AS id, 0 AS hop FROM ({seeds}) UNION
  SELECT e.dst, h.hop + 1 FROM h JOIN e ON h.id = e.src WHERE h.hop < {n})
SELECT id, min(hop)::INTEGER AS hop FROM h GROUP BY id"""


@query("hops_g1", sql_hops(EDGES["g1"], "SELECT 3 AS id", 4))
def _hops(s, d):
    g = built(s, d, "g1")
    return gr.hops(g, pt.sources_frame(g, 3), 4)


@query("snapshot_counts_g4", f"""WITH e AS ({EDGES['g4'].replace(f"AND ts <= TIMESTAMP '{TQ}'", "")}), t AS (
  SELECT unnest([TIMESTAMP '2024-01-03', TIMESTAMP '2024-01-06', TIMESTAMP '2024-01-20']) AS moment)
SELECT strftime(moment, '%Y-%m-%d %H:%M:%S') AS moment, count(*) AS edges, count(DISTINCT src) AS sources FROM t JOIN e ON e.ts <= t.moment GROUP BY moment""")
def _snapshots(s, d):
    g = src.interaction_graph(s, d)
    out = None
    for at in ("2024-01-03 00:00:00", "2024-01-06 00:00:00", "2024-01-20 00:00:00"):
        one = gr.snapshot_at(g, at).edges.agg(F.count(F.lit(1)).alias("edges"), F.count_distinct("src").alias("sources")).select(F.lit(at).alias("moment"), "edges", "sources")
        out = one if out is None else out.unionByName(one)
    return out


# ---- paths -------------------------------------------------------------------------------------


def sql_paths(steps: str, s: int, n: int, mode: str = "simple") -> str:
    """CTEs st and p (v, path, word, len)."""
    grows = {
        "simple": "NOT list_contains(p.path, st.dst)",
        "simple_or_cycle": f"(p.v <> {s} OR p.len = 0) AND (NOT list_contains(p.path, st.dst) OR st.dst = {s})",
        "trail": "NOT list_contains(p.used, st.src || '>' || st.dst || ':' || st.a)",
        "walk": "true",
    }[mode]
    return f"""st AS MATERIALIZED (SELECT DISTINCT src, dst, a FROM ({steps})),
p AS (SELECT {s}::BIGINT AS v, [{s}::BIGINT] AS path, []::VARCHAR[] AS word, 0 AS len, []::VARCHAR[] AS used UNION ALL
  SELECT st.dst, list_append(p.path, st.dst), list_append(p.word, st.a), p.len + 1, list_append(p.used, st.src || '>' || st.dst || ':' || st.a)
  FROM p JOIN st ON p.v = st.src WHERE p.len < {n} AND {grows})"""


_SHOWN = "SELECT {s}::BIGINT AS src, v, array_to_string(path, '/') AS path, array_to_string(word, '/') AS word, len::INTEGER AS len FROM p WHERE len > 0"


def shown(paths: DataFrame) -> DataFrame:
    return paths.select("src", "v", joined("path"), joined("word"), F.col("len").cast("int").alias("len"))


for _name, _g, _s, _n, _mode in (
    ("enumerate_g1", "g1", 100, 4, "simple"), ("cycles_g2", "g2", 124, 3, "simple_or_cycle"), ("trail_g4", "g4", 15, 3, "trail"), ("walks_g5", "g5", 1, 3, "walk"),
):
    query(_name, f"WITH RECURSIVE {sql_paths(STEPS[_g], _s, _n, _mode)} {_SHOWN.format(s=_s)}")(
        lambda s, d, g=_g, a=_s, n=_n, m=_mode: shown(pt.enumerate_paths(built(s, d, g), a, n, m))
    )

query("shortest_g2", f"WITH RECURSIVE {sql_paths(STEPS['g2'], 124, 3)}, x AS ({_SHOWN.format(s=124)}) SELECT * FROM x JOIN (SELECT v, min(len) AS len FROM x GROUP BY v) USING (v, len)")(
    lambda s, d: shown(pt.enumerate_paths(built(s, d, "g2"), 124, 3, "shortest"))
)
for _m in ("pruned", "bidirectional"):
    query(f"paths_between_g2_{_m}", f"WITH RECURSIVE {sql_paths(STEPS['g2'], 124, 5)} {_SHOWN.format(s=124)} AND v = 605")(
        lambda s, d, m=_m: shown(pt.paths_between(built(s, d, "g2"), 124, 605, 5, m))
    )
query("walk_counts_g5", f"WITH RECURSIVE {sql_paths(STEPS['g5'], 1, 4, 'walk')} SELECT 1::BIGINT AS src, v, len::INTEGER AS len, count(*)::DOUBLE AS n_walks FROM p WHERE len > 0 GROUP BY v, len")(
    lambda s, d: pt.walk_counts(built(s, d, "g5"), 1, 4)
)

_C10 = 2 * src.TYPE_STEP + 10
for _m in ("simple", "walk"):
    query(f"regex_query_g3_{_m}", f"""WITH RECURSIVE {sql_paths(STEPS['g3'], _C10, 4)}
SELECT DISTINCT {_C10}::BIGINT AS src, v FROM p WHERE array_to_string(word, '/') IN ('placed/has_part/sold_by/based_in', 'lives_in')""")(
        lambda s, d, m=_m: pt.path_query(built(s, d, "g3"), _C10, "placed has_part sold_by based_in | lives_in", 4, m)
    )


@query("pair_accepted_g3", f"""WITH RECURSIVE {sql_paths(STEPS['g3'], _C10, 4)}
SELECT {_C10}::BIGINT AS src, v, bool_and(word[1] = 'placed') AS all_accepted FROM p WHERE len > 0 GROUP BY v""")
def _pair_accepted(s, d):
    m = regex_to_automaton(parse_regex("placed (has_part | sold_by | based_in | part_of)*"))
    return pt.pair_accepted(built(s, d, "g3"), m, _C10, 4)


# ---- an exemplar in SQL: tails of the exemplar's words, acceptance, confidence -----------------


def sql_automaton(words: str, ell: int) -> str:
    """CTEs pre, tl, tr, fin from words (word VARCHAR[])."""
    return f"""pre AS (SELECT DISTINCT list_slice(word, 1, i) AS pf, CASE WHEN len(word) - i <= {ell} THEN CASE WHEN len(word) = i THEN '~' ELSE array_to_string(list_slice(word, i + 1, len(word)), '/') END END AS rest
  FROM ({words}) w, unnest(range(0, len(word) + 1)) r(i)),
tl AS (SELECT pf, '{{' || coalesce(string_agg(rest, ',' ORDER BY rest), '') || '}}' AS k, bool_or(coalesce(rest = '~', false)) AS f FROM pre GROUP BY pf),
tr AS (SELECT DISTINCT x.k AS p, y.pf[len(y.pf)] AS a, y.k AS q FROM tl y JOIN tl x ON x.pf = list_slice(y.pf, 1, len(y.pf) - 1) WHERE len(y.pf) > 0),
fin AS (SELECT DISTINCT k FROM tl WHERE f)"""


def sql_accepted(ell: int, t: int) -> str:
    """CTEs up to sc (v, n_paths, support, confidence) after those of sql_paths."""
    return f"""{sql_automaton(f"SELECT DISTINCT word FROM p WHERE v = {t}", ell)},
run AS (SELECT word, 0 AS i, (SELECT k FROM tl WHERE len(pf) = 0) AS k FROM (SELECT DISTINCT word FROM p WHERE len > 0) UNION
  SELECT word, i + 1, tr.q FROM run JOIN tr ON tr.p = run.k AND tr.a = word[i + 1] WHERE i < len(word)),
ok AS (SELECT DISTINCT word FROM run WHERE i = len(word) AND k IN (SELECT k FROM fin)),
sc AS (SELECT v, count(*) AS n_paths, count(ok.word) AS support, count(ok.word) / count(*)::DOUBLE AS confidence FROM p LEFT JOIN ok USING (word) WHERE len > 0 GROUP BY v)"""


#: graph, source, target, bound: fixtures of the experiments.
EXEMPLARS = {"g1": (3, 10438, 4), "g2": (124, 605, 4), "g4": (15, 12, 4), "g5": (1, 455, 6)}


def _exemplar(s, d, name: str, ell: int) -> tuple[gr.LabeledGraph, Automaton, int]:
    a, t, n = EXEMPLARS[name]
    g = built(s, d, name)
    got = infer(g, a, t, Params(ell=ell), n)
    return g, got.automaton, got.n_paths


for _g, (_a, _t, _n) in EXEMPLARS.items():

    @query(f"support_confidence_{_g}", f"""WITH RECURSIVE {sql_paths(STEPS[_g], _a, _n)}, {sql_accepted(1, _t)}
SELECT {_a}::BIGINT AS src, v, n_paths, support, round(confidence, 9) AS confidence FROM sc""")
    def _support(s, d, name=_g):
        g, m, _ = _exemplar(s, d, name, 1)
        out = pt.support_confidence(g, m, EXEMPLARS[name][0], EXEMPLARS[name][2])
        return out.select("src", "v", "n_paths", "support", F.round("confidence", 9).alias("confidence"))

    _TOP = f"""WITH RECURSIVE {sql_paths(STEPS[_g], _a, _n)}, {sql_accepted(1, _t)},
th AS (SELECT greatest(1, ceil(0.3::DOUBLE * count(*) - 1e-9)) AS theta FROM p WHERE v = {_t})"""

    @query(f"exhaustive_topk_{_g}", f"""{_TOP}
SELECT row_number() OVER (ORDER BY confidence DESC, support DESC, v)::INTEGER AS rank, v, round(confidence, 9) AS confidence, support::DOUBLE AS support, n_paths AS n_sampled
FROM sc, th WHERE support >= theta AND v NOT IN ({_a}, {_t}) ORDER BY confidence DESC, support DESC, v LIMIT 10""")
    def _exhaustive(s, d, name=_g):
        g, m, n = _exemplar(s, d, name, 1)
        a, t, length = EXEMPLARS[name]
        return baselines.exhaustive(g, m, a, t, 10, support_count(0.3, n), length).withColumn("confidence", F.round("confidence", 9))


_UNIFORM_Z = 3
_SAMPLED = f"""sm AS (SELECT v, word, row_number() OVER (PARTITION BY v ORDER BY md5('42|1|' || array_to_string(path, '/')), array_to_string(path, '/')) AS r FROM p WHERE len > 0),
us AS (SELECT v, count(*) AS n_sampled, count(ok.word) AS hits, count(DISTINCT ok.word) AS x, count(ok.word) / count(*)::DOUBLE AS confidence FROM (SELECT * FROM sm WHERE r <= {_UNIFORM_Z}) LEFT JOIN ok USING (word) GROUP BY v)"""


def _sampled_answer(s, d):
    """(graph, automaton, theta, truth, true confidences, sampled answer) on g2."""
    g, m, n = _exemplar(s, d, "g2", 1)
    a, t, length = EXEMPLARS["g2"]
    theta = support_count(0.3, n)
    exact = written(baselines.true_confidences(g, m, a, length), "truth")
    truth = finish(exact.filter(~F.col("v").isin(a, t)), 10, theta)
    return truth, exact, baselines.uniform_sampling(g, m, a, t, 10, 1, _UNIFORM_Z, length, "hash", 42, "draws")


_G2_BOTH = f"""WITH RECURSIVE {sql_paths(STEPS['g2'], 124, 4)}, {sql_accepted(1, 605)}, {_SAMPLED},
th AS (SELECT greatest(1, ceil(0.3::DOUBLE * count(*) - 1e-9)) AS theta FROM p WHERE v = 605),
tr0 AS (SELECT row_number() OVER (ORDER BY confidence DESC, support DESC, v) AS rank, v, confidence FROM sc, th WHERE support >= theta AND v NOT IN (124, 605) ORDER BY 1 LIMIT 10),
an0 AS (SELECT row_number() OVER (ORDER BY confidence DESC, hits DESC, v) AS rank, v, confidence, hits, n_sampled FROM us WHERE hits >= 1 AND v NOT IN (124, 605) ORDER BY 1 LIMIT 10),
bo AS (SELECT v, row_number() OVER (ORDER BY a.rank)::DOUBLE AS x, row_number() OVER (ORDER BY b.rank)::DOUBLE AS y FROM tr0 a JOIN an0 b USING (v))"""


@query("uniform_topk_g2", f"{_G2_BOTH} SELECT rank::INTEGER AS rank, v, round(confidence, 9) AS confidence, hits::DOUBLE AS support, n_sampled FROM an0")
def _uniform(s, d):
    return _sampled_answer(s, d)[2].withColumn("confidence", F.round("confidence", 9))


def _value(df: DataFrame) -> DataFrame:
    return df.select(F.round("value", 9).alias("value"))


query("metric_accuracy", f"{_G2_BOTH} SELECT round(count(*) / 10.0::DOUBLE, 9) AS value FROM bo")(lambda s, d: _value(metrics.accuracy(*(lambda x: (x[0], x[2]))(_sampled_answer(s, d)), 10)))
query("metric_spearman", f"{_G2_BOTH} SELECT CASE WHEN count(*) >= 2 THEN round(1 - 6 * sum((x - y) * (x - y)) / (count(*)::DOUBLE * (count(*)::DOUBLE * count(*) - 1)), 9) END AS value FROM bo")(
    lambda s, d: _value(metrics.spearman(*(lambda x: (x[0], x[2]))(_sampled_answer(s, d))))
)
query("metric_kendall", f"{_G2_BOTH} SELECT round(sum(sign((b.x - a.x) * (b.y - a.y))) / nullif(count(*), 0)::DOUBLE, 9) AS value FROM bo a JOIN bo b ON a.x < b.x")(
    lambda s, d: _value(metrics.kendall(*(lambda x: (x[0], x[2]))(_sampled_answer(s, d))))
)
query("metric_ndcg", f"""{_G2_BOTH} SELECT round((SELECT coalesce(sum(sc.confidence / log2(rank + 1)), 0) FROM an0 JOIN sc USING (v)) / (SELECT sum(confidence / log2(rank + 1)) FROM tr0), 9) AS value""")(
    lambda s, d: (lambda x: _value(metrics.ndcg(x[0], x[2], x[1])))(_sampled_answer(s, d))
)
query("metric_confidence_similarity", f"""{_G2_BOTH} SELECT round(1 - coalesce(sum(abs(coalesce(a.confidence, 0) - coalesce(b.c, 0))), 0) / 10.0::DOUBLE, 9) AS value
FROM tr0 a FULL JOIN (SELECT rank, sc.confidence AS c FROM an0 JOIN sc USING (v)) b USING (rank)""")(lambda s, d: (lambda x: _value(metrics.confidence_similarity(x[0], x[2], x[1], 10)))(_sampled_answer(s, d)))
query("metric_precision_recall", f"{_G2_BOTH} SELECT round(count(*) / (SELECT count(*) FROM an0)::DOUBLE, 9) AS precision, round(count(*) / (SELECT count(*) FROM tr0)::DOUBLE, 9) AS recall FROM bo")(
    lambda s, d: metrics.precision_recall(*(lambda x: (x[0], x[2]))(_sampled_answer(s, d))).select(F.round("precision", 9).alias("precision"), F.round("recall", 9).alias("recall"))
)

# ---- samples of words, tails, cross-validation -------------------------------------------------

_ROLES = "SELECT DISTINCT list(role ORDER BY turn, role) AS word FROM conversations GROUP BY conv_id"

query("prefixes_roles", f"SELECT DISTINCT array_to_string(list_slice(word, 1, i), '/') AS prefix FROM ({_ROLES}) w, unnest(range(0, len(word) + 1)) r(i)")(
    lambda s, d: tl.prefixes(src.role_strings(s, d)).select(joined("prefix"))
)
query("suffixes_roles", f"SELECT DISTINCT array_to_string(list_slice(word, len(word) - i + 1, len(word)), '/') AS suffix FROM ({_ROLES}) w, unnest(range(0, least(2, len(word)) + 1)) r(i)")(
    lambda s, d: tl.suffixes(src.role_strings(s, d), 2).select(joined("suffix"))
)
query("event_words", """WITH p AS (SELECT user_id, ts::DATE AS day, event_type, row_number() OVER (PARTITION BY user_id, ts::DATE ORDER BY ts, event_id) - 1 AS i FROM events)
    SELECT word, count(*) AS n FROM (SELECT array_to_string(list(event_type ORDER BY i), '/') AS word FROM p GROUP BY user_id, day, i // 6) GROUP BY word""")(
    lambda s, d: src.event_strings(s, d).select(joined("word"), "n")
)


def _tail_text(tailed: DataFrame) -> DataFrame:
    each = F.transform("tails", lambda w: F.when(F.size(w) == 0, "~").otherwise(F.array_join(w, "/")))
    return tailed.select(joined("prefix"), F.concat(F.lit("{"), F.array_join(F.array_sort(each), ","), F.lit("}")).alias("state_key"))


for _ell in (1, 2):
    query(f"tails{_ell}_roles", f"WITH {sql_automaton(_ROLES, _ell)} SELECT array_to_string(pf, '/') AS prefix, k AS state_key FROM tl")(
        lambda s, d, n=_ell: _tail_text(tl.tails(src.role_strings(s, d), n))
    )
query("tail_states_roles", f"""WITH {sql_automaton(_ROLES, 2)} SELECT k AS state_key, count(*) AS n_prefixes, bool_or(len(pf) = 0) AS is_initial, bool_or(f) AS is_final, (dense_rank() OVER (ORDER BY k) - 1)::INTEGER AS q FROM tl GROUP BY k""")(
    lambda s, d: tl.tail_states(tl.tails(src.role_strings(s, d), 2), src.role_strings(s, d))
)


@query("tail_transitions_roles", f"WITH {sql_automaton(_ROLES, 2)} SELECT (SELECT count(*) FROM tr) AS transitions, (SELECT count(DISTINCT k) FROM tl) AS states, (SELECT count(*) FROM fin) AS finals")
def _tail_transitions(s, d):
    tailed = tl.tails(src.role_strings(s, d), 2)
    one = tl.tail_transitions(tailed).agg(F.count(F.lit(1)).alias("transitions"))
    keyed = tailed.select(F.to_json("tails").alias("k"), F.exists("tails", lambda w: F.size(w) == 0).alias("f")).distinct()
    return one.crossJoin(keyed.agg(F.count(F.lit(1)).alias("states"), F.count_if("f").alias("finals")))


for _method in ("fold", "join"):
    query(f"acceptance_{_method}", f"""WITH RECURSIVE {sql_automaton(f"SELECT word FROM ({_ROLES}) WHERE len(word) <= 4", 1)}, w AS ({_ROLES}),
run AS (SELECT word, 0 AS i, (SELECT k FROM tl WHERE len(pf) = 0) AS k FROM w UNION SELECT word, i + 1, tr.q FROM run JOIN tr ON tr.p = run.k AND tr.a = word[i + 1] WHERE i < len(word))
SELECT array_to_string(word, '/') AS word, bool_or(i = len(word) AND k IN (SELECT k FROM fin)) AS accepted FROM run GROUP BY word""")(
        lambda s, d, m=_method: accepts(tl.infer_automaton(src.role_strings(s, d).filter(F.size("word") <= 4), 1), src.role_strings(s, d).select("word"), m).select(joined("word"), "accepted")
    )

_FOLDS = 3
_FOLDED = f"""w AS (SELECT word, ((row_number() OVER (ORDER BY md5(array_to_string(word, '/')), array_to_string(word, '/')) - 1) % {_FOLDS})::INTEGER AS fold FROM ({_ROLES})),
tn AS (SELECT f AS fold, word FROM w, range({_FOLDS}) r(f) WHERE f <> w.fold),
ls AS (SELECT fold, unnest(range(1, max(len(word)) + 1)) AS ell FROM tn GROUP BY fold),
pre AS (SELECT DISTINCT fold, ell, list_slice(word, 1, i) AS pf, CASE WHEN len(word) - i <= ell THEN CASE WHEN len(word) = i THEN '~' ELSE array_to_string(list_slice(word, i + 1, len(word)), '/') END END AS rest
  FROM tn JOIN ls USING (fold), unnest(range(0, len(word) + 1)) r(i)),
tl AS (SELECT fold, ell, pf, coalesce(string_agg(rest, ',' ORDER BY rest), '') AS k, bool_or(coalesce(rest = '~', false)) AS f FROM pre GROUP BY ALL),
tr AS (SELECT DISTINCT y.fold, y.ell, x.k AS p, y.pf[len(y.pf)] AS a, y.k AS q FROM tl y JOIN tl x ON x.fold = y.fold AND x.ell = y.ell AND x.pf = list_slice(y.pf, 1, len(y.pf) - 1) WHERE len(y.pf) > 0),
run AS (SELECT w.fold, w.word, tl.ell, 0 AS i, tl.k FROM w JOIN tl ON w.fold = tl.fold AND len(tl.pf) = 0 UNION
  SELECT run.fold, word, run.ell, i + 1, tr.q FROM run JOIN tr ON tr.fold = run.fold AND tr.ell = run.ell AND tr.p = run.k AND tr.a = word[i + 1] WHERE i < len(word)),
good AS (SELECT fold, ell, count(DISTINCT word) AS g FROM run WHERE i = len(word) AND (fold, ell, k) IN (SELECT (fold, ell, k) FROM tl WHERE f) GROUP BY fold, ell),
ra AS (SELECT ls.fold, ls.ell, coalesce(g, 0) / n::DOUBLE AS ratio FROM ls JOIN (SELECT fold, count(*) AS n FROM w GROUP BY fold) USING (fold) LEFT JOIN good USING (fold, ell))"""


def _ratios(s, d):
    return fold_ratios(written(fold_words(src.role_strings(s, d), _FOLDS, "word"), "folds"), _FOLDS)


query("accept_ratio_by_ell", f"WITH RECURSIVE {_FOLDED} SELECT fold::INTEGER AS fold, ell::INTEGER AS ell, round(ratio, 9) AS ratio FROM ra")(lambda s, d: _ratios(s, d).select("fold", F.col("ell").cast("int").alias("ell"), F.round("ratio", 9).alias("ratio")))
query("best_ell_scan", f"WITH RECURSIVE {_FOLDED} SELECT fold::INTEGER AS fold, coalesce(max(ell) FILTER (ratio >= 0.8::DOUBLE), 1)::INTEGER AS ell FROM ra GROUP BY fold")(
    lambda s, d: best_lengths(_ratios(s, d)).select("fold", F.col("ell").cast("int").alias("ell"))
)

# ---- guided walk -------------------------------------------------------------------------------

_WALK = regex_to_automaton(parse_regex("(click | view)+ purchase?"))
_T, _BETA, _START = 6, 0.2, 15


def sql_walk(iters: int) -> str:
    arcs = ", ".join(f"({p}, '{a}', {q})" for p, a, q in sorted(_WALK.arcs))
    final = ", ".join(map(str, sorted(_WALK.final)))
    parts = [
        f"st AS MATERIALIZED (SELECT DISTINCT src, dst, a FROM ({STEPS['g4']}))",
        f"ar(q, a, q2) AS (VALUES {arcs})",
        "mv AS (SELECT DISTINCT src AS v, q, dst AS v2, q2 FROM st JOIN ar USING (a))",
        f"re AS (SELECT {_START}::BIGINT AS v, 0 AS q UNION SELECT mv.v2, mv.q2 FROM re JOIN mv USING (v, q))",
        "go AS (SELECT mv.* FROM mv JOIN re USING (v, q))",
        f"ba AS (SELECT v, q FROM re WHERE q IN ({final}) UNION SELECT v, q FROM re WHERE (v, q) NOT IN (SELECT (v, q) FROM go))",
        f"al AS (SELECT * FROM go UNION SELECT v, q, {_START}, 0 FROM ba)",
        "pr AS (SELECT *, 1.0::DOUBLE / count(*) OVER (PARTITION BY v, q) AS p FROM al)",
        f"m0 AS (SELECT {_START}::BIGINT AS v, 0 AS q, 1.0::DOUBLE AS mass)",
    ]
    for k in range(1, iters + 1):
        parts.append(f"m{k} AS (SELECT v, q, sum(mass) AS mass FROM (SELECT v2 AS v, q2 AS q, {1 - _BETA}::DOUBLE * mass * p AS mass FROM m{k - 1} JOIN pr USING (v, q) UNION ALL SELECT {_START}, 0, {_BETA}::DOUBLE) GROUP BY v, q)")
    return "WITH RECURSIVE " + ",\n".join(parts)


def _product(s, d):
    g = built(s, d, "g4")
    return g, wk.product_transitions(g, _WALK, _START)


def _mass(s, d):
    g, product = _product(s, d)
    return g, wk.stationary(g, _WALK, _START, _BETA, _T, 0, product=product)


query("product_degrees", f"{sql_walk(0)} SELECT v, q, count(*) AS degree, round(sum(p), 9) AS total FROM pr GROUP BY v, q")(
    lambda s, d: _product(s, d)[1].groupBy("v", "q").agg(F.count(F.lit(1)).alias("degree"), F.round(F.sum("p"), 9).alias("total"))
)
query("stationary_6iter", f"{sql_walk(_T)} SELECT v, q, round(mass, 9) AS mass FROM m{_T}")(lambda s, d: _mass(s, d)[1].select("v", "q", F.round("mass", 9).alias("mass")))
query("centrality", f"{sql_walk(_T)} SELECT v, round(sum(mass), 9) AS phi FROM m{_T} GROUP BY v")(lambda s, d: wk.centrality(_mass(s, d)[1]).select("v", F.round("phi", 9).alias("phi")))
query("hubs_eta", f"{sql_walk(_T)} SELECT v, round(sum(mass), 9) AS phi FROM m{_T} GROUP BY v HAVING sum(mass) >= 0.01::DOUBLE AND v <> {_START}")(
    lambda s, d: wk.hubs(wk.centrality(_mass(s, d)[1]), _START, 0.01).select("v", F.round("phi", 9).alias("phi"))
)
query("hub_curve_total", f"""{sql_walk(_T)} SELECT count(*) AS nodes, round(sum(phi), 6) AS total, round(max(phi), 9) AS most FROM (SELECT v, sum(mass) AS phi FROM m{_T} GROUP BY v) WHERE v <> {_START}""")(
    lambda s, d: wk.hub_curve(wk.centrality(_mass(s, d)[1]), _START).agg(F.count(F.lit(1)).alias("nodes"), F.round(F.max("total"), 6).alias("total"), F.round(F.max("gain"), 9).alias("most"))
)


@query("candidates_d2", f"""{sql_walk(_T)}, hs AS (SELECT v FROM m{_T} GROUP BY v HAVING sum(mass) >= 0.01::DOUBLE AND v <> {_START}),
h AS (SELECT v, 0 AS hop FROM hs UNION SELECT st.dst, hop + 1 FROM h JOIN st ON st.src = h.v WHERE hop < 2) SELECT DISTINCT v FROM h""")
def _candidates(s, d):
    g, mass = _mass(s, d)
    return wk.candidates(g, written(wk.hubs(wk.centrality(mass), _START, 0.01), "hubs"), 2)


# ---- bounds and survey -------------------------------------------------------------------------

_DELTAS, _DRAWN = (0.5, 0.2, 0.1), (10, 100, 1000)


@query("zsize_bounds", f"""WITH x AS (SELECT event_type, count(*) / (SELECT count(*) FROM events)::DOUBLE AS f FROM events GROUP BY event_type),
e AS (SELECT unnest([{", ".join(f"{x}::DOUBLE" for x in _DELTAS)}]) AS delta), z AS (SELECT unnest([{", ".join(map(str, _DRAWN))}]) AS z)
SELECT event_type, round(f, 9) AS f, delta, z::INTEGER AS z, round(exp(-delta * delta * f * z / 2), 9) AS lower_tail, round(exp(-delta * delta * z / 3), 9) AS order_tail FROM x, e, z""")
def _zsize(s, d):
    """The bounds for draws among events, of which each type has its share."""
    kinds = src.table(s, d, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    shares = kinds.crossJoin(F.broadcast(kinds.agg(F.sum("n").alias("all")))).withColumn("f", F.col("n") / F.col("all"))
    each = shares.withColumn("delta", F.explode(F.array(*map(F.lit, _DELTAS)))).withColumn("z", F.explode(F.array(*map(F.lit, _DRAWN))))
    tails = (F.round(bounds.lower_tail(F.col("f"), F.col("delta"), F.col("z")), 9).alias("lower_tail"), F.round(bounds.order_tail(F.col("delta"), F.col("z")), 9).alias("order_tail"))
    return each.select("event_type", F.round("f", 9).alias("f"), "delta", "z", *tails)


#: Every user is asked of each type and day of events whether there is an event of theirs.
_ANSWERS = """q AS (SELECT event_type, ts::DATE::VARCHAR AS day, count(DISTINCT user_id)::DOUBLE AS yes FROM events GROUP BY ALL),
n AS (SELECT count(DISTINCT user_id)::DOUBLE AS asked FROM events)"""


def _answers(s, d) -> DataFrame:
    """(event_type, day, yes, asked)."""
    events = src.table(s, d, "events")
    yes = events.groupBy("event_type", F.to_date("ts").cast("string").alias("day")).agg(F.count_distinct("user_id").cast("double").alias("yes"))
    return yes.crossJoin(F.broadcast(events.agg(F.count_distinct("user_id").cast("double").alias("asked"))))


@query("survey_shares", f"WITH {_ANSWERS} SELECT count(*) AS questions, round(avg(100 * yes / asked), 6) AS mean_share, count(*) FILTER (yes = asked) AS unanimous FROM q, n")
def _survey(s, d):
    share = F.lit(100) * F.col("yes") / F.col("asked")
    return _answers(s, d).agg(F.count(F.lit(1)).alias("questions"), F.round(F.avg(share), 6).alias("mean_share"), F.count_if(F.col("yes") == F.col("asked")).alias("unanimous"))


_ERFC = "0.0::DOUBLE"
for _c in reversed(bounds.ERFC_TERMS):
    _ERFC = f"(({_ERFC}) * t + ({_c}::DOUBLE))"


@query("survey_pvalues", f"""WITH {_ANSWERS}, x AS (SELECT *, abs(yes - asked / 2) / (sqrt(asked) / 2) / sqrt(2::DOUBLE) AS x FROM q, n), t AS (SELECT *, 1 / (1 + 0.5::DOUBLE * x) AS t FROM x)
SELECT event_type, day, yes, round(yes / asked, 9) AS share, round(least(1::DOUBLE, t * exp(-x * x + {_ERFC})), 9) AS p_value FROM t""")
def _pvalues(s, d):
    told = bounds.survey_significance(_answers(s, d), F.col("asked"))
    return told.select("event_type", "day", "yes", F.round("share", 9).alias("share"), F.round("p_value", 9).alias("p_value"))


# ---- relational operators around the methods ---------------------------------------------------

_ALL4 = EDGES["g4"].replace(f"AND ts <= TIMESTAMP '{TQ}'", "")


def _g4(s, d):
    return src.interaction_graph(s, d).edges


query("edge_cube", f"SELECT label, ts::DATE::VARCHAR AS day, count(*) AS n FROM ({_ALL4}) GROUP BY CUBE (label, day)")(
    lambda s, d: _g4(s, d).withColumn("day", F.to_date("ts").cast("string")).cube("label", "day").agg(F.count(F.lit(1)).alias("n"))
)
query("edge_rollup", f"SELECT label, ts::DATE::VARCHAR AS day, count(*) AS n FROM ({_ALL4}) GROUP BY ROLLUP (label, day)")(
    lambda s, d: _g4(s, d).withColumn("day", F.to_date("ts").cast("string")).rollup("label", "day").agg(F.count(F.lit(1)).alias("n"))
)
query("edge_pivot", "SELECT o_orderstatus AS status, " + ", ".join(f"count(*) FILTER (o_orderpriority = '{p}') AS \"{p}\"" for p in ("1-URGENT", "2-HIGH")) + " FROM orders GROUP BY 1")(
    lambda s, d: src.table(s, d, "orders").groupBy(F.col("o_orderstatus").alias("status")).pivot("o_orderpriority", ["1-URGENT", "2-HIGH"]).agg(F.count(F.lit(1))).na.fill(0)
)


@query("asof_join", f"""WITH e AS (SELECT dst, ts, max(src) AS src FROM ({_ALL4}) GROUP BY dst, ts), t AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase')
SELECT t.event_id, e.src, e.ts AS edge_ts FROM t ASOF LEFT JOIN e ON t.user_id = e.dst AND t.ts >= e.ts""")
def _asof_join(s, d):
    """For each purchase the latest edge into its user up to then: both sides in one sorted pass a user, no pairs."""
    e = _g4(s, d).groupBy(F.col("dst").alias("user_id"), "ts").agg(F.max("src").alias("src")).select("user_id", "ts", F.lit(0).alias("side"), F.lit(None).cast("long").alias("event_id"), F.struct("src", F.col("ts").alias("edge_ts")).alias("e"))
    t = src.table(s, d, "events").filter("event_type = 'purchase'").select("user_id", "ts", F.lit(1).alias("side"), "event_id", F.lit(None).cast("struct<src: bigint, edge_ts: timestamp>").alias("e"))
    w = Window.partitionBy("user_id").orderBy("ts", "side").rowsBetween(Window.unboundedPreceding, 0)
    met = e.unionByName(t.withColumn("e", F.col("e").cast(e.schema["e"].dataType))).withColumn("e", F.last("e", ignorenulls=True).over(w))
    return met.filter("side = 1").select("event_id", "e.src", "e.edge_ts")


@query("event_statistics", """SELECT event_type, count(*) AS n, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.95), 6) AS p95, true AS sketch_holds FROM events GROUP BY event_type""")
def _statistics(s, d):
    """Percentiles, and two sketches of distinct users that stay within their error of the exact count."""
    e = src.table(s, d, "events")
    exact, near = F.count_distinct("user_id"), F.approx_count_distinct("user_id", 0.02)
    sketch = F.hll_sketch_estimate(F.hll_sketch_agg("user_id"))
    return e.groupBy("event_type").agg(
        F.count(F.lit(1)).alias("n"), F.round(F.percentile("value", F.lit(0.5)), 6).alias("median"), F.round(F.percentile("value", F.lit(0.95)), 6).alias("p95"),
        ((F.abs(near - exact) <= 0.1 * exact + 1) & (F.abs(sketch - exact) <= 0.1 * exact + 1)).alias("sketch_holds"),
    )


@query("usual_event", """SELECT user_id, arg_min(event_type, (-n, event_type)) AS usual FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL) GROUP BY user_id""")
def _usual(s, d):
    """The mode, ties to the smaller name."""
    counts = src.table(s, d, "events").groupBy("user_id", "event_type").agg(F.count(F.lit(1)).alias("n"))
    return counts.groupBy("user_id").agg(F.min(F.struct((-F.col("n")).alias("n"), "event_type")).alias("t")).select("user_id", F.col("t.event_type").alias("usual"))


@query("asof_edges", f"""SELECT src, dst, max(ts) AS ts, arg_max(label, (ts, label)) AS label FROM ({EDGES['g4']}) GROUP BY src, dst""")
def _asof(s, d):
    """The latest edge of each pair as of a time."""
    e = src.interaction_graph(s, d, TQ).edges
    return e.groupBy("src", "dst").agg(F.max("ts").alias("ts"), F.max_by("label", F.struct("ts", "label")).alias("label"))


@query("interval_edges", f"""WITH e AS ({_ALL4}), o AS (SELECT o_orderkey, o_orderdate FROM orders WHERE o_orderkey % 50 = 0),
t AS (SELECT user_id, ts FROM events WHERE event_type = 'purchase') SELECT t.user_id, t.ts, count(*) AS n FROM t JOIN e ON e.src = t.user_id AND e.ts BETWEEN t.ts - INTERVAL 1 HOUR AND t.ts GROUP BY ALL""")
def _interval(s, d):
    """Edges of the hour before each purchase: the range join runs on hour buckets."""
    e = _g4(s, d).select("src", F.col("ts").alias("at"), F.explode(F.array(F.date_trunc("hour", "ts"), F.date_trunc("hour", F.col("ts") + F.expr("INTERVAL 1 HOUR")))).alias("h"))
    t = src.table(s, d, "events").filter("event_type = 'purchase'").select("user_id", "ts", F.date_trunc("hour", "ts").alias("h"))
    met = t.join(e, (t.user_id == e.src) & (t.h == e.h) & F.col("at").between(F.col("ts") - F.expr("INTERVAL 1 HOUR"), F.col("ts")))
    return met.groupBy("user_id", "ts").agg(F.count(F.lit(1)).alias("n"))


@query("topk_per_label", "SELECT label, id, r::INTEGER AS r FROM (SELECT o_orderpriority AS label, o_orderkey AS id, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def _topk(s, d):
    o = src.table(s, d, "orders")
    w = Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return o.withColumn("r", F.row_number().over(w)).filter("r <= 3").select(F.col("o_orderpriority").alias("label"), F.col("o_orderkey").alias("id"), "r")


@query("window_frames", """SELECT event_id, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(4) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nt, round(percent_rank() OVER w, 9) AS pr, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS hour_n
FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_type)""")
def _frames(s, d):
    e = src.table(s, d, "events")
    w = Window.partitionBy("user_id").orderBy("event_type")
    u = Window.partitionBy("user_id").orderBy("ts", "event_id")
    hour = Window.partitionBy("user_id").orderBy(F.col("ts").cast("timestamp").cast("double")).rangeBetween(-3600, 0)
    return e.select("event_id", F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"), F.ntile(4).over(u).cast("long").alias("nt"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.count(F.lit(1)).over(hour).alias("hour_n"))


@query("set_changes", """SELECT 'left' AS side, count(*) AS n FROM (SELECT c_custkey FROM customer EXCEPT SELECT o_custkey FROM orders) UNION ALL SELECT 'both', count(*) FROM (SELECT c_custkey FROM customer INTERSECT SELECT o_custkey FROM orders)""")
def _sets(s, d):
    a, b = src.table(s, d, "customer").select("c_custkey"), src.table(s, d, "orders").select(F.col("o_custkey").alias("c_custkey"))
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("side"), "n")
    return count(a.subtract(b), "left").unionByName(count(a.intersect(b), "both"))


@query("semi_anti", """SELECT (SELECT count(*) FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)) AS semi, (SELECT count(*) FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)) AS anti""")
def _semi(s, d):
    a, b = src.table(s, d, "customer"), src.table(s, d, "orders").select(F.col("o_custkey").alias("c_custkey"))
    return a.join(b, "c_custkey", "left_semi").agg(F.count(F.lit(1)).alias("semi")).crossJoin(a.join(b, "c_custkey", "left_anti").agg(F.count(F.lit(1)).alias("anti")))


@query("scalar_functions", """SELECT event_id, upper(substr(event_type, 1, 3)) AS u, date_trunc('hour', ts) AS h, json_extract_string(props, '$.k') AS k, md5(event_type) AS m, round(sqrt(abs(value)), 6) AS r FROM events""")
def _scalars(s, d):
    e = src.table(s, d, "events")
    return e.select("event_id", F.upper(F.substring("event_type", 1, 3)).alias("u"), F.date_trunc("hour", "ts").alias("h"), F.get_json_object("props", "$.k").alias("k"), F.md5("event_type").alias("m"), F.round(F.sqrt(F.abs("value")), 6).alias("r"))


# ---- streaming, functions, sources, samplers ---------------------------------------------------


@query("stream_equiv", f"SELECT DISTINCT src, dst, label, ts FROM (SELECT lag(user_id) OVER w AS src, user_id AS dst, lag(event_type) OVER w AS label, ts FROM (SELECT *, json_extract_string(props, '$.k') AS k FROM events) WHERE k IS NOT NULL WINDOW w AS (PARTITION BY k ORDER BY ts, event_id)) WHERE src IS NOT NULL AND src <> dst")
def _stream(s, d):
    from path_by_example.streaming.edges import edges_by_stream

    return edges_by_stream(s, d)


@query("event_windows", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def _windows(s, d):
    from path_by_example.streaming.edges import edge_counts

    return edge_counts(src.table(s, d, "events")).select("start", "event_type", "n")


@query("event_windows_sliding", """SELECT start, event_type, count(*) AS n FROM (SELECT event_type, unnest([time_bucket(INTERVAL 15 MINUTE, ts) - i * INTERVAL 15 MINUTE for i in [0, 1, 2, 3]]) AS start FROM events) GROUP BY ALL""")
def _sliding(s, d):
    from path_by_example.streaming.edges import edge_counts

    return edge_counts(src.table(s, d, "events"), "sliding").select("start", "event_type", "n")


@query("event_windows_session", """WITH x AS (SELECT event_type, ts, coalesce(ts > lag(ts) OVER w + INTERVAL 1 HOUR, true)::INTEGER AS opens FROM events WINDOW w AS (PARTITION BY event_type ORDER BY ts)),
y AS (SELECT *, sum(opens) OVER (PARTITION BY event_type ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM x) SELECT min(ts) AS start, max(ts) + INTERVAL 1 HOUR AS "end", event_type, count(*) AS n FROM y GROUP BY event_type, k""")
def _sessions(s, d):
    from path_by_example.streaming.edges import edge_counts

    return edge_counts(src.table(s, d, "events"), "session")


@query("stream_pairs", """WITH e AS (SELECT *, json_extract_string(props, '$.k') AS k FROM events) SELECT a.user_id AS src, b.user_id AS dst, a.event_id AS e1, b.event_id AS e2
FROM e a JOIN e b ON a.k = b.k AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE""")
def _stream_pairs(s, d):
    """A stream joined with itself within ten minutes, written by batches and read again."""
    from path_by_example.streaming import edges as st

    return st.kept(st.consecutive_pairs(st.table_stream(s, d), "10 minutes"), s, st.ON_DISK).select("src", "dst", "e1", "e2")


@query("stream_without_replays", "SELECT event_id, user_id, event_type FROM events")
def _stream_once(s, d):
    """Every event sent twice, and once taken."""
    from path_by_example.streaming import edges as st

    twice = st.table_stream(s, d).withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1))))
    return st.kept(st.without_replays(twice), s).select("event_id", "user_id", "event_type")


@query("stream_with_nodes", "SELECT event_id, e.user_id AS dst, c_mktsegment AS node FROM events e LEFT JOIN customer ON c_custkey = e.user_id")
def _stream_nodes(s, d):
    """A stream joined with a table."""
    from path_by_example.streaming import edges as st

    nodes = src.table(s, d, "customer").select(F.col("c_custkey").alias("id"), F.col("c_mktsegment").alias("label"))
    return st.kept(st.with_nodes(st.table_stream(s, d).withColumn("dst", F.col("user_id")), nodes), s).select("event_id", "dst", "node")


@query("udf_acceptance", "SELECT array_to_string(word, '/') AS word, list_contains(word, 'system') AS accepted FROM (" + _ROLES + ")")
def _udf(s, d):
    from path_by_example.functions import udfs

    udfs.register(s)
    m = regex_to_automaton(parse_regex("(user | assistant)* system (user | assistant | system)*"))
    return src.role_strings(s, d).select(joined("word"), udfs.accepts_word("word", F.lit(m.to_json())).alias("accepted"))


@query("udtf_prefixes", f"SELECT array_to_string(list_slice(word, 1, i), '/') AS prefix, count(*) AS n FROM ({_ROLES}) w, unnest(range(0, len(word) + 1)) r(i) GROUP BY 1")
def _udtf(s, d):
    from path_by_example.functions import udfs

    udfs.register(s)
    src.role_strings(s, d).createOrReplaceTempView("role_words")
    rows = s.sql("SELECT e.prefix FROM role_words w, LATERAL expand_word(w.word) e")
    return rows.groupBy(joined("prefix")).agg(F.count(F.lit(1)).alias("n"))


for _fmt in ("parquet", "orc", "json", "csv"):

    @query(f"roundtrip_{_fmt}", f"SELECT src, dst, label, ts FROM ({EDGES['g4']})")
    def _roundtrip(s, d, fmt=_fmt):
        from path_by_example.scratch import new_path
        from path_by_example.sources import formats

        return formats.read_graph(s, formats.write_graph(src.interaction_graph(s, d, TQ), new_path(s, "graph"), fmt), fmt=fmt).edges


query("paths_by_sql_g4", f"WITH RECURSIVE {sql_paths(STEPS['g4'], 15, 3)} SELECT v, array_to_string(path, '/') AS path, array_to_string(word, '/') AS word, len::INTEGER AS len FROM p WHERE len > 0")(
    lambda s, d: _paths_sql(s, d)
)


def _paths_sql(s, d):
    from path_by_example.sources import formats

    formats.register_views(built(s, d, "g4"))
    return formats.paths_by_sql(s, 15, 3).select("v", joined("path"), joined("word"), F.col("len").cast("int").alias("len"))


def sql_pairs(graph: str, n: int, hops: int) -> str:
    """CTE far (source, id, hop): distances from the first n sources in hash order."""
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({EDGES[graph]})),
so AS (SELECT src AS source FROM (SELECT DISTINCT src FROM e) ORDER BY {duck_hash("'42|' || src")}, src LIMIT {n}),
h AS (SELECT source, source AS id, 0 AS hop FROM so UNION SELECT h.source, e.dst, h.hop + 1 FROM h JOIN e ON h.id = e.src WHERE h.hop < {hops}),
far AS (SELECT source, id, min(hop)::INTEGER AS hop FROM h GROUP BY ALL)"""


@query("effective_diameter_g2", f"{sql_pairs('g2', 30, 16)} SELECT round(quantile_cont(hop, 0.9), 9)::DOUBLE AS diameter FROM far WHERE hop > 0")
def _diameter(s, d):
    return s.createDataFrame([(round(gr.effective_diameter(built(s, d, "g2")), 9),)], "diameter double")


@query("small_subgraphs_g5", f"""{sql_pairs('g5', 15, 2)}, f AS (SELECT *, row_number() OVER (PARTITION BY source ORDER BY hop, {duck_hash("'42|' || id")}, id) AS r FROM far),
gn AS (SELECT source, row_number() OVER (ORDER BY {duck_hash("'42|' || source")}, source)::INTEGER AS graph FROM so)
SELECT graph, source, id, hop FROM f JOIN gn USING (source) WHERE r <= 6""")
def _small(s, d):
    return gr.small_subgraphs(built(s, d, "g5"))


@query("inference_cost_roles", f"""WITH w AS ({_ROLES}), x AS (SELECT count(*)::DOUBLE AS words, max(len(word))::DOUBLE AS longest FROM w),
a AS (SELECT count(DISTINCT u)::DOUBLE AS letters FROM (SELECT unnest(word) AS u FROM w)),
p AS (SELECT count(DISTINCT list_slice(word, 1, i))::DOUBLE AS prefixes FROM w, unnest(range(0, len(word) + 1)) r(i)),
f AS (SELECT count(DISTINCT list_slice(word, len(word) - i + 1, len(word)))::DOUBLE AS suffixes FROM w, unnest(range(0, least(2, len(word)) + 1)) r(i))
SELECT unnest(['words', 'longest', 'letters', 'prefixes', 'suffixes', 'suffix_bound', 'tail_work_bound']) AS measure,
       unnest([words, longest, letters, prefixes, suffixes, letters ** 3, prefixes * letters ** 2]) AS value FROM x, a, p, f""")
def _cost(s, d):
    return tl.inference_cost(src.role_strings(s, d), 2)


@query("complexity_terms", f"""{sql_walk(_T)}, hs AS (SELECT v FROM m{_T} GROUP BY v HAVING sum(mass) >= 0.01::DOUBLE AND v <> {_START}),
h AS (SELECT v, 0 AS hop FROM hs UNION SELECT st.dst, hop + 1 FROM h JOIN st ON st.src = h.v WHERE hop < 2),
x AS (SELECT (SELECT count(DISTINCT user_id) FROM events)::DOUBLE AS n, (SELECT max(k) FROM (SELECT count(*) AS k FROM ({EDGES['g4']}) GROUP BY src))::DOUBLE AS dg,
  (SELECT count(DISTINCT label) FROM ({EDGES['g4']}))::DOUBLE AS la, (SELECT count(*) FROM hs)::DOUBLE AS hu, (SELECT count(DISTINCT v) FROM h)::DOUBLE AS ca),
y AS (SELECT *, ln(greatest(n, 2)) AS de FROM x)
SELECT unnest(['inference', 'inference', 'candidates', 'candidates', 'ranking', 'ranking']) AS phase, unnest(['time', 'space', 'time', 'space', 'time', 'space']) AS measure,
  unnest([round(ln(de * dg ** de * la ** de), 6), round(ln(dg ** de), 6), round(ln(hu * dg ** 2), 6), round(ln(n), 6), round(ln(ca * (500 * de + ln(greatest(ca, 2)))), 6), round(ln(ca), 6)]) AS log_value FROM y""")
def _terms(s, d):
    """The stated costs with what this graph and this walk have, as logarithms."""
    g, mass = _mass(s, d)
    hub_nodes = written(wk.hubs(wk.centrality(mass), _START, 0.01), "hubs")
    degree = gr.degrees(g).agg(F.max("degree")).first()[0]
    terms = bounds.cost_terms(s, g.vertices.count(), degree, g.edges.select("label").distinct().count(), hub_nodes.count(), wk.candidates(g, hub_nodes, 2).count(), 500)
    log = F.when(F.col("value") == 0, F.lit(float("-inf"))).otherwise(F.log("value"))  # no hub, no cost
    return terms.select("phase", "measure", F.round(log, 6).alias("log_value"))


# ---- Algorithm: rounds of sampling and pruning, and inference with cross-validation -------------

_ROUNDS, _ROUND_Z = 14, 3


def sql_rounds(s: int, t: int, n: int, k: int, percent: int) -> str:
    """All rounds unrolled, with the sampler that takes the paths of least hash; after the stop no node is left."""
    parts = [f"WITH RECURSIVE {sql_paths(STEPS['g2'], s, n)}, {sql_accepted(1, t)}", "pa AS MATERIALIZED (SELECT v, array_to_string(path, '/') AS x, (word IN (SELECT word FROM ok))::INTEGER AS hit FROM p WHERE len > 0)", f"c1 AS MATERIALIZED (SELECT DISTINCT v FROM pa WHERE v NOT IN ({s}, {t}))"]
    for r in range(1, _ROUNDS + 1):
        before = f" UNION ALL SELECT v, draws, hits FROM k{r - 1} WHERE v IN (SELECT v FROM c{r})" if r > 1 else ""
        same = f"OR (SELECT list(v ORDER BY v) FROM ke{r} WHERE pl <= {k}) = (SELECT list(v ORDER BY v) FROM ke{r - 1} WHERE pl <= {k})" if r > 1 else ""
        parts += [
            f"s{r} AS (SELECT v, count(*) AS draws, sum(hit) AS hits FROM (SELECT v, hit, row_number() OVER (PARTITION BY v ORDER BY md5('42|{r}|' || x), x) AS i FROM pa WHERE v IN (SELECT v FROM c{r})) WHERE i <= {_ROUND_Z} GROUP BY v)",
            f"k{r} AS MATERIALIZED (SELECT v, sum(draws)::BIGINT AS draws, sum(hits)::BIGINT AS hits FROM (SELECT v, draws, hits FROM s{r}{before}) GROUP BY v)",
            f"r{r} AS MATERIALIZED (SELECT *, hits / draws::DOUBLE AS confidence, row_number() OVER (ORDER BY hits / draws::DOUBLE DESC, hits DESC, v) AS pl, count(*) OVER () AS n FROM k{r})",
            f"ke{r} AS MATERIALIZED (SELECT * FROM r{r} WHERE pl <= n - greatest(1, ceil(n * {percent} / 100.0::DOUBLE)))",
            f"st{r} AS MATERIALIZED (SELECT (SELECT count(*) FROM ke{r}) <= {k} AS few, (SELECT count(*) FROM ke{r}) <= {k} {same} AS stop)",
            f"c{r + 1} AS MATERIALIZED (SELECT v FROM ke{r} WHERE NOT coalesce((SELECT stop FROM st{r}), false))",
        ]
    ends = " UNION ALL ".join(f"SELECT v, confidence, hits, draws FROM r{r} WHERE (SELECT few FROM st{r}) OR ((SELECT coalesce(stop, false) FROM st{r}) AND v IN (SELECT v FROM ke{r}))" for r in range(1, _ROUNDS + 1))
    return f"""{", ".join(parts)}, en AS ({ends})
SELECT row_number() OVER (ORDER BY confidence DESC, hits DESC, v)::INTEGER AS rank, v, round(confidence, 9) AS confidence, hits::DOUBLE AS support, draws AS n_sampled FROM en WHERE hits >= 1 ORDER BY 1 LIMIT {k}"""


for _engine in ("frames", "compact"):

    @query(f"iterative_topk_g2_{_engine}", sql_rounds(124, 605, 4, 10, 20))
    def _iterative(s, d, engine=_engine):
        """Rounds of sampling, counting, pruning and the stop rules, on either engine."""
        from path_by_example.operators.ranking import rank_candidates
        from path_by_example.plans.batch import Counters, compact_rank

        g, m, _ = _exemplar(s, d, "g2", 1)
        a, t, n = EXEMPLARS["g2"]
        if engine == "frames":
            nodes = written(pt.enumerate_paths(g, a, n).select("v").distinct(), "nodes")
            out = rank_candidates(g, m, a, nodes, 10, 1, _ROUND_Z, 20, n, "hash", 42, "last", "draws", None, (t,)).answer
        else:
            c = g.compact()
            counters = Counters(c, m, c.index(a), Params(k=10, z=_ROUND_Z, sampler="hash", support_mode="draws"), n)
            nodes = [k for k in range(c.n) if counters.source.bound[k] and c.ids[k] not in (a, t)]
            import numpy as np

            best, _ = compact_rank(counters, np.array(nodes, dtype=np.int64), 1)
            out = s.createDataFrame(best, "rank int, v long, confidence double, support double, n_sampled long")
        return out.withColumn("confidence", F.round("confidence", 9))


def sql_inference(graph: str, s: int, t: int, n: int, folds: int = 5) -> str:
    """Folds over paths, tails of every length, acceptance of what is held out, the floor of the mean best length, the automaton of all words."""
    return f"""WITH RECURSIVE {sql_paths(STEPS[graph], s, n)},
un AS (SELECT array_to_string(path, '/') AS u, word FROM p WHERE v = {t}),
w0 AS (SELECT word, ((row_number() OVER (ORDER BY md5(u), u, array_to_string(word, '/')) - 1) % {folds})::INTEGER AS fold FROM un),
w AS (SELECT DISTINCT word, fold FROM w0),
{_FOLDED.split("tn AS", 1)[1].join(["tn AS", ""]).replace(f"range({_FOLDS})", f"range({folds})").replace("SELECT f AS fold, word FROM w", "SELECT DISTINCT f AS fold, word FROM w")},
be AS (SELECT greatest(1, coalesce(floor(avg(ell)), 1))::INTEGER AS ell FROM (SELECT fold, coalesce(max(ell) FILTER (ratio >= 0.8::DOUBLE), 1) AS ell FROM ra GROUP BY fold)),
{sql_automaton("SELECT DISTINCT word FROM un", "(SELECT ell FROM be)").replace("pre AS", "pre2 AS").replace("FROM pre ", "FROM pre2 ").replace("tl AS", "tl2 AS").replace("tr AS", "tr2 AS").replace("FROM tl ", "FROM tl2 ").replace("JOIN tl ", "JOIN tl2 ").replace("fin AS", "fin2 AS")}
SELECT (SELECT ell FROM be) AS ell, k AS state_key, bool_or(len(pf) = 0) AS is_initial, bool_or(f) AS is_final, (SELECT count(*) FROM tr2 WHERE p = k) AS arcs FROM tl2 GROUP BY k"""


for _g in ("g2", "g4"):

    @query(f"infer_exemplar_{_g}", sql_inference(_g, *((124, 605, 5) if _g == "g2" else (106, 47, 4))))
    def _inferred(s, d, name=_g):
        """The automaton of an exemplar pair, its tail length by cross-validation."""
        a, t, n = (124, 605, 5) if name == "g2" else (106, 47, 4)
        got = infer(built(s, d, name), a, t, Params(), n)
        m = got.automaton
        rows = [(got.ell, m.names[q], q in m.initial, q in m.final, sum(p == q for p, _, _ in m.arcs)) for q in range(len(m.names))]  # no path, no state
        return s.createDataFrame(rows, "ell int, state_key string, is_initial boolean, is_final boolean, arcs long")


_GIVEN, _GIVEN_SQL = "(click | view)+ purchase?", "'^((click|view)/)+(purchase/)?$'"


@query("rank_by_regex_g4", f"""WITH RECURSIVE {sql_paths(STEPS['g4'], 15, 3)}, sc AS (SELECT v, count(*) AS n, count(*) FILTER (regexp_matches(array_to_string(word, '/') || '/', {_GIVEN_SQL})) AS hits FROM p WHERE len > 0 GROUP BY v)
SELECT row_number() OVER (ORDER BY hits / n::DOUBLE DESC, hits DESC, v)::INTEGER AS rank, v, round(hits / n::DOUBLE, 9) AS confidence, hits::DOUBLE AS support FROM sc WHERE hits >= 1 ORDER BY 1 LIMIT 10""")
def _by_regex(s, d):
    """Ranking for a given expression, with every path taken in a round."""
    from path_by_example.plans.query import rank_by_regex

    answer, _ = rank_by_regex(built(s, d, "g4"), 15, _GIVEN, Params(max_len=3, walk="none", sampler="hash", z=1_000_000, theta=1))
    return answer.select("rank", "v", F.round("confidence", 9).alias("confidence"), "support")


@query("consistency_g4", f"""WITH RECURSIVE {sql_paths(STEPS['g4'], 15, 3)}, x AS (SELECT v, bool_or(regexp_matches(array_to_string(word, '/') || '/', {_GIVEN_SQL})) AS a FROM p WHERE len > 0 GROUP BY v)
SELECT unnest(['accepted against the rest', 'even against odd']) AS pairs, unnest([true, (SELECT bool_and(a) FROM x WHERE v % 2 = 0) AND NOT (SELECT bool_or(a) FROM x WHERE v % 2 = 1)]) AS consistent""")
def _consistency(s, d):
    """Whether an automaton accepts some path of every positive pair and none of a negative one."""
    from path_by_example.operators.automaton import consistent

    m = regex_to_automaton(parse_regex(_GIVEN))
    paths = written(pt.enumerate_paths(built(s, d, "g4"), 15, 3, automaton=m), "paths")
    good = paths.groupBy("src", "v").agg(F.bool_or("accepted").alias("a")).filter("a")
    cases = {
        "accepted against the rest": (paths.join(good, ["src", "v"], "left_semi"), paths.join(good, ["src", "v"], "left_anti")),
        "even against odd": (paths.filter("v % 2 = 0"), paths.filter("v % 2 = 1")),
    }
    return s.createDataFrame([(name, consistent(m, a, b)) for name, (a, b) in cases.items()], "pairs string, consistent boolean")


@query("exemplar_query_g4")
def _whole(s, d):
    """All phases on the dynamic graph: rows only, as the sampler is no SQL; tests hold both engines against each other."""
    from path_by_example.plans.query import exemplar_query

    a, t, n = EXEMPLARS["g4"]
    return exemplar_query(built(s, d, "g4"), a, t, Params(max_len=n))[0]


@query("samplers_g4")
def _samplers(s, d):
    """Mean distance of sampled confidences from the true ones, by sampler."""
    from path_by_example.operators.automaton import Runner
    from path_by_example.operators.ranking import _counters, estimates
    from path_by_example.operators.sampling import SAMPLERS

    g, m, _ = _exemplar(s, d, "g4", 1)
    a, _, n = EXEMPLARS["g4"]
    exact = written(baselines.true_confidences(g, m, a, n).select("v", F.col("confidence").alias("c")), "truth")
    out = None
    for name, make in SAMPLERS.items():
        sampler = make(g, a, n)
        got = estimates(_counters(sampler.draw(exact, 60, 1, 42), Runner(m)), sampler.sizes)
        one = got.join(exact, "v").agg(F.avg(F.abs(F.col("confidence") - F.col("c"))).alias("error"), F.count(F.lit(1)).alias("nodes")).select(F.lit(name).alias("sampler"), "error", "nodes")
        out = one if out is None else out.unionByName(one)
    return out


# ---- experiments: all at the number of queries, the values and the settings that the survey names -


def _workloads(s, d, names, make) -> DataFrame:
    whole = None
    for name in names:
        rows = make(name, built(s, d, name))
        whole = rows if whole is None else whole.unionByName(rows)
    return whole


def _experiment(name: str, graphs: tuple[str, ...], make) -> None:
    query(f"workload_{name}")(lambda s, d: _workloads(s, d, graphs, make))


_SPREAD = ("g2", "g4", "g5")  # graphs whose confidences spread enough to rank by
_experiment("overall", ("g1", "g2", "g3", "g4", "g5", "g7"), wl.overall)
for _field in ("k", "theta", "eta", "d", "z", "percent"):
    _experiment(_field, _SPREAD, lambda name, g, f=_field: wl.varied(name, g, f, wl.SWEEPS[f]))
_experiment("path_length_g1", ("g1",), lambda name, g: wl.varied(name, g, "max_len", (3, 4, 5, 6)))
_experiment("path_length_g3", ("g3",), lambda name, g: wl.varied(name, g, "max_len", (3, 4, 5)))
_experiment("crossing", ("g2",), lambda name, g: wl.crossing(name, g, (4, 6, 8, 9)))
_experiment("ablations", ("g2", "g4"), wl.ablations)
_experiment("subgraph_survey", ("g5",), wl.subgraph_survey)
_experiment("learners", ("g2", "g5"), wl.learner_comparison)
_experiment("semantic", ("g2",), wl.semantic_queries)
_experiment("grid_search", ("g4",), wl.grid_search)
_experiment("rounds", _SPREAD, lambda name, g: wl.mean_rounds(wl.overall(name, g)))


@query("workload_snapshots")
def _moments(s, d):
    """Three moments by hash among the days of the events."""
    days = [f"2024-01-{2 + wl._lot('moment', i) % 8:02d} 12:00:00" for i in range(3)]
    return wl.snapshots("g4", src.interaction_graph(s, d), sorted(set(days)))
