"""Graphs and string samples derived from the given tables."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from path_by_example.functions.hashing import hash_number
from path_by_example.operators.graph import LabeledGraph, snapshot_at
from path_by_example.shipping import ship

TYPE_STEP = 10**12
SHARED_LINE_CHARS, SHARED_LINE_DOCS = 30, 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def previous_value(df: DataFrame, keys: list[str], day: Column, order: list[str], value: str, out: str) -> DataFrame:
    """``df`` with the ``value`` of the row before, in ``order`` within ``keys``.

    Rows are sorted a day at a time, so no task sorts a whole key; only the last value of each day is
    ordered over all days of a key.
    """
    dated = df.withColumn("_day", day)
    own = Window.partitionBy(*keys, "_day").orderBy(*order)
    last = dated.groupBy(*keys, "_day").agg(F.max(F.struct(*order, value)).alias("_last"))
    over_days = Window.partitionBy(*keys).orderBy("_day")
    carried = last.select(*keys, "_day", F.lag(f"_last.{value}").over(over_days).alias("_carried"))
    found = dated.withColumn(out, F.lag(value).over(own)).withColumn("_first", F.row_number().over(own) == 1)
    return (
        found.join(carried, [*keys, "_day"])
        .withColumn(out, F.when(F.col("_first"), F.col("_carried")).otherwise(F.col(out)))
        .drop("_day", "_carried", "_first")
    )


def order_precedence_graph(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """G1: from an order to the order before it that holds the same part; labels are order priorities."""
    orders = table(spark, sf_dir, "orders")
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    dated = lines.join(orders.select(F.col("o_orderkey").alias("l_orderkey"), "o_orderdate"), "l_orderkey")
    by_part = Window.partitionBy("l_partkey").orderBy("o_orderdate", "l_orderkey")
    edges = dated.select(F.col("l_orderkey").alias("src"), F.lag("l_orderkey").over(by_part).alias("dst")).filter("dst is not null and src <> dst")
    return LabeledGraph.from_frames(orders.select(F.col("o_orderkey").alias("id"), F.col("o_orderpriority").alias("label")), edges, True, "node")


def copurchase_graph(spark: SparkSession, sf_dir: str, label: str = "segment") -> LabeledGraph:
    """G2: customers of consecutive urgent orders, undirected; labels are market segments or top brands."""
    orders = table(spark, sf_dir, "orders")
    urgent = orders.filter("o_orderpriority = '1-URGENT'").select("o_orderdate", "o_orderkey", "o_custkey").withColumn("one", F.lit(1))
    pairs = previous_value(urgent, ["one"], F.to_date("o_orderdate"), ["o_orderdate", "o_orderkey"], "o_custkey", "before")
    edges = pairs.select(F.col("o_custkey").alias("src"), F.col("before").alias("dst")).filter("dst is not null and src <> dst")
    customers = table(spark, sf_dir, "customer")
    if label == "segment":
        named = customers.select(F.col("c_custkey").alias("id"), F.col("c_mktsegment").alias("label"))
    else:
        parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand")
        bought = (
            table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(parts, "l_partkey")
            .join(orders.select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey"), "l_orderkey")
            .groupBy("o_custkey", "p_brand").agg(F.count(F.lit(1)).alias("n"))
        )
        top = bought.groupBy("o_custkey").agg(F.min(F.struct((-F.col("n")).alias("n"), "p_brand")).alias("t"))
        named = customers.select(F.col("c_custkey").alias("id")).join(top.select(F.col("o_custkey").alias("id"), F.col("t.p_brand").alias("label")), "id", "left")
    return LabeledGraph.from_frames(named, edges, False, "node")


COMMERCE = ("region", "nation", "customer", "supplier", "orders", "part")


def _id(kind: str, key: str) -> Column:
    return F.lit(COMMERCE.index(kind) * TYPE_STEP) + F.col(key).cast("long")


def commerce_graph(spark: SparkSession, sf_dir: str, refined: bool = False, inverse: bool = False) -> LabeledGraph:
    """G3: typed entities and labelled relations; ``refined`` adds attributes to the relation names."""
    t = {n: table(spark, sf_dir, n) for n in (*COMMERCE, "lineitem")}
    name = lambda base, detail: F.concat(F.lit(base + ":"), detail) if refined and detail is not None else F.lit(base)
    link = lambda a, b, c: (a.alias("src"), b.alias("dst"), c.alias("label"))
    o, li, su, na, cu = t["orders"], t["lineitem"], t["supplier"], t["nation"], t["customer"]
    parts = t["part"].select(F.col("p_partkey").alias("l_partkey"), "p_type")
    regions = na.select(F.col("n_nationkey").alias("s_nationkey"), "n_regionkey")
    has_part = (li.join(parts, "l_partkey") if refined else li).select(*link(_id("orders", "l_orderkey"), _id("part", "l_partkey"), name("has_part", F.col("p_type") if refined else None)))
    based = (su.join(regions, "s_nationkey") if refined else su).select(
        *link(_id("supplier", "s_suppkey"), _id("nation", "s_nationkey"), name("based_in", F.concat(F.lit("R"), F.col("n_regionkey").cast("string")) if refined else None))
    )
    edges = [
        o.select(*link(_id("customer", "o_custkey"), _id("orders", "o_orderkey"), name("placed", F.col("o_orderpriority")))),
        has_part,
        li.select(*link(_id("part", "l_partkey"), _id("supplier", "l_suppkey"), F.lit("sold_by"))),
        based,
        na.select(*link(_id("nation", "n_nationkey"), _id("region", "n_regionkey"), F.lit("part_of"))),
    ]
    if not refined:
        edges.append(cu.select(*link(_id("customer", "c_custkey"), _id("nation", "c_nationkey"), F.lit("lives_in"))))
    whole = edges[0]
    for e in edges[1:]:
        whole = whole.unionByName(e)
    if inverse:
        whole = whole.unionByName(whole.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.concat(F.lit("^"), "label").alias("label")))
    keys = ("r_regionkey", "n_nationkey", "c_custkey", "s_suppkey", "o_orderkey", "p_partkey")
    nodes = None
    for kind, key in zip(COMMERCE, keys, strict=True):
        some = t[kind].select(_id(kind, key).alias("id"), F.lit(kind).alias("label"))
        nodes = some if nodes is None else nodes.unionByName(some)
    return LabeledGraph.from_frames(nodes, whole, True, "edge")


def interaction_edges(events: DataFrame) -> DataFrame:
    """From the user of an event to the user of the next event with the same ``k``, at the later time."""
    keyed = events.select("event_id", "ts", "user_id", "event_type", F.get_json_object("props", "$.k").alias("k")).filter("k is not null")
    met = previous_value(keyed, ["k"], F.to_date("ts"), ["ts", "event_id"], "user_id", "src")
    typed = previous_value(met, ["k"], F.to_date("ts"), ["ts", "event_id"], "event_type", "label")
    return typed.filter("src is not null and src <> user_id").select("src", F.col("user_id").alias("dst"), "label", "ts")


def interaction_graph(spark: SparkSession, sf_dir: str, at: str | None = None) -> LabeledGraph:
    """G4: dynamic graph of users; the edge's label is the type of the earlier event."""
    events = table(spark, sf_dir, "events")
    nodes = events.select(F.col("user_id").alias("id")).distinct().withColumn("label", F.lit(""))
    edges = interaction_edges(events)
    if at is not None:
        edges = edges.filter(F.col("ts") <= F.lit(at).cast("timestamp"))
    return LabeledGraph.from_frames(nodes, edges, True, "edge")


def nearest_neighbours(vectors: DataFrame, k: int, block_rows: int = 2048) -> DataFrame:
    """(src, dst) by cosine, ties to smaller ids; ``vectors``: id, v. Blocks of rows meet blocks of rows."""
    n_blocks = -(-vectors.count() // block_rows)
    blocked = vectors.select("id", F.col("v").cast("array<double>").alias("v"), F.pmod(F.xxhash64("id"), F.lit(max(1, n_blocks))).cast("int").alias("b"))
    every = F.explode(F.sequence(F.lit(0), F.lit(max(0, n_blocks - 1))))
    asks = blocked.withColumn("c", every)
    holds = blocked.withColumnRenamed("b", "c").withColumn("b", every)

    def best(left, right):
        import pandas as pd

        out = {"src": [], "dst": [], "score": []}
        if len(left) and len(right):
            q, x = np.stack(left["v"]), np.stack(right["v"])
            q, x = (m / np.maximum(np.linalg.norm(m, axis=1, keepdims=True), 1e-300) for m in (q, x))
            near, ids = q @ x.T, right["id"].to_numpy()
            for one, row in zip(left["id"], near, strict=True):
                row = np.where(ids == one, -np.inf, row)
                for j in np.lexsort((ids, -row))[:k]:
                    if row[j] > -np.inf:
                        for c, v in zip(out, (one, ids[j], row[j]), strict=True):
                            out[c].append(v)
        return pd.DataFrame(out)

    local = asks.groupBy("b", "c").cogroup(holds.groupBy("b", "c")).applyInPandas(best, "src long, dst long, score double")
    order = Window.partitionBy("src").orderBy(F.desc("score"), "dst")
    return local.withColumn("r", F.row_number().over(order)).filter(F.col("r") <= k).select("src", "dst")


def similarity_graph(spark: SparkSession, sf_dir: str, k: int = 3, label: str = "label") -> LabeledGraph:
    """G5: nearest neighbours of embeddings, undirected; ``label`` or the largest of the first four coordinates."""
    rows = table(spark, sf_dir, "embeddings")
    first = [F.element_at("embedding", i + 1) for i in range(4)]
    top = F.greatest(*first)
    largest = F.coalesce(*[F.when(c == top, F.lit(str(i))) for i, c in enumerate(first)])
    named = rows.select(F.col("vec_id").alias("id"), (F.col("label").cast("string") if label == "label" else largest).alias("label"))
    edges = nearest_neighbours(rows.select(F.col("vec_id").alias("id"), F.col("embedding").alias("v")), k)
    return LabeledGraph.from_frames(named, edges, False, "node")


WORD_ID = 1 << 50


def page_anchor_graph(spark: SparkSession, sf_dir: str) -> LabeledGraph:
    """G6: pages and the words their links name; a word's label is the language of most of its pages."""
    pages = table(spark, sf_dir, "pages").select(
        "page_id",
        F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("lang"),
        F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit('<a href="/([^"]*)"'), 1))).alias("word"),
    )
    edges = pages.select(F.col("page_id").alias("src"), (F.lit(WORD_ID) + hash_number(F.col("word"))).alias("dst"), "lang")
    most = edges.groupBy("dst", "lang").agg(F.count(F.lit(1)).alias("n")).groupBy("dst").agg(F.min(F.struct((-F.col("n")).alias("n"), "lang")).alias("t"))
    nodes = edges.select(F.col("src").alias("id"), F.col("lang").alias("label")).distinct().unionByName(most.select(F.col("dst").alias("id"), F.col("t.lang").alias("label")))
    return LabeledGraph.from_frames(nodes, edges.select("src", "dst"), False, "node")


def document_overlap_graph(spark: SparkSession, sf_dir: str, label: str = "lang") -> LabeledGraph:
    """G7: documents that share a longer line, undirected; a line of more than ``SHARED_LINE_DOCS`` documents links each to its smallest."""
    docs = table(spark, sf_dir, "documents")
    lines = (
        docs.select("doc_id", F.explode(F.array_distinct(F.split("text", "\n"))).alias("line"))
        .filter(F.char_length("line") >= SHARED_LINE_CHARS)
        .select("doc_id", F.md5("line").alias("h"))
        .distinct()
    )
    held = lines.groupBy("h").agg(F.count(F.lit(1)).alias("n"), F.min("doc_id").alias("centre")).filter("n > 1")
    is_few = F.col("n") <= SHARED_LINE_DOCS
    few = lines.join(held.filter(is_few).select("h"), "h").groupBy("h").agg(F.collect_list("doc_id").alias("d"))
    pairs = few.select(F.explode("d").alias("src"), "d").select("src", F.explode("d").alias("dst")).filter("src < dst")
    stars = lines.join(held.filter(~is_few).select("h", "centre"), "h").filter("doc_id <> centre").select(F.col("centre").alias("src"), F.col("doc_id").alias("dst"))
    pairs = pairs.unionByName(stars).distinct()
    ends = pairs.select(F.explode(F.array("src", "dst")).alias("doc_id")).distinct()
    named = F.col("lang") if label == "lang" else F.concat_ws("/", "lang", "source")
    nodes = docs.join(ends, "doc_id", "left_semi").select(F.col("doc_id").alias("id"), named.alias("label"))
    return LabeledGraph.from_frames(nodes, pairs, False, "node")


BUILDERS = {
    "g1": order_precedence_graph,
    "g2": copurchase_graph,
    "g3": commerce_graph,
    "g4": interaction_graph,
    "g5": similarity_graph,
    "g6": page_anchor_graph,
    "g7": document_overlap_graph,
}


def role_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """S1: (word, n): role sequences of conversations and how many conversations have each."""
    turns = table(spark, sf_dir, "conversations")
    words = turns.groupBy("conv_id").agg(F.transform(F.sort_array(F.collect_list(F.struct("turn", "role"))), lambda x: x["role"]).alias("word"))
    return words.groupBy("word").agg(F.count(F.lit(1)).alias("n"))


def event_strings(spark: SparkSession, sf_dir: str, longest: int = 6) -> DataFrame:
    """S2: (word, n): the event types of each user's day, cut into consecutive words of ``longest``."""
    dated = table(spark, sf_dir, "events").withColumn("day", F.to_date("ts"))
    place = F.row_number().over(Window.partitionBy("user_id", "day").orderBy("ts", "event_id")) - 1
    row = F.struct("place", "event_type")
    pieces = dated.withColumn("place", place).groupBy("user_id", "day", F.floor(F.col("place") / longest).alias("piece")).agg(F.sort_array(F.collect_list(row)).alias("e"))
    words = pieces.select(F.transform("e", lambda x: x["event_type"]).alias("word"))
    return words.groupBy("word").agg(F.count(F.lit(1)).alias("n"))


def dynamic_graph(spark: SparkSession, sf_dir: str, at: str) -> LabeledGraph:
    return snapshot_at(interaction_graph(spark, sf_dir), at)
