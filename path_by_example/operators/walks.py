"""Random walks with restart over nodes and automaton states, hubs and candidates.

The product of graph and automaton is built only where it can be reached from the start. A state's
successors are its distinct product moves; accepting states and dead ends may also return to the start.
A step of the walk is a join and a sum over frames; on a graph that fits a broadcast, ``compact`` runs all steps in one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from path_by_example.functions.draws import uniform_column
from path_by_example.operators.automaton import Automaton, accept_all
from path_by_example.operators.graph import LabeledGraph, hops
from path_by_example.operators.order import numbered
from path_by_example.scratch import removed, written

BETA = 0.2
RULES = ("either", "both", "literal")


def _arcs(g: LabeledGraph, m: Automaton) -> DataFrame:
    """(q, word, q2): automaton moves by what one edge appends."""
    spark = g.edges.sparkSession
    if g.symbols == "interleave":
        moves = m.moves()
        rows = sorted({(p, (a, b), r) for p, a, q in m.arcs for (x, b), rs in moves.items() if x == q for r in rs})
        return spark.createDataFrame([(p, list(w), r) for p, w, r in rows], "q int, word array<string>, q2 int")
    return spark.createDataFrame([(p, [a], q) for p, a, q in sorted(m.arcs)], "q int, word array<string>, q2 int")


#: Automata of at most as many arcs are broadcast.
BROADCAST_ARCS = 200_000


def product_transitions(g: LabeledGraph, m: Automaton, s: int, rule: str = "either") -> DataFrame:
    """(v, q, v2, q2, p): the reachable part, the rows of every state summing to 1.

    States without successors, and without a return by the rule, return to the start with certainty.
    """
    if rule not in RULES:
        raise ValueError(f"rule must be one of {RULES}")
    spark = g.edges.sparkSession
    steps = g.steps().select(F.col("src").alias("v"), F.col("dst").alias("v2"), "word")
    if g.symbols == "edge":  # the alphabet's filter reaches the scan
        steps = steps.filter(F.element_at("word", 1).isin(m.alphabet))
    arcs = _arcs(g, m)
    moves = steps.join(F.broadcast(arcs) if len(m.arcs) <= BROADCAST_ARCS else arcs, "word").select("v", "q", "v2", "q2")
    start = spark.createDataFrame([(s, q) for q in sorted(m.initial)], "v long, q int")
    seen, frontier = start, start
    while True:
        ahead = frontier.join(moves, ["v", "q"]).select(F.col("v2").alias("v"), F.col("q2").alias("q")).distinct()
        frontier = written(ahead.join(seen, ["v", "q"], "left_anti"), "product")
        if frontier.isEmpty():
            break
        seen = seen.unionByName(frontier)
    met = written(seen.join(moves, ["v", "q"]).distinct(), "product")
    final = F.col("q").isin(sorted(m.final) or [-1])
    home = F.broadcast(start.select(F.col("v").alias("v2"), F.col("q").alias("q2")))
    stuck = seen.join(met.select("v", "q").distinct(), ["v", "q"], "left_anti")
    dead = stuck
    if rule == "literal":
        goes_on = met.filter(~F.col("q2").isin(sorted(m.final) or [-1])).select("v", "q").distinct()
        dead = seen.join(goes_on, ["v", "q"], "left_anti")
    accepting = seen.filter(final)
    back = accepting.join(dead, ["v", "q"], "left_semi") if rule == "both" else accepting.unionByName(dead)
    arcs = met.unionByName(back.unionByName(stuck).distinct().crossJoin(home)).distinct()
    degree = arcs.groupBy("v", "q").agg(F.count(F.lit(1)).alias("n"))
    return written(arcs.join(degree, ["v", "q"]).select("v", "q", "v2", "q2", (F.lit(1.0) / F.col("n")).alias("p")), "product")


def _start_mass(spark, m: Automaton, s: int) -> DataFrame:
    share = 1.0 / len(m.initial)
    return spark.createDataFrame([(s, q, share) for q in sorted(m.initial)], "v long, q int, mass double")


#: Steps between two writes where no stop rule has to look at each.
STEPS_A_WRITE = 4


def stationary(g: LabeledGraph, m: Automaton, s: int, beta: float = BETA, iters: int = 100, tol: float = 1e-9, eta: float | None = None, rule: str = "either", product: DataFrame | None = None) -> DataFrame:
    """(v, q, mass) by power iteration: until the change is below ``tol``, or ``iters`` steps.

    With ``eta`` it also stops when the hubs stay the same for two steps in turn. A step is one join and one
    sum; where a stop rule looks at it, the step carries the mass before, so that one aggregate serves both rules.
    """
    spark = g.edges.sparkSession
    product = product_transitions(g, m, s, rule) if product is None else product
    home = _start_mass(spark, m, s).withColumn("mass", F.col("mass") * F.lit(beta))
    now, old, mark, same = _start_mass(spark, m, s), None, None, 0
    watched = tol > 0 or eta is not None
    for k in range(1, iters + 1):
        flow = now.join(product, ["v", "q"]).select(F.col("v2").alias("v"), F.col("q2").alias("q"), (F.col("mass") * F.col("p") * F.lit(1 - beta)).alias("mass"))
        parts = flow.unionByName(home)
        if not watched:
            now = parts.groupBy("v", "q").agg(F.sum("mass").alias("mass"))
            if k % STEPS_A_WRITE == 0:
                now = written(now, "mass")
            continue
        with_old = parts.withColumn("before", F.lit(0.0)).unionByName(now.select("v", "q", F.lit(0.0).alias("mass"), F.col("mass").alias("before")))
        following = written(with_old.groupBy("v", "q").agg(F.sum("mass").alias("mass"), F.sum("before").alias("before")), "mass")
        if old is not None:
            removed(old)
        old, now = following, following.select("v", "q", "mass").filter("mass > 0")
        node = following.groupBy("v").agg(F.sum("mass").alias("phi"), F.sum(F.abs(F.col("mass") - F.col("before"))).alias("gap"))
        hub = (F.col("phi") >= F.lit(eta if eta is not None else 2.0)) & (F.col("v") != s)
        seen = node.agg(F.sum("gap").alias("gap"), F.count_if(hub).alias("n"), F.bit_xor(F.when(hub, F.xxhash64("v"))).alias("h")).first()
        if tol > 0 and seen.gap < tol:
            break
        if eta is not None:
            same = same + 1 if (seen.n, seen.h) == mark else 0
            mark = (seen.n, seen.h)
            if same >= 2:
                break
    return now if watched or iters % STEPS_A_WRITE == 0 else written(now, "mass")


def simulate_walks(g: LabeledGraph, m: Automaton, s: int, beta: float = BETA, n_walkers: int = 256, steps: int = 40, seed: int = 42, rule: str = "either") -> DataFrame:
    """(v, q, mass): visit frequencies of walkers that move in step; every choice is a hash.

    A state's ways are numbered rows, so a hub is as many rows as it has ways and never one row of all.
    """
    product = product_transitions(g, m, s, rule)
    spark = g.edges.sparkSession
    each = Window.partitionBy("v", "q").orderBy("v2", "q2")
    ways = product.select("v", "q", "v2", "q2", (F.row_number().over(each) - 1).cast("long").alias("way"))
    degree = product.groupBy("v", "q").agg(F.count(F.lit(1)).alias("n"))
    ways, degree = written(ways, "ways"), written(degree, "degrees")
    q0 = min(m.initial)
    now = written(spark.range(n_walkers).select(F.col("id").alias("walker"), F.lit(s).cast("long").alias("v"), F.lit(q0).alias("q")), "walkers")
    met = now.select("v", "q")
    for k in range(steps):
        home = uniform_column(seed, F.col("walker"), k, 1) < beta
        pick = F.floor(uniform_column(seed, F.col("walker"), k, 2) * F.col("n")).cast("long")
        drawn = now.join(degree, ["v", "q"]).withColumn("way", F.when(~home, pick))
        moved = drawn.join(ways, ["v", "q", "way"], "left")
        now = moved.select("walker", F.coalesce("v2", F.lit(s).cast("long")).alias("v"), F.coalesce("q2", F.lit(q0)).alias("q"))
        if k % 5 == 4:
            now = written(now, "walkers")
        met = met.unionByName(now.select("v", "q"))
    total = float(n_walkers * (steps + 1))
    return met.groupBy("v", "q").agg((F.count(F.lit(1)) / F.lit(total)).alias("mass"))


def restart_walk(g: LabeledGraph, s: int, beta: float = BETA, iters: int = 100, tol: float = 1e-9) -> DataFrame:
    """(v, phi): the plain walk, guided by nothing."""
    letters = [r.a for r in g.steps().select(F.explode("word").alias("a")).distinct().collect()]
    m = accept_all(letters)
    blank = Automaton(1, m.arcs, m.initial, frozenset())
    return centrality(stationary(g, blank, s, beta, iters, tol))


def centrality(mass: DataFrame) -> DataFrame:
    """(v, phi)."""
    return mass.groupBy("v").agg(F.sum("mass").alias("phi"))


def hubs(phi: DataFrame, s: int, eta: float) -> DataFrame:
    """(v, phi): a node joins while it adds at least eta; in falling order that is a filter."""
    return phi.filter((F.col("phi") >= eta) & (F.col("v") != s))


def hub_curve(phi: DataFrame, s: int) -> DataFrame:
    """(rank, v, gain, total): the running share of the ranked nodes."""
    others = phi.filter(F.col("v") != s).select("v", F.col("phi").alias("gain"))
    return numbered(others, [F.desc("gain"), F.asc("v")], "rank", {"total": "gain"}).select("rank", "v", "gain", "total")


def candidates(g: LabeledGraph, hub_nodes: DataFrame, d: int = 2, direction: str = "out") -> DataFrame:
    """(v): nodes within d hops of a hub."""
    return hops(g, hub_nodes.select(F.col("v").alias("id")), d, direction).select(F.col("id").alias("v"))


def hub_only_loss(candidate_nodes: DataFrame, answer: DataFrame) -> DataFrame:
    """(answers, inside, recall): how much of an answer the candidates hold."""
    inside = answer.join(candidate_nodes.select("v").distinct().withColumn("_in", F.lit(1)), "v", "left")
    return inside.agg(F.count(F.lit(1)).alias("answers"), F.count("_in").alias("inside")).withColumn("recall", F.try_divide("inside", "answers"))
