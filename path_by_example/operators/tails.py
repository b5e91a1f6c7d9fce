"""Automata from samples of words by merging prefixes with equal tails.

The tail of a prefix is the set of rests, of at most ``ell`` symbols, that complete it to a word of the
sample. States are tails; an arc leads from the tail of a prefix to that of the prefix longer by a
symbol. On frames a word is its own witness: it hands each of its prefixes the rest, so tails are one
aggregate and need no join. Small samples can be handled by a tree on the driver, with equal results.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from path_by_example.operators.automaton import Automaton, Word
from path_by_example.operators.order import numbered


def prefixes(words: DataFrame) -> DataFrame:
    """(prefix): all prefixes of ``words`` (word), the empty one and whole words included."""
    return words.select(F.explode(_all_prefixes(F.col("word"))).alias("prefix")).distinct()


def _all_prefixes(word: Column) -> Column:
    return F.transform(F.sequence(F.lit(0), F.size(word)), lambda i: F.slice(word, F.lit(1), i))


def suffixes(words: DataFrame, ell: int) -> DataFrame:
    """(suffix): suffixes of at most ``ell`` symbols, the empty one included."""
    size = F.size("word")
    each = F.transform(F.sequence(F.lit(0), F.least(size, F.lit(ell))), lambda i: F.slice("word", size - i + 1, i))
    return words.select(F.explode(each).alias("suffix")).distinct()


def _splits(words: DataFrame, *keys: str) -> DataFrame:
    """Every word at every place: (keys, prefix, rest)."""
    size = F.size("word")
    cut = F.transform(F.sequence(F.lit(0), size), lambda i: F.struct(F.slice("word", F.lit(1), i).alias("prefix"), F.slice("word", i + 1, size - i).alias("rest")))
    return words.select(*keys, F.explode(cut).alias("c")).select(*keys, "c.prefix", "c.rest")


def tails(words: DataFrame, ell: int) -> DataFrame:
    """(prefix, tails array<array<string>>), sorted; an empty array is a legal tail."""
    short = F.when(F.size("rest") <= ell, F.col("rest"))
    return _splits(words).groupBy("prefix").agg(F.sort_array(F.collect_set(short)).alias("tails"))


def tails_by_length(words: DataFrame, keys: list[str], ell_max: Column | int) -> DataFrame:
    """(keys, ell, prefix, key): tails of all lengths 1 .. ell_max and all groups of words at once, as text."""
    lengths = F.explode(F.sequence(F.lit(1), F.lit(ell_max) if isinstance(ell_max, int) else ell_max)).alias("ell")
    each = _splits(words.select(*keys, "word").distinct(), *keys).select("*", lengths)
    short = F.when(F.size("rest") <= F.col("ell"), F.col("rest"))
    return each.groupBy(*keys, "ell", "prefix").agg(F.to_json(F.sort_array(F.collect_set(short))).alias("key"))


def tail_states(tailed: DataFrame, words: DataFrame) -> DataFrame:
    """(q, state_key, n_prefixes, is_initial, is_final) from ``tails``."""
    text = F.array_join(F.transform("tails", lambda w: F.when(F.size(w) == 0, "~").otherwise(F.array_join(w, "/"))), ",")
    keyed = tailed.select("prefix", F.concat(F.lit("{"), F.array_join(F.array_sort(F.split(text, ",")), ","), F.lit("}")).alias("state_key"), F.exists("tails", lambda w: F.size(w) == 0).alias("f"))
    states = keyed.groupBy("state_key").agg(
        F.count(F.lit(1)).alias("n_prefixes"), F.bool_or(F.size("prefix") == 0).alias("is_initial"), F.bool_or("f").alias("is_final")
    )
    # one row a key: its number is its rank
    return numbered(states, [F.asc("state_key")], "_place").withColumn("q", (F.col("_place") - 1).cast("int")).drop("_place")


def tail_transitions(tailed: DataFrame) -> DataFrame:
    """(source, symbol, target) between tails given as JSON texts."""
    keyed = tailed.select("prefix", F.to_json("tails").alias("key"))
    parent = keyed.select(F.col("prefix").alias("parent"), F.col("key").alias("source"))
    child = keyed.filter(F.size("prefix") > 0).select(F.slice("prefix", F.lit(1), F.size("prefix") - 1).alias("parent"), F.element_at("prefix", -1).alias("symbol"), F.col("key").alias("target"))
    return child.join(parent, "parent").select("source", "symbol", "target").distinct()


def infer_automaton(words: DataFrame, ell: int) -> Automaton:
    """From frames; what is collected is the automaton, which is as large as the sample's prefixes at most."""
    tailed = tails(words, ell)
    rows = tailed.groupBy(F.to_json("tails").alias("key")).agg(
        F.bool_or(F.size("prefix") == 0).alias("i"), F.bool_or(F.exists("tails", lambda w: F.size(w) == 0)).alias("f")
    )
    states = sorted((r.key, r.i, r.f) for r in rows.collect())
    number = {key: k for k, (key, _, _) in enumerate(states)}
    arcs = frozenset((number[r.source], r.symbol, number[r.target]) for r in tail_transitions(tailed).collect())
    return Automaton(
        len(states), arcs,
        frozenset(number[k] for k, i, _ in states if i), frozenset(number[k] for k, _, f in states if f), tuple(number),
    )


def tails_tree(words: Iterable[Word], ell: int) -> dict[Word, frozenset[Word]]:
    """Tails on the driver: from the longest prefixes to the empty one, each from those longer by a symbol."""
    whole = set(words)
    children: dict[Word, set[str]] = {(): set()}
    for w in whole:
        for k in range(1, len(w) + 1):
            children.setdefault(w[:k], set())
            children[w[: k - 1]].add(w[k - 1])
    found: dict[Word, frozenset[Word]] = {}
    for p in sorted(children, key=len, reverse=True):
        longer = {(a, *rest) for a in children[p] for rest in found[(*p, a)] if len(rest) < ell}
        found[p] = frozenset(longer | ({()} if p in whole else set()))
    return found


def automaton_of_tails(found: dict[Word, frozenset[Word]]) -> Automaton:
    shown = lambda tail: json_like(tail)
    states = sorted({shown(t) for t in found.values()})
    number = {s: k for k, s in enumerate(states)}
    at = {p: number[shown(t)] for p, t in found.items()}
    arcs = frozenset((at[p[:-1]], p[-1], q) for p, q in at.items() if p)
    final = frozenset(at[p] for p, t in found.items() if () in t)
    return Automaton(len(states), arcs, frozenset({at[()]}), final, tuple(states))


def json_like(tail: frozenset[Word]) -> str:
    return "{" + ",".join(sorted("/".join(w) or "~" for w in tail)) + "}"


def infer_small(words: Iterable[Word], ell: int) -> Automaton:
    """The automaton of a sample that fits the driver."""
    some = [tuple(w) for w in words]
    return automaton_of_tails(tails_tree(some, ell)) if some else Automaton(1, frozenset(), frozenset({0}), frozenset())


def inference_cost(words: DataFrame, ell: int) -> DataFrame:
    """(measure, value): sizes of the sample, of its prefixes and suffixes, and the bounds they give."""
    size = words.select("word").distinct().agg(F.count(F.lit(1)).alias("words"), F.max(F.size("word")).alias("longest"))
    letters = words.select(F.explode("word").alias("a")).agg(F.count_distinct("a").alias("letters"))
    both = size.crossJoin(letters).crossJoin(prefixes(words).agg(F.count(F.lit(1)).alias("prefixes"))).crossJoin(suffixes(words, ell).agg(F.count(F.lit(1)).alias("suffixes")))
    bound = F.pow(F.col("letters").cast("double"), F.lit(ell + 1))
    return both.select(F.explode(F.create_map(
        F.lit("words"), F.col("words").cast("double"), F.lit("longest"), F.col("longest").cast("double"), F.lit("letters"), F.col("letters").cast("double"),
        F.lit("prefixes"), F.col("prefixes").cast("double"), F.lit("suffixes"), F.col("suffixes").cast("double"), F.lit("suffix_bound"), bound,
        F.lit("tail_work_bound"), F.col("prefixes") * F.pow(F.col("letters").cast("double"), F.lit(ell)),
    )).alias("measure", "value"))
