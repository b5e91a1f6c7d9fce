"""The tail length by cross-validation, and the automaton of an exemplar pair."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from path_by_example.operators.automaton import Automaton, Runner, Word
from path_by_example.operators.order import numbered
from path_by_example.operators.tails import infer_small, tails_by_length
from path_by_example.scratch import written

FOLDS, OMEGA = 5, 0.8


def fold_words(paths: DataFrame, folds: int = FOLDS, unit: str = "path") -> DataFrame:
    """(unit, word, fold): paths or distinct words in hash order, dealt in turn. ``paths``: word and, for paths, path."""
    rows = paths.select(F.concat_ws("/", "word").alias("unit"), "word").distinct()
    if unit == "path":
        rows = paths.select(F.concat_ws("/", F.col("path").cast("array<string>")).alias("unit"), "word")
    order = [F.md5("unit"), F.col("unit"), F.concat_ws("/", "word")]
    return numbered(rows, order, "_place").withColumn("fold", ((F.col("_place") - 1) % folds).cast("int")).drop("_place")


def fold_ratios(folded: DataFrame, folds: int = FOLDS) -> DataFrame:
    """(fold, ell, ratio): for every held-out fold and tail length, the share of its distinct words accepted.

    All automata are built and run as one frame keyed by (fold, ell).
    """
    each = folded.select("word", "fold").distinct()
    others = F.filter(F.sequence(F.lit(0), F.lit(folds - 1)), lambda f: f != F.col("fold"))
    train = each.select("word", F.explode(others).alias("held")).select(F.col("held").alias("fold"), "word").distinct()
    longest = train.groupBy("fold").agg(F.max(F.size("word")).alias("most"))
    tailed = written(tails_by_length(train.join(longest, "fold"), ["fold", "most"], F.col("most")).drop("most"), "tails")
    start = tailed.filter(F.size("prefix") == 0).select("fold", "ell", "key")
    final = tailed.filter(F.contains(F.concat(F.col("key"), F.lit(",")), F.lit("[],")) | F.contains("key", F.lit("[]]"))).select("fold", "ell", "key").distinct()
    final = final.filter(F.col("key") != "[]")
    parent = tailed.select("fold", "ell", F.col("prefix").alias("up"), F.col("key").alias("p"))
    arcs = written(
        tailed.filter(F.size("prefix") > 0)
        .select("fold", "ell", F.slice("prefix", F.lit(1), F.size("prefix") - 1).alias("up"), F.element_at("prefix", -1).alias("symbol"), F.col("key").alias("q"))
        .join(parent, ["fold", "ell", "up"])
        .select("fold", "ell", "p", "symbol", "q")
        .distinct(),
        "arcs",
    )
    held = each.select("fold", "word").join(start, "fold")
    top = each.agg(F.max(F.size("word"))).first()[0] or 0
    total = each.groupBy("fold").agg(F.count(F.lit(1)).alias("n"))
    done = held.filter(F.size("word") == 0)
    now = held
    for k in range(1, top + 1):
        at = now.filter(F.size("word") >= k).withColumnRenamed("key", "p").withColumn("symbol", F.element_at("word", k))
        now = written(at.join(arcs, ["fold", "ell", "p", "symbol"]).select("fold", "word", "ell", F.col("q").alias("key")).distinct(), "runs")
        done = done.unionByName(now.filter(F.size("word") == k))
    good = done.join(final, ["fold", "ell", "key"], "left_semi").select("fold", "ell", "word").distinct().groupBy("fold", "ell").agg(F.count(F.lit(1)).alias("k"))
    return start.select("fold", "ell").join(total, "fold").join(good, ["fold", "ell"], "left").select("fold", "ell", (F.coalesce("k", F.lit(0)) / F.col("n")).alias("ratio"))


def best_lengths(ratios: DataFrame, omega: float = OMEGA) -> DataFrame:
    """(fold, ell): the largest length whose ratio reaches omega; 1 where none does."""
    return ratios.groupBy("fold").agg(F.coalesce(F.max(F.when(F.col("ratio") >= omega, F.col("ell"))), F.lit(1)).alias("ell"))


def best_tail_length(folded: DataFrame, folds: int = FOLDS, omega: float = OMEGA) -> int:
    """The floor of the mean over folds; 1 for fewer than two units."""
    if folded.limit(2).count() < 2:
        return 1
    return int(best_lengths(fold_ratios(folded, folds), omega).agg(F.avg("ell")).first()[0] or 1)


def dealt(units: Iterable[tuple[str, Word]], folds: int) -> list[tuple[Word, int]]:
    """The folds of ``fold_words``, on the driver."""
    order = sorted((hashlib.md5(u.encode()).hexdigest(), u, "/".join(w), w) for u, w in units)
    return [(w, k % folds) for k, (_, _, _, w) in enumerate(order)]


def _ratio(train: list[Word], held: set[Word], ell: int) -> float:
    m = infer_small(train, ell)
    return sum(m.accepts(w) for w in held) / len(held)


def best_length_of_fold(train: list[Word], held: set[Word], omega: float, search: str = "binary", tried: Callable[[int], None] | None = None) -> int:
    """By trying all lengths or by bisection, which is right because acceptance falls with the length."""
    tried = tried or (lambda ell: None)
    high = max(map(len, train), default=0)
    good = 1
    if search == "scan":
        for ell in range(1, high + 1):
            tried(ell)
            if _ratio(train, held, ell) >= omega:
                good = ell
        return good
    low = 1
    while low <= high:
        mid = (low + high + 1) // 2
        tried(mid)
        if _ratio(train, held, mid) >= omega:
            good, low = mid, mid + 1
        else:
            high = mid - 1
    return good


def best_tail_length_small(units: list[tuple[str, Word]], folds: int = FOLDS, omega: float = OMEGA, search: str = "binary") -> int:
    if len(units) < 2:
        return 1
    placed = dealt(units, folds)
    found = []
    for f in sorted({k for _, k in placed}):
        train = sorted({w for w, k in placed if k != f})
        if train:
            found.append(best_length_of_fold(train, {w for w, k in placed if k == f}, omega, search))
    return max(1, sum(found) // len(found)) if found else 1


@dataclass(frozen=True)
class Inferred:
    automaton: Automaton
    ell: int
    n_paths: int
    n_words: int

    def runner(self) -> Runner:
        return Runner(self.automaton)


def infer_from_rows(rows: list[tuple[list[int], Word]], folds: int = FOLDS, omega: float = OMEGA, unit: str = "path", search: str = "binary", ell: int | None = None) -> Inferred:
    """From (node ids, word) of the paths of an exemplar pair, in one task."""
    words = [w for _, w in rows]
    units = [("/".join(map(str, p)), w) for p, w in rows] if unit == "path" else [("/".join(w), w) for w in set(words)]
    best = ell or best_tail_length_small(units, folds, omega, search)
    return Inferred(infer_small(set(words), best), best, len(rows), len(set(words)))


def infer_from_paths(paths: DataFrame, folds: int = FOLDS, omega: float = OMEGA, unit: str = "path", search: str = "binary", driver_words: int = 20_000, ell: int | None = None) -> Inferred:
    """From the paths of an exemplar pair (path, word). Beyond ``driver_words`` paths all steps stay on frames, with the same result.

    Frames try all lengths at once, whichever ``search`` is asked for; both searches find the same length.
    """
    from path_by_example.operators.tails import infer_automaton

    head = paths.select("path", "word").limit(driver_words + 1).collect()
    if len(head) <= driver_words:
        return infer_from_rows([(r.path, tuple(r.word)) for r in head], folds, omega, unit, search, ell)
    distinct = paths.select("word").distinct()
    best = ell or best_tail_length(fold_words(paths, folds, unit), folds, omega)
    return Inferred(infer_automaton(distinct, best), best, paths.count(), distinct.count())
