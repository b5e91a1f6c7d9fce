"""Finite automata: small objects on the driver, frames and column expressions for the data."""

from __future__ import annotations

import json
from collections import defaultdict, deque
from collections.abc import Iterable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

Word = tuple[str, ...]


@dataclass(frozen=True)
class Automaton:
    """States are 0 .. n_states - 1; ``names`` are labels for display."""

    n_states: int
    arcs: frozenset[tuple[int, str, int]]
    initial: frozenset[int]
    final: frozenset[int]
    names: tuple[str, ...] = field(default=(), compare=False)

    @property
    def alphabet(self) -> list[str]:
        return sorted({a for _, a, _ in self.arcs})

    def moves(self) -> dict[tuple[int, str], set[int]]:
        out: dict[tuple[int, str], set[int]] = defaultdict(set)
        for p, a, q in self.arcs:
            out[p, a].add(q)
        return out

    def accepts(self, word: Iterable[str]) -> bool:
        moves, now = self.moves(), set(self.initial)
        for a in word:
            now = set().union(*(moves.get((q, a), ()) for q in now))
        return bool(now & self.final)

    def trimmed(self) -> Automaton:
        """Only states on some way from an initial to a final state."""
        ahead, back = defaultdict(set), defaultdict(set)
        for p, _, q in self.arcs:
            ahead[p].add(q)
            back[q].add(p)

        def reached(seeds, to):
            seen, todo = set(seeds), list(seeds)
            while todo:
                for q in to[todo.pop()] - seen:
                    seen.add(q)
                    todo.append(q)
            return seen

        live = sorted(reached(self.initial, ahead) & reached(self.final, back) | self.initial)
        number = {q: k for k, q in enumerate(live)}
        arcs = frozenset((number[p], a, number[q]) for p, a, q in self.arcs if p in number and q in number)
        keep = lambda some: frozenset(number[q] for q in some if q in number)
        return Automaton(len(live), arcs, keep(self.initial), keep(self.final), tuple(self.names[q] for q in live) if self.names else ())

    def determinized(self, limit: int | None = None) -> Automaton:
        """The subset automaton; state 0 is initial. Fails beyond ``limit`` states, where one is given."""
        moves, letters = self.moves(), self.alphabet
        start = frozenset(self.initial)
        number, todo, arcs = {start: 0}, deque([start]), set()
        while todo:
            now = todo.popleft()
            for a in letters:
                following = frozenset().union(*(moves.get((q, a), ()) for q in now))
                if following:
                    if following not in number:
                        if limit is not None and len(number) >= limit:
                            raise OverflowError("subset construction exceeds its limit")
                        number[following] = len(number)
                        todo.append(following)
                    arcs.add((number[now], a, number[following]))
        final = frozenset(k for s, k in number.items() if s & self.final)
        return Automaton(len(number), frozenset(arcs), frozenset({0}), final)

    def minimized(self) -> Automaton:
        """The smallest deterministic automaton of the language, by reversing twice."""
        turn = lambda m: Automaton(m.n_states, frozenset((q, a, p) for p, a, q in m.arcs), m.final, m.initial)
        return turn(turn(self).determinized()).determinized().trimmed()

    def is_subset(self, other: Automaton) -> bool:
        """Whether every accepted word is accepted by ``other``."""
        mine, theirs = self.moves(), other.moves()
        start = (frozenset(self.initial), frozenset(other.initial))
        seen, todo = {start}, [start]
        while todo:
            p, q = todo.pop()
            if p & self.final and not q & other.final:
                return False
            for a in self.alphabet:
                pair = (frozenset().union(*(mine.get((x, a), ()) for x in p)), frozenset().union(*(theirs.get((x, a), ()) for x in q)))
                if pair[0] and pair not in seen:
                    seen.add(pair)
                    todo.append(pair)
        return True

    def equivalent(self, other: Automaton) -> bool:
        return self.is_subset(other) and other.is_subset(self)

    def dot(self) -> str:
        lines = ["digraph automaton {", "  rankdir=LR;"]
        for q in range(self.n_states):
            shape = "doublecircle" if q in self.final else "circle"
            lines.append(f"  {q} [shape={shape}, label={json.dumps(self.names[q] if self.names else str(q))}];")
        lines += [f"  start{q} [shape=point]; start{q} -> {q};" for q in sorted(self.initial)]
        lines += [f"  {p} -> {q} [label={json.dumps(a)}];" for p, a, q in sorted(self.arcs)]
        return "\n".join([*lines, "}"])

    def to_json(self) -> str:
        return json.dumps({"n": self.n_states, "arcs": sorted(self.arcs), "initial": sorted(self.initial), "final": sorted(self.final)})

    @staticmethod
    def from_json(text: str) -> Automaton:
        x = json.loads(text)
        return Automaton(x["n"], frozenset(map(tuple, x["arcs"])), frozenset(x["initial"]), frozenset(x["final"]))

    def transitions(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(sorted(self.arcs), "q int, symbol string, q2 int")

    def states(self, spark: SparkSession) -> DataFrame:
        rows = [(q, self.names[q] if self.names else str(q), q in self.initial, q in self.final) for q in range(self.n_states)]
        return spark.createDataFrame(rows, "q int, state_key string, is_initial boolean, is_final boolean")


def accept_all(alphabet: Iterable[str]) -> Automaton:
    return Automaton(1, frozenset((0, a, 0) for a in alphabet), frozenset({0}), frozenset({0}), ("any",))


def prefix_automaton(words: Iterable[Word]) -> Automaton:
    """The tree of the sample: accepts its words and no others."""
    number: dict[Word, int] = {(): 0}
    arcs, final = set(), set()
    for w in sorted(set(words)):
        for k in range(1, len(w) + 1):
            q = number.setdefault(w[:k], len(number))
            arcs.add((number[w[: k - 1]], w[k - 1], q))
        final.add(number[w])
    return Automaton(len(number), frozenset(arcs), frozenset({0}), frozenset(final), tuple("/".join(p) or "~" for p in number))


class Runner:
    """A deterministic automaton as columns: transitions live in one literal array, symbols in one literal map.

    State -1 is dead. ``after`` folds a word; ``step`` moves a state column by one symbol column.
    """

    def __init__(self, m: Automaton):
        self.m = m.determinized()
        letters = self.m.alphabet
        self.width = len(letters)
        table = [[-1] * self.width for _ in range(self.m.n_states)]
        for p, a, q in self.m.arcs:
            table[p][letters.index(a)] = q
        self.table = F.array(*[F.lit(q) for row in table for q in row]) if letters else F.array().cast("array<int>")
        self.symbol = F.create_map(*[x for k, a in enumerate(letters) for x in (F.lit(a), F.lit(k))]) if letters else None

    def start(self) -> Column:
        return F.lit(0)

    def step(self, state: Column, symbol: Column) -> Column:
        if self.symbol is None:
            return F.lit(-1)
        known = F.try_element_at(self.symbol, symbol)
        at = state * F.lit(self.width) + known + F.lit(1)
        return F.coalesce(F.when(state >= 0, F.try_element_at(self.table, at)), F.lit(-1))

    def after(self, word: Column, state: Column | None = None) -> Column:
        return F.aggregate(word, self.start() if state is None else state, self.step)

    def is_final(self, state: Column) -> Column:
        return state.isin(sorted(self.m.final)) if self.m.final else F.lit(False)

    def accepts(self, word: Column) -> Column:
        return self.is_final(self.after(word))


def accepts(m: Automaton, words: DataFrame, method: str = "fold") -> DataFrame:
    """``words`` (with ``word``) and ``accepted``; by a fold in one expression, or by joins with the transition table."""
    if method == "fold":
        return words.withColumn("accepted", Runner(m).accepts(F.col("word")))
    spark = words.sparkSession
    arcs = F.broadcast(m.transitions(spark))
    distinct = words.select("word").distinct()
    now = distinct.crossJoin(F.broadcast(spark.createDataFrame([(q,) for q in sorted(m.initial)], "q int")))
    longest = distinct.agg(F.max(F.size("word"))).first()[0] or 0
    done = now.filter(F.size("word") == 0)
    for k in range(1, longest + 1):
        now = now.filter(F.size("word") >= k).withColumn("symbol", F.element_at("word", k)).join(arcs, ["q", "symbol"])
        now = now.select("word", F.col("q2").alias("q")).distinct()
        done = done.unionByName(now.filter(F.size("word") == k))
    hit = done.filter(F.col("q").isin(sorted(m.final) or [-1])).select("word").distinct().withColumn("accepted", F.lit(True))
    return words.join(hit, "word", "left").withColumn("accepted", F.coalesce("accepted", F.lit(False)))


def consistent(m: Automaton, positive: DataFrame, negative: DataFrame) -> bool:
    """Whether each positive pair (src, v) has an accepted path and no negative pair has one; rows hold ``word``."""
    some = lambda df: accepts(m, df).groupBy("src", "v").agg(F.bool_or("accepted").alias("any"))
    return some(positive).filter("not any").isEmpty() and some(negative).filter("any").isEmpty()
