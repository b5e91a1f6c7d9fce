"""The alternative learner: states are merged as long as a two-part message gets shorter.

The message is the automaton (its arcs and final states) and then each word given the automaton: at
every state the choice among its arcs and stopping, coded by how often the sample makes it. From the
prefix automaton on, a beam of automata is kept; each is extended by merging pairs of states.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterable

from path_by_example.operators.automaton import Automaton, Word, prefix_automaton


def _coded(n_states: int, arcs: Counter, stops: Counter, weight: float) -> float:
    total = Counter(stops)
    for (p, _, _), n in arcs.items():
        total[p] += n
    choices = sum(map(_bits, total.values())) - sum(map(_bits, arcs.values())) - sum(map(_bits, stops.values()))
    return weight * _table(n_states, len(arcs), len({a for _, a, _ in arcs}) or 1) + choices


def _table(n_states: int, n_arcs: int, letters: int) -> float:
    """The automaton's part: each arc names two states and a letter, each state says whether words end there."""
    return math.log2(n_states + 1) + n_arcs * (2 * math.log2(max(n_states, 2)) + math.log2(letters + 1)) + n_states


def _bits(n: int) -> float:
    """Of n choices at one place, as far as they depend on n alone."""
    return n * math.log2(n) if n else 0.0


class _Merging:
    """An automaton with counts, and what merging two of its states would cost, from their own arcs alone."""

    def __init__(self, arcs: Counter, stops: Counter, weight: float):
        self.arcs, self.stops, self.weight = arcs, stops, weight
        self.at: dict[int, set] = {0: set()}
        self.total = Counter(stops)
        for arc, n in arcs.items():
            for q in (arc[0], arc[2]):
                self.at.setdefault(q, set()).add(arc)
            self.total[arc[0]] += n
        for q in stops:
            self.at.setdefault(q, set())
        self.letters = len({a for _, a, _ in arcs}) or 1
        self.states = sorted(self.at)
        self.cost = _coded(len(self.states), arcs, stops, weight)

    def cost_of(self, keep: int, gone: int) -> float:
        touched = self.at[keep] | self.at[gone]
        fewer: Counter = Counter()
        for arc in touched:
            p, a, q = arc
            fewer[keep if p == gone else p, a, keep if q == gone else q] += self.arcs[arc]
        n = len(self.states)
        table = _table(n - 1, len(self.arcs) - len(touched) + len(fewer), self.letters) - _table(n, len(self.arcs), self.letters)
        choices = _bits(self.total[keep] + self.total[gone]) - _bits(self.total[keep]) - _bits(self.total[gone])
        choices += sum(_bits(self.arcs[x]) for x in touched) - sum(map(_bits, fewer.values()))
        choices += _bits(self.stops[keep]) + _bits(self.stops[gone]) - _bits(self.stops[keep] + self.stops[gone])
        return self.cost + self.weight * table + choices

    def merged(self, keep: int, gone: int) -> _Merging:
        name = lambda q: keep if q == gone else q
        arcs, stops = Counter(), Counter()
        for (p, a, q), n in self.arcs.items():
            arcs[name(p), a, name(q)] += n
        for q, n in self.stops.items():
            stops[name(q)] += n
        return _Merging(arcs, stops, self.weight)


def infer_mml(words: Iterable[Word], beam: int = 4, weight: float = 1.0) -> Automaton:
    """``weight`` scales the automaton's part of the message. A step looks at all pairs of states of each automaton kept."""
    sample = [tuple(w) for w in words]
    moves = {(p, a): q for p, a, q in prefix_automaton(sample).arcs}
    arcs, stops = Counter(), Counter()
    for w in sample:
        at = 0
        for a in w:
            arcs[at, a, moves[at, a]] += 1
            at = moves[at, a]
        stops[at] += 1
    best = _Merging(arcs, stops, weight)
    kept = [best]
    while kept:
        options = []
        for k, one in enumerate(kept):
            for i, keep in enumerate(one.states):
                options += [(cost, k, keep, gone) for gone in one.states[i + 1 :] if (cost := one.cost_of(keep, gone)) < one.cost - 1e-9]
        following: dict = {}
        for _, k, keep, gone in sorted(options):
            new = kept[k].merged(keep, gone)
            following.setdefault((frozenset(new.arcs), frozenset(new.stops)), new)
            if len(following) == beam:
                break
        kept = list(following.values())
        if kept and kept[0].cost < best.cost:
            best = kept[0]
    number = {q: k for k, q in enumerate(best.states)}
    return Automaton(len(number), frozenset((number[p], a, number[q]) for p, a, q in best.arcs), frozenset({number[0]}), frozenset(number[q] for q in best.stops))


def infer_mml_swept(words: Iterable[Word], weights: tuple[float, ...] = (0.5, 1.0, 2.0), beam: int = 4) -> Automaton:
    """The automaton of the sweep with the shortest message under equal weights."""
    sample = [tuple(w) for w in words]

    def length(m: Automaton) -> float:
        moves = m.moves()
        arcs, stops = Counter({arc: 0 for arc in m.arcs}), Counter()
        for w in sample:
            at = next(iter(m.initial))
            for a in w:
                q = min(moves[at, a])
                arcs[at, a, q] += 1
                at = q
            stops[at] += 1
        return _coded(m.n_states, Counter({k: n for k, n in arcs.items()}), stops, 1.0)

    def total(m: Automaton) -> float:
        try:
            return length(m)
        except ValueError:
            return math.inf

    return min((infer_mml(sample, beam, w) for w in weights), key=total)
