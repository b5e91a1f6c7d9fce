"""Graphs that fit a broadcast, held as arrays, and the steps of the method on them inside one task.

A graph whose moves are few enough (their number is counted first) is gathered once, and each query
on it is then one task: many exemplars run side by side, and none waits for a job a hop. Larger graphs
are worked on as frames, a query over all executors. Both ways give the same paths, walks, candidates
and draws; tests hold them against each other.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass, replace

import numpy as np

from path_by_example.functions.draws import uniform_array
from path_by_example.operators.automaton import Automaton

#: Rows a frontier may have before it is worked on in parts, and draws made at once.
FRONTIER_ROWS = 1 << 19


def _spread(start: np.ndarray, nodes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each of the nodes all places of its rows: (which of ``nodes``, place)."""
    n = start[nodes + 1] - start[nodes]
    which = np.repeat(np.arange(len(nodes)), n)
    place = np.arange(len(which)) - np.repeat(np.cumsum(n) - n, n) + start[nodes][which]
    return which, place


def _distinct(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Distinct pairs, one row each."""
    order = np.lexsort((b, a))
    a, b = a[order], b[order]
    new = np.ones(len(a), bool)
    new[1:] = (a[1:] != a[:-1]) | (b[1:] != b[:-1])
    return np.column_stack([a[new], b[new]])


def letter_arcs(m: Automaton, letters: list[tuple[str, ...]]) -> list[tuple[int, int, int]]:
    """(q, letter, q2): the states that each (state, letter) leads to."""
    moves, arcs = m.moves(), []
    for k, word in enumerate(letters):
        for q in range(m.n_states):
            reached = {q}
            for a in word:
                reached = set().union(*(moves.get((x, a), ()) for x in reached))
            arcs += [(q, k, q2) for q2 in sorted(reached)]
    return arcs


class Beyond(Exception):
    """A step needs moves that were not gathered."""


@dataclass
class CompactGraph:
    """Moves in order of (source, target, letter) and, for reading backward, of (target, source, letter).

    A letter is the number of what one move appends to a word. ``known`` is of the surroundings of one source:
    whether all moves out of a node are held. A step out of another node raises ``Beyond``.
    """

    ids: np.ndarray
    letters: list[tuple[str, ...]]
    out_start: np.ndarray
    out_dst: np.ndarray
    out_letter: np.ndarray
    in_start: np.ndarray
    in_src: np.ndarray
    in_letter: np.ndarray
    known: np.ndarray | None = None

    @staticmethod
    def of(src: np.ndarray, dst: np.ndarray, letter: np.ndarray, letters: list[tuple[str, ...]], more: tuple[int, ...] = ()) -> CompactGraph:
        """``more``: nodes that no move given touches."""
        # places are narrow and one order is held at a time: the driver builds this beside Spark, within its memory
        letter = letter.astype(np.int32, copy=False)
        ids = np.union1d(np.unique(src), np.unique(dst))
        if more:
            ids = np.union1d(ids, np.array(more, np.int64))
        a, b = np.searchsorted(ids, src).astype(np.int32), np.searchsorted(ids, dst).astype(np.int32)
        bounds = np.arange(len(ids) + 1, dtype=np.int32)

        def ordered(first: np.ndarray, second: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
            order = np.lexsort((letter, second, first))
            return np.searchsorted(first[order], bounds), second[order], letter[order]

        return CompactGraph(ids, letters, *ordered(a, b), *ordered(b, a))

    @staticmethod
    def surroundings(src: np.ndarray, dst: np.ndarray, letter: np.ndarray, letters: list[tuple[str, ...]], s: int, most: int | None, more: tuple[int, ...]) -> CompactGraph:
        """Of a source s: the moves out of all nodes less than ``most`` moves from it, or, where that is None, of all it reaches."""
        part = CompactGraph.of(src, dst, letter, letters, more)
        far = part.hops(np.array([part.index(s)])) if part.index(s) >= 0 else np.zeros(part.n, np.int32)
        return replace(part, known=np.ones(part.n, bool) if most is None else (far >= 0) & (far < most))

    @property
    def n(self) -> int:
        return len(self.ids)

    def _held(self, nodes: np.ndarray) -> None:
        if self.known is not None and not self.known[nodes].all():
            raise Beyond

    def index(self, node: int) -> int:
        """The place of a node; -1 where no move touches it."""
        k = int(np.searchsorted(self.ids, node))
        return k if k < self.n and self.ids[k] == node else -1

    # -- hops ------------------------------------------------------------------------------------

    def hops(self, seeds: np.ndarray, most: int | None = None, direction: str = "out") -> np.ndarray:
        """Least number of moves from any seed, by node; -1 where there is none within ``most``."""
        if self.known is not None and direction != "out":
            raise ValueError("the surroundings of a source hold no moves backward")
        far = np.full(self.n, -1, np.int32)
        far[seeds] = 0
        now, hop = np.unique(seeds), 0
        while len(now) and (most is None or hop < most):
            ahead = []
            self._held(now)
            if direction in ("out", "both"):
                ahead.append(self.out_dst[_spread(self.out_start, now)[1]])
            if direction in ("in", "both"):
                ahead.append(self.in_src[_spread(self.in_start, now)[1]])
            now = np.unique(np.concatenate(ahead))
            now = now[far[now] < 0]
            hop += 1
            far[now] = hop
        return far

    def around(self, s: int, most: int) -> tuple[CompactGraph, int]:
        """The moves that paths of at most ``most`` moves from s can take, and the place of s among them."""
        far = self.hops(np.array([s]), most)
        inner = np.flatnonzero((far >= 0) & (far < most))
        which, place = _spread(self.out_start, inner)
        if not len(place):
            return (self if self.known is None else replace(self, known=None)), s
        part = CompactGraph.of(self.ids[inner[which]], self.ids[self.out_dst[place]], self.out_letter[place], self.letters)
        return part, part.index(int(self.ids[s]))

    # -- paths -----------------------------------------------------------------------------------

    def paths(self, s: int, most: int, to_go: np.ndarray | None = None, step: np.ndarray | None = None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """All simple paths from s of 1 .. most moves, in parts: (nodes, letters, state), one row a path.

        ``to_go``: moves left to a target; paths that can't reach it in time are not begun. ``step``: a
        deterministic automaton's table (state, letter) -> state, the last row being the dead state.
        """
        if s < 0:  # no move touches the node
            return
        zero = np.zeros((1, 0), np.int32)
        todo = [(np.full((1, 1), s, np.int32), zero, np.zeros(1, np.int32))]
        while todo:
            nodes, letters, state = todo.pop()
            length = letters.shape[1] + 1
            which, place = _spread(self.out_start, nodes[:, -1].astype(np.int64))
            dst = self.out_dst[place]
            good = np.ones(len(dst), bool) if to_go is None else (to_go[dst] >= 0) & (length + to_go[dst] <= most)
            for k in range(length):
                good &= nodes[which, k] != dst
            which, dst, letter = which[good], dst[good], self.out_letter[place[good]]
            if not len(dst):
                continue
            nodes = np.column_stack([nodes[which], dst])
            letters = np.column_stack([letters[which], letter])
            state = state[which] if step is None else step[state[which], letter]
            yield nodes, letters, state
            if length < most:
                cut = max(1, FRONTIER_ROWS // max(1, int(self.out_dst.size / max(1, self.n)) + 1))
                todo += [(nodes[a : a + cut], letters[a : a + cut], state[a : a + cut]) for a in range(0, len(dst), cut)]

    def paths_between(self, s: int, t: int, most: int) -> Iterator[tuple[list[int], tuple[str, ...]]]:
        """(node ids, word) of every simple path from s to t."""
        to_go = self.hops(np.array([t]), most, "in")
        for nodes, letters, _ in self.paths(s, most, to_go):
            here = nodes[:, -1] == t
            ids = self.ids[nodes[here]].tolist()
            yield from ((p, tuple(x for a in w for x in self.letters[a])) for p, w in zip(ids, letters[here].tolist(), strict=True))

    def table(self, m: Automaton) -> tuple[np.ndarray, np.ndarray]:
        """(step, final) of the deterministic automaton over this graph's letters; the last state is dead."""
        d = m.determinized()
        moves = {(p, a): q for p, a, q in d.arcs}
        dead = d.n_states
        step = np.full((dead + 1, max(1, len(self.letters))), dead, np.int32)
        for k, word in enumerate(self.letters):
            for q in range(dead):
                at = q
                for a in word:
                    at = moves.get((at, a), dead)
                step[q, k] = at
        final = np.zeros(dead + 1, bool)
        final[sorted(d.final)] = True
        return step, final

    def support(self, m: Automaton, s: int, most: int) -> tuple[np.ndarray, np.ndarray]:
        """Numbers of bounded simple paths, and of accepted ones, by node."""
        step, final = self.table(m)
        paths, hits = np.zeros(self.n, np.int64), np.zeros(self.n, np.int64)
        for nodes, _, state in self.paths(s, most, step=step):
            paths += np.bincount(nodes[:, -1], minlength=self.n)
            hits += np.bincount(nodes[final[state], -1], minlength=self.n)
        return paths, hits

    # -- walks -----------------------------------------------------------------------------------

    def automaton_moves(self, m: Automaton) -> tuple[np.ndarray, np.ndarray]:
        """(start, target): the states that each (state, letter) leads to."""
        size = m.n_states
        pairs = [(q * len(self.letters) + k, q2) for q, k, q2 in letter_arcs(m, self.letters)]
        pairs.sort()
        starts = np.searchsorted(np.array([p for p, _ in pairs], np.int64), np.arange(size * len(self.letters) + 1))
        return starts, np.array([q for _, q in pairs], np.int64)

    def ahead(self, now: np.ndarray, size: int, starts: np.ndarray, targets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Moves of the product from states ``now`` (node * states + q): (which of ``now``, state entered)."""
        self._held(now // size)
        which, place = _spread(self.out_start, now // size)
        row, arc = _spread(starts, (now[which] % size) * len(self.letters) + self.out_letter[place])
        return which[row], self.out_dst[place[row]].astype(np.int64) * size + targets[arc]

    def product_size(self, m: Automaton, s: int) -> int:
        """The number of states of the product that can be reached from s."""
        return self.reached_states(np.array([s * m.n_states + q for q in sorted(m.initial)], np.int64), m.n_states, *self.automaton_moves(m))

    def reached_states(self, home: np.ndarray, size: int, starts: np.ndarray, targets: np.ndarray) -> int:
        """The number of states of the product that can be reached: a mark a state, no arc is kept."""
        seen = np.zeros(self.n * size, bool)
        seen[home] = True
        now, total = home, len(home)
        part = max(1, FRONTIER_ROWS // max(1, int(self.out_dst.size / max(1, self.n)) + 1))
        while len(now):
            new = []
            for k in range(0, len(now), part):
                b = self.ahead(now[k : k + part], size, starts, targets)[1]
                b = np.unique(b[~seen[b]])
                seen[b] = True
                new.append(b)
            now = np.concatenate(new)
            total += len(now)
        return total

    def stationary(self, m: Automaton, s: int, beta: float, iters: int, tol: float, eta: float | None, rule: str) -> tuple[np.ndarray, np.ndarray, int | None]:
        """(state, mass, number of product states, None on surroundings): as the walk on frames, with its stop rules.

        Mass gets one move further a step, so each step adds the arcs of the states that the one before entered
        first. States are numbered as they are met; a walk that stops early never holds the rest of the product.
        """
        size = m.n_states
        starts, targets = self.automaton_moves(m)
        accepting = np.zeros(size, bool)
        accepting[sorted(m.final)] = True
        home = np.array([s * size + q for q in sorted(m.initial)], np.int64)
        states, order = home, np.arange(len(home))  # by number; numbers in order of the states
        a, b = np.zeros(0, np.int64), np.zeros(0, np.int64)
        now, newest = np.full(len(home), 1.0 / len(home)), len(home)
        mark, same = None, 0
        for _ in range(iters):
            if newest:
                fresh = states[len(states) - newest :]
                which, entered = self.ahead(fresh, size, starts, targets)
                goes_on = which[~accepting[entered % size]] if rule == "literal" else which
                dead = np.ones(newest, bool)
                dead[goes_on] = False
                final = accepting[fresh % size]
                stuck = np.ones(newest, bool)
                stuck[which] = False
                back = np.flatnonzero((final & dead if rule == "both" else final | dead) | stuck)
                arcs = _distinct(np.concatenate([which, np.repeat(back, len(home))]), np.concatenate([entered, np.tile(home, len(back))]))
                first = len(states) - newest
                known = states[order]
                unmet = np.setdiff1d(arcs[:, 1], known)
                newest = len(unmet)
                order = np.insert(order, np.searchsorted(known, unmet), np.arange(len(states), len(states) + newest))
                states = np.concatenate([states, unmet])
                a = np.concatenate([a, arcs[:, 0] + first])
                b = np.concatenate([b, order[np.searchsorted(states[order], arcs[:, 1])]])
                degree = np.bincount(a, minlength=len(states))
                now = np.concatenate([now, np.zeros(newest)])
            start = np.zeros(len(states))
            start[: len(home)] = 1.0 / len(home)
            flow = np.bincount(b, now[a] / degree[a], len(states)) if len(a) else np.zeros(len(states))
            following = (1 - beta) * flow + start * beta
            change = np.abs(following - now).sum()
            now = following
            if tol > 0 and change < tol:
                break
            if eta is not None:
                found = self.hubs(self.centrality(states, now, size), s, eta).tobytes()
                same = same + 1 if found == mark else 0
                mark = found
                if same >= 2:
                    break
        return states[order], now[order], self.reached_states(home, size, starts, targets) if self.known is None else None

    def centrality(self, states: np.ndarray, mass: np.ndarray, size: int) -> np.ndarray:
        return np.bincount(states // size, mass, self.n)

    def hubs(self, phi: np.ndarray, s: int, eta: float) -> np.ndarray:
        some = phi >= eta
        some[s] = False
        return np.flatnonzero(some)


class Draws:
    """Uniform draws of bounded paths to nodes: backward walks in proportion to forward walk counts."""

    def __init__(self, g: CompactGraph, s: int, most: int):
        self.g, self.s, self.most = g, s, most
        self.target = np.repeat(np.arange(g.n), np.diff(g.in_start))
        counts = [np.zeros(g.n)]
        if s >= 0:
            counts[0][s] = 1.0
        self.before = []
        for _ in range(most):
            weight = counts[-1][g.in_src]
            weight[self.target == s] = 0.0
            total = np.bincount(self.target, weight, g.n)
            share = np.divide(weight, total[self.target], out=np.zeros_like(weight), where=total[self.target] > 0)
            self.before.append(np.concatenate([[0.0], np.cumsum(share)]))
            counts.append(total)
        self.by_length = np.column_stack(counts[1:]) if most else np.zeros((g.n, 0))
        self.bound = self.by_length.sum(axis=1)

    def draw(self, nodes: np.ndarray, z: int, turn: int, seed: int, step: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """Parts of (draw's node, ok, state, path): z tries a node; a rejected walk has met a node twice."""
        g, ids = self.g, self.g.ids
        per = max(1, FRONTIER_ROWS // max(1, z))
        lengths = np.cumsum(self.by_length, axis=1)
        for k in range(0, len(nodes), per):
            v = np.repeat(nodes[k : k + per], z)
            n = np.tile(np.arange(1, z + 1), len(v) // z)
            key = lambda rows, step_number, v=v, n=n: uniform_array(seed, turn, ids[v[rows]], n[rows], step_number)
            every = np.arange(len(v))
            level = key(every, 0) * self.bound[v]
            r = (lengths[v] <= level[:, None]).sum(axis=1) + 1
            r = np.minimum(r, self.most)
            full = r.copy()
            path = np.full((len(v), self.most + 1), -1, np.int32)
            letters = np.full((len(v), self.most), -1, np.int32)
            path[every, r] = v
            ok = np.ones(len(v), bool)
            for _ in range(self.most):
                on = np.flatnonzero(ok & (r > 0))
                if not len(on):
                    break
                x, rest = path[on, r[on]].astype(np.int64), r[on]
                u = key(on, full[on] - rest + 1)
                place = np.empty(len(on), np.int64)
                for length in np.unique(rest):
                    here = rest == length
                    sums = self.before[length - 1]
                    first, end = sums[g.in_start[x[here]]], sums[g.in_start[x[here] + 1]]
                    place[here] = np.searchsorted(sums, first + u[here] * (end - first), side="right") - 1
                back = g.in_src[place]
                letters[on, rest - 1] = g.in_letter[place]
                ok[on] = ~(path[on] == back[:, None]).any(axis=1)
                path[on, rest - 1] = back
                r[on] -= 1
            state = np.zeros(len(v), np.int32)
            for j in range(self.most):
                on = ok & (j < full)
                state[on] = step[state[on], letters[on, j]]
            yield v, ok, state, path


class HashDraws:
    """The z paths of every node with the smallest hashes, out of all."""

    def __init__(self, g: CompactGraph, s: int, most: int):
        self.g = g
        self.nodes: list[tuple[int, ...]] = []
        self.words: list[tuple[int, ...]] = []
        for nodes, letters, _ in g.paths(s, most):
            self.nodes += map(tuple, nodes.tolist())
            self.words += map(tuple, letters.tolist())
        self.text = ["/".join(map(str, g.ids[list(p)])) for p in self.nodes]
        self.by_node: dict[int, list[int]] = {}
        for k, p in enumerate(self.nodes):
            self.by_node.setdefault(p[-1], []).append(k)
        self.bound = np.zeros(g.n)
        for v, some in self.by_node.items():
            self.bound[v] = len(some)

    def draw(self, nodes: np.ndarray, z: int, turn: int, seed: int, step: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        for v in nodes.tolist():
            key = lambda k: (hashlib.md5(f"{seed}|{turn}|{self.text[k]}".encode()).hexdigest(), self.text[k])
            some = sorted(self.by_node.get(v, []), key=key)[:z]
            state = []
            for k in some:
                at = 0
                for a in self.words[k]:
                    at = step[at, a]
                state.append(at)
            most = max((len(self.nodes[k]) for k in some), default=1)
            path = np.array([(*self.nodes[k], *[-1] * (most - len(self.nodes[k]))) for k in some], np.int32).reshape(len(some), most)
            yield np.full(len(some), v), np.ones(len(some), bool), np.array(state, np.int32), path


DRAWS = {"walk_count": Draws, "hash": HashDraws}
