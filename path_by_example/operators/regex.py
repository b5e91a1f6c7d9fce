"""Regular expressions over labels: a small syntax, automata from expressions and back.

Syntax: a label is a bare word or is quoted in double quotes; juxtaposition or ``.`` concatenates, ``|``
is union, ``*``, ``+`` and ``?`` repeat, ``()`` is the empty word, ``!`` the empty language.
"""

from __future__ import annotations

import json
import re
from dataclasses import dataclass

from path_by_example.operators.automaton import Automaton

_TOKEN = re.compile(r'\s*(?:("(?:[^"\\]|\\.)*")|([\w:^-]+)|([|*+?().!]))')


@dataclass(frozen=True)
class Regex:
    """kind: none, empty, symbol, union, concat or star."""

    kind: str
    parts: tuple[Regex, ...] = ()
    label: str = ""

    def __str__(self) -> str:
        return _shown(self)


NONE, EMPTY = Regex("none"), Regex("empty")


def symbol(label: str) -> Regex:
    return Regex("symbol", (), label)


def union(*parts: Regex) -> Regex:
    flat: list[Regex] = []
    for p in parts:
        for x in p.parts if p.kind == "union" else (p,):
            if x.kind != "none" and x not in flat:
                flat.append(x)
    return NONE if not flat else flat[0] if len(flat) == 1 else Regex("union", tuple(flat))


def concat(*parts: Regex) -> Regex:
    flat = [x for p in parts for x in (p.parts if p.kind == "concat" else (p,)) if x.kind != "empty"]
    if any(x.kind == "none" for x in flat):
        return NONE
    return EMPTY if not flat else flat[0] if len(flat) == 1 else Regex("concat", tuple(flat))


def star(part: Regex) -> Regex:
    if part.kind in ("none", "empty"):
        return EMPTY
    return part if part.kind == "star" else Regex("star", (part,))


def parse_regex(text: str) -> Regex:
    tokens, at = [], 0
    text = text.rstrip()
    while at < len(text):
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"unexpected character at {at}: {text[at:]!r}")
        tokens.append(("label", json.loads(m[1])) if m[1] else ("label", m[2]) if m[2] else (m[3], ""))
        at = m.end()
    tokens.append(("end", ""))
    place = 0

    def alternatives() -> Regex:
        nonlocal place
        out = [sequence()]
        while tokens[place][0] == "|":
            place += 1
            out.append(sequence())
        return union(*out) if any(x.kind != "none" for x in out) else NONE

    def sequence() -> Regex:
        nonlocal place
        out = []
        while tokens[place][0] in ("label", "(", "!", "."):
            if tokens[place][0] == ".":
                place += 1
                continue
            out.append(repeated())
        return concat(*out)

    def repeated() -> Regex:
        nonlocal place
        kind, label = tokens[place]
        place += 1
        if kind == "label":
            out = symbol(label)
        elif kind == "!":
            out = NONE
        else:
            out = alternatives()
            if tokens[place][0] != ")":
                raise ValueError("a parenthesis is not closed")
            place += 1
        while tokens[place][0] in "*+?":
            out = {"*": star(out), "+": concat(out, star(out)), "?": union(EMPTY, out)}[tokens[place][0]]
            place += 1
        return out

    found = alternatives()
    if tokens[place][0] != "end":
        raise ValueError(f"unexpected {tokens[place][0]!r}")
    return found


def _shown(r: Regex, level: int = 0) -> str:
    """level 0 allows unions, 1 sequences, 2 single factors."""
    if r.kind == "none":
        return "!"
    if r.kind == "empty":
        return "()"
    if r.kind == "symbol":
        return r.label if re.fullmatch(r"[\w:^-]+", r.label) else json.dumps(r.label, ensure_ascii=False)
    if r.kind == "union":
        rest = [p for p in r.parts if p.kind != "empty"]
        if len(rest) < len(r.parts):
            return _shown(union(*rest), 2) + "?"
        text, own = " | ".join(_shown(p, 1) for p in r.parts), 0
    elif r.kind == "concat":
        out: list[str] = []
        parts = list(r.parts)
        while parts:
            p = parts.pop(0)
            if parts and parts[0] == star(p) and p.kind != "star":
                out.append(_shown(p, 2) + "+")
                parts.pop(0)
            else:
                out.append(_shown(p, 2))
        text, own = " ".join(out), 1 if len(out) > 1 else 2
    else:
        text, own = _shown(r.parts[0], 2) + "*", 2
    return text if own >= level else f"({text})"


def regex_to_automaton(r: Regex) -> Automaton:
    """One state for each symbol occurrence, besides the start."""
    labels: list[str] = []
    follow: set[tuple[int, int]] = set()

    def visit(x: Regex) -> tuple[bool, set[int], set[int]]:
        """Whether the empty word is in the language, and the first and last occurrences."""
        if x.kind in ("none", "empty"):
            return x.kind == "empty", set(), set()
        if x.kind == "symbol":
            labels.append(x.label)
            return False, {len(labels)}, {len(labels)}
        if x.kind == "star":
            _, first, last = visit(x.parts[0])
            follow.update((p, q) for p in last for q in first)
            return True, first, last
        seen = [visit(p) for p in x.parts]
        if x.kind == "union":
            return any(n for n, _, _ in seen), set().union(*(f for _, f, _ in seen)), set().union(*(e for _, _, e in seen))
        nullable, first, last = True, set(), set()
        for n, f, e in seen:
            follow.update((p, q) for p in last for q in f)
            first |= f if nullable else set()
            last = e | (last if n else set())
            nullable &= n
        return nullable, first, last

    nullable, first, last = visit(r)
    arcs = {(0, labels[q - 1], q) for q in first} | {(p, labels[q - 1], q) for p, q in follow}
    return Automaton(len(labels) + 1, frozenset(arcs), frozenset({0}), frozenset(last | ({0} if nullable else set())))


def automaton_to_regex(m: Automaton) -> Regex:
    """States leave one by one, those with the fewest arcs first; arcs carry expressions meanwhile."""
    m = m.trimmed()
    start, end = -1, -2
    arcs: dict[tuple[int, int], Regex] = {}

    def add(p: int, q: int, r: Regex) -> None:
        arcs[p, q] = union(arcs.get((p, q), NONE), r)

    for p, a, q in sorted(m.arcs):
        add(p, q, symbol(a))
    for q in m.initial:
        add(start, q, EMPTY)
    for q in m.final:
        add(q, end, EMPTY)
    left = set(range(m.n_states))
    while left:
        gone = min(left, key=lambda s: (sum(s in k for k in arcs), s))
        left.remove(gone)
        loop = star(arcs.pop((gone, gone), NONE))
        into = [(p, r) for (p, q), r in arcs.items() if q == gone]
        out = [(q, r) for (p, q), r in arcs.items() if p == gone]
        arcs = {k: r for k, r in arcs.items() if gone not in k}
        for p, before in into:
            for q, after in out:
                add(p, q, concat(before, loop, after))
    return arcs.get((start, end), NONE)
