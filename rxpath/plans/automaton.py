"""Minimal deterministic automata of expressions, and tests on their languages."""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache

from .regex import Rx, labels_of


@dataclass(frozen=True)
class Dfa:
    """A trim automaton: every state is reachable and can still accept. State 0 starts."""

    states: int
    finals: frozenset[int]
    moves: tuple[tuple[int, str, int], ...]

    def step(self) -> dict[tuple[int, str], int]:
        return {(a, x): b for a, x, b in self.moves}

    def accepts(self, word) -> bool:
        at, step = 0, self.step()
        for x in word:
            at = step.get((at, x), -1)
            if at < 0:
                return False
        return at in self.finals


def _positions(rx: Rx):
    """Position automaton: letters numbered from the left, with first, last and follow sets."""
    labels: list[str] = []
    follow: dict[int, set[int]] = {}

    def walk(e: Rx) -> tuple[bool, set[int], set[int]]:
        if e.kind == "empty":
            return True, set(), set()
        if e.kind == "letter":
            labels.append(e.label)
            p = len(labels)
            follow[p] = set()
            return False, {p}, {p}
        sides = [walk(q) for q in e.parts]
        if e.kind == "alt":
            return any(s[0] for s in sides), set().union(*(s[1] for s in sides)), set().union(*(s[2] for s in sides))
        if e.kind == "star":
            _, first, last = sides[0]
            for p in last:
                follow[p] |= first
            return True, first, last
        null, first, last = True, set(), set()
        for n, f, l in sides:  # noqa: E741
            for p in last:
                follow[p] |= f
            first |= f if null else set()
            last = l | (last if n else set())
            null &= n
        return null, first, last

    null, first, last = walk(rx)
    return labels, null, first, last, follow


@lru_cache(maxsize=4096)
def compile_dfa(rx: Rx) -> Dfa:
    labels, null, first, last, follow = _positions(rx)
    letters = sorted(labels_of(rx))
    start = frozenset([0])
    after = lambda s, x: frozenset(q for p in s for q in (first if p == 0 else follow[p]) if labels[q - 1] == x)
    states, todo, moves = {start: 0}, [start], {}
    while todo:
        s = todo.pop()
        for x in letters:
            if t := after(s, x):
                if t not in states:
                    states[t] = len(states)
                    todo.append(t)
                moves[states[s], x] = states[t]
    finals = {i for s, i in states.items() if s & last or (0 in s and null)}
    # merge states of equal futures, refining until the classes stand still
    group = {i: int(i in finals) for i in states.values()}
    while True:
        key = {i: (group[i], tuple(group.get(moves.get((i, x), -1), -1) for x in letters)) for i in group}
        names = {k: n for n, k in enumerate(dict.fromkeys(key[i] for i in sorted(key)))}
        fresh = {i: names[key[i]] for i in key}
        if len(set(fresh.values())) == len(set(group.values())):
            break
        group = fresh
    order: dict[int, int] = {}
    for i in sorted(fresh):
        order.setdefault(fresh[i], len(order))
    return Dfa(len(order), frozenset(order[fresh[i]] for i in finals), tuple(sorted({(order[fresh[a]], x, order[fresh[b]]) for (a, x), b in moves.items()})))


def includes(dfa: Dfa, big: int, small: int) -> bool:
    """Whether every word accepted from `small` is accepted from `big`."""
    step, letters = dfa.step(), sorted({x for _, x, _ in dfa.moves})
    seen, todo = {(big, small)}, [(big, small)]
    while todo:
        a, b = todo.pop()
        if b in dfa.finals and a not in dfa.finals:
            return False
        for x in letters:
            if (b, x) in step:
                pair = (step.get((a, x), -1), step[b, x])
                if pair not in seen:
                    seen.add(pair)
                    todo.append(pair)
    return True


def is_closed(dfa: Dfa) -> bool:
    """Whether the language keeps every word when any letters are dropped: after a letter nothing new is accepted."""
    return bool(dfa.states) and 0 in dfa.finals and all(includes(dfa, a, b) for a, _, b in dfa.moves)
