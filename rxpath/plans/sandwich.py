"""Planning: bounded · closed · bounded splits, alternatives, and the choice of method."""

from __future__ import annotations

from dataclasses import dataclass

from .automaton import compile_dfa, is_closed
from .regex import EMPTY, Rx, cat, closed_form, is_bounded, label_set_star, parse_regex, reverse


@dataclass(frozen=True)
class Sandwich:
    pre: Rx
    core: Rx
    suf: Rx

    def reversed(self) -> Sandwich:
        return Sandwich(reverse(self.suf), reverse(self.core), reverse(self.pre))


def closed(rx: Rx) -> bool:
    return closed_form(rx) or is_closed(compile_dfa(rx))


def split_sandwich(rx: Rx) -> Sandwich | None:
    """The split with the widest closed core; None if there is none. A bounded expression has an empty core."""
    if closed(rx):
        return Sandwich(EMPTY, rx, EMPTY)
    if is_bounded(rx):
        return Sandwich(rx, EMPTY, EMPTY)
    parts = rx.parts if rx.kind == "cat" else (rx,)
    n = len(parts)
    for width in range(n, 0, -1):
        for i in range(n - width + 1):
            pre, core, suf = cat(*parts[:i]), cat(*parts[i : i + width]), cat(*parts[i + width :])
            if is_bounded(pre) and is_bounded(suf) and closed(core):
                return Sandwich(pre, core, suf)
    return None


def plan(rx: Rx) -> list[Sandwich] | None:
    """The sandwiches whose union is rx; None: only exhaustive search is left."""
    whole = split_sandwich(rx)
    if whole:
        return [whole]
    if rx.kind != "alt":
        return None
    parts = [split_sandwich(p) for p in rx.parts]
    return None if None in parts else parts


def classify(text: str) -> tuple[bool, bool]:
    """(label-set star only, union of sandwiches) of an expression."""
    rx = parse_regex(text)
    return label_set_star(rx), plan(rx) is not None


def explain_query(text: str) -> str:
    """The method chosen for an expression, in a line."""
    found = plan(parse_regex(text))
    if found is None:
        return "exhaustive search with a budget"
    kind = lambda s: "visit-once" if s.pre == s.suf == EMPTY else "bounded joins" if s.core == EMPTY else "sandwich framework over visit-once"
    return " | ".join(f"{kind(s)}: pre={s.pre} core={s.core} suf={s.suf}" for s in found)
