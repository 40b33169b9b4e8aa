"""Expressions over edge labels: parsing and the syntactic classes."""

from __future__ import annotations

import re
from dataclasses import dataclass

_TOKEN = re.compile(r"\s*(\^?[A-Za-z0-9_]+|\{\d+(?:,\d*)?\}|[()*?+|.·∘ε])")


@dataclass(frozen=True)
class Rx:
    """kind: empty word, letter, cat, alt or star."""

    kind: str
    parts: tuple[Rx, ...] = ()
    label: str = ""

    def __str__(self) -> str:
        if self.kind == "empty":
            return "ε"
        if self.kind == "letter":
            return self.label
        if self.kind == "star":
            return f"({self.parts[0]})*"
        return "(" + ("·" if self.kind == "cat" else "+").join(map(str, self.parts)) + ")"


EMPTY = Rx("empty")


def letter(label: str) -> Rx:
    return Rx("letter", label=label)


def cat(*parts: Rx) -> Rx:
    flat = [q for p in parts for q in (p.parts if p.kind == "cat" else (p,)) if q != EMPTY]
    return EMPTY if not flat else flat[0] if len(flat) == 1 else Rx("cat", tuple(flat))


def alt(*parts: Rx) -> Rx:
    flat = list(dict.fromkeys(q for p in parts for q in (p.parts if p.kind == "alt" else (p,))))
    return flat[0] if len(flat) == 1 else Rx("alt", tuple(flat))


def star(part: Rx) -> Rx:
    return EMPTY if part == EMPTY else part if part.kind == "star" else Rx("star", (part,))


def parse_regex(text: str, alphabet: tuple[str, ...] = ()) -> Rx:
    """`a·b*`, `(a+b)*`, `a?`, `a+` (postfix where no operand follows), `a{1,3}`, `ε`, `^a` (inverse label), `.` (any of alphabet)."""
    tokens, at = [], 0
    while at < len(text.rstrip()):
        m = _TOKEN.match(text, at)
        if not m:
            raise ValueError(f"cannot read {text[at:]!r} in {text!r}")
        tokens.append(m[1])
        at = m.end()
    pos = 0

    def peek(k: int = 0) -> str:
        return tokens[pos + k] if pos + k < len(tokens) else ""

    def operand(t: str) -> bool:
        return bool(t) and (t[0] in "(^.ε" or t[0].isalnum() or t[0] == "_")

    def union() -> Rx:
        nonlocal pos
        parts = [sequence()]
        while peek() in ("+", "|"):
            pos += 1
            parts.append(sequence())
        return alt(*parts)

    def sequence() -> Rx:
        nonlocal pos
        parts = [repeated()]
        while peek() in ("·", "∘") or operand(peek()):
            pos += peek() in ("·", "∘")
            parts.append(repeated())
        return cat(*parts)

    def repeated() -> Rx:
        nonlocal pos
        out = atom()
        while True:
            t = peek()
            if t == "*":
                out = star(out)
            elif t == "?":
                out = alt(EMPTY, out)
            elif t == "+" and not operand(peek(1)):
                out = cat(out, star(out))
            elif t.startswith("{"):
                low, _, high = t[1:-1].partition(",")
                most = int(high) if high else int(low)
                tail = star(out) if "," in t and not high else EMPTY
                steps = [cat(*[out] * n, tail) for n in range(int(low), max(int(low), most) + 1)]
                out = alt(*steps)
            else:
                return out
            pos += 1

    def atom() -> Rx:
        nonlocal pos
        t = peek()
        pos += 1
        if t == "(":
            out = union()
            if peek() != ")":
                raise ValueError(f"missing ) in {text!r}")
            pos += 1
            return out
        if t == "ε":
            return EMPTY
        if t == ".":
            return alt(*map(letter, alphabet))
        if not operand(t):
            raise ValueError(f"operand expected before {t!r} in {text!r}")
        return letter(t)

    if not tokens:
        return EMPTY
    out = union()
    if pos != len(tokens):
        raise ValueError(f"cannot read {tokens[pos]!r} in {text!r}")
    return out


def _parts_of(rx: Rx, kind: str) -> tuple[Rx, ...]:
    return rx.parts if rx.kind == kind else (rx,)


def simplify(rx: Rx) -> Rx:
    """The same language with common first and last factors of alternatives taken out, and stars without inner ε or stars."""
    parts = tuple(map(simplify, rx.parts))
    if rx.kind == "cat":
        merged: list[Rx] = []
        for p in _parts_of(cat(*parts), "cat"):
            if not (merged and p.kind == "star" and merged[-1] == p):  # a*·a* is a*
                merged.append(p)
        return cat(*merged)
    if rx.kind == "star":
        inner = [q.parts[0] if q.kind == "star" else q for q in (parts[0].parts if parts[0].kind == "alt" else parts)]
        inner = [q for q in inner if q != EMPTY]
        return star(alt(*inner)) if inner else EMPTY
    if rx.kind != "alt":
        return rx
    for take, rest in ((lambda q: q[0], lambda q: q[1:]), (lambda q: q[-1], lambda q: q[:-1])):
        groups: dict[Rx, list[Rx]] = {}
        for p in _parts_of(alt(*parts), "alt"):
            factors = p.parts if p.kind == "cat" else (p,)
            groups.setdefault(take(factors), []).append(cat(*rest(factors)))
        first = rest((1, 2)) == (2,)
        parts = tuple((cat(k, alt(*v)) if first else cat(alt(*v), k)) if len(v) > 1 else cat(k, v[0]) if first else cat(v[0], k) for k, v in groups.items())
    return alt(*parts)


def labels_of(rx: Rx) -> set[str]:
    return {rx.label} if rx.kind == "letter" else set().union(*map(labels_of, rx.parts)) if rx.parts else set()


def is_bounded(rx: Rx) -> bool:
    """No star: a finite language."""
    return rx.kind != "star" and all(map(is_bounded, rx.parts))


def nullable(rx: Rx) -> bool:
    if rx.kind == "cat":
        return all(map(nullable, rx.parts))
    return rx.kind in ("empty", "star") or rx.kind == "alt" and any(map(nullable, rx.parts))


def longest_word(rx: Rx) -> int:
    """Length of the longest word of a bounded expression."""
    if rx.kind in ("empty", "letter"):
        return int(rx.kind == "letter")
    return (sum if rx.kind == "cat" else max)(map(longest_word, rx.parts))


def word_length(rx: Rx) -> int | None:
    """The length that all words of an expression have; None if they differ, or its form does not tell."""
    if rx.kind in ("empty", "letter"):
        return int(rx.kind == "letter")
    each = [word_length(p) for p in rx.parts]
    if rx.kind not in ("cat", "alt") or None in each:
        return None
    if rx.kind == "cat":
        return sum(each)
    return each[0] if len(set(each)) == 1 else None


def closed_form(rx: Rx) -> bool:
    """Closed by its form alone: stars of letter sets, their concatenations, optional letters."""
    if rx.kind == "star":
        p = rx.parts[0]
        return p.kind == "letter" or p.kind == "alt" and all(q.kind in ("letter", "empty") for q in p.parts)
    if rx.kind == "cat":
        return all(map(closed_form, rx.parts))
    if rx.kind == "alt":
        return any(map(nullable, rx.parts)) and all(q.kind in ("empty", "letter") or closed_form(q) for q in rx.parts)
    return rx.kind == "empty"


def label_set_star(rx: Rx) -> bool:
    """`(l1+…+lk)*` alone."""
    return rx.kind == "star" and closed_form(rx)


def reverse(rx: Rx) -> Rx:
    if rx.kind == "cat":
        return cat(*map(reverse, rx.parts[::-1]))
    if rx.kind in ("alt", "star"):
        return Rx(rx.kind, tuple(map(reverse, rx.parts)))
    return rx
