"""Automata against Python's re on all short words; closedness against deletion by brute force."""

import itertools
import re

import pytest

from rxpath.plans.automaton import compile_dfa, is_closed
from rxpath.plans.regex import parse_regex
from rxpath.plans.sandwich import classify, plan, split_sandwich
from rxpath.workload import LOG_CLASSES, random_sandwich

TEXTS = ["a*", "a·b*", "(a+b)*", "a*·b*·c", "a·b·c", "(a·b)*", "ε+a+b", "a?b+", "(a+b)*·c·a*", "a{1,3}·b", "(ε+a)·a*", "a*·b·a*"]


def as_python(e):
    if e.kind == "empty":
        return ""
    if e.kind == "letter":
        return e.label
    inner = [as_python(p) for p in e.parts]
    return "".join(inner) if e.kind == "cat" else f"(?:{'|'.join(inner)})" + "*" * (e.kind == "star")


@pytest.mark.parametrize("text", TEXTS)
def test_words_and_closedness(text):
    rx = parse_regex(text)
    pattern, dfa = re.compile(as_python(rx) + r"\Z"), compile_dfa(rx)
    words = ["".join(w) for n in range(7) for w in itertools.product("abc", repeat=n)]
    language = {w for w in words if dfa.accepts(w)}
    assert language == {w for w in words if pattern.match(w)}
    assert is_closed(dfa) == all(w[:i] + w[i + 1 :] in language for w in language for i in range(len(w)))


def test_log_classes():
    assert all(classify(t) == (a, b) for t, _, a, b in LOG_CLASSES)


def test_split():
    s = split_sandwich(parse_regex("0*·1*·1"))
    assert (str(s.pre), str(s.suf)) == ("ε", "1")
    assert plan(parse_regex("(a·b)*")) is None
    assert len(plan(parse_regex("a·b*·c + c·a*"))) == 2
    assert all(plan(parse_regex(random_sandwich(["a", "b", "c", "d"], i))) for i in range(50))
