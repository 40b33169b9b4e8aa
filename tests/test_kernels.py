"""Enumeration kernels against each other on random product graphs, and the cases that once lost paths."""

import random
import time
from collections import defaultdict

import pytest

from rxpath.operators.kernels import Search
from rxpath.plans.automaton import compile_dfa
from rxpath.plans.regex import parse_regex

FIG1 = [(0, "0", 1), (0, "0", 2), (1, "0", 2), (2, "0", 1), (2, "0", 3), (3, "0", 1), (1, "1", 7), (3, "1", 4), (3, "1", 5), (4, "1", 1), (5, "1", 4), (5, "1", 6)]


def product(edges, text, goal):
    dfa = compile_dfa(parse_regex(text))
    back, live = defaultdict(set), {(goal, a) for a in dfa.finals}
    all_moves = [((u, a), (x, v, b)) for u, x, v in edges for a, y, b in dfa.moves if x == y]
    for s, (_, v, b) in all_moves:
        back[v, b].add(s)
    todo = list(live)
    while todo:
        for s in back[todo.pop()]:
            if s not in live:
                live.add(s)
                todo.append(s)
    adj = defaultdict(list)
    for s, (x, v, b) in sorted(all_moves, key=str):
        if s in live and (v, b) in live:
            adj[s].append((x, v, b))
    return dict(adj), dfa.finals


def paths(edges, text, a, b, method, **more):
    adj, finals = product(edges, text, b)
    s = Search(adj, a, b, finals, **more)
    found = [(tuple(v), tuple(w)) for v, w in s.run(method)]
    assert len(found) == len(set(found))
    return set(found), s.visits


def test_figure_and_negative_control():
    assert len(paths(FIG1, "0*·1*", 0, 7, "block")[0]) == 5
    assert len(paths(FIG1, "0*·1*", 0, 7, "block_by_state")[0]) == 3  # waiting by state loses two
    assert {p for p, _ in paths(FIG1, "0*·1*", 0, 6, "block")[0]} == {(0, 2, 3, 5, 6), (0, 1, 2, 3, 5, 6)}


def test_trap_is_searched_once():
    rows = [(0, "0", 1)] + [(1, "0", i) for i in range(2, 10)] + [(i, "0", j) for i in range(2, 9) for j in (*range(2, 9), 1, 9) if i != j]
    rows += [(a, "1", b) for a, b in zip([1, 10, 11, 12, 13, 14], [10, 11, 12, 13, 14, 15], strict=True)]
    found, visits = paths(rows, "0*·1*", 0, 15, "block")
    assert len(found) == 1
    assert visits * 100 < paths(rows, "0*·1*", 0, 15, "exhaustive")[1]


@pytest.mark.parametrize("text", ["a*", "(a+b)*", "a*·b*", "(ε+a)·a*", "a*·b*·c*"])
def test_methods_agree(text):
    r = random.Random(text)
    for _ in range(300):
        n = r.randint(3, 7)
        edges = sorted({(u, r.choice("abc"), v) for u, v in ((r.randrange(n), r.randrange(n)) for _ in range(r.randint(4, 24))) if u != v})
        want = paths(edges, text, 0, n - 1, "exhaustive")[0]
        for method in ("conflict", "conflict_static", "block", "deviation"):
            assert paths(edges, text, 0, n - 1, method)[0] == want


@pytest.mark.parametrize("text", ["a*", "(a+b)*", "a*·b*", "(a·b)*", "a·(b·a)*·b*"])
def test_learnt_conflicts_lose_nothing(text):
    """Conflict sets learnt on the way, on any expression and under hop caps; they enter no more states than plain search."""
    r = random.Random(text + "learn")
    fewer = 0
    for _ in range(400):
        n = r.randint(4, 8)
        edges = sorted({(u, r.choice("ab"), v) for u, v in ((r.randrange(n), r.randrange(n)) for _ in range(r.randint(6, 30))) if u != v})
        for cap in (None, 3):
            want, plain = paths(edges, text, 0, n - 1, "exhaustive", max_hops=cap)
            got, visits = paths(edges, text, 0, n - 1, "conflict", max_hops=cap)
            assert got == want and visits <= plain
            fewer += visits < plain
    assert fewer


def test_answers_come_in_order():
    """Kernels list paths by the first (vertex, label) in which they differ, so a limit keeps the same ones in all of them."""
    r = random.Random(5)
    for _ in range(200):
        n = r.randint(4, 7)
        edges = sorted({(u, r.choice("ab"), v) for u, v in ((r.randrange(n), r.randrange(n)) for _ in range(20)) if u != v})
        adj, finals = product(edges, "a*·b*", n - 1)
        for nxt in adj.values():
            nxt.sort(key=lambda e: (e[1], e[0], e[2]))
        for method in ("exhaustive", "conflict", "block"):
            found = Search(adj, 0, n - 1, finals).run(method)
            assert found == sorted(found, key=lambda x: list(zip(x[0][1:], x[1], strict=True)))
            assert Search(adj, 0, n - 1, finals, limit=2).run(method) == found[:2]


@pytest.mark.parametrize("text", ["a*", "(a+b)*", "a*·b*"])
def test_certified_kernel(text):
    """Only states with a way on are entered: the answers of exhaustive search, in its order, also under hop caps."""
    r = random.Random(text + "certified")
    for _ in range(300):
        n = r.randint(3, 8)
        edges = sorted({(u, r.choice("ab"), v) for u, v in ((r.randrange(n), r.randrange(n)) for _ in range(r.randint(4, 26))) if u != v})
        adj, finals = product(edges, text, n - 1)
        for nxt in adj.values():
            nxt.sort(key=lambda e: (e[1], e[0], e[2]))
        for cap in (None, 2, 4):
            s = Search(adj, 0, n - 1, finals, max_hops=cap)
            want = Search(adj, 0, n - 1, finals, max_hops=cap).run("exhaustive")
            assert s.run("certified") == want and s.visits <= 1 + sum(len(w) for _, w in want)


@pytest.mark.parametrize("method", ["conflict", "conflict_static", "deviation", "certified"])
def test_long_lines(method):
    """Three diamonds on a line of 1,200 edges, eight answers: kernels take a line's vertices once, not once for each answer or set."""
    edges, at = [], 0
    for k in range(1200):
        edges.append((at, "a", at + 1))
        if k % 400 == 0:
            edges += [(at, "a", 10_000 + k), (10_000 + k, "a", at + 1)]
        at += 1
    adj, finals = product(edges, "a*", at)
    began = time.monotonic()
    assert len(Search(adj, 0, at, finals).run(method)) == 8
    assert time.monotonic() - began < 10


def test_statuses():
    adj, finals = product([(u, "a", v) for u in range(9) for v in range(9) if u != v], "a*", 8)
    ended = lambda **more: (lambda s: (list(s.answers("block")), s.status))(Search(adj, 0, 8, finals, **more))
    assert ended(limit=3)[1] == "limit" and len(ended(limit=3)[0]) == 3
    assert ended(budget=50)[1] == "budget" and ended(deadline=0.0)[1] == "timeout"
    assert ended()[1] == "done" and len(ended()[0]) == sum(__import__("math").perm(7, k) for k in range(8))
    held = {}
    for method in ("exhaustive", "conflict", "block"):
        s = Search(adj, 0, 8, finals)
        s.run(method)
        held[method] = s.held
    assert held["exhaustive"] <= held["conflict"] and held["exhaustive"] < held["block"]


def shared(adj, a, b, finals, method, hops):
    """All answers of a search that stops after 64 states and gives away what is left, over and over; and how many parts it took."""
    out, todo, parts = [], [([a], [], 0)], 0
    while todo:
        vertices, word, state = todo.pop()
        gone, parts = set(vertices[:-1]), parts + 1
        own = {s: [e for e in x if e[1] not in gone] for s, x in adj.items() if s[0] not in gone}
        live = None
        while live != (live := {s for s, x in own.items() if x}):
            own = {s: [e for e in x if e[1] == b or e[1:] in live] for s, x in own.items()}
        if (vertices[-1], state) not in live:
            continue
        own = {s: x for s, x in own.items() if x}
        s = Search(own, vertices[-1], b, finals, None, hops and hops - len(word), state=state, share=0.0)
        found, (more, ways) = s.run(method), s.rest() if s.status == "rest" else ([], [])
        out += [(tuple(vertices[:-1] + v), tuple(word + w)) for v, w in [*found, *more]]
        todo += [(vertices[:-1] + v, word + w, x) for v, w, x in ways]
    return sorted(out), parts


@pytest.mark.parametrize("method", ["exhaustive", "conflict", "conflict_static", "block", "certified", "deviation"])
def test_what_is_left_of_a_search(method):
    r, most = random.Random(method), 0
    for text in ("(a+b)*", "a*·b*", "(ε+a)·a*"):
        for hops in (None, 5) if method != "block" else (None,):
            edges = [(u, x, v) for u in range(8) for x in "ab" for v in range(8) if u != v and r.random() < 0.5]
            adj, finals = product(edges, text, 7)
            want = sorted(paths(edges, text, 0, 7, "exhaustive", max_hops=hops)[0])
            got, parts = shared(adj, 0, 7, finals, method, hops)
            assert got == want
            most = max(most, parts)
    assert most > 10
