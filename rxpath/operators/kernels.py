"""Depth-first enumeration over the product subgraph of one sub-query, without recursion.

`adj` maps a product state (v, a) to its sorted successors (label, v, b); all of them can still reach the
goal. A kernel yields (vertices, labels), in the order of (vertex, label) sequences but for `deviation`,
which yields shortest first. It counts the states it enters in `visits` and the vertices and states it holds
at most in `held`. It stops at a number of answers, of states entered or of seconds; `status` tells which.
The goal is never expanded: a simple path cannot come back to it.
"""

from __future__ import annotations

import heapq
import time
from collections import Counter, defaultdict, deque


class _Stop(Exception):
    pass


def by_vertices(adj: dict, origin: int, goal: int, finals: frozenset, chains: bool, first: frozenset = frozenset((0,))) -> tuple[dict, frozenset, list]:
    """The subgraph with one edge for all that join two vertices, so that each vertex sequence is one path.

    A state is (v, number of the set of automaton states that some word over the edges travelled leads to). A closed language
    stays closed so. chains: a vertex of one state, with one way in and one way out, is on a path only with its neighbours, so it
    can keep no other path out: it becomes part of one longer edge. The label of an edge is the vertices it passes. first: the set
    at the origin, number 0. The last of the result are the sets by their numbers.
    """
    number, out, todo = {first: 0}, {}, [(origin, first)]
    while todo:
        v, states = todo.pop()
        if (v, number[states]) in out:
            continue
        to = defaultdict(set)
        for a in states:
            for _, w, b in adj.get((v, a), ()):
                to[w].add(b)
        nxt = out[v, number[states]] = []
        for w in sorted(to):
            there = frozenset(to[w])
            nxt.append(((), w, number.setdefault(there, len(number))))
            todo.append((w, there))
    ends = frozenset(n for states, n in number.items() if states & finals)
    if not chains:
        return {s: nxt for s, nxt in out.items() if nxt}, ends, list(number)
    states, into = Counter(v for v, _ in out), Counter(w for nxt in out.values() for _, w, _ in nxt)
    inner = {s for s, nxt in out.items() if len(nxt) == 1 and s[0] not in (origin, goal) and states[s[0]] == into[s[0]] == 1}

    def whole(v, n):
        passed = []
        while (v, n) in inner:
            passed.append(v)
            _, v, n = out[v, n][0]
        return tuple(passed), v, n

    return {s: [whole(w, n) for _, w, n in nxt] for s, nxt in out.items() if nxt and s not in inner}, ends, list(number)


def spread(vertices: list, word: list) -> tuple[list, list]:
    """An answer on a subgraph of by_vertices, with the vertices that its edges pass; without labels."""
    out = vertices[:1]
    for passed, v in zip(word, vertices[1:], strict=True):
        out += passed
        out.append(v)
    return out, [None] * (len(out) - 1)


class Search:
    """state: the automaton state at the origin. share: seconds after which the search stops with the status `rest`, and `rest` tells
    what is left of it; a search with a limit, budget or deadline is not shared out."""

    def __init__(self, adj: dict, origin: int, goal: int, finals: frozenset, limit: int | None = None, max_hops: int | None = None, budget: int | None = None, deadline: float | None = None, state: int = 0, share: float | None = None):
        self.adj, self.origin, self.goal, self.finals = adj, origin, goal, finals
        self.limit, self.max_hops, self.budget, self.deadline = limit, max_hops, budget, deadline
        self.start = (origin, state)
        self.share = share if limit is None and budget is None and deadline is None else None
        self.path, self.word, self.given = [origin], [], None
        self.visits = self.held = self.kept = 0
        self.status, self.seconds = "done", 0.0

    def answers(self, method: str):
        """Yields the answers; status and seconds are set when it ends."""
        began = time.monotonic()
        self._until = None if self.deadline is None else began + self.deadline
        self._shared = None if self.share is None else began + self.share
        n = 0
        if self.origin == self.goal:
            ways = iter([([self.origin], [])] if self.start[1] in self.finals else [])
        else:
            ways = getattr(self, method)()
        try:
            for found in ways:
                if self.max_hops is not None and len(found[1]) > self.max_hops:
                    break  # only deviation comes here, shortest first
                n += 1
                yield found
                if self.limit is not None and n >= self.limit:
                    self.status = "limit"
                    break
        except _Stop as stop:
            self.status = str(stop)
        self.seconds = time.monotonic() - began

    def run(self, method: str) -> list[tuple[list, list]]:
        return list(self.answers(method))

    def _visit(self, depth: int) -> None:
        """One more state entered, with so many vertices on the path."""
        self.visits += 1
        self.held = max(self.held, depth + self.kept)
        if self.budget is not None and self.visits > self.budget:
            raise _Stop("budget")
        if self._until is not None and self.visits % 256 == 1 and time.monotonic() > self._until:
            raise _Stop("timeout")
        if self._shared is not None and self.visits % 64 == 0 and time.monotonic() > self._shared:
            raise _Stop("rest")

    def rest(self) -> tuple[list, list]:
        """(answers, ways): what a search that was stopped had still to do. A way (vertices, labels, state) is the first part of paths,
        to be searched on from its last vertex, past the others; no path begins with two of them, or was given before.

        Depth first, these are the edges after the path's own at each of its vertices, and all at the last; by deviations, the
        edges that leave the tree of the paths given."""
        tree = self.given
        if tree is None:
            tree = node = {}
            state = self.start
            for v, label in zip(self.path[1:], self.word, strict=True):
                edges = self.adj[state]
                at = next(i for i, e in enumerate(edges) if e[0] == label and e[1] == v)
                node.update(dict.fromkeys(edges[:at]))
                node[edges[at]] = node = {}
                state = edges[at][1:]
        answers, ways, todo = [], [], [(self.start, [self.origin], [], tree)]
        while todo:
            state, vertices, word, node = todo.pop()
            for edge in self.adj.get(state, ()):
                label, v, b = edge
                if edge in node:
                    if node[edge] is not None and v != self.goal:
                        todo.append((edge[1:], [*vertices, v], [*word, label], node[edge]))
                elif v == self.goal:
                    if b in self.finals:
                        answers.append(([*vertices, v], [*word, label]))
                elif v not in vertices and (self.max_hops is None or len(word) + 1 < self.max_hops):
                    ways.append(([*vertices, v], [*word, label], b))
        return answers, ways

    def _walk(self, enter, leave):
        """Backtracking; enter(state, path set) allows a successor, leave(state, found) ends a state."""
        start, path, word, on = self.start, self.path, self.word, {self.origin}
        stack = [[start, iter(self.adj.get(start, ())), False]]
        self._visit(1)
        while stack:
            frame = stack[-1]
            for label, v, b in frame[1]:
                if v == self.goal:
                    if b in self.finals:
                        frame[2] = True
                        yield [*path, v], [*word, label]
                    continue
                if v in on or (self.max_hops is not None and len(path) >= self.max_hops) or not enter((v, b), on):
                    continue
                path.append(v)
                word.append(label)
                self._visit(len(path))
                on.add(v)
                stack.append([(v, b), iter(self.adj.get((v, b), ())), False])
                break
            else:
                stack.pop()
                on.discard(path.pop())
                if word:
                    word.pop()
                leave(frame[0], frame[2])
                if stack:
                    stack[-1][2] |= frame[2]

    def exhaustive(self):
        return self._walk(lambda state, on: True, lambda state, found: None)

    def conflict_static(self):
        """Refuses states whose every way to the goal passes a vertex of the path."""
        must, bit = self.must_pass()
        self.kept += sum(m.bit_count() for m in must.values())
        return self._walk(lambda state, on: not must[state] or not any(must[state] & bit[v] for v in on), lambda state, found: None)

    def conflict(self):
        """Refuses a state while a set of vertices that once made it fail is on the path again; the search learns these sets.

        A state left without an answer failed because each successor was on the path, or was refused for a set of its own, or
        failed in turn: the vertices that these name, without the state's own, are its conflict set. While they are on the path,
        each successor fails again, whatever else is there. A branch cut at the hop cap teaches nothing. A state that every
        way to the goal leads through a vertex on the path is refused for that vertex.
        """
        (must, bit), learnt = self.must_pass(), {}
        vertex = {x: v for v, x in bit.items()}
        self.kept += sum(m.bit_count() for m in must.values())
        path, word, on = self.path, self.word, {self.origin}
        here = bit[self.origin]  # the vertices on the path
        stack = [[self.start, iter(self.adj.get(self.start, ())), False, set(), False]]
        self._visit(1)
        while stack:
            frame = stack[-1]
            for label, v, b in frame[1]:
                if v == self.goal:
                    if b in self.finals:
                        frame[2] = True
                        yield [*path, v], [*word, label]
                    continue
                if v in on:
                    frame[3].add(v)
                elif self.max_hops is not None and len(path) >= self.max_hops:
                    frame[4] = True
                elif (v, b) in learnt and learnt[v, b] <= on:
                    frame[3] |= learnt[v, b]
                elif hit := must[v, b] & here:
                    frame[3].add(vertex[hit & -hit])
                else:
                    path.append(v)
                    word.append(label)
                    self._visit(len(path))
                    on.add(v)
                    here |= bit[v]
                    stack.append([(v, b), iter(self.adj.get((v, b), ())), False, set(), False])
                    break
            else:
                state, _, found, why, cut = stack.pop()
                on.discard(path.pop())
                here &= ~bit[state[0]]
                if word:
                    word.pop()
                if not found and not cut:
                    why.discard(state[0])
                    self.kept += len(why) - len(learnt.get(state, ()))
                    learnt[state] = frozenset(why)
                if stack:
                    stack[-1][2] |= found
                    stack[-1][4] |= cut
                    if not found:
                        stack[-1][3] |= why

    def must_pass(self) -> tuple[dict, dict]:
        """Greatest sets of vertices that every walk from a state to the goal meets after it, as bits; the bit of each vertex."""
        before = self._before()
        states = {self.start} | set(self.adj) | set(before)
        bit = {v: 1 << i for i, v in enumerate(sorted({v for v, _ in states} | {self.goal}))}
        every = (1 << len(bit)) - 1
        must = dict.fromkeys(states, every)  # also of states from which the goal cannot be reached
        # nearest to the goal first: most sets are final at once
        todo = deque(s for s in states if s[0] == self.goal)
        waits = set(todo)
        while todo:
            s = todo.popleft()
            waits.discard(s)
            if s[0] == self.goal:
                fresh = 0
            else:
                fresh = every
                for _, v, b in self.adj.get(s, ()):
                    if v != self.goal:
                        fresh &= must[v, b] | bit[v]
                    elif b in self.finals:
                        fresh = 0
            if fresh != must[s]:
                must[s] = fresh
                for x in before.get(s, ()):
                    if x not in waits:
                        waits.add(x)
                        todo.append(x)
        return must, bit

    def _before(self) -> dict:
        before = defaultdict(list)
        for s, nxt in self.adj.items():
            for _, v, b in nxt:
                before[v, b].append(s)
        return before

    def certified(self):
        """Enters a state only if the goal can be reached from it past the path, so every state entered leads to an answer.

        One search backwards from the goal certifies all successors of a state. Where only one is left it needs none: the
        state itself was certified. For closed languages a walk is enough, as its loops can be cut out.
        """
        before = self._before()
        ends = [s for s in before if s[0] == self.goal and s[1] in self.finals]

        def alive(on, depth):
            """Hops to the goal of the states that reach it past `on`, within the hops left."""
            hops, level, n = {}, ends, 0
            while level and (self.max_hops is None or n < self.max_hops - depth):
                n += 1
                nxt = []
                for s in level:
                    for x in before.get(s, ()):
                        if x not in hops and x[0] not in on and x[0] != self.goal:
                            hops[x] = n
                            nxt.append(x)
                level = nxt
            return hops

        def ways(state, on, depth):
            if self.max_hops is not None and depth >= self.max_hops:
                return iter(())
            found = [e for e in self.adj.get(state, ()) if (e[2] in self.finals if e[1] == self.goal else e[1] not in on)]
            if len(found) > 1:
                hops = alive(on, depth + 1)
                found = [e for e in found if e[1] == self.goal or e[1:] in hops]
            return iter(found)

        start, path, word, on = self.start, self.path, self.word, {self.origin}
        if start not in alive(frozenset(), 0):
            return
        stack = [ways(start, on, 0)]
        self._visit(1)
        while stack:
            for label, v, b in stack[-1]:
                if v == self.goal:
                    yield [*path, v], [*word, label]
                    continue
                path.append(v)
                word.append(label)
                self._visit(len(path))
                on.add(v)
                stack.append(ways((v, b), on, len(word)))
                break
            else:
                stack.pop()
                on.discard(path.pop())
                if word:
                    word.pop()

    def block(self, by_state: bool = False):
        """Blocks every state entered; a state that led to no path stays blocked until a vertex it waits for is free again.

        Waiting lists belong to vertices: a branch is refused when its vertex is on the path in any state.
        by_state keys them by state instead; that loses paths and is kept to show so.
        """
        if self.max_hops is not None:
            raise ValueError("a hop cap would block states that a shorter way could still use")
        blocked, waiting = {self.start}, defaultdict(set)
        key = (lambda state: state) if by_state else (lambda state: state[0])

        def enter(state, on):
            if state in blocked:
                return False
            blocked.add(state)
            self.kept += 1
            return True

        def leave(state, found):
            if not found:
                for _, v, b in self.adj.get(state, ()):
                    own = waiting[key((v, b))]
                    self.kept += state not in own
                    own.add(state)
                return
            todo = [state]
            while todo:
                s = todo.pop()
                self.kept -= s in blocked
                blocked.discard(s)
                free = waiting.pop(key(s), ())
                self.kept -= len(free)
                todo += free

        return self._walk(enter, leave)

    def block_by_state(self):
        return self.block(by_state=True)

    def deviation(self):
        """Loopless shortest paths one after another: each path found is left at every vertex, away from edges used there."""
        root = self.given = {}  # the paths given, as a tree of edges
        first = self._shortest(self.start, frozenset(), frozenset())
        heap = [(len(first), first, 0)] if first is not None else []
        seen = {first}
        while heap:
            # what leaves the path before the place where it left its own parent was found with the parent
            _, path, left = heapq.heappop(heap)
            self.kept += len(path)
            node = root
            for edge in path:
                node = node.setdefault(edge, {})
            yield [self.origin, *(v for _, v, _ in path)], [x for x, _, _ in path]
            node, on = root, {self.origin}
            for i, edge in enumerate(path):
                below = node[edge]
                state = (path[i - 1][1], path[i - 1][2]) if i else self.start
                if i >= left and any(e not in node and e[1] not in on for e in self.adj.get(state, ())):
                    tail = self._shortest(state, frozenset(on), frozenset(node))
                    if tail is not None and (whole := path[:i] + tail) not in seen:
                        seen.add(whole)
                        heapq.heappush(heap, (len(whole), whole, i))
                node = below
                on.add(edge[1])

    def _shortest(self, start, on: frozenset, gone: frozenset):
        """A shortest walk to the goal past the vertices `on`, its first edge not in `gone`; for closed languages it is simple."""
        back, level = {start: None}, [start]
        while level:
            nxt = []
            for s in level:
                self._visit(len(on))
                for edge in self.adj.get(s, ()):
                    _, v, b = edge
                    if v in on or v == start[0] or (s == start and edge in gone):
                        continue
                    if v == self.goal and b not in self.finals:
                        continue
                    if (v, b) not in back:
                        back[v, b] = (s, edge)
                        if v == self.goal:
                            out, at = [], (v, b)
                            while back[at] is not None:
                                at, e = back[at]
                                out.append(e)
                            return tuple(out[::-1])
                        nxt.append((v, b))
            level = nxt
        return None
