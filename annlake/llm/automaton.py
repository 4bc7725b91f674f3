"""Byte regexes to one minimal deterministic automaton.

A rule is an ASCII pattern (sets, groups, ``|``, ``?``, ``*``, ``+``, ``{n}``, escapes ``\\xHH`` and ``\\.``). It is
parsed to a position automaton, all rules run together under a search prefix, the subset construction makes them
deterministic over classes of equal bytes, and partition refinement merges equal states. The result is one flat
transition array which a scan reads once per byte, whatever the number of rules.
"""

from __future__ import annotations

from collections.abc import Iterable

ALL = frozenset(range(256))


class _Parser:
    """Recursive descent to (nullable, first, last); ``follow`` and ``sets`` grow by position."""

    def __init__(self, pattern: str):
        self.p, self.i, self.sets, self.follow = pattern, 0, [], []

    def peek(self) -> str:
        return self.p[self.i : self.i + 1]

    def take(self) -> str:
        self.i += 1
        return self.p[self.i - 1]

    def alternatives(self):
        out = self.sequence()
        while self.peek() == "|":
            self.take()
            n, f, l = self.sequence()
            out = (out[0] or n, out[1] | f, out[2] | l)
        return out

    def sequence(self):
        out = (True, frozenset(), frozenset())
        while self.peek() and self.peek() not in "|)":
            out = self.join(out, self.repeated())
        return out

    def join(self, a, b):
        for x in a[2]:
            self.follow[x] |= b[1]
        return a[0] and b[0], a[1] | (b[1] if a[0] else frozenset()), b[2] | (a[2] if b[0] else frozenset())

    def repeated(self):
        begin = self.i
        out = self.atom()
        end = self.i
        while (op := self.peek()) and op in "?*+{":
            self.take()
            if op == "{":
                n = int(self.p[self.i : self.p.index("}", self.i)])
                self.i = self.p.index("}", self.i) + 1
                after = self.i
                for _ in range(n - 1):  # each copy has positions of its own
                    self.i = begin
                    more = self.atom()
                    assert self.i == end
                    out = self.join(out, more)
                self.i = after
                continue
            if op in "*+":
                for x in out[2]:
                    self.follow[x] |= out[1]
            out = (out[0] or op in "?*", out[1], out[2])
        return out

    def atom(self):
        c = self.take()
        if c == "(":
            out = self.alternatives()
            if self.take() != ")":
                raise ValueError("unbalanced group")
            return out
        chars = self.klass() if c == "[" else frozenset([self.escape() if c == "\\" else ord(c)])
        self.sets.append(chars)
        self.follow.append(set())
        here = frozenset([len(self.sets) - 1])
        return False, here, here

    def escape(self) -> int:
        c = self.take()
        if c == "x":
            self.i += 2
            return int(self.p[self.i - 2 : self.i], 16)
        return ord(c)

    def klass(self) -> frozenset[int]:
        negated = self.peek() == "^"
        if negated:
            self.take()
        out: set[int] = set()
        while (c := self.take()) != "]":
            a = self.escape() if c == "\\" else ord(c)
            if self.peek() == "-" and self.p[self.i + 1] != "]":
                self.take()
                c = self.take()
                out |= set(range(a, (self.escape() if c == "\\" else ord(c)) + 1))
            else:
                out.add(a)
        return ALL - out if negated else frozenset(out)


def positions(pattern: str, backwards: bool = False):
    """(first, last, follow, sets) of the pattern, or of its mirror image."""
    p = _Parser(pattern)
    nullable, first, last = p.alternatives()
    if p.i != len(pattern) or nullable:
        raise ValueError(f"pattern can't be compiled: {pattern}")
    follow = [frozenset(x) for x in p.follow]
    if backwards:
        back = [frozenset(a for a, f in enumerate(follow) if b in f) for b in range(len(follow))]
        return last, first, back, p.sets
    return first, last, follow, p.sets


class Automaton:
    """``table``: next state (times 256) by state times 256 plus byte; ``accepts``: rules by state; states from
    ``accepting`` on accept. State 0 is the start. With ``search`` a match may begin anywhere."""

    def __init__(self, patterns: Iterable[str], search: bool = True, backwards: bool = False):
        first, last, follow, sets = set(), {}, [], []
        for rule, pattern in enumerate(patterns):
            f, l, fo, se = positions(pattern, backwards)
            base = len(sets)
            first |= {base + x for x in f}
            last |= {base + x: rule for x in l}
            follow += [frozenset(base + x for x in y) for y in fo]
            sets += se
        first = frozenset(first)
        kinds: dict[tuple, int] = {}
        kind = [kinds.setdefault(tuple(b in s for s in sets), len(kinds)) for b in range(256)]
        sample = [kind.index(k) for k in range(len(kinds))]
        start = (frozenset(), True)
        states, moves, todo = {start: 0}, [], [start]
        while todo:  # subset construction
            held, fresh = todo.pop(0)
            reach = set(first) if fresh or search else set()
            for x in held:
                reach |= follow[x]
            row = []
            for b in sample:
                nxt = (frozenset(x for x in reach if b in sets[x]), False)
                if search and not nxt[0]:
                    nxt = start
                if nxt not in states:
                    states[nxt] = len(states)
                    todo.append(nxt)
                row.append(states[nxt])
            moves.append(row)
        accept = [frozenset(last[x] for x in held if x in last) for held, _ in states]
        block = self._refine(moves, accept)
        # Number the merged states: the start first, then those that don't accept, then those that do.
        rep = {b: s for s, b in reversed(list(enumerate(block)))}
        order = sorted(rep, key=lambda b: (bool(accept[rep[b]]), b != block[0], rep[b]))
        number = {b: i for i, b in enumerate(order)}
        self.accepts = [accept[rep[b]] for b in order]
        self.size = len(order)
        self.accepting = 256 * sum(not a for a in self.accepts)
        self.table = [256 * number[block[moves[rep[b]][kind[c]]]] for b in order for c in range(256)]
        # Without search the empty set is where a run dies.
        dead = (frozenset(), False)
        self.dead = 256 * number[block[states[dead]]] if dead in states else -1

    @staticmethod
    def _refine(moves, accept):
        names: dict = {}
        block = [names.setdefault(a, len(names)) for a in accept]
        while True:
            names = {}
            new = [names.setdefault((block[s], *(block[t] for t in moves[s])), len(names)) for s in range(len(moves))]
            if len(set(new)) == len(set(block)):
                return new
            block = new
