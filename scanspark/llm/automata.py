"""Byte automata: a small pattern language, subset construction, minimisation, transition arrays."""

from __future__ import annotations

from collections import defaultdict
from dataclasses import dataclass, field
from functools import reduce
from operator import getitem


@dataclass
class Nfa:
    """Thompson automaton over byte values."""

    edges: list[list[tuple[frozenset, int]]] = field(default_factory=list)
    empty: list[list[int]] = field(default_factory=list)
    accepts: dict[int, int] = field(default_factory=dict)

    def state(self) -> int:
        self.edges.append([])
        self.empty.append([])
        return len(self.edges) - 1


class Pattern:
    """Literals, classes, groups, alternatives, ``? * + {m} {m,} {m,n}``, ``\\xHH`` and escaped characters."""

    def __init__(self, source: str, any_case: bool = False):
        self.s, self.i, self.any_case = source, 0, any_case
        self.tree = self._alternatives()
        if self.i != len(source):
            raise ValueError(f"trailing pattern text at {self.i}: {source}")

    def _peek(self) -> str:
        return self.s[self.i] if self.i < len(self.s) else ""

    def _take(self) -> str:
        self.i += 1
        return self.s[self.i - 1]

    def _alternatives(self):
        branches = [self._sequence()]
        while self._peek() == "|":
            self._take()
            branches.append(self._sequence())
        return ("alt", branches) if len(branches) > 1 else branches[0]

    def _sequence(self):
        parts = []
        while self._peek() not in ("", "|", ")"):
            node = self._atom()
            while (c := self._peek()) and c in "?*+{":
                self._take()
                if c == "{":
                    end = self.s.index("}", self.i)
                    low, comma, high = self.s[self.i : end].partition(",")
                    self.i = end + 1
                    bounds = (int(low), (int(high) if high else None) if comma else int(low))
                else:
                    bounds = {"?": (0, 1), "*": (0, None), "+": (1, None)}[c]
                node = ("rep", node, *bounds)
            parts.append(node)
        return ("seq", parts)

    def _char(self) -> int:
        c = self._take()
        if c != "\\":
            return ord(c)
        c = self._take()
        if c == "x":
            self.i += 2
            return int(self.s[self.i - 2 : self.i], 16)
        return {"n": 10, "t": 9, "r": 13}.get(c, ord(c))

    def _set(self, values: set[int]):
        if self.any_case:
            values = values | {v ^ 32 for v in values if chr(v).isalpha() and v < 128}
        return ("set", frozenset(values))

    def _atom(self):
        if self._peek() == "(":
            self._take()
            node = self._alternatives()
            if self._take() != ")":
                raise ValueError("group not closed")
            return node
        if self._peek() != "[":
            return self._set({self._char()})
        self._take()
        inverted = self._peek() == "^"
        if inverted:
            self._take()
        values: set[int] = set()
        while self._peek() != "]":
            low = self._char()
            if self._peek() == "-" and self.s[self.i + 1] != "]":
                self._take()
                values |= set(range(low, self._char() + 1))
            else:
                values.add(low)
        self._take()
        return self._set(set(range(256)) - values if inverted else values)

    def build(self, nfa: Nfa, node, start: int) -> int:
        """Add ``node`` after ``start``; the end state."""
        kind = node[0]
        if kind == "set":
            end = nfa.state()
            nfa.edges[start].append((node[1], end))
            return end
        if kind == "seq":
            for part in node[1]:
                start = self.build(nfa, part, start)
            return start
        if kind == "alt":
            end = nfa.state()
            for branch in node[1]:
                first = nfa.state()
                nfa.empty[start].append(first)
                nfa.empty[self.build(nfa, branch, first)].append(end)
            return end
        _, inner, low, high = node
        for _ in range(low):
            start = self.build(nfa, inner, start)
        if high is None:
            first = nfa.state()
            nfa.empty[start].append(first)
            nfa.empty[self.build(nfa, inner, first)].append(first)
            return first
        ends = [start]
        for _ in range(high - low):
            start = self.build(nfa, inner, start)
            ends.append(start)
        end = nfa.state()
        for e in ends:
            nfa.empty[e].append(end)
        return end


@dataclass(frozen=True)
class Dfa:
    """``table[state * classes + class]`` is the next state, -1 none; ``accept[state]`` a bit set of rules."""

    byte_class: bytes
    classes: int
    table: tuple[int, ...]
    accept: tuple[int, ...]
    start: int


def reverse(node):
    """The tree of a pattern read backwards."""
    kind = node[0]
    if kind == "seq":
        return ("seq", [reverse(x) for x in reversed(node[1])])
    if kind == "alt":
        return ("alt", [reverse(x) for x in node[1]])
    return ("rep", reverse(node[1]), *node[2:]) if kind == "rep" else node


def compile_rules(patterns: list[Pattern], anywhere: bool, backwards: bool = False) -> Dfa:
    """One minimal automaton for all patterns. ``anywhere``: matches may begin at any byte; ``backwards``: for text read from its end."""
    nfa = Nfa()
    root = nfa.state()
    for k, p in enumerate(patterns):
        first = nfa.state()
        nfa.empty[root].append(first)
        nfa.accepts[p.build(nfa, reverse(p.tree) if backwards else p.tree, first)] = 1 << k
    groups: dict[tuple, list[int]] = defaultdict(list)
    sets = list({s for edges in nfa.edges for s, _ in edges})
    for b in range(256):
        groups[tuple(b in s for s in sets)].append(b)
    byte_class, samples = bytearray(256), []
    for c, members in enumerate(groups.values()):
        samples.append(members[0])
        for b in members:
            byte_class[b] = c
    width = len(samples)
    moves = [[[t for s, t in edges if x in s] for x in samples] for edges in nfa.edges]

    def closure(states) -> frozenset:
        seen, todo = set(states), list(states)
        while todo:
            for t in nfa.empty[todo.pop()]:
                if t not in seen:
                    seen.add(t)
                    todo.append(t)
        return frozenset(s for s in seen if nfa.edges[s] or s in nfa.accepts)

    begin = closure([root])
    single = {s: closure([s]) for s in range(len(nfa.edges))}
    number, order, table, accept = {begin: 0}, [begin], [], []
    done = 0
    while done < len(order):
        now = order[done]
        done += 1
        hit = 0
        for s in now:
            hit |= nfa.accepts.get(s, 0)
        accept.append(hit)
        row = []
        for c in range(width):
            after: set[int] = set(begin) if anywhere else set()
            for s in now:
                for t in moves[s][c]:
                    after |= single[t]
            if not after:
                row.append(-1)
                continue
            key = frozenset(after)
            if key not in number:
                number[key] = len(order)
                order.append(key)
            row.append(number[key])
        table.append(row)
    return _minimal(bytes(byte_class), width, table, accept)


def _minimal(byte_class: bytes, width: int, table: list[list[int]], accept: list[int]) -> Dfa:
    """Partition refinement: states stay together while their successors' blocks agree."""
    block = {a: i for i, a in enumerate(dict.fromkeys(accept))}
    of = [block[a] for a in accept]
    count = len(block)
    while True:
        names: dict[tuple, int] = {}
        new = [names.setdefault((of[s], *[of[t] if t >= 0 else -1 for t in row]), len(names)) for s, row in enumerate(table)]
        if len(names) == count:
            break
        of, count = new, len(names)
    first: dict[int, int] = {}
    for s, b in enumerate(of):
        first.setdefault(b, s)
    flat: list[int] = []
    for b in range(count):
        flat.extend(of[t] if t >= 0 else -1 for t in table[first[b]])
    return Dfa(byte_class, width, tuple(flat), tuple(accept[first[b]] for b in range(count)), of[0])


class Scanner:
    """A Dfa unfolded into linked rows for fast stepping."""

    #: Bytes that are read before it is known whether a match ended among them.
    BLOCK = 1 << 12

    def __init__(self, dfa: Dfa):
        n, width = len(dfa.accept), dfa.classes
        self.dfa = dfa
        self.rows: list[list] = [[] for _ in range(n)]
        self.dead: list = []
        self.dead.extend([self.dead] * width)
        for s in range(n):
            self.rows[s].extend(self.rows[t] if t >= 0 else self.dead for t in dfa.table[s * width : (s + 1) * width])
        self.start = self.rows[dfa.start]
        self.accept = {id(self.rows[s]): dfa.accept[s] for s in range(n) if dfa.accept[s]}

    def quiet(self) -> None:
        """Prepare ``found``: a second set of rows in which all accepting states are one that is never left."""
        n, width = len(self.rows), self.dfa.classes
        self.hit: list = []
        self.hit.extend([self.hit] * width)
        self.calm: list[list] = [[] for _ in range(n)]
        for s in range(n):
            self.calm[s].extend(self.hit if self.dfa.accept[t] else self.calm[t] for t in self.dfa.table[s * width : (s + 1) * width])
        self.state = {id(r): s for rows in (self.rows, self.calm) for s, r in enumerate(rows)}

    def found(self, classes: bytes) -> int:
        """Bit set of the rules that match anywhere: one pass, in which only a block where a match ends is read again."""
        state, bits, accept = self.dfa.start, 0, self.accept
        for at in range(0, len(classes), self.BLOCK):
            block = classes[at : at + self.BLOCK]
            row = reduce(getitem, block, self.calm[state])
            if row is self.hit:
                row = self.rows[state]
                for c in block:
                    row = row[c]
                    if id(row) in accept:
                        bits |= accept[id(row)]
            state = self.state[id(row)]
        return bits

    def ends(self, classes: bytes) -> list[int]:
        """Places (bytes read) at which the automaton accepts."""
        row, accept, out = self.start, self.accept, []
        for i, c in enumerate(classes, 1):
            row = row[c]
            if id(row) in accept:
                out.append(i)
        return out

    def longest(self, classes: bytes, at: int) -> int:
        """End of the longest match that begins at ``at``, or -1."""
        row, end, dead, accept = self.start, -1, self.dead, self.accept
        for i in range(at, len(classes)):
            row = row[classes[i]]
            if row is dead:
                break
            if id(row) in accept:
                end = i + 1
        return end
