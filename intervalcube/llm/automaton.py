"""Regular expressions over bytes as minimal deterministic automata in transition arrays.

A small parser makes position automata of the rules (literals, escapes, classes, groups, alternation,
?, *, + and counted repetition); subset construction and partition refinement give arrays
`table[state, byte class]` and, for each state, the set of rules that accept there.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np


class _Parser:
    """Syntax tree of one rule: ('set', bytes) | ('cat', ...) | ('or', ...) | ('rep', node, least, most)."""

    def __init__(self, pattern: str):
        self.p, self.i = pattern, 0

    def parse(self):
        node = self._either()
        if self.i != len(self.p):
            raise ValueError(f"unexpected {self.p[self.i]!r} at {self.i}")
        return node

    def _peek(self) -> str:
        return self.p[self.i] if self.i < len(self.p) else ""

    def _either(self):
        options = [self._sequence()]
        while self._peek() == "|":
            self.i += 1
            options.append(self._sequence())
        return options[0] if len(options) == 1 else ("or", *options)

    def _sequence(self):
        parts = []
        while self._peek() not in ("", "|", ")"):
            parts.append(self._repeated())
        return ("cat", *parts)

    def _repeated(self):
        node = self._atom()
        while self._peek() and self._peek() in "?*+{":
            c = self._peek()
            self.i += 1
            if c == "{":
                end = self.p.index("}", self.i)
                least, _, most = self.p[self.i : end].partition(",")
                most = most or (None if "," in self.p[self.i : end] else least)
                node, self.i = ("rep", node, int(least), None if most is None else int(most)), end + 1
            else:
                node = ("rep", node, int(c == "+"), 1 if c == "?" else None)
        return node

    def _escape(self) -> int:
        c = self.p[self.i]
        self.i += 1
        if c == "x":
            self.i += 2
            return int(self.p[self.i - 2 : self.i], 16)
        return {"n": 10, "t": 9, "r": 13}.get(c, ord(c))

    def _atom(self):
        c = self.p[self.i]
        self.i += 1
        if c == "(":
            if self.p.startswith("?i:", self.i):
                self.i += 3
                node = _either_case(self._either())
            else:
                node = self._either()
            if self._peek() != ")":
                raise ValueError("missing )")
            self.i += 1
            return node
        if c == "[":
            return ("set", self._members())
        return ("set", frozenset([self._escape() if c == "\\" else ord(c)]))

    def _members(self) -> frozenset[int]:
        negated = self._peek() == "^"
        self.i += negated
        found: set[int] = set()
        while self._peek() != "]":
            c = self.p[self.i]
            self.i += 1
            low = high = self._escape() if c == "\\" else ord(c)
            if self._peek() == "-" and self.p[self.i + 1] != "]":
                self.i += 1
                c = self.p[self.i]
                self.i += 1
                high = self._escape() if c == "\\" else ord(c)
            found |= set(range(low, high + 1))
        self.i += 1
        return frozenset(set(range(256)) - found if negated else found)


def _either_case(node):
    if node[0] == "set":
        return ("set", node[1] | {b ^ 32 for b in node[1] if chr(b & 0xDF).isalpha() and b < 128})
    if node[0] == "rep":
        return ("rep", _either_case(node[1]), *node[2:])
    return (node[0], *map(_either_case, node[1:]))


class _Nfa:
    def __init__(self):
        self.free: list[list[int]] = []
        self.step: list[tuple[frozenset[int], int] | None] = []

    def state(self) -> int:
        self.free.append([])
        self.step.append(None)
        return len(self.free) - 1

    def add(self, node, begin: int) -> int:
        """Thread the node from `begin`; its end state."""
        if node[0] == "set":
            end = self.state()
            self.step[begin] = (node[1], end) if self.step[begin] is None and not self.free[begin] else self.step[begin]
            if self.step[begin] != (node[1], end):
                via = self.state()
                self.free[begin].append(via)
                self.step[via] = (node[1], end)
            return end
        if node[0] == "cat":
            for part in node[1:]:
                begin = self.add(part, begin)
            return begin
        if node[0] == "or":
            end = self.state()
            for part in node[1:]:
                via = self.state()
                self.free[begin].append(via)
                self.free[self.add(part, via)].append(end)
            return end
        _, inner, least, most = node
        for _ in range(least):
            begin = self.add(inner, begin)
        if most is None:
            loop, end = self.state(), self.state()
            self.free[begin].append(loop)
            via = self.state()
            self.free[loop] += [via, end]
            self.free[self.add(inner, via)].append(loop)
            return end
        end = self.state()
        self.free[begin].append(end)
        for _ in range(most - least):
            via = self.state()
            self.free[begin].append(via)
            begin = self.add(inner, via)
            self.free[begin].append(end)
        return end

    def closure(self, states) -> frozenset[int]:
        seen, todo = set(states), list(states)
        while todo:
            for t in self.free[todo.pop()]:
                if t not in seen:
                    seen.add(t)
                    todo.append(t)
        return frozenset(seen)


@dataclass
class Automaton:
    """Byte -> class, transitions, and for each state a bit mask of the rules that accept. State 0 begins; `dead` never accepts again (-1: none)."""

    classes: np.ndarray
    table: np.ndarray
    accepts: np.ndarray
    dead: int


def compile_rules(patterns: list[str], search: bool) -> Automaton:
    """One automaton of all rules; with `search` a match may begin at any byte."""
    nfa = _Nfa()
    begin = nfa.state()
    ends: dict[int, int] = {}
    for k, pattern in enumerate(patterns):
        via = nfa.state()
        nfa.free[begin].append(via)
        end = nfa.add(_Parser(pattern).parse(), via)
        ends[end] = ends.get(end, 0) | 1 << k
    sets = {s[0] for s in nfa.step if s}
    kinds: dict[tuple, int] = {}
    classes = np.array([kinds.setdefault(tuple(b in s for s in sets), len(kinds)) for b in range(256)], np.uint8)
    sample = [int(np.flatnonzero(classes == c)[0]) for c in range(len(kinds))]

    first = nfa.closure([begin])
    known, rows, todo = {first: 0}, [], [first]
    for now in todo:  # grows while it runs
        row = []
        for b in sample:
            moved = {nfa.step[s][1] for s in now if nfa.step[s] and b in nfa.step[s][0]}
            after = nfa.closure(moved | {begin} if search else moved)
            if after not in known:
                known[after] = len(known)
                todo.append(after)
            row.append(known[after])
        rows.append(row)
    table = np.array(rows, np.int64)
    accepts = np.array([sum({ends[s] for s in states if s in ends}) for states in known], np.int64)
    return _minimal(classes, table, accepts)


def _minimal(classes: np.ndarray, table: np.ndarray, accepts: np.ndarray) -> Automaton:
    """Refine the partition by accepted rules until all members of a block move alike."""
    block = np.unique(accepts, return_inverse=True)[1].ravel()
    while True:
        finer = np.unique(np.column_stack([block, block[table]]), axis=0, return_inverse=True)[1].ravel()
        if finer.max() == block.max():
            break
        block = finer
    seen: dict[int, int] = {int(finer[0]): 0}
    for b in finer:
        seen.setdefault(int(b), len(seen))
    state = np.array([seen[int(b)] for b in finer])
    of = np.zeros(len(seen), np.int64)
    of[state[::-1]] = np.arange(len(state))[::-1]
    small = state[table[of]].astype(np.int32)
    got = accepts[of]
    stuck = [s for s in range(len(of)) if not got[s] and (small[s] == s).all()]
    return Automaton(classes, small, got, stuck[0] if stuck else -1)


def states_along(auto: Automaton, data: np.ndarray, at: np.ndarray, length: int = 512) -> np.ndarray:
    """The state behind each byte, for all rows at once, each row from state 0.

    Rows are cut into segments that step together. A segment first runs from state 0 on the guess that
    its predecessor ends there; where the guess was wrong it runs again from the true state, only until
    both runs meet. The result is that of one pass over the bytes.
    """
    n = len(data)
    out = np.zeros(n, np.int32)
    if not n:
        return out
    cls = auto.classes[data]
    sizes = np.diff(at)
    counts = -(-sizes // length)
    rows = np.repeat(np.arange(len(sizes)), counts)
    begin = at[:-1][rows] + (np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)) * length
    end = np.minimum(begin + length, at[1:][rows])
    first = begin == at[:-1][rows]
    wide = auto.table.shape[1]
    flat = auto.table.ravel()
    order = np.argsort(begin - end, kind="stable")  # long ones first
    b, size = begin[order], (end - begin)[order]
    live, state = len(b), np.zeros(len(b), np.int32)
    for k in range(int(size[0])):
        while live and size[live - 1] <= k:
            live -= 1
        where = b[:live] + k
        state[:live] = flat[state[:live] * wide + cls[where]]
        out[where] = state[:live]
    todo = np.flatnonzero(~first)
    todo = todo[out[begin[todo] - 1] != 0]
    while len(todo):
        now, where, stop, who = out[begin[todo] - 1], begin[todo].copy(), end[todo], todo
        changed = []
        while len(who):
            now = flat[now * wide + cls[where]]
            differs = now != out[where]
            now, where, stop, who = now[differs], where[differs], stop[differs], who[differs]
            out[where] = now
            where = where + 1
            ended = where == stop
            changed.append(who[ended])
            now, where, stop, who = now[~ended], where[~ended], stop[~ended], who[~ended]
        after = np.unique(np.concatenate(changed)) + 1
        todo = after[(after < len(begin))]
        todo = todo[~first[todo]]
    return out
