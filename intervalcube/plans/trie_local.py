"""The implication trie in memory: built tuple by tuple or in bulk, reduced by a dimension, and cubed.

A node's key holds every value that its tuples have in common beyond its ancestors' keys; its children
differ on one dimension, the lead, the smallest that is left to them. States are dicts of numbers; they
merge by `merge`, one function for each state.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field

import pyarrow as pa

from ..functions.masks import FIXED, IMPLIED
from ..spec import N, CubeSpec

Key = dict[int, object]
State = tuple


@dataclass
class Node:
    key: Key
    state: State | None
    lead: int | None = None  # of the children
    kids: dict[object, Node] = field(default_factory=dict)

    @property
    def is_leaf(self) -> bool:
        return not self.kids

    def with_more(self, more: Key) -> Node:
        """The same node with further values in its key; the node itself stays as it is."""
        return Node(self.key | more, self.state, self.lead, self.kids)


def default_merge(a: State | None, b: State | None) -> State | None:
    if a is None or b is None:
        return b if a is None else a
    return tuple(x + y for x, y in zip(a, b, strict=True))


class ImplicationTrie:
    """A trie over tuples of n values. The root's key is empty unless `absorb_root` moves common values there."""

    def __init__(self, n: int, merge: Callable[[State | None, State | None], State | None] = default_merge):
        self.n, self.merge, self.root = n, merge, Node({}, None)
        self.last_case = ""  # what the last insertion ended with, for tests

    # ------------------------------------------------ building

    def insert(self, values: Iterable, state: State = (1,)) -> None:
        """One tuple; the result does not depend on the order of insertions."""
        left: Key = dict(enumerate(values))
        node, self.last_case = self.root, "duplicate"
        node.state = self.merge(node.state, state)
        while left:
            if node.is_leaf:
                node.lead = min(left)
            kid = node.kids.get(left[node.lead])
            if kid is None:
                node.kids[left[node.lead]] = Node(left, state)
                self.last_case = "new leaf"
                return
            differs = {d: v for d, v in kid.key.items() if left[d] != v}
            left = {d: v for d, v in left.items() if d not in kid.key or d in differs}
            if differs:
                first = min(differs)
                shared = {d: v for d, v in kid.key.items() if d not in differs}
                if kid.is_leaf or first < kid.lead:
                    old = Node(differs, kid.state, kid.lead, kid.kids)
                    kid.key, kid.lead = shared, first
                    kid.kids = {differs[first]: old, left[first]: Node(left, state)}
                    kid.state = self.merge(kid.state, state)
                    self.last_case = "split"
                    return
                kid.key = shared
                kid.kids = {v: grandchild.with_more(differs) for v, grandchild in kid.kids.items()}
                self.last_case = "pushed down"
            kid.state = self.merge(kid.state, state)
            node = kid

    @classmethod
    def from_sorted(cls, rows: Iterable[tuple[tuple, State]], n: int, merge=default_merge) -> ImplicationTrie:
        """The same trie from all tuples at once, by maximal common values from the top down."""
        trie = cls(n, merge)
        leaves: dict[tuple, State] = {}
        for values, state in rows:
            values = tuple(values)
            leaves[values] = merge(leaves.get(values), state)
        trie.root = trie._assemble({}, [Node(dict(enumerate(v)), s) for v, s in leaves.items()], list(range(n)))
        return trie

    def merged_with(self, other: ImplicationTrie) -> ImplicationTrie:
        """The trie of both tables' tuples."""
        out = ImplicationTrie(self.n, self.merge)
        parts = [k for t in (self, other) for k in t.root.kids.values()]
        out.root = self._assemble({}, parts, list(range(self.n)))
        return out

    def absorb_root(self) -> ImplicationTrie:
        """Values common to all tuples move into the root's key."""
        if len(self.root.kids) == 1:
            (only,) = self.root.kids.values()
            self.root = Node(only.key, only.state, only.lead, only.kids)
        return self

    def _assemble(self, key: Key, parts: list[Node], dims: list[int]) -> Node:
        """A node over sub-tries that have the same dimensions; the sub-tries stay as they are."""
        state = None
        for p in parts:
            state = self.merge(state, p.state)
        node = Node(key, state)
        if not dims or not parts:
            return node
        lead = node.lead = dims[0]
        groups: dict[object, list[Node]] = {}
        todo = list(parts)
        while todo:
            p = todo.pop()
            if lead in p.key:
                groups.setdefault(p.key[lead], []).append(p)
            else:  # its children have the lead; what its key held goes to them
                todo += [k.with_more(p.key) for k in p.kids.values()]
        for value, same in groups.items():
            if len(same) == 1:
                node.kids[value] = same[0]
                continue
            common = {d: v for d, v in same[0].key.items() if all(d in p.key and p.key[d] == v for p in same[1:])}
            rest = [d for d in dims if d not in common]
            node.kids[value] = self._assemble(common, [Node({d: v for d, v in p.key.items() if d not in common}, p.state, p.lead, p.kids) for p in same], rest)
        return node

    # ------------------------------------------------ reduction and cubing

    def reduced(self, root: Node, dims: list[int]) -> Node:
        """Drop the first of the dimensions left below `root`: its children's remains are assembled anew."""
        first = dims[0]
        parts = [Node({d: v for d, v in k.key.items() if d != first}, k.state, k.lead, k.kids) for k in root.kids.values()]
        return self._assemble(root.key, parts, dims[1:])

    def reduction_chain(self) -> Iterator[Node]:
        """The tries of n, n - 1, ..., 1 dimensions."""
        node, dims = self.root, list(range(self.n))
        while dims:
            yield node
            node, dims = (self.reduced(node, dims), dims[1:]) if len(dims) > 1 else (node, [])

    def intervals(self, stats: dict | None = None, min_support: int = 1, size: Callable[[State], int] = lambda s: s[0]) -> Iterator[tuple[int, int, Key, State]]:
        """(fixed mask, implied mask, bound values, state) of every interval but the apex, depth first."""
        count = stats if stats is not None else {}
        count.update({"calls": 0, "merges": 0, "intervals": 0, "initial_nodes": 0})
        root_mask = sum(1 << d for d in self.root.key)
        yield from self._walk(self.root, [d for d in range(self.n) if d not in self.root.key], 0, root_mask, dict(self.root.key), count, True, min_support, size)

    def _walk(self, root, dims, fixed, implied, bound, count, initial, least, size):
        count["calls"] += 1
        while dims:
            for kid in root.kids.values():
                if size(kid.state) < least:
                    continue
                count["intervals"] += 1
                count["initial_nodes"] += initial
                if not initial and size(kid.state) > 1:
                    count["merges"] += 1
                below = [d for d in dims if d not in kid.key]
                f, i = fixed | 1 << root.lead, implied | sum(1 << d for d in kid.key if d != root.lead)
                values = bound | kid.key
                yield f, i, values, kid.state
                if kid.kids:
                    yield from self._walk(kid, below, f, i, values, count, initial, least, size)
            if len(dims) == 1:
                return
            root, dims, initial = self.reduced(root, dims), dims[1:], False

    # ------------------------------------------------ inspection

    def nodes(self) -> Iterator[tuple[tuple, Key, int | None, State, bool]]:
        """(leads from the root: pairs of dimension and value, key, lead of the children, state, leaf?) of all nodes but the root."""
        todo = [((), self.root)]
        while todo:
            path, node = todo.pop()
            for value, kid in node.kids.items():
                here = (*path, (node.lead, value))
                yield here, kid.key, kid.lead, kid.state, kid.is_leaf
                todo.append((here, kid))

    def same_as(self, other: ImplicationTrie) -> bool:
        shape = lambda t: sorted((repr(p), repr(sorted(k.items())), repr(s)) for p, k, _, s, _ in t.nodes())
        return shape(self) == shape(other)


def state_merge(spec: CubeSpec) -> Callable[[State | None, State | None], State | None]:
    ops = [sum] + [{"sum": sum, "min": min, "max": max, "bit_or": lambda x: x[0] | x[1]}[s.merge] for s in spec.states()]

    def merge(a, b):
        if a is None or b is None:
            return b if a is None else a
        return tuple(y if x is None else x if y is None else op((x, y)) for op, x, y in zip(ops, a, b, strict=True))

    return merge


def cube_table(part: pa.Table, spec: CubeSpec, root: int, names: list[str], partial: bool = False) -> pa.Table:
    """Intervals of a leaf table (but the apex) by one trie; the root absorbs constants if `root` has bits."""
    merge = state_merge(spec)
    held = [N, *(s.name for s in spec.states())]
    dims = [part.column(x).to_pylist() for x in spec.dims]
    states = [part.column(x).to_pylist() for x in held]
    trie = ImplicationTrie(spec.n, merge)
    for values, state in zip(zip(*dims, strict=True), zip(*states, strict=True), strict=True):
        trie.insert(values, state)
    if root:
        trie.absorb_root()
    wanted = spec.cuboid_masks()
    rows = []
    for f, i, bound, state in trie.intervals(min_support=spec.min_support):
        if spec.max_dims is not None and f.bit_count() > spec.max_dims:
            continue
        if wanted is not None and not any(f & ~w == 0 and w & ~(f | i) == 0 for w in wanted):
            continue
        rows.append((*(bound.get(d) for d in range(spec.n)), f, i, *state))
    columns = list(zip(*rows, strict=True)) or [[] for _ in names]
    kinds = {**{x: part.schema.field(x).type for x in (*spec.dims, *held)}, FIXED: pa.int64(), IMPLIED: pa.int64()}
    return pa.table({x: pa.array(c, kinds[x]) for x, c in zip(names, columns, strict=True)})
