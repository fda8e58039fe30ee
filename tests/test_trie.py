import random

import pytest
from brute import cells, intervals

from intervalcube.plans.trie_local import ImplicationTrie
from intervalcube.sources.workloads import EXAMPLE_ROWS

TUPLES = [r[:4] for r in EXAMPLE_ROWS]


def built(rows, n=4):
    trie = ImplicationTrie(n)
    for r in rows:
        trie.insert(r)
    return trie


def test_insertion_cases():
    trie, seen = ImplicationTrie(4), []
    for r in TUPLES:
        trie.insert(r)
        seen.append(trie.last_case)
    assert seen == ["new leaf", "split", "new leaf", "split", "new leaf", "new leaf"]
    assert len(list(trie.nodes())) == 8
    keys = {tuple(sorted(k.items())) for _, k, *_ in trie.nodes()}
    assert tuple(sorted({0: "S2", 3: "D2"}.items())) in keys and tuple(sorted({1: "C3", 2: "P2"}.items())) in keys
    trie.insert(TUPLES[0])
    assert trie.last_case == "duplicate" and len(list(trie.nodes())) == 8
    trie.insert(("S1", "C1", "P3", "D2"))
    assert trie.last_case == "new leaf" and len(list(trie.nodes())) == 9


def test_example_counts():
    stats = {}
    found = list(built(TUPLES).intervals(stats))
    assert len(found) == 32 and stats["initial_nodes"] == 8 and stats["merges"] == 10
    s1 = [(f, i) for f, i, v, _ in found if v.get(0) == "S1"]
    assert sorted(s1) == sorted([(0b0001, 0b0010), (0b1001, 0b0010), (0b1001, 0b0010), (0b0101, 0b1010), (0b0101, 0b1010)])


@pytest.mark.parametrize("order,want", [((0, 1, 2, 3), 33), ((3, 2, 1, 0), 47), ((1, 2, 0, 3), 38)])
def test_orders(order, want):
    rows = [tuple(r[d] for d in order) for r in TUPLES]
    assert len(list(built(rows).intervals())) + 1 == want == len(intervals(rows, 4))


def test_random_tables():
    rng = random.Random(1)
    for _ in range(60):
        n, m = rng.randint(1, 5), rng.randint(0, 25)
        rows = [tuple(rng.choice([None, "a", "b", "*"][: rng.randint(1, 4)]) for _ in range(n)) for _ in range(m)]
        trie = built(rows, n)
        shuffled = rng.sample(rows, len(rows))
        assert trie.same_as(built(shuffled, n)) and trie.same_as(ImplicationTrie.from_sorted([(r, (1,)) for r in rows], n))
        half = len(rows) // 2
        assert trie.same_as(built(rows[:half], n).merged_with(built(rows[half:], n)))
        want = {(f, i, v): len(g) for (f, i, v), (_, g) in intervals(rows, n).items() if f}
        got = {(f, i, tuple(v.get(d) for d in range(n))): s[0] for f, i, v, s in trie.intervals()}
        assert got == want
        covered = [c for (c, _) in intervals(rows, n).values() for c in c]
        assert len(covered) == len(set(covered)) == len(cells(rows, n))
        leaves = sum(leaf for *_, leaf in trie.nodes())
        interior = sum(not leaf for *_, leaf in trie.nodes())
        assert leaves == len(set(rows)) and interior <= max(0, leaves - 1)


def test_reduction_chain():
    sizes = [sorted(len(k.key) for k in root.kids.values()) for root in built(TUPLES).reduction_chain()]
    assert len(sizes) == 4 and sizes[-1] == [1, 1]
