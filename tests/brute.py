"""Brute-force cubes over small Python tables."""

from itertools import combinations


def cells(rows, n):
    """(mask, values) -> list of row numbers, for all cells."""
    out = {}
    for k in range(n + 1):
        for dims in combinations(range(n), k):
            for at, row in enumerate(rows):
                out.setdefault((sum(1 << d for d in dims), tuple(row[d] if d in dims else None for d in range(n))), []).append(at)
    return out


def intervals(rows, n, absorb_root=False):
    """(fixed, implied, values) -> row numbers, by scanning each cell's bound dimensions in order."""
    const = lambda group, d: len({repr(rows[i][d]) for i in group}) == 1
    found = {}
    for (mask, values), group in cells(rows, n).items():
        kept, implied = [], 0
        for d in range(n):
            inside = [i for i in range(len(rows)) if all(repr(rows[i][s]) == repr(values[s]) for s in kept)]
            forced = (kept or absorb_root) and const(inside, d)
            if mask >> d & 1 and not forced:
                kept.append(d)
            elif forced:
                implied |= 1 << d
        fixed = sum(1 << d for d in kept)
        bound = fixed | implied
        key = (fixed, implied, tuple(rows[group[0]][d] if bound >> d & 1 else None for d in range(n)))
        found.setdefault(key, set()).add((mask, values))
        assert mask & ~bound == 0 and fixed & ~mask == 0
    return {k: (v, [i for i in range(len(rows)) if all(repr(rows[i][d]) == repr(k[2][d]) for d in range(n) if k[0] >> d & 1)]) for k, v in found.items()}
