"""Exact Jaccard join on word n-grams by adaptive multi-match prefixes.

Two sets with Jaccard similarity t or more share at least ceil(t * n) members of the larger, so for any k the first
n - ceil(t * n) + k members of both, in one global order, have k in common. A longer prefix (larger k)
touches more lists but demands more matches before a pair is looked at. Each document picks its k by cost: how many
entries the lists of its prefix hold, against how many candidates would be left to verify. A pair needs as
many matches as the smaller of both k.

1. Sets are made once per distinct text; documents with equal sets are one node.
2. The global order is by document frequency, counted over all documents (rare first), then by hash. A bounded
   table holds the most frequent shingles, a bitmap of fixed size tells which of the others are in several
   documents. Any order is right, so what these bounds blur costs time only.
3. Prefix entries meet by shingle. Rare shingles' lists are short, and give pairs with their matches. Shingles
   of the table would give pairs as the square of their list, so their entries give links to the list's leader instead.
4. Pairs with enough matches, and links to leaders, are joined to *groups* that contain every similar pair. Sets that meet by
   chance would join in a group of most of a large corpus, so pairs are first held against a bound of their overlap: each set
   has a bitmap of its hashes, and a bit that the other lacks is a member that the other lacks. Groups of several blocks fall apart
   by the same bound, all pairs of neighbouring sizes at once. No similar pair is above it, so none is lost.
5. Groups are verified in blocks of bounded size, all sets of two blocks at once, by exact intersection; a block
   returns a spanning forest of its links, so rows stay in proportion to documents.
6. Components of the verified links are the result.

Prefix matching uses 32 bits of a shingle's hash below its shard: a collision only adds a candidate.
Verification compares 64-bit hashes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import LOWER, distinct_rows, flat, given_back, shingles, steps, stored, word_hashes, word_spans
from .components import components

WIDTH = 5
#: Similarity as a fraction: 100 * intersection >= 75 * union.
TIMES, OF = 75, 100
#: Entries of the frequency table (12 bytes each), and the frequency from which a shingle is held in it.
TABLE_ENTRIES, FREQUENT = 1 << 18, 48
#: How many more matches than one a prefix may ask for.
STEPS_K = (1, 2, 4, 8, 16)
#: Bits of a shingle's hash that address the bitmap of shingles in several documents (8 MB).
BITMAP_BITS = 26
#: Shingles that a shard of the frequency count or of the prefix lists is made for.
SHARD_ENTRIES = 1 << 20
#: Documents of a block of a group, and about how many shingles they have together (8 bytes each).
BLOCK, BLOCK_SHINGLES = 256, 400_000
#: Least bits of a set's bitmap, and sets of a block when bitmaps are compared and about the bytes of their bitmaps.
SKETCH_BITS, SKETCH_BLOCK, SKETCH_BYTES = 256, 2048, 4 << 20
#: Sets of similar sizes are in one class of sizes or in two that are next to each other: OF / TIMES is less than this.
SIZE_CLASS = 1.34


def _sets(batch: pa.RecordBatch, column: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of each row, and their offsets."""
    data, at = flat(batch.column(column))
    data = LOWER[data]
    starts, ends, first = word_spans(data, at)
    found, offsets = shingles(word_hashes(data, starts, ends), first, WIDTH)
    return distinct_rows(found, offsets)


def _node(members: np.ndarray) -> int:
    return int.from_bytes(hashlib.blake2b(members.tobytes(), digest_size=8).digest(), "little", signed=True)


def _sketch(members: np.ndarray) -> bytes:
    """A bitmap of the hashes, of two to four bits for each; the wider of two is folded by its halves."""
    bits = max(SKETCH_BITS, 1 << (2 * len(members) - 1).bit_length())
    has = np.zeros(bits, bool)
    has[(members & np.uint64(bits - 1)).astype(np.int64)] = True
    return np.packbits(has, bitorder="little").tobytes()


def _required(n: np.ndarray) -> np.ndarray:
    """Least overlap with any partner: the least m with OF * m >= TIMES * n."""
    return -(-TIMES * n // OF)


def nodes(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """(id, digest, n_shingles, node, sketch): the digest is the text's, the node is a hash of the set, null if it is empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, text_col):
            members, at = _sets(batch, 2)
            names = [_node(members[a:b]) if b > a else None for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
            sketches = [_sketch(members[a:b]) if b > a else None for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(np.diff(at), pa.int64()), pa.array(names, pa.int64()), pa.array(sketches, pa.binary())], names=["id", "digest", "n_shingles", "node", "sketch"])

    kind = docs.schema[id_col].dataType.simpleString()
    text = docs[text_col].cast("string")
    return docs.select(id_col, F.xxhash64(text).alias("digest"), text.alias(text_col)).mapInArrow(lambda b: given_back(run(b)), f"id {kind}, digest long, n_shingles long, node long, sketch binary")


def _shards(values: np.ndarray, bits: int) -> np.ndarray:
    return (values >> np.uint64(64 - bits)).astype(np.int64) if bits else np.zeros(len(values), np.int64)


def _ends(first: np.ndarray, n: int) -> list[int]:
    """Where runs that begin at `first` end, none if there are none."""
    return [*first[1:].tolist(), n][: len(first)]


def _short(values: np.ndarray, bits: int) -> np.ndarray:
    """The 32 bits below the shard's."""
    return (values >> np.uint64(32 - bits)).astype(np.uint32)


class Frequent:
    """Hashes (the first 32 bits) and frequencies of the most frequent shingles, and the bitmap of repeated ones."""

    def __init__(self, hashes: np.ndarray, counts: np.ndarray, several: np.ndarray):
        order = np.argsort(hashes)
        self.hashes, self.counts, self.several = hashes[order], counts[order], several

    def of(self, members: np.ndarray) -> np.ndarray:
        """Frequency of each as far as it is held: 1 alone, 2 repeated, FREQUENT or more from the table."""
        key = (members >> np.uint64(32)).astype(np.uint32)
        place = key >> np.uint32(32 - BITMAP_BITS)
        out = 1 + (self.several[place >> np.uint32(3)] >> (place & np.uint32(7)).astype(np.uint8) & 1).astype(np.int64)
        if len(self.hashes):
            at = np.minimum(np.searchsorted(self.hashes, key), len(self.hashes) - 1)
            out = np.where(self.hashes[at] == key, self.counts[at], out)
        return out


def _packed(keys: np.ndarray, times: np.ndarray) -> bytes:
    """Distinct sorted keys as differences, and the counts that are more than one with their places."""
    gaps, more = np.diff(keys), np.flatnonzero(times > 1)
    small = not len(gaps) or gaps.max() < 1 << 16
    head = np.array([small, len(more), keys[0]], np.uint32)
    return head.tobytes() + more.astype(np.uint32).tobytes() + times[more].astype(np.uint32).tobytes() + gaps.astype(np.uint16 if small else np.uint32).tobytes()


def _unpacked(blob: bytes) -> tuple[np.ndarray, np.ndarray]:
    small, n, first = np.frombuffer(blob, np.uint32, 3).tolist()
    more, counts = np.frombuffer(blob, np.uint32, n, 12), np.frombuffer(blob, np.uint32, n, 12 + 4 * n)
    gaps = np.frombuffer(blob, np.uint16 if small else np.uint32, offset=12 + 8 * n)
    keys = np.cumsum(np.concatenate([[first], gaps]), dtype=np.uint32)
    times = np.ones(len(keys), np.int64)
    times[more] = counts
    return keys, times


def frequencies(texts: DataFrame, text_col: str, bits: int) -> Frequent:
    """Counts over all rows. Tasks sum what occurs several times in 16 MB of text, and send sorted 32-bit hashes as packed
    differences with the counts that are not 1, so there is no row for each shingle, and a shingle of all documents is one entry for each 16 MB."""

    def send(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, text_col, 16 << 20):
            members = np.concatenate([_sets(x, 0)[0] for x in steps(iter([batch]), text_col)])
            keys, times = np.unique((members >> np.uint64(32)).astype(np.uint32), return_counts=True)
            shard = keys >> np.uint32(32 - bits) if bits else np.zeros(len(keys), np.uint32)
            which, first = np.unique(shard, return_index=True)
            packed = [_packed(keys[a:b], times[a:b]) for a, b in zip(first.tolist(), _ends(first, len(keys)), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(which.astype(np.int32)), pa.array(packed, pa.binary())], names=["shard", "packed"])

    per_shard = max(1, TABLE_ENTRIES >> bits)

    def count(part: pa.Table) -> pa.Table:
        every = [_unpacked(x) for x in part.column("packed").to_pylist()]
        keys, of = np.unique(np.concatenate([k for k, _ in every]), return_inverse=True)
        n = np.bincount(of, np.concatenate([t for _, t in every])).astype(np.int64)
        top = np.flatnonzero(n >= FREQUENT)
        if len(top) > per_shard:
            top = top[np.argpartition(-n[top], per_shard)[:per_shard]]
        # this shard's part of the bitmap, as one row with n = 0
        size = 1 << max(0, BITMAP_BITS - bits)
        mine = np.zeros(size, bool)
        mine[((keys[n > 1] >> np.uint32(32 - BITMAP_BITS)).astype(np.int64)) & (size - 1)] = True
        shard = part.column("shard")[0].as_py()
        return pa.table({"key": pa.array([shard, *keys[top].tolist()], pa.int64()), "n": pa.array([0, *n[top].tolist()], pa.int64()), "bitmap": pa.array([np.packbits(mine, bitorder="little").tobytes(), *[None] * len(top)], pa.binary())})

    sent = texts.select(text_col).mapInArrow(lambda b: given_back(send(b)), "shard int, packed binary")
    got = sent.groupBy("shard").applyInArrow(count, "key long, n long, bitmap binary").toArrow()  # TABLE_ENTRIES rows and the bitmap at most
    keys, n = got.column("key").to_numpy(), got.column("n").to_numpy()
    several = np.zeros(1 << (BITMAP_BITS - 3), np.uint8)
    for i in np.flatnonzero(n == 0).tolist():
        part = np.frombuffer(got.column("bitmap")[i].as_py(), np.uint8)
        several[int(keys[i]) * len(part) :][: len(part)] = part
    return Frequent(keys[n > 0].astype(np.uint32), n[n > 0], several)


def choose_prefix(members: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, int]:
    """The prefix of one set in the global order, and how many matches it asks for.

    Cost: entries of the lists touched, and to verify a candidate its whole set; candidates are
    estimated as the entries over the matches that each must have.
    """
    order = np.lexsort((members, counts))
    n = len(members)
    base = n - int(_required(np.int64(n)))
    entries = np.cumsum(np.maximum(counts[order] - 1, 0))
    best, size, k = None, base + 1, 1
    for more in STEPS_K:
        if base + more > n:
            break
        touched = float(entries[base + more - 1])
        cost = touched + 2.0 * (base + more) + touched / more * n / 8
        if best is None or cost < best:
            best, size, k = cost, base + more, more
    return order[:size], k


def prefixes(texts: DataFrame, text_col: str, table: Frequent, bits: int) -> DataFrame:
    """Packed prefix lists by shard (kind 0), and entries of table shingles as rows of their own (kind 1)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, text_col, 8 << 20):
            seen: set[int] = set()
            names, sizes, ks, rare, owner, heavy = [], [], [], [], [], []
            for part in steps(iter([batch]), text_col):
                members, at = _sets(part, 0)
                counts = table.of(members)
                for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True):
                    if a == b or (name := _node(members[a:b])) in seen:
                        continue
                    seen.add(name)
                    mine, often = members[a:b], counts[a:b]
                    chosen, k = choose_prefix(mine, often)
                    frequent = often[chosen] >= FREQUENT
                    # what no other document has meets nothing: its entries stay here, most of all entries
                    rare.append(mine[chosen[(often[chosen] > 1) & ~frequent]])
                    owner.append(np.full(len(rare[-1]), len(names), np.uint32))
                    # the leader of a list is the set with the smallest part of its own, so that most are near it
                    rank = int((often < FREQUENT).sum() * 1000 // (b - a))
                    heavy.append((name, rank, (mine[chosen[frequent]] >> np.uint64(32)).astype(np.int64)))
                    names.append(name)
                    sizes.append(b - a)
                    ks.append(k)
            names_, sizes_, ks_ = np.array(names, np.int64), np.array(sizes, np.int64), np.array(ks, np.int64)
            keys, of = (np.concatenate(rare), np.concatenate(owner)) if rare else (np.empty(0, np.uint64), np.empty(0, np.uint32))
            order = np.argsort(keys)
            keys, of = keys[order], of[order]
            which, first = np.unique(_shards(keys, bits), return_index=True)
            rows = {"kind": [], "shard": [], "keys": [], "owner": [], "nodes": [], "node": [], "rank": []}
            for s, a, b in zip(which.tolist(), first.tolist(), _ends(first, len(keys)), strict=True):
                used, local = np.unique(of[a:b], return_inverse=True)
                facts = np.column_stack([names_[used], sizes_[used], ks_[used]])
                for key, value in zip(rows, (0, s, _short(keys[a:b], bits).tobytes(), local.astype(np.uint16 if len(used) < 1 << 16 else np.uint32).tobytes(), facts.tobytes(), None, None), strict=True):
                    rows[key].append(value)
            kinds = (pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.binary(), pa.int64(), pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(rows.values(), kinds, strict=True)], names=list(rows))
            n = [len(h) for *_, h in heavy]
            if sum(n):
                yield pa.RecordBatch.from_arrays([pa.array(np.ones(sum(n), np.int32)), pa.array(np.concatenate([h for *_, h in heavy])), pa.nulls(sum(n), pa.binary()), pa.nulls(sum(n), pa.binary()), pa.nulls(sum(n), pa.binary()), pa.array(np.repeat([h[0] for h in heavy], n), pa.int64()), pa.array(np.repeat([h[1] for h in heavy], n), pa.int32())], names=list(rows))

    return texts.select(text_col).mapInArrow(lambda b: given_back(run(b)), "kind int, shard long, keys binary, owner binary, nodes binary, node long, rank int")


def _least_of(n: int, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nodes (of 0 to n - 1) that edges join to a smaller one, and the least node of each one's component."""
    root = np.arange(n)
    while True:
        low, high = np.minimum(root[a], root[b]), np.maximum(root[a], root[b])
        if (low == high).all():
            joined = np.flatnonzero(root != np.arange(n))
            return joined, root[joined]
        np.minimum.at(root, high, low)
        while (root[root] != root).any():
            root = root[root]


def _list_pairs(part: pa.Table) -> pa.Table:
    """Pairs of one shard's lists with how many matches they have here and how many they need.

    A list of more than FREQUENT sets is one that the table had no room for: each of its sets is paired with the smallest only,
    as matched as it needs to be, so that the group has them all and rows stay in proportion to entries.
    Pairs that have enough matches here are sent as links to the least set of those they join, as only groups are wanted: a list gives
    a row for each set, not for each pair. Pairs that still need matches of other shards go as they are. A link (`linked`) stands for
    other pairs, too, and says nothing of its own two sets.
    """
    keys, who, facts, base = [], [], [], 0
    for k, o, f in zip(part.column("keys").to_pylist(), part.column("owner").to_pylist(), part.column("nodes").to_pylist(), strict=True):
        keys.append(np.frombuffer(k, np.uint32))
        facts.append(np.frombuffer(f, np.int64).reshape(-1, 3))
        who.append(np.frombuffer(o, np.uint16 if len(o) == 2 * len(keys[-1]) else np.uint32).astype(np.int64) + base)
        base += len(facts[-1])
    table = np.concatenate(facts)
    # a node of several batches is one
    names, first, same = np.unique(table[:, 0], return_index=True, return_inverse=True)
    size, need = table[first, 1], table[first, 2]
    entries = np.unique(np.concatenate(keys).astype(np.uint64) << np.uint64(32) | same.ravel()[np.concatenate(who)].astype(np.uint64))
    key, node = entries >> np.uint64(32), (entries & np.uint64(0xFFFFFFFF)).astype(np.int64)
    edges = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]])) if len(key) else np.empty(0, np.int64)
    length = np.diff(np.concatenate([edges, [len(key)]]))
    long = length > FREQUENT
    owner = np.repeat(np.arange(len(length)), length)
    by_size = np.lexsort((node, size[node], owner)) if long.any() else np.empty(0, np.int64)
    leader = node[by_size[edges[long]]] if long.any() else np.empty(0, np.int64)
    inside = long[owner]
    star_x, star_y = node[inside], np.repeat(leader, length[long])
    stars = np.unique(np.column_stack([star_x, star_y])[star_x != star_y], axis=0)
    keep = (length > 1) & ~long
    begin, length = edges[keep], length[keep]
    found = []
    # entry i of a list with entry i + gap, for all lists at once
    for gap in range(1, int(length.max()) if len(length) else 0):
        some = length > gap
        begin, length = begin[some], length[some]
        n = length - gap
        left = np.repeat(begin, n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        a, b = node[left], node[left + gap]
        near = np.minimum(size[a], size[b]) * OF >= TIMES * np.maximum(size[a], size[b])
        found.append(a[near].astype(np.uint64) << np.uint64(32) | b[near].astype(np.uint64))
    pairs, n = np.unique(np.concatenate(found), return_counts=True) if found else (np.empty(0, np.uint64), np.empty(0, np.int64))
    a, b = (pairs >> np.uint64(32)).astype(np.int64), (pairs & np.uint64(0xFFFFFFFF)).astype(np.int64)
    least = np.minimum(need[a], need[b])
    open_ = n < least
    x, y = _least_of(len(names), np.concatenate([a[~open_], stars[:, 0]]), np.concatenate([b[~open_], stars[:, 1]]))
    enough = np.minimum(need[x], need[y])
    a, b = np.concatenate([a[open_], x]), np.concatenate([b[open_], y])
    n, least = np.concatenate([n[open_].astype(np.int64), enough]), np.concatenate([least[open_], enough])
    return pa.table({"x": pa.array(names[a]), "y": pa.array(names[b]), "n": pa.array(n), "need": pa.array(least), "linked": pa.array(n >= least)})


def _words(column: pa.ChunkedArray | pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Sketches by their width: which rows, and a row of 64-bit words for each."""
    raw, at = flat(column)
    width = np.diff(at)
    for w in np.unique(width).tolist():
        rows = np.flatnonzero(width == w)
        yield rows, raw[at[rows][:, None] + np.arange(w)].view(np.uint64)


def _folded(words: np.ndarray, width: int) -> np.ndarray:
    while words.shape[1] > width:
        words = words[:, : words.shape[1] // 2] | words[:, words.shape[1] // 2 :]
    return words


def _possible(n: np.ndarray, m: np.ndarray, in_n: np.ndarray, in_m: np.ndarray, both: np.ndarray) -> np.ndarray:
    """May sets of n and m members be similar, with so many bits in their sketches and in both?"""
    most = np.minimum(n - (in_n - both), m - (in_m - both))
    return most * OF >= TIMES * (n + m - most)


def _bits(words: np.ndarray) -> np.ndarray:
    return np.bitwise_count(words).sum(-1, dtype=np.int64)


def _near(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of pairs with the sizes and sketches of both sets, those that may be similar."""
    for batch in batches:
        n, m = batch.column("nx").to_numpy(), batch.column("ny").to_numpy()
        keep = np.zeros(len(n), bool)
        right = list(_words(batch.column("sy")))
        for rows, left in _words(batch.column("sx")):
            for others, words in right:
                mine, i, j = np.intersect1d(rows, others, return_indices=True)
                width = min(left.shape[1], words.shape[1])
                a, b = _folded(left[i], width), _folded(words[j], width)
                keep[mine] = _possible(n[mine], m[mine], _bits(a), _bits(b), _bits(a & b))
        yield pa.RecordBatch.from_arrays([x.filter(pa.array(keep)) for x in (batch.column("x"), batch.column("y"))], names=["x", "y"])


def _screen(part: pa.Table) -> pa.Table:
    """Links that join all sets within one block, or of two, that may be similar by their sketches."""
    name, size, side = (part.column(x).combine_chunks().to_numpy() for x in ("node", "n_shingles", "side"))
    same = not side.any()
    x, y = np.empty(0, np.int64), np.empty(0, np.int64)
    parts = list(_words(part.column("sketch")))
    for left, a in parts:
        for right, b in parts:
            one, two = (np.arange(len(left)), np.arange(len(right))) if same else (np.flatnonzero(side[left] == 0), np.flatnonzero(side[right] == 1))
            if not len(one) or not len(two) or (same and a.shape[1] > b.shape[1]):
                continue
            width = min(a.shape[1], b.shape[1])
            u, v, i, j = _folded(a[one], width), _folded(b[two], width), left[one], right[two]
            in_u, in_v = _bits(u), _bits(v)
            step = max(1, (1 << 20) // (len(v) * width))
            for k in range(0, len(u), step):
                both = _bits(u[k : k + step, None, :] & v[None])
                p, q = np.nonzero(_possible(size[i[k : k + step], None], size[j][None], in_u[k : k + step, None], in_v[None], both))
                x, y = _least_of(len(name), np.concatenate([x, i[k + p]]), np.concatenate([y, j[q]]))
    return pa.table({"x": pa.array(name[x]), "y": pa.array(name[y])})


def _verify(part: pa.Table) -> pa.Table:
    """A spanning forest of the links within one block or between two."""
    name = part.column("node").combine_chunks().to_numpy()
    side = part.column("side").combine_chunks().to_numpy()
    raw, at = flat(part.column("members"))
    members, at = raw.view(np.uint64), at // 8
    size = np.diff(at)
    known, column = np.unique(members, return_inverse=True)
    # members of one set only take no part in any intersection
    shared = np.bincount(column, minlength=len(known)) > 1
    rows = np.repeat(np.arange(len(size)), size)
    keep = shared[column]
    rows, column = rows[keep], (np.cumsum(shared) - 1)[column[keep]]
    parent = list(range(len(size)))

    def root(i: int) -> int:
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    one = np.flatnonzero(side == 0)
    two = one if (side == 0).all() else np.flatnonzero(side == 1)
    total = np.zeros((len(one), len(two)), np.float32)
    place = np.full(len(size), -1)
    place[one] = np.arange(len(one))
    other = np.full(len(size), -1)
    other[two] = np.arange(len(two))
    order = np.argsort(column, kind="stable")
    rows, column = rows[order], column[order]
    width, wide = 4096, int(column[-1]) + 1 if len(column) else 0
    for begin in range(0, wide, width):  # exact: counts stay under 2 ** 24
        a, b = np.searchsorted(column, [begin, begin + width])
        r, c = rows[a:b], column[a:b] - begin
        left, right = np.zeros((len(one), width), np.float32), np.zeros((len(two), width), np.float32)
        left[place[r[place[r] >= 0]], c[place[r] >= 0]] = 1
        right[other[r[other[r] >= 0]], c[other[r] >= 0]] = 1
        total += left @ right.T
    common = total.astype(np.int64)
    union = size[one][:, None] + size[two][None, :] - common
    x, y = [], []
    for i, j in zip(*np.nonzero(common * OF >= TIMES * union), strict=True):
        u, v = root(int(one[i])), root(int(two[j]))
        if u != v:
            parent[u] = v
            x.append(name[one[i]])
            y.append(name[two[j]])
    return pa.table({"x": pa.array(x, pa.int64()), "y": pa.array(y, pa.int64())})


def _split(grouped: DataFrame, large: DataFrame, sketches: DataFrame) -> DataFrame:
    """The large groups as smaller ones of sets that may be similar; sets that are similar to none go."""
    mine = grouped.join(large, "component", "left_semi").join(sketches, "node").dropDuplicates(["node"]).withColumn("class", F.floor(F.log("n_shingles") / F.log(F.lit(SIZE_CLASS))).cast("int"))
    mine = stored(mine.select("component", "class", "node", "n_shingles", "sketch"), "nearby-large")
    blocks = F.greatest(F.ceil(F.count(F.lit(1)) / SKETCH_BLOCK), F.ceil(F.sum(F.octet_length("sketch")) / SKETCH_BYTES)).cast("int")
    per = stored(mine.groupBy("component", "class").agg(blocks.alias("own")), "nearby-classes")
    for name, step in (("up", 1), ("down", -1)):
        per = per.join(per.select("component", (F.col("class") - step).alias("class"), F.col("own").alias(name)), ["component", "class"], "left")
    mine = mine.join(per, ["component", "class"]).withColumn("block", F.pmod(F.xxhash64("node"), F.col("own")).cast("int"))
    # a block meets each later block of its class, itself, and all of the next class
    place = lambda c, next_, low, high, side: F.struct(c.alias("class"), F.lit(next_).alias("next"), low.alias("low"), high.alias("high"), side.cast("int").alias("side"))
    every = lambda name, f: F.transform(F.sequence(F.lit(0), F.col(name) - 1), f)
    c, own = F.col("class"), F.col("block")
    places = F.array(every("own", lambda o: place(c, 0, F.least(own, o), F.greatest(own, o), own > o)), every("up", lambda o: place(c, 1, own, o, F.lit(0))), every("down", lambda o: place(c - 1, 1, o, own, F.lit(1))))
    met = mine.select("component", "node", "n_shingles", "sketch", F.explode(F.flatten(F.array_compact(places))).alias("at"))
    met = met.select("component", "at.*", "node", "n_shingles", "sketch")
    links = met.groupBy("component", "class", "next", "low", "high").applyInArrow(_screen, "x long, y long")
    smaller = components(links, "x", "y", "nearby-screened").join(grouped.drop("component"), "node")
    return grouped.join(large, "component", "left_anti").unionByName(smaller)


def linked_rows(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, digest (of the text), n_shingles, first.

    first is the (id, digest) of the component's row with the least id, then digest, by which its rows can be told apart where ids repeat. Its id is the least id that links reach, the row's own included; ids that are null are never the
    least unless a component has no other. Rows whose text is null or has no words have 0 shingles and
    are linked with nothing: their component is their own id. Rows may repeat. Further columns are not
    read. An empty table gives an empty result.
    """
    every = stored(nodes(docs, id_col, text_col), "nearby-nodes")
    found = every.where("node is not null")
    total = found.agg(F.coalesce(F.sum("n_shingles"), F.lit(0)).alias("n")).first()["n"]
    bits = max(4, min(20, int(total / SHARD_ENTRIES).bit_length()))
    texts = docs.select(docs[text_col].cast("string").alias(text_col))
    table = frequencies(texts, text_col, bits)
    lists = stored(prefixes(texts, text_col, table, bits), "nearby-prefixes", "kind")

    pairs = lists.where("kind = 0").select("shard", "keys", "owner", "nodes").groupBy("shard").applyInArrow(_list_pairs, "x long, y long, n long, need long, linked boolean")
    met = stored(pairs.groupBy("x", "y").agg(F.sum("n").alias("n"), F.min("need").alias("need"), F.max("linked").alias("linked")).where("n >= need").select("x", "y", "linked"), "nearby-pairs")
    direct = met.where("not linked")
    ends = direct.select(F.explode(F.array("x", "y")).alias("node")).distinct()
    known = stored(found.join(ends, "node", "left_semi").select("node", "n_shingles", "sketch").dropDuplicates(["node"]), "nearby-sketches")
    sided = [known.select(F.col("node").alias(x), F.col("n_shingles").alias(f"n{x}"), F.col("sketch").alias(f"s{x}")) for x in "xy"]
    near = direct.select("x", "y").join(sided[0], "x").join(sided[1], "y").select("x", "y", "nx", "ny", "sx", "sy").mapInArrow(lambda b: given_back(_near(b)), "x long, y long")
    light = met.where("linked").select("x", "y").unionByName(near)
    heavy = lists.where("kind = 1").select("shard", "node", "rank")
    # one row for each shingle of the table, TABLE_ENTRIES at most
    leaders = heavy.groupBy("shard").agg(F.min(F.struct("rank", "node"))["node"].alias("leader"))
    stars = heavy.join(F.broadcast(leaders), "shard").where("node <> leader").select(F.col("node").alias("x"), F.col("leader").alias("y")).distinct()
    groups = components(light.unionByName(stars), "x", "y", "nearby-groups")  # (node, component)

    # blocks of each group, by hash
    sizes = found.groupBy("node").agg(F.min("id").alias("id"), F.min("n_shingles").alias("n_shingles"))
    member = stored(groups.join(sizes, "node"), "nearby-grouped")
    per_group = lambda rows: rows.groupBy("component").agg(F.count(F.lit(1)).alias("m"), F.sum("n_shingles").alias("s"))
    large = per_group(member).where((F.col("m") > BLOCK) | ((F.col("m") > 2) & (F.col("s") > BLOCK_SHINGLES))).select("component")
    if not large.isEmpty():
        member = _split(member, large, found.select("node", "sketch"))
    many = per_group(member)
    blocks = F.least(F.col("m"), F.greatest(F.ceil(F.col("m") / BLOCK), F.ceil(F.col("s") / BLOCK_SHINGLES))).cast("int")
    member = stored(member.join(many, "component").select("component", "node", "id", blocks.alias("blocks"), F.pmod(F.xxhash64("node"), blocks).cast("int").alias("block")), "nearby-members")

    wanted = member.select(F.col("id").alias("wanted")).distinct()
    chosen = docs.select(F.col(id_col).alias("id"), docs[text_col].cast("string").alias(text_col)).join(wanted, F.col("id").eqNullSafe(F.col("wanted")), "left_semi")

    def show(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in steps(batches, text_col):
            members, at = _sets(batch, 0)
            blobs = [members[a:b].tobytes() for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array([_node(members[a:b]) for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)], pa.int64()), pa.array(blobs, pa.binary())], names=["node", "members"])

    sets = chosen.select(text_col).mapInArrow(lambda b: given_back(show(b)), "node long, members binary").join(member, "node")
    # a block meets each later block of its group, and itself
    at = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other")
    meets = sets.select("component", "node", "members", "block", at)
    low, high = F.least("block", "other"), F.greatest("block", "other")
    meets = meets.select("component", low.alias("low"), high.alias("high"), "node", "members", (F.col("block") != low).cast("int").alias("side"))
    links = meets.groupBy("component", "low", "high").applyInArrow(_verify, "x long, y long")
    linked = components(links, "x", "y", "nearby-links").select("node", F.col("component").alias("group"))

    row = F.struct(F.col("id").isNull().alias("last"), "id", "digest")
    least = found.join(linked, "node").groupBy("group").agg(F.min(row).alias("least"))
    by_node = linked.join(least, "group").select("node", "least")
    alone = found.groupBy("node").agg(F.min(row).alias("own"))
    named = alone.join(by_node, "node", "left").select("node", F.coalesce("least", "own").alias("first"))
    out = every.join(named, "node", "left")
    return out.select(F.col("id").alias(id_col), "digest", "n_shingles", F.when(F.col("node").isNull(), row).otherwise(F.col("first")).alias("first"))


def join(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: id, n_shingles, component_id, the id of `linked_rows`' first."""
    return linked_rows(docs, id_col, text_col).select(id_col, "n_shingles", F.col("first.id").alias("component_id"))


def op3_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join(spark.read.parquet(f"{sf_dir}/documents.parquet"))
