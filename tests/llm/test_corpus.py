"""Operators over the corpus, against brute force and SQL."""

import math
import os
import random
import re
import zlib
from collections import Counter, defaultdict

import pytest

from intervalcube.llm import common, components, language_id, language_model, line_dedup, mixing, near_duplicates, queries, topk

WORD = "[^\x20\x09-\x0d]+"


def low(text):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "")


@pytest.mark.parametrize("name", sorted(queries.ORACLE))
def test_matches_sql(agrees, name):
    agrees(queries.QUERIES[name], queries.ORACLE[name])


def test_topk_edges(spark):
    rows = [(0, [1.0, 2.0], 1), (50, [1.0, float("nan")], 1), (1, None, 1), (2, [3.0, 1.0], 1), (3, [3.0, 1.0], 1), (100, [1.0], 1), (100, [1.0], 1), (4, [2.0], 1), (150, [], 1), (5, [1e3, None], 1), (None, [1.0, 1.0], 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, rank int")
    got = {(r.query_id, r["rank"], r.vec_id, r.score) for r in topk.top_k(df).collect()}
    assert got == {(0, 1, 2, 327680), (0, 2, 3, 327680), (100, 1, 4, 131072)}
    assert topk.top_k(df.limit(0)).count() == 0
    rng = random.Random(1)
    vectors = [(i, [float(rng.randint(-2, 2)) for _ in range(3)]) for i in range(400)]
    got = {(r.query_id, r["rank"]): (r.vec_id, r.score) for r in topk.top_k(spark.createDataFrame(vectors, "vec_id long, embedding array<double>")).collect()}
    for q in range(0, 400, 50):
        best = sorted(((-sum(int(256 * a) * int(256 * b) for a, b in zip(vectors[q][1], v, strict=True)), i) for i, v in vectors if i != q))[:5]
        assert [got[q, k] for k in range(1, 6)] == [(i, -s) for s, i in best]


def brute_components(rows):
    sets, lists, parent = {}, defaultdict(list), {}

    def root(i):
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    for i, text in rows:
        w = re.findall(WORD, low(text))
        sets[i] = frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset()
        parent[i] = i
        for x in sets[i]:
            lists[x].append(i)
    for i in sets:
        common = Counter(j for x in sets[i] for j in lists[x] if j < i)
        for j, n in common.items():
            if 100 * n >= 75 * (len(sets[i]) + len(sets[j]) - n):
                a, b = root(i), root(j)
                parent[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), root(i)) for i in sets}


def near_rows(seed, n, most):
    rng = random.Random(seed)
    base = [[rng.choice("abcdefghijklmnop") * rng.randint(1, 2) + str(rng.randint(0, 99)) for _ in range(60)] for _ in range(3)]
    out = []
    for i in range(n):
        rate = rng.random() * most
        out.append((i, " ".join(w if rng.random() > rate else f"m{rng.randint(0, 10**6)}" for w in rng.choice(base))))
    return out + [(n + 1, None), (n + 2, ""), (n + 3, " \n"), (n + 4, "one two"), (n + 5, "One TWO"), (n + 6, "a b c d e"), (n + 7, "a b c d e a b c d e a b c d e")]


@pytest.mark.parametrize("seed,n,most", [(1, 60, 0.05), (2, 700, 0.12)])
def test_near_duplicates(spark, seed, n, most):
    rows = near_rows(seed, n, most)
    df = spark.createDataFrame([(*r, "x") for r in rows], "doc_id long, text string, node string")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates.join(df).collect()}
    assert got == brute_components(rows)


def test_near_duplicates_on_documents_and_edges(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates.op3_near_duplicates(spark, sf).collect()}
    assert got == brute_components([(r.doc_id, r.text) for r in docs.collect()])
    assert near_duplicates.join(docs.limit(0)).count() == 0
    twice = near_duplicates.join(spark.createDataFrame([(1, "a b c"), (1, "a b c"), (None, "a b c"), (2, "z")], "doc_id long, text string")).collect()
    assert sorted((r.doc_id or 0, r.component_id) for r in twice) == [(0, 1), (1, 1), (1, 1), (2, 2)]


def test_components(spark):
    rng = random.Random(3)
    edges = [(i, i + 1) for i in range(0, 300)] + [(rng.randint(1000, 1400), rng.randint(1000, 1400)) for _ in range(150)]
    got = {r.node: r.component for r in components.components(spark.createDataFrame(edges, "a long, b long"), "a", "b", "t").collect()}
    parent = {x: x for e in edges for x in e if e[0] != e[1]}
    changed = True
    while changed:
        changed = False
        for a, b in edges:
            if a != b and parent[a] != parent[b]:
                parent[a] = parent[b] = min(parent[a], parent[b])
                changed = True
    assert got == parent


def test_line_dedup(spark):
    passage = "\n".join(" ".join(f"w{k}{j}" for j in range(20)) for k in range(4))
    long_line = " ".join(f"z{j}" for j in range(60))
    rows = [(3, f"intro\n{passage}\nend", 0), (1, f"{passage}\nother words", 0), (2, f"short\n\n{long_line}\nshort", 0), (4, long_line, 0), (5, "short\nshort\nshort", 0), (6, None, 0), (7, "", 0), (8, f"{long_line}\nx\n{long_line}", 0), (None, "a\nb", 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_deleted int")
    got = {r.doc_id: (r.text, r.n_deleted) for r in line_dedup.dedup_lines(df).collect()}
    assert got == {1: (rows[1][1], 0), 2: (rows[2][1], 0), 3: ("intro\nend", 4), 4: ("", 1), 5: (rows[4][1], 0), 6: (None, 0), 7: ("", 0), 8: ("x", 2), None: ("a\nb", 0)}
    assert line_dedup.dedup_lines(df.limit(0)).count() == 0


def test_fewer_fingerprints_than_windows(spark):
    rng = random.Random(4)
    passage = [" ".join(f"p{rng.randint(0, 10**6)}" for _ in range(10)) for _ in range(12)]
    text = lambda k: [" ".join(f"t{k}-{rng.randint(0, 10**6)}" for _ in range(rng.randint(1, 12))) for _ in range(60)]
    rows = [(k, "\n".join([*text(k), *(passage if k % 2 else []), *text(k)]), "x") for k in range(30)]
    rows += [(99, "\n".join(text(99) * 100), "x"), (None, "\n".join(passage), "x"), (None, "\n".join(passage), "x")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lines string")
    marked = line_dedup.fingerprints(line_dedup.line_table(df, "doc_id", "text"), 50).cache()
    every = line_dedup.windows(marked, 50).cache()
    assert marked.count() < 0.5 * every.count()
    assert every.selectExpr("id", "digest", "last").distinct().count() == every.selectExpr("id", "digest", "first", "last").distinct().count()
    got = {r.doc_id: r for r in line_dedup.dedup_lines(df).collect()}
    assert got[None].n_deleted == 0 and all(got[k].n_deleted == (12 if k % 2 else 0) for k in range(30))
    assert got[99].n_deleted == 60 * 99 and got[99].lines == "x"


def test_intermediate_tables_are_deleted(spark, monkeypatch):
    monkeypatch.setattr(common, "_MADE", [])
    kept = common.stored(spark.range(6), "discard-test")
    folder = os.path.dirname(kept.inputFiles()[0]).removeprefix("file://")
    assert kept.count() == 6 and os.path.exists(folder)
    assert common.discard(spark) == 1 and common.discard(spark) == 0 and not os.path.exists(folder)


def test_mixing_targets_over_several_ranges(spark):
    """300 sources in several ranges against the reshared shares, found round by round in Python."""
    sizes = {f"0s{i:03}": (i * 7919) % 5000 if i % 11 else 0 for i in range(300)} | {"1": 123456}
    weight = {k: i % 3 + 1 for i, k in enumerate(sorted(sizes))}
    target, capped = {}, set()
    while True:
        left = sum(sizes.values()) - sum(3 * sizes[k] for k in capped)
        free = sum(w for k, w in weight.items() if k not in capped)
        target = {k: 3 * sizes[k] if k in capped else left * weight[k] / free for k in sizes}
        new = {k for k in sizes if target[k] > 3 * sizes[k]}
        if not new:
            break
        capped |= new
    rows = spark.createDataFrame(list(sizes.items()), "source_key string, source_size long")
    spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
    try:
        ranged = mixing._ranged(rows, "mixing-test", "source_key")
        assert ranged.select("range_id").distinct().count() > 1
        got = {r.source_key: r.target for r in mixing.targets(rows).collect()}
    finally:
        spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
    assert set(got) == set(target) and 0 < len(capped) < 301
    assert all(got[k] == pytest.approx(target[k], rel=1e-9, abs=1e-9) for k in got)


def test_mixing_edges(spark):
    rows = [(i, "w " * (i % 7), None if i % 5 == 0 else f"s{i % 3}", 9) for i in range(300)] + [(1, "w", "s1", 9), (None, "a b", "empty", 9), (777, None, "none", 9)]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string, size int")
    got = mixing.mix(df).collect()
    assert len(got) == len(rows) and all(r.taken <= 3 * r.size for r in got)
    assert sorted(map(repr, got)) == sorted(map(repr, mixing.mix(df.repartition(5)).collect()))
    taken, target = Counter(), {}
    for r in got:
        taken[r.source] += r.taken
        target[r.source] = r.target
    assert all(abs(taken[s] - t) <= 6 for s, t in target.items())
    assert abs(sum(target.values()) - sum(r.size for r in got)) < 1e-6
    assert mixing.mix(df.limit(0)).count() == 0
    assert mixing.take(df).count() == sum(r.copies for r in got)


def test_language_model(spark, sf):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()] + [(10_001, None), (10_002, ""), (10_002, "")]
    tokens = [(i, [*re.findall(WORD, low(x)), ""]) for i, x in docs]
    held = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i, _ in docs}
    counts = Counter(w for i, t in tokens if not held[i] for w in t)
    n, v = sum(counts.values()), len(counts)
    got = sorted(language_model.score(spark.createDataFrame(docs, "doc_id long, text string")).collect(), key=lambda r: r.doc_id)
    for r, (_, t) in zip(got, sorted(tokens, key=lambda x: x[0]), strict=True):
        assert (r.n_tokens, r.n_known, r.train_tokens, r.held_out) == (len(t), sum(counts[w] > 0 for w in t), n, held[r.doc_id])
        assert math.isclose(r.base_score, sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in t), rel_tol=1e-9)
    for fold in (False, True):
        total = lambda c: sum(r[c] for r in got if r.held_out == fold)  # noqa: B023, E731
        assert total("score") > total("base_score")
    assert all(r.score < 0 for r in got)
    assert language_model.score(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_language_model_beyond_table(spark, sf):
    """Scores against a plain forward and backward, with nearly all words in classes and most of them beyond the table."""
    import numpy as np

    symbol_words, table_words, states, rounds = 15, 60, 3, 2
    docs = [(r.doc_id, " ".join(r.text.split()[:60])) for r in spark.read.parquet(f"{sf}/documents.parquet").limit(120).collect()]
    docs += [(500, "never seen words"), (501, ""), (502, None), (503, " ".join(docs[0][1].split() * 7))]
    df = spark.createDataFrame(docs, "doc_id long, text string").repartition(5)
    got = {r.doc_id: r for r in language_model.score(df, states=states, rounds=rounds, table_words=table_words, symbol_words=symbol_words, compare=True).collect()}
    import pyarrow as pa

    def hashed(text):
        hashes, _, classes = language_model._tokens(pa.array([text or ""]))
        return list(zip(hashes.tolist(), classes.tolist(), strict=True))

    tokens = {i: hashed(x) for i, x in docs}
    train = [i for i, _ in docs if not got[i].held_out]
    counts = Counter(t for i in train for t in tokens[i])
    words = language_model.vocabulary(language_model.word_counts(df.where("crc32(cast(cast(doc_id as string) as binary)) % 7 != 2")), table_words, symbol_words)
    assert 0 < len(words.hashes) <= table_words and len(counts) > 5 * table_words
    symbol_of = {int(h): int(s) for h, s in zip(words.hashes, words.symbols, strict=True) if s >= 0}
    assert len(symbol_of) == symbol_words
    symbol = lambda t: symbol_of.get(t[0], symbol_words + t[1])
    mass, kinds = Counter(), Counter()
    for t, n in counts.items():
        if t[0] not in symbol_of:
            mass[t[1]], kinds[t[1]] = mass[t[1]] + n, kinds[t[1]] + 1
    model = language_model._initial(words, states, 7)
    size, prior = len(words.start), words.start / words.start.sum()
    for _ in range(rounds):
        begin, move, emit, expected = np.zeros(states), np.zeros((states, states)), np.zeros((size, states)), defaultdict(lambda: np.zeros(states))
        for i in train:
            for cut in range(0, len(tokens[i]), language_model.SEGMENT):
                part = tokens[i][cut : cut + language_model.SEGMENT]
                b = [model.emit[symbol(t)] for t in part]
                alpha = [model.begin * b[0]]
                for x in b[1:]:
                    alpha.append(alpha[-1] @ model.move * x)
                    alpha[-1] = alpha[-1] / alpha[-1].sum()
                beta = [np.ones(states)]
                for x in b[:0:-1]:
                    beta.append(model.move @ (x * beta[-1]))
                    beta[-1] = beta[-1] / beta[-1].sum()
                beta.reverse()
                for k, t in enumerate(part):
                    gamma = alpha[k] * beta[k] / (alpha[k] * beta[k]).sum()
                    emit[symbol(t)] += gamma
                    expected[t] += gamma
                    begin += gamma * (k == 0)
                    if k:
                        pair = np.outer(alpha[k - 1], b[k] * beta[k]) * model.move
                        move += pair / pair.sum()
        share = emit[symbol_words:].copy()
        emit = emit + 0.5 * prior[:, None] * np.maximum(1, emit.sum(0) * 0.001)
        move, begin = move + 0.1, begin + 0.1
        model = language_model.Model(begin / begin.sum(), move / move.sum(1, keepdims=True), emit / emit.sum(0))

    def chance(t, by_word):
        if t[0] in symbol_of:
            return model.emit[symbol(t)]
        whole = mass[t[1]] + kinds[t[1]] + 1
        if not by_word or t not in counts:
            return model.emit[symbol(t)] * (counts[t] + 1) / whole
        part = share[t[1]] / mass[t[1]]
        return model.emit[symbol(t)] * (expected[t] + part) / part / whole

    for i, r in got.items():
        for column, by_word in (("score", True), ("class_score", False)):
            now, total = model.begin, 0.0
            for k, t in enumerate(tokens[i]):
                now = (now if k == 0 else now @ model.move) * chance(t, by_word)
                total, now = total + math.log10(now.sum()), now / now.sum()
            assert math.isclose(r[column], total, rel_tol=1e-5), (i, column, r[column], total)
    # what one class gives its words and one unknown word sums to the class
    kind = max(kinds, key=kinds.get)
    given = sum(chance(t, True) for t in counts if t[1] == kind and t[0] not in symbol_of) + chance((0, kind), True)
    assert np.allclose(given, model.emit[symbol_words + kind])
    assert sum(r.score for r in got.values()) > sum(r.class_score for r in got.values())


def test_forward_is_exact():
    import numpy as np

    rng = np.random.default_rng(0)
    model = language_model.Model(rng.dirichlet(np.ones(3)), rng.dirichlet(np.ones(3), 3), rng.dirichlet(np.ones(5), 3).T)
    symbols = rng.integers(0, 5, 12).astype(np.uint16)
    begin, sizes = np.array([0, 5, 6]), np.array([5, 1, 6])
    got = language_model.log10_likelihood(model, symbols, begin, sizes)
    for k in range(3):
        from itertools import product

        s = symbols[begin[k] : begin[k] + sizes[k]]
        total = sum(model.begin[p[0]] * model.emit[s[0], p[0]] * np.prod([model.move[a, b] * model.emit[x, b] for a, b, x in zip(p, p[1:], s[1:], strict=False)]) for p in product(range(3), repeat=len(s)))
        assert abs(got[k] - np.log10(total)) < 1e-9
    starts, moves, emits, whole = language_model.expected_counts(model, symbols, begin, sizes)
    assert abs(starts.sum() - 3) < 1e-9 and abs(emits.sum() - 12) < 1e-9 and abs(moves.sum() - 9) < 1e-9 and abs(whole - got.sum()) < 1e-9


def test_recursions_need_less_work():
    """Counts and likelihoods of a recursion that scales at every step, of sequences of 1 to 700 tokens with small chances, for less CPU."""
    import time

    import numpy as np

    rng = np.random.default_rng(1)
    k, words = 6, 3000
    model = language_model.Model(rng.dirichlet(np.ones(k)), rng.dirichlet(np.ones(k), k), rng.dirichlet(np.full(words, 0.1), k).T + 1e-12)
    sizes = np.concatenate([np.full(1500, 200), rng.integers(1, 9, 500), [700]])
    begin = np.cumsum(sizes) - sizes
    symbols = rng.integers(0, words, sizes.sum()).astype(np.uint16)

    def plain():
        order = np.argsort(-sizes, kind="stable")
        first, logs, forward, scales = begin[order], np.zeros(len(sizes)), [], []
        alive = [int((sizes > t).sum()) for t in range(sizes.max())]
        for t, n in enumerate(alive):
            state = (model.begin if t == 0 else forward[-1][:n] @ model.move) * model.emit[symbols[first[:n] + t]]
            scales.append(state.sum(1))
            forward.append(state / scales[-1][:, None])
            logs[:n] += np.log10(scales[-1])
        moves, seen, chance, places, later = np.zeros((k, k)), [], [], [], np.ones((0, k))
        for t in range(len(alive) - 1, -1, -1):
            back = np.ones((alive[t], k))
            back[: len(later)] = later @ model.move.T
            moves += (forward[t][: len(later)].T @ later) * model.move
            places.append(first[: alive[t]] + t)
            seen.append(symbols[places[-1]])
            chance.append(forward[t] * back)
            later = model.emit[seen[-1]] * back / scales[t][:, None]
        weight, emits = np.concatenate(chance), np.zeros((words, k))
        for s in range(k):
            emits[:, s] = np.bincount(np.concatenate(seen), weights=weight[:, s], minlength=words)
        by_token = np.empty((len(symbols), k))
        by_token[np.concatenate(places)] = weight
        return chance[-1].sum(0), moves, emits, logs[np.argsort(order)], by_token

    def seconds(run):
        best = math.inf
        for _ in range(5):
            start = time.process_time()
            run()
            best = min(best, time.process_time() - start)
        return best

    starts, moves, emits, logs, by_token = plain()
    got = language_model.expected_counts(model, symbols, begin, sizes, 2900)
    assert np.allclose(got[0], starts) and np.allclose(got[1], moves) and np.allclose(got[2], emits) and math.isclose(got[3], logs.sum(), rel_tol=1e-12)
    assert sorted(got[4].tolist()) == np.flatnonzero(symbols >= 2900).tolist() and np.allclose(got[5], by_token[got[4]])
    assert np.allclose(language_model.log10_likelihood(model, symbols, begin, sizes), logs, rtol=1e-12)
    assert seconds(lambda: language_model.expected_counts(model, symbols, begin, sizes)) < 0.75 * seconds(plain)


def test_ids_hold_classes_and_are_found():
    import numpy as np
    import pyarrow as pa

    ids, offsets, classes = language_model._tokens(pa.array(["A b\tabc ABC é", None, "", "xabc"]))
    assert offsets.tolist() == [0, 6, 7, 8, 10] and ids[2] == ids[3] != ids[8] and classes[2] == classes[8]
    assert (ids % language_model.CLASSES == classes).all() and set(ids[[5, 6, 7, 9]].tolist()) == {int(language_model.END)}
    rng = np.random.default_rng(2)
    for n in (0, 1, 2, 5000):
        held = np.unique(np.concatenate([rng.integers(0, 2**64, n - n // 2, np.uint64), np.arange(n // 2, dtype=np.uint64)]))  # half of them with the same first bits
        asked = np.concatenate([held, held + np.uint64(1), held - np.uint64(1), rng.integers(0, 2**64, 500, np.uint64)])
        at, found = language_model.Words(held, held, held, 0, 0, held, held, held, held, 0).finder()(asked)
        assert found.tolist() == np.isin(asked, held).tolist() and (not n or (held[at[found]] == asked[found]).all())


def test_language_id(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    langs = {r.doc_id: r.lang for r in docs.collect()}
    got = language_id.op10_language_id(spark, sf).collect()
    assert len(got) == len(langs) and sum(r.language == langs[r.doc_id] for r in got) >= 0.97 * len(got)
    assert sum(r.keep for r in got) >= 0.99 * len(got)
    unlabelled = docs.where("doc_id % 3 = 0").withColumn("lang", docs.lang.substr(1, 0)).unionByName(docs.where("doc_id % 3 > 0"))
    by_text = {r.doc_id: r.language for r in language_id.documents_language(spark, unlabelled).collect()}
    assert sum(by_text[i] == x for i, x in langs.items()) >= 0.9 * len(langs)
    odd = spark.createDataFrame([(1, None, None, None), (2, "", "en", "x"), (None, "日本語のテキストです。これは長い文章です", None, "src1"), (4, "12345 67", "en", "q"), (5, "x", "fr", "src1"), (5, "x", "fr", "src1")], "doc_id long, text string, lang string, source string")
    from pyspark.sql import functions as F

    model = language_id.TrigramModel.fit(docs, "text", "lang", "doc_id")
    found = language_id.identify(odd, model, "doc_id", F.col("text"), F.col("lang"), None, F.col("source")).collect()
    assert len(found) == 6 and sum(r.keep for r in found) == 2 and {r.language for r in found if not r.keep} == {"und"}
    assert language_id.documents_language(spark, docs.limit(0)).count() == 0
    assert language_id.language_of_pages(spark, sf).where("keep").count() > 0


def test_more_languages_than_a_fixed_limit(spark):
    rng = random.Random(5)
    names = [a + b for a in "abcdefgh" for b in "pqrstuvwx"][:70]
    words = {x: ["".join(rng.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(6)) for _ in range(12)] for x in names}
    # labels in several forms, the last languages rarer than the others
    forms = lambda x, k: (x, x.upper(), f"{x}-US")[k % 3]
    rows = [(100 * i + k, " ".join(rng.choice(words[x]) for _ in range(60)), forms(x, k), f"host{k}") for i, x in enumerate(names) for k in range(6 if i < 60 else 3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    model = language_id.TrigramModel.fit(docs, "text", "lang", "doc_id")
    assert model.languages == sorted(names)
    got = language_id.documents_language(spark, docs).collect()
    want = {i: x.lower()[:2] for i, _, x, _ in rows}
    assert len(got) == len(rows) and all(r.language == want[r.doc_id] and r.keep for r in got)


def test_shingle_counts_are_summed_first(spark):
    import numpy as np

    keys, times = np.array([3, 7, 8, 1 << 20], np.uint32), np.array([1, 5, 1, 70_000])
    back = near_duplicates._unpacked(near_duplicates._packed(keys, times))
    assert (back[0] == keys).all() and (back[1] == times).all()
    texts = spark.createDataFrame([(f"one two three four five x{i % 3} y{i}",) for i in range(200)], "text string").repartition(3)
    table = near_duplicates.frequencies(texts, "text", 4)
    assert sorted(table.counts.tolist()) == [66, 67, 67, 200]


def test_long_lists_beyond_the_table(spark, monkeypatch):
    import numpy as np
    import pyarrow as pa

    # one shingle in 500 sets and one in 3: links to a leader, and pairs
    key, owner = np.array([7] * 500 + [9] * 3, np.uint32), np.array([*range(500), 10, 11, 12], np.uint16)
    facts = np.column_stack([np.arange(500) + 1000, np.full(500, 60), np.full(500, 2)]).astype(np.int64)
    got = near_duplicates._list_pairs(pa.table({"keys": [key.tobytes()], "owner": [owner.tobytes()], "nodes": [facts.tobytes()]})).to_pylist()
    links = [r for r in got if r["n"] >= r["need"]]
    assert len(got) <= 499 + 3 and len({r["x"] for r in links} | {r["y"] for r in links}) == 500
    monkeypatch.setattr(near_duplicates, "TABLE_ENTRIES", 16)
    rows = near_rows(2, 300, 0.12)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates.join(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_components(rows)


def test_prefix_entries_without_partner_stay(spark):
    """Sets that share nothing send no entries; of two that are alike only shared shingles are sent."""
    apart = [(" ".join(f"w{i}x{j}" for j in range(60)),) for i in range(20)]
    alike = [(" ".join(["new", *(f"v{j}" for j in range(80))]),), (" ".join([*(f"v{j}" for j in range(80)), "other"]),)]
    sent = []
    for rows in (apart, alike):
        texts = spark.createDataFrame(rows, "text string")
        got = near_duplicates.prefixes(texts, "text", near_duplicates.frequencies(texts, "text", 4), 4).where("kind = 0").collect()
        sent.append(sum(len(r["keys"]) // 4 for r in got))
    assert sent[0] == 0 and 0 < sent[1] < 2 * 77


def test_list_pairs_with_enough_matches_are_links():
    """A shingle that 40 sets share gives 39 rows if one match is enough, and all 780 pairs if two are needed."""
    import numpy as np
    import pyarrow as pa

    def table(need):
        facts = np.column_stack([np.arange(100, 140), np.full(40, 30), np.full(40, need)]).astype(np.int64)
        return pa.table({"keys": pa.array([np.full(40, 7, np.uint32).tobytes()]), "owner": pa.array([np.arange(40, dtype=np.uint16).tobytes()]), "nodes": pa.array([facts.tobytes()])})

    linked, open_ = (near_duplicates._list_pairs(table(need)).to_pydict() for need in (1, 2))
    assert len(linked["x"]) == 39 and set(linked["y"]) == {100} and set(linked["x"]) == set(range(101, 140))
    assert len(open_["x"]) == 780 and set(open_["n"]) == {1} and set(open_["need"]) == {2}


def test_near_duplicates_of_wordless_batches(spark):
    rows = [(1, None), (2, ""), (3, " \t\n")]
    assert {tuple(r) for r in near_duplicates.join(spark.createDataFrame(rows, "doc_id long, text string")).collect()} == {(1, 0, 1), (2, 0, 2), (3, 0, 3)}


def test_sets_that_meet_by_chance_make_no_large_group(spark, monkeypatch):
    """A chain of 400 texts, each sharing two passages with the next, was a group of several blocks, all of whose sets were copied for each block."""
    passage = lambda i: " ".join(f"p{i}x{j}" for j in range(22))
    rows = [(i, f"{passage(i)} {passage(i + 1)} {passage(i + 2)}") for i in range(400)]
    rows += [(1000 + i, " ".join([*(f"v{j}" for j in range(60)), f"end{i}"])) for i in range(300)]
    members, keep = [], near_duplicates.stored

    def stored(df, name, *by):
        out = keep(df, name, *by)
        if name == "nearby-members":
            members.append(out)
        return out

    monkeypatch.setattr(near_duplicates, "stored", stored)
    monkeypatch.setattr(near_duplicates, "BLOCK", 8)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates.join(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == brute_components(rows)
    assert members[0].where("id < 1000 and blocks > 1").count() == 0 and members[0].where("id >= 1000 and blocks > 1").count() == 300


@pytest.mark.parametrize("sizes", [(5, 9), (40, 60), (250, 300), (700, 1100)])
def test_sketches_keep_all_similar_pairs(sizes):
    import numpy as np
    import pyarrow as pa

    rng = np.random.default_rng(1)
    sets = []
    for _ in range(12):
        base = rng.integers(0, 1 << 63, rng.integers(*sizes), dtype=np.uint64)
        sets += [np.unique(np.concatenate([base[: len(base) - cut], rng.integers(0, 1 << 63, more, dtype=np.uint64)])) for cut, more in ((0, 0), (len(base) // 9, len(base) // 9), (len(base) // 5, 0), (0, len(base) // 3))]
    part = lambda side: pa.table({"node": np.arange(len(sets)), "n_shingles": [len(x) for x in sets], "side": side, "sketch": pa.array([near_duplicates._sketch(x) for x in sets], pa.binary())})
    similar = {(i, j) for i in range(len(sets)) for j in range(len(sets)) if 100 * len(common_ := np.intersect1d(sets[i], sets[j])) >= 75 * (len(sets[i]) + len(sets[j]) - len(common_))}
    pairs = [(i, j) for i in range(len(sets)) for j in range(len(sets))]
    batch = pa.RecordBatch.from_pydict({"x": pa.array([i for i, _ in pairs]), "y": pa.array([j for _, j in pairs]), "nx": pa.array([len(sets[i]) for i, _ in pairs]), "ny": pa.array([len(sets[j]) for _, j in pairs]), "sx": pa.array([near_duplicates._sketch(sets[i]) for i, _ in pairs], pa.binary()), "sy": pa.array([near_duplicates._sketch(sets[j]) for _, j in pairs], pa.binary())})
    (near,) = near_duplicates._near(iter([batch]))
    assert similar <= set(zip(near["x"].to_pylist(), near["y"].to_pylist(), strict=True))
    for side in ([0] * len(sets), [i % 2 for i in range(len(sets))]):
        root = list(range(len(sets)))
        for r in near_duplicates._screen(part(pa.array(side, pa.int32()))).to_pylist():
            a, b = root[r["x"]], root[r["y"]]
            root = [b if x == a else x for x in root]
        met = [(i, j) for i, j in similar if not any(side) or side[i] != side[j]]
        assert all(root[i] == root[j] for i, j in met)
        assert sizes[0] < 40 or any(side) or len(set(root)) == 12
