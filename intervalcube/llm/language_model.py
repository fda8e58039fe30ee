"""Scoring texts by a hidden Markov model over words.

Tokens are words (A-Z in lower case) and one end for each text. Counts of all training words are summed
by word (its id: 55 bits of its hash, then its class) over the corpus. The commonest words are symbols of
their own, all others belong to their class, which their last bytes choose. Latent states are trained by Baum-Welch: each task runs forward and
backward over its texts and gives expected counts for each symbol, which are summed across partitions by
aggregation; the driver gets one row for each symbol, a fixed number. The last round also sums the expected
counts of every other word in each state, in a table that grows with the vocabulary and stays distributed.
So a state emits each training word with a chance of its own:

    P(w | s) = P(class of w | s) * (e(w, s) + p(s)) / (p(s) * (mass + kinds + 1))

with e the expected count, p(s) the share of the state in the class, mass and kinds the class's tokens and
words; the rest is left to one unknown word. The score is the exact likelihood of the whole text under this
model by the scaled forward recursion.

Tasks hold the rows of a bounded table of commonest words; all further words of a text meet theirs in a join
on the id.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import flat, given_back, steps, stored, word_hashes, word_spans

#: Words whose counts all tasks hold (16 bytes each), those that are symbols, and classes (a power of 2) of other words.
TABLE_WORDS, SYMBOL_WORDS, CLASSES = 1 << 18, 1 << 14, 512
STATES, ROUNDS, SEGMENT = 6, 5, 256
#: The last bits of an id, and the id of the end token, of class 0; no word has it but by a hash collision.
CLASS_BITS = np.uint64(CLASSES - 1)
END = np.uint64(0x5851F42D4C957F2D) & ~CLASS_BITS
#: In place of a symbol, for words in classes that the table holds, and for all others.
IN_TABLE, BEYOND = -2, -1
#: Tokens of one step of the recursions, and steps of them after which chances are scaled: a product of so many stays
#: far from the least double.
STEP_TOKENS, SCALED = 1 << 19, 8
#: Tokens that are counted at once.
COUNT_TOKENS = 1 << 22


def _tokens(texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids of the tokens of all rows with ends, offsets of rows, and class of each token (0 for ends)."""
    data, at = flat(texts)
    data = data + ((data - np.uint8(65) < 26).view(np.uint8) << 5)
    starts, ends, first = word_spans(data, at)
    ids = word_hashes(data, starts, ends)
    sizes, padded = ends - starts, np.concatenate([np.zeros(3, np.uint8), data])
    tail = np.zeros(len(ids), np.int64)
    for k in range(1, 4):
        tail *= 251
        tail += padded.take(ends + (3 - k)) * (sizes >= k)
    ids = (ids & ~CLASS_BITS) | (tail * 40503 % 65521 % CLASSES).view(np.uint64)
    n = np.diff(first)
    offsets = np.concatenate([[0], np.cumsum(n + 1)])
    tokens = np.full(offsets[-1], END)
    word = np.ones(len(tokens), bool)
    word[offsets[1:] - 1] = False
    tokens[word] = ids
    return tokens, offsets, (tokens & CLASS_BITS).view(np.int64)


def _counted(tokens: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct ones and how often they occur."""
    tokens = np.sort(tokens)
    first = np.flatnonzero(np.concatenate([np.ones(min(1, len(tokens)), bool), tokens[1:] != tokens[:-1]]))
    return tokens[first], np.diff(first, append=len(tokens))


def word_counts(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """(word, n): the counts of the tokens of all rows, by the word's id."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def batch_of(parts: list[np.ndarray]) -> pa.RecordBatch:
            words, n = _counted(np.concatenate(parts))
            return pa.RecordBatch.from_arrays([pa.array(words.view(np.int64)), pa.array(n)], names=["word", "n"])

        parts, held = [], 0
        for batch in steps(batches, text_col):
            parts.append(_tokens(batch.column(0))[0])
            held += len(parts[-1])
            if held >= COUNT_TOKENS:
                yield batch_of(parts)
                parts, held = [], 0
        if parts:
            yield batch_of(parts)

    parts = docs.select(F.col(text_col).cast("string").alias(text_col)).mapInArrow(lambda b: given_back(run(b)), "word long, n long")
    return parts.groupBy("word").agg(F.sum("n").alias("n"))


@dataclass
class Words:
    """The bounded part of the vocabulary that every task holds, and the totals of the whole of it."""

    hashes: np.ndarray  # sorted
    counts: np.ndarray
    symbols: np.ndarray  # -1: emitted through its class
    tokens: int
    distinct: int
    class_log: np.ndarray  # log10 of what the counts of a class are divided by
    start: np.ndarray  # of each symbol, its count
    mass: np.ndarray  # of each class, the tokens of its words
    kinds: np.ndarray  # the class of each word
    cut: int  # symbols from here on are classes

    def finder(self) -> Callable[[np.ndarray], tuple[np.ndarray, np.ndarray]]:
        """Gives the places of ids in the table and whether they are there, from where ids with the same first bits begin."""
        if not len(self.hashes):
            return lambda ids: (np.zeros(len(ids), np.int64), np.zeros(len(ids), bool))
        bits = len(self.hashes).bit_length() + 1
        shift, last = np.uint64(64 - bits), len(self.hashes) - 1
        heads = np.zeros(1 << bits, np.int64)
        np.cumsum(np.bincount((self.hashes >> shift).view(np.int64), minlength=1 << bits)[:-1], out=heads[1:])

        def find(ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            at = np.minimum(heads.take((ids >> shift).view(np.int64)), last)
            before = np.flatnonzero((self.hashes.take(at) < ids) & (at < last))
            while len(before):
                at[before] += 1
                before = before[(self.hashes[at[before]] < ids[before]) & (at[before] < last)]
            return at, self.hashes.take(at) == ids

        return find


def vocabulary(counts: DataFrame, table_words: int = TABLE_WORDS, symbol_words: int = SYMBOL_WORDS) -> Words:
    """The commonest words: whole levels of frequency, and of the level that doesn't fit a share by the hash."""
    level = F.floor(F.log2("n") * 16).cast("int")
    levels = sorted(((r["level"], r["k"]) for r in counts.groupBy(level.alias("level")).agg(F.count(F.lit(1)).alias("k")).collect()), reverse=True)  # at most 16 * 63 rows
    total, chosen = 0, F.lit(True)
    for value, k in levels:
        if total + k > table_words:
            share = min(1.0, 0.95 * (table_words - total) / k)
            chosen = (level > value) | ((level == value) & (F.col("word") < round((share - 0.5) * 2**64)))
            break
        total += k
    held = counts.where(chosen).select("word", "n").toArrow() if levels else None
    word = held.column("word").to_numpy().view(np.uint64) if held else np.empty(0, np.uint64)
    n = held.column("n").to_numpy() if held else np.empty(0, np.int64)
    order = np.argsort(word)
    word, n = word[order], n[order]
    kind = (word & CLASS_BITS).astype(np.int32)
    symbols = np.full(len(word), -1, np.int64)
    rank = np.lexsort((word, -n))[:symbol_words]
    symbols[rank] = np.arange(len(rank))
    start = np.zeros(symbol_words + CLASSES)
    start[: len(rank)] = n[rank]
    by_class = counts.groupBy(F.col("word").bitwiseAND(CLASSES - 1).cast("int").alias("class")).agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("v")).collect()  # CLASSES rows
    mass, kinds = np.zeros(CLASSES), np.zeros(CLASSES)
    for r in by_class:
        mass[r["class"]], kinds[r["class"]] = r["n"], r["v"]
    tokens, distinct = int(mass.sum()), int(kinds.sum())
    np.subtract.at(mass, kind[rank], n[rank])
    np.subtract.at(kinds, kind[rank], 1)
    start[symbol_words:] = mass + 1
    return Words(word, n, symbols, tokens, distinct, np.log10(mass + kinds + 1), start, mass, kind, symbol_words)


@dataclass
class Model:
    begin: np.ndarray  # (states,)
    move: np.ndarray  # (states, states)
    emit: np.ndarray  # (symbols, states): the chance of the symbol in the state
    share: np.ndarray | None = None  # (classes, states): of a class's expected count, the part in the state

    def lean(self, kinds: np.ndarray, counts: np.ndarray, expected: np.ndarray) -> np.ndarray:
        """What the states' emissions of words in classes are multiplied by, beside the class's smoothed counts."""
        part = self.share[kinds]
        return np.where(part > 0, (expected + part) / np.where(part > 0, part * (counts + 1)[:, None], 1), 1)


def _initial(words: Words, states: int, seed: int) -> Model:
    rng = np.random.default_rng(seed)
    base = words.start + 0.01
    emit = base[:, None] * np.exp(rng.normal(0, 0.5, (len(base), states)))
    move = np.full((states, states), 0.1 / max(1, states - 1))
    np.fill_diagonal(move, 0.9)
    return Model(np.full(states, 1 / states), move / move.sum(1, keepdims=True), emit / emit.sum(0))


def _lockstep(sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order of the sequences, long ones first, and how many of them are alive at each step."""
    order = np.argsort(-sizes, kind="stable")
    alive = np.searchsorted(-sizes[order], -np.arange(sizes.max() if len(sizes) else 0), "left")
    return order, alive


def log10_likelihood(model: Model, symbols: np.ndarray, begin: np.ndarray, sizes: np.ndarray, chances: np.ndarray | None = None) -> np.ndarray:
    """Scaled forward recursion over whole sequences, all of them in step.

    `chances` are the rows, a token's chance in each state, that `symbols` are the numbers of; else the model's.
    """
    chances = model.emit if chances is None else chances
    order, alive = _lockstep(sizes)
    first, out = begin[order], np.zeros(len(sizes))
    turned = np.ascontiguousarray(model.move.T)
    now = np.repeat(model.begin[:, None], len(sizes), 1)
    for t, (n, later) in enumerate(zip(alive.tolist(), [*alive[1:].tolist(), 0], strict=True) if len(alive) else ()):
        state = now[:, :n] if t == 0 else turned @ now[:, :n]
        now = state * chances.take(symbols.take(first[:n] + t), 0).T
        if t % SCALED == SCALED - 1:
            scale = now.sum(0)
            now /= scale
            out[:n] += np.log10(scale)
        elif later < n:
            out[later:n] += np.log10(now[:, later:].sum(0))
    back = np.empty(len(sizes))
    back[order] = out
    return back


def expected_counts(model: Model, symbols: np.ndarray, begin: np.ndarray, sizes: np.ndarray, words_from: int | None = None) -> tuple:
    """Baum-Welch counts of sequences in step: first states, moves, symbols by state, and log10 likelihood.

    With `words_from` also the places of the tokens of symbols from there on, and their chances of each state.
    """
    k = len(model.begin)
    order, alive = _lockstep(sizes)
    if not len(alive):
        return (np.zeros(k), np.zeros((k, k)), np.zeros_like(model.emit), 0.0, *((np.empty(0, np.int64), np.empty((0, k))) if words_from is not None else ()))
    first, total = begin[order], 0.0
    turned, emit = np.ascontiguousarray(model.move.T), np.ascontiguousarray(model.emit.T)
    alive = alive.tolist()
    seen, chances, forward, scales, ends = [], [], [], [], []
    for t, (n, later) in enumerate(zip(alive, [*alive[1:], 0], strict=True)):
        seen.append(symbols.take(first[:n] + t))
        chances.append(emit.take(seen[-1], 1))
        state = (model.begin[:, None] if t == 0 else turned @ forward[-1][:, :n]) * chances[-1]
        scale = state.sum(0) if t % SCALED == SCALED - 1 else None
        end = np.ones(n - later) if scale is not None else state[:, later:].sum(0)  # of sequences that end here
        if scale is not None:
            state /= scale
            total += np.log10(scale).sum()
        total += np.log10(end).sum()
        forward.append(state)
        scales.append(scale)
        ends.append(end)
    moves, after, m = np.zeros((k, k)), np.empty((k, 0)), 0
    for t in range(len(alive) - 1, -1, -1):
        back = np.empty((k, alive[t]))
        back[:, :m] = model.move @ after
        back[:, m:] = 1 / ends[t]
        moves += forward[t][:, :m] @ after.T
        forward[t] *= back  # now each state's chance
        after, m = chances[t], alive[t]
        after *= back
        if scales[t] is not None:
            after /= scales[t]
    which, weight = np.concatenate(seen), np.concatenate(forward, 1)
    emits = np.stack([np.bincount(which, weights=x, minlength=len(model.emit)) for x in weight], 1)
    counted = forward[0].sum(1), moves * model.move, emits, total
    if words_from is None:
        return counted
    other = np.flatnonzero(which >= words_from)
    places = np.concatenate([first[:n] + t for t, n in enumerate(alive)])
    return *counted, places[other], weight[:, other].T


def _sequences(batches: Iterator[pa.RecordBatch], column: int, tokens: int = STEP_TOKENS) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray, np.ndarray]]:
    for whole in batches:
        for batch in steps(iter([whole]), whole.schema.names[column], 2 * tokens):
            raw, at = flat(batch.column(column))
            yield batch, raw.view(np.uint16), at[:-1] // 2, np.diff(at) // 2


def _other_words(batch: pa.RecordBatch, cut: int, symbols: np.ndarray, held: int, rare: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of the tokens that belong to classes: their places, rows of the table (-1: none), and hashes of those without."""
    return np.flatnonzero(symbols >= cut), flat(batch.column(held))[0].view(np.int32), flat(batch.column(rare))[0].view(np.uint64)


def _summed(hashes: np.ndarray, chance: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Distinct words with their tokens and the sums of their chances."""
    distinct, back, n = np.unique(hashes, return_inverse=True, return_counts=True)
    return distinct, n, np.stack([np.bincount(back, weights=x, minlength=len(distinct)) for x in chance.T], 1)


def _by_state(total: np.ndarray, parts: list[np.ndarray]) -> np.ndarray:
    """Counts of all states from their totals and those of all states but the last."""
    rest = total - sum(parts, np.zeros(len(total)))
    return np.column_stack([*parts, np.maximum(rest, 0)])


def train(coded: DataFrame, words: Words, states: int = STATES, rounds: int = ROUNDS, seed: int = 7) -> tuple[Model, DataFrame]:
    """Baum-Welch over all rows of `coded`; for training, texts are cut into segments of SEGMENT tokens.

    Every round reads all training tokens. Expected counts are summed by symbol across partitions. Also
    gives (symbol, word, n, s0, s1, ...): of every training word in a class its count and expected counts in
    all states but the last, whose part is the rest of n, in the last round; the symbol is IN_TABLE or BEYOND.
    """
    model = _initial(words, states, seed)
    size = len(words.start)
    prior = words.start / words.start.sum()
    names = [f"s{i}" for i in range(states - 1)]
    cut = words.cut
    for turn in range(rounds):
        last = turn == rounds - 1
        held_words = words.hashes if last else None

        def expect(batches: Iterator[pa.RecordBatch], model: Model = model, held_words: np.ndarray | None = held_words) -> Iterator[pa.RecordBatch]:
            def batch_of(symbols: np.ndarray, hashes: np.ndarray, n: np.ndarray, sums: np.ndarray) -> pa.RecordBatch:
                sums = [pa.array(x, pa.float64()) for x in (n, *sums.T[:-1])]
                return pa.RecordBatch.from_arrays([pa.array(symbols, pa.int32()), pa.array(hashes, pa.int64()), *sums], names=["symbol", "word", "n", *names])

            def beyond(parts: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
                found, n, sums = _summed(np.concatenate([x for x, _ in parts]), np.concatenate([x for _, x in parts]))
                return batch_of(np.full(len(found), BEYOND), found.view(np.int64), n, sums.astype(np.float32))

            starts, moves, emits = np.zeros(states), np.zeros((states, states)), np.zeros((size, states))
            parts, kept = [], 0
            if held_words is not None:
                times, of_held = np.zeros(len(held_words), np.int64), np.zeros((states, len(held_words)))
            for batch, symbols, begin, sizes in _sequences(batches, 0):
                n = -(-sizes // SEGMENT)
                rows = np.repeat(np.arange(len(sizes)), n)
                off = (np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)) * SEGMENT
                got = expected_counts(model, symbols, begin[rows] + off, np.minimum(SEGMENT, sizes[rows] - off), cut if held_words is not None else None)
                starts, moves, emits = starts + got[0], moves + got[1], emits + got[2]
                if held_words is not None:
                    place, held, rare = _other_words(batch, cut, symbols, 1, 2)
                    at = np.empty(len(symbols), np.int64)
                    at[got[4]] = np.arange(len(got[4]))
                    chance, inside = got[5][at[place]], held >= 0
                    times += np.bincount(held[inside], minlength=len(times))
                    for k in range(states):
                        of_held[k] += np.bincount(held[inside], weights=chance[inside, k], minlength=len(times))
                    parts.append((rare, chance[~inside]))
                    kept += len(rare)
                    if kept >= STEP_TOKENS:
                        yield beyond(parts)
                        parts, kept = [], 0
            if parts:
                yield beyond(parts)
            if held_words is not None:
                used = np.flatnonzero(times)
                yield batch_of(np.full(len(used), IN_TABLE), held_words[used].view(np.int64), times[used], of_held[:, used].T.astype(np.float32))
            table = np.vstack([emits, moves, starts])
            used = np.flatnonzero(table.any(1))
            yield batch_of(used, np.zeros(len(used), np.int64), table[used].sum(1), table[used])

        read = coded.select("symbols", "held", "rare") if last else coded.select("symbols")
        counted = read.mapInArrow(lambda b: given_back(expect(b)), "symbol int, word long, " + ", ".join(f"{x} double" for x in ("n", *names)))
        summed = counted.groupBy("symbol", "word").agg(F.sum("n").alias("n"), *(F.sum(x).alias(x) for x in names))
        if last:
            summed = stored(summed, "expected")
        rows = summed.where("symbol >= 0").select("symbol", "n", *names).toArrow()  # one row a symbol
        table = np.zeros((size + states + 1, states))
        table[rows.column("symbol").to_numpy()] = _by_state(rows.column("n").to_numpy(), [rows.column(x).to_numpy() for x in names])
        emit = table[:size] + 0.5 * prior[:, None] * np.maximum(1, table[:size].sum(0) * 0.001)
        move = table[size : size + states] + 0.1
        begin = table[-1] + 0.1
        share = table[words.cut : size] / np.maximum(words.mass, 1)[:, None]
        model = Model(begin / begin.sum(), move / move.sum(1, keepdims=True), emit / emit.sum(0), share)
    return model, summed.where("symbol < 0")


def score(
    docs: DataFrame, folds: int = 7, held: int = 2, states: int = STATES, rounds: int = ROUNDS, id_col: str = "doc_id", text_col: str = "text", table_words: int = TABLE_WORDS, symbol_words: int = SYMBOL_WORDS, compare: bool = False
) -> DataFrame:
    """One row per input row: id, held_out, n_tokens, n_known, train_tokens, base_score, score; with `compare` also class_score.

    `class_score` is the likelihood if the states share one distribution of the words of each class, which
    is the model without the table of expected counts by word. `symbol_words` and `table_words` bound what
    tasks hold, `rounds` is 1 or more.

    Null texts count as empty: one token, the end. Null ids count as the empty string in the choice of the
    fold. Rows may repeat; each is scored, and counted if it is for training. Further columns are not
    read. Without training rows all tokens are unknown; an empty table gives an empty result.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias(text_col)
    fold = F.crc32(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary")) % folds == held
    rows = docs.select(F.col(id_col), fold.alias("held_out"), text)
    counts = stored(word_counts(rows.where(~F.col("held_out")), text_col), "words")
    words = vocabulary(counts, table_words, symbol_words)
    whole = np.log10(words.tokens + words.distinct + 1)

    def code(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        find, one = words.finder(), np.zeros(int(not len(words.hashes)), np.int64)  # a table has a row at least
        of_word, log_of = np.append(words.symbols, one - 1), np.append(np.log10(words.counts + 1), one)
        for batch in steps(batches, text_col):
            hashes, offsets, classes = _tokens(batch.column(2))
            at, found = find(hashes)
            symbols = np.where(found, of_word.take(at), -1)
            other = symbols < 0
            symbols[other] = words.cut + classes[other]
            log = np.where(found, log_of.take(at), 0)
            sums = lambda x: np.add.reduceat(x, offsets[:-1])
            in_class = np.where(other, log - words.class_log[classes], 0)
            blob = lambda x, cut: pa.Array.from_buffers(pa.binary(), len(cut) - 1, [None, pa.py_buffer((cut * x.itemsize).astype(np.int32)), pa.py_buffer(x)])
            after = lambda x: np.concatenate([[0], np.cumsum(sums(x.astype(np.int64)))])
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), batch.column(1), pa.array(np.diff(offsets)), pa.array(sums(found.astype(np.int64))), pa.array(sums(log)), pa.array(sums(in_class)),
                 blob(symbols.astype(np.uint16), offsets), blob(np.where(found, at, -1)[other].astype(np.int32), after(other)), blob(hashes[~found], after(~found))],
                names=[id_col, "held_out", "n_tokens", "n_found", "log_found", "log_class", "symbols", "held", "rare"],
            )

    kind = docs.schema[id_col].dataType.simpleString()
    coded = rows.mapInArrow(lambda b: given_back(code(b)), f"`{id_col}` {kind}, held_out boolean, n_tokens long, n_found long, log_found double, log_class double, symbols binary, held binary, rare binary")
    coded = stored(coded.withColumn("row", F.monotonically_increasing_id()), "coded")
    model, expected = train(coded.where(~F.col("held_out")), words, states, rounds)
    names = [f"s{i}" for i in range(states - 1)]
    cut = words.cut

    table = expected.where(F.col("symbol") == IN_TABLE).select("word", "n", *names).toArrow()  # table_words rows at most
    of_table = np.ones((len(words.hashes), states), np.float32)
    place, _ = words.finder()(table.column("word").to_numpy().view(np.uint64))
    of_table[place] = model.lean(words.kinds[place], table.column("n").to_numpy(), _by_state(table.column("n").to_numpy(), [table.column(x).to_numpy() for x in names]))
    kinds = cut + words.kinds
    beyond = expected.where(F.col("symbol") == BEYOND).select("word", "n", *(F.col(x).cast("float").alias(x) for x in names))

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in steps(iter([whole]), "rare", 4 << 20):
                raw, at = flat(batch.column(1))
                row = np.repeat(batch.column(0).to_numpy(), np.diff(at) // 8)
                hashes = raw.view(np.int64)
                order = np.lexsort((hashes, row))
                row, hashes = row[order], hashes[order]
                new = np.ones(len(row), bool)
                new[1:] = (row[1:] != row[:-1]) | (hashes[1:] != hashes[:-1])
                yield pa.RecordBatch.from_arrays([pa.array(row[new]), pa.array(hashes[new])], names=["row", "word"])

    rare = coded.select("row", "rare").mapInArrow(lambda b: given_back(spread(b)), "row long, word long")
    lists = rare.join(beyond, "word").groupBy("row").agg(F.collect_list(F.struct("word", "n", *names)).alias("known"))
    whole_rows = coded.select("symbols", "held", "rare", "row", id_col, "held_out", "n_tokens", "n_found", "log_found", "log_class").join(lists, "row", "left")

    def follow(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shared_rows = np.vstack([model.emit, model.emit[kinds] * of_table])  # of symbols and classes, then of the table's words
        for batch, symbols, begin, sizes in _sequences(batches, 0, 4 * STEP_TOKENS):
            known = batch.column(10)
            known = known.combine_chunks() if isinstance(known, pa.ChunkedArray) else known
            fields = known.flatten().flatten()
            seen, first = np.unique(fields[0].to_numpy().view(np.uint64), return_index=True)
            n = fields[1].to_numpy()[first]
            by_state = _by_state(n, [x.to_numpy()[first].astype(np.float64) for x in fields[2:]])
            place, held, unheld = _other_words(batch, cut, symbols, 1, 2)
            at = np.minimum(np.searchsorted(seen, unheld), max(0, len(seen) - 1))
            met = seen[at] == unheld if len(seen) else np.zeros(len(unheld), bool)
            where = place[held < 0][met]  # tokens of words beyond the table that have counts
            lean = model.lean(symbols[where].astype(np.int64) - cut, n[at[met]], by_state[at[met]])
            rows = symbols.astype(np.int32)
            rows[place[held >= 0]] = len(model.emit) + held[held >= 0]
            rows[where] = len(shared_rows) + np.arange(len(where))
            token_row = np.repeat(np.arange(len(sizes)), sizes)[where]
            n_rare = np.bincount(token_row, minlength=len(sizes))
            log_rare = np.bincount(token_row, weights=np.log10(n[at[met]] + 1), minlength=len(sizes)).astype(np.float64)
            got = log10_likelihood(model, rows, begin, sizes, np.vstack([shared_rows, model.emit[symbols[where]] * lean]))
            shared = log10_likelihood(model, symbols, begin, sizes) if compare else np.full(len(got), np.nan)
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(4, 10)), pa.array(n_rare), pa.array(log_rare), pa.array(got), pa.array(shared)],
                names=[id_col, "held_out", "n_tokens", "n_found", "log_found", "log_class", "n_rare", "log_rare", "log_states", "log_shared"])

    columns = ["symbols", "held", "rare", "row", id_col, "held_out", "n_tokens", "n_found", "log_found", "log_class", "known"]
    got = whole_rows.select(*columns).mapInArrow(
        lambda b: given_back(follow(b)), f"`{id_col}` {kind}, held_out boolean, n_tokens long, n_found long, log_found double, log_class double, n_rare long, log_rare double, log_states double, log_shared double"
    )
    return got.select(
        id_col, "held_out", "n_tokens", (F.col("n_found") + F.col("n_rare")).alias("n_known"), F.lit(words.tokens).cast("long").alias("train_tokens"),
        (F.col("log_found") + F.col("log_rare") - F.col("n_tokens") * F.lit(float(whole))).alias("base_score"),
        (F.col("log_states") + F.col("log_class") + F.col("log_rare")).alias("score"),
        *([(F.col("log_shared") + F.col("log_class") + F.col("log_rare")).alias("class_score")] if compare else []),
    )


def op5_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(spark.read.parquet(f"{sf_dir}/documents.parquet"))
