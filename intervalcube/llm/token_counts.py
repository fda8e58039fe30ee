"""Token counts without token ids.

A piece never has a space mark after another character, so no piece crosses the point before a run of
spaces: the text falls into *pre-tokens* (a run of spaces and the word after it) whose piece counts
add up.

1. Documents are taken in bundles of bounded size. A bundle's distinct pre-tokens are numbered in the order of their hash
   shard, and each document keeps its frequencies by these numbers, packed.
2. Each bundle sends a pre-token once, to its shard, packed. A shard has every occurrence of its pre-tokens in any
   bundle, so each distinct pre-token of the corpus is counted once, and the counts go back to the bundles.
3. Counts and documents meet by bundle, and each document sums frequency times pieces.

What is shuffled is one entry for each distinct pre-token of a bundle and the packed frequencies, never token ids. A
pre-token that a third of all documents have is one entry a bundle.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import flat, given_back, steps, stored, word_hashes

MARK = "▁"
#: Bytes of text of a bundle; a longer single text is a bundle of its own.
BUNDLE_BYTES = 16 << 20
#: Bytes of text for which there is one shard of pre-tokens.
SHARD_BYTES = 16 << 20


class PieceCounts:
    """Numbers of pieces of distinct pre-tokens, as the library gives them."""

    def __init__(self, model: bytes):
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2 as proto

        self.encode = sentencepiece.SentencePieceProcessor(model_proto=model).encode
        spec = proto.ModelProto.FromString(model)
        norm = spec.normalizer_spec
        #: Splitting is sound only if nothing is rewritten and no piece has a mark after another character.
        self.splits = not norm.precompiled_charsmap and norm.add_dummy_prefix and norm.escape_whitespaces and not norm.remove_extra_whitespaces and not spec.trainer_spec.treat_whitespace_as_suffix and not any(re.search(f"[^{MARK}]{MARK}", p.piece) for p in spec.pieces)
        self.lone = 1 if any(p.piece == MARK for p in spec.pieces) else 3

    def of(self, pre_tokens: list[str]) -> np.ndarray:
        if not self.splits:
            return np.array([len(x) for x in self.encode(pre_tokens)], np.int64)
        # the library puts the first space itself, but not before nothing
        rests = [x[1:] for x in pre_tokens]
        return np.array([len(x) if rest else self.lone for x, rest in zip(self.encode(rests), rests, strict=True)], np.int64)


def split(texts: pa.Array, splits: bool) -> tuple[pa.DictionaryArray, np.ndarray]:
    """The pre-tokens of all texts, and where each text's begin. Without `splits` each text is one."""
    texts = pc.fill_null(texts, "")
    if splits:
        texts = pc.replace_substring(texts, MARK, " ")
        texts = pc.if_else(pc.equal(texts, ""), "", pc.binary_join_element_wise(" ", texts, ""))
    data, at = flat(texts)
    begin = np.zeros(len(data) + 1, bool)
    begin[at[:-1]] = True
    if splits and len(data):
        space = data == 0x20
        begin[:-1][space] = True
        begin[1:-1][space[1:] & space[:-1]] = False
        begin[at[:-1]] = True  # where a text ends with a space the next one still begins
    begin[-1] = False
    edges = np.flatnonzero(begin)
    found = pa.LargeStringArray.from_buffers(len(edges), pa.py_buffer(np.append(edges, len(data)).astype(np.int64)), pa.py_buffer(data))
    return found.dictionary_encode(), np.searchsorted(edges, at)


def _packed(numbers: np.ndarray, small: type) -> bytes:
    """Numbers, as `small` if they fit and as 32 bits otherwise; the first byte tells which."""
    fits = not len(numbers) or numbers.max() <= np.iinfo(small).max
    return bytes([int(fits)]) + numbers.astype(small if fits else np.uint32).tobytes()


def _unpacked(blob: bytes, small: type) -> np.ndarray:
    return np.frombuffer(blob, small if blob[0] else np.uint32, offset=1).astype(np.int64)


SENT = "kind int, bundle long, id {}, n_bytes long, slots binary, times binary, shard int, first int, n int, size long, words binary"


def _squeezed(words: pa.Array) -> tuple[int, bytes]:
    """Lengths and bytes of sorted words, compressed; the size before that."""
    data, at = flat(words)
    raw = _packed(np.diff(at), np.uint8) + data.tobytes()
    return len(raw), pa.compress(raw, "zstd", asbytes=True)


def _spread(blob: bytes, size: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    raw = pa.decompress(blob, size, "zstd", asbytes=True)
    end = 1 + n * (1 if raw[0] else 4)
    return _unpacked(raw[:end], np.uint8), np.frombuffer(raw, np.uint8, offset=end)


def bundled(docs: DataFrame, blob: bytes, id_col: str, text_col: str, bits: int) -> DataFrame:
    """A row for each document (kind 0) with its frequencies by the numbers of its bundle, and for each bundle and shard (kind 1)
    its distinct pre-tokens, which have the numbers from `first` on."""
    schema = SENT.format(docs.schema[id_col].dataType.simpleString())
    names = ["kind", "bundle", "id", "n_bytes", "slots", "times", "shard", "first", "n", "size", "words"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        splits, number = PieceCounts(blob).splits, TaskContext.get().partitionId() << 32
        for batch in steps(batches, "__text", BUNDLE_BYTES):
            rows, none = batch.num_rows, pa.nulls
            found, at = split(batch.column(1), splits)
            data, ends = flat(found.dictionary)
            n = len(found.dictionary)
            shard = (word_hashes(data, ends[:-1], ends[1:]) >> np.uint64(64 - bits)).astype(np.int32) if n else np.empty(0, np.int32)
            order = pc.sort_indices(pa.table({"s": shard, "w": found.dictionary}), sort_keys=[("s", "ascending"), ("w", "ascending")])
            place = np.empty(n, np.int64)
            place[order.to_numpy()] = np.arange(n)
            pairs, times = np.unique(np.repeat(np.arange(rows), np.diff(at)) << 32 | place[found.indices.to_numpy()], return_counts=True)
            edges = np.searchsorted(pairs >> 32, np.arange(rows + 1))
            slots = pairs & 0xFFFFFFFF
            gaps = np.diff(slots, prepend=0)
            begins = edges[:-1][edges[:-1] < edges[1:]]
            gaps[begins] = slots[begins]  # each document's first as it is
            cut = list(zip(edges[:-1].tolist(), edges[1:].tolist(), strict=True))
            packed = lambda x, small: pa.array([_packed(x[a:b], small) for a, b in cut], pa.binary())
            sizes = pc.fill_null(pc.binary_length(batch.column(1)), 0).cast(pa.int64())
            ints, blobs = [none(rows, pa.int32())] * 3, none(rows, pa.binary())
            yield pa.RecordBatch.from_arrays([pa.array(np.zeros(rows, np.int32)), pa.array(np.full(rows, number)), batch.column(0), sizes, packed(gaps, np.uint16), packed(times, np.uint8), *ints, none(rows, pa.int64()), blobs], names=names)
            which, first = np.unique(shard[order.to_numpy()], return_index=True)
            words, cuts = found.dictionary.take(order), np.append(first, n)
            squeezed = [_squeezed(words.slice(a, b - a)) for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)]
            k = len(which)
            yield pa.RecordBatch.from_arrays([pa.array(np.ones(k, np.int32)), pa.array(np.full(k, number)), none(k, batch.column(0).type), none(k, pa.int64()), none(k, pa.binary()), none(k, pa.binary()), pa.array(which), pa.array(first.astype(np.int32)), pa.array(np.diff(cuts).astype(np.int32)), pa.array([x for x, _ in squeezed], pa.int64()), pa.array([x for _, x in squeezed], pa.binary())], names=names)
            number += 1

    return docs.select(id_col, docs[text_col].cast("string").alias("__text")).mapInArrow(lambda b: given_back(run(b)), schema)


def piece_counts(words: DataFrame, blob: bytes) -> DataFrame:
    """(bundle, first, n, pieces): each distinct pre-token of a shard is counted once, for all bundles that have it."""

    def count(part: pa.Table) -> pa.Table:
        parts = [_spread(x, size, n) for x, size, n in zip(*(part.column(c).to_pylist() for c in ("words", "size", "n")), strict=True)]
        at = np.concatenate([[0], np.cumsum(np.concatenate([x for x, _ in parts]))])
        every = pa.LargeStringArray.from_buffers(len(at) - 1, pa.py_buffer(at), pa.py_buffer(np.concatenate([x for _, x in parts]))).dictionary_encode()
        pieces = PieceCounts(blob).of(every.dictionary.to_pylist())[every.indices.to_numpy()]
        cuts = np.concatenate([[0], np.cumsum(part.column("n").to_numpy())]).tolist()
        return pa.table({"bundle": part.column("bundle"), "first": part.column("first"), "n": part.column("n"), "pieces": pa.array([_packed(pieces[a:b], np.uint8) for a, b in zip(cuts[:-1], cuts[1:], strict=True)], pa.binary())})

    return words.select("shard", "bundle", "first", "n", "size", "words").groupBy("shard").applyInArrow(count, "bundle long, first int, n int, pieces binary")


def count_tokens(docs: DataFrame, model: str, limit: int = 4096, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per input row: the id, n_bytes, n_tokens, over_limit.

    Null and empty texts have 0 bytes and 0 tokens. Ids may be null or repeat: each row is counted by
    itself. Further columns are not read. An empty table gives an empty result.
    """
    blob = open(model, "rb").read()  # the driver's copy of a public file of fixed size
    total = docs.agg(F.coalesce(F.sum(F.octet_length(docs[text_col].cast("string"))), F.lit(0))).first()[0]
    bits = max(4, min(24, (int(total) // SHARD_BYTES).bit_length()))
    sent = stored(bundled(docs, blob, id_col, text_col, bits), "pre-tokens", "kind")
    counts = piece_counts(sent.where("kind = 1"), blob)
    kind = docs.schema[id_col].dataType.simpleString()

    def add(mine: pa.Table, found: pa.Table) -> pa.Table:
        pieces = np.zeros(sum(found.column("n").to_pylist()), np.int64)
        for first, n, x in zip(*(found.column(c).to_pylist() for c in ("first", "n", "pieces")), strict=True):
            pieces[first : first + n] = _unpacked(x, np.uint8)
        sums = [int(pieces[np.cumsum(_unpacked(s, np.uint16))] @ _unpacked(t, np.uint8)) for s, t in zip(mine.column("slots").to_pylist(), mine.column("times").to_pylist(), strict=True)]
        return pa.table({id_col: mine.column("id"), "n_bytes": mine.column("n_bytes"), "n_tokens": pa.array(sums, pa.int64()), "over_limit": pa.array([n > limit for n in sums], pa.bool_())})

    rows = sent.where("kind = 0").select("bundle", "id", "n_bytes", "slots", "times")
    return rows.groupBy("bundle").cogroup(counts.groupBy("bundle")).applyInArrow(add, f"`{id_col}` {kind}, n_bytes long, n_tokens long, over_limit boolean")


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from intervalcube import _tokenizer_assets

    return count_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("piece_bpe_32k.model"))
