"""SentencePiece encoding and decoding with a streaming Viterbi window.

The lattice of pieces is searched from left to right. For each position the best path that ends there is
kept as a back pointer (where its last piece begins), and nothing is kept that the future cannot need:
a piece yet to come begins at most the longest piece's length back, so only paths that end in that window
survive. When the back pointers of all of them lead to one boundary, everything before it is decided;
its ids are committed and the window moves on. A text of any length needs a window of bounded size (as
long as paths meet, which they do after a few pieces), not a lattice of its own length.

Two kinds of model are told apart by the model file:
- unigram: the best path has the greatest sum of piece scores;
- byte-pair: every prefix has one encoding, and its last piece is the one piece that ends there whose
  predecessor (the last piece of the shorter prefix) stands next to it unmerged: encoding the two pieces'
  own text gives the two pieces again. So the back pointer is found by comparing neighbours, and the ids
  are those of merging by rank.

Where no piece holds two characters next to each other, no piece crosses the point between them and all
paths meet there, as before each run of spaces. The texts of a step are cut at these points, and what lies
between two of them has the same ids wherever it stands, so each distinct stretch is searched once for the step.
All of them are searched side by side: one position of every window at a time, with arrays for back
pointers and lookups. A window takes LOOK_EVERY positions, commits, and goes on with what survives; when few
stretches are left, which are then long ones, each goes on alone from where its window stands.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

from .common import flat, given_back, steps

MARK = "▁"
#: Verdicts on neighbours that a task keeps (when full, the table starts anew), and slots of their table as a power of two.
VERDICTS, VERDICT_BITS = 600_000, 21
#: Positions between two looks for a common boundary.
LOOK_EVERY = 64
#: So many windows or fewer go on one after the other: by position they would cost more than alone.
FEW = 32
#: Bytes of text that are searched together; more would share more stretches and take more memory.
ENCODE_BYTES = 3 << 20


class Pieces:
    """The vocabulary of a model file: pieces, scores, kinds, and how text is prepared."""

    def __init__(self, model: bytes):
        from sentencepiece import sentencepiece_model_pb2 as proto

        spec = proto.ModelProto.FromString(model)
        kinds = proto.ModelProto.SentencePiece
        norm = spec.normalizer_spec
        if norm.precompiled_charsmap or norm.remove_extra_whitespaces or not norm.escape_whitespaces or spec.trainer_spec.treat_whitespace_as_suffix:
            raise ValueError("models that rewrite text are not supported: it could not be restored")
        if any(p.type == kinds.USER_DEFINED for p in spec.pieces):
            raise ValueError("user-defined symbols are not supported")
        self.prefix = MARK if norm.add_dummy_prefix else ""
        self.byte_pair = spec.trainer_spec.model_type == proto.TrainerSpec.BPE
        self.ids = {p.piece: i for i, p in enumerate(spec.pieces) if p.type in (kinds.NORMAL, kinds.UNUSED)}
        self.scores = {p.piece: p.score for p in spec.pieces if p.type in (kinds.NORMAL, kinds.UNUSED)}
        self.bytes = {int(p.piece[1:-1], 16): i for i, p in enumerate(spec.pieces) if p.type == kinds.BYTE}
        self.unknown = next(i for i, p in enumerate(spec.pieces) if p.type == kinds.UNKNOWN)
        self.longest = max(map(len, self.ids))
        self.trie: dict = {}  # by character; under "" the id of the piece that ends there
        for x, i in self.ids.items():
            node = self.trie
            for c in x:
                node = node.setdefault(c, {})
            node[""] = i
        self.strings = [p.piece for p in spec.pieces]
        self.worth = [p.score for p in spec.pieces]
        self.least = min(self.scores.values()) - 10
        self.forms = [b""] * len(spec.pieces)  # what each id stands for in a text
        for i, p in enumerate(spec.pieces):
            if p.type in (kinds.NORMAL, kinds.UNUSED):
                self.forms[i] = p.piece.replace(MARK, " ").encode()
            elif p.type == kinds.BYTE:
                self.forms[i] = bytes([int(p.piece[1:-1], 16)])
            elif p.type == kinds.UNKNOWN:
                self.forms[i] = " ⁇ ".encode()

    def string(self, code: int) -> str:
        """Codes are ids of pieces, and beyond them characters that are none."""
        return self.strings[code] if code < len(self.strings) else chr(code - len(self.strings))

    def of(self, codes: Iterable[int]) -> list[int]:
        """Ids of codes: a character that is no piece becomes its bytes."""
        n = len(self.strings)
        out: list[int] = []
        for c in codes:
            if c < n:
                out.append(c)
            else:
                out += [self.bytes[b] for b in chr(c - n).encode()] if self.bytes else [self.unknown]
        return out


class Neighbours(dict):
    """Byte-pair: (code before + 1) << 24 | code -> do the two stay as they are next to each other? (0: nothing before.)"""

    def __init__(self, pieces: Pieces):
        self.p = pieces

    def judged(self, key: int) -> bool:
        want = [self.p.string(c) for c in ((key >> 24) - 1, key & 0xFFFFFF) if c >= 0]
        return merged("".join(want), self.p.scores) == want

    def __missing__(self, key: int) -> bool:
        if len(self) >= VERDICTS:
            self.clear()
        verdict = self[key] = self.judged(key)
        return verdict


class Stream:
    """Encodes prepared text that comes in parts; `feed` and `finish` give the codes of the pieces that are decided."""

    def __init__(self, pieces: Pieces, verdicts: Neighbours | None = None):
        self.p, self.verdicts = pieces, Neighbours(pieces) if verdicts is None else verdicts
        self.text = ""  # from the last committed boundary on
        self.back, self.last = [0], [-1]  # of each position in it: where the last piece begins, and its code
        self.score = [0.0]
        self.widest = 0  # the most positions that were ever kept

    def resume(self, text: str, back: list[int], last: list[int], score: list[float]) -> None:
        """Go on from a window: the text behind its boundary and the state of each position in it."""
        self.text, self.back, self.last, self.score = text, back, last, score

    def feed(self, part: str) -> list[int]:
        out: list[int] = []
        for begin in range(0, len(part), LOOK_EVERY):
            self.text += part[begin : begin + LOOK_EVERY]
            self._advance()
            out += self._commit()
        return out

    def finish(self) -> list[int]:
        out = self._path(len(self.text))
        self.text, self.back, self.last, self.score = "", [0], [-1], [0.0]
        return out

    def _path(self, cut: int) -> list[int]:
        out, back, last = [], self.back, self.last
        while cut > 0:
            out.append(last[cut])
            cut = back[cut]
        return out[::-1]

    def _advance(self) -> None:
        p, text, back, last = self.p, self.text, self.back, self.last
        done, n, root, beyond = len(back) - 1, len(text), p.trie, len(p.strings)
        self.widest = max(self.widest, n)
        # candidates for the last piece of each new prefix, as (begin, code), the longest piece first
        options: list[list[tuple[int, int]]] = [[] for _ in range(n - done)]
        for j in range(max(0, done + 1 - p.longest), n):
            node = root
            for i in range(j, n):
                node = node.get(text[i])
                if node is None:
                    break
                if i >= done and "" in node:
                    options[i - done].append((j, node[""]))
        verdicts, by_pair = self.verdicts, p.byte_pair
        for i, found in enumerate(options, done):
            if not found or found[-1][0] != i:
                found.append((i, beyond + ord(text[i])))
            if by_pair:
                for j, code in found:
                    if verdicts[(last[j] + 1) << 24 | code]:
                        break
            else:
                j, code, value = -1, -1, -np.inf
                for begin, c in found:
                    worth = self.score[begin] + (p.worth[c] if c < beyond else p.least)
                    if worth >= value:
                        j, code, value = begin, c, worth
                self.score.append(value)
            back.append(j)
            last.append(code)

    def _commit(self) -> list[int]:
        """Give the pieces before the boundary where all surviving paths meet, and forget them."""
        n = len(self.text)
        if n < self.p.longest:
            return []
        alive = set(range(max(0, n - self.p.longest + 1), n + 1))
        while len(alive) > 1:
            far = max(alive)
            alive.remove(far)
            alive.add(self.back[far])
        keep = alive.pop()
        if not keep:
            return []
        out = self._path(keep)
        # positions behind the boundary whose last piece begins before it belong to no surviving path
        self.text = self.text[keep:]
        self.back = [0] + [max(b - keep, 0) for b in self.back[keep + 1 :]]
        if not self.p.byte_pair:
            self.score = [s - self.score[keep] for s in self.score[keep:]]
        self.last = [self.last[keep], *self.last[keep + 1 :]]
        return out


def merged(text: str, scores: dict[str, float]) -> list[str]:
    """Byte-pair merging of a short text: always the pair with the best score, the left one of equals."""
    parts, score_of = list(text), scores.get
    while True:
        best, at, left = None, 0, parts[0]
        for k in range(1, len(parts)):
            right = parts[k]
            score = score_of(left + right)
            if score is not None and (best is None or score > best):
                best, at = score, k
            left = right
        if not at:
            return parts
        parts[at - 1 : at + 1] = [parts[at - 1] + parts[at]]


class Lookup:
    """Whole numbers to whole numbers, for arrays of keys at once: open addressing in 2 ** bits slots."""

    def __init__(self, bits: int):
        self.bits = bits
        self.clear()

    def clear(self) -> None:
        self.keys, self.values, self.held = np.full(1 << self.bits, -1, np.int64), np.zeros(1 << self.bits, np.int32), 0

    def _home(self, keys: np.ndarray) -> np.ndarray:
        return (keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - self.bits)).astype(np.int64)

    def get(self, keys: np.ndarray) -> np.ndarray:
        """The values, -1 where there is none."""
        at = self._home(keys)
        found = self.keys[at]
        out = np.where(found == keys, self.values[at], -1)
        left = np.flatnonzero((found != keys) & (found != -1))
        while len(left):
            at[left] = (at[left] + 1) & ((1 << self.bits) - 1)
            found = self.keys[at[left]]
            same = found == keys[left]
            out[left[same]] = self.values[at[left[same]]]
            left = left[~same & (found != -1)]
        return out

    def put(self, keys: list[int], values: list[int]) -> None:
        """New keys, each once."""
        slots = self._home(np.array(keys, np.int64)).tolist()
        for key, value, at in zip(keys, values, slots, strict=True):
            while self.keys[at] != -1:
                at = (at + 1) & ((1 << self.bits) - 1)
            self.keys[at], self.values[at] = key, value
        self.held += len(keys)


def _code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.int32)


class Encoder:
    """Texts -> ids, many at once. Tables: pieces by their characters from the last on, which characters stand next to
    each other in a piece, and verdicts on neighbours."""

    def __init__(self, pieces: Pieces):
        self.p, self.neighbours, self.verdicts = pieces, Neighbours(pieces), Lookup(VERDICT_BITS)
        known = sorted({c for x in pieces.ids for c in x})
        #: Number of a character, 0 if it is in no piece.
        self.number = np.zeros(0x110000, np.int32)
        self.number[[ord(c) for c in known]] = np.arange(1, len(known) + 1)
        self.size = len(known) + 1
        edges: dict[tuple[int, int], int] = {}
        ends = [-1]  # piece that a node spells, from its last character to its first
        for x, i in pieces.ids.items():
            node = 0
            for c in reversed(x):
                step = (node, int(self.number[ord(c)]))
                if step not in edges:
                    edges[step] = len(ends)
                    ends.append(-1)
                node = edges[step]
            ends[node] = i
        self.piece = np.array(ends, np.int32)
        self.below = Lookup(max(8, (4 * len(edges)).bit_length()))
        self.below.put([node * self.size + c for node, c in edges], list(edges.values()))
        # only characters of longer pieces can be joined; the others share the number 0 here
        joined = sorted({c for x in pieces.ids if len(x) > 1 for c in x})
        self.place = np.zeros(0x110000, np.int16 if len(joined) < 1 << 15 else np.int32)
        self.place[[ord(c) for c in joined]] = np.arange(1, len(joined) + 1)
        self.follows = np.zeros((len(joined) + 1, len(joined) + 1), bool)
        for a, b in {(a, b) for x in pieces.ids for a, b in zip(x, x[1:], strict=False)}:
            self.follows[self.place[ord(a)], self.place[ord(b)]] = True
        self.worth = np.array([*pieces.worth, pieces.least])

    def batch(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one after the other, and where each text's begin; null and empty texts have none."""
        texts = pc.replace_substring(pc.fill_null(texts, ""), " ", MARK)
        if self.p.prefix:
            texts = pc.if_else(pc.equal(texts, ""), "", pc.binary_join_element_wise(self.p.prefix, texts, ""))
        data, at = flat(texts)
        if not len(data):
            return np.empty(0, np.int32), np.zeros(len(texts) + 1, np.int64)
        begins = np.flatnonzero(data.view(np.int8) >= -64)  # byte at which each character begins
        places = self.place[_code_points(str(data, "utf-8"))]
        cut = np.ones(len(begins) + 1, bool)
        cut[1:-1] = ~self.follows[places[:-1], places[1:]]
        del places
        cut[np.searchsorted(begins, at[:-1][at[:-1] < len(data)])] = True
        edges = np.append(begins[cut[:-1]], len(data))
        del begins, cut
        stretches = pa.LargeStringArray.from_buffers(len(edges) - 1, pa.py_buffer(edges.astype(np.int64)), pa.py_buffer(data)).dictionary_encode()
        which = stretches.indices.to_numpy()
        spelled, begin = flat(stretches.dictionary)
        chars = _code_points(str(spelled, "utf-8"))
        ids, of = self._ids(*self.search(chars, np.searchsorted(np.flatnonzero(spelled.view(np.int8) >= -64), begin)))
        n = np.diff(of)[which]
        ends = np.cumsum(n)
        out = ids[np.repeat(of[which] - ends + n, n) + np.arange(ends[-1])]
        per_text = np.concatenate([[0], ends])[np.searchsorted(edges, at)]
        return out, per_text

    def _ids(self, codes: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Characters that are no pieces become their bytes."""
        n = len(self.p.strings)
        odd = np.flatnonzero(codes >= n)
        if not len(odd):
            return codes, of
        spelled = {c: self.p.of([c]) for c in np.unique(codes[odd]).tolist()}
        lengths = np.ones(len(codes), np.int64)
        lengths[odd] = [len(spelled[c]) for c in codes[odd].tolist()]
        at = np.concatenate([[0], np.cumsum(lengths)])
        out = np.repeat(codes, lengths)
        for i in odd.tolist():
            out[at[i] : at[i + 1]] = spelled[int(codes[i])]
        return out, at[of]

    def search(self, chars: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Codes of the pieces of many texts (their characters one after the other, text i from at[i] on), and where each text's codes begin."""
        length = np.diff(at)
        lanes = np.argsort(-length, kind="stable")
        lanes = lanes[length[lanes] > 0]
        first, size = at[lanes], length[lanes]
        kept = np.zeros(len(lanes), np.int64)  # positions of the window that are searched already; it ends at `done`
        held = (np.zeros(len(lanes), np.int32), np.full(len(lanes), -1, np.int32), np.zeros(len(lanes)))
        made: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        done = 0
        while len(lanes) > (FEW if done else 0):
            take = np.minimum(size - done, LOOK_EVERY)
            base = np.concatenate([[0], np.cumsum(kept + take + 1)])
            back, last, score = np.zeros(base[-1], np.int32), np.empty(base[-1], np.int32), np.zeros(base[-1])
            rows = np.repeat(np.arange(len(lanes)), kept + 1)
            put = base[rows] + np.arange(len(rows)) - np.repeat(np.cumsum(kept + 1) - kept - 1, kept + 1)
            back[put], last[put], score[put] = held
            for t in range(1, int(take[0]) + 1):
                m = int(np.searchsorted(-take, -t, "right"))  # those with t positions or more come first
                self._advance(chars, first[:m] + done + t - 1, kept[:m] + t, base[:m], back, last, score)
            done += LOOK_EVERY
            end = kept + take
            more = int(np.searchsorted(-size, -done, "left"))  # texts that go on
            bound = end.copy()
            bound[:more] = self._meet(base[:more], end[:more], back)
            made.append((lanes, *_paths(base[:-1], bound, back, last)))
            # what is behind the boundary stays; a last piece that begins before it is on no surviving path
            lanes, first, size, kept = lanes[:more], first[:more], size[:more], (end - bound)[:more]
            rows = np.repeat(np.arange(more), kept + 1)
            inner = np.arange(len(rows)) - np.repeat(np.cumsum(kept + 1) - kept - 1, kept + 1)
            put = base[rows] + bound[rows] + inner
            held = (np.maximum(back[put] - bound[rows], 0).astype(np.int32), last[put], score[put] - score[base[rows] + bound[rows]])
            held[0][inner == 0] = 0
        ends = np.cumsum(kept + 1)
        for i, lane in enumerate(lanes.tolist()):
            stream = Stream(self.p, self.neighbours)
            state = slice(ends[i] - kept[i] - 1, ends[i])
            text = chars[first[i] : first[i] + size[i]].tobytes().decode("utf-32-le", "surrogatepass")
            stream.resume(text[done - kept[i] : done], *(x[state].tolist() for x in held))
            codes = stream.feed(text[done:]) + stream.finish()
            made.append((np.array([lane]), np.array([0, len(codes)]), np.array(codes, np.int32)))
        counts = np.zeros(len(length), np.int64)
        for who, of, _ in made:
            counts[who] += np.diff(of)
        where = np.concatenate([[0], np.cumsum(counts)])
        out, fill = np.empty(where[-1], np.int32), where[:-1].copy()
        for who, of, codes in made:
            n = np.diff(of)
            out[np.repeat(fill[who] - of[:-1], n) + np.arange(of[-1])] = codes
            fill[who] += n
        return out, where

    def _advance(self, chars, char, pos, base, back, last, score) -> None:
        """Back pointers of one more position of each window: `char` is its place in chars, pos its number in the window."""
        p, beyond = self.p, len(self.p.strings)
        here = base + pos
        left = np.arange(len(pos))
        node = self.below.get(self.number[chars[char]].astype(np.int64))
        code = np.where(node >= 0, self.piece[node], -1)
        code = np.where(code >= 0, code, beyond + chars[char])
        if not p.byte_pair:
            score[here] = -np.inf
        depth = 1
        while True:
            some = np.flatnonzero(code >= 0)
            who, c = left[some], code[some]
            before = base[who] + pos[who] - depth
            if p.byte_pair:
                fits = self._stay(last[before], c)
            else:
                value = score[before] + self.worth[np.minimum(c, beyond)]
                fits = value > score[here[who]]
                score[here[who[fits]]] = value[fits]
            back[here[who[fits]]] = pos[who[fits]] - depth
            last[here[who[fits]]] = c[fits]
            go = (node >= 0) & (pos[left] > depth)
            if p.byte_pair:  # one candidate fits, and no other need be asked
                go[some[fits]] = False
            left, node = left[go], node[go]
            if not len(left):
                return
            node = self.below.get(node * np.int64(self.size) + self.number[chars[char[left] - depth]])
            left, node = left[node >= 0], node[node >= 0]
            code = self.piece[node]
            depth += 1

    def _stay(self, before: np.ndarray, code: np.ndarray) -> np.ndarray:
        """Do the two pieces stay as they are next to each other? (-1: nothing before.)"""
        keys = (before.astype(np.int64) + 1) << 24 | code
        out = self.verdicts.get(keys)
        new = np.flatnonzero(out < 0)
        if len(new):
            fresh, of = np.unique(keys[new], return_inverse=True)
            found = [int(self.neighbours.judged(k)) for k in fresh.tolist()]
            if self.verdicts.held + len(fresh) > VERDICTS:
                self.verdicts.clear()
            if len(fresh) <= VERDICTS:
                self.verdicts.put(fresh.tolist(), found)
            out[new] = np.array(found, np.int32)[of]
        return out == 1

    def _meet(self, base: np.ndarray, end: np.ndarray, back: np.ndarray) -> np.ndarray:
        """The boundary in each window where the paths to all positions meet from which a piece can go on; 0 if there is none."""
        paths = np.maximum(end[:, None] - np.arange(self.p.longest), 0)
        while True:
            far = paths.max(1, initial=0)
            move = (paths == far[:, None]) & (paths.min(1, initial=1 << 62) < far)[:, None]
            if not move.any():
                return np.where(end >= self.p.longest, far, 0)
            row, column = np.nonzero(move)
            paths[row, column] = back[base[row] + paths[row, column]]


def _paths(base: np.ndarray, cut: np.ndarray, back: np.ndarray, last: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Codes of the best path to position `cut` of each window, and where each window's begin."""
    pos, active, steps_back = cut.copy(), np.flatnonzero(cut > 0), []
    counts = np.zeros(len(cut), np.int64)
    while len(active):
        at = base[active] + pos[active]
        steps_back.append((active, last[at]))
        counts[active] += 1
        pos[active] = back[at]
        active = active[pos[active] > 0]
    of = np.concatenate([[0], np.cumsum(counts)])
    out, fill = np.empty(of[-1], np.int32), of[1:].copy()
    for who, codes in steps_back:
        fill[who] -= 1
        out[fill[who]] = codes
    return of, out


#: A Python worker keeps the vocabulary and the neighbours' verdicts from task to task.
_ENCODERS: dict[tuple[bytes, bool], Encoder | Pieces] = {}


def encoder_of(model: bytes, only_pieces: bool = False) -> Encoder | Pieces:
    """The encoder of a model, or the vocabulary alone, which is all that decoding needs."""
    if (model, only_pieces) not in _ENCODERS:
        _ENCODERS.clear()
        _ENCODERS[model, only_pieces] = Pieces(model) if only_pieces else Encoder(Pieces(model))
    return _ENCODERS[model, only_pieces]


def _decoder(pieces: Pieces) -> pa.Array:
    """What each id stands for; control ids for nothing."""
    return pa.array(pieces.forms, pa.large_binary())


def decode_lists(pieces: Pieces, forms: pa.Array, lists: pa.Array) -> pa.Array:
    """Texts of lists of ids; bytes that are no UTF-8 become U+FFFD, ids that are null or out of range nothing."""
    at, ids = lists.offsets.to_numpy().astype(np.int64), lists.values
    if lists.null_count:
        lists = pc.coalesce(lists, pa.array([[]], lists.type)[0])
        at, ids = lists.offsets.to_numpy().astype(np.int64), lists.values
    ids = ids.fill_null(-1).to_numpy()[at[0] : at[-1]]
    at = at - at[0]
    valid = (ids >= 0) & (ids < len(pieces.forms))
    if not valid.all():
        at, ids = np.concatenate([[0], np.cumsum(valid)])[at], ids[valid]
    spelled, ends = flat(forms.take(pa.array(ids, pa.int64())))
    ends = ends[at]
    if pieces.prefix:  # the space before the first word is the model's
        first = (ends[:-1] < ends[1:]) & (np.append(spelled, 0)[ends[:-1]] == 0x20)
        spelled = np.delete(spelled, ends[:-1][first])
        ends = ends - np.concatenate([[0], np.cumsum(first)])
    raw = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(lists), [None, pa.py_buffer(ends), pa.py_buffer(spelled)])
    try:
        return raw.cast(pa.large_string()).cast(pa.string())
    except pa.ArrowInvalid:
        return pa.array([x.decode("utf-8", "replace") for x in raw.to_pylist()], pa.string())


def _kinds(df: DataFrame, names: list[str]) -> str:
    return ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in names)


def encode(docs: DataFrame, model: str, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """One row per input row: id, the columns of `keep`, ids (array of int), n_tokens.

    Null and empty texts have no ids. Ids of rows may be null or repeat; columns that `keep` does not name are not read, and
    it may name none that the result has itself (ValueError). An empty table gives an empty result. U+2581 in a text is the mark of a space, as in the library.
    """
    blob = open(model, "rb").read()  # a public file of fixed size
    names = [id_col, *keep]
    _no_clash(names, "ids", "n_tokens")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = encoder_of(blob)
        for batch in steps(batches, "__text", ENCODE_BYTES):
            ids, at = encoder.batch(batch.column(len(names)))
            lists = pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(ids, pa.int32()))
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in range(len(names))), lists, pa.array(np.diff(at), pa.int64())], names=[*names, "ids", "n_tokens"])

    return docs.select(*names, docs[text_col].cast("string").alias("__text")).mapInArrow(lambda b: given_back(run(b)), f"{_kinds(docs, names)}, ids array<int>, n_tokens long")


def _no_clash(names: list[str], *made: str) -> None:
    lower = [x.lower() for x in (*names, *made)]
    if len(set(lower)) < len(lower):
        raise ValueError(f"two columns of one name: {[*names, *made]}")


def decode(rows: DataFrame, model: str, ids_col: str = "ids", out_col: str = "text") -> DataFrame:
    """All columns of `rows` and the decoded text; null ids count as none. A column that is called like the result's is replaced."""
    blob = open(model, "rb").read()
    rows = rows.drop(*(c for c in rows.columns if c.lower() == out_col.lower()))
    names = rows.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = encoder_of(blob, only_pieces=True)
        forms = _decoder(pieces)
        for whole in batches:
            for begin in range(0, whole.num_rows, 4096):
                batch = whole.slice(begin, 4096)
                texts = decode_lists(pieces, forms, batch.column(names.index(ids_col)))
                yield pa.RecordBatch.from_arrays([*batch.columns, texts], names=[*names, out_col])

    return rows.mapInArrow(lambda b: given_back(run(b)), f"{_kinds(rows, names)}, `{out_col}` string")


def op4_sentence_pieces(spark: SparkSession, sf_dir: str) -> DataFrame:
    from intervalcube import _tokenizer_assets
    from pyspark.sql import functions as F

    model = _tokenizer_assets.path("piece_bpe_32k.model")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").withColumn("wanted", F.sha2(F.regexp_replace(F.coalesce("text", F.lit("")), MARK, " "), 256))
    back = decode(encode(docs, model, keep=("wanted",)), model)
    return back.select("doc_id", "n_tokens", "ids", F.sha2("text", 256).alias("decoded_sha256"), (F.sha2("text", 256) == F.col("wanted")).alias("restored"))
