"""Operators on single texts, against brute force and the public libraries."""

import hashlib
import random
import zlib

import numpy as np
from intervalcube import _tokenizer_assets
import pyarrow as pa
import pytest
import sentencepiece

from intervalcube.llm import automaton, media, secrets, sentence_pieces, token_counts

MODEL = _tokenizer_assets.path("piece_bpe_32k.model")
ODD = ["a", "the", "ing", " ", "  ", "\n", "é", "日本", "ß", "tion", "0", "12", "aaaa", "▁", "zzxq", "<s>", "\x00", "😀", "er", "qu", "'", ".", "https://", "token", "=", ":", '"', "AKIA", "ABCDEF123456", "0123456789abcdef", "deadbeef", "ſecret", "Secret", "ghp_", "xoxb-", "-----BEGIN ", "PRIVATE KEY-----"]


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(2)
    out = ["".join(rng.choice(ODD) for _ in range(rng.randint(0, 50))) for _ in range(400)]
    return [*out, None, "", " ", "   ", "x" * 30_000, "token = " * 400, "f" * 9000 + " token=", "a b" * 5000]


def table(spark, texts, **more):
    rows = [(i if i % 50 else None, x, "extra") for i, x in enumerate(texts)] + [(1, texts[1], "extra")]
    return spark.createDataFrame(rows, "doc_id long, text string, n_tokens string")


def test_token_counts(spark, texts):
    library = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    df = table(spark, texts)
    got = token_counts.count_tokens(df, MODEL, limit=20).collect()
    want = sorted((len((x or "").encode()), len(library.encode(x or "")), len(library.encode(x or "")) > 20) for x in [*texts, texts[1]])
    assert sorted((r.n_bytes, r.n_tokens, r.over_limit) for r in got) == want
    assert token_counts.count_tokens(df.limit(0), MODEL).count() == 0


def test_pre_tokens_are_counted_once(spark, texts, monkeypatch):
    """A shard has every bundle's entries of its pre-tokens, and the library is asked once for each distinct one."""
    monkeypatch.setattr(token_counts, "BUNDLE_BYTES", 2000)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    blob = open(MODEL, "rb").read()
    sent = token_counts.bundled(df, blob, "doc_id", "text", 4).cache()
    words = []
    for r in sent.where("kind = 1").collect():
        lengths, data = token_counts._spread(r.words, r["size"], r.n)
        ends = np.cumsum(lengths).tolist()
        words += [(r.shard, data[a:b].tobytes(), r.bundle) for a, b in zip([0, *ends[:-1]], ends, strict=True)]
    assert len({b for *_, b in words}) > 5 and len({w for _, w, _ in words}) < len(words)
    assert len({(s, w) for s, w, _ in words}) == len({w for _, w, _ in words}) and len(set(words)) == len(words)
    assert sent.where("kind = 0").count() == len(texts)
    library = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    for r in token_counts.count_tokens(df, MODEL).collect():
        assert r.n_tokens == len(library.encode(texts[r.doc_id] or ""))
    whole, at = token_counts.split(pa.array(["a b", None, "", "c "]), False)
    assert whole.to_pylist() == ["a b", "c "] and at.tolist() == [0, 1, 1, 1, 2]
    parts, at = token_counts.split(pa.array(["a  b", " ", None, "c "]), True)
    assert parts.to_pylist() == [" a", "  b", "  ", " c", " "] and at.tolist() == [0, 2, 3, 3, 5]


def test_sentence_pieces(spark, texts):
    library = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    back = sentence_pieces.decode(sentence_pieces.encode(df, MODEL), MODEL).collect()
    for r in back:
        want = texts[r.doc_id] or ""
        assert list(r.ids) == library.encode(want) and r.n_tokens == len(r.ids)
        assert r.text == want.replace("▁", " ")
    assert sentence_pieces.encode(df.limit(0), MODEL).count() == 0


def test_streaming_window_is_bounded():
    pieces = sentence_pieces.Pieces(open(MODEL, "rb").read())
    library = sentencepiece.SentencePieceProcessor(model_file=MODEL)
    rng = random.Random(5)
    for text in ("".join(rng.choice("abcdefghijklmnopqrstuvwxyzABC0123") for _ in range(20_000)), "a" * 10_000):
        stream = sentence_pieces.Stream(pieces)
        codes = stream.feed("▁" + text) + stream.finish()
        assert pieces.of(codes) == library.encode(text) and stream.widest < 300


def test_windows_side_by_side(monkeypatch):
    """Long and short texts together: windows commit, go on, and give what the library gives; so do lone ones."""
    model = open(MODEL, "rb").read()
    library = sentencepiece.SentencePieceProcessor(model_proto=model)
    rng = random.Random(8)
    texts = ["".join(rng.choice("abcdefghijklmnopqrstuvwxyzABC0123") for _ in range(rng.choice([1, 5, 63, 64, 65, 128, 700]))) for _ in range(150)] + ["é" * 200, "a" * 1000, "日本" * 90, "the " * 300, "  x  ", "", None]
    for few in (32, 0):
        monkeypatch.setattr(sentence_pieces, "FEW", few)
        encoder = sentence_pieces.Encoder(sentence_pieces.Pieces(model))
        ids, at = encoder.batch(pa.array(texts, pa.string()))
        assert [ids[a:b].tolist() for a, b in zip(at[:-1], at[1:], strict=True)] == [library.encode(x or "") for x in texts]
    monkeypatch.setattr(sentence_pieces, "VERDICTS", 50)
    small = sentence_pieces.Encoder(sentence_pieces.Pieces(model))
    assert (small.batch(pa.array(texts, pa.string()))[0] == ids).all()


def test_unigram_side_by_side_is_as_good_as_alone():
    pieces = sentence_pieces.Pieces(open(MODEL, "rb").read())
    pieces.byte_pair = False
    rng = random.Random(6)
    texts = ["▁" + "".join(rng.choice(["th", "e", "ing", "r", "tion", "日", "q"]) for _ in range(rng.randint(1, 90))) for _ in range(60)]
    encoder = sentence_pieces.Encoder(pieces)
    codes, of = encoder.search(np.concatenate([sentence_pieces._code_points(x) for x in texts]), np.cumsum([0, *map(len, texts)]))
    worth = lambda cs: sum(pieces.worth[c] if c < len(pieces.worth) else pieces.least for c in cs)
    for i, text in enumerate(texts):
        stream = sentence_pieces.Stream(pieces)
        alone = stream.feed(text) + stream.finish()
        mine = codes[of[i] : of[i + 1]].tolist()
        assert "".join(pieces.string(c) for c in mine) == text and abs(worth(mine) - worth(alone)) < 1e-6


def test_sentence_pieces_columns(spark, texts):
    df = table(spark, texts)  # null and repeated ids
    rows = sentence_pieces.encode(df.withColumn("text2", df["text"]), MODEL, text_col="text2", keep=("text",))
    back = sentence_pieces.decode(rows, MODEL)  # its own text replaces the column of that name
    assert back.columns == ["doc_id", "ids", "n_tokens", "text"] and back.count() == len(texts) + 1
    assert sorted(r.text for r in back.collect()) == sorted((x or "").replace("▁", " ") for x in [*texts, texts[1]])
    with pytest.raises(ValueError):
        sentence_pieces.encode(df, MODEL, keep=("n_tokens",))
    odd = spark.createDataFrame([(1, [230, None, 10**6, -4]), (2, None), (3, [])], "doc_id long, ids array<int>")
    assert {r.doc_id: r.text for r in sentence_pieces.decode(odd, MODEL).collect()} == {1: "\ufffd" if sentence_pieces.Pieces(open(MODEL, "rb").read()).forms[230] >= b"\x80" else sentence_pieces.Pieces(open(MODEL, "rb").read()).forms[230].decode().removeprefix(" "), 2: "", 3: ""}


def test_unigram_viterbi_is_optimal():
    pieces = sentence_pieces.Pieces(open(MODEL, "rb").read())
    pieces.byte_pair = False
    rng = random.Random(6)
    for _ in range(40):
        text = "▁" + "".join(rng.choice(["th", "e", "ing", "r", "tion", "日", "q"]) for _ in range(60))
        stream = sentence_pieces.Stream(pieces)
        codes = stream.feed(text) + stream.finish()
        assert "".join(pieces.string(c) for c in codes) == text
        worth = lambda c: pieces.worth[c] if c < len(pieces.worth) else pieces.least
        best = [0.0] + [-np.inf] * len(text)
        for i in range(1, len(text) + 1):
            for j in range(max(0, i - pieces.longest), i):
                if text[j:i] in pieces.ids:
                    best[i] = max(best[i], best[j] + pieces.worth[pieces.ids[text[j:i]]])
            if text[i - 1] not in pieces.ids:
                best[i] = max(best[i], best[i - 1] + pieces.least)
        assert abs(sum(map(worth, codes)) - best[-1]) < 1e-6


def test_secrets(spark, texts):
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: [(f.kind, f.start, f.end) for f in r.found] for r in secrets.scan(df).collect()}
    assert got == {i: secrets.brute_force(x) for i, x in enumerate(texts)}
    assert sum(map(len, got.values())) > 20
    assert secrets.scan(df.limit(0)).count() == 0


def test_secret_queries(spark, sf):
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    for r in secrets.op6_secrets(spark, sf).collect():
        spans = secrets.brute_force(docs[r.doc_id])
        base = secrets.brute_force(docs[r.doc_id], base_only=True)
        assert r.base_sha256 == secrets.digest(base) and r.spans == ",".join(f"{k}:{s}:{e}" for k, s, e in spans)
        assert [r.n_assign, r.n_access, r.n_hex] == [sum(s[0] == k for s in base) for k in ("assign", "access", "hex")]


def test_automata_agree_with_regular_expressions():
    import re

    rng = random.Random(3)
    for pattern in ("ab*c|a(b|c){2,3}d?", "[a-c]+x[^b]y", "(?i:ab)c", r"\x61{3,}b?"):
        auto = automaton.compile_rules([pattern], search=False)
        for _ in range(300):
            text = "".join(rng.choice("abcdxyAB") for _ in range(rng.randint(0, 9)))
            data = np.frombuffer(text.encode(), np.uint8)
            state = automaton.states_along(auto, data, np.array([0, len(data)]), length=3)[-1] if len(data) else 0
            assert bool(auto.accepts[state]) == bool(re.fullmatch(pattern, text))


def test_media_round_trip(spark, texts):
    df = spark.createDataFrame([*enumerate(texts), (3, texts[3])], "doc_id long, text string")
    stored = media.store(df)
    got = media.summaries(stored).collect()
    for r in got:
        raw = (texts[r.doc_id] or "").encode()
        payload = raw + b" " * (-len(raw) % 192 if raw else 192)
        assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]))
    assert len({tuple(r) for r in got if r.doc_id == 3}) == 1
    tensor = media.tensors(stored).first()
    assert len(tensor["rgb"]) == tensor["height"] * tensor["width"] * 3
    assert media.summaries(media.store(df.limit(0))).count() == 0


def test_slow_scans_give_the_same(monkeypatch):
    rng = np.random.default_rng(1)
    payload = rng.integers(0, 256, 192 * 9).astype(np.uint8)
    data = media.encode_payload(payload)
    fast = media.Reader(data)
    monkeypatch.setattr(media.Reader, "_uniform", lambda *a: False)
    slow = media.Reader(data)
    assert fast.at_once == 11 and slow.at_once == 0
    for a, b in zip(fast.parts.values(), slow.parts.values(), strict=True):
        assert (a.coef == b.coef).all()
    assert (fast.payload() == payload).all() and (fast.rgb() == slow.rgb()).all()


def test_inverse_transform_and_zigzag():
    block = np.zeros((8, 8), np.float32)
    block[0, 0] = 8
    assert np.allclose(media.BASIS @ block @ media.BASIS.T, 1)
    assert media.ZIGZAG[:6].tolist() == [0, 1, 8, 16, 9, 2] and sorted(media.ZIGZAG.tolist()) == list(range(64))
