"""The pipeline against a plain version of each stage."""

import re
from collections import Counter

from intervalcube import _tokenizer_assets
import sentencepiece
from test_corpus import brute_components

import corpus_pipeline as C
from intervalcube.llm import language_id
from intervalcube.llm.common import stored

WORD = "[^\x20\x09-\x0d]+"


def plain_lines(rows, least=50):
    """Line dedup by scanning documents in order of id."""
    texts = dict(rows)
    firsts, gone, solid = {}, {i: set() for i in texts}, {}
    for i, text in sorted(rows):
        solid[i] = [(at, x, len(re.findall(WORD, x))) for at, x in enumerate(text.split("\n")) if re.search(WORD, x)]
    reach = lambda part: next((k + 1 for k in range(len(part)) if sum(p[2] for p in part[: k + 1]) >= least), len(part))
    for i in sorted(texts):
        lines = solid[i]
        for last in range(len(lines)):
            first = next((k for k in range(last, -1, -1) if sum(x[2] for x in lines[k : last + 1]) >= least), None)
            if first is None:
                continue
            key = tuple(x[1] for x in lines[first : last + 1])
            o = firsts.setdefault(key, (i, first, last))
            if o == (i, first, last):
                continue
            theirs = solid[o[0]]
            mine_left, their_left = lines[:first][::-1], theirs[: o[1]][::-1]
            mine_right, their_right = lines[last + 1 :], theirs[o[2] + 1 :]
            common = lambda a, b: next((k for k, (x, y) in enumerate(zip(a, b, strict=False)) if x[1] != y[1]), min(len(a), len(b)))
            left = common(mine_left[: reach(mine_left)], their_left[: reach(their_left)])
            right = common(mine_right[: reach(mine_right)], their_right[: reach(their_right)])
            gone[i] |= {x[0] for x in lines[first - left : last + right + 1]}
    return {i: "\n".join(x for at, x in enumerate(t.split("\n")) if at not in gone[i]) for i, t in texts.items() if not gone[i] or len(gone[i]) < len(solid[i])}


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    junk = spark.createDataFrame([(900_001, None, "en", "src0", 0), (900_002, "", "en", None, 0), (900_003, "123 456", "xx", "src1", 7)], docs.schema)
    docs = docs.unionByName(junk)
    rows = {r.doc_id: r for r in docs.collect()}
    # 1
    kept = {r.doc_id for r in language_id.documents_language(spark, docs).where("keep").collect()}
    after = stored(C.languages(spark, docs, sf), "t1")
    assert {r.doc_id for r in after.collect()} == kept and after.columns == docs.columns and not kept & {900_001, 900_002, 900_003}
    # 2
    want = plain_lines([(i, rows[i].text) for i in kept])
    lines = stored(C.lines(spark, after, sf), "t2")
    got = {r.doc_id: r for r in lines.collect()}
    assert {i: r.text for i, r in got.items()} == want and lines.columns == docs.columns
    # 3
    of = brute_components([(i, t) for i, t in want.items()])
    near = stored(C.near_copies(spark, lines, sf), "t3")
    assert {r.doc_id for r in near.collect()} == {i for i, (_, c) in of.items() if c == i} and near.columns == docs.columns
    # 4
    mixed = stored(C.sources(spark, near, sf), "t4")
    copies = Counter(r.doc_id for r in mixed.collect())
    assert max(copies.values()) <= 3 and set(copies) <= set(want) and mixed.columns == docs.columns
    # 5
    library = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    ids = C.pieces(spark, mixed, sf).collect()
    assert len(ids) == sum(copies.values()) and all(list(r.ids) == library.encode(want[r.doc_id]) for r in ids)


def test_run(spark, sf):
    assert C.run(spark, sf).count() > 0 and [n for n, _ in C.STAGES] == ["language_id", "line_dedup", "near_duplicates", "mixing", "sentence_pieces"]


def test_near_copies_where_ids_repeat(spark, sf):
    words = lambda a: " ".join(f"w{a}x{k}" for k in range(60))
    one, two, other = words(1), words(2), words(3)
    near = two + " more"
    # (id, text): a clean text of an id whose other text has a copy, null ids, near texts of one id, identical rows
    rows = [(9, one), (9, two), (5, near), (None, other), (None, near), (None, words(4)), (7, words(5)), (7, words(5) + " more"), (8, words(6)), (8, words(6)), (8, None), (8, None)]
    docs = spark.createDataFrame([(i, t, "en", "s", 1) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    got = sorted(((r.doc_id, r.text) for r in C.near_copies(spark, docs, sf).collect()), key=str)
    seven = [x for x in got if x[0] == 7]
    assert len(seven) == 1 and seven[0] in rows
    assert sorted((x for x in got if x[0] != 7), key=str) == sorted([(9, one), (5, near), (None, other), (None, words(4)), (8, words(6)), (8, None)], key=str)
