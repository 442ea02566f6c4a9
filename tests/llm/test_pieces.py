import random
import struct

import pytest
import sentencepiece

from worldjoin.llm.pieces import ArrayLattice, Cutter, SPACE, byte_ids, decode, encode, encode_words, encoded_documents, expanded, scored
from worldjoin.llm.tokens import model_path, pieces

EDGES = ["", None, " ", "  ", " a", "a ", "a  b", "\n a\tb", "日本 <s> <0x0A>", "x y \x00z", "🙂🙂 🙂", "a" * 500, " " * 70 + "x", "naïve “q”", "the the the the"]


def varint(n):
    out = b""
    while n > 127:
        out, n = out + bytes([n & 127 | 128]), n >> 7
    return out + bytes([n])


@pytest.fixture(scope="module")
def library():
    """The library's own lattice over the same pieces and scores: the model file with its scores replaced and its type set to unigram."""
    model = model_path()
    score = {i: s for _, i, s in scored(model)}
    block = lambda tag, b: bytes([tag << 3 | 2]) + varint(len(b)) + b
    raw = b"".join(block(1, block(1, p.encode()) + b"\x15" + struct.pack("<f", score[i] / 1e6 if i in score else s) + b"\x18" + bytes([kind])) for i, (p, s, kind) in enumerate(pieces(model)))
    raw += block(2, b"\x18\x01" + b"\x98\x02\x01")  # trainer: unigram, byte fallback
    raw += block(3, block(1, b"identity") + b"\x18\x01\x20\x00")  # normalizer: dummy prefix, white space kept
    m = sentencepiece.SentencePieceProcessor()
    m.LoadFromSerializedProto(raw)
    return m


def total(ids, model=None):
    score = {i: s for _, i, s in scored(model_path())}
    return sum(score.get(i, -20e6) for i in ids) / 1e6


def by_hand(word):
    """Ids of the best path of one word, every span tried at every place; -code point - 1 where a character is no piece."""
    table = {p: (s, i) for p, i, s in scored(model_path())}
    unknown, longest = min(s for s, _ in table.values()) - 10_000_000, max(map(len, table))
    best = [(0, -1, 0)] + [(-(10**18), -1, 0)] * len(word)
    for i in range(len(word)):
        for j in range(i + 1, min(len(word), i + longest) + 1):
            score, number = table.get(word[i:j], (unknown, -ord(word[i]) - 1) if j == i + 1 else (-(10**18), 0))
            if best[i][0] + score > best[j][0]:
                best[j] = (best[i][0] + score, i, number)
    ids, at = [], len(word)
    while at:
        ids.append(best[at][2])
        at = best[at][1]
    return ids[::-1]


def some_words(seed, n, longest):
    rng = random.Random(seed)
    return sorted({SPACE * rng.randrange(0, 4) + "".join(rng.choice("aabeeinrstthou,.é日²0\n") for _ in range(rng.randrange(1, longest))) for _ in range(n)})


def test_arrays_equal_brute_force():
    ws = some_words(6, 400, 40) + ["a" * 300, "²."]
    flat, size = ArrayLattice(model_path())(ws)
    cut, want = [0, *size.cumsum().tolist()], [by_hand(w) for w in ws]
    assert [flat[a:e].tolist() for a, e in zip(cut[:-1], cut[1:], strict=True)] == want
    # no piece crosses a cut, so stretches fold on their own
    cutter = Cutter(model_path())
    assert all(cutter(w) and "".join(cutter(w)) == w for w in ws)
    assert [[i for x in cutter(w) for i in by_hand(x)] for w in ws] == want


def test_arrays_are_as_good_as_the_library(library):
    for w in some_words(4, 600, 40):
        w = w.lstrip(SPACE)
        want = library.encode(w)
        got = expanded(by_hand(SPACE + w), byte_ids(model_path()))
        assert abs(total(got) - total(want)) < 1e-2, (w, library.encode(w, out_type=str))


def test_relation_equals_brute_force(spark):
    ws = some_words(6, 120, 25)
    got = {r.word: r.ids for r in encode_words(spark.createDataFrame([(w,) for w in ws], "word string"), model_path()).collect()}
    assert got == {w: by_hand(w) for w in ws}


def test_round_trip_of_edges(spark):
    df = spark.createDataFrame([*enumerate(EDGES), (None, "x"), (4, " a")], "doc_id long, text string").selectExpr("*", "'z' AS decoded", "1 AS token_ids", "2 AS id")
    got = encoded_documents(df, model_path()).collect()
    assert len(got) == len(EDGES) + 2 and all(r.round_trip and r.n_tokens == len(r.token_ids) for r in got)
    assert {r.doc_id: r.n_tokens for r in got}[0] == 0
    back = decode(encode(df, model_path(), most=3), model_path()).collect()
    assert all(r.decoded == (r.text or "") and r.id == 2 for r in back)


def test_whole_table(spark, sf, library):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    texts = {r.doc_id: r.text for r in docs.collect()}
    got = encoded_documents(docs, model_path()).collect()
    assert len(got) == len(texts) and all(r.round_trip for r in got)
    tied = 0
    for r in got:
        want = library.encode(texts[r.doc_id] or "")
        if r.token_ids != want:  # only between paths of equal score, which the library adds in single precision
            tied += 1
            assert len(want) > 0 and abs(total(r.token_ids) - total(want)) < 1e-4 * abs(total(want))
    assert tied < 0.05 * len(got)


def test_few_words_in_the_table(spark, sf):
    """Ids do not depend on which words the table holds."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").limit(40)
    rows = lambda most: {r.doc_id: r.token_ids for r in encode(docs, model_path(), most=most).collect()}
    assert rows(5) == rows(100_000) == rows(0)


def test_empty(spark):
    assert encoded_documents(spark.createDataFrame([], "doc_id long, text string"), model_path()).count() == 0
