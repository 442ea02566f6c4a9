import random

import sentencepiece

from worldjoin.llm.tokens import Counter, model_path, token_counts

EDGES = ["", None, " ", "  ", "a", " a", "a ", "a  b", "\n a\tb", "a▁b", "▁", "日本 <s> <0x0A> </s>", "x y \x00z", "é ﬁ", "🙂🙂 🙂", "a" * 500, " " * 70 + "x", "ab" * 400 + " " * 33, "the the the", "１２３ 123 1234567", "\r\n\r\n", "naïve café – “quoted”"]


def test_edges(spark):
    m = sentencepiece.SentencePieceProcessor(model_file=model_path())
    df = spark.createDataFrame(list(enumerate(EDGES)) + [(None, "x"), (3, "  ")], "doc_id long, text string").selectExpr("*", "1 AS id", "2 AS n_tokens")
    got = sorted([tuple(r) for r in token_counts(df, model_path(), limit=3).collect()], key=str)
    want = sorted([(i, len((t or "").encode()), n := len(m.encode(t or "")), n > 3) for i, t in [*enumerate(EDGES), (None, "x"), (3, "  ")]], key=str)
    assert got == want


def test_random_texts():
    rng, m, c = random.Random(1), sentencepiece.SentencePieceProcessor(model_file=model_path()), Counter(model_path())
    texts = ["".join(rng.choice("aabeeinrstthou  ▁\n,.éü0日") for _ in range(rng.randrange(1, 300))) for _ in range(400)]
    texts += ["".join(rng.choice("abeinrst") for _ in range(rng.randrange(90, 400))) for _ in range(60)]
    assert c(texts) == [len(x) for x in m.encode(texts)]


def test_whole_table(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    m = sentencepiece.SentencePieceProcessor(model_file=model_path())
    want = sorted((r.doc_id, len(m.encode(r.text))) for r in docs.collect())
    assert sorted((r.doc_id, r.n_tokens) for r in token_counts(docs, model_path()).collect()) == want


def test_empty(spark):
    assert token_counts(spark.createDataFrame([], "doc_id long, text string"), model_path()).count() == 0
