import numpy as np

import corpus_pipeline as cp
from tests.llm.test_decontaminate import brute as contaminated
from tests.llm.test_jaccard import brute as grouped
from worldjoin.llm import toxicity as tox
from worldjoin.llm.pieces import decode
from worldjoin.llm.tokens import model_path


def cut(rows, depth=50):
    owner, out = {}, {}
    raw = [(i, t.encode()) for i, t in sorted(rows)]
    for i, b in raw:
        for s in range(len(b) - depth + 1):
            owner.setdefault(b[s : s + depth], i)
    for i, b in raw:
        gone = bytearray(len(b))
        for s in range(len(b) - depth + 1):
            if owner[b[s : s + depth]] < i:
                gone[s : s + depth] = b"\1" * depth
        # a character goes if all its bytes do
        at, kept = 0, []
        for c in b.decode():
            n = len(c.encode())
            if not all(gone[at : at + n]):
                kept.append(c)
            at += n
        out[i] = "".join(kept)
    return out


def scores(net, text):
    data = tox._fold(np.frombuffer(text.encode(), np.uint8))
    w = tox.Words(data, np.array([0, len(data)]), tox.BREAKS, lower=True)
    _, start, size = tox.windows_of(w.first[:-1], w.count)
    return 1 / (1 + np.exp(-float(net.forward(*tox._cut(net.read(w), start, size)).max())))


def test_stages_against_brute_force(spark):
    sf = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    texts = {r.doc_id: r.text for r in docs.collect()}
    net = tox.fit(*tox.sample(docs, labels, where=tox.not_held_out()))
    texts = {i: t for i, t in texts.items() if scores(net, t) < 0.7}
    texts = {i: texts[i] for i, _, c in grouped(sorted(texts.items()), 5, 80)[0] if i == c}
    texts = cut(list(texts.items()))
    texts = {r[0]: texts[r[0]] for r in contaminated(sorted(texts.items()), bench, 13) if not r[-1]}
    out = decode(cp.run(spark, sf), model_path()).collect()
    assert {r.doc_id: r.text for r in out} == texts and 100 < len(out) < 200
    assert all(r.decoded == r.text and r.n_chars == len(r.text) and r.n_tokens == len(r.token_ids) for r in out)


def test_nulls_extra_columns_and_repeats(spark, tmp_path):
    rows = [(1, None, "en"), (2, "", None), (3, "a b c d e f g " * 3, "en"), (3, "a b c d e f g " * 3, "en"), (4, "A b c d e f g " * 3, None), (None, "alone here", "en")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string").selectExpr("*", "'s' AS source", "CAST(1 AS BIGINT) AS n_chars", "7 AS score", "8 AS component_id")
    for name in ("documents", "labels", "benchmark"):
        {"documents": df, "labels": spark.createDataFrame([], "doc_id long, quality int, toxic int"), "benchmark": spark.createDataFrame([], "item_id long, text string")}[name].write.parquet(f"file://{tmp_path}/{name}.parquet")
    got = sorted(((r.doc_id, r.text, r.score, r.component_id) for r in cp.run(spark, f"file://{tmp_path}").collect()), key=str)
    assert got == sorted([(1, None, 7, 8), (2, "", 7, 8), (3, rows[2][1], 7, 8), (None, "alone here", 7, 8)], key=str)
