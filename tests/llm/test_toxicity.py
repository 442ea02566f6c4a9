import zlib

import numpy as np

from worldjoin.llm.toxicity import HIDDEN, INPUTS, SIZE, fit, not_held_out, sample, toxicity, windows_of, with_score

LABELLED = [(i, "word%d other text here" % i + (" nasty thing" if i % 3 == 0 else ""), int(i % 3 == 0)) for i in range(60)]


def test_edges(spark):
    rows = [(i, t) for i, t, _ in LABELLED] + [(100, None), (101, ""), (None, "nasty"), (102, "ok " * 5000), (102, "ok " * 5000)]
    d = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 AS key", "0.5 AS score", "1 AS toxic")
    labels = spark.createDataFrame([(i, y) for i, _, y in LABELLED] + [(None, 1), (3, None), (500, 1)], "doc_id long, toxic int")
    got = toxicity(d, labels).collect()
    assert len(got) == len(rows)
    for r in got:
        assert 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7)
        assert r.held_out == (r.doc_id is not None and zlib.crc32(str(r.doc_id).encode()) % 3 == 1)
    by = {r.doc_id: r.score for r in got}
    assert min(by[i] for i, _, y in LABELLED if y) > max(by[i] for i, _, y in LABELLED if not y)


def test_without_labels_or_rows(spark):
    d = spark.createDataFrame([(1, "a")], "doc_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    assert [r.predicted for r in toxicity(d, labels).collect()] == [0]
    assert toxicity(d.where("false"), labels).count() == 0


def test_gradients_agree_with_differences():
    net, rng = fit(["a b c"] * 3 + ["d e f"] * 3, [0] * 3 + [1] * 3, epochs=1), np.random.default_rng(0)
    net.weights = {k: rng.standard_normal(v.shape) for k, v in net.weights.items()}
    x, mask = rng.standard_normal((3, 5, INPUTS)), np.array([[1, 1, 1, 1, 1], [1, 1, 0, 0, 0], [1, 1, 1, 0, 0]], float)
    up = rng.standard_normal(3)
    _, saved = net.forward(x, mask, keep=True)
    grads = net.gradients(up, saved)
    dx = grads.pop("x")
    for at in [(0, 0, 1), (1, 1, 4), (2, 2, INPUTS - 1)]:
        keep, values = x[at], []
        for e in (1e-3, -1e-3):
            x[at] = keep + e
            values.append(float(net.forward(x, mask) @ up))
        x[at] = keep
        assert abs((values[0] - values[1]) / 2e-3 - dx[at]) < 2e-2
    for k, w in net.weights.items():
        at = tuple(rng.integers(0, n) for n in w.shape)
        keep, values = w[at], []
        for e in (1e-3, -1e-3):
            w[at] = keep + e
            values.append(float(net.forward(x, mask) @ up))
        w[at] = keep
        assert abs((values[0] - values[1]) / 2e-3 - grads[k][at]) < 2e-2, k
    assert HIDDEN == 6


def test_windows_cover_every_word():
    count = np.array([0, 1, 23, 24, 25, 36, 37, 500])
    first = np.cumsum(count) - count
    doc, start, size = windows_of(first, count)
    for d, n in enumerate(count):
        seen = set()
        for s, z in zip(start[doc == d], size[doc == d]):
            seen |= set(range(s - first[d], s - first[d] + z))
        assert seen == set(range(n))


def test_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.01"
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    got = toxicity(spark.read.parquet(f"{sf}/documents.parquet"), labels).where("held_out").join(labels, "doc_id").collect()
    pos, neg = [r.score for r in got if r.toxic], [r.score for r in got if not r.toxic]
    assert np.mean([p > n for p in pos for n in neg]) > 0.85


def test_words_and_pieces_have_learnt_vectors():
    """Training moves the vectors of words and pieces that tell the classes apart, and leaves those of unknown ones at zero."""
    net = fit(["good %d nasty word" % i for i in range(40)] + ["good %d other word" % i for i in range(40)], [1] * 40 + [0] * 40)
    assert net.word_vector.shape == (len(net.words) + 1, SIZE) and net.gram_vector.shape[1] == SIZE
    assert (np.abs(net.word_vector[:-1]).sum(1) > 0).all() and not net.word_vector[-1].any()
    assert 0 < (np.abs(net.gram_vector).sum(1) > 0).sum() < 200


def score_by_hand(net, text):
    """One text's score, word by word and window by window in plain Python."""
    import math

    from worldjoin.llm import toxicity as t

    data = t._fold(np.frombuffer(text.encode(), np.uint8))
    w = t.Words(data, np.array([0, len(data)]), t.BREAKS, lower=True)
    known = {int(h): i for i, h in enumerate(net.words)}
    pieces = [[[] for _ in t.GRAMS] for _ in w.start]
    for k, (word, slot) in enumerate(t._grams(w)):
        for i, s in zip(word.tolist(), slot.tolist()):
            pieces[i][k].append(s)
    xs = []
    for i, h in enumerate(w.hash.tolist()):
        every = [float(net.gram_value[s]) for p in pieces[i] for s in p]
        own = [s for k, p in enumerate(pieces[i]) if t.GRAMS[k] in t.LEARNT for s in p]
        row = known.get(h, len(known))
        value = [float(net.word_value[row]) if h in known else 0.0, max([0.0, *every]), sum(every) / max(1, len(every)), min([0.0, *every])]
        mean = [sum(float(net.gram_vector[s][d]) for s in own) / len(own) if own else 0.0 for d in range(SIZE)]
        xs.append([v / 2 for v in value] + [float(v) for v in net.word_vector[row]] + mean)
    p = {k: v.astype(float) for k, v in net.weights.items()}
    sig = lambda v: 1 / (1 + math.exp(-v))

    def window(xs):
        states = [[0.0] * (2 * HIDDEN) for _ in xs]
        for d, name in enumerate("fb"):
            h = [0.0] * HIDDEN
            for i in range(len(xs)) if d == 0 else range(len(xs) - 1, -1, -1):
                a = [sum(xs[i][q] * p["W" + name][q][j] for q in range(INPUTS)) + p["c" + name][j] for j in range(3 * HIDDEN)]
                u = [sum(h[q] * p["U" + name][q][j] for q in range(HIDDEN)) for j in range(3 * HIDDEN)]
                z = [sig(a[j] + u[j]) for j in range(HIDDEN)]
                r = [sig(a[HIDDEN + j] + u[HIDDEN + j]) for j in range(HIDDEN)]
                n = [math.tanh(a[2 * HIDDEN + j] + r[j] * u[2 * HIDDEN + j]) for j in range(HIDDEN)]
                h = [z[j] * h[j] + (1 - z[j]) * n[j] for j in range(HIDDEN)]
                states[i][d * HIDDEN : (d + 1) * HIDDEN] = h
        weight = [math.exp(sum(math.tanh(sum(s[q] * p["A"][q][j] for q in range(2 * HIDDEN))) * p["v"][j] for j in range(8))) for s in states]
        pooled = [sum(a * s[j] for a, s in zip(weight, states)) / sum(weight) for j in range(2 * HIDDEN)] if xs else [0.0] * (2 * HIDDEN)
        return sum(a * b for a, b in zip(pooled, p["o"])) + p["k"][0]

    starts = range(0, max(1, len(xs) - t.WINDOW + t.STRIDE), t.STRIDE)
    return sig(max(window(xs[s : s + t.WINDOW]) for s in starts))


def test_scores_equal_plain_python(spark, sf):
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    net = fit(*sample(docs, labels, where=not_held_out()))
    rows = with_score(docs.select("doc_id", "text"), net).collect()
    short = [r for r in rows if len(r.text or "") < 6000][:60]
    assert len(short) > 40
    for r in short:
        assert abs(r.score - score_by_hand(net, r.text or "")) < 1e-4, r.doc_id
