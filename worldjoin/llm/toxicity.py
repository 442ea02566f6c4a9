"""Operator 3: toxicity by a bidirectional gated recurrent network with attention pooling, trained in numpy."""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from worldjoin.llm.bytesops import BYTE_ROLL, BYTE_VALUE, U, Words, chunks, group_starts, ranges, text_buffers
from worldjoin.llm.common import body, read, release, tidy

WINDOW, STRIDE = 24, 12
#: Bytes of text read at a time, and windows scored at a time.
SLICE, AT_ONCE = 1 << 18, 2048
HIDDEN = 6
#: Labelled documents of each class that the fit reads at most (taken by hash of their id).
SAMPLE = {1: 800, 0: 1600}
#: Lengths of character pieces, in bytes; the mark before a word counts as one.
GRAMS = (4, 5, 6, 8)
TABLE = 1 << 18
PRIOR = 4.0
THRESHOLD = 0.7
BREAKS = np.ones(256, bool)
BREAKS[[*range(0x41, 0x5B), *range(0x61, 0x7B), *range(0x80, 0x100)]] = False
#: Lengths of the character pieces that have learnt vectors, and numbers of a learnt vector of a word or a piece.
LEARNT, SIZE = (4, 6), 3
#: What the network reads of a word: its value, largest, mean and smallest value of its pieces, its own vector, and the mean vector of its pieces.
INPUTS = 4 + 2 * SIZE
RATE = 0.002


def _fold(data: np.ndarray) -> np.ndarray:
    """Lower case of the accented letters of Western Europe, in place on a copy (ASCII is folded by Words)."""
    lead = np.flatnonzero(data[:-1] == 0xC3) if len(data) else np.zeros(0, np.int64)
    upper = lead[(data[lead + 1] >= 0x80) & (data[lead + 1] <= 0x9E)] + 1
    if len(upper):
        data = data.copy()
        data[upper] += 32
    return data


def _grams(w: Words) -> list[tuple[np.ndarray, np.ndarray]]:
    """For each length: word of each character piece, and its slot in the table. Pieces start at the word's first byte or later."""
    p = BYTE_ROLL.prefix(BYTE_VALUE[w.data])
    out = []
    for n in GRAMS:
        count = np.maximum(w.end - w.start - n + 1, 0)
        word = np.repeat(np.arange(len(count)), count)
        start = np.repeat(w.start, count) + (np.arange(len(word)) - np.repeat(np.cumsum(count) - count, count))
        h = BYTE_ROLL.spans(p, start, start + n) + (start == w.start[word]).astype(U) * U(0x9E3779B97F4A7C15) + U(n)
        out.append((word.astype(np.int32), (h >> U(64 - 18)).astype(np.int32)))
    return out


def learnt(grams: list) -> tuple[np.ndarray, np.ndarray]:
    """(word, slot) of the pieces that have vectors, word by word."""
    word, slot = (np.concatenate(x) for x in zip(*(g for g, n in zip(grams, GRAMS, strict=True) if n in LEARNT), strict=True))
    order = np.argsort(word, kind="stable")
    return word[order], slot[order]


@dataclass
class Network:
    """What scoring needs: known words, the character table, and the network's weights."""

    words: np.ndarray = field(default_factory=lambda: np.zeros(0, U))
    word_value: np.ndarray = field(default_factory=lambda: np.zeros(0, np.float32))
    gram_value: np.ndarray = field(default_factory=lambda: np.zeros(TABLE, np.float32))
    word_vector: np.ndarray = field(default_factory=lambda: np.zeros((1, SIZE), np.float32))  # the last row: unknown words
    gram_vector: np.ndarray = field(default_factory=lambda: np.zeros((TABLE, SIZE), np.float32))
    weights: dict = field(default_factory=dict)

    # inputs

    def rows(self, w: Words) -> np.ndarray:
        """Row of each word; the last for unknown words."""
        if not len(self.words):
            return np.zeros(len(w.start), np.int64)
        at = np.minimum(np.searchsorted(self.words, w.hash), len(self.words) - 1)
        return np.where(self.words[at] == w.hash, at, len(self.words))

    def values(self, w: Words, row: np.ndarray, grams: list, own: tuple | None = None) -> np.ndarray:
        """(words, 4): word value; largest, mean and smallest value of its character pieces. own: tables without the document itself."""
        word_value, gram_value = (self.word_value, self.gram_value) if own is None else own
        x = np.zeros((len(w.start), 4), np.float32)
        if not len(x):
            return x
        x[:, 0] = np.append(word_value, np.float32(0))[row]
        total, n = np.zeros(len(x)), np.zeros(len(x))
        for word, slot in grams:
            if len(word):
                v = gram_value[slot]
                head = group_starts(word)
                top, low = np.maximum.reduceat(v, head), np.minimum.reduceat(v, head)
                at = word[head]
                x[at, 1] = np.maximum(x[at, 1], top)
                x[at, 3] = np.minimum(x[at, 3], low)
                total[at] += np.add.reduceat(v, head, dtype=np.float64)
                n[at] += np.diff(np.append(head, len(v)))
        x[:, 2] = total / np.maximum(n, 1)
        return x / np.float32(2)

    def inputs(self, values: np.ndarray, row: np.ndarray, word: np.ndarray, slot: np.ndarray) -> np.ndarray:
        """(words, INPUTS) of words with their values and rows; word, slot: their learnt pieces, word by word."""
        x = np.zeros((len(row), INPUTS), np.float32)
        x[:, :4] = values
        if len(row):
            x[:, 4 : 4 + SIZE] = self.word_vector[row]
        if len(word):
            head = group_starts(word)
            x[word[head], 4 + SIZE :] = np.add.reduceat(self.gram_vector[slot], head) / np.diff(np.append(head, len(word)))[:, None]
        return x

    def read(self, w: Words) -> np.ndarray:
        """(words, INPUTS) of some texts' words."""
        grams, row = _grams(w), self.rows(w)
        return self.inputs(self.values(w, row, grams), row, *learnt(grams))

    # network

    def forward(self, x: np.ndarray, mask: np.ndarray, keep: bool = False):
        """Logit of each window; x (windows, words, inputs), mask (windows, words)."""
        p, h_dim = self.weights, HIDDEN
        b, t = mask.shape
        states, memory = np.zeros((b, t, 2 * h_dim), np.float32), []
        for d, name in enumerate("fb"):
            h = np.zeros((b, h_dim), np.float32)
            xs = (x.reshape(b * t, -1) @ p["W" + name] + p["c" + name]).reshape(b, t, -1)
            for i in range(t) if d == 0 else range(t - 1, -1, -1):
                u = h @ p["U" + name]
                zr = 1 / (1 + np.exp(-(xs[:, i, : 2 * h_dim] + u[:, : 2 * h_dim])))
                z, r = zr[:, :h_dim], zr[:, h_dim:]
                n = np.tanh(xs[:, i, 2 * h_dim :] + r * u[:, 2 * h_dim :])
                m = mask[:, i : i + 1]
                new = h + m * (1 - z) * (n - h)
                if keep:
                    memory.append((name, i, h, z, r, n, u[:, 2 * h_dim :], m))
                h = new
                states[:, i, d * h_dim : (d + 1) * h_dim] = h
        e = np.tanh(states @ p["A"])
        score = np.where(mask > 0, e @ p["v"], -30)
        a = np.exp(score - score.max(1, keepdims=True)) * mask
        a /= np.maximum(a.sum(1, keepdims=True), 1e-9)
        pooled = (a[:, None, :] @ states)[:, 0]
        logit = pooled @ p["o"] + p["k"][0]
        return (logit, (x, mask, states, memory, e, a, pooled)) if keep else logit

    def gradients(self, grad: np.ndarray, saved) -> dict[str, np.ndarray]:
        x, mask, states, memory, e, a, pooled = saved
        p, h_dim = self.weights, HIDDEN
        g = {k: np.zeros_like(v) for k, v in p.items()} | {"x": np.zeros_like(x)}
        g["o"], g["k"] = pooled.T @ grad, np.array([grad.sum()], np.float32)
        dp = grad[:, None] * p["o"]
        ds = a[:, :, None] * dp[:, None, :]
        da = states @ dp[:, :, None]
        da = da[:, :, 0]
        dscore = a * (da - (a * da).sum(1, keepdims=True))
        g["v"] = (e * dscore[:, :, None]).sum((0, 1))
        de = dscore[:, :, None] * p["v"] * (1 - e**2)
        g["A"] = states.reshape(-1, 2 * h_dim).T @ de.reshape(-1, de.shape[-1])
        ds = ds + de @ p["A"].T
        for d, name in enumerate("fb"):
            dh = np.zeros((len(x), h_dim), np.float32)
            for _, i, h, z, r, n, un, m in reversed([s for s in memory if s[0] == name]):
                dh = dh + ds[:, i, d * h_dim : (d + 1) * h_dim]
                dn = dh * m * (1 - z) * (1 - n**2)
                dz = dh * m * (h - n) * z * (1 - z)
                dr = dn * un * r * (1 - r)
                dx = np.concatenate([dz, dr, dn], 1)
                du = np.concatenate([dz, dr, dn * r], 1)
                g["W" + name] += x[:, i].T @ dx
                g["x"][:, i] += dx @ p["W" + name].T
                g["c" + name] += dx.sum(0)
                g["U" + name] += h.T @ du
                dh = dh * (1 - m * (1 - z)) + du @ p["U" + name].T
        return g


def windows_of(first: np.ndarray, count: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, first word, words) of every overlapping window; a document without words has one empty window."""
    n = np.maximum(-(-(count - WINDOW) // STRIDE), 0) + 1
    doc = np.repeat(np.arange(len(count)), n)
    start = (np.arange(len(doc)) - np.repeat(np.cumsum(n) - n, n)) * STRIDE
    return doc, first[doc] + start, np.minimum(count[doc] - start, WINDOW)


def _at(start: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(place of each word of each window, whether the window has it)."""
    return start[:, None] + np.arange(WINDOW), np.arange(WINDOW) < size[:, None]


def _cut(x: np.ndarray, start: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at, inside = _at(start, size)
    mask = inside.astype(np.float32)
    if not len(x):
        return np.zeros((len(start), WINDOW, INPUTS), np.float32), mask
    return x[np.minimum(at, len(x) - 1)] * mask[:, :, None], mask


def _log_odds(pos, neg, rate: float) -> np.ndarray:
    """Shrunken log-odds of class 1 given presence, over the base rate."""
    value = np.log((pos + PRIOR * rate) / (neg + PRIOR * (1 - rate))) - np.log(rate / (1 - rate))
    return np.clip(value, -4, 4).astype(np.float32)


def fit(texts: list[str], labels: list[int], epochs: int = 12, seed: int = 5) -> Network:
    """Fit on whole labelled texts. The network reads words and character pieces by learnt vectors, trained with its other weights, and by values:
    shrunken log-odds, left-one-out while it is trained. Each document learns from its highest windows. Without both classes the network scores all texts alike."""
    net, rng = Network(), np.random.default_rng(seed)
    s = 0.4
    net.weights = {k: (rng.standard_normal(shape) * s).astype(np.float32) for k, shape in {
        "Wf": (INPUTS, 3 * HIDDEN), "Uf": (HIDDEN, 3 * HIDDEN), "Wb": (INPUTS, 3 * HIDDEN), "Ub": (HIDDEN, 3 * HIDDEN),
        "A": (2 * HIDDEN, 8), "v": (8,), "o": (2 * HIDDEN,)}.items()}
    net.weights |= {"cf": np.zeros(3 * HIDDEN, np.float32), "cb": np.zeros(3 * HIDDEN, np.float32), "k": np.zeros(1, np.float32)}
    y = np.array(labels, np.int64)
    if not len(y) or y.min() == y.max():
        net.weights["o"][:] = 0
        net.weights["k"][0] = -2
        return net
    rate = float(y.mean())

    def parsed(t: str | None) -> tuple[Words, list]:
        data = _fold(np.frombuffer((t or "").encode(), np.uint8))
        w = Words(data, np.array([0, len(data)]), BREAKS, lower=True)
        return w, _grams(w)

    # a first pass keeps each document's distinct words and pieces only; its words are parsed again for the inputs
    distinct = []
    for t in texts:
        w, g = parsed(t)
        distinct.append((np.unique(w.hash), np.unique(np.concatenate([x[1] for x in g]))))
    known, hits = np.unique(np.concatenate([x[0] for x in distinct]), return_counts=True)
    net.words = known[hits >= 2]
    pos, neg = np.zeros(len(net.words)), np.zeros(len(net.words))
    gpos, gneg = np.zeros(TABLE), np.zeros(TABLE)
    place = []
    for (words, slots), label in zip(distinct, y, strict=True):
        at = np.searchsorted(net.words, words)
        at = at[(at < len(net.words))]
        at = at[np.isin(net.words[at], words)]
        place.append(at)
        (pos if label else neg)[at] += 1
        (gpos if label else gneg)[slots] += 1
    net.word_value, net.gram_value = _log_odds(pos, neg, rate), _log_odds(gpos, gneg, rate)
    # vectors start at zero, so words and pieces that the sample lacks say nothing
    net.word_vector, net.gram_vector = np.zeros((len(net.words) + 1, SIZE), np.float32), np.zeros((TABLE, SIZE), np.float32)
    values, rows, sizes, slots_of = [], [], [], []
    for i, (t, at, label) in enumerate(zip(texts, place, y, strict=True)):
        slots, distinct[i] = distinct[i][1], None  # what was read goes as what is kept grows
        w, g = parsed(t)
        word_value, gram_value = net.word_value.copy(), net.gram_value.copy()
        word_value[at] = _log_odds(pos[at] - label, neg[at] - (1 - label), rate)
        gram_value[slots] = _log_odds(gpos[slots] - label, gneg[slots] - (1 - label), rate)
        row = net.rows(w)
        values.append(net.values(w, row, g, (word_value, gram_value)))
        rows.append(row.astype(np.int32))
        word, slot = learnt(g)
        sizes.append(np.bincount(word, minlength=len(row)).astype(np.int32))
        slots_of.append(slot)
    count = np.array([len(x) for x in values])
    values, rows = np.concatenate(values), np.concatenate(rows)
    sizes, slots_of = np.concatenate(sizes), np.concatenate(slots_of)
    begins = np.cumsum(sizes, dtype=np.int64) - sizes

    def vectors(at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(inputs, word, slot) of the words at some places."""
        n = sizes[at]
        word = np.repeat(np.arange(len(at)), n)
        slot = slots_of[np.repeat(begins[at], n) + ranges(n)]
        return net.inputs(values[at], rows[at], word, slot), word, slot

    doc, start, size = windows_of(np.cumsum(count) - count, count)
    moment = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in net.weights.items()}
    seen = {"word": np.full(len(net.word_vector), 1e-4, np.float32), "gram": np.full(TABLE, 1e-4, np.float32)}
    step, balance = 0, float(min(4.0, ((1 - rate) / rate) ** 0.5))

    def learn(kind: str, table: np.ndarray, at: np.ndarray, grad: np.ndarray) -> None:
        """One step for the rows at, each smaller the more it has moved before."""
        some, one = np.unique(at, return_inverse=True)
        g = np.zeros((len(some), SIZE), np.float32)
        np.add.at(g, one, grad)
        if kind == "word":
            some, g = some[some < len(net.words)], g[some < len(net.words)]  # unknown words stay without one
        seen[kind][some] += (g * g).mean(1)
        table[some] -= RATE * g / np.sqrt(seen[kind][some])[:, None] + 1e-4 * table[some]

    def logits() -> np.ndarray:
        """Of every window; inputs are made for some documents at a time."""
        out, edge = [], np.append(group_starts(doc), len(doc))
        for lo in range(0, len(count), 64):
            mine = slice(edge[lo], edge[min(lo + 64, len(count))])
            first = start[mine.start]
            x = vectors(np.arange(first, first + count[lo : lo + 64].sum()))[0]
            out.append(net.forward(*_cut(x, start[mine] - first, size[mine])))
        return np.concatenate(out)

    for _ in range(epochs):
        logit = logits()
        order = np.lexsort((-logit, doc))
        head = group_starts(doc[order])
        top = order[head]
        second = order[np.minimum(head + 1, len(order) - 1)]
        chosen = np.concatenate([top, second[(doc[second] == doc[top]) & (y[doc[top]] == 0)]])
        for at in np.array_split(rng.permutation(chosen), max(1, len(chosen) // 48)):
            place_, inside = _at(start[at], size[at])
            x, word, slot = vectors(place_[inside])
            whole = np.zeros((*inside.shape, INPUTS), np.float32)
            whole[inside] = x
            out, saved = net.forward(whole, inside.astype(np.float32), keep=True)
            target = y[doc[at]]
            error = (1 / (1 + np.exp(-out)) - target) * np.where(target == 1, balance, 1.0)
            grads = net.gradients((error / len(at)).astype(np.float32), saved)
            gx = grads.pop("x")[inside] * (rng.random((len(x), 1)) < 0.5)  # half of the words, at random, move their vectors
            learn("word", net.word_vector, rows[place_[inside]], gx[:, 4 : 4 + SIZE])
            if len(word):
                learn("gram", net.gram_vector, slot, (gx[:, 4 + SIZE :] / np.maximum(sizes[place_[inside]], 1)[:, None])[word])
            step += 1
            for k, g in grads.items():
                m, v = moment[k]
                m += 0.1 * (g - m)
                v += 0.001 * (g * g - v)
                net.weights[k] -= (0.01 * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8) + 1e-5 * net.weights[k]).astype(np.float32)
    return net


def with_score(docs: DataFrame, net: Network, text: str = "text", into: str = "score") -> DataFrame:
    """docs with one more column (replaced if there): the highest sigmoid over all overlapping windows of the whole text.

    Null and empty texts score one empty window. Nothing is shuffled.
    """
    shared = docs.sparkSession.sparkContext.broadcast(net)  # bounded by the sample's words and TABLE
    rest = [c for c in docs.columns if c != into]
    rows = docs.select(*[F.col(f"`{c}`") for c in rest], body(text).alias("__wj_text"))
    kind = T.StructType([*rows.drop("__wj_text").schema.fields, T.StructField(into, T.DoubleType())])

    def work(batches):
        net = shared.value
        for b in batches:
            data, offsets = text_buffers(b.column(b.num_columns - 1))
            for lo, hi in chunks(offsets, SLICE):
                w = Words(_fold(data[offsets[lo] : offsets[hi]]), offsets[lo : hi + 1] - offsets[lo], BREAKS, lower=True)
                x = net.read(w)
                doc, start, size = windows_of(w.first[:-1], w.count)
                logit = np.concatenate([net.forward(*_cut(x, start[i : i + AT_ONCE], size[i : i + AT_ONCE])) for i in range(0, len(doc), AT_ONCE)])
                best = np.maximum.reduceat(logit, group_starts(doc)).astype(np.float64)
                yield pa.RecordBatch.from_arrays([*b.slice(lo, hi - lo).columns[:-1], pa.array(1 / (1 + np.exp(-best)))], names=[*rest, into])

    return rows.mapInArrow(tidy(work), kind)


def sample(docs: DataFrame, labels: DataFrame, doc_id: str = "doc_id", text: str = "text", label: str = "toxic", most: dict[int, int] = SAMPLE, where=None) -> tuple[list[str], list[int]]:
    """Texts and labels of at most most[c] documents of each class c, by hash of their id. Null labels and ids are left out; conflicting labels count once, as the larger, and of several texts under one id the smallest."""
    rows = labels.where(F.col(doc_id).isNotNull() & F.col(label).isin(*most))
    if where is not None:
        rows = rows.where(where)
    rows = rows.groupBy(doc_id).agg(F.max(label).alias("label"))
    chosen = {r[0]: r[1] for c, n in most.items() for r in rows.where(F.col("label") == c).orderBy(F.xxhash64(doc_id), doc_id).limit(n).collect()}
    if not chosen:
        return [], []
    found = docs.where(F.col(doc_id).isin(*chosen)).groupBy(doc_id).agg(F.min(body(text))).collect()
    found.sort(key=lambda r: r[0])
    return [r[1] for r in found], [chosen[r[0]] for r in found]


def not_held_out(doc_id: str = "doc_id"):
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % 3 != 1


def toxicity(docs: DataFrame, labels: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, held_out, score, predicted. Learns only from labelled rows that are not held out.

    A null doc_id is not held out. Repeated rows give their own rows. Inputs of a score are the text's words and characters alone.
    """
    net = fit(*sample(docs, labels, doc_id, text, where=not_held_out(doc_id)))
    release()
    out = with_score(docs.select(doc_id, text), net, text)
    return out.select(doc_id, F.coalesce(~not_held_out(doc_id), F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"))
