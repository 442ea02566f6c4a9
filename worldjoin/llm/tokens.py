"""Operator 5: token counts of a BPE piece vocabulary by rank-synchronous merging of ragged arrays."""

from __future__ import annotations

import heapq
import re
import struct

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from worldjoin.llm.common import body, read, tidy

MODEL = "piece_bpe_32k.model"
LIMIT = 4096
#: Pre-tokens a worker remembers; beyond that it starts afresh.
REMEMBERED = 1 << 19
#: Symbols above which a pre-token is merged with a heap instead: a long one would need a round for each merge.
LONG = 96
#: The mark that stands for a space.
SPACE = "▁"
_PRE = re.compile(f"{SPACE}*[^{SPACE}]+|{SPACE}+")


def pieces(model_path: str) -> list[tuple[str, float, int]]:
    """(piece, score, type) in id order, read from the model file's own records (type 1: ordinary, 6: byte)."""
    raw = open(model_path, "rb").read()
    out, at = [], 0

    def number(at: int) -> tuple[int, int]:
        value = shift = 0
        while True:
            value |= (raw[at] & 127) << shift
            at, shift = at + 1, shift + 7
            if raw[at - 1] < 128:
                return value, at

    def fields(at: int, end: int):
        while at < end:
            tag, at = number(at)
            if tag & 7 == 2:
                n, at = number(at)
                yield tag >> 3, raw[at : at + n], at
                at += n
            elif tag & 7 == 5:
                yield tag >> 3, struct.unpack("<f", raw[at : at + 4])[0], at
                at += 4
            else:
                value, at = number(at)
                yield tag >> 3, value, at

    for field, value, start in fields(0, len(raw)):
        if field == 1:
            own = {1: b"", 2: 0.0, 3: 1} | {k: v for k, v, _ in fields(start, start + len(value))}
            out.append((own[1].decode(), own[2], own[3]))
    return out


class PieceMerger:
    """Counts the symbols left after merging; knows which two symbols make a piece, and its rank."""

    def __init__(self, table: list[tuple[str, float, int]]):
        ordinary = [(p, s) for p, s, kind in table if kind == 1]
        self.rank = {p: r for r, (p, _) in enumerate(sorted(ordinary, key=lambda x: -x[1]))}
        by_rank = list(self.rank)
        # symbols are numbered: pieces by rank, then single characters outside the vocabulary
        self.symbol = dict(self.rank)
        self.text = by_rank[:]
        left, right, made = [], [], []
        for p in by_rank:
            for cut in range(1, len(p)):
                a, b = p[:cut], p[cut:]
                if (a in self.rank or len(a) == 1) and (b in self.rank or len(b) == 1):
                    left.append(self.number(a))
                    right.append(self.number(b))
                    made.append(self.rank[p])
        key = np.array(left, np.int64) << 32 | np.array(right, np.int64)
        order = np.argsort(key)
        self.pairs, self.made = key[order], np.array(made, np.int64)[order]
        self.known = len(by_rank)

    def number(self, symbol: str) -> int:
        if symbol not in self.symbol:
            self.symbol[symbol] = len(self.text)
            self.text.append(symbol)
        return self.symbol[symbol]

    def ranks(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = a << 32 | b
        at = np.minimum(np.searchsorted(self.pairs, key), len(self.pairs) - 1)
        return np.where(self.pairs[at] == key, self.made[at], np.int64(2**62))

    def merged(self, words: list[str]) -> list[list[int]]:
        """Symbols left of each pre-token: in every round each live sequence merges its leftmost pair of lowest rank."""
        out: list = [None] * len(words)
        long = [i for i, w in enumerate(words) if len(w) > LONG]
        for i in long:
            out[i] = self._by_heap(words[i])
        short = [i for i, w in enumerate(words) if len(w) <= LONG]
        number, symbol = self.number, self.symbol
        flat = np.array([symbol[c] if c in symbol else number(c) for i in short for c in words[i]], np.int64)
        seq = np.repeat(np.arange(len(short)), [len(words[i]) for i in short])
        done: list[tuple[np.ndarray, np.ndarray]] = []
        while len(flat):
            rank = np.full(len(flat), 2**62, np.int64)
            if len(flat) > 1:
                rank[:-1] = self.ranks(flat[:-1], flat[1:])
                rank[:-1][seq[1:] != seq[:-1]] = 2**62
            begin = np.flatnonzero(np.concatenate([[True], seq[1:] != seq[:-1]]))
            size = np.diff(np.append(begin, len(flat)))
            lowest = np.minimum.reduceat(rank, begin)
            live = np.repeat(lowest < 2**62, size)
            done.append((seq[~live], flat[~live]))
            flat, seq, rank = flat[live], seq[live], rank[live]
            if not len(flat):
                break
            low = np.repeat(lowest[lowest < 2**62], size[lowest < 2**62])
            hit = np.flatnonzero(rank == low)
            hit = hit[np.concatenate([[True], seq[hit][1:] != seq[hit][:-1]])]  # leftmost of each
            flat = flat.copy()
            flat[hit] = rank[hit]
            keep = np.ones(len(flat), bool)
            keep[hit + 1] = False
            flat, seq = flat[keep], seq[keep]
        if done:
            seq, flat = (np.concatenate(x) for x in zip(*done, strict=True))
            order = np.argsort(seq, kind="stable")
            cuts = np.cumsum(np.bincount(seq, minlength=len(short)))[:-1]
            for i, s in zip(short, np.split(flat[order], cuts), strict=True):
                out[i] = s.tolist()
        return [x if x is not None else [] for x in out]

    def _by_heap(self, word: str) -> list[int]:
        """The same merges for one long pre-token, from a heap of (rank, place)."""
        sym: list = [self.number(c) for c in word]
        back, ahead = list(range(-1, len(sym) - 1)), [*range(1, len(sym)), -1]
        text, rank = [*word], self.rank
        heap = [(r, i, text[i] + text[i + 1]) for i in range(len(sym) - 1) if (r := rank.get(text[i] + text[i + 1])) is not None]
        heapq.heapify(heap)
        while heap:
            r, i, both = heapq.heappop(heap)
            j = ahead[i] if text[i] else -1
            if j < 0 or text[i] + text[j] != both:
                continue
            text[i], text[j], sym[i] = both, "", r
            ahead[i] = ahead[j]
            if ahead[i] >= 0:
                back[ahead[i]] = i
            for a, b in ((back[i], i), (i, ahead[i])):
                if a >= 0 and b >= 0 and (s := rank.get(text[a] + text[b])) is not None:
                    heapq.heappush(heap, (s, a, text[a] + text[b]))
        return [s for s, t in zip(sym, text, strict=True) if t]

    def count(self, symbols: list[int]) -> int:
        """Tokens of the symbols: a character outside the vocabulary is one token for each of its bytes."""
        return sum(1 if s < self.known else len(self.text[s].encode()) for s in symbols)

    def counts(self, words: list[str]) -> list[int]:
        return [self.count(s) for s in self.merged(words)]


def pre_tokens(text: str) -> list[str]:
    """Stretches that no piece crosses: a run of space marks with what follows up to the next one. The text gets one mark in front."""
    if not text:
        return []
    if SPACE not in text and "  " not in text and text[0] != " " and text[-1] != " ":
        return text.split(" ")  # every stretch has exactly one mark in front: left out here
    return _PRE.findall(SPACE + text.replace(" ", SPACE))


class Counter:
    """Token counts of texts, with the counts of pre-tokens seen before."""

    def __init__(self, model_path: str):
        self.merger, self.seen, self.bare = PieceMerger(pieces(model_path)), {}, {}

    def __call__(self, texts: list[str]) -> list[int]:
        if len(self.seen) > REMEMBERED:
            self.seen.clear()
        split = []
        for t in texts:
            words = pre_tokens(t)
            plain = bool(words) and words[0][0] != SPACE
            split.append([SPACE + w for w in words] if plain else words)
        fresh = list({w for words in split for w in words} - self.seen.keys())
        self.seen.update(zip(fresh, self.merger.counts(fresh), strict=True))
        known = self.seen.__getitem__
        return [sum(map(known, words)) for words in split]


def token_counts(docs: DataFrame, model_path: str, doc_id: str = "doc_id", text: str = "text", limit: int = LIMIT) -> DataFrame:
    """One row per document: doc_id, n_bytes, n_tokens, over_limit.

    Counts are those of the sentencepiece library for a BPE model of identity normalisation with a dummy prefix and byte
    fallback, without begin and end tokens. Null and empty texts have none. Repeated rows and null ids give their own rows.
    Nothing is shuffled; a worker holds one batch and a bounded memory of pre-tokens.
    """
    schema = pa.schema([("id", pa.int64()), ("n_bytes", pa.int64()), ("n_tokens", pa.int64())])

    def work(batches):
        counter = Counter(model_path)
        for b in batches:
            for lo in range(0, b.num_rows, 512):
                part = b.slice(lo, 512)
                counts = counter(part.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(2), pa.array(counts, pa.int64())], schema=schema)

    rows = docs.select(F.col(doc_id).cast("long").alias("id"), body(text).alias("text"), F.octet_length(body(text)).cast("long").alias("n_bytes"))
    out = rows.mapInArrow(tidy(work), "id long, n_bytes long, n_tokens long")
    return out.select(F.col("id").alias(doc_id), "n_bytes", "n_tokens", (F.col("n_tokens") > limit).alias("over_limit"))


def model_path(name: str = MODEL) -> str:
    from worldjoin import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(read(spark, sf_dir, "documents"), model_path())
