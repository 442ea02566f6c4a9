"""Operator 2: SentencePiece encoding and decoding over a relational lattice."""

from __future__ import annotations

import math
import re
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from worldjoin.llm.bytesops import chunks, ranges
from worldjoin.llm.common import body, read, tidy
from worldjoin.llm.tokens import SPACE, model_path, pieces, pre_tokens
from worldjoin.runtime import drop, table

#: Words of the lattice table at most: the most frequent ones of all texts.
TABLE = 100_000
#: Characters of a word of that table at most; the fold copies its state with each edge.
LONGEST = 64
#: Further words a worker remembers; beyond that it starts afresh.
REMEMBERED = 30_000
#: Bytes of text encoded at a time.
SLICE = 1 << 19
#: Scores are whole millionths, so sums are exact and ties fall alike wherever a word is cut.
UNIT = 1_000_000
UNKNOWN_LOSS = 10 * UNIT


@lru_cache(4)
def scored(model: str) -> list[tuple[str, int, int]]:
    """(piece, id, score) of ordinary pieces. The file ranks its pieces; a score is the log-probability that Zipf's law gives the rank, in millionths."""
    ordinary = sorted(((p, i, s) for i, (p, s, kind) in enumerate(pieces(model)) if kind == 1), key=lambda x: -x[2])
    norm = math.log(sum(1 / (r + 1) for r in range(len(ordinary))))
    return [(p, i, round(UNIT * (-math.log(r + 1) - norm))) for r, (p, i, _) in enumerate(ordinary)]


def byte_ids(model: str) -> list[int]:
    """Id of each byte's fallback piece."""
    number = {p: i for i, (p, _, kind) in enumerate(pieces(model)) if kind == 6}
    return [number[f"<0x{b:02X}>"] for b in range(256)]


def words(text: Column) -> Column:
    """Plain words of one text, a space mark in front of each: what stands between single spaces. (Words behind several spaces
    are told apart only when a text is encoded; the table need not hold all words.)"""
    return F.transform(F.filter(F.split(text, " "), lambda w: (w != "") & ~F.contains(w, F.lit(SPACE))), lambda w: F.concat(F.lit(SPACE), w))


def edges(distinct: DataFrame, table_: DataFrame, longest: int, unknown: int, word: str = "word") -> DataFrame:
    """(word, begin, end, id, score): substrings of at most `longest` characters that are pieces; a character that is none is an edge of its own with id -code point - 1.

    The piece table is fixed by the model, so it is broadcast; the words keep their partitioning.
    """
    n = F.char_length(word)
    spans = distinct.select(word, F.explode(F.sequence(F.lit(0), n - 1)).alias("begin"), n.alias("n"))
    spans = spans.select(word, "begin", F.explode(F.sequence(F.lit(1), F.least(F.lit(longest), F.col("n") - F.col("begin")))).alias("size"))
    spans = spans.select(word, "begin", (F.col("begin") + F.col("size")).alias("end"), F.substring(F.col(word), F.col("begin") + 1, F.col("size")).alias("piece"), "size")
    met = spans.join(F.broadcast(table_), "piece", "left").where("id IS NOT NULL OR size = 1")
    return met.select(word, "begin", "end", F.coalesce("id", -F.ascii("piece") - 1).alias("id"), F.coalesce("score", F.lit(unknown).cast("long")).alias("score"))


def viterbi(lattice: DataFrame, word: str = "word") -> DataFrame:
    """(word, ids, total): the path of highest total score of each word's edges, the longest first piece among equals."""
    ordered = F.array_sort(F.collect_list(F.struct("end", "begin", "id", "score"))).alias("es")
    start = F.array(F.struct(F.lit(0).cast("long").alias("best"), F.lit(-1).alias("begin"), F.lit(-1).alias("id")))

    def step(s, e):
        new = F.struct((F.get(s, e["begin"])["best"] + e["score"]).alias("best"), e["begin"].alias("begin"), e["id"].alias("id"))
        better = new["best"] > F.get(s, e["end"])["best"]
        return F.when(F.size(s) == e["end"], F.concat(s, F.array(new))).when(better, F.concat(F.slice(s, 1, F.size(s) - 1), F.array(new))).otherwise(s)

    folded = lattice.groupBy(word).agg(ordered).select(word, F.aggregate("es", start, step).alias("s"))
    last = F.size("s") - 1

    def walk(a, _):
        at = F.get(F.col("s"), a["at"])
        return F.when(a["at"] == 0, a).otherwise(F.struct(at["begin"].alias("at"), F.concat(F.array(at["id"]), a["ids"]).alias("ids")))

    back = F.aggregate(F.sequence(F.lit(1), last), F.struct(last.alias("at"), F.array().cast("array<int>").alias("ids")), walk)
    return folded.select(word, back["ids"].alias("ids"), F.get("s", last)["best"].alias("total"))


def encode_words(distinct: DataFrame, model: str, word: str = "word") -> DataFrame:
    """The lattice of every distinct word, folded: (word, ids, total)."""
    spark = distinct.sparkSession
    rows = scored(model)
    table_ = spark.createDataFrame(rows, "piece string, id int, score long")
    longest = max(len(p) for p, _, _ in rows)
    return viterbi(edges(distinct.repartition(F.col(word)), table_, longest, rows[-1][2] - UNKNOWN_LOSS, word), word)


def expanded(ids: list[int], byte: list[int]) -> list[int]:
    """Characters outside the vocabulary as their bytes' pieces."""
    if min(ids, default=0) >= 0:
        return ids
    return [x for i in ids for x in ([i] if i >= 0 else [byte[b] for b in chr(-i - 1).encode()])]


class ArrayLattice:
    """The same lattice and fold for many words at once, in arrays: substrings of every position grow by a character as long as some piece
    begins so, those that are pieces are edges, and best scores pass along the edges in order of where they begin."""

    def __init__(self, model: str):
        rows = scored(model)
        state = {"": 0}
        for p, _, _ in rows:
            for k in range(1, len(p) + 1):
                state.setdefault(p[:k], len(state))
        self.id, self.score = np.full(len(state), -1, np.int64), np.zeros(len(state), np.int64)
        for p, i, s in rows:
            self.id[state[p]], self.score[state[p]] = i, s
        self.unknown = rows[-1][2] - UNKNOWN_LOSS
        # transitions in a hash table: (state, character) -> state, collisions in the next free slot
        keys = np.array([state[p[:-1]] << 21 | ord(p[-1]) for p in state if p], np.int64)
        self.bits = int(len(keys) * 4).bit_length()
        self.key, self.to = np.full(1 << self.bits, -1, np.int64), np.full(1 << self.bits, -1, np.int64)
        value, slot = np.arange(1, len(state)), self._slot(keys)
        while len(keys):
            free = np.flatnonzero(self.key[slot] < 0)
            at, one = np.unique(slot[free], return_index=True)
            placed = free[one]
            self.key[at], self.to[at] = keys[placed], value[placed]
            rest = np.delete(np.arange(len(keys)), placed)
            keys, value, slot = keys[rest], value[rest], (slot[rest] + 1) & ((1 << self.bits) - 1)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return (keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(64 - self.bits)).astype(np.int64)

    def after(self, state: np.ndarray, char: np.ndarray) -> np.ndarray:
        """The state of each substring with one more character; -1 if no piece begins so."""
        key = state << 21 | char
        slot = self._slot(key)
        met, out = self.key[slot], self.to[slot]
        wrong = met != key
        out[wrong] = -1
        more = np.flatnonzero(wrong & (met >= 0))
        while len(more):
            slot[more] = (slot[more] + 1) & ((1 << self.bits) - 1)
            met = self.key[slot[more]]
            hit = met == key[more]
            out[more[hit]] = self.to[slot[more[hit]]]
            more = more[~hit & (met >= 0)]
        return out

    def __call__(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all words, number of each word's); a character that is no piece has id -code point - 1."""
        size = np.array([len(w) for w in words], np.int64)
        chars = np.frombuffer("".join(words).encode("utf-32-le"), np.uint32).astype(np.int64)
        nth, left = ranges(size), np.repeat(size, size) - ranges(size)
        node = np.arange(len(chars)) + np.repeat(np.arange(len(words)), size)  # a word of n characters has n + 1 nodes
        live, state, k = np.arange(len(chars)), np.zeros(len(chars), np.int64), 0
        alone = np.ones(len(chars), bool)
        found = []
        while len(live):
            state = self.after(state, chars[live + k])
            met = state >= 0
            live, state, k = live[met], state[met], k + 1
            piece = self.id[state] >= 0
            at = live[piece]
            found.append((at, np.full(len(at), k), self.score[state[piece]], self.id[state[piece]]))
            if k == 1:
                alone[at] = False
            going = left[live] > k
            live, state = live[going], state[going]
        at = np.flatnonzero(alone)
        found.append((at, np.ones(len(at), np.int64), np.full(len(at), self.unknown, np.int64), -chars[at] - 1))
        at, far, score, piece = (np.concatenate(x) for x in zip(*found, strict=True))
        order = np.argsort(nth[at], kind="stable")
        begin, score, piece = node[at][order], score[order], piece[order]
        end, cut = begin + far[order], np.searchsorted(nth[at][order], np.arange(1, int(size.max(initial=0)) + 1))
        nodes = len(chars) + len(words)
        start = np.cumsum(size + 1) - size - 1
        best, back, via = np.full(nodes, np.iinfo(np.int64).min), np.zeros(nodes, np.int64), np.zeros(nodes, np.int64)
        best[start] = 0
        lo = 0
        for hi in cut.tolist():  # edges that begin at one place of their word end at different nodes
            total, to = best[begin[lo:hi]] + score[lo:hi], end[lo:hi]
            better = total > best[to]
            to, total = to[better], total[better]
            best[to], back[to], via[to] = total, begin[lo:hi][better], piece[lo:hi][better]
            lo = hi
        on, cur, home = np.zeros(nodes, bool), start + size, start
        while len(cur):
            going = cur > home
            cur, home = cur[going], home[going]
            on[cur] = True
            cur = back[cur]
        return via[on], np.bincount(np.repeat(np.arange(len(words)), size + 1)[on], minlength=len(words))


_CLASSES = re.compile(f"{SPACE}*[^\\W\\d_]+|{SPACE}*\\d+|{SPACE}*(?:[^\\w{SPACE}]|_)+|{SPACE}+|.", re.S)


class Cutter:
    """Stretches of a word that no piece crosses: letters, digits and the rest apart, unless a piece of the vocabulary joins two of them there."""

    def __init__(self, model: str):
        joins = set()
        for p, _, _ in scored(model):
            at = 0
            for x in _CLASSES.findall(p)[:-1]:
                at += len(x)
                joins.add(p[at - 1 : at + 1])
        self.joined = re.compile("|".join(map(re.escape, sorted(joins)))).search if joins else lambda _: None

    def __call__(self, word: str) -> list[str]:
        return [word] if self.joined(word) else _CLASSES.findall(word)


def word_table(docs: DataFrame, model: str, text: str = "text", most: int = TABLE) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(words without the mark in front, ids of all, number of each word's) of the most frequent words of the texts: at most `most`, whatever the input.

    Words are counted over all documents with map-side aggregation; the lattice of the chosen ones is relational. The
    least count that qualifies is a power of two, found from the number of words of each order of magnitude.
    """
    counts = table(docs.select(F.explode(words(body(text))).alias("word")).groupBy("word").agg(F.count("*").alias("n")), "words")
    short = counts.where(F.char_length("word") <= LONGEST)
    least, held = 0, 0
    for r in sorted(short.groupBy(F.floor(F.log2("n")).alias("power")).agg(F.count("*").alias("words")).collect(), reverse=True):
        held += r.words
        if held > most:
            least = 2 ** (r.power + 1)
            break
    byte, often, flat, size = byte_ids(model), [], [], []
    for r in encode_words(short.where(F.col("n") >= least).select("word"), model).select("word", "ids").toLocalIterator():
        ids = expanded(r.ids, byte)
        often.append(r.word[1:])
        flat += ids
        size.append(len(ids))
    drop(counts)
    return often, np.array(flat, np.int32), np.array(size, np.int32)


class Grown:
    """Lists of numbers one after the other, with room for more: the i-th begins at begin[i] and has size[i] entries."""

    def __init__(self, flat: np.ndarray, size: np.ndarray):
        self.flat, self.size, self.n, self.used = flat.astype(np.int32), size.astype(np.int32), len(size), len(flat)
        self.begin = np.cumsum(self.size, dtype=np.int64) - self.size

    def add(self, flat: np.ndarray, size: np.ndarray) -> None:
        n, used = self.n + len(size), self.used + len(flat)
        room = lambda x, n: x if len(x) >= n else np.concatenate([x, np.zeros(n, x.dtype)])
        self.flat, self.size, self.begin = room(self.flat, used), room(self.size, n), room(self.begin, n)
        self.flat[self.used : used], self.size[self.n : n] = flat, size
        self.begin[self.n : n] = self.used + np.cumsum(size) - size
        self.n, self.used = n, used

    def take(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(entries of the lists at, number of each)."""
        size = self.size[at].astype(np.int64)
        return self.flat[np.repeat(self.begin[at], size) + ranges(size)], size


class WordIds:
    """Pieces of whole texts: of the table's words, and of others that are folded as they are met and remembered up to a bound."""

    def __init__(self, model: str, common: tuple[list[str], np.ndarray, np.ndarray]):
        self.lattice, self.cut, self.byte, self.common = ArrayLattice(model), Cutter(model), byte_ids(model), common
        self.reset()

    def reset(self) -> None:
        often, flat, size = self.common
        self.number, self.words = dict(zip(often, range(len(often)), strict=True)), Grown(flat, size)
        self.stretch, self.stretches = {}, Grown(flat[:0], size[:0])

    def _add(self, fresh: list[str]) -> None:
        """Fold the stretches not met before; a word's pieces are those of its stretches."""
        cut = [self.cut(SPACE + w) for w in fresh]
        new = list({x for xs in cut for x in xs} - self.stretch.keys())
        flat, size = self.lattice(new)
        if len(flat) and flat.min() < 0:
            width = np.ones(len(flat), np.int64)
            odd = np.flatnonzero(flat < 0)
            lists = [expanded([i], self.byte) for i in flat[odd].tolist()]
            width[odd] = [len(x) for x in lists]
            whole = np.repeat(flat, width)
            whole[np.repeat(flat < 0, width)] = [i for x in lists for i in x]
            size = np.diff(np.concatenate([[0], np.cumsum(width)])[np.concatenate([[0], np.cumsum(size)])])
            flat = whole
        self.stretch.update(zip(new, range(self.stretches.n, self.stretches.n + len(new)), strict=True))
        self.stretches.add(flat, size)
        flat, size = self.stretches.take(np.array([self.stretch[x] for xs in cut for x in xs], np.int64))
        ends = np.concatenate([[0], np.cumsum(size)])[np.cumsum([0, *map(len, cut)])]
        self.number.update(zip(fresh, range(self.words.n, self.words.n + len(fresh)), strict=True))
        self.words.add(flat, np.diff(ends))

    def __call__(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts, number of each text's)."""
        if len(self.number) > len(self.common[0]) + REMEMBERED or len(self.stretch) > REMEMBERED:
            self.reset()
        split = []
        for t in texts:
            ws = pre_tokens(t)
            split.append([w[1:] for w in ws] if ws and ws[0][:1] == SPACE else ws)
        every = [w for ws in split for w in ws]
        found = list(map(self.number.get, every))
        if None in found:
            missed = [i for i, x in enumerate(found) if x is None]
            self._add(list({every[i] for i in missed}))
            for i in missed:
                found[i] = self.number[every[i]]
        flat, size = self.words.take(np.array(found, np.int64))
        count = np.concatenate([[0], np.cumsum(size)])
        return flat, np.diff(count[np.cumsum([0, *map(len, split)])])


class Decoder:
    """Text of piece ids, without the mark in front."""

    def __init__(self, model: str):
        byte = {i: bytes([b]) for b, i in enumerate(byte_ids(model))}
        self.raw = [byte.get(i) or p.replace(SPACE, " ").encode() for i, (p, _, _) in enumerate(pieces(model))]

    def __call__(self, ids: list[int] | None) -> str:
        t = b"".join(map(self.raw.__getitem__, ids or ())).decode("utf-8", "replace")
        return t[1:] if t[:1] == " " else t


def _with_ids(rows: DataFrame, model: str, known, into: str, check: bool) -> DataFrame:
    """rows less their last column, a text, with its ids; with check, also whether decoding them gives the text (its own space marks as spaces)."""
    rest = rows.columns[:-1]
    kind = T.StructType([*rows.schema.fields[:-1], T.StructField(into, T.ArrayType(T.IntegerType())), *([T.StructField("round_trip", T.BooleanType())] if check else [])])

    def work(batches):
        ids_of, decode_ = WordIds(model, known.value), Decoder(model)
        for b in batches:
            size = pc.binary_length(b.column(b.num_columns - 1)).to_numpy(zero_copy_only=False)
            for lo, hi in chunks(np.concatenate([[0], np.cumsum(size, dtype=np.int64)]), SLICE):
                part = b.slice(lo, hi - lo)
                texts = part.column(part.num_columns - 1).to_pylist()
                values, size = ids_of(texts)
                cut = np.concatenate([[0], np.cumsum(size)])
                out = [*part.columns[:-1], pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array(values, pa.int32()))]
                if check:
                    out.append(pa.array([decode_(values[a:e].tolist()) == t.replace(SPACE, " ") for t, a, e in zip(texts, cut[:-1], cut[1:], strict=True)], pa.bool_()))
                yield pa.RecordBatch.from_arrays(out, names=[f.name for f in kind])

    return rows.mapInArrow(tidy(work), kind)


def encode(docs: DataFrame, model: str, text: str = "text", into: str = "token_ids", most: int = TABLE) -> DataFrame:
    """docs with one more column: the piece ids of the whole text (a column named `into` is replaced).

    The most frequent words come from the relational lattice, broadcast under its bound; the others fold the same lattice in arrays where they
    stand. Null and empty texts have no pieces. Characters outside the vocabulary become byte pieces.
    """
    known = docs.sparkSession.sparkContext.broadcast(word_table(docs, model, text, most))
    rest = [F.col(f"`{c}`") for c in docs.columns if c != into]
    return _with_ids(docs.select(*rest, body(text).alias("__wj_text")), model, known, into, False)


def decode(rows: DataFrame, model: str, ids: str = "token_ids", into: str = "decoded") -> DataFrame:
    """rows with one more column: the text of the ids. Null ids give the empty text."""
    rest = [c for c in rows.columns if c != into]
    rows = rows.select(*[F.col(f"`{c}`") for c in rest])
    at = rest.index(ids)

    def work(batches):
        decode_ = Decoder(model)
        for b in batches:
            for lo in range(0, b.num_rows, 256):
                part = b.slice(lo, 256)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array([decode_(x) for x in part.column(at).to_pylist()], pa.string())], names=[*rest, into])

    return rows.mapInArrow(tidy(work), T.StructType([*rows.schema.fields, T.StructField(into, T.StringType())]))


def encoded_documents(docs: DataFrame, model: str, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """One row per document: doc_id, token_ids, round_trip (decoding gives the text again, its own space marks as spaces), n_tokens."""
    known = docs.sparkSession.sparkContext.broadcast(word_table(docs, model, text))
    out = _with_ids(docs.select(F.col(doc_id).alias("doc_id"), body(text).alias("text")), model, known, "token_ids", True)
    return out.withColumn("n_tokens", F.size("token_ids").cast("long")).withColumnRenamed("doc_id", doc_id)


def op2_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encoded_documents(read(spark, sf_dir, "documents"), model_path())
