"""Edges of all pairs that share a key, compared where they meet instead of being made and stored first."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldjoin.functions.similarity import InstanceSim, edit_ratio, exact_match
from worldjoin.operators.blocking import edges
from worldjoin.runtime import drop, parts_for, table

#: Rows under keys of one task, about; rows of one key in a task at most, about; pairs settled together; rows of a key whose bounds are taken at a time; how far a
#: bound may be off by rounding; numbers of a bound that stand for characters, or values, of an attribute at most (beyond, several share one).
ROWS, BLOCK, TOGETHER, AT_ONCE, SLACK, NUMBERS = 10_000, 4_000, 1 << 15, 128, 1e-4, 48
U = np.uint64


def edit_distances(a: np.ndarray, b: np.ndarray, la: np.ndarray, lb: np.ndarray) -> np.ndarray:
    """Edit distance of each two strings: characters (strings, longest), and lengths."""
    a, b = np.ascontiguousarray(a[:, : la.max(initial=0)].T), np.ascontiguousarray(b[:, : lb.max(initial=0)].T)
    k = len(la)
    small = np.uint8 if len(a) + len(b) < 255 else np.int32
    before = np.repeat(np.arange(len(b) + 1, dtype=small)[:, None], k, 1)
    out = before[lb, np.arange(k)].astype(np.int64)
    for i in range(1, len(a) + 1):
        now = np.empty_like(before)
        now[0] = i
        for j in range(1, len(b) + 1):
            np.minimum(before[j], now[j - 1], out=now[j])
            now[j] += 1
            np.minimum(now[j], before[j - 1] + (a[i - 1] != b[j - 1]), out=now[j])
        done = np.flatnonzero(la == i)
        out[done] = now[lb[done], done]
        before = now
    return out


class _Edited:
    """Strings of one attribute: characters, lengths, and a mask of the characters each has."""

    def __init__(self, values: list, weight: float):
        self.weight = np.float32(weight)
        self.there = np.array([v is not None for v in values])
        text = np.array([v or "" for v in values])
        width = max(text.dtype.itemsize // 4, 1)
        self.chars = text.astype(f"<U{width}").view(np.uint32).reshape(len(values), width)
        self.size = np.array([len(v or "") for v in values], np.int64)
        bit = np.where(np.arange(width) < self.size[:, None], U(1) << (self.chars.astype(U) % U(64)), U(0))
        self.mask = np.bitwise_or.reduce(bit, axis=1)
        if self.chars.max(initial=0) < 256:
            self.chars = self.chars.astype(np.uint8)

    def common(self) -> np.ndarray:
        """Rows of numbers whose products are the similarity at least: what is kept of two strings are characters of both, and the longer
        length is no less than the root of the product of both. A character counts once by a number of its own, its repeats by their root."""
        at = np.arange(self.chars.shape[1]) < self.size[:, None]
        row = np.nonzero(at)[0]
        own = np.cumsum(np.bincount(self.chars[at], minlength=1) > 0) - 1  # characters that are there, numbered
        n = max(min(own[-1] + 1, NUMBERS), 1)
        times = np.bincount(row * n + own[self.chars[at]] % n, minlength=len(at) * n).reshape(len(at), n)
        again = np.sqrt(np.maximum(times - 1, 0))
        again = again[:, again.any(0)]
        scale = np.sqrt(np.maximum(self.size, 1))[:, None]
        return np.concatenate([(times > 0) / scale, again / scale, (self.there & (self.size == 0))[:, None]], 1)

    def lost(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """At least this share of 1 is lost: a character that the other side lacks takes an edit."""
        x, y = self.mask[i], self.mask[j]
        return np.maximum(np.bitwise_count(x & ~y), np.bitwise_count(y & ~x)) / np.maximum(np.maximum(self.size[i], self.size[j]), 1)

    def exactly(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """What is lost."""
        return edit_distances(self.chars[i], self.chars[j], self.size[i], self.size[j]) / np.maximum(np.maximum(self.size[i], self.size[j]), 1)


class _Matched:
    """Values that match or not."""

    def __init__(self, values: list, weight: float):
        self.weight = np.float32(weight)
        self.there = np.array([v is not None for v in values])
        seen: dict = {}
        self.code = np.array([seen.setdefault(v, len(seen)) for v in values], np.int64)

    def common(self) -> np.ndarray:
        n = min(self.code.max(initial=0) + 1, NUMBERS)
        return ((self.code % n)[:, None] == np.arange(n)) & self.there[:, None]

    def lost(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        return self.code[i] != self.code[j]


def bounds(attributes: list, t2: float) -> tuple[np.ndarray, np.ndarray]:
    """(left, right): a product of a left and a right row is at least by how much the two rows' weighted similarity is above t2."""
    both = [x * np.sqrt(a.weight) for a in attributes for x in [a.common().astype(np.float32)]]
    there = [(a.there * a.weight)[:, None] for a in attributes]
    left, right = [*both, *(x * np.float32(-t2) for x in there)], [*both, *(a.there[:, None] for a in attributes)]
    return np.concatenate(left, 1, dtype=np.float32), np.concatenate(right, 1, dtype=np.float32)


def near_pairs(key: list | pa.Array, side: np.ndarray, ident: np.ndarray, attributes: list, t2: float) -> np.ndarray:
    """(src, dst) of rows that share a key and may be more alike than t2: no pair above it is left out, few below it are kept. side: 0 for a row that
    meets all others of its key, 1 and 2 for rows that meet those of the other side."""
    found, held, size = [], [], 0
    attributes = sorted(attributes, key=lambda a: -a.weight)
    head, tail = bounds(attributes, t2)

    def settle(i, j):
        weights = [(a.there[i] & a.there[j]) * a.weight for a in attributes]
        least = [a.lost(i, j) * w for a, w in zip(attributes, weights, strict=True)]
        lost, allowed = sum(least), sum(weights) * (1 - t2) + SLACK
        stay = np.flatnonzero(lost < allowed)
        for a, w, by_mask in zip(attributes, weights, least, strict=True):
            if isinstance(a, _Edited):
                lost[stay] += a.exactly(i[stay], j[stay]) * w[stay] - by_mask[stay]
                stay = stay[lost[stay] < allowed[stay]]
        found.append(np.unique(np.sort(np.stack([ident[i[stay]], ident[j[stay]]], 1), axis=1), axis=0))

    code = pa.array(key).dictionary_encode().indices.to_numpy()
    order = np.argsort(code, kind="stable")
    for rows in np.split(order, np.flatnonzero(np.diff(code[order])) + 1):
        whole = side[rows[0]] == 0
        left, right = (rows, rows) if whole else (rows[side[rows] == 1], rows[side[rows] == 2])
        x, y = head[left], tail[right].T
        for lo in range(0, len(left) - whole, AT_ONCE):
            first = lo + 1 if whole else 0
            i, j = np.divmod(np.flatnonzero(x[lo : lo + AT_ONCE] @ y[:, first:] > -SLACK), len(right) - first)
            if whole:
                i, j = i[j >= i], j[j >= i]
            held.append((left[lo + i], right[first + j]))
            size += len(i)
            if size >= TOGETHER:
                settle(*map(np.concatenate, zip(*held, strict=True)))
                held, size = [], 0
    if held:
        settle(*map(np.concatenate, zip(*held, strict=True)))
    every = np.concatenate(found) if found else np.zeros((0, 2), np.int64)
    return np.unique(every[every[:, 0] < every[:, 1]], axis=0)


def blocks(keys: DataFrame, large: DataFrame) -> DataFrame:
    """(id, key, side) of keys (id, key): the rows of a large key (key, n) are cut in blocks by hash of id, and each two blocks, and each block alone, get a key of their own."""
    count = F.ceil(F.coalesce("n", F.lit(1)) / BLOCK).cast("int")
    met = keys.join(F.broadcast(large), "key", "left").withColumn("m", count).withColumn("own", F.pmod(F.xxhash64("id"), F.col("m")).cast("int"))
    met = met.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("m") - 1)))
    cell = F.when(F.col("m") == 1, F.col("key")).otherwise(F.concat_ws("\t", "key", F.least("own", "other"), F.greatest("own", "other")))
    side = F.when(F.col("own") == F.col("other"), 0).when(F.col("own") < F.col("other"), 1).otherwise(2)
    return met.select("id", cell.alias("key"), side.alias("side"))


def keyed_edges(df: DataFrame, keys: DataFrame, sim: InstanceSim, t2: float, id_col: str = "instance_id") -> DataFrame:
    """The edges of all pairs that share a key, keys (id, key), whose attributes are compared by edits or plain matches.

    Rows meet on the key in tasks of many keys. There a pair is first bounded by the characters its sides lack, then by edit distances; the
    few that may be above t2 leave the task and are measured as any candidates are. Nothing that grows with the pairs is sent or stored.
    """
    kinds = {edit_ratio: _Edited, exact_match: _Matched}
    if any(f not in kinds for _, f, _ in sim.parts):
        raise ValueError("attributes compared by edits or plain matches only")
    slim = df.select(F.col(id_col).alias("id"), *sim.attributes)
    sizes = table(keys.groupBy("key").agg(F.count("*").alias("n")), "sizes")
    parts = parts_for(df.sparkSession, sizes.agg(F.sum("n")).first()[0], ROWS)
    rows = blocks(keys, sizes.where(F.col("n") > BLOCK)).join(slim, "id")

    def compare(batches):
        batches = list(batches)
        if batches:
            t = pa.Table.from_batches(batches)
            attributes = [kinds[f](t.column(a).to_pylist(), w) for a, f, w in sim.parts]
            pairs = near_pairs(t.column("key").combine_chunks(), t.column("side").to_numpy(), t.column("id").to_numpy(), attributes, t2)
            yield pa.record_batch([pairs[:, 0], pairs[:, 1]], ["src", "dst"])

    dealt = rows.repartition(parts, "key")  # few bytes, much work: a stated number of tasks
    pairs = table(dealt.mapInArrow(compare, "src long, dst long").distinct(), "near")
    out = table(edges(df, pairs, sim, t2, id_col), "edges")
    drop(pairs, sizes)
    return out
