"""Operator 4: benchmark decontamination with a distributed positional inverted index."""

from __future__ import annotations

import itertools
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from worldjoin.llm.bytesops import Words, chunks, ranges, text_buffers
from worldjoin.llm.common import body, buffers, keyed, read, real_id, tidy
from worldjoin.runtime import table

WINDOW = 13
#: Bytes of benchmark text up to which one set of queries goes to every task; a larger benchmark is asked in blocks of items.
QUERY_BYTES = 16 << 20
#: Segments that a task holds at a time.
SEGMENTS_AT_ONCE = 4
#: A word is a run of ASCII letters, digits and anything outside ASCII.
BREAKS = np.ones(256, bool)
BREAKS[[*range(0x30, 0x3A), *range(0x61, 0x7B), *range(0x41, 0x5B), *range(0x80, 0x100)]] = False
_WORD = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
SEGMENT = "seg long, docs binary, marks binary, sizes binary, terms binary, begins binary, places binary"
_SEGMENT = pa.schema([("seg", pa.int64()), *((n, pa.binary()) for n in ("docs", "marks", "sizes", "terms", "begins", "places"))])
_HITS = pa.schema([("seg", pa.int64()), ("nth", pa.int32()), ("begins", pa.list_(pa.int64())), ("ends", pa.list_(pa.int64())), ("items", pa.list_(pa.string()))])


def words_of(text: str | None) -> list[bytes]:
    return _WORD.findall((text or "").encode().lower())


def build_segments(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """The index: one row a segment of documents, with postings of every training token.

    A segment is whole in itself: its number, order keys, content marks and word counts of its documents, its distinct term hashes in
    order, where each term's list begins, and the lists (places in the segment's concatenated words, ascending).
    """

    def work(batches):
        number = itertools.count(TaskContext.get().partitionId() << 32)
        for b in batches:
            key, mark = (b.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            data, offsets = text_buffers(b.column(2))
            for lo, hi in chunks(offsets):
                w = Words(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], BREAKS, lower=True)
                order = np.argsort(w.hash, kind="stable")
                terms, begins = np.unique(w.hash[order], return_index=True)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([next(number)], pa.int64()), *(pa.array([x.tobytes()], pa.binary()) for x in (key[lo:hi], mark[lo:hi], w.count.astype(np.int64), terms, np.append(begins, len(order)).astype(np.int64), order.astype(np.uint32)))], schema=_SEGMENT
                )

    return keyed(docs, doc_id, text).mapInArrow(tidy(work), SEGMENT)


class Segment:
    """One segment's positional lists and the two kinds of match."""

    def __init__(self, row: dict):
        self.docs, self.marks, self.sizes = (np.frombuffer(row[n], np.int64) for n in ("docs", "marks", "sizes"))
        self.terms, self.begins = np.frombuffer(row["terms"], np.uint64), np.frombuffer(row["begins"], np.int64)
        self.places = np.frombuffer(row["places"], np.uint32).astype(np.int64)
        self.ends = np.cumsum(self.sizes)
        # all lists as one ascending sequence of (term, place): membership in any list is one binary search
        self.posting = np.repeat(np.arange(len(self.terms)), np.diff(self.begins)) * max(len(self.places), 1) + self.places

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """Number of each term in this segment; -1 if it does not occur."""
        if not len(self.terms):
            return np.full(len(hashes), -1)
        at = np.minimum(np.searchsorted(self.terms, hashes), len(self.terms) - 1)
        return np.where(self.terms[at] == hashes, at, -1)

    def holds(self, term: np.ndarray, place: np.ndarray) -> np.ndarray:
        """Whether each term's list has the place."""
        want = term * max(len(self.places), 1) + place
        return self.posting[np.minimum(np.searchsorted(self.posting, want), len(self.posting) - 1)] == want

    def phrases(self, hashes: np.ndarray, begin: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(query, start place) of every exact occurrence of each query's terms hashes[begin : begin + size].

        Lists moved back by their term's offset are intersected from the rarest term on: its own are the candidate starts, and each
        next rarest list keeps those it has as well.
        """
        term = self.find(hashes)
        length = np.where(term >= 0, self.begins[term + 1] - self.begins[term], 0)
        q = np.repeat(np.arange(len(size)), size)
        shift = ranges(size)
        flat = np.repeat(begin, size) + shift
        rarity = np.lexsort((length[flat], q))  # of each query, rarest first
        first = np.cumsum(size) - size
        whole = np.flatnonzero(np.minimum.reduceat(length[flat], first) > 0) if len(size) else np.zeros(0, np.int64)
        best = rarity[first[whole]]
        n = length[flat[best]]
        at = np.repeat(whole, n)
        begins = self.begins[term[flat[best]]]
        start = self.places[np.repeat(begins, n) + ranges(n)] - np.repeat(shift[best], n)
        inside = start >= 0
        at, start = at[inside], start[inside]
        doc = np.searchsorted(self.ends, start, "right")
        fits = start + size[at] <= self.ends[np.minimum(doc, len(self.ends) - 1)]
        at, start = at[fits], start[fits]
        for k in range(1, int(size.max()) if len(size) else 0):
            if not len(at):
                break
            more = size[at] > k
            pick = rarity[first[at] + np.minimum(k, size[at] - 1)]
            same = ~more
            same[more] = self.holds(term[flat[pick[more]]], (start + shift[pick])[more])
            at, start = at[same], start[same]
        return at, start

    def near(self, hashes: np.ndarray, span: int) -> np.ndarray:
        """Places of the rarest of the terms around which all of them lie within `span` words of one document."""
        term = self.find(hashes)
        if (term < 0).any() or not len(term):
            return np.zeros(0, np.int64)
        lists = sorted((self.places[self.begins[t] : self.begins[t + 1]] for t in term), key=len)
        good = []
        for p in lists[0].tolist():
            doc = int(np.searchsorted(self.ends, p, "right"))
            lo, hi = (int(self.ends[doc - 1]) if doc else 0), int(self.ends[doc])
            around = [x[np.searchsorted(x, max(lo, p - span + 1)) : np.searchsorted(x, min(hi, p + span))] for x in lists]
            if all(map(len, around)):
                starts = np.unique(np.concatenate(around))
                starts = starts[(starts <= p) & (starts > p - span)]
                if any(all(np.searchsorted(x, s) < np.searchsorted(x, min(s + span, hi)) for x in around) for s in starts.tolist()):
                    good.append(p)
        return np.array(good, np.int64)


def _hashes(words: list[bytes]) -> np.ndarray:
    joined = b" ".join(words)
    data = np.frombuffer(joined, np.uint8)
    return Words(data, np.array([0, len(data)]), BREAKS, lower=True).hash


class Queries:
    """Distinct windows of benchmark items, and which items have each. ids: each item's id, None for those without one."""

    def __init__(self, items: list[tuple[str | None, str | None]], width: int = WINDOW):
        seen: dict[tuple, list[int]] = {}
        self.ids = sorted({i for i, _ in items}, key=lambda i: (i is None, i or ""))
        number = {i: k for k, i in enumerate(self.ids)}
        for i, text in items:
            w = words_of(text)
            for s in range(max(1, len(w) - width + 1) if w else 0):
                seen.setdefault(tuple(w[s : s + width]), []).append(number[i])
        self.size = np.array([len(k) for k in seen], np.int64)
        self.begin = np.cumsum(self.size) - self.size
        self.hashes = _hashes([x for k in seen for x in k]) if seen else np.zeros(0, np.uint64)
        self.items = [np.unique(v) for v in seen.values()]


def _item_blocks(bench: DataFrame, item_id: str, text: str, most: int) -> Iterator[list[tuple]]:
    """Items in blocks of at most `most` bytes of text (or one item each): the driver holds one block at a time."""
    rows = bench.select(F.col(item_id).cast("string").alias("item"), body(text).alias("text"))
    block, size = [], 0
    for r in rows.toLocalIterator():
        n = len(r.text.encode())
        if block and size + n > most:
            yield block
            block, size = [], 0
        block.append((r.item, r.text))
        size += n
    if block:
        yield block


def _hits(segments: DataFrame, asked) -> DataFrame:
    """(seg, nth, begins, ends, items) of each document with a window of the block: its stretches of hit words, apart, and the items found."""

    def work(batches):
        q = asked.value
        for b in batches:
            for row in buffers(b):
                s = Segment(row)
                at, start = s.phrases(q.hashes, q.begin, q.size)
                if not len(at):
                    continue
                doc = np.searchsorted(s.ends, start, "right")
                step = np.zeros(len(s.places) + 1, np.int64)
                np.add.at(step, start, 1)
                np.subtract.at(step, start + q.size[at], 1)
                hit = np.concatenate([[False], np.cumsum(step[:-1]) > 0, [False]])
                edge = np.zeros(len(s.places) + 1, bool)
                edge[s.ends - s.sizes] = True  # a stretch ends where its document does
                begins = np.flatnonzero(hit[1:] & (~hit[:-1] | edge))
                ends = np.flatnonzero(hit[:-1] & (~hit[1:] | edge))
                home = np.searchsorted(s.ends, begins, "right")
                first = (s.ends - s.sizes)[home]
                docs = np.unique(home)
                cut = np.searchsorted(home, np.append(docs, len(s.docs)))
                pairs = np.unique(np.stack([doc, at], 1), axis=0)
                found = [np.unique(np.concatenate([q.items[k] for k in pairs[pairs[:, 0] == d, 1]])) for d in docs.tolist()]
                lists = lambda v: pa.ListArray.from_arrays(pa.array(cut, pa.int32()), pa.array(v, pa.int64()))
                names = pa.array([[q.ids[i] for i in x] for x in found], pa.list_(pa.string()))
                yield pa.RecordBatch.from_arrays([pa.array([row["seg"]] * len(docs), pa.int64()), pa.array(docs, pa.int32()), lists(begins - first), lists(ends - first), names], schema=_HITS)

    return segments.mapInArrow(tidy(work), "seg long, nth int, begins array<long>, ends array<long>, items array<string>")


def contamination(docs: DataFrame, bench: DataFrame, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", width: int = WINDOW, query_bytes: int = QUERY_BYTES, marked: bool = False) -> DataFrame:
    """One row per document: doc_id (marked: key and mark instead), n_words, n_hit, n_items, items_sha256, contaminated.

    A word is hit inside any occurrence of a window of `width` consecutive item words (an item of fewer words is one
    window). The index is stored first. The benchmark is asked in blocks of at most query_bytes of text: the driver holds
    and broadcasts one block at a time, each segment answers it by itself, and only documents with hits leave a row; the rows of all
    blocks meet by document at the end. A common term costs a list of its own segment only. Null and empty texts have no words; an empty
    benchmark hits nothing; item ids are compared as strings, and items without an id count as one item whose id is written as nothing.
    Repeated rows give their own rows.
    """
    spark = docs.sparkSession
    segments = table(build_segments(docs, doc_id, text), "segments")
    hits = spark.createDataFrame([], "seg long, nth int, begins array<long>, ends array<long>, items array<string>")
    for block in _item_blocks(bench, item_id, item_text, query_bytes):
        asked = spark.sparkContext.broadcast(Queries(block, width))
        hits = hits.unionByName(table(_hits(segments, asked), "hits", batch_rows=SEGMENTS_AT_ONCE))
        asked.destroy()

    def sizes(batches):
        for b in batches:
            for row in buffers(b):
                key, mark, size = (np.frombuffer(row[n], np.int64) for n in ("docs", "marks", "sizes"))
                yield pa.RecordBatch.from_pydict({"seg": pa.array([row["seg"]] * len(key), pa.int64()), "nth": pa.array(np.arange(len(key)), pa.int32()), "key": pa.array(key), "mark": pa.array(mark), "n_words": pa.array(size)})

    info = segments.select("seg", "docs", "marks", "sizes").mapInArrow(tidy(sizes), "seg long, nth int, key long, mark long, n_words long")
    spans = F.array_sort(F.flatten(F.collect_list(F.arrays_zip("begins", "ends"))))
    items = F.array_distinct(F.flatten(F.collect_list("items")))
    met = hits.groupBy("seg", "nth").agg(spans.alias("spans"), F.array_sort(items).alias("items"))
    # stretches of different blocks may overlap: each adds what lies beyond the furthest end so far
    none = F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("upto"))
    add = lambda a, x: F.struct((a["n"] + F.greatest(F.lit(0), x["ends"] - F.greatest(x["begins"], a["upto"]))).alias("n"), F.greatest(a["upto"], x["ends"]).alias("upto"))
    met = met.select("seg", "nth", F.aggregate("spans", none, add)["n"].alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.array_join("items", ",", "").alias("names"))
    out = info.join(met, ["seg", "nth"], "left").withColumn("n_hit", F.coalesce("n_hit", F.lit(0)))
    return out.select(
        *(("key", "mark") if marked else (real_id("key").alias(doc_id),)), "n_words", "n_hit", F.coalesce("n_items", F.lit(0)).alias("n_items"),
        F.sha2(F.coalesce("names", F.lit("")).cast("binary"), 256).alias("items_sha256"), ((F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words"))).alias("contaminated"),
    )


def proximity(segments: DataFrame, terms: list[str], span: int) -> DataFrame:
    """(key, place): documents and word places where all terms lie within `span` words; place is that of the rarest term."""
    hashes = _hashes([w for t in terms for w in words_of(t)])

    def work(batches):
        for b in batches:
            for row in buffers(b):
                s = Segment(row)
                p = s.near(hashes, span)
                d = np.searchsorted(s.ends, p, "right")
                yield pa.RecordBatch.from_pydict({"key": s.docs[d], "place": p - (s.ends - s.sizes)[d]})

    return segments.mapInArrow(tidy(work), "key long, place long")


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return contamination(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"))
