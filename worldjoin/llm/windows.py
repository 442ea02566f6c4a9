"""Operator 7: removal of word windows that an earlier document already has, with a log-structured fingerprint index."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from worldjoin.llm.bytesops import CHECK_ROLL, U, WORD_ROLL, Words, chunks, group_starts, text_buffers
from worldjoin.llm.common import NO_ID, keyed, read, real_id, text_bytes, tidy, tidy_group
from worldjoin.llm.exchange import ask, in_place
from worldjoin.runtime import parts_for, table

WINDOW = 13
#: Entries merged at a time; also the size of the smallest run.
BATCH = 1 << 18
#: Two runs are compacted into one when the newer is not under half of the older.
FANOUT = 2


class FingerprintRuns:
    """Sorted immutable runs of (hash, check, first document); the newest last.

    A batch is sorted, merge-joined with every run, verified by the independent check bits, and
    becomes a run; runs of like size are compacted, so n entries lie in O(log n) runs.
    """

    def __init__(self, runs=()):
        self.runs = list(runs)

    @staticmethod
    def _join(run, keys, checks) -> tuple[np.ndarray, np.ndarray]:
        """(held, first document) of each (key, check) in a run. keys ascend, as the run does: one merge of the two sequences."""
        rk, rc, rd = run
        held, owner = np.zeros(len(keys), bool), np.full(len(keys), NO_ID, np.int64)
        order = np.argsort(np.concatenate([rk, keys]), kind="stable")  # merges two ascending sequences, the run's entries first among equals
        theirs = order >= len(rk)
        at = np.empty(len(keys), np.int64)
        at[order[theirs] - len(rk)] = np.cumsum(~theirs)[theirs] - 1  # the last entry of the run that is not greater
        live = np.flatnonzero(at >= 0)
        live = live[rk[at[live]] == keys[live]]
        while len(live):  # one step unless different windows share a hash
            same = rc[at[live]] == checks[live]
            hit = live[same]
            held[hit], owner[hit] = True, rd[at[hit]]
            live = live[~same]
            at[live] -= 1
            live = live[at[live] >= 0]
            live = live[rk[at[live]] == keys[live]]
        return held, owner

    def add(self, keys: np.ndarray, checks: np.ndarray, docs: np.ndarray) -> np.ndarray:
        """The smallest document that has each entry, in history or in this batch; the batch is then history."""
        order = np.lexsort((docs, checks, keys))
        k, c, d = keys[order], checks[order], docs[order]
        first = np.ones(len(k), bool)
        first[1:] = (k[1:] != k[:-1]) | (c[1:] != c[:-1])
        uk, uc, ud = k[first], c[first], d[first]
        held, known = np.zeros(len(uk), bool), np.full(len(uk), NO_ID, np.int64)
        for run in self.runs:
            here, theirs = self._join(run, uk, uc)
            held, known = held | here, np.minimum(known, theirs)
        owner = np.empty(len(keys), np.int64)
        owner[order] = np.minimum(known, ud)[np.cumsum(first) - 1]
        fresh = ~held | (ud < known)  # a smaller document's entry is kept beside the older one until their runs merge
        self.runs.append((uk[fresh], uc[fresh], ud[fresh]))
        while len(self.runs) > 1 and len(self.runs[-1][0]) * FANOUT >= len(self.runs[-2][0]):
            self.runs[-2:] = [self._merge(self.runs[-2], self.runs[-1])]
        return owner

    @staticmethod
    def _merge(a, b):
        k, c, d = (np.concatenate(x) for x in zip(a, b, strict=True))
        order = np.lexsort((d, c, k))
        k, c, d = k[order], c[order], d[order]
        first = np.ones(len(k), bool)
        first[1:] = (k[1:] != k[:-1]) | (c[1:] != c[:-1])
        return k[first], c[first], d[first]


def window_keys(data: np.ndarray, offsets: np.ndarray, width: int = WINDOW):
    """(windows by row, 64-bit hashes, 16 independent check bits) of every window of `width` words inside one row."""
    w = Words(data, offsets)
    keys, other = WORD_ROLL.windows(w.hash, width), CHECK_ROLL.windows(w.hash, width)
    inside = w.row[: len(keys)] == w.row[width - 1 :] if len(keys) else np.zeros(0, bool)
    return np.maximum(w.count - width + 1, 0), keys[inside], (other[inside] >> U(48)).astype(np.uint16)


def _earlier(keys, checks, docs, several) -> np.ndarray:
    """Entries that a smaller document has: batches in document order against the runs of those before."""
    out, index = np.zeros(len(keys), bool), FingerprintRuns()
    order = np.argsort(docs, kind="stable")
    for lo in range(0, len(order), BATCH):
        at = order[lo : lo + BATCH]
        out[at] = index.add(keys[at], checks[at], docs[at]) < docs[at]
    return out


def repeated_windows(docs: DataFrame, parts: int, width: int = WINDOW) -> DataFrame:
    """(key, mark, bits): the windows of each document that also start in a smaller one."""
    return ask(docs, lambda d, o: window_keys(d, o, width), parts, _earlier)


def dedup_windows(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", width: int = WINDOW, keep_text: bool = False) -> DataFrame:
    """One row per document: doc_id, n_words, n_removed, kept_sha256 (and kept_text).

    A word goes if a window of `width` words covers it whose word sequence also starts in a document
    with a smaller doc_id, judged on the input. Null and empty texts have no words. A null doc_id orders after
    all others; rows of one doc_id do not remove each other's words. Repeated rows each return their
    own row. Windows are told apart by 64 hash bits and verified by 16 bits of an independent hash.
    """
    spark = docs.sparkSession
    rows = keyed(docs, doc_id, text)
    parts = parts_for(spark, text_bytes(docs, text), 12 << 20)
    found = table(repeated_windows(rows, parts, width).dropDuplicates(["key", "mark"]), "windows")
    schema = pa.schema([("key", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept_sha256", pa.string()), *([("kept_text", pa.string())] if keep_text else [])])

    def cut(batches):
        for b in batches:
            key, bits = b.column(0).to_pylist(), b.column(2).to_pylist()
            data, offsets = text_buffers(b.column(1))
            out = []
            for lo, hi in chunks(offsets):
                part = data[offsets[lo] : offsets[hi]]
                own = offsets[lo : hi + 1] - offsets[lo]
                w = Words(part, own)
                count, keys, _ = window_keys(part, own, width)
                start = np.cumsum(count) - count
                raw = part.tobytes()
                for i in range(hi - lo):
                    words = raw[own[i] : own[i + 1]].split()
                    gone = 0
                    if bits[lo + i] is not None:
                        hit = in_place(bits[lo + i], keys[start[i] : start[i] + count[i]], parts)
                        step = np.zeros(len(words) + 1, np.int64)
                        at = np.flatnonzero(hit)
                        step[at] += 1
                        np.subtract.at(step, at + width, 1)
                        stays = np.cumsum(step[:-1]) == 0
                        gone = int(len(words) - stays.sum())
                        words_kept = [x for x, s in zip(words, stays.tolist(), strict=True) if s]
                    else:
                        words_kept = words
                    kept = b" ".join(words_kept)
                    out.append((key[lo + i], len(words), gone, hashlib.sha256(kept).hexdigest(), *([kept.decode("utf-8", "replace")] if keep_text else [])))
                del w
            yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True) if out else [[]] * len(schema), schema, strict=True)], schema=schema)

    kinds = "key long, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * keep_text
    joined = rows.join(found, ["key", "mark"], "left").select("key", "text", "bits")
    return joined.mapInArrow(tidy(cut), kinds).withColumn("key", real_id("key")).withColumnRenamed("key", doc_id)


class FingerprintIndex:
    """The same index kept on storage: each append joins a batch with the runs of its hash part.

    Runs are rows (part, level, keys, checks, docs) of a Parquet table under `path`, one generation a folder. An append writes a
    whole new generation and drops the old one once that is complete; a lost job leaves the last one intact. Another object with the same path
    goes on from the last complete generation. Batches may come in any order of ids: an owner is the smallest document so far.
    """

    def __init__(self, spark: SparkSession, path: str, parts: int = 64, width: int = WINDOW):
        self.spark, self.path, self.parts, self.width = spark, path.rstrip("/"), parts, width

    def _generations(self) -> list[int]:
        """Numbers of the complete generations on storage."""
        jvm = self.spark.sparkContext._jvm.org.apache.hadoop.fs
        fs = jvm.Path(self.path).getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        done = fs.globStatus(jvm.Path(f"{self.path}/g*/_SUCCESS")) or []
        return sorted(int(x.getPath().getParent().getName()[1:]) for x in done)

    def _drop(self, generation: int) -> None:
        jvm = self.spark.sparkContext._jvm.org.apache.hadoop.fs
        path = jvm.Path(f"{self.path}/g{generation}")
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)

    def append(self, docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
        """(doc_id, window, owner): windows of the batch that a smaller document of history or batch has."""
        parts, width = self.parts, self.width
        schema = pa.schema([("part", pa.int64()), ("level", pa.int64()), ("keys", pa.binary()), ("checks", pa.binary()), ("docs", pa.binary()), ("at", pa.binary())])
        kinds = "part long, level long, keys binary, checks binary, docs binary, at binary"

        def send(batches):
            from worldjoin.llm.exchange import as_batch, part_of

            for b in batches:
                key = b.column(0).to_numpy(zero_copy_only=False)
                data, offsets = text_buffers(b.column(1))
                for lo, hi in chunks(offsets):
                    count, keys, checks = window_keys(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], width)
                    doc = np.repeat(key[lo:hi], count)
                    at = np.arange(len(keys)) - np.repeat(np.cumsum(count) - count, count)
                    part = part_of(keys, parts)
                    order = np.argsort(part, kind="stable")
                    cuts = group_starts(part[order])
                    yield as_batch([(int(part[s[0]]), -1, keys[s].tobytes(), checks[s].tobytes(), doc[s].tobytes(), at[s].tobytes()) for s in np.split(order, cuts[1:]) if len(s)], schema)

        def merge(t: pa.Table) -> pa.Table:
            rows = sorted(t.to_pylist(), key=lambda r: -r["level"])
            view = lambda r: (np.frombuffer(r["keys"], U), np.frombuffer(r["checks"], np.uint16), np.frombuffer(r["docs"], np.int64))
            index = FingerprintRuns([view(r) for r in rows if r["level"] >= 0])
            new = [r for r in rows if r["level"] < 0]
            out = []
            if new:
                k, c, d = (np.concatenate(x) for x in zip(*map(view, new), strict=True))
                at = np.concatenate([np.frombuffer(r["at"], np.int64) for r in new])
                owner = index.add(k, c, d)
                hit = owner < d
                out.append((rows[0]["part"], -1, owner[hit].tobytes(), b"", d[hit].tobytes(), at[hit].tobytes()))
            top = len(index.runs)
            out += [(rows[0]["part"], top - i, *(x.tobytes() for x in run), b"") for i, run in enumerate(index.runs)]
            return pa.Table.from_arrays([pa.array(x, f.type) for x, f in zip(zip(*out, strict=True), schema, strict=True)], schema=schema)

        batch = keyed(docs, doc_id, text).select("key", "text").mapInArrow(tidy(send), kinds)
        old = self._generations()
        if old:
            batch = batch.unionByName(self.spark.read.schema(kinds).parquet(f"{self.path}/g{old[-1]}").where("level >= 0"))
        new = old[-1] + 1 if old else 1
        target = f"{self.path}/g{new}"
        batch.groupBy("part").applyInArrow(tidy_group(merge), kinds).write.mode("overwrite").parquet(target)

        def unpack(batches):
            for b in batches:
                for r in b.to_pylist():
                    yield pa.RecordBatch.from_pydict({"key": np.frombuffer(r["docs"], np.int64), "window": np.frombuffer(r["at"], np.int64), "owner": np.frombuffer(r["keys"], np.int64)})

        told = self.spark.read.schema(kinds).parquet(target).where("level < 0").mapInArrow(tidy(unpack), "key long, window long, owner long")
        told = table(told, "owners")  # on its own, so that it outlives the generation
        for generation in old:
            self._drop(generation)
        return told.withColumn("key", real_id("key")).withColumnRenamed("key", doc_id)


def op7_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_windows(read(spark, sf_dir, "documents"))
