"""A question about keys of documents, answered in hash parts and brought back to the documents.

Every document has a sequence of 64-bit keys (hashes of its windows or anchors). Blocks of documents
send their keys, packed, to hash parts; a part answers each with one bit; answers return to the block
and end as one bit per key of each document. Within a block a key is sent once, for its smallest
document; later occurrences in the same block are answered there. So a key that a third of all rows
hold costs one entry for each block, and no part ever holds more than that.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldjoin.llm.bytesops import U, chunks, group_starts, mix, ranges, text_buffers
from worldjoin.llm.common import tidy, tidy_group

#: Bytes of text in a block.
BLOCK = 6 << 20
_BLOBS = ("ordinals", "counts", "docs", "keys", "checks", "flags")
ROWS = "part long, block long, " + ", ".join(f"{n} binary" for n in _BLOBS)
_ROWS = pa.schema([("part", pa.int64()), ("block", pa.int64()), *((n, pa.binary()) for n in _BLOBS)])
OWN = -1  #: part of the row in which a block keeps what it knows itself


def part_of(keys: np.ndarray, parts: int) -> np.ndarray:
    """Part by hash bits that the key's own order does not use."""
    return (mix(keys ^ U(0x5851F42D4C957F2D)) % U(parts)).astype(np.int64)


def by_part(keys: np.ndarray, doc: np.ndarray, parts: int) -> np.ndarray:
    """The order of a document's bits: by part, then by position."""
    return np.lexsort((part_of(keys, parts), doc))


def _pack(part: int, block: int, *blobs) -> tuple:
    blobs = [x if isinstance(x, bytes) else x.tobytes() for x in blobs]
    return (part, block, *blobs, *[b""] * (len(_BLOBS) - len(blobs)))


def as_batch(rows: list[tuple], schema: pa.Schema = _ROWS) -> pa.RecordBatch:
    columns = zip(*rows, strict=True) if rows else [[]] * len(schema)
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema, strict=True)], schema=schema)


def _block_rows(block: int, key, mark, count, keys, checks, parts: int, planes: int) -> list[tuple]:
    """The rows a block sends: its own, and one for each part it asks."""
    doc = np.repeat(np.arange(len(key)), count)
    canon = by_part(keys, doc, parts)
    keys, checks = keys[canon], checks[canon]  # doc is the same in this order
    part, n = part_of(keys, parts), len(keys)
    order = np.lexsort((np.arange(n), key[doc], checks, keys))
    first = np.ones(n, bool)
    first[1:] = (keys[order][1:] != keys[order][:-1]) | (checks[order][1:] != checks[order][:-1])
    group, heads = np.cumsum(first) - 1, order[first]
    head_of = np.empty(n, np.int64)
    head_of[order] = heads[group]
    beaten = key[doc] > key[doc[head_of]]
    several = np.zeros(n, bool)
    several[head_of[beaten]] = True
    is_head = head_of == np.arange(n)
    tie = np.flatnonzero(~is_head & (~beaten | (planes > 1)))  # takes the head's answer; of one plane, only in the head's own document
    own = [_pack(OWN, block, np.concatenate([key, mark]), count.astype(np.int64), np.packbits(is_head), tie.astype(np.int64), head_of[tie], np.packbits(beaten))]
    sent = np.flatnonzero(is_head)
    sent = sent[np.argsort(part[sent], kind="stable")]
    for at in np.split(sent, group_starts(part[sent])[1:]) if n else []:
        run = group_starts(doc[at])
        size = np.diff(np.append(run, len(at)))
        own.append(_pack(int(part[at[0]]), block, doc[at[run]].astype(np.uint32), size.astype(np.uint32), key[doc[at[run]]], keys[at], checks[at], np.packbits(several[at])))
    return own


def _bits(raw: bytes, n: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(raw, np.uint8), count=n).astype(bool)


def _planes(raw: bytes, n: int, planes: int) -> np.ndarray:
    """(planes, n) from planes packed one after the other."""
    size = -(-n // 8)
    return np.stack([_bits(raw[k * size : (k + 1) * size], n) for k in range(planes)])


def ask(docs: DataFrame, keys_of: Callable, parts: int, answer: Callable, planes: int = 1) -> DataFrame:
    """(key, mark, bits) of every document with at least one bit set: a bit for each key, in the order of `by_part`.

    docs: (key, mark, text). keys_of(bytes, offsets) -> (count by row, keys, 16-bit checks).
    answer(keys, checks, document keys, several) -> bool by entry (with two planes 0, 1 or 2: the second plane
    is set for 2), given the entries of one part (whole groups
    of equal keys, one entry for a block); `several`: the block has the key in more than one document.
    A key that a smaller document of the same block also has is settled in the block: its bit is set.
    """

    def send(batches):
        task = TaskContext.get().partitionId() << 24
        seq, held, size = 0, [], 0

        def flush():
            nonlocal seq, held, size
            rows = _block_rows(task | seq, *(np.concatenate(x) for x in zip(*held, strict=True)), parts, planes)
            seq, held, size = seq + 1, [], 0
            return as_batch(rows)

        for b in batches:
            key, mark = (b.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            data, offsets = text_buffers(b.column(2))
            for lo, hi in chunks(offsets):
                count, keys, checks = keys_of(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
                held.append((key[lo:hi], mark[lo:hi], count, keys, checks))
                size += int(offsets[hi] - offsets[lo])
                if size >= BLOCK:
                    yield flush()
        if held:
            yield flush()

    def reply(t: pa.Table) -> pa.Table:
        t = t.select(_ROWS.names)
        rows = t.to_pylist()
        if rows[0]["part"] == OWN:
            return t.cast(_ROWS)
        keys = [np.frombuffer(r["keys"], U) for r in rows]
        size = [len(k) for k in keys]
        doc = np.concatenate([np.repeat(np.frombuffer(r["docs"], np.int64), np.frombuffer(r["counts"], np.uint32)) for r in rows])
        checks = np.concatenate([np.frombuffer(r["checks"], np.uint16) for r in rows])
        several = np.concatenate([_bits(r["flags"], n) for r, n in zip(rows, size, strict=True)])
        told = np.split(answer(np.concatenate(keys), checks, doc, several), np.cumsum(size)[:-1])
        out = [_pack(r["part"], r["block"], r["ordinals"], r["counts"], b"", b"", b"", b"".join(np.packbits(x > k).tobytes() for k in range(planes))) for r, x in zip(rows, told, strict=True)]
        return pa.Table.from_batches([as_batch(out)])

    def settle(t: pa.Table) -> pa.Table:
        rows = t.select(["part", *_BLOBS]).to_pylist()
        home = next(r for r in rows if r["part"] == OWN)
        rest = [r for r in rows if r["part"] != OWN]
        both, count = np.frombuffer(home["ordinals"], np.int64), np.frombuffer(home["counts"], np.int64)
        key, mark, n = both[: len(both) // 2], both[len(both) // 2 :], int(count.sum())
        is_head, beaten = _bits(home["docs"], n), _bits(home["flags"], n)
        value = np.zeros((planes, n), bool)
        if rest:
            ordinal = [np.frombuffer(r["ordinals"], np.uint32).astype(np.int64) for r in rest]
            sizes = [np.frombuffer(r["counts"], np.uint32).astype(np.int64) for r in rest]
            size = np.concatenate(sizes)
            part = np.repeat([r["part"] for r in rest], [len(o) for o in ordinal])
            order = np.lexsort((part, np.concatenate(ordinal)))
            at = (np.cumsum(size) - size)[order]
            at = np.repeat(at, size[order]) + ranges(size[order])
            told = [_planes(r["flags"], int(c.sum()), planes) for r, c in zip(rest, sizes, strict=True)]
            value[:, is_head] = np.concatenate(told, axis=1)[:, at]
        tie, head = np.frombuffer(home["keys"], np.int64), np.frombuffer(home["checks"], np.int64)
        value[:, tie] = value[:, head]
        value[0] |= beaten
        set_ = value[0]
        cut = np.concatenate([[0], np.cumsum(count)])
        some = np.flatnonzero(np.diff(np.concatenate([[0], np.cumsum(set_)])[cut]) > 0)
        packed = [b"".join(np.packbits(v[cut[i] : cut[i + 1]]).tobytes() for v in value) for i in some]
        return pa.table({"key": pa.array(key[some], pa.int64()), "mark": pa.array(mark[some], pa.int64()), "bits": pa.array(packed, pa.binary())})

    sent = docs.select("key", "mark", "text").mapInArrow(tidy(send), ROWS)
    to = F.when(F.col("part") == OWN, -1 - F.col("block")).otherwise(F.col("part")).alias("to")
    return sent.groupBy(to).applyInArrow(tidy_group(reply), ROWS).groupBy("block").applyInArrow(tidy_group(settle), "key long, mark long, bits binary")


def in_place(bits: bytes, keys: np.ndarray, parts: int, planes: int = 1) -> np.ndarray:
    """The bits of one document by position of its keys: (keys,), or (planes, keys)."""
    out = np.zeros((planes, len(keys)), bool)
    out[:, by_part(keys, np.zeros(len(keys), np.int8), parts)] = _planes(bits, len(keys), planes)
    return out[0] if planes == 1 else out
