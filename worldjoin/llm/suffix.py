"""Operator 8: removal of long byte matches with earlier documents, by run-length indexes of repeated phrases."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from worldjoin.llm.bytesops import BYTE_ROLL, BYTE_VALUE, U, chunks, group_starts, ranges, text_buffers
from worldjoin.llm.common import body, keyed, order_key, read, real_id, text_bytes, tidy, tidy_group
from worldjoin.llm.exchange import OWN, as_batch, ask, in_place, part_of
from worldjoin.llm.runindex import match_owners
from worldjoin.runtime import drop, parts_for, table

DEPTH = 50
#: Bytes of an anchor: every DEPTH-byte window holds DEPTH - GRAM + 1 of them and is filed under the one of least hash.
GRAM = 28
#: Bytes of text a block of phrases comes from.
BLOCK = 4 << 20
#: Bytes in one index.
INDEX_BYTES = 1 << 20
#: Blocks with an anchor beyond which its windows are filed one by one, so that no anchor's group grows without bound.
HOT = 256
_BLOBS = ("a", "b", "c", "d", "e")
_SENT = pa.schema([("part", pa.int64()), ("block", pa.int64()), *((n, pa.binary()) for n in _BLOBS)])
_KINDS = "part long, block long, " + ", ".join(f"{n} binary" for n in _BLOBS)


def anchors(data: np.ndarray, offsets: np.ndarray, depth: int, gram: int):
    """(count by row, hash, first window, windows) of every anchor occurrence: the windows filed under it are consecutive."""
    rows = len(offsets) - 1
    n = len(data) - depth + 1
    none = np.zeros(0, np.int64)
    if n <= 0:
        return np.zeros(rows, np.int64), np.zeros(0, U), none, none
    g = BYTE_ROLL.windows(BYTE_VALUE[data], gram)
    v = (g & U(0xFFFFFFFF00000000)) | np.arange(len(g), dtype=U)
    span, width = depth - gram + 1, 1
    low = v
    while 2 * width <= span:
        low = np.minimum(low[:-width], low[width:])
        width *= 2
    low = np.minimum(low[:n], low[span - width : span - width + n])
    place = (low & U(0xFFFFFFFF)).astype(np.int64)
    size = np.diff(offsets)
    valid = np.zeros(len(data) + 1, np.int32)
    full = np.flatnonzero(size >= depth)
    np.add.at(valid, offsets[full], 1)
    np.add.at(valid, offsets[full + 1] - depth + 1, -1)
    window = np.flatnonzero(np.cumsum(valid)[:n] > 0)
    at = place[window]
    head = np.flatnonzero(np.concatenate([[True], (at[1:] != at[:-1])])) if len(at) else none
    first, count = window[head], np.diff(np.append(head, len(window)))
    row = np.searchsorted(offsets, first, "right") - 1
    return np.bincount(row, minlength=rows), g[at[head]], first, count


def _repeated(keys, checks, docs, several) -> np.ndarray:
    """1: in more than one document; 2: in more than HOT blocks."""
    order = np.argsort(keys, kind="stable")
    head = group_starts(keys[order])
    size = np.diff(np.append(head, len(order)))
    level = np.where(size > HOT, 2, (size > 1) | np.logical_or.reduceat(several[order], head))
    out = np.empty(len(keys), np.int64)
    out[order] = np.repeat(level, size)
    return out


def _join(blobs: list[np.ndarray]) -> bytes:
    return np.concatenate(blobs).tobytes() if blobs else b""


def _cut_bytes(data: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
    return data[np.repeat(start, size) + ranges(size)]


def _phrase_rows(block: int, docs: list, parts: int) -> list[tuple]:
    """Rows of one block: its occurrences (part OWN), and its distinct phrases for each part.

    docs: chunks of (key, mark, data, doc of occurrence, start in data, start in document, windows, bytes, filing hash).
    """
    key, mark = (np.concatenate([c[i] for c in docs]) for i in (0, 1))
    shift = np.cumsum([0, *(len(c[0]) for c in docs)])[:-1]
    doc = np.concatenate([c[3] + s for c, s in zip(docs, shift, strict=True)])
    place = np.concatenate([c[5] for c in docs])
    windows, size, filed = (np.concatenate([c[i] for c in docs]) for i in (6, 7, 8))
    content = np.concatenate([BYTE_ROLL.spans(BYTE_ROLL.prefix(BYTE_VALUE[c[2]]), c[4], c[4] + c[7]) for c in docs])
    text = np.concatenate([_cut_bytes(c[2], c[4], c[7]) for c in docs])
    begin = np.cumsum(size) - size
    part = part_of(filed, parts)
    order = np.lexsort((key[doc], size, content, filed, part))
    f, c, z = filed[order], content[order], size[order]
    new = np.ones(len(order), bool)
    new[1:] = (f[1:] != f[:-1]) | (c[1:] != c[:-1]) | (z[1:] != z[:-1])
    phrase = np.empty(len(order), np.int64)
    phrase[order] = np.cumsum(new) - 1
    one = order[new]  # of each phrase, the occurrence in its smallest document
    out = [(OWN, block, np.concatenate([key, mark]).tobytes(), phrase.astype(np.uint32).tobytes(), doc.astype(np.uint32).tobytes(), place.astype(np.uint32).tobytes(), windows.astype(np.uint8).tobytes())]
    for at in np.split(one, group_starts(part[one])[1:]) if len(one) else []:
        out.append((int(part[at[0]]), block, filed[at].tobytes(), size[at].astype(np.uint8).tobytes(), _cut_bytes(text, begin[at], size[at]).tobytes(), key[doc[at]].tobytes(), b""))
    return out


def _owners(filed: np.ndarray, strings: list[bytes], owner: np.ndarray, depth: int) -> list[np.ndarray]:
    """For each phrase, the smallest owner of each of its windows, or of all if there is only one. Windows are only shared by phrases filed alike."""
    out: list = [None] * len(strings)
    order = np.argsort(filed, kind="stable")
    batch, size = [], 0

    def index(members: list[int]) -> None:
        for i, o in zip(members, match_owners([strings[i] for i in members], owner[members], depth), strict=True):
            out[i] = o if (o != o[0]).any() else o[:1]

    for group in np.split(order, group_starts(filed[order])[1:]) if len(order) else []:
        group = group.tolist()
        if len(group) == 1:  # the phrase is the only one: its own owner has all its windows
            out[group[0]] = owner[group[0] : group[0] + 1]
            continue
        own = sum(len(strings[i]) + 1 for i in group)
        if own > INDEX_BYTES:  # window by window, in batches of like hash
            cut = [(i, j, strings[i][j : j + depth]) for i in group for j in range(len(strings[i]) - depth + 1)]
            slots = -(-len(cut) * (depth + 1) // INDEX_BYTES)
            lots: list[list] = [[] for _ in range(slots)]
            for x in cut:
                lots[hash(x[2]) % slots].append(x)
            for i in group:
                out[i] = np.empty(len(strings[i]) - depth + 1, np.int64)
            for lot in lots:
                texts = sorted({x[2] for x in lot})
                number = {t: k for k, t in enumerate(texts)}
                least = np.full(len(texts), np.iinfo(np.int64).max)
                for i, _, t in lot:
                    least[number[t]] = min(least[number[t]], owner[i])
                for k in range(0, len(texts), INDEX_BYTES // (depth + 1)):
                    least[k : k + INDEX_BYTES // (depth + 1)] = [o[0] for o in match_owners(texts[k : k + INDEX_BYTES // (depth + 1)], least[k : k + INDEX_BYTES // (depth + 1)], depth)]
                for i, j, t in lot:
                    out[i][j] = least[number[t]]
            continue
        if size + own > INDEX_BYTES:
            index(batch)
            batch, size = [], 0
        batch += group
        size += own
    if batch:
        index(batch)
    return out


def repeated_spans(docs: DataFrame, parts: int, depth: int = DEPTH, gram: int = GRAM) -> DataFrame:
    """(key, mark, spans): merged byte ranges, as packed int64 pairs, covered by windows that also start in a smaller document.

    1. Anchors of all documents are asked for in hash parts: which occur in more than one document.
    2. The phrases (bytes of the windows filed under one anchor occurrence) of repeated anchors go to the part of their anchor,
       once for each block. There a run-length index of the part's phrases streams their matching statistics and names for
       each window the smallest document.
    3. Blocks compare with their own occurrences' documents.
    """

    def anchor_keys(data, offsets):
        count, keys, _, _ = anchors(data, offsets, depth, gram)
        return count, keys, np.zeros(len(keys), np.uint16)

    found = table(ask(docs, anchor_keys, parts, _repeated, planes=2).dropDuplicates(["key", "mark"]), "anchors")

    def send(batches):
        task = TaskContext.get().partitionId() << 24
        seq, held, size = 0, [], 0

        def flush():
            nonlocal seq, held, size
            rows = _phrase_rows(task | seq, held, parts)
            seq, held, size = seq + 1, [], 0
            return as_batch(rows, _SENT)

        for b in batches:
            key, mark = (b.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            bits = b.column(3).to_pylist()
            data, offsets = text_buffers(b.column(2))
            for lo, hi in chunks(offsets):
                part, own = data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
                count, keys, first, windows = anchors(part, own, depth, gram)
                cut = np.cumsum(count) - count
                level = np.zeros((2, len(keys)), bool)
                for i in range(hi - lo):
                    level[:, cut[i] : cut[i] + count[i]] = in_place(bits[lo + i], keys[cut[i] : cut[i] + count[i]], parts, 2)
                doc = np.repeat(np.arange(hi - lo), count)
                plain, hot = np.flatnonzero(level[0] & ~level[1]), np.flatnonzero(level[1])
                each = np.repeat(hot, windows[hot])
                start = np.concatenate([first[plain], first[each] + ranges(windows[hot])])
                n = np.concatenate([windows[plain], np.ones(len(each), np.int64)])
                alone = BYTE_ROLL.spans(BYTE_ROLL.prefix(BYTE_VALUE[part]), start[len(plain) :], start[len(plain) :] + depth)
                filed = np.concatenate([keys[plain], alone])
                d = np.concatenate([doc[plain], doc[each]])
                held.append((key[lo:hi], mark[lo:hi], part, d, start, start - own[d], n, n + depth - 1, filed))
                size += int(own[-1])
                if size >= BLOCK:
                    yield flush()
        if held:
            yield flush()

    def reply(t: pa.Table) -> pa.Table:
        t = t.select(_SENT.names)
        rows = t.to_pylist()
        if rows[0]["part"] == OWN:
            return t.cast(_SENT)
        filed = np.concatenate([np.frombuffer(r["a"], U) for r in rows])
        sizes = [np.frombuffer(r["b"], np.uint8).astype(np.int64) for r in rows]
        owner = np.concatenate([np.frombuffer(r["d"], np.int64) for r in rows])
        strings = []
        for r, z in zip(rows, sizes, strict=True):
            ends = np.cumsum(z).tolist()
            strings += [r["c"][e - s : e] for e, s in zip(ends, z.tolist(), strict=True)]
        # equal phrases of several blocks are one
        number: dict[tuple, int] = {}
        which = np.array([number.setdefault(k, len(number)) for k in zip(filed.tolist(), strings, strict=True)], np.int64)
        least = np.full(len(number), np.iinfo(np.int64).max)
        np.minimum.at(least, which, owner)
        told = _owners(np.array([k[0] for k in number], U), [k[1] for k in number], least, depth)
        out, lo = [], 0
        for r, z in zip(rows, sizes, strict=True):
            lists = [told[i] for i in which[lo : lo + len(z)].tolist()]
            lo += len(z)
            out.append((r["part"], r["block"], np.array([len(x) for x in lists], np.uint8).tobytes(), _join(lists), b"", b"", b""))
        return pa.Table.from_batches([as_batch(out, _SENT)])

    def settle(t: pa.Table) -> pa.Table:
        rows = sorted(t.select(_SENT.names).to_pylist(), key=lambda r: r["part"])
        home, rest = rows[0], rows[1:]
        both = np.frombuffer(home["a"], np.int64)
        key, mark = both[: len(both) // 2], both[len(both) // 2 :]
        phrase, doc, place = (np.frombuffer(home[k], np.uint32).astype(np.int64) for k in "bcd")
        windows = np.frombuffer(home["e"], np.uint8).astype(np.int64)
        size = np.concatenate([np.frombuffer(r["a"], np.uint8) for r in rest]).astype(np.int64) if rest else np.zeros(0, np.int64)
        value = np.concatenate([np.frombuffer(r["b"], np.int64) for r in rest]) if rest else np.zeros(0, np.int64)
        begin = np.cumsum(size) - size
        j = ranges(windows)
        o = np.repeat(np.arange(len(windows)), windows)
        owner = value[begin[phrase[o]] + np.where(size[phrase[o]] == 1, 0, j)]
        gone = owner < key[doc[o]]
        d, s = doc[o[gone]], place[o[gone]] + j[gone]
        order = np.lexsort((s, d))
        d, s = d[order], s[order]
        new = np.ones(len(d), bool)
        new[1:] = (d[1:] != d[:-1]) | (s[1:] > s[:-1] + depth)
        head = np.flatnonzero(new)
        last = np.append(head[1:], len(d)) - 1
        if not len(head):
            return pa.table({"key": pa.array([], pa.int64()), "mark": pa.array([], pa.int64()), "spans": pa.array([], pa.binary())})
        pairs = np.stack([s[head], s[last] + depth], 1)
        docs_ = d[head]
        cuts = group_starts(docs_)
        packed = [x.tobytes() for x in np.split(pairs, cuts[1:])]
        return pa.table({"key": pa.array(key[docs_[cuts]], pa.int64()), "mark": pa.array(mark[docs_[cuts]], pa.int64()), "spans": pa.array(packed, pa.binary())})

    sent = docs.join(found, ["key", "mark"]).select("key", "mark", "text", "bits").mapInArrow(tidy(send), _KINDS)
    to = F.when(F.col("part") == OWN, -1 - F.col("block")).otherwise(F.col("part")).alias("to")
    spans = sent.groupBy(to).applyInArrow(tidy_group(reply), _KINDS).groupBy("block").applyInArrow(tidy_group(settle), "key long, mark long, spans binary")
    out = table(spans.dropDuplicates(["key", "mark"]), "spans")
    drop(found)
    return out


def _whole(text: bytes, spans: np.ndarray) -> np.ndarray:
    """Spans drawn in to whole characters."""
    out = []
    for a, b in spans.tolist():
        while a < b and text[a] & 0xC0 == 0x80:
            a += 1
        while b > a and b < len(text) and text[b] & 0xC0 == 0x80:
            b -= 1
        if a < b:
            out.append((a, b))
    return np.array(out, np.int64).reshape(-1, 2)


def _spans_of(docs: DataFrame, doc_id: str, text: str, depth: int, gram: int) -> DataFrame:
    return repeated_spans(keyed(docs, doc_id, text), parts_for(docs.sparkSession, text_bytes(docs, text), 12 << 20), depth, gram)


def _pieces(raw: bytes, pairs: np.ndarray) -> bytes:
    at, kept = 0, []
    for s, e in pairs.tolist():
        kept.append(raw[at:s])
        at = e
    return b"".join([*kept, raw[at:]])


def _pairs(spans: bytes | None) -> np.ndarray:
    return np.frombuffer(spans, np.int64).reshape(-1, 2) if spans else np.zeros((0, 2), np.int64)


def dedup_bytes(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", depth: int = DEPTH, gram: int = GRAM) -> DataFrame:
    """One row per document: doc_id, n_bytes, n_removed, n_spans, kept_sha256.

    A byte goes if a depth-byte string covers it that also starts in a document with a smaller doc_id, judged on the input;
    matches never cross documents. Null texts are empty. A null doc_id orders after all others; rows of one
    doc_id do not remove each other's bytes. Repeated rows each return their own row.
    """
    schema = pa.schema([("key", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept_sha256", pa.string())])

    def cut(batches):
        for b in batches:
            key, found = b.column(0).to_pylist(), b.column(2).to_pylist()
            data, offsets = text_buffers(b.column(1))
            for lo, hi in chunks(offsets):
                out = []
                for i in range(lo, hi):
                    raw, pairs = data[offsets[i] : offsets[i + 1]].tobytes(), _pairs(found[i])
                    kept = _pieces(raw, pairs)
                    out.append((key[i], len(raw), len(raw) - len(kept), len(pairs), hashlib.sha256(kept).hexdigest()))
                yield as_batch(out, schema)

    spans = _spans_of(docs, doc_id, text, depth, gram)
    rows = keyed(docs, doc_id, text).join(spans, ["key", "mark"], "left").select("key", "text", "spans")
    out = rows.mapInArrow(tidy(cut), "key long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
    return out.withColumn("key", real_id("key")).withColumnRenamed("key", doc_id)


def without_repeats(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", depth: int = DEPTH, gram: int = GRAM) -> DataFrame:
    """docs, all columns, with `text` less what dedup_bytes removes, drawn in to whole characters; null texts stay null."""
    names = docs.columns
    spans = _spans_of(docs, doc_id, text, depth, gram).select(F.col("key").alias("__wj_key"), F.col("mark").alias("__wj_mark"), F.col("spans").alias("__wj_spans"))
    rows = docs.select("*", order_key(doc_id).alias("__wj_key"), F.xxhash64(body(text)).alias("__wj_mark"))
    rows = rows.join(spans, ["__wj_key", "__wj_mark"], "left").select(*[F.col(f"`{c}`") for c in names], "__wj_spans")
    at = names.index(text)

    def cut(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 512):
                part = b.slice(lo, 512)
                texts = []
                for t, s in zip(part.column(at).to_pylist(), part.column(len(names)).to_pylist(), strict=True):
                    if s:
                        raw = t.encode()
                        t = _pieces(raw, _whole(raw, _pairs(s))).decode()
                    texts.append(t)
                columns = list(part.columns[:-1])
                columns[at] = pa.array(texts, pa.string())
                yield pa.RecordBatch.from_arrays(columns, names=names)

    return rows.mapInArrow(tidy(cut), docs.schema)


def op8_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dedup_bytes(read(spark, sf_dir, "documents"))
