"""Operator 6: the n-gram Jaccard join by T-occurrence search over inverted lists (DivideSkip)."""

from __future__ import annotations

import heapq
from bisect import bisect_left
from collections.abc import Iterator
from functools import reduce
from itertools import groupby
from math import log2

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from worldjoin.llm.bytesops import U, WORD_ROLL, Words, chunks, group_starts, mix, text_buffers
from worldjoin.llm.common import keyed, read, real_id, text_bytes, tidy, tidy_group
from worldjoin.llm.exchange import as_batch, part_of
from worldjoin.operators.components import connected
from worldjoin.runtime import drop, parts_for, table

#: Distinct sets of one search task; a larger group is searched block against block.
GROUP = 1024
#: Weight of a probe against a merge step: need / (PROBE * log2(longest list) + 1) lists are long. Sets that link soon need few probes.
PROBE = 0.001
#: Documents looked at for common shingles, and how many of them must have one.
SAMPLE, COMMON, MOST_COMMON = 4000, 8, 200_000
#: Bytes of text whose signatures a task sends together.
TOGETHER = 2 << 20
#: Waves that signatures are sent in, and how many parts there must be for that.
WAVES, WAVED = 3, 24
#: Bytes of sets that a wave of block pairs sends at most, unless the texts are larger: a set is sent once for each block that it meets.
SENT = 256 << 20
INFO, EDGE = -1, -2
_SENT = pa.schema([("part", pa.int64()), ("bucket", pa.int64()), ("sigs", pa.binary()), ("docs", pa.binary()), ("ns", pa.binary())])


def shingle_sets(data: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, hash), sorted and distinct: each row's set of word shingles; a row of fewer words has its whole sequence as the only one."""
    w = Words(data, offsets, lower=True)
    h = WORD_ROLL.windows(w.hash, width)
    row = w.row[: len(h)]
    inside = row == w.row[width - 1 :] if len(h) else np.zeros(0, bool)
    row, h = row[inside], h[inside]
    short = np.flatnonzero((w.count > 0) & (w.count < width))
    if len(short):
        p = WORD_ROLL.prefix(w.hash)
        whole = WORD_ROLL.spans(p, w.first[short], w.first[short + 1]) + w.count[short].astype(U)
        row, h = np.concatenate([row, short]), np.concatenate([h, whole])
    order = np.lexsort((h, row))
    row, h = row[order], h[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
    return row[new], h[new]


def size_class(n: np.ndarray, least: int) -> np.ndarray:
    """Geometric class of a set size: linked sets are in the same or in neighbouring classes."""
    return np.floor(np.log(np.maximum(n, 1)) / np.log(100 / least) + 1e-9).astype(np.int64)


def class_groups(q: np.ndarray, least: int) -> tuple[np.ndarray, np.ndarray]:
    """(groups, slack) of each class. Two linked sets of classes q and q + 1 differ in at most d shingles, so of
    d // 2 + 1 + slack groups of the hash space at least slack + 1 differ in one shingle or none."""
    top = np.exp((q + 1) * np.log(100 / least)) + 1
    union_loss = (100 - least) / (100 + least)
    differ = np.floor(union_loss * top * (1 + 100 / least) + 1e-6).astype(np.int64)
    slack = np.where(differ > 1, differ // 8 + 1, 0)
    return differ // 2 + 1 + slack, slack


def common_shingles(docs: DataFrame, width: int) -> np.ndarray:
    """Shingles that at least COMMON of about SAMPLE documents, taken by hash of their key, have, counted in tasks; the MOST_COMMON most
    frequent of them. Any set of shingles would do for exact results: it only decides how well signatures tell documents apart."""
    rate = min(1.0, SAMPLE / max(docs.count(), 1))
    below = min(2**63 - 1, int(rate * 2**64) - 2**63)

    def count(batches):
        for b in batches:
            data, offsets = text_buffers(b.column(0))
            for lo, hi in chunks(offsets):
                every, n = np.unique(shingle_sets(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], width)[1], return_counts=True)
                yield pa.RecordBatch.from_pydict({"shingle": pa.array(every.view(np.int64)), "n": pa.array(n.astype(np.int64))})

    chosen = docs.where(F.xxhash64("key", F.lit(17)) <= below).select("text")
    total = chosen.mapInArrow(tidy(count), "shingle long, n long").groupBy("shingle").agg(F.sum("n").alias("n")).where(F.col("n") >= COMMON)
    top = total.orderBy(F.desc("n"), "shingle").limit(MOST_COMMON).select("shingle").collect()
    return np.sort(np.array([r.shingle for r in top], np.int64).view(U))


def signatures(row: np.ndarray, h: np.ndarray, rows: int, least: int, common: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, signature) of each set, without its common shingles if they are at most 65 % of it, and of all of it if they are at least 35 %.

    Leaving out the same shingles everywhere never adds a difference, and linked sets' shares of common ones are close enough
    that both give the one kind of signatures or both the other.
    """
    n = np.bincount(row, minlength=rows)
    is_common = common[np.minimum(np.searchsorted(common, h), len(common) - 1)] == h if len(common) else np.zeros(len(h), bool)
    share = np.bincount(row, is_common, minlength=rows) / np.maximum(n, 1)
    first = (share <= 0.65)[row] & ~is_common
    kinds = [_signatures(row[first], h[first], np.where(share <= 0.65, n, 0), least, 0)]
    second = (share >= 0.35)[row]
    kinds.append(_signatures(row[second], h[second], np.where(share >= 0.35, n, 0), least, 1))
    return tuple(np.concatenate(x) for x in zip(*kinds, strict=True))


def _signatures(row: np.ndarray, h: np.ndarray, n: np.ndarray, least: int, kind: int) -> tuple[np.ndarray, np.ndarray]:
    """Signatures of sets of full size n (0: none), under the set's own size class and the one below.

    A group is cut in three parts; each signature is the content of a group without one of its parts. Sets that differ in at most one
    shingle of a group agree without the part that has it. A signature without shingles says nothing and is left out,
    unless more groups than the slack have such ones: then only they might agree, and they count too.
    """
    rows = len(n)
    own = size_class(n, least)
    out_row, out = [], []
    for below in (0, 1):
        q = own - below
        groups, slack = class_groups(q, least)
        begin = np.concatenate([[0], np.cumsum(np.where(n > 0, groups, 0))])
        at = mix(h + q[row].astype(U))
        slot = begin[row] + (at % groups[row].astype(U)).astype(np.int64)  # one slot for each group of each set
        part = ((at >> U(40)) % U(3)).astype(np.int64)
        order = np.argsort(slot * 3 + part, kind="stable")
        cell = (slot * 3 + part)[order]
        head = group_starts(cell)
        content, count = np.zeros(3 * begin[-1], U), np.zeros(3 * begin[-1], np.int64)
        if len(head):
            content[cell[head]] = np.add.reduceat(mix(h[order] ^ U(0xC2B2AE3D27D4EB4F)), head)
            count[cell[head]] = np.diff(np.append(head, len(cell)))
        content, count = content.reshape(-1, 3), count.reshape(-1, 3)
        rest, left = content.sum(1, keepdims=True) - content, count.sum(1, keepdims=True) - count
        owner = np.repeat(np.arange(rows), np.diff(begin))
        weak = np.bincount(owner, (left == 0).any(1), minlength=rows)
        use = (left > 0) | (weak > slack)[owner][:, None]
        label = (q[owner].astype(U) << U(40)) + (U(kind) << U(62)) + (np.arange(begin[-1]) - begin[owner]).astype(U) * U(4)
        sig = mix(rest ^ mix(label[:, None] + np.arange(1, 4, dtype=U)))
        out_row.append(np.repeat(owner, 3)[use.ravel()])
        out.append(sig[use])
    return np.concatenate(out_row), np.concatenate(out)


def _star(sig: np.ndarray, doc: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Smallest document of each signature, and edges that connect what the signatures do, at most one for each document but
    the smallest of its component: (signatures, smallest, doc, to)."""
    order = np.lexsort((doc, sig))
    sig, doc = sig[order], doc[order]
    head = group_starts(sig)
    least = np.repeat(doc[head], np.diff(np.append(head, len(sig))))
    far = doc != least
    pairs = np.unique(np.stack([doc[far], least[far]], 1), axis=0) if far.any() else np.zeros((0, 2), np.int64)
    ids, at = np.unique(pairs, return_inverse=True)
    one = _Union(len(ids))
    for i, j in at.reshape(-1, 2).tolist():
        one.join(i, j)
    root = np.array([one.find(i) for i in range(len(ids))], np.int64)
    tied = np.flatnonzero(root != np.arange(len(ids)))
    return sig[head], doc[head], ids[tied], ids[root[tied]]


def _coarse(docs: DataFrame, width: int, least: int, parts: int, common: np.ndarray, wave: int = 0, waves: int = 1) -> DataFrame:
    """Rows (part, sigs, docs, ns): edges between documents that share a signature (part EDGE) whose part belongs to the wave, and, of wave 0,
    set sizes of all documents (part INFO)."""

    def ties(a: np.ndarray, b: np.ndarray) -> list[tuple]:
        """Edges by bucket of their larger document, where repeats from other parts meet them."""
        bucket = part_of(np.maximum(a, b).astype(U), parts)
        order = np.argsort(bucket, kind="stable")
        return [(EDGE, int(bucket[at[0]]), b"", a[at].tobytes(), b[at].tobytes()) for at in np.split(order, group_starts(bucket[order])[1:]) if len(at)]

    def send(batches):
        held, size = [], 0

        def flush():
            nonlocal held, size
            sig, doc = (np.concatenate(x) for x in zip(*held, strict=True))
            held, size = [], 0
            sig, doc, a, b = _star(sig, doc)
            out = ties(a, b)
            part = part_of(sig, parts)
            order = np.argsort(part, kind="stable")
            for at in np.split(order, group_starts(part[order])[1:]) if len(order) else []:
                out.append((int(part[at[0]]), 0, sig[at].tobytes(), doc[at].tobytes(), b""))
            return as_batch(out, _SENT)

        for b in batches:
            key = b.column(0).to_numpy(zero_copy_only=False)
            data, offsets = text_buffers(b.column(1))
            for lo, hi in chunks(offsets):
                row, h = shingle_sets(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], width)
                if wave == 0:
                    n = np.bincount(row, minlength=hi - lo)
                    yield as_batch([(INFO, 0, b"", key[lo:hi].tobytes(), n.astype(np.int64).tobytes())], _SENT)
                r, sig = signatures(row, h, hi - lo, least, common)
                if waves > 1:
                    mine = part_of(sig, parts) % waves == wave
                    r, sig = r[mine], sig[mine]
                held.append((sig, key[lo:hi][r]))
                size += int(offsets[hi] - offsets[lo])
                if size >= TOGETHER:
                    yield flush()
        if held:
            yield flush()

    def meet(t: pa.Table) -> pa.Table:
        t = t.select(_SENT.names)
        if t.column("part")[0].as_py() < 0:
            return t.cast(_SENT)
        # views of the packed values, so that a part is held once
        joined = lambda c, kind: np.concatenate([np.frombuffer(x.as_buffer(), kind) for x in t.column(c)])
        _, _, a, b = _star(joined("sigs", U), joined("docs", np.int64))
        return pa.Table.from_batches([as_batch(ties(a, b), _SENT)])

    kinds = "part long, bucket long, sigs binary, docs binary, ns binary"
    sent = docs.select("key", "text").mapInArrow(tidy(send), kinds)
    # sizes and ready edges pass through in many small groups
    to = F.when(F.col("part") < 0, -1 - F.pmod(F.xxhash64("docs"), F.lit(8 * parts))).otherwise(F.col("part")).alias("to")
    return sent.groupBy(to).applyInArrow(tidy_group(meet), kinds)


def _edges(coarse: DataFrame) -> DataFrame:
    """(src, dst): what the packed edges connect, each bucket's once."""

    def once(t: pa.Table) -> pa.Table:
        a, b = (np.concatenate([np.frombuffer(x, np.int64) for x in t.column(c).to_pylist()]) for c in ("docs", "ns"))
        pairs = np.unique(np.stack([a, b], 1), axis=0)
        return pa.table({"src": pairs[:, 0], "dst": pairs[:, 1]})

    return coarse.where(F.col("part") == EDGE).groupBy("bucket").applyInArrow(tidy_group(once), "src long, dst long")


def _unpacked(coarse: DataFrame, part: int, names: tuple[str, str]) -> DataFrame:
    def work(batches):
        for b in batches:
            for d, n in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                yield pa.RecordBatch.from_arrays([pa.array(np.frombuffer(d, np.int64)), pa.array(np.frombuffer(n, np.int64))], names=list(names))

    return coarse.where(F.col("part") == part).select("docs", "ns").mapInArrow(tidy(work), ", ".join(f"{n} long" for n in names))


class SkipIndex:
    """Inverted lists of a group's sets, searched one set after another."""

    def __init__(self, least: int):
        self.least, self.sets = least, []
        self.lists: dict[int, list[int]] = {}

    def add(self, s: np.ndarray) -> None:
        for x in s.tolist():
            self.lists.setdefault(x, []).append(len(self.sets))
        self.sets.append(s)

    def search(self, s: np.ndarray, settled) -> Iterator[int]:
        """Members whose overlap with s reaches the bound, the likeliest first; `settled(i)` says that a link to i would join
        nothing new, and is asked after the caller has taken what was found before.

        A partner has between least % and 100/least of the size, so the overlap needed is at least `need`. Lists are divided: the
        longest, at most need - 1 of them, are not merged. The short ones are merged with a heap, and what they hold often enough is
        probed in the long ones by binary search as far as it can still reach its own bound.
        """
        n, least = len(s), self.least
        need = -(-least * n // 100)  # overlap >= least/100 * union >= least/100 * n
        lists = sorted((x for x in map(self.lists.get, s.tolist()) if x), key=len)
        if len(lists) < need:
            return
        cut = len(lists) - min(need - 1, int(need / (PROBE * log2(len(lists[-1])) + 1)))
        short, long = lists[:cut], lists[cut:]
        needed_short = need - len(long)
        found = [(i, c) for i, c in ((i, sum(1 for _ in same)) for i, same in groupby(heapq.merge(*short))) if c >= needed_short]
        found.sort(key=lambda x: -x[1])
        for i, c in found:
            if settled(i):
                continue
            m = len(self.sets[i])
            if 100 * min(m, n) < least * max(m, n):
                continue
            bound = -(-least * (n + m) // (100 + least))
            left = len(long)
            for x in long:
                if c >= bound or c + left < bound:
                    break
                at = bisect_left(x, i)
                c += at < len(x) and x[at] == i
                left -= 1
            if c >= bound:
                yield i


class _Union:
    def __init__(self, n: int):
        self.up = list(range(n))

    def find(self, i: int) -> int:
        while self.up[i] != i:
            self.up[i] = i = self.up[self.up[i]]
        return i

    def join(self, i: int, j: int) -> bool:
        i, j = self.find(i), self.find(j)
        self.up[max(i, j)] = min(i, j)
        return i != j


def _links(left: list[np.ndarray], right: list[np.ndarray] | None, least: int) -> list[tuple[int, int]]:
    """Links that span the components of one block (right None) or of two: at most one fewer than there are sets."""
    sets = left if right is None else [*left, *right]
    index, one, out = SkipIndex(least), _Union(len(sets)), []
    for i, s in enumerate(sets):
        ask = right is None or i >= len(left)
        if ask:
            for j in index.search(s, lambda j, i=i: one.find(i) == one.find(j)):
                if one.join(i, j):
                    out.append((i, j))
        if right is None or i < len(left):
            index.add(s)
    return out


def _block_pairs(sets: DataFrame, least: int) -> DataFrame:
    """Sets of groups over GROUP, each once for each pair of blocks (lo <= hi) that it is searched in."""
    return _block_waves(sets, least)[0]


def _block_waves(sets: DataFrame, least: int, room: int | None = None) -> list[DataFrame]:
    """Sets of groups over GROUP, each once for each pair of blocks that it is searched in. What is sent grows with the square of a group, so with `room` it comes in waves
    of some pairs each, about so many bytes of sets, and the files of a wave can go before the next one.

    Blocks of about GROUP sets follow one another by set size; many sets of one size are dealt by hash. Linked sets have between least %
    and 100/least of each other's size, so a block meets only those whose sizes come that near: all others cannot hold a link.
    """
    sized = sets.withColumn("n", (F.length("items") / 8).cast("long"))
    count = sized.groupBy("component", "n").agg(F.count("*").alias("c"))
    upto = F.sum("c").over(Window.partitionBy("component").orderBy("n"))
    first, last = F.floor((upto - F.col("c")) / GROUP), F.floor((upto - 1) / GROUP)
    begin = table(count.select("component", "n", first.alias("first"), (last - first + 1).alias("span")), "sizes")
    block = (F.col("first") + F.pmod(F.xxhash64("rep"), F.col("span"))).cast("int")
    # one row for each size of a large group, and one for each block: small whatever the table's size
    dealt = sized.join(F.broadcast(begin), ["component", "n"]).withColumn("block", block)
    ends = table(dealt.groupBy("component", "block").agg(F.min("n").alias("low"), F.max("n").alias("high"), F.sum(F.length("items")).alias("bytes")), "blocks")
    a = ends.select("component", "block", "low", "high", "bytes")
    b = ends.select("component", F.col("block").alias("with"), F.col("low").alias("low_"), F.col("high").alias("high_"))
    near = (100 * F.col("high") >= least * F.col("low_")) & (100 * F.col("high_") >= least * F.col("low"))
    met = table(a.join(b, "component").where(near).select("component", "block", "with", "bytes"), "met")
    waves = max(-(-int(met.agg(F.sum("bytes")).first()[0] or 0) // room), 1) if room else 1
    lo, hi = F.least("block", "with"), F.greatest("block", "with")

    def wave(k: int) -> DataFrame:
        mine = met.where(F.pmod(F.xxhash64("component", lo, hi), F.lit(waves)) == k).groupBy("component", "block").agg(F.collect_list("with").alias("withs"))
        pairs = dealt.join(F.broadcast(mine), ["component", "block"]).withColumn("with", F.explode("withs"))
        return pairs.select("component", lo.alias("lo"), hi.alias("hi"), "block", "rep", "items")

    return [wave(k) for k in range(waves)]


def jaccard_components(docs: DataFrame, doc_id: str = "doc_id", text: str = "text", width: int = 5, least: int = 80) -> DataFrame:
    """One row per document: doc_id, n_shingles, component_id (smallest doc_id that links reach).

    Two documents link when 100 * |intersection| >= least * |union| of their sets of `width`-word shingles (ASCII lower case;
    64-bit hashes). Linked sets must agree in a group of the hash space but for one shingle at most (pigeonhole), so documents are first
    joined over equal signatures of such groups, each linked only to the signature's smallest document. Within such a group each distinct text is
    searched once against the inverted lists of the others; a group over GROUP sets is searched block
    against block, among the blocks of like set sizes, some pairs of blocks at a time. Only links that join something new leave a task, so copies and near copies are never expanded into pairs,
    and no link between different texts is lost. Null and empty texts have no shingles and link with nothing. A null doc_id is its own
    component with a null id unless it links. Repeated rows of one id give a row each; of different texts under one id
    the links count for the id.
    """
    if not 54 <= least <= 100:
        raise ValueError("similarities of 0.54 to 1: below, the two kinds of signatures need not meet")
    spark = docs.sparkSession
    rows = keyed(docs, doc_id, text).withColumn("crc", F.crc32(F.col("text").cast("binary"))).withColumn("size", F.octet_length("text"))
    held = text_bytes(docs, text)
    parts = parts_for(spark, held, 4 << 20)
    common = common_shingles(rows, width)
    # signatures travel a few parts of their space at a time: those of a wave and their many repeated edges are gone before the next one
    waves, met, info = (WAVES if parts >= WAVED else 1), [], None
    for wave in range(waves):
        coarse = table(_coarse(rows, width, least, parts, common, wave, waves), "coarse")
        met.append(table(_edges(coarse), "met"))
        if wave == 0:
            info = table(_unpacked(coarse, INFO, ("key", "n_shingles")), "info")
        drop(coarse)
    groups = table(connected(reduce(DataFrame.unionByName, met)), "groups")
    drop(*met)
    # equal texts link to their smallest document, which alone is searched
    same = ["mark", "crc", "size"]
    worded = rows.where(F.col("text").rlike(r"[^\x20\x09-\x0D]"))
    texts = table(worded.groupBy(*same).agg(F.min("key").alias("rep"), F.count("*").alias("n")), "texts")
    copies = worded.select("key", *same).join(texts.where("n > 1"), same).where("key != rep").select(F.col("key").alias("src"), F.col("rep").alias("dst"))
    members = table(texts.join(groups, texts.rep == groups.node).select("component", "rep", "mark"), "members")
    sizes = members.groupBy("component").agg(F.count("*").alias("n")).where("n > 1")
    placed = table(members.join(sizes, "component").select("component", F.col("rep").alias("key"), "mark", (F.col("n") > GROUP).alias("large")), "placed")

    def sets_of(batches):
        schema = pa.schema([("component", pa.int64()), ("rep", pa.int64()), ("large", pa.bool_()), ("items", pa.binary())])
        for b in batches:
            data, offsets = text_buffers(b.column(3))
            for lo, hi in chunks(offsets):
                row, h = shingle_sets(data[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], width)
                cut = np.searchsorted(row, np.arange(hi - lo + 1))
                items = [h[cut[i] : cut[i + 1]].tobytes() for i in range(hi - lo)]
                yield pa.RecordBatch.from_arrays([*b.slice(lo, hi - lo).columns[:3], pa.array(items, pa.binary())], schema=schema)

    # both sides grow with the documents: neither is ever broadcast
    grouped = rows.select("key", "mark", "text").dropDuplicates(["key", "mark"]).join(placed.hint("merge"), ["key", "mark"])
    sets = grouped.select("component", "key", "large", "text").mapInArrow(tidy(sets_of), "component long, rep long, large boolean, items binary")
    sets = table(sets.where(F.length("items") > 0), "sets")
    alone = sets.where(~F.col("large")).select("component", F.lit(0).alias("lo"), F.lit(0).alias("hi"), F.lit(0).alias("block"), "rep", "items")
    first, *later = _block_waves(sets.where("large"), least, max(SENT, held))

    def search(t: pa.Table) -> pa.Table:
        lo, hi = t.column("lo")[0].as_py(), t.column("hi")[0].as_py()
        block, rep = np.asarray(t.column("block")), np.asarray(t.column("rep"))
        order = np.argsort(rep, kind="stable")
        items = t.column("items").to_pylist()
        view = lambda at: [np.frombuffer(items[i], U) for i in at]
        left = [i for i in order.tolist() if block[i] == lo]
        right = [i for i in order.tolist() if block[i] == hi] if hi != lo else []
        found = _links(view(left), view(right) if hi != lo else None, least)
        at = [*left, *right]
        return pa.table({"src": pa.array([int(rep[at[i]]) for i, _ in found], pa.int64()), "dst": pa.array([int(rep[at[j]]) for _, j in found], pa.int64())})

    searched = lambda pairs: pairs.groupBy("component", "lo", "hi").applyInArrow(tidy_group(search), "src long, dst long")
    links = [table(searched(alone.unionByName(first)).unionByName(copies), "links"), *(table(searched(pairs), "links") for pairs in later)]
    final = connected(reduce(DataFrame.unionByName, links))
    drop(placed, members, texts, sets)
    out = info.join(final, info.key == final.node, "left").select("key", "n_shingles", F.coalesce("component", "key").alias("component"))
    return out.select(real_id("key").alias(doc_id), "n_shingles", real_id("component").alias("component_id"))


def op6_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(read(spark, sf_dir, "documents"), width=4, least=85)
