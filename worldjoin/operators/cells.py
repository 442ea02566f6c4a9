"""All pairs inside large sets: a set is cut in blocks, and each two blocks meet in a task of their own."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from worldjoin.operators.near import _Edited, edit_distances
from worldjoin.runtime import table

#: Rows of a set from which on its pairs are made in cells, rows of a block about, and left rows compared at a time.
LARGE, BLOCK, AT_ONCE = 512, 1024, 128


def large_sets(rows: DataFrame, key: str = "set_id") -> DataFrame:
    """(key, m): keys of over LARGE rows, and into how many blocks they are cut."""
    return table(rows.groupBy(key).agg(F.count("*").alias("n")).where(F.col("n") > LARGE).select(key, F.ceil(F.col("n") / BLOCK).cast("int").alias("m")), "large")


def cells(rows: DataFrame, large: DataFrame, ident: str, key: str = "set_id") -> DataFrame:
    """rows of the large keys once for each cell (key, lo, hi) of two blocks that their block is part of, with `first`: it is block lo. Cells are dealt over a stated number of tasks."""
    met = rows.join(F.broadcast(large), key).withColumn("own", F.pmod(F.xxhash64(ident), F.col("m")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("m") - 1)))
    met = met.select(*rows.columns, F.least("own", "other").alias("lo"), F.greatest("own", "other").alias("hi"), (F.col("own") <= F.col("other")).alias("first"))
    number = large.agg(F.sum(F.col("m") * (F.col("m") + 1) / 2)).first()[0]
    return met.repartition(int(min(max(number, 1), 4096)), key, "lo", "hi")


def _sides(t: pa.Table) -> tuple[np.ndarray, np.ndarray, bool]:
    """Rows of the left and of the right block, and whether they are the same."""
    first = np.asarray(t.column("first"))
    alone = t.column("lo")[0].as_py() == t.column("hi")[0].as_py()
    return (np.arange(len(first)),) * 2 + (True,) if alone else (np.flatnonzero(first), np.flatnonzero(~first), False)


def likeness(values: DataFrame, large: DataFrame) -> DataFrame:
    """(set_id, v, s) of values (set_id, v, n): summed edit ratios to the other values, each as often as it occurs (its own, once less)."""

    def compare(t: pa.Table) -> pa.Table:
        left, right, alone = _sides(t)
        texts, n = _Edited(t.column("v").to_pylist(), 1.0), np.asarray(t.column("n")).astype(float)
        s = np.zeros(len(n))
        for lo in range(0, len(left) if len(right) else 0, AT_ONCE):
            i, j = (x.ravel() for x in np.meshgrid(left[lo : lo + AT_ONCE], right, indexing="ij"))
            longest = np.maximum(texts.size[i], texts.size[j])
            ratio = np.where(longest == 0, 1.0, 1 - edit_distances(texts.chars[i], texts.chars[j], texts.size[i], texts.size[j]) / np.maximum(longest, 1))
            np.add.at(s, left[lo : lo + AT_ONCE], (ratio * (n[j] - (i == j))).reshape(-1, len(right)).sum(1))
            if not alone:
                s[right] += (ratio * n[i]).reshape(-1, len(right)).sum(0)
        return pa.table({"set_id": t.column("set_id"), "v": t.column("v"), "s": s})

    dealt = cells(values, large, "v").groupBy("set_id", "lo", "hi").applyInArrow(compare, "set_id string, v string, s double")
    return dealt.groupBy("set_id", "v").agg(F.sum("s").alias("s"))


def _matrix(maps: pa.ChunkedArray) -> np.ndarray:
    """One row of weights for each map of a text's pieces; a missing map is empty."""
    maps = maps.combine_chunks()
    names = maps.keys.dictionary_encode()
    out = np.zeros((len(maps), max(len(names.dictionary), 1)))
    for row, (at, to) in enumerate(zip(maps.offsets.to_pylist()[:-1], maps.offsets.to_pylist()[1:], strict=True)):
        if maps[row].is_valid:
            out[row, names.indices[at:to].to_numpy()] = maps.items[at:to].to_numpy()
    return out


def pair_sums(members: DataFrame, vecs: DataFrame, large: DataFrame, text: tuple[str, ...], match: tuple[str, ...], share: float) -> DataFrame:
    """(set_id, n, and over all pairs of members: t_, high_, low_, over_<text> for the sum in millionths, greatest, least and number above `share` of cosines,
    same_<match> for the number of equal values)."""
    kinds = ", ".join(["set_id string, n long", *(f"t_{a} long, high_{a} double, low_{a} double, over_{a} long" for a in text), *(f"same_{a} long" for a in match)])

    def compare(t: pa.Table) -> pa.Table:
        left, right, alone = _sides(t)
        stay = np.triu(np.ones((len(left), len(right)), bool), 1) if alone else np.ones((len(left), len(right)), bool)
        out: dict = {"set_id": t.column("set_id")[:1], "n": pa.array([int(stay.sum())], pa.int64())}
        for a in text:
            m = _matrix(t.column(f"v_{a}"))
            cos = np.floor((m[left] @ m[right].T)[stay] * 1e6 + 0.5)
            if not len(cos):  # one row alone
                out |= {f"t_{a}": [0], f"high_{a}": pa.nulls(1, pa.float64()), f"low_{a}": pa.nulls(1, pa.float64()), f"over_{a}": [0]}
                continue
            out |= {f"t_{a}": [int(cos.sum())], f"high_{a}": [cos.max() / 1e6], f"low_{a}": [cos.min() / 1e6], f"over_{a}": [int((cos > share * 1e6).sum())]}
        for a in match:
            c = t.column(a).combine_chunks()
            code = (pc.add(c, 0.0) if pa.types.is_floating(c.type) else c).dictionary_encode().indices
            code = code.fill_null(-1).to_numpy()
            out[f"same_{a}"] = [int(((code[left][:, None] == code[right]) & (code[left] >= 0)[:, None] & stay).sum())]
        return pa.table(out)

    slim = members.join(vecs, members.instance_id == vecs.id).select("set_id", "id", *[f"v_{a}" for a in text], *match)
    dealt = cells(slim, large, "id").groupBy("set_id", "lo", "hi").applyInArrow(compare, kinds)
    least = [x for a in text for x in (F.sum(f"t_{a}").alias(f"t_{a}"), F.max(f"high_{a}").alias(f"high_{a}"), F.min(f"low_{a}").alias(f"low_{a}"), F.sum(f"over_{a}").alias(f"over_{a}"))]
    return dealt.groupBy("set_id").agg(F.sum("n").alias("n"), *least, *[F.sum(f"same_{a}").alias(f"same_{a}") for a in match])
