"""Exact joins of dealt blocks of trees: pairs never travel."""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grovejoin.functions.blocks import Coded, Shapes, block_within, pays
from grovejoin.functions.distance import Sides, sides_within

from .index import SPREAD


def block_join(trees: DataFrame, tau: int, spread: int = SPREAD, below: int | None = None, counted: bool = False) -> DataFrame:
    """left_id, right_id, dist of every pair within tau, with `below` of those whose smaller tree has fewer nodes. The trees of each size are dealt over `spread` blocks, and each task takes the exact distances of all pairs of two blocks: pairs never travel, trees do, at most 2 * (tau + 1) * spread times. counted: only how many pairs each task took (checked) and how many are within tau (near)."""
    part = F.pmod(F.xxhash64("tree_id"), F.lit(spread)).cast("int")
    parts = F.explode(F.sequence(F.lit(0), F.lit(spread - 1)))
    few = trees if below is None else trees.filter(F.col("n") < below)
    small = few.withColumn("size_key", F.explode(F.sequence(F.col("n"), F.col("n") + tau))).withColumn("one", part).withColumn("two", parts).select("size_key", "one", "two", "tree_id", "label", "parent")
    whole = trees if below is None else trees.filter(F.col("n") < below + tau)
    large = whole.select(F.col("n").alias("size_key"), parts.alias("one"), part.alias("two"), *[F.col(c).alias(c) for c in ("tree_id", "label", "parent")])  # aliased: columns of both sides are told apart

    def by_shape(table: pa.Table, coded: Coded) -> dict[tuple, tuple[np.ndarray, np.ndarray]]:
        """Of each shape the ids and the label numbers of its trees."""
        if not table.num_rows:
            return {}
        ids, label, parent = (table.column(c).combine_chunks() for c in ("tree_id", "label", "parent"))
        told = label.flatten().dictionary_encode()
        numbers = np.array(coded([*told.dictionary.to_pylist(), None]), np.int64)[told.indices.fill_null(len(told.dictionary)).to_numpy(zero_copy_only=False)]
        up, ends = parent.flatten().to_numpy().astype(np.int32, copy=False), np.append(0, np.cumsum(label.value_lengths().to_numpy()))
        found: dict[bytes, list] = {}
        for row, (lo, hi) in enumerate(zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)):
            found.setdefault(up[lo:hi].tobytes(), []).append((row, lo, hi))
        ids = ids.to_numpy()
        return {tuple(np.frombuffer(shape, np.int32).tolist()): (ids[[r for r, _, _ in rows]], np.stack([numbers[lo:hi] for _, lo, hi in rows])) for shape, rows in found.items()}

    def met(one: pa.Table, two: pa.Table) -> pa.Table:
        out, coded, shapes, checked = [], Coded(), Shapes(), 0
        lefts, rights = by_shape(one, coded), by_shape(two, coded)
        same = one.num_rows and two.num_rows and one.column("one")[0].as_py() == two.column("two")[0].as_py()
        crossed = one.num_rows and one.column("one")[0].as_py() > two.column("two")[0].as_py() if two.num_rows else False
        for (pa_, (ids, labels)), (pb, (others, more)) in itertools.product(lefts.items(), rights.items()):
            if len(pa_) == len(pb) and crossed:  # the task of the same two blocks the other way round has these
                continue
            checked += int((len(others) - np.searchsorted(np.sort(others), ids, "right")).sum()) if len(pa_) == len(pb) and same else len(ids) * len(others)
            if pays(len(ids) * len(others)):
                got = block_within(pa_, labels, pb, more, tau, shapes)
            else:
                a, b = ([Sides(x, list(shape)) for x in held.tolist()] for shape, held in ((pa_, labels), (pb, more)))
                told = [(i, j, d) for i, x in enumerate(a) for j, y in enumerate(b) if (len(pa_) < len(pb) or not same or ids[i] < others[j]) and (d := sides_within(x, y, tau)) is not None]
                got = [tuple(np.array([t[c] for t in told], np.int64) for c in range(3))]
            for i, j, d in got:
                x, y = ids[i], others[j]
                kept = x < y if len(pa_) == len(pb) and same else np.ones(len(x), bool)
                out.append((np.minimum(x, y)[kept], np.maximum(x, y)[kept], d[kept]))
        if counted:
            return pa.table([pa.array([checked], pa.int64()), pa.array([sum(len(o[0]) for o in out)], pa.int64())], names=["checked", "near"])
        return pa.table([pa.array(np.concatenate([o[c] for o in out]) if out else [], t) for c, t in enumerate((pa.int64(), pa.int64(), pa.int32()))], names=["left_id", "right_id", "dist"])

    keys = ["size_key", "one", "two"]
    return small.groupBy(*keys).cogroup(large.groupBy(*keys)).applyInArrow(met, "checked long, near long" if counted else "left_id long, right_id long, dist int")
