"""Pairs of label sequences within tau, looked up by segments.

The smaller sequence is cut evenly into tau + 1 segments. Of two sequences within tau some segment is untouched, with at most as many edits
before it as there are segments before it, and behind it likewise; so it stands in the larger one within few places of where it was. Segments and
what stands at those places in the larger sequence meet in one equi-join, where two bounds are compared before anything is shuffled again.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grovejoin.functions.forest import Forest, mixed

from .index import SPELLED_NODES

_STEP = 0x9E3779B97F4A7C15
_BACK = pow(_STEP, -1, 1 << 64)


def _powers(base: int, count: int) -> np.ndarray:
    out = np.full(count, base, np.uint64)
    if count:
        out[0] = 1
    return np.multiply.accumulate(out)


def _sequence(forest: Forest, order: str) -> np.ndarray:
    """The characters of the trees' labels (see Forest.code_points) in preorder or general postorder."""
    codes = forest.code_points().astype(np.uint64)
    if order == "pre":
        return codes
    out = np.empty_like(codes)
    out[forest.base + forest.general_postorder] = codes
    return out


class Parts:
    """64-bit hashes of any parts of the trees' sequences: equal parts have equal ones wherever they stand."""

    def __init__(self, forest: Forest, codes: np.ndarray):
        with np.errstate(over="ignore"):
            longest = int(forest.n.max(initial=0)) + 1
            self.back = _powers(_BACK, longest)
            spread = mixed(codes, np.uint64(1)) * _powers(_STEP, longest)[forest.node]
            self.run = np.concatenate([np.zeros(1, np.uint64), np.cumsum(spread, dtype=np.uint64)])
        self.base = forest.start

    def __call__(self, tree: np.ndarray, start: np.ndarray, size: np.ndarray) -> np.ndarray:
        with np.errstate(over="ignore"):
            at = self.base[tree] + start
            return (self.run[at + size] - self.run[at]) * self.back[start]


def pair_sketch(forest: Forest, codes: np.ndarray) -> np.ndarray:
    """64 bits of each tree's pairs of neighbours in the sequence: the first, second, ... occurrence of a pair each flips a bit, so an edit changes four at most."""
    before = np.where(forest.node == 0, np.uint64(0), np.roll(codes, 1))
    pairs = mixed(before, codes)
    order = np.lexsort((pairs, forest.tree))
    first = np.ones(len(order), bool)
    first[1:] = (pairs[order[1:]] != pairs[order[:-1]]) | (forest.tree[order[1:]] != forest.tree[order[:-1]])
    starts = np.flatnonzero(first)
    nth = np.arange(len(order)) - starts[np.cumsum(first) - 1]
    bits = np.uint64(1) << (mixed(pairs[order], nth.astype(np.uint64)) >> np.uint64(58))
    return np.bitwise_xor.reduceat(bits, forest.start).view(np.int64) if len(bits) else np.zeros(0, np.int64)


def segment_keys(trees: DataFrame, tau: int, orders: tuple[str, ...], probing: bool) -> DataFrame:
    """key, tree_id, n, sketch and small trees' sequences (null for larger ones): a row per segment of each tree of more than tau nodes; with probing a row per place
    at which a segment of a tree of n to n - tau nodes may stand. Segments are those of the first of the orders; narrow."""
    arrow = pa.schema([("key", pa.int64()), ("tree_id", pa.int64()), ("n", pa.int32()), ("sketch", pa.int64()), *((o, pa.string()) for o in orders)])

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            f = Forest(batch.column(0), batch.column(1), batch.column(2))
            codes = _sequence(f, orders[0])
            parts, keys, owners = Parts(f, codes), [], []
            for more in range(tau + 1) if probing else (0,):
                tree = np.flatnonzero(f.n - more > tau)
                n = f.n[tree] - more
                for k in range(tau + 1):
                    start = k * n // (tau + 1)
                    size = (k + 1) * n // (tau + 1) - start
                    moves = range(max(-k, more - (tau - k)), min(k, more + tau - k) + 1) if probing else (0,)
                    for move in moves:
                        fits = (start + move >= 0) & (start + move + size <= f.n[tree])
                        some = tree[fits]
                        keys.append(mixed(mixed(parts(some, start[fits] + move, size[fits]), n[fits].astype(np.uint64)), np.full(len(some), k, np.uint64)))
                        owners.append(some)
            at, key = np.concatenate(owners), np.concatenate(keys).view(np.int64)
            spelled = {o: pa.array([x if len(x) <= SPELLED_NODES else None for x in told], pa.string()) for o, told in zip(("pre", "post"), f.strings(), strict=True)}
            yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(f.tree_id[at], pa.int64()), pa.array(f.n[at], pa.int32()), pa.array(pair_sketch(f, codes)[at]), *(spelled[o].take(pa.array(at)) for o in orders)], schema=arrow)

    return trees.filter(F.col("n") > tau).select("tree_id", "label", "parent").mapInArrow(rows, ", ".join(["key long, tree_id long, n int, sketch long", *(f"{o} string" for o in orders)]))


def segment_pairs(trees: DataFrame, tau: int, orders: tuple[str, ...]) -> DataFrame:
    """Distinct small_id, large_id of trees of more than tau nodes that share a segment; none within tau is left out. Pairs of two small trees are within tau in all orders."""
    a = segment_keys(trees, tau, orders, False)
    a = a.select("key", F.col("tree_id").alias("small_id"), F.col("n").alias("small_n"), F.col("sketch").alias("small_sketch"), *[F.col(o).alias(f"small_{o}") for o in orders])
    b = segment_keys(trees, tau, orders, True).withColumnsRenamed({"tree_id": "large_id", "n": "large_n"})
    near = (F.col("large_n") - F.col("small_n")).between(0, tau) & ((F.col("small_n") < F.col("large_n")) | (F.col("small_id") < F.col("large_id")))
    near &= F.bit_count(F.col("sketch").bitwiseXOR(F.col("small_sketch"))) <= 4 * tau
    for o in orders:
        near &= F.coalesce(F.levenshtein(f"small_{o}", o, tau), F.lit(0)) >= 0
    return a.join(b, "key").filter(near).select("small_id", "large_id").distinct()
