"""Synthetic collections: families of trees grown from a shared base and decayed. All draws are hashes of
(seed, tree, node, purpose), so partitions, retries and reruns agree."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from grovejoin.functions.trees import Shape, delete, insert, rename

from .builders import ARROW_TREE, TREE, _table

DEFAULTS = {"fanout": 3, "depth": 5, "labels": 20, "size": 80}
DECAY = 0.05


def _draw(*what) -> int:
    return xxhash.xxh64_intdigest(repr(what).encode())


def _share(*what) -> float:
    return _draw(*what) / 2**64


def grow(seed: int, family: int, fanout: int, depth: int, labels: int, size: int) -> tuple[list[str], list[int]]:
    """Breadth first: each node draws 0 to fanout children while the depth allows and the size isn't reached; leaves get more where it would stay far below."""
    kids: list[list[int]] = [[]]
    level, frontier, turn = [0], [0], 0
    while frontier and len(kids) < size:
        nxt = []
        for v in frontier:
            wanted = _draw(seed, family, v, turn, "fanout") % (fanout + 1)
            for _ in range(min(wanted, fanout - len(kids[v]))):
                if level[v] < depth and len(kids) < size:
                    kids[v].append(len(kids))
                    kids.append([])
                    level.append(level[v] + 1)
                    nxt.append(len(kids) - 1)
        frontier = nxt
        if not frontier and len(kids) < size:  # died out early: try once more from every node with room
            turn += 1
            frontier = [v for v in range(len(kids)) if level[v] < depth and len(kids[v]) < fanout] if turn < 8 else []
    label, parent, stack = [], [], [(0, -1)]
    while stack:
        v, up = stack.pop()
        label.append(f"l{_draw(seed, family, v, 'label') % labels}")
        parent.append(up)
        here = len(label) - 1
        stack += [(c, here) for c in reversed(kids[v])]
    return label, parent


def decay_tree(label: list, parent: list[int], rate: float, labels: int, *key) -> tuple[list, list[int]]:
    """Each node changes with probability rate, by an insertion under it, its deletion or a new label, equally likely."""
    now = list(label), list(parent)
    for v in range(len(label) - 1, -1, -1):  # from the end: numbers in front stay valid
        if _share(*key, v, "change") >= rate:
            continue
        op = _draw(*key, v, "op") % 3
        new = f"l{_draw(*key, v, 'new') % labels}"
        if op == 0:
            kids = len(Shape(*now).children()[v])
            first = _draw(*key, v, "first") % (kids + 1)
            now = insert(*now, new, v, first, _draw(*key, v, "count") % (kids - first + 1))
        elif op == 1 and v:
            now = delete(*now, v)
        else:
            now = rename(*now, v, new)
    return now


def synthetic_trees(spark: SparkSession, n_trees: int, fanout: int = 3, depth: int = 5, labels: int = 20, size: int = 80, decay: float = DECAY, family: int = 10, seed: int = 0, partitions: int | None = None) -> DataFrame:
    """n_trees trees in families of `family` decayed copies of one base."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bases: dict[int, tuple] = {}
        for batch in batches:
            out = []
            for tree_id in batch.column(0).to_pylist():
                group = tree_id // family
                if group not in bases:
                    bases = {group: grow(seed, group, fanout, depth, labels, size)}
                label, parent = decay_tree(*bases[group], decay, labels, seed, tree_id)
                out.append({"tree_id": tree_id, "n": len(label), "label": label, "parent": parent})
            yield pa.RecordBatch.from_pylist(out, ARROW_TREE)

    return spark.range(0, n_trees, 1, partitions or spark.sparkContext.defaultParallelism).mapInArrow(rows, TREE)


def customer_families(spark: SparkSession, sf_dir: str, copies: int, rate: float = DECAY, labels: int = 20, seed: int = 0) -> DataFrame:
    """Families of `copies` decayed copies of one base a nation: nation over market segments over ranges of account balance with their counts, of all customers."""
    span = F.floor(F.col("c_acctbal") / 2000).cast("int")
    cells = _table(spark, sf_dir, "customer").groupBy(F.coalesce("c_nationkey", F.lit(-1)).cast("long").alias("nation"), F.coalesce("c_mktsegment", F.lit("")).alias("segment"), span.alias("span")).agg(F.count(F.lit(1)).alias("held"))
    bases = cells.groupBy("nation").agg(F.sort_array(F.collect_list(F.struct("segment", "span", "held"))).alias("cells"))

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for nation, cells in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                label, parent, under, last = [f"nation{nation}"], [-1], 0, None
                for cell in cells:
                    if cell["segment"] != last:
                        last, under = cell["segment"], len(label)
                        label.append(last)
                        parent.append(0)
                    label.append(f"{cell['span']}x{cell['held']}")
                    parent.append(under)
                for k in range(copies):
                    x, p = decay_tree(label, parent, rate, labels, seed, nation, k)
                    out.append({"tree_id": nation * copies + k, "n": len(x), "label": x, "parent": p})
            yield pa.RecordBatch.from_pylist(out, ARROW_TREE)

    return bases.mapInArrow(rows, TREE)


def decay(trees: DataFrame, rate: float = DECAY, labels: int = 20, seed: int = 0) -> DataFrame:
    """A decayed copy of each tree, with the same ids."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for tree_id, label, parent in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                x, p = decay_tree(label, parent, rate, labels, seed, tree_id)
                out.append({"tree_id": tree_id, "n": len(x), "label": x, "parent": p})
            yield pa.RecordBatch.from_pylist(out, ARROW_TREE)

    return trees.select("tree_id", "label", "parent").mapInArrow(rows, TREE)
