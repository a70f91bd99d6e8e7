"""Choosing a layout from statistics, and saying why."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from grovejoin.operators.index import cut_pieces, piece_count, probe_nodes, with_probe_keys
from grovejoin.operators.join import partition_join
from grovejoin.operators.metrics import window_pairs


@dataclass
class Plan:
    layout: str
    select: str
    collapse: bool
    prefilters: tuple[str, ...]
    trees: int
    pairs_size: int
    keys_exact: int
    keys_grid: int
    hottest_share: float

    def explain(self) -> str:
        return (
            f"{self.trees} trees, {self.pairs_size} pairs in the size window. Piece rows per tree: {self.keys_exact} exact, at most {self.keys_grid} in cells; layout {self.layout}. "
            f"The most frequent twig key holds {self.hottest_share:.1%} of sampled probes; select {self.select}, prefilters {', '.join(self.prefilters) or 'none'}. Equal trees are {'joined once' if self.collapse else 'few'}."
        )


def estimate(trees: DataFrame, tau: int, sample: float = 0.1, seed: int = 0) -> Plan:
    """Counts by size are exact; key frequencies and the share of equal trees come from a sample of trees."""
    delta = piece_count(tau)
    exact = (tau + 1) * sum(2 * min(tau, delta - k) + 1 for k in range(1, delta + 1))
    grid = 4 * delta
    some = trees.sample(sample, seed)
    count, distinct = some.agg(F.count(F.lit(1)), F.count_distinct(F.xxhash64("label", "parent"))).first()
    keys = with_probe_keys(probe_nodes(some)).groupBy("twig").count().agg(F.max("count"), F.sum("count")).first()
    pieces = cut_pieces(some.limit(1000), tau).agg(F.avg("size")).first()[0] or 0
    hottest = (keys[0] or 0) / max(1, keys[1] or 0)
    weak = pieces < 4 or hottest > 0.05  # tiny pieces or boilerplate: rarer nodes are looked up, and a cheap bound pays before trees are joined on
    return Plan("grid" if exact > grid else "exact", "anchored" if weak else "two_layer", bool(count) and distinct < 0.9 * count, ("string",) if weak else (), trees.count(), window_pairs(trees, tau).first()[0], exact, grid, hottest)


def planned_join(trees: DataFrame, tau: int, sample: float = 0.1) -> DataFrame:
    if tau == 0:
        return partition_join(trees, 0)
    plan = estimate(trees, tau, sample)
    return partition_join(trees, tau, layout=plan.layout, select=plan.select, collapse=plan.collapse, prefilters=plan.prefilters)
