"""SQL names for the kernels: functions, table functions and views."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from . import distance as D
from .cuts import cut_tree, pieces_of
from .trees import Shape, format_bracket


def _pairwise(measure):
    def run(la: pd.Series, pa: pd.Series, lb: pd.Series, pb: pd.Series) -> pd.Series:
        return pd.Series([measure((list(a), list(p)), (list(b), list(q))) for a, p, b, q in zip(la, pa, lb, pb, strict=True)])

    return run


def register(spark: SparkSession, trees: DataFrame | None = None) -> None:
    """ted, branch_distance, ted_within, bracket, canon; the aggregate tree_of; tree_pieces, tree_nodes, html_nodes; and the view trees, if given."""
    spark.udf.register("ted", pandas_udf(_pairwise(D.ted_hybrid), "int"))
    spark.udf.register("branch_distance", pandas_udf(_pairwise(D.branch_distance), "int"))

    def within(la: pd.Series, pa: pd.Series, lb: pd.Series, pb: pd.Series, tau: pd.Series) -> pd.Series:
        return pd.Series([D.ted_within((list(a), list(p)), (list(b), list(q)), int(t)) for a, p, b, q, t in zip(la, pa, lb, pb, tau, strict=True)], dtype="Int32")

    def bracket(label: pd.Series, parent: pd.Series) -> pd.Series:
        return pd.Series([format_bracket(list(x), list(p)) for x, p in zip(label, parent, strict=True)])

    spark.udf.register("ted_within", pandas_udf(within, "int"))
    spark.udf.register("bracket", pandas_udf(bracket, "string"))

    def canon(label: pd.Series, parent: pd.Series) -> pd.Series:
        """A digest that two trees share if and only if they are equal, but for collisions of SHA-256."""
        return pd.Series([hashlib.sha256(repr((list(x), [int(k) for k in p])).encode()).hexdigest() for x, p in zip(label, parent, strict=True)])

    spark.udf.register("canon", pandas_udf(canon, "string"))

    @pandas_udf("string")
    def tree_of(node: pd.Series, parent: pd.Series, place: pd.Series, label: pd.Series) -> str:
        """Bracket text of the tree whose edge rows are aggregated."""
        below: dict[int, list] = {}
        for i, up, at, text in zip(node, parent, place, label, strict=True):
            below.setdefault(-1 if pd.isna(up) else int(up), []).append((at, int(i), text))
        labels, parents, stack = [], [], [(x, -1) for x in sorted(below.get(-1, []), reverse=True)]
        while stack:
            (_, i, text), up = stack.pop()
            labels.append(text)
            parents.append(up)
            here = len(labels) - 1
            stack += [(x, here) for x in sorted(below.get(i, []), reverse=True)]
        return format_bracket(labels, parents)

    spark.udf.register("tree_of", tree_of)

    class TreePieces:
        def eval(self, label: list, parent: list, tau: int) -> Iterator[tuple]:
            shape = Shape(label, parent)
            if shape.n > 2 * tau:
                for p in pieces_of(shape, cut_tree(shape, 2 * tau + 1)):
                    yield p.k, p.root, len(p.codes), p.codes, p.stubs

    class TreeNodes:
        def eval(self, label: list, parent: list) -> Iterator[tuple]:
            shape = Shape(label, parent)
            for i in range(shape.n):
                yield i, shape.parent[i], shape.depth[i], shape.label[i]

    class HtmlNodes:
        def eval(self, html: str) -> Iterator[tuple]:
            from grovejoin.sources.builders import parse_html

            if html is not None:
                label, parent = parse_html(html)
                yield from zip(range(len(label)), parent, label, strict=True)

    spark.udtf.register("tree_pieces", udtf(TreePieces, returnType="k int, root int, size int, codes array<string>, stubs array<int>"))
    spark.udtf.register("tree_nodes", udtf(TreeNodes, returnType="node int, parent int, depth int, label string"))
    spark.udtf.register("html_nodes", udtf(HtmlNodes, returnType="node int, parent int, label string"))
    if trees is not None:
        trees.createOrReplaceTempView("trees")
