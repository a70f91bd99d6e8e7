"""Trees from tables: one row per tree, `tree_id BIGINT, n INT, label ARRAY<STRING>, parent ARRAY<INT>` in preorder.

Shapes that are known per row are built from arrays by Catalyst expressions; only HTML needs a parser.
Labels stay strings: equality of strings is exact, and no dictionary has to be shuffled to every node.
"""

from __future__ import annotations

from collections.abc import Iterator
from html.parser import HTMLParser

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from grovejoin.functions.runs import whole_runs

TREE = "tree_id long, n int, label array<string>, parent array<int>"
ARROW_TREE = pa.schema([("tree_id", pa.int64()), ("n", pa.int32()), ("label", pa.list_(pa.string())), ("parent", pa.list_(pa.int32()))])
#: Elements that have no end tag, and those whose text isn't markup.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
OPAQUE = frozenset(("script", "style"))


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tree_rows(df: DataFrame, tree_id: Column | str, label: Column, parent: Column) -> DataFrame:
    return df.select((F.col(tree_id) if isinstance(tree_id, str) else tree_id).cast("long").alias("tree_id"), F.size(label).alias("n"), label.alias("label"), parent.cast("array<int>").alias("parent"))


def order_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Status over the priority and a `line` per lineitem with return flag, line status and quantity decile: 2 + 4 * lines nodes."""
    orders = _table(spark, sf_dir, "orders").select("o_orderkey", "o_orderstatus", "o_orderpriority")
    item = F.struct(F.col("l_linenumber"), F.col("l_returnflag"), F.col("l_linestatus"), F.concat(F.lit("q"), F.floor(F.col("l_quantity") / 10).cast("string")).alias("q"))
    lines = _table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.sort_array(F.collect_list(item)).alias("lines"))
    joined = orders.join(lines, F.col("o_orderkey") == F.col("l_orderkey"))
    per_line = F.flatten(F.transform("lines", lambda x: F.array(F.lit("line"), x["l_returnflag"], x["l_linestatus"], x["q"])))
    label = F.concat(F.array("o_orderstatus", "o_orderpriority"), per_line)
    # node 2 + 4k is a line under the root, the three nodes behind it are its leaves
    parent = F.transform(label, lambda _, i: F.when(i == 0, -1).when((i == 1) | ((i - 2) % 4 == 0), 0).otherwise(i - (i - 2) % 4))
    return tree_rows(joined, "o_orderkey", label, parent)


def session_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """tree_id (user * 100000 + day), types: the event types of a user's UTC day by time. Events are dealt and sorted as they are, as nearly all sessions are too short for an aggregate of lists."""
    day = F.unix_date(F.to_date("ts"))
    events = _table(spark, sf_dir, "events").select((F.col("user_id") * 100_000 + day).cast("long").alias("tree_id"), "ts", "event_id", "event_type")

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch, first in whole_runs(batches):
            types = pa.ListArray.from_arrays(pa.array(np.append(first, batch.num_rows), pa.int32()), batch.column(1))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(first)), types], names=["tree_id", "types"])

    timed = events.repartition("tree_id").sortWithinPartitions("tree_id", "ts", "event_id", "event_type")
    return timed.select("tree_id", "event_type").mapInArrow(rows, "tree_id long, types array<string>")


def session_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stars: a session over its events."""
    label = F.concat(F.array(F.lit("session")), F.col("types"))
    return tree_rows(session_events(spark, sf_dir), "tree_id", label, F.concat(F.array(F.lit(-1)), F.array_repeat(F.lit(0), F.size("types"))))


def session_chains(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Paths: each event under the one before."""
    return tree_rows(session_events(spark, sf_dir), "tree_id", F.col("types"), F.sequence(F.lit(-1), F.size("types") - 2))


def binary_session_trees(spark: SparkSession, sf_dir: str, span: str = "week") -> DataFrame:
    """A user's week as a balanced binary tree over its events, inner labels the majority type below: few labels, deep."""
    events = _table(spark, sf_dir, "events")
    week = F.unix_date(F.to_date(F.date_trunc(span, "ts")))
    types = F.transform(F.sort_array(F.collect_list(F.struct("ts", "event_id", "event_type"))), lambda e: e["event_type"])
    grouped = events.groupBy((F.col("user_id") * 100_000 + week).cast("long").alias("tree_id")).agg(types.alias("types"))

    def built(types: list[str]) -> tuple[list[str], list[int]]:
        label, parent, stack = [], [], [(0, len(types), -1)]
        while stack:
            lo, hi, up = stack.pop()
            here = len(label)
            some = types[lo:hi]
            label.append(max(sorted(set(some)), key=some.count))
            parent.append(up)
            if hi - lo > 1:
                # right-deep: the first event, then all others
                cut = lo + 1 if (hi - lo) % 2 else (lo + hi) // 2
                stack += [(cut, hi, here), (lo, cut, here)]
        return label, parent

    return _from_lists(grouped.select("tree_id", "types"), built)


def _from_lists(df: DataFrame, build) -> DataFrame:
    """Trees from (tree_id, value) rows by a function of the value. Null values and None give no tree: there is nothing to read, and no shape that a missing text could have."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for tree_id, value in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if value is not None and (made := build(value)) is not None:
                    out.append({"tree_id": tree_id, "n": len(made[0]), "label": made[0], "parent": made[1]})
            yield pa.RecordBatch.from_pylist(out, ARROW_TREE)

    return df.mapInArrow(rows, TREE)


class _Dom(HTMLParser):
    """Builds a tolerant tree: an end tag closes the nearest open element of its name, or nothing."""

    def __init__(self, with_text: bool):
        super().__init__(convert_charrefs=True)
        self.label, self.parent, self.open, self.with_text = ["#doc"], [-1], [0], with_text

    def handle_starttag(self, tag: str, attrs) -> None:
        self.label.append(tag)
        self.parent.append(self.open[-1])
        if tag not in VOID:
            self.open.append(len(self.label) - 1)

    def handle_startendtag(self, tag: str, attrs) -> None:
        self.label.append(tag)
        self.parent.append(self.open[-1])

    def handle_endtag(self, tag: str) -> None:
        for k in range(len(self.open) - 1, 0, -1):
            if self.label[self.open[k]] == tag:
                del self.open[k:]
                return

    def handle_data(self, data: str) -> None:
        if self.with_text and self.label[self.open[-1]] not in OPAQUE and (text := " ".join(data.split())):
            self.label.append(text)
            self.parent.append(self.open[-1])


def parse_html(html: str, with_text: bool = True) -> tuple[list[str], list[int]]:
    dom = _Dom(with_text)
    dom.feed(html)
    dom.close()
    return dom.label, dom.parent


def html_trees(pages: DataFrame, text: str = "none", id_column: str = "page_id", html_column: str = "html") -> DataFrame:
    if text not in ("none", "full"):
        raise ValueError("text is none or full")
    return _from_lists(pages.select(F.col(id_column).cast("long"), html_column), lambda html: parse_html(html, text == "full"))


def page_trees(spark: SparkSession, sf_dir: str, text: str = "none") -> DataFrame:
    return html_trees(_table(spark, sf_dir, "pages"), text)


def _document(text: str) -> tuple[list[str], list[int]]:
    label, parent = ["doc"], [-1]
    for line in text.split("\n"):
        label.append("line")
        parent.append(0)
        here = len(label) - 1
        for sentence in filter(None, line.split(". ")):
            label.append(sentence)
            parent.append(here)
    return label, parent


def document_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Document, lines, sentences."""
    return _from_lists(_table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long"), "text"), _document)


#: A sentence of a conversation is labelled by its length, in steps of so many words.
WORDS_A_STEP = 3


def _conversation(turns: list[dict]) -> tuple[list[str], list[int]]:
    label, parent, up = ["conversation"], [-1], 0
    for turn in turns:
        label.append(turn["role"] or "")
        parent.append(up)
        up = len(label) - 1
        for sentence in filter(None, (turn["text"] or "").replace("\n", ". ").split(". ")):
            label.append(f"len{len(sentence.split()) // WORDS_A_STEP}")
            parent.append(up)
    return label, parent


def conversation_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each turn under the one before, its sentences' lengths as leaves: small and deep."""
    turns = F.sort_array(F.collect_list(F.struct("turn", "role", "text")))
    return _from_lists(_table(spark, sf_dir, "conversations").groupBy(F.col("conv_id").cast("long").alias("tree_id")).agg(turns.alias("turns")), _conversation)


def customer_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Segment over orders over lines."""
    lines = _table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.sort_array(F.collect_list(F.struct("l_linenumber", "l_returnflag"))).alias("lines"))
    orders = _table(spark, sf_dir, "orders").join(lines, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    held = orders.groupBy("o_custkey").agg(F.sort_array(F.collect_list(F.struct("o_orderkey", "o_orderstatus", "lines"))).alias("orders"))
    value = F.struct(F.col("c_mktsegment").alias("segment"), F.coalesce("orders", F.array()).alias("orders"))
    rows = _table(spark, sf_dir, "customer").join(held, F.col("c_custkey") == F.col("o_custkey"), "left").select(F.col("c_custkey").cast("long"), value)

    def built(value: dict) -> tuple[list[str], list[int]]:
        label, parent = [value["segment"]], [-1]
        for order in value["orders"]:
            label.append(order["o_orderstatus"])
            parent.append(0)
            here = len(label) - 1
            for line in order["lines"] or []:
                label.append(line["l_returnflag"])
                parent.append(here)
        return label, parent

    return _from_lists(rows, built)


def geo_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Region over nations over customers: few, very large trees."""
    held = _table(spark, sf_dir, "customer").groupBy("c_nationkey").agg(F.transform(F.sort_array(F.collect_list(F.struct("c_custkey", "c_mktsegment"))), lambda c: c["c_mktsegment"]).alias("leaves"))
    nations = _table(spark, sf_dir, "nation").join(held, F.col("n_nationkey") == F.col("c_nationkey"), "left")
    by_region = nations.groupBy("n_regionkey").agg(F.sort_array(F.collect_list(F.struct("n_nationkey", "n_name", "leaves"))).alias("nations"))
    regions = _table(spark, sf_dir, "region").join(by_region, F.col("r_regionkey") == F.col("n_regionkey"))

    def built(value: dict) -> tuple[list[str], list[int]]:
        label, parent = [value["name"]], [-1]
        for nation in value["nations"]:
            label.append(nation["n_name"])
            parent.append(0)
            label += nation["leaves"] or []
            parent += [len(parent) - 1] * len(nation["leaves"] or [])
        return label, parent

    return _from_lists(regions.select(F.col("r_regionkey").cast("long"), F.struct(F.col("r_name").alias("name"), "nations")), built)


def part_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Brand over type, size and the name's words."""
    words = F.split("p_name", " ")
    label = F.concat(F.array(F.col("p_brand"), F.col("p_type"), F.col("p_size").cast("string"), F.lit("name")), words)
    return tree_rows(_table(spark, sf_dir, "part"), "p_partkey", label, F.transform(label, lambda _, i: F.when(i == 0, -1).when(i < 4, 0).otherwise(3)))


def props_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """JSON properties of events as key over value."""
    entries = F.map_entries(F.from_json("props", "map<string, string>"))
    label = F.concat(F.array(F.lit("props")), F.flatten(F.transform(F.array_sort(entries), lambda e: F.array(e["key"], F.coalesce(e["value"], F.lit("null"))))))
    return tree_rows(_table(spark, sf_dir, "events"), "event_id", label, F.transform(label, lambda _, i: F.when(i == 0, -1).when(i % 2 == 1, 0).otherwise(i - 1)))


def json_trees(df: DataFrame, id_column: str, json_column: str) -> DataFrame:
    """Any JSON text: keys and array marks as inner nodes, values as leaves; malformed text gives no tree."""
    import json

    def built(text: str) -> tuple[list[str], list[int]] | None:
        try:
            value = json.loads(text)
        except ValueError:
            return None
        label, parent, stack = [], [], [("$", value, -1)]
        while stack:
            name, value, up = stack.pop()
            label.append(name)
            parent.append(up)
            here = len(label) - 1
            if isinstance(value, dict):
                stack += [(k, v, here) for k, v in sorted(value.items(), reverse=True)]
            elif isinstance(value, list):
                stack += [("[]", v, here) for v in reversed(value)]
            else:
                label.append(json.dumps(value))
                parent.append(here)
        return label, parent

    return _from_lists(df.select(F.col(id_column).cast("long"), json_column), built)


def xml_trees(df: DataFrame, id_column: str, xml_column: str, with_text: bool = True) -> DataFrame:
    """Element trees of XML texts; malformed text gives no tree."""
    from xml.etree import ElementTree

    def built(text: str) -> tuple[list[str], list[int]] | None:
        try:
            root = ElementTree.fromstring(text)
        except ElementTree.ParseError:
            return None
        label, parent, stack = [], [], [(root, -1)]
        while stack:
            x, up = stack.pop()
            label.append(x if isinstance(x, str) else x.tag)
            parent.append(up)
            if isinstance(x, str):
                continue
            here, below = len(label) - 1, []
            if with_text and x.text and x.text.strip():
                below.append(x.text.strip())
            for child in x:
                below.append(child)
                if with_text and child.tail and child.tail.strip():
                    below.append(child.tail.strip())
            stack += [(c, here) for c in reversed(below)]
        return label, parent

    return _from_lists(df.select(F.col(id_column).cast("long"), xml_column), built)


def bracket_trees(df: DataFrame, id_column: str = "tree_id", text_column: str = "value") -> DataFrame:
    """Bracket texts, for instance lines of spark.read.text."""
    from grovejoin.functions.trees import parse_bracket

    return _from_lists(df.select(F.col(id_column).cast("long"), text_column), parse_bracket)


def bracket_text(trees: DataFrame) -> DataFrame:
    """tree_id, value: the inverse of bracket_trees."""
    from grovejoin.functions.trees import format_bracket

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [format_bracket(x, p) for x, p in zip(batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["tree_id", "value"])

    return trees.select("tree_id", "label", "parent").mapInArrow(rows, "tree_id long, value string")


def trees_to_nodes(trees: DataFrame) -> DataFrame:
    """tree_id, node (preorder), parent, ord (place among its siblings), label."""
    each = trees.select("tree_id", F.posexplode(F.arrays_zip("label", "parent")).alias("node", "x")).select("tree_id", "node", F.col("x.parent").alias("parent"), F.col("x.label").alias("label"))
    from pyspark.sql import Window

    place = Window.partitionBy("tree_id", "parent").orderBy("node")
    return each.select("tree_id", "node", "parent", (F.row_number().over(place) - 1).cast("int").alias("ord"), "label")


def nodes_to_trees(nodes: DataFrame) -> DataFrame:
    """Trees from edge rows (tree_id, node, parent, ord, label) whose node numbers are any; parent is null or -1 at the root."""
    rows = F.collect_list(F.struct("node", "parent", "ord", "label"))

    def built(edges: list[dict]) -> tuple[list, list[int]]:
        below: dict[int, list] = {}
        for e in edges:
            below.setdefault(-1 if e["parent"] is None else e["parent"], []).append((e["ord"], e["node"], e["label"]))
        label, parent, stack = [], [], [(x, -1) for x in sorted(below.get(-1, []), reverse=True)]
        while stack:
            (_, node, text), up = stack.pop()
            label.append(text)
            parent.append(up)
            here = len(label) - 1
            stack += [(x, here) for x in sorted(below.get(node, []), reverse=True)]
        if len(label) != len(edges) or parent.count(-1) != 1:
            raise ValueError("the edges aren't one tree")
        return label, parent

    return _from_lists(nodes.groupBy("tree_id").agg(rows.alias("edges")), built)


def encode_labels(trees: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Trees with whole-number labels, and the dictionary (code, label). Codes are unique numbers, not dense; the shuffle is by label."""
    labels = trees.select(F.explode("label").alias("label")).distinct()
    dictionary = labels.select(F.xxhash64("label").alias("code"), "label")
    clash = dictionary.groupBy("code").count().filter("count > 1").limit(1).count()
    if clash:
        raise ValueError("two labels share a code")
    return trees.withColumn("label", F.transform("label", lambda x: F.xxhash64(x))), dictionary
