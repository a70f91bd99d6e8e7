"""SimHash near-duplicates by vantage-point trees in Hamming space.

Fingerprints are reduced to the distinct ones. The 64 bits are cut in m slices; two fingerprints that differ
in at most 4 bits differ in at most 4 slices, so they agree in all of some m - 4 slices. For each choice of
m - 4 slices (a block) fingerprints are partitioned by their Hamming distances, within the block's bits, from
fixed vantage points: equal blocks are at equal distances, so a link's ends meet in a shard of at least one
block. m grows with the number of distinct fingerprints (5 slices and 5 shards each up to some 8 million, then
6 and 15, 7 and 35, ...), so shards keep their size and what is shuffled grows in proportion between the steps.
Blocks may also be given with a search radius: then a fingerprint goes to its own ring and, by the triangle
inequality, to every ring whose boundary the radius crosses. No shard depends on the data or on a sample.

Inside a shard a vantage-point tree over all 64 bits (median splits, branches pruned by the triangle
bounds at radius 4) finds the exact pairs, and only a spanning forest of them leaves the shard, never all
pairs of a group. A shard of more than SHARD_ROWS fingerprints is cut into chunks by hash and every pair
of chunks becomes a task of its own, so no task grows with a hot region. Components then come from
rounds of minimum-label propagation with pointer jumps, each written to the shared folder. Where rows meet
by fingerprint or component, hot keys are dealt over several tasks.

Words: runs of other bytes than ASCII white space, A-Z lower-cased. Shingles of 4 words, repeats included;
fewer words make one shingle. Defined results: null, empty and blank texts have fingerprint 0 and link like
any other; repeated rows get equal results; a null doc_id never names a component unless all are null; an
empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import discard, durable, hot_keys, row_count_at_most, spread_join

DISTANCE, WORDS = 4, 4
#: Rings of a block with a radius are so wide; expected fingerprints in a shard, above which there is one slice more.
RING, SHARD_AIM = 4, 1_000
SHARD_ROWS = 4_000
LEAF = 256
#: About 20 bytes each.
BROADCAST_ROWS = 500_000

_LOWER = bytes(b + 32 if 0x41 <= b <= 0x5A else b for b in range(256))


def fingerprint(text: str | None, words: int = WORDS) -> int:
    """64 bits, unsigned."""
    parts = (text or "").encode().translate(_LOWER).split()
    if not parts:
        return 0
    line = b" ".join(parts)
    if len(parts) <= words:
        return xxhash.xxh64_intdigest(line, 42)
    lengths = np.fromiter(map(len, parts), np.int64, len(parts))
    starts = np.zeros(len(parts), np.int64)
    np.cumsum(lengths[:-1] + 1, out=starts[1:])
    ends = (starts + lengths)[words - 1 :].tolist()
    hashed = xxhash.xxh64_intdigest
    codes = np.array([hashed(line[a:b], 42) for a, b in zip(starts.tolist(), ends, strict=False)], np.uint64)
    ones = np.zeros(64, np.int64)
    for at in range(0, len(codes), 65_536):
        ones += np.unpackbits(codes[at : at + 65_536].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > len(codes)).tobytes(), "big")


def fingerprints(docs: DataFrame, words: int = WORDS) -> DataFrame:
    """doc_id, fp (signed) and the text's 64-bit hash; narrow."""
    arrow = pa.schema([("doc_id", pa.int64()), ("fp", pa.int64()), ("text_hash", pa.int64())])

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            codes = np.array([fingerprint(batch.column(1)[i].as_py(), words) for i in range(batch.num_rows)], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(codes.view(np.int64)), batch.column(2)], schema=arrow)

    return docs.select(F.col("doc_id").cast("long"), "text", _text_hash()).mapInArrow(hashed, "doc_id long, fp long, text_hash long")


def _text_hash() -> Column:
    return F.xxhash64(F.coalesce(F.col("text"), F.lit(""))).alias("text_hash")


def blocks_for(rows: int, distance: int = DISTANCE) -> list[tuple[int, int]]:
    """(mask, radius 0) of each block for so many distinct fingerprints: all choices of m - distance of m slices."""
    m = distance + 1
    while m < 2 * distance + 8 and rows >> (64 * (m - distance) // m) > SHARD_AIM:
        m += 1
    ends = [64 * k // m for k in range(m + 1)]
    slices = [(1 << b) - (1 << a) for a, b in zip(ends[:-1], ends[1:], strict=True)]
    return [(sum(chosen), 0) for chosen in combinations(slices, m - distance)]


def vantage_points(mask: int, block: int) -> list[int]:
    """Half as many as the mask has bits, and two more: together their distances nearly tell the masked bits."""
    return [xxhash.xxh64_intdigest(f"vantage {block} {level}".encode()) & mask for level in range(mask.bit_count() // 2 + 2)]


def _shard_keys(fp: Column, block: int, mask: int, radius: int) -> Column:
    """Array of the shards of one block that a ball around fp meets: one for radius 0."""
    masked = fp.bitwiseAND(F.lit(_signed(mask)))
    points = vantage_points(mask, block)
    if not radius:
        return F.array(F.xxhash64(F.lit(block), *[F.bit_count(masked.bitwiseXOR(F.lit(_signed(v)))) for v in points]))
    keys = F.array(F.xxhash64(F.lit(block)))
    for v in points[: 2 + 4 // radius]:  # each further point halves the shards and adds half as many copies
        far = F.bit_count(masked.bitwiseXOR(F.lit(_signed(v))))
        ring = lambda d: F.floor(d / RING).cast("int")
        rings = F.array_distinct(F.transform(F.sequence(F.lit(-radius), F.lit(radius)), lambda x: ring(far + x)))  # noqa: B023
        keys = F.flatten(F.transform(keys, lambda key: F.transform(rings, lambda r: F.xxhash64(key, r))))  # noqa: B023
    return keys


def shards(distinct: DataFrame, blocks: list[tuple[int, int]]) -> DataFrame:
    """shard, fp: each fingerprint in every shard that its balls meet."""
    return distinct.select("fp", F.explode(F.concat(*[_shard_keys(F.col("fp"), k, mask, radius) for k, (mask, radius) in enumerate(blocks)])).alias("shard"))


def spanning_pairs(fps: np.ndarray, distance: int, other: np.ndarray | None = None) -> list[tuple[int, int]]:
    """Edges of a spanning forest of the links among fps, or between fps and other (then those within either aren't sought)."""
    codes = fps if other is None else np.concatenate([fps, other])
    second = None if other is None else np.arange(len(codes)) >= len(fps)
    label = np.arange(len(codes))
    edges: list[tuple[int, int]] = []

    def compare(x: np.ndarray, y: np.ndarray) -> None:
        for at in range(0, len(x), LEAF):
            some = x[at : at + LEAF]
            near = np.bitwise_count(codes[some][:, None] ^ codes[y][None, :]) <= distance
            near &= label[some][:, None] != label[y][None, :]
            if second is not None:
                near &= second[some][:, None] != second[y][None, :]
            for row in np.flatnonzero(near.any(axis=1)):
                a, partners = some[row], y[near[row]]
                # one edge for each component that isn't joined yet, however many links lead there
                for found, k in zip(*np.unique(label[partners], return_index=True), strict=True):
                    if found != label[a]:
                        edges.append((int(codes[a]), int(codes[partners[k]])))
                        label[label == found] = label[a]

    # Each entry: indices of a node and of the queries that may have partners in it. A node's own members are among its queries.
    todo = [(np.arange(len(codes)), np.empty(0, np.int64))]
    while todo:
        members, visitors = todo.pop()
        if len(members) <= LEAF:
            compare(members, members)
            if len(visitors):
                compare(visitors, members)
            continue
        point = codes[members[len(members) // 2]]
        away = np.bitwise_count(codes[members] ^ point).astype(np.int64)
        cut = int(np.median(away))
        inner = away <= cut
        if inner.all():
            inner = away < cut
        if not inner.any() or inner.all():  # all at one distance: nothing to prune by
            compare(members, members)
            if len(visitors):
                compare(visitors, members)
            continue
        edge = int(away[inner].max())
        # members near the boundary visit the inner side only: each cross pair is looked at once
        outside, inside = members[~inner], members[inner]
        from_outside = outside[away[~inner] - distance <= edge]
        if len(visitors):
            far = np.bitwise_count(codes[visitors] ^ point).astype(np.int64)
            to_inner = np.concatenate([from_outside, visitors[far - distance <= edge]])
            to_outer = visitors[far + distance > edge]
        else:
            to_inner, to_outer = from_outside, visitors
        todo.append((inside, to_inner))
        todo.append((outside, to_outer))
    return edges


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def links(distinct: DataFrame, distance: int = DISTANCE, blocks: list[tuple[int, int]] | None = None, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """a, b: links whose components are those of all pairs within `distance`. blocks: (mask, radius) of disjoint masks; by default blocks_for() the number of rows."""
    if blocks is None:
        blocks = blocks_for(distinct.count(), distance)
    elif sum(r + 1 for _, r in blocks) <= distance or sum(mask for mask, _ in blocks) >= 1 << 64 or any(a & b for (a, _), (b, _) in combinations(blocks, 2)):
        raise ValueError("the blocks overlap, or their radii don't cover the distance")
    placed = shards(distinct, blocks)
    large = durable(placed.groupBy("shard").count().filter(F.col("count") > shard_rows).select(F.col("shard").alias("large"), F.ceil(F.col("count") / shard_rows).cast("int").alias("chunks")), "large")
    # a large shard of c chunks: the pair (i, j) of chunks is a task; i = j alone holds the pairs within i
    tagged = placed.join(large, F.col("shard") == F.col("large"), "left").withColumn("chunks", F.coalesce("chunks", F.lit(1)))
    mine = F.pmod(F.xxhash64("fp", F.lit(7)), F.col("chunks")).cast("int")
    tagged = tagged.withColumn("chunk", mine).withColumn("with", F.explode(F.sequence(F.lit(0), F.col("chunks") - 1)))
    tasks = tagged.select(
        F.struct("shard", F.least("chunk", "with").alias("i"), F.greatest("chunk", "with").alias("j")).alias("task"), "chunk", "fp"
    ).withColumn("key", F.xxhash64("task"))
    arrow = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def found(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows come sorted by task: one task's fingerprints, 2 * shard_rows or so, are held at a time."""
        held: list[np.ndarray] = []
        last = None

        def flush() -> pa.RecordBatch:
            rows = np.concatenate(held)
            same = last[1] == last[2]
            mine = np.unique(rows["fp"]) if same else np.unique(rows["fp"][rows["chunk"] == last[1]])
            other = None if same else np.unique(rows["fp"][rows["chunk"] == last[2]])
            pairs = spanning_pairs(mine, distance, other)
            return pa.RecordBatch.from_arrays([pa.array([_signed(a) for a, _ in pairs], pa.int64()), pa.array([_signed(b) for _, b in pairs], pa.int64())], schema=arrow)

        for batch in batches:
            n = batch.num_rows
            if not n:
                continue
            cols = [batch.column(c).to_numpy(zero_copy_only=False) for c in range(5)]
            rows = np.zeros(n, [("fp", np.uint64), ("chunk", np.int32)])
            rows["fp"], rows["chunk"] = cols[4].astype(np.int64).view(np.uint64), cols[3]
            change = np.flatnonzero((cols[0][1:] != cols[0][:-1]) | (cols[1][1:] != cols[1][:-1]) | (cols[2][1:] != cols[2][:-1])) + 1
            bounds = [0, *change.tolist(), n]
            for lo, hi in zip(bounds[:-1], bounds[1:], strict=True):
                task = (int(cols[0][lo]), int(cols[1][lo]), int(cols[2][lo]))
                if last is not None and task != last:
                    yield flush()
                    held.clear()
                last = task
                held.append(rows[lo:hi])
        if held:
            yield flush()

    flat = tasks.select(F.col("task.shard").alias("shard"), F.col("task.i").alias("i"), F.col("task.j").alias("j"), "chunk", "fp", "key")
    dealt = flat.repartition("key").drop("key").sortWithinPartitions("shard", "i", "j")
    return dealt.mapInArrow(found, "a long, b long")


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """node, root: the smallest node of each component, by alternating large-star and small-star steps until nothing changes.

    Nodes without a link aren't listed. A round keeps at most one edge per node in the end; its tables are written, and those
    of the round before removed. A node of very many edges is dealt over several tasks.
    """
    now = durable(edges.select(F.greatest("a", "b").alias("v"), F.least("a", "b").alias("u")).filter("u <> v").distinct(), "edges")
    signature = lambda df: tuple(df.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("v", "u")), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
    told = signature(now)

    def with_least(rows: DataFrame, least: Column) -> DataFrame:
        """rows (v, u) with m, the least of v's neighbours."""
        known = rows.groupBy("v").agg(least.alias("m"), F.count(F.lit(1)).alias("rows"))
        return spread_join(rows, known.select("v", "m"), "v", hot_keys(known, "v", 2 * told[0]), F.xxhash64("u"))

    for _ in range(rounds):
        both = now.unionByName(now.select(F.col("u").alias("v"), F.col("v").alias("u")))
        # large star: larger neighbours go to the smallest of the neighbourhood
        large = with_least(both, F.least(F.min("u"), F.col("v"))).filter("u > v").select(F.col("u").alias("v"), F.col("m").alias("u")).filter("u <> v").distinct()
        large = durable(large, "large-star")
        # small star: smaller neighbours and the node itself go to the smallest
        own = large.groupBy("v").agg(F.min("u").alias("u"))
        small = with_least(large, F.min("u")).select(F.col("u").alias("v"), F.col("m").alias("u")).unionByName(own).filter("u <> v").distinct()
        after = durable(small, "edges")
        told, before = signature(after), told
        discard(large)
        discard(now)
        now = after
        if told == before:  # the same edges again: every component is a star
            return now.select(F.col("v").alias("node"), F.col("u").alias("root"))
    raise RuntimeError("components didn't settle")


def near_duplicates(docs: DataFrame, distance: int = DISTANCE, words: int = WORDS) -> DataFrame:
    """doc_id, fp (signed), text_hash, component_id for each document."""
    prints = durable(fingerprints(docs, words), "fingerprints")
    distinct = durable(prints.groupBy("fp").agg(F.min("doc_id").alias("least"), F.count(F.lit(1)).alias("rows")), "distinct")
    total = prints.count()
    roots = components(links(distinct.select("fp"), distance))
    named = durable(distinct.join(roots, distinct["fp"] == roots["node"], "left").select("fp", "least", "rows", F.coalesce("root", "fp").alias("component")), "named")
    ids = named.groupBy("component").agg(F.min("least").alias("component_id"), F.count(F.lit(1)).alias("rows"))
    of_print = spread_join(named.select("fp", "component"), ids.select("component", "component_id"), "component", hot_keys(ids, "component", total), F.xxhash64("fp"))
    found = spread_join(prints, of_print, "fp", hot_keys(distinct, "fp", total), F.xxhash64("doc_id", "text_hash"))
    return found.select("doc_id", "fp", "text_hash", "component_id", "component")


def keep_one(docs: DataFrame, distance: int = DISTANCE, words: int = WORDS) -> DataFrame:
    """docs with one row of each component: that of the smallest doc_id, of equal ids the smallest text hash, of equal rows one.

    Texts aren't shuffled unless more than BROADCAST_ROWS rows are dropped.
    """
    found = durable(near_duplicates(docs, distance, words).groupBy("component", "doc_id", "text_hash").agg(F.count(F.lit(1)).alias("copies")), "members")
    holder = found.groupBy("component").agg(F.min(F.struct(F.col("doc_id").isNull(), F.col("doc_id"), F.col("text_hash"))).alias("holder"), F.count(F.lit(1)).alias("rows"))
    judged = spread_join(found, holder.select("component", "holder"), "component", hot_keys(holder, "component", found.count()), F.xxhash64("doc_id", "text_hash")).select(
        F.col("doc_id").alias("_doc"), F.col("text_hash").alias("_hash"), "copies",
        (F.col("doc_id").eqNullSafe(F.col("holder.doc_id")) & (F.col("text_hash") == F.col("holder.text_hash"))).alias("stays"),
    )
    dropped = durable(judged.filter(~F.col("stays")).select("_doc", "_hash"), "dropped")
    repeated = durable(judged.filter(F.col("stays") & (F.col("copies") > 1)).select("_doc", "_hash"), "repeated")
    none_repeated = row_count_at_most(repeated, 0)

    def joined(left: DataFrame, right: DataFrame, how: str) -> DataFrame:
        right = F.broadcast(right) if row_count_at_most(right, BROADCAST_ROWS) else right
        return left.join(right, left["doc_id"].cast("long").eqNullSafe(right["_doc"]) & (F.xxhash64(F.coalesce(left["text"], F.lit(""))) == right["_hash"]), how)

    kept = joined(docs, dropped, "left_anti")
    if none_repeated:
        return kept
    return joined(kept, repeated, "left_anti").unionByName(joined(kept, repeated, "left_semi").dropDuplicates(["doc_id", "text"]))
