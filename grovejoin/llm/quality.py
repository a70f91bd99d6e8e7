"""Cross-document line frequency as a quality rule.

Each document is measured once (base counts and the hashes of its normalised lines). Lines are counted by
the distinct documents of a host that hold them; a line in more of them than LIMIT_DOCUMENTS is boilerplate, removed
from all but the document of smallest doc_id that holds it. A document of which boilerplate was most is depleted
and rejected; so are the copies beyond the first of a group of more than LIMIT_DOCUMENTS exact copies. (Different
texts can be counted instead of documents: limit_documents=None.)

A normalised line: ASCII white space collapsed, A-Z lower-cased, digits set to 0; lines without a word
don't count. Host: the column `source`.

Skew: counting a line's documents groups by (host, line, document) before (host, line), both with
map-side sums, so a line found in a third of all rows costs each task one partial count. Where the boilerplate lines
are too many to broadcast, those that very many documents hold are dealt over several tasks.

Defined results: a null text has no words and fails the base rule; a null source is a host of its own;
equal rows get equal verdicts; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import durable, hot_keys, row_count_at_most, spread_join

#: Fixed values of the base rule.
MIN_WORDS, MAX_REPEAT_PERCENT = 50, 50
#: A line is boilerplate in more documents of its host than this, whatever the host's size.
LIMIT_DOCUMENTS = 5
#: Or, where texts are counted, in more texts of its host than both of these.
LIMIT_TEXTS, LIMIT_SHARE = 50, 0.02
#: A document is depleted if less than this share of its words is left.
LEAST_LEFT = 0.3
#: Broadcast the boilerplate lines or the rejected rows only up to so many rows (about 40 bytes each).
BROADCAST_ROWS = 500_000

_SPACE = b" \t\n\x0b\x0c\r"
_SPACE_OR_TAIL = _SPACE + bytes(range(0x80, 0xC0))  # bytes that begin no code point of a word
_SYMBOLS = b"#*$%&|<>"
_NORMAL = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ123456789", b"abcdefghijklmnopqrstuvwxyz000000000")

_MEASURED = "doc_id long, source string, row_key long, text_hash long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, lines array<struct<line: long, words: int>>"


def repeat_words(words: list[bytes]) -> int:
    """Words that lie in a 3-word window found twice or more."""
    n = len(words)
    if n < 4:
        return 0
    number: dict[bytes, int] = {}
    ids = np.array([number.setdefault(w, len(number)) for w in words], np.int64)
    span = len(number)
    if span < 2_000_000:
        keys = (ids[:-2] * span + ids[1:-1]) * span + ids[2:]
    else:  # the product would pass 63 bits: number the pairs first
        _, pairs = np.unique(ids[:-2] * span + ids[1:-1], return_inverse=True)
        keys = pairs * span + ids[2:]
    order = np.argsort(keys, kind="stable")
    same = keys[order[1:]] == keys[order[:-1]]
    if not same.any():
        return 0
    again = np.zeros(len(keys), bool)
    again[order[1:][same]] = True
    again[order[:-1][same]] = True
    covered = np.zeros(n, bool)
    for shift in range(3):
        covered[shift : shift + len(keys)] |= again
    return int(covered.sum())


def measure(text: str | None) -> dict:
    raw = (text or "").encode()
    words = raw.split()
    lines = [x for x in raw.split(b"\n") if x.strip()]
    out = {
        "text_hash": xxhash.xxh64_intdigest(raw, 42) - (1 << 63),
        "n_words": len(words),
        "word_chars": len(raw.translate(None, _SPACE_OR_TAIL)),
        "n_symbols": len(raw) - len(raw.translate(None, _SYMBOLS)),
        "n_dup_lines": len(lines) - len(set(lines)),
        "n_repeat_words": repeat_words(words),
    }
    held: dict[int, int] = {}
    for line in lines:
        parts = line.split()
        key = xxhash.xxh64_intdigest(b" ".join(parts).translate(_NORMAL)) - (1 << 63)
        held[key] = held.get(key, 0) + len(parts)
    out["lines"] = [{"line": k, "words": v} for k, v in held.items()]
    return out


def _measure_batches(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    base, n = TaskContext.get().partitionId() << 40, 0
    schema = pa.schema([
        ("doc_id", pa.int64()), ("source", pa.string()), ("row_key", pa.int64()), *((c, pa.int64()) for c in ("text_hash", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")),
        ("lines", pa.list_(pa.struct([("line", pa.int64()), ("words", pa.int32())]))),
    ])
    for batch in batches:
        ids, hosts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
        rows = []
        for i, (doc, host) in enumerate(zip(ids, hosts, strict=True)):
            rows.append({"doc_id": doc, "source": host, "row_key": base + n + i} | measure(batch.column(2)[i].as_py()))
        n += len(rows)
        yield pa.RecordBatch.from_pylist(rows, schema)


def measured(docs: DataFrame) -> DataFrame:
    """A written table with a row per document: base counts and distinct line hashes."""
    return durable(docs.select(F.col("doc_id").cast("long"), "source", "text").mapInArrow(_measure_batches, _MEASURED), "lines")


def boilerplate(slim: DataFrame, limit_texts: int = LIMIT_TEXTS, limit_share: float = LIMIT_SHARE) -> DataFrame:
    """source, line, texts, first_doc: the lines above their host's limit."""
    held = slim.select("source", "text_hash", "doc_id", F.explode("lines.line").alias("line"))
    counts = held.groupBy("source", "line", "text_hash").agg(F.min("doc_id").alias("doc_id")).groupBy("source", "line").agg(F.count(F.lit(1)).alias("texts"), F.min("doc_id").alias("first_doc"))
    hosts = slim.groupBy("source", "text_hash").agg(F.lit(1).alias("one")).groupBy(F.col("source").alias("host")).agg(F.count(F.lit(1)).alias("host_texts"))
    counts = counts.filter(F.col("texts") > limit_texts)
    return counts.join(hosts, counts["source"].eqNullSafe(hosts["host"])).filter(F.col("texts") > F.col("host_texts") * limit_share).select("source", "line", "texts", "first_doc")


def boilerplate_by_documents(slim: DataFrame, limit_documents: int = LIMIT_DOCUMENTS) -> DataFrame:
    """source, line, documents, first_doc: the lines in more distinct documents of their host than the limit; exact copies count each."""
    held = slim.select("source", "doc_id", F.explode("lines.line").alias("line"))
    counts = held.groupBy("source", "line", "doc_id").agg(F.lit(1).alias("one")).groupBy("source", "line").agg(F.count(F.lit(1)).alias("documents"), F.min("doc_id").alias("first_doc"))
    return counts.filter(F.col("documents") > limit_documents)


def _common_lines(slim: DataFrame, limit_documents: int | None, limit_texts: int, limit_share: float) -> DataFrame:
    """A written table: _line (host and line), holders (documents or texts), first_doc."""
    found = boilerplate(slim, limit_texts, limit_share).withColumnRenamed("texts", "holders") if limit_documents is None else boilerplate_by_documents(slim, limit_documents).withColumnRenamed("documents", "holders")
    return durable(found.select(F.struct("source", "line").alias("_line"), "holders", "first_doc"), "boilerplate")


def _hits(held: DataFrame, common: DataFrame) -> DataFrame:
    """The rows of held (_line, doc_id, row_key) that lose their line: all holders of a common line but its first."""
    if row_count_at_most(common, BROADCAST_ROWS):
        met = held.join(F.broadcast(common.select("_line", "first_doc")), "_line")
    else:
        total = common.agg(F.sum("holders")).first()[0]
        met = spread_join(held, common.select("_line", "first_doc"), "_line", hot_keys(common.withColumnRenamed("holders", "rows"), "_line", total), F.xxhash64("row_key"))
    return met.filter(~F.col("doc_id").eqNullSafe(F.col("first_doc")))


def verdicts(docs: DataFrame, limit_documents: int | None = LIMIT_DOCUMENTS, least_left: float = LEAST_LEFT, limit_texts: int = LIMIT_TEXTS, limit_share: float = LIMIT_SHARE) -> DataFrame:
    """A row per document: doc_id, source, text_hash, the base counts, removed_words, base_failed, kept."""
    slim = measured(docs)
    common = _common_lines(slim, limit_documents, limit_texts, limit_share)
    held = slim.select("row_key", "doc_id", "source", F.explode("lines").alias("l")).select("row_key", "doc_id", F.struct("source", F.col("l.line").alias("line")).alias("_line"), F.col("l.words").alias("words"))
    removed = _hits(held, common).groupBy("row_key").agg(F.sum("words").alias("removed"))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))
    gone = F.coalesce("removed", F.lit(0))
    return slim.drop("lines").join(removed, "row_key", "left").select(
        "doc_id", "source", "text_hash", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        gone.cast("long").alias("removed_words"), failed.alias("base_failed"),
        (~failed & (F.col("n_words") - gone >= least_left * F.col("n_words"))).alias("kept"),
    )


def filter_documents(docs: DataFrame, **limits) -> DataFrame:
    """docs without the rows that verdicts() rejects; texts and columns stay as they are."""
    rejected = durable(verdicts(docs, **limits).filter(~F.col("kept")).select(F.col("doc_id").alias("_doc"), F.col("source").alias("_host"), F.col("text_hash").alias("_hash")).distinct(), "rejected")
    if row_count_at_most(rejected, BROADCAST_ROWS):
        rejected = F.broadcast(rejected)
    # xxh64 with seed 42 moved to signed range, as measure() has it
    mine = F.xxhash64(F.coalesce(docs["text"], F.lit(""))).bitwiseXOR(F.lit(-(1 << 63)))
    return docs.join(rejected, docs["doc_id"].cast("long").eqNullSafe(rejected["_doc"]) & docs["source"].eqNullSafe(rejected["_host"]) & (mine == rejected["_hash"]), "left_anti")


def without_lines(text: str | None, gone: set[int]) -> tuple[str | None, int]:
    """text without the lines of these hashes, and how many words went with them. Other lines stay as they are, blank ones too."""
    if not text or not gone:
        return text, 0
    left, words = [], 0
    for line in text.split("\n"):
        parts = line.encode().split()
        if parts and xxhash.xxh64_intdigest(b" ".join(parts).translate(_NORMAL)) - (1 << 63) in gone:
            words += len(parts)
        else:
            left.append(line)
    return "\n".join(left), words


def clean_documents(docs: DataFrame, limit_documents: int | None = LIMIT_DOCUMENTS, least_left: float = LEAST_LEFT, limit_texts: int = LIMIT_TEXTS, limit_share: float = LIMIT_SHARE, removed_column: str | None = None, length_column: str | None = None) -> DataFrame:
    """The kept rows of docs, their texts without the lines above limits; a line's first holder keeps it. Other columns stay as they are.

    Lines are counted by document, or by text where limit_documents is None. removed_column, where named, gets the
    number of words removed, counted while the lines are taken out; the depletion rule goes by the same number.
    length_column, where named, is set to a changed text's characters.
    """
    slim = measured(docs)
    common = _common_lines(slim, limit_documents, limit_texts, limit_share)
    held = slim.select("row_key", "doc_id", "source", F.explode("lines.line").alias("line")).select("row_key", "doc_id", "line", F.struct("source", "line").alias("_line"))
    gone = _hits(held, common).groupBy("row_key").agg(F.collect_set("line").alias("gone"))
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))
    touched = slim.drop("lines").join(gone, "row_key", "left").filter(failed | F.col("gone").isNotNull())
    # equal rows have equal lines, so any of them tells for all
    marks = durable(touched.groupBy(F.col("doc_id").alias("_doc"), F.col("source").alias("_host"), F.col("text_hash").alias("_hash")).agg(F.first(failed).alias("_failed"), F.first("n_words").alias("_words"), F.first("gone", ignorenulls=True).alias("_gone")), "marks")
    if row_count_at_most(marks.select(F.explode_outer("_gone")), BROADCAST_ROWS):
        marks = F.broadcast(marks)
    mine = F.xxhash64(F.coalesce(docs["text"], F.lit(""))).bitwiseXOR(F.lit(-(1 << 63)))
    joined = docs.join(marks, docs["doc_id"].cast("long").eqNullSafe(marks["_doc"]) & docs["source"].eqNullSafe(marks["_host"]) & (mine == marks["_hash"]), "left").filter(~F.coalesce("_failed", F.lit(False)))
    names = docs.columns
    place = names.index("text")

    def cleaned(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts, taken, stay = batch.column(place).to_pylist(), [0] * len(batch), [True] * len(batch)
            for i, (n, gone) in enumerate(zip(batch.column(len(names)).to_pylist(), batch.column(len(names) + 1).to_pylist(), strict=True)):
                if gone:
                    texts[i], taken[i] = without_lines(texts[i], set(gone))
                    stay[i] = n - taken[i] >= least_left * n
            columns = [batch.column(k) for k in range(len(names))]
            columns[place] = pa.array(texts, columns[place].type)
            if length_column:
                old = columns[names.index(length_column)]
                columns[names.index(length_column)] = pa.array([len(t) if k else n for t, k, n in zip(texts, taken, old.to_pylist(), strict=True)], old.type)
            made = pa.RecordBatch.from_arrays([*columns, pa.array(taken, pa.int64())], names=[*names, "_removed"])
            yield made.filter(pa.array(stay))

    from pyspark.sql.types import LongType, StructType

    schema = StructType([*docs.schema.fields]).add("_removed", LongType())
    out = joined.select(*[docs[c] for c in names], marks["_words"], marks["_gone"]).mapInArrow(cleaned, schema)
    return out.withColumnRenamed("_removed", removed_column) if removed_column else out.drop("_removed")


def oracle_sql() -> str:
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ123456789", "abcdefghijklmnopqrstuvwxyz000000000"
    word = r"[^\x20\x09-\x0D]+"
    return rf"""
WITH docs AS (SELECT row_number() OVER () AS k, doc_id, source, coalesce(text, '') AS text FROM documents),
split AS (SELECT *, regexp_extract_all(text, '{word}') AS w, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '{word}')) AS l FROM docs),
three AS (SELECT k, unnest(range(len(w) - 2)) AS p, unnest(list_transform(range(len(w) - 2), lambda i: w[i + 1] || ' ' || w[i + 2] || ' ' || w[i + 3])) AS g FROM split WHERE len(w) > 2),
again AS (SELECT k, p FROM (SELECT k, p, count(*) OVER (PARTITION BY k, g) AS n FROM three) WHERE n > 1),
repeats AS (SELECT k, count(DISTINCT p + d) AS n FROM again, (SELECT unnest([0, 1, 2]) AS d) GROUP BY k),
base AS (
  SELECT split.k, doc_id, source, text, l, len(w) AS n_words, coalesce(list_sum(list_transform(w, lambda x: length(x))), 0)::BIGINT AS word_chars,
    length(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, (len(l) - len(list_distinct(l)))::BIGINT AS n_dup_lines, coalesce(repeats.n, 0)::BIGINT AS n_repeat_words
  FROM split LEFT JOIN repeats USING (k)),
held AS (
  SELECT k, doc_id, source, text, line, sum(words) AS words FROM (
    SELECT k, doc_id, source, text, translate(array_to_string(regexp_extract_all(x, '{word}'), ' '), '{upper}', '{lower}') AS line, len(regexp_extract_all(x, '{word}')) AS words
    FROM (SELECT *, unnest(l) AS x FROM base)) GROUP BY ALL),
hosts AS (SELECT source, count(DISTINCT text) AS n FROM docs GROUP BY source),
common AS (
  SELECT c.source, line, first_doc FROM (SELECT source, line, count(DISTINCT text) AS texts, min(doc_id) AS first_doc FROM held GROUP BY source, line) c
  JOIN hosts ON c.source IS NOT DISTINCT FROM hosts.source WHERE texts > {LIMIT_TEXTS} AND texts > n * {LIMIT_SHARE}),
gone AS (
  SELECT k, sum(words) AS removed FROM held JOIN common ON held.source IS NOT DISTINCT FROM common.source AND held.line = common.line
  WHERE doc_id IS DISTINCT FROM first_doc GROUP BY k),
judged AS (SELECT *, n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEAT_PERCENT} * n_words AS base_failed FROM base LEFT JOIN gone USING (k))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, coalesce(removed, 0)::BIGINT AS removed_words, base_failed,
  NOT base_failed AND n_words - coalesce(removed, 0) >= {LEAST_LEFT} * n_words AS kept FROM judged"""


def document_oracle_sql() -> str:
    """The same verdicts with lines counted by document."""
    by_text = oracle_sql()
    start, end = by_text.index("common AS ("), by_text.index("gone AS (")
    return by_text[:start] + f"""common AS (
  SELECT source, line, min(doc_id) AS first_doc FROM held GROUP BY source, line
  HAVING count(DISTINCT doc_id) + count(DISTINCT CASE WHEN doc_id IS NULL THEN 1 END) > {LIMIT_DOCUMENTS}),
""" + by_text[end:]


def clean_oracle_sql() -> str:
    """The kept documents' texts put together again from their lines, without those that are common."""
    judged = document_oracle_sql()
    cut = judged.rindex("SELECT doc_id, n_words")
    word = r"[^\x20\x09-\x0D]+"
    upper, lower = "ABCDEFGHIJKLMNOPQRSTUVWXYZ123456789", "abcdefghijklmnopqrstuvwxyz000000000"
    return judged[:cut] + rf""", lines AS (
  SELECT k, doc_id, source, i, parts[i] AS line, translate(array_to_string(regexp_extract_all(parts[i], '{word}'), ' '), '{upper}', '{lower}') AS norm
  FROM (SELECT *, unnest(range(1, len(parts) + 1)) AS i FROM (SELECT k, doc_id, source, string_split(text, chr(10)) AS parts FROM docs))),
stay AS (
  SELECT lines.k, string_agg(lines.line, chr(10) ORDER BY i) AS text FROM lines
  LEFT JOIN common ON lines.source IS NOT DISTINCT FROM common.source AND lines.norm = common.line
  WHERE common.line IS NULL OR lines.doc_id IS NOT DISTINCT FROM common.first_doc GROUP BY lines.k)
SELECT doc_id, coalesce(removed, 0)::BIGINT AS removed_words, sha256(coalesce(stay.text, '')) AS text_sha256, length(coalesce(stay.text, ''))::BIGINT AS n_chars
FROM judged LEFT JOIN stay USING (k) WHERE NOT base_failed AND n_words - coalesce(removed, 0) >= {LEAST_LEFT} * n_words"""
