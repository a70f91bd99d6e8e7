"""SentencePiece encoding and decoding as a relational lattice.

A text with its spaces written as U+2581 is cut into words at places that no piece spans, so the best
segmentation of a text is that of its words, one after another, and each distinct word is segmented once:
its substrings of at most the longest piece's length are exploded and equi-joined to the piece table, the
matches are grouped by word as lattice edges, and a Viterbi fold over the edges (Spark's higher-order
`aggregate`) keeps the best score to each place. A character that is no piece costs 10 below the lowest
score and becomes its UTF-8 bytes. Of equal scores the longer last piece wins. Decoding explodes ids, joins
them to the piece table and concatenates their bytes.

This is the unigram algorithm on the file's pieces and scores, whatever type the file declares: for a
file of byte-pair type it's a segmentation into the same pieces that decodes to the same text, but not
always the one that merges give.

The piece table is broadcast: the model file bounds it (TABLE_ROWS), which is checked. Words longer than
FOLD_CHARS go the same way with smaller steps: they are told by a number instead of themselves, their lattice is
exploded from chunks of CHUNK_CHARS that overlap by a piece's length, and the fold runs in two levels, over blocks of
BLOCK places and over the edges of each. Spark copies a fold's whole state at every step; the state within a block holds the
scores of the last few places and the block's best edges as text, that between blocks one text, so no step grows with the word
but for a plain copy of that text once a block.

Defined results: null and empty texts have no words; equal words are encoded once and counted; an empty
table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import durable

SPACE = "▁"
UNKNOWN_PENALTY = 10.0
TABLE_ROWS, FOLD_CHARS, ROWS_A_TASK = 1_000_000, 400, 40_000
CHUNK_CHARS, BLOCK = 64, 512
#: Characters that tell a place's best edge: its length (00: no piece) and the piece's id, or the character's UTF-8 bytes, in hexadecimal.
ENTRY = 10


def load_pieces(model_file: str) -> list[tuple[int, str, float, bool]]:
    """(id, piece, score, is_byte) of all pieces that text can have, bytes included."""
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=model_file)
    n = model.get_piece_size()
    if n > TABLE_ROWS:
        raise ValueError(f"{n} pieces are too many to broadcast")
    return [(i, model.id_to_piece(i), model.get_score(i), model.is_byte(i)) for i in range(n) if not (model.is_control(i) or model.is_unknown(i) or model.is_unused(i))]


class Pieces:
    def __init__(self, rows: list[tuple[int, str, float, bool]]):
        self.rows = rows
        self.texts = {p: (i, s) for i, p, s, byte in rows if not byte}
        self.byte_ids = {int(p[1:-1], 16): i for i, p, _, byte in rows if byte}
        self.longest = max(map(len, self.texts), default=1)
        self.unknown = min((s for _, s in self.texts.values()), default=0.0) - UNKNOWN_PENALTY
        long = [p for p in self.texts if len(p) > 1]
        if any(SPACE in p.lstrip(SPACE) for p in long):
            raise ValueError("a piece spans two words; this lattice cuts texts at spaces")
        #: characters that only stand alone: no piece spans a place beside them
        self.alone = [c for c in "\n\t" if not any(c in p for p in long)]
        #: marks that no piece has behind a letter: no piece spans the place between
        self.marks = [c for c in ".,!?" if not any(re.search(rf"[^\W\d_]{re.escape(c)}", p) for p in long)]

    def word_pattern(self) -> str:
        """Java pattern whose matches, one after another, are a text's words."""
        alone, marks = re.escape("".join(self.alone)).replace("\n", "n").replace("\t", "t") if self.alone else "", "".join(self.marks)
        ends = f"(?<=\\p{{L}})(?=[{marks}])" if marks else ""
        body = f"[^{SPACE}{alone}]"
        # possessive runs up to a mark behind a letter
        run = f"(?:(?!{ends}){body})" if ends else body
        first = f"{body}{run}*"
        return f"{SPACE}+(?:{first})?|{first}" + (f"|[{alone}]" if alone else "")

    def table(self, spark: SparkSession) -> DataFrame:
        """piece, id, score of the pieces that are text."""
        return spark.createDataFrame([(p, i, float(s)) for p, (i, s) in self.texts.items()], "piece string, id int, score double")

    def byte_table(self, spark: SparkSession) -> DataFrame:
        """id, hex: the bytes that each id stands for."""
        rows = [(i, p.replace(SPACE, " ").encode().hex()) for p, (i, _) in self.texts.items()] + [(i, f"{b:02x}") for b, i in self.byte_ids.items()]
        return spark.createDataFrame(rows, "id int, hex string")

    def best(self, word: str) -> list[int]:
        """The same segmentation in plain Python."""
        n = len(word)
        score, came = [0.0] + [float("-inf")] * n, [(0, -1)] * (n + 1)
        for start in range(n):
            single = False
            for end in range(start + 1, min(n, start + self.longest) + 1):
                if (found := self.texts.get(word[start:end])) is not None:
                    single |= end == start + 1
                    if score[start] + found[1] > score[end]:
                        score[end], came[end] = score[start] + found[1], (start, found[0])
            if not single and score[start] + self.unknown > score[start + 1]:
                score[start + 1], came[start + 1] = score[start] + self.unknown, (start, -1)
        parts, at = [], n
        while at:
            start, found = came[at]
            parts.append([found] if found >= 0 else [self.byte_ids.get(b, 0) for b in word[start:at].encode()])
            at = start
        return [i for part in reversed(parts) for i in part]


def words_column(text: Column, pieces: Pieces) -> Column:
    """The words of a text, in order; together they are its normal form."""
    normal = F.concat(F.lit(SPACE), F.translate(text, " ", SPACE))
    return F.when(F.length(text) > 0, F.regexp_extract_all(normal, F.lit(pieces.word_pattern()), F.lit(0))).otherwise(F.array().cast("array<string>"))


def distinct_words(docs: DataFrame, pieces: Pieces) -> DataFrame:
    """word, occurrences over all documents; summed in each task before it is shuffled."""
    return docs.select(F.explode(words_column(F.col("text"), pieces)).alias("word")).groupBy("word").agg(F.count(F.lit(1)).alias("occurrences"))


def lattice(words: DataFrame, pieces: Pieces) -> DataFrame:
    """Edges word, from, to, id, score of all words; id is -1 for a character that is no piece."""
    n = F.length("word")
    places = words.select("word", "occurrences", F.explode(F.sequence(F.lit(0), n - 1)).alias("from"))
    cut = places.select("word", "occurrences", "from", F.explode(F.sequence(F.col("from") + 1, F.least(F.length("word"), F.col("from") + pieces.longest))).alias("to"))
    cut = cut.withColumn("text", F.expr("substring(word, from + 1, to - from)"))
    table = F.broadcast(pieces.table(words.sparkSession))
    joined = cut.join(table, cut["text"] == table["piece"], "left").filter(F.col("id").isNotNull() | (F.col("to") == F.col("from") + 1))
    return joined.select("word", "occurrences", "from", "to", F.coalesce("id", F.lit(-1)).alias("id"), F.coalesce("score", F.lit(pieces.unknown)).alias("score"))


def _viterbi(edges: Column) -> Column:
    """edges: array of (to, from, id, score) by to, then from. The best path as an array of (to, from, id)."""
    step = "struct<score: double, start: int, id: int>"
    first = F.struct(F.lit(0.0).alias("score"), F.lit(-1).alias("start"), F.lit(-1).alias("id")).cast(step)
    start = F.struct(F.array(first).alias("done"), F.lit(0).alias("at"), first.alias("now"))

    def fold(s: Column, e: Column) -> Column:
        moved = e["to"] != s["at"]
        done = F.when(moved & (s["at"] > 0), F.concat(s["done"], F.array(s["now"]))).otherwise(s["done"])
        mine = F.struct((F.get(done, e["from"])["score"] + e["score"]).alias("score"), e["from"].alias("start"), e["id"].alias("id"))
        # edges into a place come by rising start: only a better score replaces an earlier, longer piece
        now = F.when(moved | (mine["score"] > s["now"]["score"]), mine).otherwise(s["now"])
        return F.struct(done.alias("done"), e["to"].alias("at"), now.alias("now"))

    return F.aggregate(edges, start, fold, lambda s: F.concat(s["done"], F.array(s["now"])))


def _path(best: Column) -> Column:
    """Ids (and start places) along the best path, by walking back from the last place."""
    n = F.size(best)
    state = F.struct((n - 1).alias("at"), F.array().cast("array<struct<start: int, to: int, id: int>>").alias("path"))

    def back(s: Column, _: Column) -> Column:
        here = F.get(best, s["at"])
        edge = F.struct(here["start"].alias("start"), s["at"].alias("to"), here["id"].alias("id"))
        return F.when(s["at"] > 0, F.struct(here["start"].alias("at"), F.concat(F.array(edge), s["path"]).alias("path"))).otherwise(s)

    return F.aggregate(F.sequence(F.lit(1), n), state, back, lambda s: s["path"])


def encode_words(words: DataFrame, pieces: Pieces) -> DataFrame:
    """word, occurrences, ids. words should be a written table of distinct words."""
    tasks = max(1, -(-words.count() // ROWS_A_TASK))
    short = words.filter(F.length("word") <= FOLD_CHARS).repartition(tasks, "word")
    edges = F.sort_array(F.collect_list(F.struct("to", "from", "id", "score")))
    grouped = lattice(short, pieces).groupBy("word").agg(F.first("occurrences").alias("occurrences"), edges.alias("edges"))
    best = grouped.select("word", "occurrences", _viterbi(F.col("edges")).alias("best"))
    path = best.select("word", "occurrences", _path(F.col("best")).alias("path"))
    byte_ids = F.array(*[F.lit(pieces.byte_ids.get(b, 0)) for b in range(256)])
    # an unknown character becomes the ids of its bytes
    as_bytes = lambda e: F.transform(
        F.regexp_extract_all(F.hex(F.encode(F.substring(F.col("word"), e["start"] + 1, F.lit(1)), "UTF-8")), F.lit("(..)"), F.lit(1)),
        lambda h: F.get(byte_ids, F.conv(h, 16, 10).cast("int")),
    )
    known = F.transform("path", lambda e: e["id"])
    with_bytes = F.flatten(F.transform("path", lambda e: F.when(e["id"] >= 0, F.array(e["id"])).otherwise(as_bytes(e))))
    ids = F.when(F.exists("path", lambda e: e["id"] < 0), with_bytes).otherwise(known)
    folded = path.select("word", "occurrences", ids.alias("ids"))
    numbered = _numbered(words.filter(F.length("word") > FOLD_CHARS))
    return folded.unionByName(numbered.join(_long_ids(numbered, pieces), "number").select("word", "occurrences", "ids"))


def _numbered(words: DataFrame) -> DataFrame:
    """The rows of words with a number of their own, written so that it stays theirs."""
    return durable(words.withColumn("number", F.monotonically_increasing_id()), "long-words")


def _long_ids(numbered: DataFrame, pieces: Pieces) -> DataFrame:
    """number, ids of long words (number, word): the lattice by chunks, the fold in blocks; the same scores and ties as for short ones."""
    span = pieces.longest
    chunks = F.regexp_extract_all("word", F.lit(f"(?s).{{1,{CHUNK_CHARS}}}"), F.lit(0))
    behind = numbered.select("number", chunks.alias("chunks"))
    overlapped = F.transform("chunks", lambda c, k: F.struct(c.alias("own"), F.concat(c, F.substring(F.coalesce(F.get(F.col("chunks"), k + 1), F.lit("")), 1, span - 1)).alias("text")))
    cut = behind.select("number", F.posexplode(overlapped).alias("k", "chunk")).select("number", (F.col("k") * CHUNK_CHARS).alias("base"), F.col("chunk.text").alias("text"), F.length("chunk.own").alias("own"))
    places = cut.select("number", "base", "text", F.explode(F.sequence(F.lit(0), F.col("own") - 1)).alias("at"))
    parts = places.select("number", (F.col("base") + F.col("at")).alias("from"), F.explode(F.sequence(F.lit(1), F.least(F.length("text") - F.col("at"), F.lit(span)))).alias("chars"), "at", "text")
    parts = parts.select("number", "from", (F.col("from") + F.col("chars")).alias("to"), F.expr("substring(text, at + 1, chars)").alias("part"))
    table = F.broadcast(pieces.table(numbered.sparkSession))
    joined = parts.join(table, parts["part"] == table["piece"], "left").filter(F.col("id").isNotNull() | (F.col("to") == F.col("from") + 1))
    told = F.when(F.col("id").isNull(), F.concat(F.lit("00"), F.rpad(F.hex(F.encode("part", "UTF-8")), 8, " "))).otherwise(F.concat(F.lpad(F.hex(F.col("to") - F.col("from")), 2, "0"), F.lpad(F.hex("id"), 8, "0")))
    edge = F.struct("to", "from", F.coalesce("score", F.lit(pieces.unknown)).alias("score"), told.alias("told"))
    blocks = joined.groupBy("number", F.floor((F.col("to") - 1) / BLOCK).alias("block")).agg(F.sort_array(F.collect_list(edge)).alias("edges"))
    grouped = blocks.groupBy("number").agg(F.sort_array(F.collect_list(F.struct("block", "edges"))).alias("blocks"))

    def within(recent: Column, edges: Column) -> Column:
        """recent: scores of the last places up to the block. at: the place that edges lead to now; it's closed when the next one begins."""
        first = F.struct(F.lit(-1).alias("at"), F.lit(0.0).alias("score"), F.lit("").alias("told"), recent.alias("recent"), F.lit("").alias("done"))

        def closed(s: Column) -> tuple[Column, Column]:
            kept = F.concat(s["recent"], F.array(s["score"]))
            return F.when(F.size(kept) > span, F.slice(kept, 2, span)).otherwise(kept), F.concat(s["done"], s["told"])

        def fold(s: Column, e: Column) -> Column:
            moved = (e["to"] != s["at"]) & (s["at"] >= 0)
            scores, done = (F.when(moved, c).otherwise(s[n]) for c, n in zip(closed(s), ("recent", "done"), strict=True))
            mine = F.get(scores, F.size(scores) - (e["to"] - e["from"])) + e["score"]
            # edges into a place come by rising start: only a better score replaces an earlier, longer piece
            better = (e["to"] != s["at"]) | (mine > s["score"])
            return F.struct(e["to"].alias("at"), F.when(better, mine).otherwise(s["score"]).alias("score"), F.when(better, e["told"]).otherwise(s["told"]).alias("told"), scores.alias("recent"), done.alias("done"))

        return F.aggregate(edges, first, fold, lambda s: F.struct(closed(s)[0].alias("recent"), closed(s)[1].alias("done")))

    def over(s: Column, b: Column) -> Column:
        got = within(s["recent"], b["edges"])
        return F.struct(got["recent"].alias("recent"), F.concat(s["done"], got["done"]).alias("done"))

    start = F.struct(F.array(F.lit(0.0)).alias("recent"), F.lit("").alias("done"))
    cut_again = lambda text: F.regexp_extract_all(text, F.lit(f".{{1,{ENTRY * BLOCK}}}"), F.lit(0))
    best = durable(grouped.select("number", cut_again(F.aggregate("blocks", start, over, lambda s: s["done"])).alias("best")), "long-best")

    # back from the last place, a block at a time; at: places that are left
    def back(b: Column) -> Column:
        mine = F.get(F.col("best"), b)

        def step(s: Column, _: Column) -> Column:
            entry = F.substring(mine, (s["at"] - b * BLOCK - 1) * ENTRY + 1, F.lit(ENTRY))
            length = F.greatest(F.lit(1), F.conv(F.substring(entry, 1, 2), 16, 10).cast("int"))
            return F.when(s["at"] > b * BLOCK, F.struct((s["at"] - length).alias("at"), F.concat(F.substring(entry, 1, ENTRY), s["path"]).alias("path"))).otherwise(s)

        return step

    def block_back(s: Column, b: Column) -> Column:
        got = F.aggregate(F.sequence(F.lit(1), F.lit(BLOCK)), F.struct(s["at"].alias("at"), F.lit("").alias("path")), back(b))
        return F.struct(got["at"].alias("at"), F.concat(got["path"], s["path"]).alias("path"))

    last = F.size("best") - 1
    places = (last * BLOCK + F.floor(F.length(F.get("best", last)) / ENTRY)).cast("int")
    walk = F.aggregate(F.sequence(last, F.lit(0), F.lit(-1)), F.struct(places.alias("at"), F.lit("").alias("path")), block_back, lambda s: s["path"])
    path = durable(best.select("number", F.regexp_extract_all(walk, F.lit(f".{{{ENTRY}}}"), F.lit(0)).alias("path")), "long-path")
    byte_ids = F.array(*[F.lit(pieces.byte_ids.get(b, 0)) for b in range(256)])
    as_bytes = lambda e: F.transform(F.regexp_extract_all(F.substring(e, 3, 8), F.lit("([0-9A-F]{2})"), F.lit(1)), lambda h: F.get(byte_ids, F.conv(h, 16, 10).cast("int")))
    return path.select("number", F.flatten(F.transform("path", lambda e: F.when(F.substring(e, 1, 2) == "00", as_bytes(e)).otherwise(F.array(F.conv(F.substring(e, 3, 8), 16, 10).cast("int"))))).alias("ids"))


def decode_words(encoded: DataFrame, pieces: Pieces) -> DataFrame:
    """encoded and decoded: the text that the ids stand for (words begin with their spaces)."""
    table = F.broadcast(pieces.byte_table(encoded.sparkSession))
    keys = encoded.columns
    spelled = F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("place", "hex"))), lambda x: x["hex"]), "")
    # the outer form: else Spark infers a filter on the array's size and folds every word once more for it
    each = encoded.filter(F.length("word") <= FOLD_CHARS).select("*", F.posexplode_outer("ids").alias("place", "one"))
    back = each.join(table, each["one"] == table["id"]).drop("one", "id").groupBy("word").agg(*[F.first(c).alias(c) for c in keys if c != "word"], spelled.alias("hex"))
    # long words go by number, so that not every id carries its word
    numbered = _numbered(encoded.filter(F.length("word") > FOLD_CHARS))
    one = numbered.select("number", F.posexplode_outer("ids").alias("place", "one"))
    long = one.join(table, one["one"] == table["id"]).groupBy("number").agg(spelled.alias("hex")).join(numbered, "number").select(*keys, "hex")
    return back.select(*keys, "hex").unionByName(long).select(*keys, F.decode(F.unhex("hex"), "UTF-8").alias("decoded"))


def encode_vocabulary(docs: DataFrame, model_file: str) -> DataFrame:
    """Every distinct word of docs: word, occurrences, ids, decoded."""
    pieces = Pieces(load_pieces(model_file))
    words = durable(distinct_words(docs, pieces), "words")
    return decode_words(encode_words(words, pieces), pieces)


def _document_ids(docs: DataFrame, pieces: Pieces) -> DataFrame:
    """row_key, doc_id, text_hash, ids of each row in the order of its words. Equal words are segmented once and joined back by word."""
    encoded = durable(encode_words(durable(distinct_words(docs, pieces), "words"), pieces), "encoded").select("word", "ids")
    keyed = docs.select(F.monotonically_increasing_id().alias("row_key"), F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(F.coalesce("text", F.lit(""))).alias("text_hash"), words_column(F.col("text"), pieces).alias("words"))
    placed = keyed.select("row_key", "doc_id", "text_hash", F.posexplode_outer("words").alias("place", "word"))
    joined = placed.join(encoded, "word", "left").groupBy("row_key", "doc_id", "text_hash").agg(F.array_sort(F.collect_list(F.struct("place", "ids"))).alias("parts"))
    return joined.select("row_key", "doc_id", "text_hash", F.flatten(F.filter(F.transform("parts", lambda p: p["ids"]), lambda x: x.isNotNull())).alias("ids"))


def encode_documents(docs: DataFrame, model_file: str) -> DataFrame:
    """doc_id and ids of each document in order; equal rows and null ids keep a row each."""
    return _document_ids(docs, Pieces(load_pieces(model_file))).select("doc_id", "ids")


def document_digests(docs: DataFrame, model_file: str) -> DataFrame:
    """A row per document: doc_id, n_ids, ids_sha256 of the ids in order (written out with spaces between), and round_trip: whether the ids decode to the whole text.

    The ids are put together and decoded per document; only a hash of the text goes along to be compared.
    """
    pieces = Pieces(load_pieces(model_file))
    spelled = {i: p.replace(SPACE, " ").encode() for p, (i, _) in pieces.texts.items()} | {i: bytes([b]) for b, i in pieces.byte_ids.items()}

    def decoded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            # a text's first word begins with a space that isn't the text's
            texts = [b"".join([spelled.get(i, b"") for i in ids])[1:].decode(errors="replace") for ids in batch.column(3).to_pylist()]
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in (1, 2, 3)), pa.array(texts, pa.string())], names=["doc_id", "text_hash", "ids", "decoded"])

    back = _document_ids(docs, pieces).mapInArrow(decoded, "doc_id long, text_hash long, ids array<int>, decoded string")
    return back.select("doc_id", F.size("ids").cast("long").alias("n_ids"), F.sha2(F.array_join(F.col("ids").cast("array<string>"), " "), 256).alias("ids_sha256"), (F.xxhash64("decoded") == F.col("text_hash")).alias("round_trip"))
