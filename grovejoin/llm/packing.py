"""Order-preserving packing of token sequences by dynamic programming.

Documents stay in the order of the table's rows and are cut into windows of at most `width` tokens. Windows may
end at a document's end for nothing, at a sentence's end for SENTENCE_COST, and at places that fill windows for
HARD_COST; a window also costs WINDOW_COST and the tokens of padding that it needs, none if its length is a power
of two. With f(j) = min over i of f(i) + width - (b_j - b_i) + cut(j), over the cut places b, the term to be
minimised is f(i) + b_i, so one monotone queue over the last `width` tokens gives each f(j) in constant time;
the few pairs of places that lie a power of two apart are looked at besides.

Each task packs the rows of its own partition as they come, RUN_TOKENS tokens at a time: nothing is shuffled,
memory is bounded, and a key of many rows or a very long document burdens no other task. What is left at a run's
end is cut into windows of powers of two. Where another order than the table's is wanted, sort the table first.

Defined results: a null or empty text is one closing token; equal rows, ties and null ids are packed like any
others; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import os
import re
import zlib
from collections import deque
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

WIDTH, CLOSING = 4096, 2
#: In tokens of padding. Of the sentence ends in SENTENCE_CELL tokens the last is offered.
SENTENCE_COST, HARD_COST, WINDOW_COST, SENTENCE_CELL = 1, 20, 8, 4
RUN_TOKENS = 4_000_000
#: Entries of each cache of a tokenizing task; a full cache starts anew.
CHUNKS = 600_000


def _byte_letters() -> dict[int, int]:
    """Byte-level BPE writes bytes as letters: printable Latin-1 bytes as themselves, the others as the letters from U+0100 on."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    hidden = [b for b in range(256) if b not in shown]
    return {b: b for b in shown} | {b: 0x100 + k for k, b in enumerate(hidden)}


class Tokenizer:
    """Ids as 2-byte little-endian strings.

    No token spans white space, so a text's ids are those of its chunks between white space, one after
    another; they are looked up in a cache. In texts of ASCII and Latin letters in their normal forms, words
    are lower-cased at once, a full stop or comma between a word and white space is split off, and the
    words that aren't cached go to the tokenizer's model straight away. All else goes to the whole tokenizer.
    """

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        import regex
        from tokenizers import Tokenizer as Loaded

        self.loaded = Loaded.from_file(path)
        self.model = self.loaded.model
        self.letters = _byte_letters()
        # fixed value: the word pattern that the tokenizer's file declares
        self.pattern = regex.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+")
        # other characters than those above, control strings, and marks that a full stop or comma would be one word with
        self.odd = re.compile("[^\t\n\x20-\x7e\xa1-\u012f\u0131-\u024f]|<\\||(?:[^\\s\\w]|_)[.,](?:\\s|\\Z)")
        self.odd_space = re.compile("[\x1c-\x1f]")
        self.space = regex.compile(r"\s+")
        self.plain: dict[str, bytes] = {}
        self.whole: dict[str, bytes] = {}

    def _word(self, word: str) -> bytes:
        mapped = word if word.isascii() else word.encode().decode("latin-1").translate(self.letters)
        return b"".join([t.id.to_bytes(2, "little") for t in self.model.tokenize(mapped)])

    def _learn_plain(self, fresh: set[str]) -> None:
        for chunk in fresh:
            self.plain[chunk] = self._word(chunk) if chunk.isalpha() else b"".join(map(self._word, self.pattern.findall(chunk)))

    def _learn_whole(self, fresh: set[str]) -> None:
        chunks = list(fresh)
        for chunk, got in zip(chunks, self.loaded.encode_batch_fast(chunks, add_special_tokens=False), strict=True):
            self.whole[chunk] = np.array(got.ids, "<u2").tobytes()

    def encode_all(self, texts: list[str]) -> list[bytes]:
        plain, whole, order = [], [], []
        for text in texts:
            if self.odd.search(text):
                # str.split() also splits at \x1c-\x1f, which the pattern's \s doesn't
                whole.append(self.space.split(text) if self.odd_space.search(text) else text.split())
                order.append((self.whole, whole[-1]))
            else:
                low = text.lower().replace(". ", " . ").replace(", ", " , ").replace(".\n", " .\n").replace(",\n", " ,\n")
                plain.append((low[:-1] + " " + low[-1] if low[-1:] in (".", ",") else low).split())
                order.append((self.plain, plain[-1]))
        for cache, parts, learn in ((self.plain, plain, self._learn_plain), (self.whole, whole, self._learn_whole)):
            seen = set().union(*parts)
            if len(cache) + len(seen) > CHUNKS:
                cache.clear()
            learn(seen - cache.keys())
        return [b"".join(map(cache.__getitem__, parts)) for cache, parts in order]

    def sentence_ends(self) -> np.ndarray:
        """For each id, whether its token ends a sentence."""
        vocab = self.loaded.get_vocab()
        out = np.zeros(1 << 16, bool)
        for token, k in vocab.items():
            out[k] = token.removesuffix("</w>")[-1:] in (".", "!", "?")
        return out


def _encoded(batches: Iterator[pa.RecordBatch], tokenizer: Tokenizer) -> Iterator[tuple[int | None, bytes]]:
    """doc_id and the 2-byte ids of each row (doc_id, text), the closing id behind."""
    closing = CLOSING.to_bytes(2, "little")
    for batch in batches:
        texts, names = batch.column(1), batch.column(0).to_pylist()
        for lo in range(0, batch.num_rows, 512):
            hi = min(lo + 512, batch.num_rows)
            yield from zip(names[lo:hi], [x + closing for x in tokenizer.encode_all([texts[i].as_py() or "" for i in range(lo, hi)])], strict=True)


def tokenized(docs: DataFrame, path: str) -> DataFrame:
    """doc_id and ids: the 2-byte ids of the text with the closing id behind; narrow."""

    def encoded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = Tokenizer(path)
        for batch in batches:
            rows = list(_encoded(iter([batch]), tokenizer))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([x for _, x in rows], pa.binary())], names=["doc_id", "ids"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(encoded, "doc_id long, ids binary")


def cut_places(ids: np.ndarray, ends: np.ndarray, sentence_end: np.ndarray, width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """Places where a window may end, and what each costs. ends: where documents end.

    At most one sentence end in SENTENCE_CELL tokens is offered; besides, every multiple of width, and behind the last one
    places that cut the rest into powers of two.
    """
    total = int(ends[-1])
    soft = np.flatnonzero(sentence_end[ids]) + 1
    soft = soft[np.append(np.diff(soft // SENTENCE_CELL) > 0, True)] if len(soft) else soft
    rest, at, tail = total % width, total - total % width, []
    while rest:
        part = 1 << rest.bit_length() - 1
        at, rest = at + part, rest - part
        tail.append(at)
    hard = np.concatenate([np.arange(width, total + 1, width), np.array(tail, np.int64)])
    places = np.unique(np.concatenate([ends, soft, hard]))
    cost = np.full(len(places), HARD_COST)
    cost[np.isin(places, soft, assume_unique=True)] = SENTENCE_COST
    cost[np.isin(places, ends)] = 0
    return places, cost


def free_steps(places: list[int], width: int = WIDTH) -> dict[int, list[int]]:
    """Of each place (numbered from 1; 0 is the start), the earlier places from which a window's length is a power of two below width."""
    at = np.concatenate([[0], np.array(places, np.int64)])
    found: dict[int, list[int]] = {}
    step = 1
    while step < width:
        i = np.searchsorted(at, at - step)
        for j in np.flatnonzero(at[i] == at - step).tolist():
            found.setdefault(j, []).append(int(i[j]))
        step *= 2
    return found


def best_cuts(places: list[int], cost: list[int], width: int = WIDTH) -> list[int]:
    """The cut places of least total cost; the last place is always one. No gap between places may pass width."""
    at, best, came, free = [0, *places], [0], [0], free_steps(places, width)
    queue = deque([(0, 0, 0)])  # (f(i) + b_i, b_i, i), increasing in the first
    for j in range(1, len(at)):
        here = at[j]
        low = here - width
        while queue[0][1] < low:
            queue.popleft()
        value, _, i = queue[0]
        f = value + width - here
        if j in free:
            for other in free[j]:
                if best[other] < f:
                    f, i = best[other], other
        f += cost[j - 1] + WINDOW_COST
        best.append(f)
        came.append(i)
        key = f + here
        while queue and queue[-1][0] >= key:
            queue.pop()
        queue.append((key, here, j))
    cuts, j = [], len(at) - 1
    while j:
        cuts.append(at[j])
        j = came[j]
    return cuts[::-1]


_PIECE = pa.schema([(n, pa.int64()) for n in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")])


def _run_pieces(held: list[tuple[int | None, np.ndarray]], sentence_end: np.ndarray, first_sequence: int, width: int) -> tuple[pa.RecordBatch, int]:
    """Pieces of one run of documents, and the number of windows it took."""
    ids = np.concatenate([x for _, x in held])
    ends = np.cumsum([len(x) for _, x in held])
    places, cost = cut_places(ids, ends, sentence_end, width)
    cuts = np.array(best_cuts(places.tolist(), cost.tolist(), width))
    bounds = np.unique(np.concatenate([cuts, ends]))
    starts = np.concatenate([[0], bounds[:-1]])
    doc = np.searchsorted(ends, starts, side="right")
    window = np.searchsorted(cuts, starts, side="right")
    doc_start, window_start = np.concatenate([[0], ends[:-1]])[doc], np.concatenate([[0], cuts[:-1]])[window]
    wide = ids.astype("<u4")
    sums = [zlib.crc32(wide[a:b]) for a, b in zip(starts.tolist(), bounds.tolist(), strict=True)]
    lengths = np.diff(np.concatenate([[0], ends]))
    names = [held[k][0] for k in doc.tolist()]
    columns = [names, starts - doc_start, bounds - starts, sums, lengths[doc], first_sequence + window, starts - window_start]
    return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], schema=_PIECE), len(cuts)


def pack_documents(docs: DataFrame, tokenizer_path: str, width: int = WIDTH, run_tokens: int = RUN_TOKENS) -> DataFrame:
    """A row per piece of a document: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset. A sequence_id is partition << 32 | window. Narrow."""

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = Tokenizer(tokenizer_path)
        sentence_end = tokenizer.sentence_ends()
        base, windows, tokens = TaskContext.get().partitionId() << 32, 0, 0
        held: list[tuple[int | None, np.ndarray]] = []
        for doc, ids in _encoded(batches, tokenizer):
            held.append((doc, np.frombuffer(ids, "<u2")))
            tokens += len(held[-1][1])
            if tokens >= run_tokens:
                out, n = _run_pieces(held, sentence_end, base + windows, width)
                yield out
                held, tokens, windows = [], 0, windows + n
        if held:
            yield _run_pieces(held, sentence_end, base + windows, width)[0]

    given = docs.select(F.col("doc_id").cast("long"), "text")
    return given.mapInArrow(packed, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long")


def window_report(pieces: DataFrame, width: int = WIDTH) -> DataFrame:
    """windows, tokens, padding (none where a window's length is a power of two), the share of real tokens, and cuts inside documents."""
    by = pieces.groupBy("sequence_id").agg(F.sum("length").alias("tokens"), F.sum((F.col("start") + F.col("length") < F.col("doc_tokens")).cast("long")).alias("cuts"))
    short = F.when(F.bit_count("tokens") == 1, 0).otherwise(width - F.col("tokens"))
    return by.agg(F.count(F.lit(1)).alias("windows"), F.sum("tokens").alias("tokens"), F.sum(short).alias("padding"), (F.sum("tokens") / F.sum(F.col("tokens") + short)).alias("filled"), F.sum("cuts").alias("cuts"))
