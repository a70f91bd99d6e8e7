"""Toxicity by a bidirectional gated recurrent network with attention pooling, trained and run in numpy.

Inputs. A text's words (lower-cased runs of letters) become vectors from two sources. Words: a table learnt
for the words of the fitting sample, with one entry for all others, and the word's log-odds in that sample.
Characters: the mean of learnt vectors of the word's trigrams, and the largest and the mean log-odds of its
runs of 5 characters, all by hash buckets. Windows of WINDOW words, STRIDE words apart and so overlapping,
run through gated units in both directions; attention pools a window's states into one vector, and a
logistic unit scores it. A document's score is that of its most toxic window.

Fitting. Labels are of documents, not windows. Words' log-odds over the fitting sample say which windows of
a toxic document most likely made it so; the network is trained on these against windows of clean documents,
then each round exchanges them for the windows that it finds itself. The sample is bounded by FIT_ROWS
labelled documents a class, taken by hash of doc_id, of at most FIT_CHARS characters each (both parameters);
everything else covers all rows. Rows with crc32(doc_id) mod 3 = 1 are never learnt from. Inputs are
texts alone. All draws are seeded, so the same tables give the same model.

Defined results: null, empty and wordless texts get the score of an empty window; with no labelled row of
either class all scores are 0; labels that are null or belong to no document don't count; several labels of
a document count as toxic if one is; equal texts get equal scores; extra columns are ignored.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

THRESHOLD = 0.7
#: Neighbouring windows share three quarters of their words.
WINDOW, STRIDE = 24, 6
HIDDEN, POOL, WORD_DIM, CHAR_DIM = 8, 4, 6, 6
INPUTS = WORD_DIM + CHAR_DIM + 3
#: Hash buckets of trigrams and of 5-character runs.
TRIGRAMS, RUNS = 1 << 12, 1 << 19
FIT_ROWS, FIT_CHARS, FIT_WORDS = 1500, 30_000, 20_000
STEPS, BATCH, ROUNDS, RATE, WORD_DROPOUT = 110, 128, 2, 0.02, 0.3
#: One in so many documents of the sample sets the threshold and isn't trained on.
CALIBRATE = 4
#: Vectors of so many words are kept by a scoring task; windows scored at once.
CACHE, AT_ONCE = 250_000, 4096
#: The update gate's input at places without a word: the state passes through.
HOLD = 40.0

_WORD = re.compile(r"[^\W\d_]+")


def words_of(text: str | None) -> list[str]:
    return _WORD.findall((text or "").lower())


def character_buckets(words: list[str], size: int, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all runs of `size` characters of the words between marks, and how many each word has (0 for shorter ones)."""
    framed = "".join([f"<{w}>" for w in words])
    codes = np.frombuffer(framed.encode("utf-32-le"), np.uint32).astype(np.uint64)
    lengths = np.fromiter(map(len, words), np.int64, len(words)) + 2
    if len(codes) < size:
        return np.zeros(0, np.int64), np.zeros(len(words), np.int64)
    n = len(codes) - size + 1
    mixed = np.zeros(n, np.uint64)
    for k in range(size):
        mixed = mixed * np.uint64(1_000_003) + codes[k : k + n]
    mixed = (mixed * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(40)
    ends = np.cumsum(lengths)
    counts = np.maximum(lengths - size + 1, 0)
    whole = np.arange(n) + size <= np.repeat(ends, lengths)[:n]
    return (mixed[whole] % np.uint64(buckets)).astype(np.int64), counts


def _by_word(values: np.ndarray, counts: np.ndarray, how) -> np.ndarray:
    """how.reduceat over each word's values; 0 for words without any."""
    out = np.zeros((len(counts), *values.shape[1:]), np.float32)
    some = counts > 0
    if some.any():
        out[some] = how.reduceat(values, np.concatenate([[0], np.cumsum(counts[some])[:-1]]))
    return out


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * np.tanh(0.5 * x) + 0.5


class Network:
    """Parameters in one dictionary of float32 arrays; word 0 stands for every word outside the table."""

    def __init__(self, vocabulary: dict[str, int], odds: np.ndarray, run_odds: np.ndarray, seed: int = 5):
        self.vocabulary, self.odds, self.run_odds = vocabulary, odds.astype(np.float32), run_odds.astype(np.float32)
        rng = np.random.default_rng(seed)
        draw = lambda *shape, scale: rng.normal(0, scale, shape).astype(np.float32)
        h = HIDDEN
        self.p = {
            "words": draw(len(vocabulary) + 1, WORD_DIM, scale=0.05), "chars": draw(TRIGRAMS, CHAR_DIM, scale=0.05),
            **{f"{n}{d}": draw(*shape, scale=shape[0] ** -0.5) for d in "fb" for n, shape in (("wx", (INPUTS, 3 * h)), ("wh", (h, 3 * h)))},
            "bf": np.zeros(3 * h, np.float32), "bb": np.zeros(3 * h, np.float32),
            "wa": draw(2 * h, POOL, scale=0.3), "va": draw(POOL, scale=0.3), "wo": draw(2 * h, scale=0.3), "bo": np.array([-2.0], np.float32),
        }

    def lookup(self, words: list[str]) -> tuple:
        """What a word's vector is made of: its row, its trigrams and their counts, and the three log-odds."""
        ids = np.array([self.vocabulary.get(w, 0) for w in words], np.int64)
        grams, sizes = character_buckets(words, 3, TRIGRAMS)
        runs, counts = character_buckets(words, 5, RUNS)
        told = self.run_odds[runs]
        odds = np.stack([self.odds[ids], _by_word(told, counts, np.maximum), _by_word(told, counts, np.add) / np.maximum(counts, 1)], axis=1)
        return ids, grams, sizes, odds.astype(np.float32)

    def inputs(self, found: tuple) -> np.ndarray:
        ids, grams, sizes, odds = found
        chars = _by_word(self.p["chars"][grams], sizes, np.add) / np.maximum(sizes, 1)[:, None]
        return np.concatenate([self.p["words"][ids], chars, odds], axis=1).astype(np.float32)

    def sums(self, x: np.ndarray, direction: str) -> np.ndarray:
        return x @ self.p[f"wx{direction}"] + self.p[f"b{direction}"]

    def attend(self, states: np.ndarray, filled: np.ndarray) -> tuple[np.ndarray, ...]:
        """states: (places, windows, 2 * HIDDEN). Score, pooled state, weights and what they come from."""
        t, n, width = states.shape
        mid = np.tanh(states.reshape(-1, width) @ self.p["wa"])
        weight = np.where(filled, (mid @ self.p["va"]).reshape(t, n), -1e9)
        weight = np.exp(weight - weight.max(axis=0)) * filled
        weight /= np.maximum(weight.sum(axis=0), 1e-9)
        pooled = np.einsum("tn,tnh->nh", weight, states)
        return _sigmoid(pooled @ self.p["wo"] + self.p["bo"]), pooled, weight, mid.reshape(t, n, -1)

    def gradients(self, x: np.ndarray, filled: np.ndarray, target: np.ndarray) -> tuple[dict, np.ndarray]:
        """Of the mean cross-entropy: by parameter behind the inputs, and by input vector. x: (places, windows, INPUTS)."""
        p, h = self.p, HIDDEN
        t, n, _ = x.shape
        states, trace = np.zeros((t, n, 2 * h), np.float32), {}
        for d, order, at in (("f", range(t), 0), ("b", range(t - 1, -1, -1), h)):
            sums = self.sums(x.reshape(-1, INPUTS), d).reshape(t, n, 3 * h)
            sums[:, :, h : 2 * h] += HOLD * ~filled[:, :, None]
            now, steps = np.zeros((n, h), np.float32), []
            for k in order:
                s = now @ p[f"wh{d}"]
                gates = _sigmoid(sums[k, :, : 2 * h] + s[:, : 2 * h])
                r, z = gates[:, :h], gates[:, h:]
                c = np.tanh(sums[k, :, 2 * h :] + r * s[:, 2 * h :])
                steps.append((k, now, r, z, c, s[:, 2 * h :]))
                now = c + z * (now - c)
                states[k, :, at : at + h] = now
            trace[d] = steps
        score, pooled, weight, mid = self.attend(states, filled)
        err = ((score - target) / n).astype(np.float32)
        g: dict[str, np.ndarray] = {"bo": np.array([err.sum()]), "wo": pooled.T @ err}
        d_pooled = err[:, None] * p["wo"]
        d_weight = np.einsum("tnh,nh->tn", states, d_pooled)
        d_logit = weight * (d_weight - (weight * d_weight).sum(axis=0))
        d_mid = (d_logit[:, :, None] * p["va"] * (1 - mid * mid)).reshape(-1, POOL)
        g["va"] = mid.reshape(-1, POOL).T @ d_logit.reshape(-1)
        g["wa"] = states.reshape(-1, 2 * h).T @ d_mid
        d_states = weight[:, :, None] * d_pooled + (d_mid @ p["wa"].T).reshape(states.shape)
        d_x = np.zeros_like(x)
        for d, at in (("f", 0), ("b", h)):
            d_now, wh = np.zeros((n, h), np.float32), p[f"wh{d}"]
            d_gates = np.zeros((t, n, 3 * h), np.float32)
            g[f"wh{d}"] = np.zeros_like(wh)
            for k, before, r, z, c, s in reversed(trace[d]):
                d_new = d_now + d_states[k, :, at : at + h]
                d_c = d_new * (1 - z) * (1 - c * c)
                d_z = d_new * (before - c) * z * (1 - z)
                d_r = d_c * s * r * (1 - r)
                d_gates[k] = np.concatenate([d_r, d_z, d_c], axis=1)
                d_sum = np.concatenate([d_r, d_z, d_c * r], axis=1)
                d_now = d_new * z + d_sum @ wh.T
                g[f"wh{d}"] += before.T @ d_sum
            flat = d_gates.reshape(-1, 3 * h)
            g[f"wx{d}"], g[f"b{d}"] = x.reshape(-1, INPUTS).T @ flat, flat.sum(axis=0)
            d_x += (flat @ p[f"wx{d}"].T).reshape(x.shape)
        return g, d_x


def windows(n: int) -> np.ndarray:
    """First words of a text's windows; together they cover all words."""
    return np.arange(0, max(1, n - WINDOW + STRIDE), STRIDE)


class Scorer:
    """Scores texts with a fixed network; keeps the input sums of words it has met, one table per gate and direction."""

    def __init__(self, net: Network):
        self.net = net
        self.known: dict[str, int] = {}
        self.tables: dict[str, list[np.ndarray]] = {}
        self.recurrent = {d: [np.ascontiguousarray(net.p[f"wh{d}"][:, k * HIDDEN : (k + 1) * HIDDEN]) for k in range(3)] for d in "fb"}
        self._clear()

    def _clear(self) -> None:
        self.known.clear()
        rows = lambda value: np.full((CACHE + 1, HIDDEN), value, np.float32) if not self.tables else None
        if not self.tables:
            self.tables = {d: [rows(0), rows(0), rows(0)] for d in "fb"}
        for d in "fb":
            self.tables[d][1][0] = HOLD

    def _learn(self, fresh: list[str]) -> None:
        base = len(self.known) + 1
        for d in "fb":
            need = base + len(fresh)
            if need > len(self.tables[d][0]):  # one batch with more words than the cache has room for
                self.tables[d] = [np.concatenate([t, np.zeros((need - len(t), HIDDEN), np.float32)]) for t in self.tables[d]]
        x = self.net.inputs(self.net.lookup(fresh))
        for d in "fb":
            sums = self.net.sums(x, d)
            for k in range(3):
                self.tables[d][k][base : base + len(fresh)] = sums[:, k * HIDDEN : (k + 1) * HIDDEN]
        self.known.update(zip(fresh, range(base, base + len(fresh)), strict=True))

    def _scores(self, ids: np.ndarray) -> np.ndarray:
        """ids: (windows, WINDOW)."""
        places = np.ascontiguousarray(ids.T)
        t, n = places.shape
        states = np.zeros((t, n, 2 * HIDDEN), np.float32)
        for d, order, at in (("f", range(t), 0), ("b", range(t - 1, -1, -1), HIDDEN)):
            tr, tz, tc = self.tables[d]
            wr, wz, wc = self.recurrent[d]
            now = np.zeros((n, HIDDEN), np.float32)
            for k in order:
                here = places[k]
                r = tr.take(here, axis=0)
                r += now @ wr
                r *= 0.5
                np.tanh(r, out=r)
                r += 1
                r *= now @ wc
                r *= 0.5  # the reset gate times the state's part of the candidate
                r += tc.take(here, axis=0)
                np.tanh(r, out=r)
                z = tz.take(here, axis=0)
                z += now @ wz
                z *= 0.5
                np.tanh(z, out=z)
                z += 1
                z *= 0.5
                now -= r
                now *= z
                now += r
                states[k, :, at : at + HIDDEN] = now
        return self.net.attend(states, places > 0)[0]

    def window_scores(self, texts: list[list[str]]) -> list[np.ndarray]:
        seen = set().union(*texts)
        if len(self.known) + len(seen) > CACHE:
            self._clear()
        if fresh := list(seen.difference(self.known)):
            self._learn(fresh)
        at = self.known.__getitem__
        firsts = [windows(len(t)) for t in texts]
        counts = [len(f) for f in firsts]
        ids = np.zeros((sum(counts), WINDOW), np.int64)
        row = 0
        for text, first in zip(texts, firsts, strict=True):
            codes = np.zeros(int(first[-1]) + WINDOW, np.int64)
            codes[: len(text)] = list(map(at, text))
            ids[row : row + len(first)] = np.lib.stride_tricks.sliding_window_view(codes, WINDOW)[first]
            row += len(first)
        if not texts:
            return []
        scores = np.concatenate([self._scores(ids[k : k + AT_ONCE]) for k in range(0, len(ids), AT_ONCE)])
        return np.split(scores, np.cumsum(counts)[:-1])


def _log_odds(one: np.ndarray, zero: np.ndarray, n1: int, n0: int) -> np.ndarray:
    """Of being held by a toxic document, shrunk towards 0 where few documents speak."""
    both = one + zero
    return (np.log((one + 0.5) / (n1 + 1)) - np.log((zero + 0.5) / (n0 + 1))) * both / (both + 4) * (both >= 3)


def fit(texts: list[str | None], toxic: list[int], seed: int = 5) -> Network | None:
    """A network from labelled texts, or None if a class is missing."""
    rng = np.random.default_rng(seed)
    parts = [words_of(t) for t in texts]
    every = np.array(toxic)
    if not (every == 1).any() or not (every == 0).any():
        return None
    aside = np.zeros(len(every), bool)
    for k in (0, 1):
        of = np.flatnonzero(every == k)
        aside[of[: len(of) // CALIBRATE]] = True
    both = aside.any() and (every[aside] == 1).any() and (every[aside] == 0).any()
    net = _train_all([p for p, a in zip(parts, aside, strict=True) if not a], every[~aside], rng, seed)
    _calibrate(net, *(([p for p, a in zip(parts, aside, strict=True) if a], every[aside]) if both else (parts, every)))
    return net


def _train_all(parts: list[list[str]], target: np.ndarray, rng: np.random.Generator, seed: int) -> Network:
    n1, n0 = int((target == 1).sum()), int((target == 0).sum())
    held, run_held = [Counter(), Counter()], [np.zeros(RUNS), np.zeros(RUNS)]
    for words, label in zip(parts, target.tolist(), strict=True):
        own = sorted(set(words))
        held[label].update(own)
        run_held[label][np.unique(character_buckets(own, 5, RUNS)[0])] += 1
    counts = held[0] + held[1]
    table = sorted((w for w, c in counts.items() if c >= 3), key=lambda w: (-counts[w], w))[:FIT_WORDS]
    vocabulary = {w: k + 1 for k, w in enumerate(table)}
    tally = lambda k: np.array([0.0] + [held[k][w] for w in table])
    odds = _log_odds(tally(1), tally(0), n1, n0)
    net = Network(vocabulary, odds, _log_odds(run_held[1], run_held[0], n1, n0), seed)

    def spans(of: list[int], pick) -> list[list[str]]:
        return [parts[k][f : f + WINDOW] for k in of for f in pick(k)]

    by_odds = [net.lookup(words)[3].max(axis=1, initial=0) for words in parts]

    def likeliest(k: int) -> list[int]:
        first = windows(len(parts[k]))
        return [int(first[np.argmax([by_odds[k][f : f + WINDOW].sum() for f in first])])]

    bad, good = np.flatnonzero(target == 1).tolist(), np.flatnonzero(target == 0).tolist()
    some = lambda k: rng.choice(windows(len(parts[k])), 3).tolist()
    positive, negative = spans(bad, likeliest), spans(good, some) + spans(good, likeliest)
    adam = {k: [np.zeros_like(v), np.zeros_like(v)] for k, v in net.p.items()}
    step = 0
    for turn in range(ROUNDS):
        for _ in range(STEPS):
            half = BATCH // 2
            chosen = [positive[i] for i in rng.integers(0, len(positive), half)] + [negative[i] for i in rng.integers(0, len(negative), half)]
            step += 1
            _train(net, chosen, np.repeat([1.0, 0.0], half).astype(np.float32), adam, step, rng)
        if turn + 1 < ROUNDS:  # the windows that the network itself finds most toxic
            found = Scorer(net).window_scores(parts)
            top = lambda k: [int(windows(len(parts[k]))[np.argmax(found[k])])]
            positive, negative = spans(bad, top), spans(good, some) + spans(good, top)
    return net


def _train(net: Network, chosen: list[list[str]], target: np.ndarray, adam: dict, step: int, rng: np.random.Generator) -> None:
    distinct = sorted({w for words in chosen for w in words})
    place = {w: k + 1 for k, w in enumerate(distinct)}
    ids = np.zeros((WINDOW, len(chosen)), np.int64)
    for k, words in enumerate(chosen):
        ids[: len(words), k] = [place[w] for w in words]
    found = net.lookup(distinct)
    rows, grams, sizes, odds = found
    hidden = rng.random(len(distinct)) < WORD_DROPOUT  # as if these weren't in the table
    rows[hidden], odds[hidden, 0] = 0, 0
    vectors = np.concatenate([np.zeros((1, INPUTS), np.float32), net.inputs(found)])
    g, d_x = net.gradients(vectors[ids], ids > 0, target)
    by_word = np.stack([np.bincount(ids.ravel(), d_x[:, :, c].ravel(), len(vectors)) for c in range(WORD_DIM + CHAR_DIM)], axis=1)[1:]
    g["words"], g["chars"] = np.zeros_like(net.p["words"]), np.zeros_like(net.p["chars"])
    np.add.at(g["words"], rows, by_word[:, :WORD_DIM])
    np.add.at(g["chars"], grams, np.repeat(by_word[:, WORD_DIM:] / np.maximum(sizes, 1)[:, None], sizes, axis=0))
    for name, grad in g.items():
        m, v = adam[name]
        m += 0.1 * (grad - m)
        v += 0.01 * (grad * grad - v)
        net.p[name] = (net.p[name] - RATE * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-6) - (1e-5 * net.p[name] if net.p[name].ndim > 1 else 0)).astype(np.float32)


def _calibrate(net: Network, parts: list[list[str]], target: np.ndarray) -> None:
    """Shift the last unit so that THRESHOLD parts the fitting sample's documents with the fewest mistakes, counted per class."""
    best = np.array([s.max() for s in Scorer(net).window_scores(parts)], float)
    logit = np.log(np.clip(best, 1e-6, 1 - 1e-6)) - np.log(1 - np.clip(best, 1e-6, 1 - 1e-6))
    order = np.argsort(logit)
    levels = logit[order]
    wrong1 = np.concatenate([[0], np.cumsum(target[order] == 1)]) / (target == 1).sum()
    right0 = np.concatenate([[0], np.cumsum(target[order] == 0)]) / (target == 0).sum()
    loss = wrong1 + 2 * (1 - right0)  # to reject a clean document is the worse mistake
    k = np.flatnonzero(loss <= loss.min() + 1e-12)
    k = int(k[len(k) // 2])
    lo, hi = levels[max(k - 1, 0)], levels[min(k, len(levels) - 1)]
    net.p["bo"] = (net.p["bo"] + np.log(THRESHOLD / (1 - THRESHOLD)) - (lo + hi) / 2).astype(np.float32)


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def fit_sample(docs: DataFrame, labels: DataFrame, rows: int = FIT_ROWS, chars: int = FIT_CHARS) -> tuple[list, list]:
    """At most `rows` texts of each class: labelled rows in the order of a hash of doc_id, held-out rows left out."""
    usable = labels.select(F.col("doc_id").cast("long").alias("id"), "toxic").filter(F.col("id").isNotNull() & F.col("toxic").isin(0, 1) & ~held_out(F.col("id")))
    usable = usable.groupBy("id").agg(F.max("toxic").alias("toxic"))
    picked = [usable.filter(F.col("toxic") == k).orderBy(F.xxhash64("id"), "id").limit(2 * rows) for k in (0, 1)]
    picked = picked[0].unionByName(picked[1])  # 4 * rows at most
    got = (
        docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(F.broadcast(picked), F.col("doc_id") == F.col("id"))
        .filter(F.char_length("text") <= chars).groupBy("doc_id").agg(F.max("text").alias("text"), F.max("toxic").alias("toxic"))
        .orderBy(F.xxhash64("doc_id"), "doc_id").collect()
    )
    kept = [r for k in (0, 1) for r in [r for r in got if r["toxic"] == k][:rows]]
    return [r["text"] for r in kept], [r["toxic"] for r in kept]


def fitted(docs: DataFrame, labels: DataFrame, **bounds: int) -> Network | None:
    return fit(*fit_sample(docs, labels, **bounds))


def score_documents(docs: DataFrame, net: Network | None, name: str = "score") -> DataFrame:
    """All columns of docs and a score under a name that they don't have; narrow."""
    model = docs.sparkSession.sparkContext.broadcast(net)  # a few MB: FIT_WORDS and TRIGRAMS bound it
    schema = docs.schema.fieldNames()
    text_at = schema.index("text")

    def scored(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        net = model.value
        scorer = net and Scorer(net)
        for batch in batches:
            for lo in range(0, batch.num_rows, 64):
                part = batch.slice(lo, 64)
                texts = [words_of(part.column(text_at)[i].as_py()) for i in range(part.num_rows)]
                best = [float(s.max()) for s in scorer.window_scores(texts)] if scorer else [0.0] * len(texts)
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(best, pa.float64())], names=[*schema, name])

    return docs.mapInArrow(scored, _with_score(docs, name))


def _with_score(docs: DataFrame, name: str):
    from pyspark.sql.types import DoubleType, StructField, StructType

    return StructType([*docs.schema.fields, StructField(name, DoubleType())])


def toxicity(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score, predicted for each document."""
    net = fitted(docs, labels)
    scored = score_documents(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), net)
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def filter_documents(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """docs without the toxic ones, columns as they are."""
    name = "_toxicity"
    while name in docs.columns:
        name += "_"
    return score_documents(docs, fitted(docs, labels), name).filter(F.col(name) < threshold).drop(name)
