r"""Language-model scores: a log-bilinear model trained with noise-contrastive estimation, over corpus-wide word counts.

Counting covers every training document: (word, count) by a pre-aggregated shuffle. The ``symbols`` most frequent words and
``classes`` hashed word endings are the model's symbols; a rare word is its class's symbol times its smoothed share of the class,
so probabilities sum to one over all words and one unknown word for each class. The log-bilinear model predicts a symbol from
the two before it: logits are sums of two low-rank tables. It is warmed up on a bounded sample on the driver; then every task
trains on all its training documents with noise-contrastive estimation and the weights are averaged. For scoring, one batch of matrix
products normalises the model over all pairs of context symbols, so a token costs three look-ups.

Counts of the ``frequent`` most frequent words go to the tasks (a documented bound); other words are looked up in a join on their
64-bit hash, which has no hot key as all frequent words are gone.

Defined results: null and word-less texts consist of the end token; without training documents N and V are 0, every
symbol is equally likely and base scores are 0; repeated rows are scored each; other columns are ignored.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, held_out, table

SYMBOLS, CLASSES, DIM = 512, 256, 16
FREQUENT = 150_000
WARM_DOCS = 400
NOISE, BATCH = 32, 8192
END = b""
_FLUSH = 250_000
_BLOCKS = 64


def tokens(text: str | None) -> list[bytes]:
    return [*(text or "").encode("utf-8", "surrogatepass").lower().split(), END]


def word_class(word: bytes, classes: int = CLASSES) -> int:
    return xxhash.xxh64_intdigest(word[-3:], 42) % classes


def word_hash(word: bytes) -> int:
    h = xxhash.xxh64_intdigest(word, 42)
    return h - (1 << 64) if h >> 63 else h


def word_counts(docs: DataFrame) -> DataFrame:
    """(word binary, class int, n long) over all documents; tasks add up before the shuffle, flushing at a bounded size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: Counter = Counter()

        def out() -> pa.RecordBatch:
            words = list(seen)
            return pa.RecordBatch.from_arrays([pa.array(words, pa.binary()), pa.array([word_class(w) for w in words], pa.int32()), pa.array(list(seen.values()), pa.int64())], ["word", "class", "n"])

        for batch in batches:
            for text in batch.column(0).to_pylist():
                seen.update(tokens(text))
            if len(seen) > _FLUSH:
                yield out()
                seen.clear()
        if seen:
            yield out()

    return docs.select("text").mapInArrow(run, "word binary, class int, n long").groupBy("word", "class").agg(F.sum("n").alias("n"))


class _Symbols(dict):
    """word -> symbol number: its own, or that of its class."""

    def __init__(self, own: dict):
        super().__init__(own)
        self.own, self.first_class = own, len(own)

    def __missing__(self, word: bytes) -> int:
        if len(self) > 300_000:
            self.clear()
            self.update(self.own)
        self[word] = value = self.first_class + word_class(word)
        return value


@dataclass
class Bilinear:
    """Weights: contexts one and two back (the last row stands for before the text), outputs, and biases."""

    one: np.ndarray
    two: np.ndarray
    out: np.ndarray
    bias: np.ndarray

    @classmethod
    def fresh(cls, counts: np.ndarray, dim: int = DIM, seed: int = 11) -> Bilinear:
        rng, n = np.random.default_rng(seed), len(counts)
        weights = [rng.normal(0, 0.1, (n + 1, dim)).astype(np.float32), rng.normal(0, 0.1, (n + 1, dim)).astype(np.float32), rng.normal(0, 0.1, (n, dim)).astype(np.float32)]
        return cls(*weights, np.log((counts + 1) / (counts.sum() + n)).astype(np.float32))

    def flat(self) -> np.ndarray:
        return np.concatenate([self.one.ravel(), self.two.ravel(), self.out.ravel(), self.bias])

    def filled(self, flat: np.ndarray) -> Bilinear:
        at, parts = 0, []
        for x in (self.one, self.two, self.out, self.bias):
            parts.append(flat[at : at + x.size].reshape(x.shape).astype(np.float32))
            at += x.size
        return Bilinear(*parts)

    def normaliser(self) -> np.ndarray:
        """log Z[one back, two back]; a batch of matrix products for each first symbol."""
        n = len(self.one)
        z = np.empty((n, n), np.float32)
        for c in range(n):
            logits = (self.one[c] + self.two) @ self.out.T + self.bias
            top = logits.max(1)
            z[c] = top + np.log(np.exp(logits - top[:, None]).sum(1))
        return z


def _scattered(rows: np.ndarray, at: np.ndarray, size: int) -> np.ndarray:
    order = np.argsort(at, kind="stable")
    at = at[order]
    first = np.flatnonzero(np.concatenate([[True], at[1:] != at[:-1]]))
    out = np.zeros((size, rows.shape[1]), np.float32)
    out[at[first]] = np.add.reduceat(rows[order], first, axis=0)
    return out


class Trainer:
    """Noise-contrastive steps with adaptive rates on one model, fed with symbol sequences."""

    def __init__(self, model: Bilinear, counts: np.ndarray, rate: float = 0.08, seed: int = 5):
        self.model, self.rate = model, rate
        share = (counts + 1) / (counts.sum() + len(counts))
        self.reach, self.noise_log = np.cumsum(share), np.log(NOISE * share).astype(np.float32)
        self.sums = [np.full(x.shape, 1.0, np.float32) for x in (model.one, model.two, model.out, model.bias)]
        self.rng = np.random.default_rng(seed)
        self.held: list[np.ndarray] = []
        self.waiting = self.trained = 0

    def feed(self, sequence: np.ndarray) -> None:
        start = len(self.model.bias)
        padded = np.concatenate([[start, start], sequence])
        self.held.append(np.stack([padded[1:-1], padded[:-2], sequence]))
        self.waiting += len(sequence)
        if self.waiting >= BATCH:
            self.flush()

    def flush(self) -> None:
        if self.held:
            rows = np.concatenate(self.held, axis=1)
            for at in range(0, rows.shape[1], BATCH):
                self.step(*rows[:, at : at + BATCH])
        self.held, self.waiting = [], 0

    def step(self, one: np.ndarray, two: np.ndarray, target: np.ndarray) -> None:
        m = self.model
        noise = np.minimum(np.searchsorted(self.reach, self.rng.random(NOISE)), len(m.bias) - 1)
        h = m.one[one] + m.two[two]
        q, qn = m.out[target], m.out[noise]
        right = 1 / (1 + np.exp(np.clip(np.einsum("ij,ij->i", h, q) + m.bias[target] - self.noise_log[target], -30, 30)))
        wrong = -1 / (1 + np.exp(np.clip(-(h @ qn.T + m.bias[noise] - self.noise_log[noise]), -30, 30)))
        back = right[:, None] * q + wrong @ qn
        size = len(m.bias)
        g_out = _scattered(np.hstack([right[:, None] * h, right[:, None]]), target, size)
        np.add.at(g_out, noise, np.hstack([wrong.T @ h, wrong.sum(0)[:, None]]))
        grads = [_scattered(back, one, size + 1), _scattered(back, two, size + 1), g_out[:, :-1], g_out[:, -1]]
        for x, g, s in zip((m.one, m.two, m.out, m.bias), grads, self.sums, strict=True):
            s += g * g
            x += self.rate * g / np.sqrt(s)
        self.trained += len(target)


@dataclass
class Scorer:
    """All that tasks need; of bounded size."""

    own: dict
    frequent: dict
    model: Bilinear
    log_z: np.ndarray
    class_log: np.ndarray  # log10 of each class's smoothing denominator

    def prepared(self) -> tuple:
        """Places of the frequent words, then one for each class; symbol and log10(count + 1) of each place."""
        words = list(self.frequent)
        symbols = _Symbols(self.own)
        symbol = np.array([*[symbols[w] for w in words], *range(len(self.own), len(self.own) + CLASSES)])
        log = np.log10(np.array([*self.frequent.values(), *[0] * CLASSES], np.float64) + 1)
        return _Symbols({w: i for i, w in enumerate(words)}), symbol, log

    def score(self, texts: list, prepared: tuple) -> Iterator[tuple]:
        places, symbol, log = prepared
        known, first_class, n = len(self.frequent), len(self.own), len(self.model.bias)
        first = self.model.one @ self.model.out.T + self.model.bias
        second = self.model.two @ self.model.out.T
        for text in texts:
            words = tokens(text)
            at = np.fromiter(map(places.__getitem__, words), np.int64, len(words))
            s, value = symbol[at], log[at]
            padded = np.concatenate([[n, n], s])
            one, two = padded[1:-1], padded[:-2]
            bilinear = float((first[one, s] + second[two, s] - self.log_z[one, two]).sum(dtype=np.float64)) / np.log(10)
            rare = s >= first_class
            tail = [word_hash(words[i]) for i in np.flatnonzero(at >= known).tolist()]
            part = bilinear - float(value[~rare].sum()) - float(self.class_log[s[rare] - first_class].sum())
            yield len(words), len(words) - len(tail), float(value.sum()), part, tail


def frequent_words(counts: DataFrame, limit: int) -> DataFrame:
    """The most frequent words, ``limit`` at most, most frequent first: all from a count upwards that a histogram of counts gives.

    A sort with so large a limit would have every task send that many rows to the driver.
    """
    level = F.floor(F.log2("n") * 64).cast("int")
    room, least = limit, None
    for r in counts.groupBy(level.alias("level")).count().orderBy(F.desc("level")).collect():  # a few thousand levels at most
        room -= r["count"]
        if room < 0:
            break
        least = r["level"]
    return counts.filter(level >= (least if least is not None else 1 << 30)).orderBy(F.desc("n"), "word").select("word", "n")


def train(docs: DataFrame, counts: DataFrame) -> tuple[Scorer, int, int]:
    """docs: the training documents. Returns the scorer, N and V."""
    spark = docs.sparkSession
    n, v = counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count(F.lit(1))).first()
    frequent = {bytes(r["word"]): r["n"] for r in frequent_words(counts, FREQUENT).collect()}
    end = counts.filter(F.length("word") == 0).select("n").first()
    if end:
        frequent[END] = end["n"]
    own_words = [END, *[w for w in frequent if w != END][: SYMBOLS - 1]]
    own = {w: i for i, w in enumerate(own_words)}
    sums = np.zeros((CLASSES, 2))
    for r in counts.groupBy("class").agg(F.sum("n").alias("n"), F.count(F.lit(1)).alias("v")).collect():  # CLASSES rows at most
        sums[r["class"]] += r["n"], r["v"]
    for w in own_words:
        if w in frequent:
            sums[word_class(w)] -= frequent[w], 1
    symbol_counts = np.concatenate([[float(frequent.get(w, 0)) for w in own_words], sums[:, 0]])
    model = Bilinear.fresh(symbol_counts)
    if n:
        warm = Trainer(model, symbol_counts)
        symbols = _Symbols(own)
        share = min(1.0, WARM_DOCS / max(1, frequent.get(END, 1)))
        rows = docs.filter(F.pmod(F.xxhash64("doc_id", "text"), F.lit(1 << 30)) <= int(share * (1 << 30))).select("text").limit(2 * WARM_DOCS)
        for r in rows.collect() * 3:  # the model only starts here; all documents train it below
            words = tokens(r["text"])
            warm.feed(np.fromiter(map(symbols.__getitem__, words), np.int64, len(words)))
        warm.flush()
        sent = spark.sparkContext.broadcast((own, symbol_counts, model))

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            own, symbol_counts, start = sent.value
            local = Trainer(start.filled(start.flat().copy()), symbol_counts, rate=0.05)
            symbols = _Symbols(own)
            for batch in batches:
                for text in batch.column(0).to_pylist():
                    words = tokens(text)
                    local.feed(np.fromiter(map(symbols.__getitem__, words), np.int64, len(words)))
            local.flush()
            if local.trained:
                parts = np.array_split(local.model.flat().astype(np.float64) * local.trained, _BLOCKS)
                yield pa.RecordBatch.from_arrays([pa.array(range(_BLOCKS), pa.int32()), pa.array(parts, pa.list_(pa.float64())), pa.array([local.trained] * _BLOCKS, pa.int64())], ["block", "weights", "trained"])

        def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held: dict = {}
            for batch in batches:
                for block, weights, trained in zip(*[c.to_pylist() for c in batch.columns], strict=True):
                    w, t = held.get(block, (0.0, 0))
                    held[block] = w + np.array(weights), t + trained
            yield pa.RecordBatch.from_arrays([pa.array(list(held), pa.int32()), pa.array([w for w, _ in held.values()], pa.list_(pa.float64())), pa.array([t for _, t in held.values()], pa.int64())], ["block", "weights", "trained"])

        kind = "block int, weights array<double>, trained long"
        summed = docs.select("text").mapInArrow(run, kind).repartition("block").mapInArrow(add, kind).collect()  # one model
        model = model.filled(np.concatenate([np.array(r["weights"]) / r["trained"] for r in sorted(summed, key=lambda r: r["block"])]))
    scorer = Scorer(own, frequent, model, model.normaliser(), np.log10(sums[:, 0] + sums[:, 1] + 1))
    return scorer, int(n), int(v)


def lm_scores(docs: DataFrame, training: DataFrame) -> DataFrame:
    """docs with n_tokens, n_known, train_tokens, base_score and score; training: the documents to learn from."""
    counts = cut(word_counts(training))
    scorer, n, v = train(training, counts)
    sent = docs.sparkSession.sparkContext.broadcast(scorer)
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        prepared = sent.value.prepared()
        for whole in batches:
            for at in range(0, whole.num_rows, 1024):
                batch = whole.slice(at, 1024)
                rows = list(zip(*sent.value.score(batch.column(1).to_pylist(), prepared), strict=True)) or [[]] * 5
                kinds = (pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.list_(pa.int64()))
                yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, t) for c, t in zip(rows, kinds, strict=True)]], ["doc_id", "n_tokens", "known", "total", "part", "tail"])

    rows = cut(docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_tokens long, known long, total double, part double, tail array<long>").withColumn("row_id", F.monotonically_increasing_id()))
    tail = rows.select("row_id", F.explode("tail").alias("h"))
    found = tail.join(counts.select(F.xxhash64("word").alias("h"), "n"), "h").groupBy("row_id").agg(F.count(F.lit(1)).alias("more"), F.sum(F.log10(F.col("n") + 1)).alias("rest"))
    out = rows.drop("tail").join(found, "row_id", "left")
    total = F.col("total") + F.coalesce("rest", F.lit(0.0))
    return out.select(
        "doc_id",
        "n_tokens",
        (F.col("known") + F.coalesce("more", F.lit(0))).cast("long").alias("n_known"),
        F.lit(n).cast("long").alias("train_tokens"),
        (total - F.col("n_tokens") * float(np.log10(n + v + 1))).alias("base_score"),
        (F.col("part") + total).alias("score"),
    )


def op8_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text")
    out = lm_scores(docs, docs.filter(~held_out(F.col("doc_id"), 7)))
    return out.select("doc_id", held_out(F.col("doc_id"), 7).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
