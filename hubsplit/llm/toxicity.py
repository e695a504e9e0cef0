r"""Toxicity by a convolutional text classifier in numpy.

Words and their five-letter beginnings have hashed embeddings; filters of several widths slide over the whole
text, each keeps its maximum, and a logistic unit reads the maxima. The first embedding dimensions start from smoothed log odds of
the hashed words in the labelled documents, everything is then trained together by gradient steps. Scores are
calibrated on a fold of the training labels, as are thresholds for each language, where it has enough labels.

Labels are read from at most ``train_rows`` documents of either class (a documented bound, drawn by the hash of their id; the
prior is corrected for it); every document is scored over its whole text.

Defined results: null and word-less texts get the score of no evidence; null labels teach nothing; several labels of one
document all count; repeated rows are scored each; without any labels of both classes every score is the share of
label 1 (0 without labels); other columns are ignored.
"""

from __future__ import annotations

import copy
import re
import zlib
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import as_row, claim, held_out, table

BUCKETS = 1 << 16
DIM, FILTERS, WIDTHS = 8, 6, (1, 2, 3)
TRAIN_ROWS = 3000
THRESHOLD = 0.3
MIN_CALIBRATION = 40
_WORD = re.compile(r"\w+")


class _Words(dict):
    """Word -> its bucket and that of its beginning, in one number."""

    def __missing__(self, word: str) -> int:
        if len(self) > 100_000:
            self.clear()
        whole = zlib.crc32(word.encode("utf-8", "surrogatepass")) % BUCKETS
        start = zlib.crc32(b"^" + word[:5].encode("utf-8", "surrogatepass")) % BUCKETS
        self[word] = value = whole * BUCKETS + start
        return value


_words = _Words()


def word_ids(text: str | None) -> np.ndarray:
    found = _WORD.findall((text or "").lower())
    return np.fromiter(map(_words.__getitem__, found), np.int64, len(found))


@dataclass
class Model:
    whole: np.ndarray
    start: np.ndarray
    filters: list[np.ndarray]
    bias: list[np.ndarray]
    out: np.ndarray
    shift: float = 0.0
    scale: tuple[float, float] = (1.0, 0.0)
    thresholds: dict = field(default_factory=dict)

    def inputs(self, ids: np.ndarray) -> np.ndarray:
        return self.whole[ids // BUCKETS] + self.start[ids % BUCKETS]

    def maxima(self, ids: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """Max-pooled filter values of the texts whose ids follow each other; a text shorter than a filter has 0."""
        out = np.zeros((len(sizes), FILTERS * len(WIDTHS)), np.float32)
        ends = np.cumsum(sizes)
        full = np.flatnonzero(sizes > 0)
        if not len(full):
            return out
        x = self.inputs(ids)
        for n, w in enumerate(WIDTHS):
            z = np.full((len(ids), FILTERS), -1e9, np.float32)
            if len(ids) >= w:
                z[: len(ids) - w + 1] = sum(x[o : len(ids) - w + 1 + o] @ self.filters[n][o] for o in range(w)) + self.bias[n]
            for back in range(1, w):  # windows that would leave their text
                at = ends[full] - back
                z[at[at >= 0]] = -1e9
            out[full, n * FILTERS : (n + 1) * FILTERS] = np.maximum(np.maximum.reduceat(z, ends[full] - sizes[full]), 0)
        return out

    def logits_of(self, docs: list[np.ndarray]) -> np.ndarray:
        return self.maxima_of(docs) @ self.out + self.shift

    def maxima_of(self, docs: list[np.ndarray]) -> np.ndarray:
        """maxima(), some texts at a time."""
        out, first, size = [np.zeros((0, FILTERS * len(WIDTHS)), np.float32)], 0, 0
        for number, ids in enumerate(docs):
            size += len(ids)
            if size > 200_000 or number == len(docs) - 1:
                part = docs[first : number + 1]
                out.append(self.maxima(np.concatenate(part), np.array([len(x) for x in part])))
                first, size = number + 1, 0
        return np.concatenate(out)

    def scores(self, texts: list[str | None]) -> np.ndarray:
        z = np.concatenate([np.zeros(0, np.float32), *[self.logits_of([word_ids(t) for t in texts[at : at + 256]]) for at in range(0, len(texts), 256)]])
        return sigmoid(self.scale[0] * z.astype(np.float64) + self.scale[1])


def sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def train(docs: list[np.ndarray], labels: np.ndarray, epochs: int = 4, seed: int = 7) -> Model:
    rng = np.random.default_rng(seed)
    ones, zeros = max(1, int(labels.sum())), max(1, int((1 - labels).sum()))

    def odds(part) -> np.ndarray:
        seen = np.ones((2, BUCKETS))
        for ids, y in zip(docs, labels.tolist(), strict=True):
            seen[y, np.unique(part(ids))] += 1
        return (np.log(seen[1] / (ones + 2)) - np.log(seen[0] / (zeros + 2))).astype(np.float32)

    whole, start = (rng.normal(0, 0.02, (BUCKETS, DIM)).astype(np.float32) for _ in range(2))
    base = np.log((1 / (ones + 2)) / (1 / (zeros + 2)))  # of a word never seen
    whole[:, 0] = (odds(lambda i: i // BUCKETS) - base) / 4
    start[:, 1] = (odds(lambda i: i % BUCKETS) - base) / 8
    filters = [rng.normal(0, 0.1, (w, DIM, FILTERS)).astype(np.float32) for w in WIDTHS]
    for w, f in zip(WIDTHS, filters, strict=True):
        f[:, :2, 0] += 1 / w
        f[:, 0, 1] += 1 / w
    model = Model(whole, start, filters, [np.zeros(FILTERS, np.float32) for _ in WIDTHS], np.zeros(FILTERS * len(WIDTHS), np.float32))

    def read_out(steps: int) -> float:
        """Logistic unit on fixed maxima: Newton steps with a ridge, halved while they don't help. Returns the loss."""
        f = np.hstack([model.maxima_of(docs), np.ones((len(docs), 1), np.float32)]).astype(np.float64)
        v = np.append(model.out, model.shift).astype(np.float64)
        ridge = np.append(np.full(len(v) - 1, 1.0), 1e-3)

        def loss(v: np.ndarray) -> float:
            z = f @ v
            return float((np.logaddexp(0, z) - labels * z).sum() + (ridge * v * v).sum() / 2)

        now = loss(v)
        for _ in range(steps):
            p = sigmoid(f @ v)
            step = np.linalg.solve((f * (p * (1 - p))[:, None]).T @ f + np.diag(ridge), f.T @ (p - labels) + ridge * v)
            while np.abs(step).max() > 1e-6 and not loss(v - step) < now:
                step /= 2
            v = v - step
            now = loss(v)
        model.out, model.shift = v[:-1].astype(np.float32), float(v[-1])
        return now

    first_loss = read_out(12)
    before = copy.deepcopy(model)
    for epoch in range(epochs):
        rate = np.float32(0.01 / (1 + epoch))
        for d in rng.permutation(len(docs)).tolist():
            ids = docs[d]
            if not len(ids):
                continue
            x = model.inputs(ids)
            value, place = np.zeros(FILTERS * len(WIDTHS), np.float32), []
            for n, w in enumerate(WIDTHS):
                if len(ids) < w:
                    place.append(None)
                    continue
                z = sum(x[o : len(ids) - w + 1 + o] @ filters[n][o] for o in range(w)) + model.bias[n]
                top = z.argmax(0)
                place.append(top)
                value[n * FILTERS : (n + 1) * FILTERS] = np.maximum(z[top, range(FILTERS)], 0)
            error = np.float32(sigmoid(np.array(value @ model.out + model.shift)) - labels[d])
            if abs(error) < 0.02:
                continue
            back = np.clip(error * model.out * (value > 0), -1, 1)
            model.out -= rate * np.clip(error * value, -1, 1)
            model.shift -= float(rate * error)
            for n, w in enumerate(WIDTHS):
                if place[n] is None:
                    continue
                g = back[n * FILTERS : (n + 1) * FILTERS]
                for o in range(w):
                    at = place[n] + o
                    step = rate * g[:, None] * filters[n][o].T
                    filters[n][o] -= rate * (x[at] * g[:, None]).T
                    np.subtract.at(whole, ids[at] // BUCKETS, step)
                    np.subtract.at(start, ids[at] % BUCKETS, step)
                model.bias[n] -= rate * g
    finite = all(np.isfinite(x).all() for x in (whole, start, *filters, *model.bias))
    return model if finite and read_out(12) <= first_loss else before  # training may only improve on its start


def calibrate(model: Model, docs: list[np.ndarray], labels: np.ndarray, langs: list, prior_shift: float) -> None:
    """Sigmoid scale on held-back labels (if there are enough of both), then the threshold of best F1 for each language."""
    model.shift += prior_shift
    if not len(docs):
        return
    z = model.logits_of(docs).astype(np.float64)
    weight = np.where(labels == 1, 1.0, np.exp(-prior_shift))
    if min(labels.sum(), (1 - labels).sum()) >= MIN_CALIBRATION:
        a, b = 1.0, 0.0
        for _ in range(20):
            p = sigmoid(a * z + b)
            f = np.stack([z, np.ones_like(z)])
            hess = (f * (weight * p * (1 - p))) @ f.T + np.diag([1e-2, 1e-2])
            a, b = np.array([a, b]) - np.linalg.solve(hess, f @ (weight * (p - labels)) + 1e-2 * np.array([a - 1, b]))
        if a > 0.1:
            model.scale = (float(a), float(b))
    score = sigmoid(model.scale[0] * z + model.scale[1])
    for lang in sorted({x for x in langs if x is not None}):
        own = np.array([x == lang for x in langs])
        if labels[own].sum() < MIN_CALIBRATION / 2:
            continue
        tried = np.arange(0.1, 0.91, 0.05)
        gain = [2 * ((score[own] >= t) & (labels[own] == 1)).sum() / max(1e-9, (weight[own] * (score[own] >= t)).sum() + labels[own].sum()) for t in tried]
        best = np.flatnonzero(np.isclose(gain, max(gain)))
        model.thresholds[lang] = float(tried[best[np.argmin(np.abs(tried[best] - THRESHOLD))]])


def fit(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS) -> Model:
    """docs: doc_id, text, lang; labels: doc_id, toxic - only those that may be learnt from."""
    usable = labels.filter("doc_id is not null and toxic in (0, 1)").select("doc_id", F.col("toxic").cast("int").alias("toxic"))
    totals = {r["toxic"]: r["count"] for r in usable.groupBy("toxic").count().collect()}  # two numbers
    # By hash, so that no task sorts or sends more than its share; the limit is a bound that chance can't pass.
    drawn = [usable.filter((F.col("toxic") == y) & (F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) <= int(min(1.0, train_rows / max(1, totals.get(y, 1))) * (1 << 30)))).limit(2 * train_rows) for y in (0, 1)]
    picked = F.broadcast(drawn[0].unionByName(drawn[1]))  # 4 * train_rows short rows at most

    @F.pandas_udf(T.BinaryType())
    def ids(text: pd.Series) -> pd.Series:
        return pd.Series([word_ids(t).tobytes() for t in text], dtype=object)

    rows = docs.select("doc_id", "lang", "text").join(picked, "doc_id").select("toxic", "lang", (F.xxhash64("doc_id") % 5 == 0).alias("back"), ids("text").alias("ids")).collect()
    rows.sort(key=lambda r: (r["toxic"], bytes(r["ids"])))
    y = np.array([r["toxic"] for r in rows], np.int64)
    words = [np.frombuffer(r["ids"], np.int64) for r in rows]
    if len(set(y.tolist())) < 2:
        share = totals.get(1, 0) / max(1, sum(totals.values()))
        zero = np.zeros((BUCKETS, DIM), np.float32)
        logit = float(np.log(max(share, 1e-9) / max(1 - share, 1e-9)))
        return Model(zero, zero, [np.zeros((w, DIM, FILTERS), np.float32) for w in WIDTHS], [np.zeros(FILTERS, np.float32) for _ in WIDTHS], np.zeros(FILTERS * len(WIDTHS), np.float32), logit)
    back = np.array([bool(r["back"]) for r in rows])
    if min(y[back].sum(), (1 - y[back]).sum()) < MIN_CALIBRATION:
        back[:] = False  # too few labels to hold some back
    model = train([w for w, b in zip(words, back, strict=True) if not b], y[~back])
    used = [int((y == c).sum()) for c in (0, 1)]
    prior_shift = float(np.log((totals[1] / used[1]) / (totals[0] / used[0])))
    calibrate(model, [w for w, b in zip(words, back, strict=True) if b], y[back], [r["lang"] for r, b in zip(rows, back, strict=True) if b], prior_shift)
    return model


def scored(docs: DataFrame, model: Model) -> DataFrame:
    """docs with a column score; the model is of fixed size and goes out as one broadcast variable."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    @F.pandas_udf(T.DoubleType())
    def score(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for text in batches:
            claim("toxicity", _words.clear)
            yield pd.Series(sent.value.scores(text.tolist()))

    return docs.withColumn("score", score("text"))


def drop_toxic(docs: DataFrame, labels: DataFrame, train_rows: int = TRAIN_ROWS) -> DataFrame:
    """The documents below the threshold of their language, with all their columns."""
    model = fit(docs, labels, train_rows)
    limit = F.lit(THRESHOLD)
    for lang, own in sorted(model.thresholds.items()):
        limit = F.when(F.col("lang") == lang, own).otherwise(limit)
    marked = scored(docs.select("text", as_row(docs), limit.alias("limit")), model)
    return marked.filter("score < limit").select("row.*")


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents", "doc_id", "text", "lang")
    labels = table(spark, sf_dir, "labels", "doc_id", "toxic").filter(~held_out(F.col("doc_id"), 4))
    out = scored(docs.select("doc_id", "text"), fit(docs, labels))
    return out.select("doc_id", held_out(F.col("doc_id"), 4).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
