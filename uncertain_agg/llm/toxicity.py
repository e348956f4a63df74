"""Toxicity by multiple-instance learning: sentences are scored, documents are labelled.

A document is a bag of sentences.  A sentence is toxic with probability sigmoid(bias + sum of the weights of its
features), a document with that of a noisy-or: one minus the product of the sentences' complements and of a leak.  The
weights are fitted on document labels alone, by likelihood, and then locate the sentences that offend.

Features of a word are the word and its character 4-grams and 5-grams with word borders, hashed to 2^18 buckets; the
``n_features`` buckets whose document counts differ most between the labels (likelihood ratio) are used.

The classifier is fitted on at most ``sample`` labelled documents (documented bound; the smallest hashes of doc_id),
so what the driver gets is bounded whatever the input; every document is scored, in whole.

Defined results: null and empty texts have no sentence and get the leak as their score; a doc_id with several labels is
toxic if one says so, null labels do not count; without any labels of both kinds all scores are the same prior, below a
half; repeated rows are scored alike; other columns are not read.
"""

from __future__ import annotations

import re
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize, plain_docs

BUCKETS = 1 << 18
#: Features of a block of documents in training, 2 MB an array.
BLOCK = 1 << 18
_ENDS = re.compile(r"[.!?\n。]+")
_TOKEN = re.compile(r"\w+")


def sentences(text: str) -> list[str]:
    return [s for s in _ENDS.split(text) if s.strip()]


def features(word: str) -> tuple[int, ...]:
    """Hashed features of a lower-case word."""
    marked = f"<{word}>"
    grams = {marked} | {marked[i : i + n] for n in (4, 5) for i in range(len(marked) - n + 1)}
    return tuple({zlib.crc32(g.encode()) % BUCKETS for g in grams})


class _Cache(dict):
    """Word to something, made once; forgotten when there are too many bytes of words (a feature is some 8 bytes a letter)."""

    def __init__(self, make, most: int = 16_000_000):
        self.make, self.most, self.size = make, most, 0

    def __missing__(self, word: str):
        self.size += len(word) + 32
        if self.size > self.most:
            self.clear()
            self.size = len(word) + 32
        self[word] = out = self.make(word)
        return out


def held_out(doc_id) -> F.Column:
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0


def training_labels(labels: DataFrame, sample: int) -> DataFrame:
    """(doc_id, y) of at most ``sample`` documents that are not held out."""
    known = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).where("doc_id IS NOT NULL AND toxic IS NOT NULL")
    one = known.where(~held_out("doc_id")).groupBy("doc_id").agg((F.max("toxic") > 0).cast("int").alias("y"))
    return one.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)


def fit(docs: DataFrame, labels: DataFrame, sample: int = 20_000, n_features: int = 4096, steps: int = 150) -> dict:
    """The model: bucket numbers, their weights, bias, leak."""
    spark = docs.sparkSession
    chosen = training_labels(labels, sample)
    plain = plain_docs(docs).where("doc_id IS NOT NULL AND text IS NOT NULL")
    # the chosen ids are at most `sample` rows of 12 bytes: a proven bound for this broadcast
    bags = materialize(plain.join(F.broadcast(chosen), "doc_id").select("doc_id", "text", "y").repartition(12, "doc_id"), "bags")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, n = np.zeros((2, BUCKETS), np.int32), [0, 0]
        cache = _Cache(features)
        for b in batches:
            for text, y in zip(b.column("text").to_pylist(), b.column("y").to_pylist(), strict=True):
                ids = {f for w in set(_TOKEN.findall(text.decode("utf-8", "replace").lower())) for f in cache[w]}
                own[y, np.fromiter(ids, np.int64, len(ids))] += 1
                n[y] += 1
        yield pa.RecordBatch.from_arrays([pa.array([own.tobytes()], pa.binary()), pa.array([n], pa.list_(pa.int64()))], ["own", "n"])

    counts, n = np.zeros((2, BUCKETS), np.int64), np.zeros(2, np.int64)
    for row in bags.mapInArrow(count, "own binary, n array<long>").collect():  # 12 rows of 2 MB, whatever the input
        counts += np.frombuffer(bytes(row["own"]), np.int32).reshape(2, BUCKETS)
        n += np.array(row["n"])
    base = float((n[1] + 0.5) / (n.sum() + 1.0))
    if not n.all():
        return {"ids": np.zeros(0, np.int64), "w": np.zeros(0), "bias": -30.0, "leak": min(base, 0.49)}
    chosen_ids = _select(counts, n, n_features)
    number = np.full(BUCKETS, -1, np.int32)
    number[chosen_ids] = np.arange(len(chosen_ids))
    number_b = spark.sparkContext.broadcast(number)

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cache = _Cache(lambda w: tuple(k for f in features(w) if (k := int(number_b.value[f])) >= 0))
        for b in batches:
            rows: list[tuple[list[int], list[int], list[int]]] = []
            for text in b.column("text").to_pylist():
                bag: dict[tuple, int] = {}
                for s in sentences(text.decode("utf-8", "replace").lower()):
                    key = tuple(sorted({k for w in set(_TOKEN.findall(s)) for k in cache[w]}))
                    bag[key] = bag.get(key, 0) + 1
                rows.append(([x for key in bag for x in key], [len(key) for key in bag], list(bag.values())))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("y"), *(pa.array([r[k] for r in rows], pa.list_(pa.int32())) for k in range(3))], ["doc_id", "y", "features", "sizes", "times"])

    # at most `sample` documents, chosen features only; they stay Arrow and numpy arrays on the driver
    rows = bags.mapInArrow(encode, "doc_id long, y int, features array<int>, sizes array<int>, times array<int>").toArrow().sort_by([("doc_id", "ascending")]).combine_chunks()
    flat = {c: rows.column(c).combine_chunks().flatten().to_numpy(zero_copy_only=False) for c in ("features", "sizes", "times")}
    n_sentences = np.diff(rows.column("sizes").combine_chunks().offsets.to_numpy())
    return _train(flat["features"], flat["sizes"], flat["times"], n_sentences, rows.column("y").to_numpy(), len(chosen_ids), steps) | {"ids": chosen_ids}


def _select(counts: np.ndarray, n: np.ndarray, most: int) -> np.ndarray:
    """Buckets by likelihood ratio of presence between the two labels."""
    def term(a, b):
        return np.where(a > 0, a * np.log(np.maximum(a, 1e-9) / np.maximum(b, 1e-9)), 0.0)

    seen, total = counts.sum(axis=0), n.sum()
    g = sum(term(counts[y], seen * n[y] / total) + term(n[y] - counts[y], (total - seen) * n[y] / total) for y in (0, 1))
    order = np.lexsort((np.arange(BUCKETS), -g))[:most]
    return np.sort(order[(g[order] > 6.0) & (seen[order] >= 3)])


def _train(feature: np.ndarray, sizes: np.ndarray, times: np.ndarray, n_sentences: np.ndarray, y: np.ndarray, k: int, steps: int) -> dict:
    """Adam on the noisy-or likelihood; same result on every run.  feature: of all distinct sentences in turn, which have
    ``sizes`` features and occur ``times`` times; n_sentences: distinct sentences of each document."""
    y, n = y.astype(float), len(n_sentences)
    # documents go in blocks of bounded size, so that what a step needs besides the features stays small
    to_sentence, to_feature = (np.concatenate(([0], np.cumsum(x, dtype=np.int64))) for x in (n_sentences, sizes))
    cuts = np.flatnonzero(np.diff(to_feature[to_sentence] // BLOCK, prepend=-1))
    blocks = list(zip(cuts.tolist(), [*cuts[1:].tolist(), n], strict=True)) if n else []
    theta = np.zeros(k + 2)
    theta[k], theta[k + 1] = -5.0, np.log(0.02)
    m, v = np.zeros_like(theta), np.zeros_like(theta)
    for t in range(1, steps + 1):
        leak, grad = np.exp(min(theta[k + 1], -0.8)), np.zeros_like(theta)
        for d, e in blocks:
            s, o = slice(*to_sentence[[d, e]]), slice(*to_feature[to_sentence[[d, e]]])
            sentence_of, doc_of = np.repeat(np.arange(s.stop - s.start), sizes[s]), np.repeat(np.arange(e - d), n_sentences[d:e])
            z = np.clip(theta[k] + np.bincount(sentence_of, theta[feature[o]], len(doc_of)), -30, 30)
            soft = times[s] * np.logaddexp(0, z)  # minus log of the complement
            away = np.bincount(doc_of, soft, e - d) + leak  # minus log P(clean)
            ratio = np.where(y[d:e] > 0, -1.0 / np.expm1(np.maximum(away, 1e-9)), 1.0)  # gradient of the loss by `away`
            ratio = np.clip(ratio, -1e4, 1.0) / n
            g_z = ratio[doc_of] * times[s] / (1 + np.exp(-z))
            grad[:k] += np.bincount(feature[o], g_z[sentence_of], k)
            grad[k:] += g_z.sum(), ratio.sum() * leak
        grad[:k] += 1e-6 * theta[:k]
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad * grad
        theta -= 0.1 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return {"w": theta[:k], "bias": float(theta[k]), "leak": float(-np.expm1(-np.exp(min(theta[k + 1], -0.8))))}


class Scorer:
    """Scores texts with a fitted model."""

    def __init__(self, model: dict):
        number = dict(zip(model["ids"].tolist(), model["w"].tolist(), strict=True))
        self.words = _Cache(lambda w: {f: number[f] for f in features(w) if f in number})
        self.bias, self.leak = model["bias"], np.log1p(-model["leak"])
        self.none = float(np.logaddexp(0, self.bias))

    def sentence(self, s: str) -> float:
        """Log-odds of a lower-case sentence."""
        found: dict[int, float] = {}
        for part in map(self.words.__getitem__, _TOKEN.findall(s)):
            if part:
                found.update(part)
        return self.bias + sum(sorted(found.values()))

    def text(self, text: bytes | None) -> float:
        away, plain = -self.leak, 0
        for s in sentences((text or b"").decode("utf-8", "replace").lower()):
            z = self.sentence(s)
            if z == self.bias:
                plain += 1
            else:
                away += max(z, 0.0) + np.log1p(np.exp(-abs(z)))
        return float(-np.expm1(-(away + plain * self.none)))

    def located(self, text: bytes | None, above: float = 0.5) -> list[tuple[int, float, str]]:
        """Number, probability and text of the sentences that offend."""
        out = []
        for i, s in enumerate(sentences((text or b"").decode("utf-8", "replace"))):
            p = float(1 / (1 + np.exp(-np.clip(self.sentence(s.lower()), -30, 30))))
            if p >= above:
                out.append((i, p, s.strip()))
        return out


def score(docs: DataFrame, model: dict) -> DataFrame:
    """doc_id, score of every document."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # at most n_features weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(shared.value)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), pa.array([scorer.text(t.as_py()) for t in b.column("text")], pa.float64())], ["doc_id", "score"])

    return plain_docs(docs).mapInArrow(run, "doc_id long, score double")


def offending_sentences(docs: DataFrame, model: dict, above: float = 0.5) -> DataFrame:
    """doc_id, sentence number, probability, sentence of those at or above a probability."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        scorer = Scorer(shared.value)
        for b in batches:
            rows = [(d, *x) for d, t in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist(), strict=True) for x in scorer.located(t, above)]
            yield pa.RecordBatch.from_pylist([dict(zip(("doc_id", "sentence_no", "probability", "sentence"), r, strict=True)) for r in rows], pa.schema([("doc_id", pa.int64()), ("sentence_no", pa.int32()), ("probability", pa.float64()), ("sentence", pa.string())]))

    return plain_docs(docs).mapInArrow(run, "doc_id long, sentence_no int, probability double, sentence string")


def toxicity(docs: DataFrame, labels: DataFrame, sample: int = 20_000) -> DataFrame:
    """doc_id, held_out, score, predicted."""
    scored = score(docs, fit(docs, labels, sample))
    return scored.select("doc_id", F.coalesce(held_out("doc_id"), F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def clean_docs(docs: DataFrame, labels: DataFrame, sample: int = 20_000) -> DataFrame:
    """The rows of docs, all columns, that the classifier does not reject."""
    shared = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, sample))
    held: list[Scorer] = []

    @F.pandas_udf("boolean")
    def toxic(texts: pd.Series) -> pd.Series:
        if not held:
            held.append(Scorer(shared.value))
        return texts.map(lambda t: held[0].text(t) >= 0.5, na_action=None).astype(bool)

    return docs.where(~toxic(F.col("text").cast("string").cast("binary")))
