"""Language-model scores by stupid backoff, from n-gram counts of the whole corpus.

Count tables are partitioned by the n-gram's hash; each is joined to the n-grams of the documents and the scores are
summed per document.  A document is scored by the rest of the corpus: its own counts are taken off, so backoff occurs.

S(w | context) = count(context w) / count(context) if that n-gram occurs elsewhere, else ``alpha`` * S(w | shorter
context); for a single word count(w) / N, and alpha / N for a word that occurs nowhere else (N words elsewhere, 1 at
least).  An n-gram does not cross documents; the first words of a text have the context that there is.

Counts travel packed (see exchange), each n-gram once per block, as differences of sorted hashes.  Words and pairs go
first.  An n-gram of three words or more can occur outside its block only if both n-grams of one word less do, which the
round before has told: only these are asked for, and all others have the block's own count.  So each further order costs
what the corpus repeats of it, and no count is lost.

Defined results: a text without words has score 0 and mean null; equal rows count for each other; other columns are not
read.  n-grams are told apart by a 64-bit hash.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .exchange import BASES, WordHashes, in_blocks, layout, mixed, pack_keys, planes, range_bucket, rolling, sorted_docs, squeezed, to_buckets, unpack_keys, unplaned, unsqueezed


class Block:
    """The n-grams of some documents: for each n the distinct hashes (0 for what would leave a document), where each word's
    n-gram is among them, their counts here, and in the corpus as far as it is told."""

    def __init__(self, docs: list[tuple[int | None, bytes]], order: int):
        hashes = WordHashes()
        parts = [np.fromiter(map(hashes.__getitem__, w := text.split()), np.uint64, len(w)) for _, text in docs]
        self.ids, self.sizes = [d for d, _ in docs], np.array([len(p) for p in parts], np.int64)
        self.values = np.concatenate(parts) if parts else np.zeros(0, np.uint64)
        self.owner = np.repeat(np.arange(len(parts)), self.sizes)
        self.keys, self.at, self.here, self.total = {}, {}, {}, {}
        self.asked: dict[int, np.ndarray] = {}
        self.n_all = len(self.values)
        for n in range(1, min(order, 2) + 1):
            self._add(n, np.ones(len(self.values), bool))

    def _add(self, n: int, live: np.ndarray) -> None:
        """Counts the n-grams; those that begin at a word that is not live occur in this block alone."""
        h = np.zeros(len(self.values), np.uint64)
        if len(h) >= n:
            ok = self.owner[n - 1 :] == self.owner[: len(h) - n + 1]
            h[: len(ok)] = np.where(ok, mixed(rolling(self.values, n, BASES[0]) + np.uint64(n)) | np.uint64(1), 0)
        self.keys[n], self.at[n], self.here[n] = np.unique(h, return_inverse=True, return_counts=True)
        self.total[n] = self.here[n].astype(np.float64)
        wanted = np.zeros(len(self.keys[n]), bool)
        wanted[self.at[n][live]] = True
        self.asked[n] = np.flatnonzero(wanted & (self.keys[n] > 0))

    def deepen(self, n: int) -> None:
        """The next order, when all totals of the one before are told."""
        outside = (self.total[n - 1] > self.here[n - 1]) & (self.keys[n - 1] > 0)
        live = outside[self.at[n - 1]]
        self._add(n, live & np.append(live[1:], False)[: len(live)])

    def question(self, ns: list[int]) -> tuple[np.ndarray, np.ndarray]:
        """Hashes to ask for with their counts here; hash 0 has the number of words."""
        keys = np.concatenate([self.keys[n][self.asked[n]] for n in ns])
        counts = np.concatenate([self.here[n][self.asked[n]] for n in ns])
        return (np.append(keys, np.uint64(0)), np.append(counts, len(self.values))) if 1 in ns else (keys, counts)

    def answer(self, ns: list[int], totals: np.ndarray) -> None:
        if 1 in ns:
            self.n_all, totals = totals[-1], totals[:-1]
        for n, part in zip(ns, np.split(totals, np.cumsum([len(self.asked[n]) for n in ns])[:-1]), strict=True):
            self.total[n][self.asked[n]] = part

    def elsewhere(self, n: int) -> np.ndarray:
        """For each word the count in other documents of the n-gram that begins there; 0 where there is none."""
        at, times = self.at[n], np.ones(len(self.values))
        many = np.flatnonzero((self.here[n] > 1)[at])  # all others are in one document once
        _, back, counts = np.unique(at[many] * np.int64(len(self.sizes)) + self.owner[many], return_inverse=True, return_counts=True)
        times[many] = counts[back]
        return np.where(self.keys[n][at] > 0, self.total[n][at] - times, 0)

    def scores(self, alpha: float) -> tuple[np.ndarray, np.ndarray]:
        """Of each document: words that back off at once, and the sum of logs."""
        counts = {n: self.elsewhere(n) for n in self.keys}
        rest = np.maximum(1.0, self.n_all - self.sizes)[self.owner]
        logs = np.log(np.where(counts[1] > 0, counts[1], alpha) / rest) if len(rest) else np.zeros(0)
        lost = np.zeros(len(logs), bool)
        for n in list(counts)[1:]:  # the n-gram that ends at word i begins at i - n + 1
            begin = np.flatnonzero(self.keys[n][self.at[n]] > 0)
            whole, context = counts[n][begin], counts[n - 1][begin]
            end, seen = begin + n - 1, whole > 0
            logs[end] = np.where(seen, np.log(np.where(seen, whole, 1) / np.maximum(context, 1)), np.log(alpha) + logs[end])
            lost[end] = ~seen
        n_docs = len(self.sizes)
        return np.bincount(self.owner, lost, n_docs).astype(np.int64), np.bincount(self.owner, logs, n_docs)


def _rounds(order: int) -> list[list[int]]:
    """The orders that each round asks for."""
    return [[1, 2][:order], *([n] for n in range(3, order + 1))]


def _told(block: pa.Table, answers: pa.Table | None, order: int, upto: int, n_buckets: int) -> Block:
    """The block after the first ``upto`` rounds; with the next round's n-grams, if there are more."""
    rounds = _rounds(order)
    out = Block(sorted_docs(block), order)
    by_round: dict[int, list] = {}
    if answers is not None:
        for k, bucket, totals in zip(*(answers.column(c).to_pylist() for c in ("round", "bucket", "totals")), strict=True):
            by_round.setdefault(k, []).append((bucket, totals))
    for k in range(upto):
        keys, _ = out.question(rounds[k])
        by, found, start = to_buckets(keys, range_bucket(keys, n_buckets), n_buckets)
        place = dict(zip(found.tolist(), zip(start[:-1].tolist(), start[1:].tolist(), strict=True), strict=True))
        totals = np.zeros(len(keys))
        for bucket, packed in by_round.get(k, ()):
            a, b = place[bucket]
            totals[by[a:b]] = _thick(packed)
        out.answer(rounds[k], totals)
        if k + 1 < len(rounds):
            out.deepen(rounds[k + 1][0])
    return out


def _sent(block: pa.Table, answers: pa.Table | None, order: int, upto: int, n_buckets: int) -> pa.Table:
    """What the block asks in round ``upto``: a row for each bucket."""
    keys, counts = _told(block, answers, order, upto, n_buckets).question(_rounds(order)[upto])
    by, found, start = to_buckets(keys, range_bucket(keys, n_buckets), n_buckets)
    keys, counts = keys[by], counts[by].astype(np.uint64)
    cut = list(zip(start[:-1], start[1:], strict=True))
    return pa.table({
        "bucket": pa.array(found, pa.int32()), "block": pa.array([block.column("block")[0].as_py()] * len(found), pa.int32()),
        "keys": pa.array([pack_keys(keys[a:b]) for a, b in cut], pa.binary()), "counts": pa.array([_thin(counts[a:b]) for a, b in cut], pa.binary()),
    })


def _asking(order: int, upto: int, n_buckets: int) -> Callable[[pa.Table, pa.Table], pa.Table]:
    return lambda block, answers: _sent(block, answers, order, upto, n_buckets)


def _counted(rows: pa.Table) -> tuple[list[np.ndarray], np.ndarray, np.ndarray, np.ndarray]:
    """Hashes by row, the bucket's distinct hashes, where each row's hashes are among them, and the corpus counts."""
    parts = [unpack_keys(x) for x in rows.column("keys").to_pylist()]
    counts = np.concatenate([_thick(x) for x in rows.column("counts").to_pylist()])
    keys, back = np.unique(np.concatenate(parts), return_inverse=True)
    return parts, keys, back, np.bincount(back, counts, len(keys)).astype(np.uint64)  # exact: counts are below 2^53


def count_table(docs: DataFrame, order: int = 2, least: int = 1_000_000) -> DataFrame:
    """(hash, count) of every n-gram of up to two words, partitioned by hash; hash 0 has the number of words."""
    n_blocks, n_buckets = layout(docs, least)

    def count(rows: pa.Table) -> pa.Table:
        _, keys, _, total = _counted(rows)
        return pa.table({"hash": pa.array(keys.view(np.int64)), "count": pa.array(total.astype(np.int64))})

    sent = in_blocks(docs, n_blocks).groupBy("block").applyInArrow(lambda b: _sent(b, None, min(order, 2), 0, n_buckets), _SENT)
    return sent.groupBy("bucket").applyInArrow(count, "hash long, count long")


_SENT = "bucket int, block int, keys binary, counts binary"


def lm_scores(docs: DataFrame, order: int = 3, alpha: float = 0.4, least: int = 1_000_000) -> DataFrame:
    """doc_id, n_words, n_backoff (words whose longest n-gram is nowhere else), log_score, mean_log_score."""
    n_blocks, n_buckets = layout(docs, least)
    blocks = in_blocks(docs, n_blocks)

    def meet(rows: pa.Table) -> pa.Table:
        parts, _, back, total = _counted(rows)
        out, at = [], 0
        for p in parts:
            out.append(_thin(total[back[at : at + len(p)]]))
            at += len(p)
        return pa.table({"block": rows.column("block").cast(pa.int32()), "bucket": rows.column("bucket").cast(pa.int32()), "totals": pa.array(out, pa.binary())})

    def score(block: pa.Table, answers: pa.Table) -> pa.Table:
        told = _told(block, answers, order, len(_rounds(order)), n_buckets)
        lost, logs = told.scores(alpha)
        return pa.table({"doc_id": pa.array(told.ids, pa.int64()), "n_words": pa.array(told.sizes), "n_backoff": pa.array(lost), "log_score": pa.array(logs)})

    every = None
    for k in range(len(_rounds(order))):
        if every is None:
            sent = blocks.groupBy("block").applyInArrow(lambda b: _sent(b, None, order, 0, n_buckets), _SENT)
        else:
            sent = blocks.groupBy("block").cogroup(every.groupBy("block")).applyInArrow(_asking(order, k, n_buckets), _SENT)
        answers = sent.groupBy("bucket").applyInArrow(meet, "block int, bucket int, totals binary").withColumn("round", F.lit(k))
        every = answers if every is None else every.union(answers)
    scored = blocks.groupBy("block").cogroup(every.groupBy("block")).applyInArrow(score, "doc_id long, n_words long, n_backoff long, log_score double")
    return scored.withColumn("mean_log_score", F.when(F.col("n_words") > 0, F.col("log_score") / F.col("n_words")))


def _thin(x: np.ndarray) -> bytes:
    """Counts, each of the least width that holds the largest; the width comes first."""
    width = next(w for w in (1, 2, 4, 8) if not len(x) or int(x.max()) < 1 << 8 * w)
    return bytes([width]) + squeezed(planes(x, width), 1)


def _thick(packed: bytes) -> np.ndarray:
    return unplaned(unsqueezed(packed[1:]), packed[0])
