"""Substring dedup: Rabin-Karp hashes of every window of ``width`` words, counted over the corpus.

Every word that a repeated window covers goes; the windows of a document merge into maximal removal intervals.  A window
is known by 64 bits of one rolling hash, 16 of a second, independent one, and its bucket, which comes from the second
too.  For 100 TB (2e13 windows, 2e26 pairs, 5e5 buckets) that is 99 bits: some 3e-4 pairs of different windows are expected
to count as one in the whole corpus.

The hashes travel packed (see exchange): a passage that a third of all documents share arrives once per block.

Defined results: null and empty texts have no words; texts shorter than the window lose nothing; a window that starts
twice in one document is repeated; equal rows repeat each other; windows are judged on the input; other columns are
not read.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .exchange import BASES, WordHashes, in_blocks, layout, mixed, pack_keys, planes, rolling, sorted_docs, to_buckets, unpack_keys, unplaned


def _windows(docs: list[tuple[int | None, bytes]], width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, list[int]]:
    """Hash, second hash, and start (word number in the block) of each window; number of words of each document."""
    hashes = WordHashes()
    parts = [np.fromiter(map(hashes.__getitem__, w := text.split()), np.uint64, len(w)) for _, text in docs]
    sizes = [len(p) for p in parts]
    values = np.concatenate(parts) if parts else np.zeros(0, np.uint64)
    owner = np.repeat(np.arange(len(sizes)), sizes)
    at = np.flatnonzero(owner[width - 1 :] == owner[: len(owner) - width + 1]) if len(owner) >= width else np.zeros(0, np.int64)
    return mixed(rolling(values, width, BASES[0])[at]), mixed(rolling(values, width, BASES[1])[at]), at, sizes


def _distinct(h: np.ndarray, more: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of pairs (h, more): where each distinct one comes first, which of them each is, and how often they occur."""
    order = np.argsort(h, kind="stable")
    if len(h) and ((h[order][1:] == h[order][:-1]) & (more[order][1:] != more[order][:-1])).any():
        order = np.lexsort((more, h))
    hs, xs = h[order], more[order]
    new = np.concatenate(([True], (hs[1:] != hs[:-1]) | (xs[1:] != xs[:-1])))[: len(h)]
    begin = np.flatnonzero(new)
    back = np.empty(len(h), np.int64)
    back[order] = np.cumsum(new) - 1
    return order[begin], back, np.diff(np.append(begin, len(h)))


_MORE = np.uint64(48)


def removal_spans(docs: DataFrame, width: int = 35, least: int = 250_000) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256, spans [a, b) in words: one row per document."""
    n_blocks, n_buckets = layout(docs, least)
    blocks = in_blocks(docs, n_blocks)

    def send(block: pa.Table) -> pa.Table:
        h, second, _, _ = _windows(sorted_docs(block), width)
        first, _, _ = _distinct(h, second >> _MORE)
        order, found, start = to_buckets(h[first], second[first], n_buckets)
        keys, more = h[first][order], (second[first] >> _MORE)[order]
        cut = list(zip(start[:-1], start[1:], strict=True))
        return pa.table({
            "bucket": pa.array(found, pa.int32()),
            "block": pa.array([block.column("block")[0].as_py()] * len(found), pa.int32()),
            "keys": pa.array([pack_keys(keys[a:b]) for a, b in cut], pa.binary()), "more": pa.array([planes(more[a:b], 2) for a, b in cut], pa.binary()),
        })

    def meet(rows: pa.Table) -> pa.Table:
        parts = [unpack_keys(x) for x in rows.column("keys").to_pylist()]
        _, back, times = _distinct(np.concatenate(parts), np.concatenate([unplaned(x, 2) for x in rows.column("more").to_pylist()]))
        repeated = times[back] > 1
        out, at = [], 0
        for block, part in zip(rows.column("block").to_pylist(), parts, strict=True):
            if (own := repeated[at : at + len(part)]).any():
                out.append((block, np.packbits(own).tobytes()))
            at += len(part)
        bucket = rows.column("bucket")[0].as_py()
        return pa.table({"block": pa.array([x[0] for x in out], pa.int32()), "bucket": pa.array([bucket] * len(out), pa.int32()), "bits": pa.array([x[1] for x in out], pa.binary())})

    def cut(block: pa.Table, answers: pa.Table) -> pa.Table:
        docs = sorted_docs(block)
        h, second, at, sizes = _windows(docs, width)
        first, back, times = _distinct(h, second >> _MORE)
        repeated = times > 1
        order, found, start = to_buckets(h[first], second[first], n_buckets)
        place = dict(zip(found.tolist(), zip(start[:-1].tolist(), start[1:].tolist(), strict=True), strict=True))
        for bucket, bits in zip(answers.column("bucket").to_pylist(), answers.column("bits").to_pylist(), strict=True):
            a, b = place[bucket]
            repeated[order[a:b]] |= np.unpackbits(np.frombuffer(bits, np.uint8), count=b - a).astype(bool)
        step = np.zeros(sum(sizes) + 1, np.int64)
        hit = at[repeated[back]]
        np.add.at(step, hit, 1)
        np.add.at(step, hit + width, -1)
        gone = np.cumsum(step)[:-1] > 0
        rows, begin = [], 0
        for (doc, text), n in zip(docs, sizes, strict=True):
            own = gone[begin : begin + n]
            begin += n
            kept, spans = text.split(), []
            if own.any():
                edge = np.flatnonzero(np.diff(np.concatenate(([0], own.view(np.int8), [0]))))
                spans = [{"a": int(a), "b": int(b)} for a, b in zip(edge[::2], edge[1::2], strict=True)]
                kept = [w for w, g in zip(kept, own.tolist(), strict=True) if not g]
            rows.append((doc, n, int(own.sum()), hashlib.sha256(b" ".join(kept)).hexdigest(), spans))
        kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.list_(pa.struct([("a", pa.int64()), ("b", pa.int64())])))
        return pa.table({c: pa.array([r[i] for r in rows], k) for i, (c, k) in enumerate(zip(("doc_id", "n_words", "n_removed", "kept_sha256", "spans"), kinds, strict=True))})

    sent = blocks.groupBy("block").applyInArrow(send, "bucket int, block int, keys binary, more binary")
    answers = sent.groupBy("bucket").applyInArrow(meet, "block int, bucket int, bits binary")
    return blocks.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(cut, "doc_id long, n_words long, n_removed long, kept_sha256 string, spans array<struct<a: long, b: long>>")


def substring_dedup(docs: DataFrame, width: int = 35) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256."""
    return removal_spans(docs, width).drop("spans")
