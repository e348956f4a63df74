"""Blocks of documents and buckets of hashes: counting every n-gram of a corpus without a row for each.

A row per n-gram occurrence would be many times the corpus.  Instead

1. documents go to blocks by a hash of their content (some MB of text each), those of a scan batch packed together;
   of equal rows all but a batch's first are dealt out anew, so a row that is repeated without end fills no block;
2. each block sends each bucket of the hash space one row with its distinct hashes packed as bytes, so that a hash
   arrives at most once per block, whatever third of all rows has it;
3. each bucket answers each block with one packed row, in the order in which the block sent the hashes;
4. the block joins the answers with its documents.

Blocks hold about S n-grams and buckets about S, with S growing as the root of the corpus, so that rows stay large and
a task's memory stays bounded: 40 MB of hashes for 100 GB of text, 300 MB for 100 TB.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import plain_docs

#: Odd multipliers of the two rolling hashes, and the constants of the mixing step of SplitMix64.
BASES = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93)
_MIX = (np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB))


def layout(docs: DataFrame, least: int) -> tuple[int, int]:
    """Number of blocks and of buckets for a corpus of this many bytes."""
    n_bytes = docs.agg(F.sum(F.octet_length(F.col("text").cast("string")))).first()[0] or 0
    n_grams = n_bytes // 5 + 1
    s = max(least, 8 * math.isqrt(n_grams))
    return max(1, -(-n_grams // s)), max(1, -(-n_grams // s))


def in_blocks(docs: DataFrame, n_blocks: int) -> DataFrame:
    """block, payload: a payload has the documents that a scan batch gives the block, compressed."""
    plain = plain_docs(docs)
    own = F.xxhash64("doc_id", "text").alias("own")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for number, b in enumerate(batches):
            block = _dealt(b.column("own").to_numpy().view(np.uint64), number, n_blocks)
            ids, texts = b.column("doc_id").to_pylist(), b.column("text").to_pylist()
            order = np.argsort(block, kind="stable")
            found, start = np.unique(block[order], return_index=True)
            parts = [[(ids[i], texts[i]) for i in rows.tolist()] for rows in np.split(order, start[1:])] if len(found) else []
            yield pa.RecordBatch.from_arrays([pa.array(found, pa.int32()), pa.array([pack_docs(x) for x in parts], pa.binary())], ["block", "payload"])

    return plain.select("doc_id", "text", own).mapInArrow(run, "block int, payload binary")


def _dealt(own: np.ndarray, batch: int, n_blocks: int) -> np.ndarray:
    """The block of each row of a batch: by its content, and for the second and further equal rows by their number too."""
    order = np.argsort(own, kind="stable")
    ordered = own[order]
    begin = np.flatnonzero(np.concatenate(([True], ordered[1:] != ordered[:-1]))[: len(own)])
    nth = np.empty(len(own), np.uint64)
    nth[order] = np.arange(len(own)) - np.repeat(begin, np.diff(np.append(begin, len(own))))
    return (mixed(own + np.where(nth > 0, nth * _MIX[0] + np.uint64(batch + 1) * _MIX[1], np.uint64(0))) % np.uint64(n_blocks)).astype(np.int64)


def squeezed(raw: bytes, level: int = 3) -> bytes:
    """The raw size, then the bytes entropy-coded, which what Spark does to shuffled rows is not."""
    return len(raw).to_bytes(8, "little") + pa.Codec("zstd", level).compress(raw, asbytes=True)


def unsqueezed(data: bytes) -> bytes:
    return pa.Codec("zstd").decompress(data[8:], int.from_bytes(data[:8], "little"), asbytes=True)


def pack_docs(docs: list[tuple[int | None, bytes | None]]) -> bytes:
    """Number of documents and raw size, then, compressed: which ids are null, the ids, the lengths and the texts."""
    texts = [t or b"" for _, t in docs]
    head = np.array([d is None for d, _ in docs], np.int8).tobytes() + np.array([d or 0 for d, _ in docs], np.int64).tobytes() + np.array(list(map(len, texts)), np.int64).tobytes()
    raw = head + b"".join(texts)
    return len(docs).to_bytes(8, "little") + squeezed(raw)


def unpack_docs(payload: bytes) -> list[tuple[int | None, bytes]]:
    n, raw = int.from_bytes(payload[:8], "little"), unsqueezed(payload[8:])
    none, ids, lengths = np.frombuffer(raw, np.int8, n), np.frombuffer(raw, np.int64, n, n), np.frombuffer(raw, np.int64, n, 9 * n)
    ends = 17 * n + np.cumsum(lengths)
    return [(None if e else d, raw[b - k : b]) for e, d, k, b in zip(none.tolist(), ids.tolist(), lengths.tolist(), ends.tolist(), strict=True)]


def sorted_docs(block: pa.Table) -> list[tuple[int | None, bytes]]:
    """The block's documents in an order that any rerun has; rows that are equal are interchangeable."""
    rows = [r for payload in block.column("payload").to_pylist() for r in unpack_docs(payload)]
    return sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0, r[1]))


class WordHashes(dict):
    """Word to a 64-bit hash; forgotten when there are too many, or too many bytes of them."""

    size = 0

    def __missing__(self, word: bytes) -> int:
        self.size += len(word) + 100
        if self.size > 64_000_000:
            self.clear()
            self.size = len(word) + 100
        self[word] = out = xxhash.xxh64_intdigest(word)
        return out


def mixed(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _MIX[0]
    x = (x ^ (x >> np.uint64(27))) * _MIX[1]
    return x ^ (x >> np.uint64(31))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


def rolling(values: np.ndarray, width: int, base: int) -> np.ndarray:
    """Rabin-Karp hash, modulo 2^64, of every run of ``width`` values: prefix sums times powers of the inverse base."""
    n = len(values) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum(values * _powers(base, len(values)), dtype=np.uint64)))
    return (sums[width:] - sums[:-width]) * _powers(pow(base, -1, 1 << 64), n)


def to_buckets(keys: np.ndarray, where: np.ndarray, n_buckets: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Order that sorts distinct keys by bucket, the buckets that occur, and where each begins (and the end)."""
    bucket = (where % np.uint64(n_buckets)).astype(np.int64)
    order = np.lexsort((keys, bucket))
    found, start = np.unique(bucket[order], return_index=True)
    return order, found, np.append(start, len(keys))


def planes(x: np.ndarray, width: int) -> bytes:
    """The first bytes of all values, then the second and so on: what is alike compresses."""
    return x.astype(f"<u{width}").view(np.uint8).reshape(-1, width).T.tobytes()


def unplaned(data: bytes, width: int) -> np.ndarray:
    return np.frombuffer(data, np.uint8).reshape(width, -1).T.copy().view(f"<u{width}").ravel().astype(np.uint64)


def pack_keys(sorted_keys: np.ndarray) -> bytes:
    """Ascending keys as differences: neighbours in a bucket are close, so the upper bytes are zero."""
    return squeezed(planes(np.diff(sorted_keys, prepend=np.uint64(0)), 8), 1)


def unpack_keys(packed: bytes) -> np.ndarray:
    return np.cumsum(unplaned(unsqueezed(packed), 8), dtype=np.uint64)


def range_bucket(keys: np.ndarray, n_buckets: int) -> np.ndarray:
    """Number of the key's even range, 0 .. n_buckets - 1."""
    return (keys >> np.uint64(32)) * np.uint64(n_buckets) >> np.uint64(32)
