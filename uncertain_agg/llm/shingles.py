"""Near copies by the Jaccard similarity of word shingles: banded MinHash finds candidates, exact sets decide.

A text's set has the 64-bit hashes of its distinct shingles of ``width`` lower-cased words.  Two texts link when the sets
have a similarity of ``least`` or more.  Candidates share one of ``BANDS`` bands of ``ROWS`` minima; at a similarity of
0.8 a pair has none in common once in 300,000, above it less often.  Every link is verified on the whole sets.

Fingerprints link too, as in ``simhash``: equal ones and those within its threshold.  Sets and fingerprints are nodes of one
graph, so a component is whole whichever of the two links its texts.

Rows with equal sets are one node.  In a bucket of up to ``HOT`` nodes each node is compared with the bucket's smallest
first; after the components of these links are known, all pairs of nodes that are still apart are compared.

Larger buckets (versions of one text, texts around one passage) make no pairs.  Buckets that share nodes are one crowd, and a
crowd is parted by a core, the shingles that many of a bounded sample of it have; any core gives the same components.  With
the shingles outside the core first, each in ascending order, two similar sets share one of their first n - least n + 1
(n: size of the set).  So they share one of these outside the core, of which each node has few and each is rare in the
crowd: those that up to ``HOT`` nodes have make pairs, a more frequent one is a crowd of its own, with its own core.  Or
they share none outside the core: then the similarity is that of their bits within the core, and of both sizes.  Bits are
searched from the node nearest to the core on, each node against those not yet reached whose sizes allow a link, so a
family of versions costs its size times a few.  Nodes that sizes do not tell apart and that are not linked are still compared
one by one, bits only; no exact way is known that never does.

Defined results: blank texts have one empty set and are equal; a text shorter than a shingle is one shingle; repeated
rows, equal doc_ids and null doc_ids are ordinary rows; an empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections import deque
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import simhash
from .common import components, materialize, one_of_equal, plain_docs
from .exchange import BASES, WordHashes, mixed, rolling

BANDS, ROWS, HOT = 32, 5, 64
#: A crowd's core has the shingles of this share of a sample of about so many nodes, fewer (32) if they are long.
SHARE, SAMPLE, LEVELS = 0.1, 256, 8
#: A mask and an odd multiplier for each minimum.
_DRAWN = np.random.default_rng(42).integers(0, 1 << 64, (2, BANDS * ROWS), np.uint64)
_MASKS, _ODD = _DRAWN[0], _DRAWN[1] | np.uint64(1)


def shingle_set(text: bytes | None, width: int, hashes: WordHashes) -> np.ndarray:
    """Ascending hashes of the distinct shingles."""
    words = (text or b"").lower().split()  # of bytes: A-Z only, and exactly the six ASCII spaces
    values = np.fromiter(map(hashes.__getitem__, words), np.uint64, len(words))
    n = min(width, len(words))
    return np.unique(mixed(rolling(values, n, BASES[0]) + np.uint64(n))) if n else values


def bands(shingles: np.ndarray) -> np.ndarray:
    """One key of each band, as signed longs."""
    low = np.full(BANDS * ROWS, (1 << 64) - 1, np.uint64)
    for at in range(0, len(shingles), 512):
        low = np.minimum(low, ((shingles[at : at + 512, None] ^ _MASKS) * _ODD).min(axis=0))
    return np.array([xxhash.xxh64_intdigest(b.tobytes(), i) for i, b in enumerate(low.reshape(BANDS, ROWS))], np.uint64).view(np.int64)


def _node(shingles: np.ndarray) -> int:
    return xxhash.xxh64_intdigest(shingles.tobytes()) - (1 << 63)


def _own() -> Column:
    return F.xxhash64(F.col("doc_id").cast("long"), F.col("text").cast("string").cast("binary"))


def signatures(docs: DataFrame, width: int) -> DataFrame:
    """(doc_id, own, node, fp, keys) of each row: own is a hash of the row, node one of its set, fp its fingerprint."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for b in batches:
            sets = [shingle_set(t.as_py(), width, hashes) for t in b.column("text")]
            keys = pa.array([bands(s) for s in sets], pa.list_(pa.int64()))
            prints = np.array([simhash.simhash(t.as_py()) for t in b.column("text")], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("own"), pa.array([_node(s) for s in sets], pa.int64()), pa.array(prints), keys], ["doc_id", "own", "node", "fp", "keys"])

    return plain_docs(docs, _own().alias("own")).mapInArrow(run, "doc_id long, own long, node long, fp long, keys array<long>")


def _sets(docs: DataFrame, owns: DataFrame, width: int) -> DataFrame:
    """(node, shingles: packed) of the rows with these keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for b in batches:
            sets = [shingle_set(t.as_py(), width, hashes) for t in b.column("text")]
            yield pa.RecordBatch.from_arrays([pa.array([_node(s) for s in sets], pa.int64()), pa.array([s.tobytes() for s in sets], pa.binary())], ["node", "shingles"])

    few = F.broadcast(owns) if owns.limit(1_000_001).count() <= 1_000_000 else owns
    texts = plain_docs(docs, _own().alias("own")).join(few, "own", "left_semi")
    return texts.mapInArrow(run, "node long, shingles binary").dropDuplicates(["node"])


def _verified(pairs: DataFrame, sets: DataFrame, least: float) -> DataFrame:
    """The pairs (a, b) of nodes whose sets are similar enough."""

    @F.pandas_udf("boolean")
    def close(x: pd.Series, y: pd.Series) -> pd.Series:
        def one(s: bytes, t: bytes) -> bool:
            both = len(np.intersect1d(np.frombuffer(s, np.uint64), np.frombuffer(t, np.uint64), assume_unique=True))
            return both >= least * (len(s) // 8 + len(t) // 8 - both)

        return pd.Series([one(s, t) for s, t in zip(x, y, strict=True)], dtype=bool)

    a, b = (sets.select(F.col("node").alias(c), F.col("shingles").alias(f"s{c}")) for c in "ab")
    return pairs.join(a, "a").join(b, "b").where(close("sa", "sb")).select("a", "b")


def core_of(sample: pa.Table) -> pa.Table:
    """(crowd, core: packed) of the sample of one crowd."""
    sets = [np.frombuffer(x, np.uint64) for x in sample.column("shingles").to_pylist()]
    values, n = np.unique(np.concatenate(sets), return_counts=True)
    core = values[n >= max(2, SHARE * len(sets))]
    return pa.table({"crowd": sample.column("crowd").slice(0, 1), "core": pa.array([core.tobytes()], pa.binary())})


def part(shingles: np.ndarray, core: np.ndarray, least: float) -> tuple[bytes | None, np.ndarray]:
    """Bits of the core's shingles that a set has, none if its first ones are all outside; and the first ones outside."""
    inside = np.isin(core, shingles, assume_unique=True)
    own = np.setdiff1d(shingles, core, assume_unique=True)
    first = len(shingles) - math.ceil(least * len(shingles) - 1e-9) + 1
    return (np.packbits(inside).tobytes() if len(own) < first else None), own[:first]


def core_links(size: np.ndarray, bits: np.ndarray, least: float) -> tuple[list[tuple[int, int]], int]:
    """Links of rows that keep each component in one piece, by the bits (n x bytes) that two rows share; and how often two rows
    were compared."""
    inside = np.bitwise_count(bits).sum(axis=1, dtype=np.int64)
    kind = size * (bits.shape[1] * 8 + 1) + inside
    free, out, compared = np.ones(len(size), bool), [], 0
    pools: dict[int, np.ndarray] = {}  # for each kind, the free rows that sizes allow
    for start in np.argsort(size - 2 * inside, kind="stable").tolist():  # the nearest to the core first
        if not free[start]:
            continue
        free[start] = False
        reached = deque([start])
        while reached:
            x = reached.popleft()
            pool = pools.get(int(kind[x]))
            if pool is None:
                most = np.minimum(inside, inside[x])
                pool = np.flatnonzero(free & (most >= least * (size + size[x] - most)))
            pools[int(kind[x])] = pool = pool[free[pool]]
            both = np.bitwise_count(bits[pool] & bits[x]).sum(axis=1, dtype=np.int64)
            compared += len(pool)
            new = pool[both >= least * (size[pool] + size[x] - both)].tolist()
            free[new] = False
            reached.extend(new)
            out += [(x, y) for y in new]
    return out, compared


def crowd_links(members: DataFrame, sets: DataFrame, least: float, hot: int) -> DataFrame:
    """Links (a, b) of the nodes of each crowd (crowd, node): enough to keep each component in one piece."""

    def split(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            own, bits, n = [], [], []
            for s, c in zip(b.column("shingles").to_pylist(), b.column("core").to_pylist(), strict=True):
                s = np.frombuffer(s, np.uint64)
                within, first = part(s, np.frombuffer(c or b"", np.uint64), least)
                own.append(first.view(np.int64))
                bits.append(within)
                n.append(len(s))
            yield pa.RecordBatch.from_arrays([b.column("crowd"), b.column("node"), pa.array(n, pa.int64()), pa.array(bits, pa.binary()), pa.array(own, pa.list_(pa.int64()))], ["crowd", "node", "n", "bits", "own"])

    def linked(crowd: pa.Table) -> pa.Table:
        bits = np.array([np.frombuffer(x, np.uint8) for x in crowd.column("bits").to_pylist()], np.uint8)
        node = crowd.column("node").to_numpy()
        at = np.array(core_links(crowd.column("n").to_numpy(), bits, least)[0], np.int64).reshape(-1, 2)
        return pa.table({"a": node[at[:, 0]], "b": node[at[:, 1]]})

    found = []
    for level in range(LEVELS):
        sized = materialize(members.join(sets, "node").select("crowd", "node", "shingles"), "crowd")
        stat = sized.groupBy("crowd").agg(F.count("*").alias("of"), F.greatest(F.lit(32), F.least(F.lit(SAMPLE), F.lit(1 << 25) / F.avg(F.length("shingles")))).alias("some"))
        drawn = F.shiftrightunsigned(F.xxhash64("crowd", "node"), 11) / F.lit(float(1 << 53)) < F.col("some") / F.col("of")
        core = sized.join(stat, "crowd").where(drawn).select("crowd", "shingles").groupBy("crowd").applyInArrow(core_of, "crowd long, core binary")
        parts = materialize(sized.join(core, "crowd", "left").mapInArrow(split, "crowd long, node long, n long, bits binary, own array<long>"), "parts")
        found.append(materialize(parts.where("bits IS NOT NULL").select("crowd", "node", "n", "bits").groupBy("crowd").applyInArrow(linked, "a long, b long"), "within"))
        tokens = parts.select("crowd", "node", "n", F.explode("own").alias("token"))
        met = materialize(tokens.join(tokens.groupBy("crowd", "token").agg(F.count("*").alias("of")).where("of > 1"), ["crowd", "token"]), "met")
        again = met.where((F.col("of") > hot) & F.lit(level + 1 < LEVELS))
        few = met.where((F.col("of") <= hot) | F.lit(level + 1 == LEVELS)).groupBy("crowd", "token").agg(F.collect_list(F.struct("node", "n")).alias("m"))
        alike = lambda x, y: (y["node"] > x["node"]) & (F.least(x["n"], y["n"]) >= least * F.greatest(x["n"], y["n"]) - 1e-9)
        pairs = few.select(F.explode("m").alias("x"), "m").select(F.col("x.node").alias("a"), F.explode(F.filter("m", lambda y: alike(F.col("x"), y))).alias("y"))
        found.append(_verified(pairs.select("a", F.col("y.node").alias("b")).distinct(), sets, least))
        if not again.limit(1).count():
            break
        members = again.select(F.xxhash64("crowd", "token").alias("crowd"), "node")
    return reduce(DataFrame.union, found)


def links(docs: DataFrame, signed: DataFrame, width: int, least: float, hot: int = HOT) -> DataFrame:
    """Links (a, b) of nodes: enough to keep each component in one piece."""
    buckets = signed.select("node", F.explode("keys").alias("key")).groupBy("key").agg(F.array_sort(F.collect_set("node")).alias("all")).where(F.size("all") > 1)
    buckets = materialize(buckets.select("all").distinct().withColumn("bucket", F.monotonically_increasing_id()), "buckets")
    live = buckets.select(F.explode("all").alias("node")).distinct()
    owns = signed.select("node", "doc_id", "own").join(live, "node", "left_semi").groupBy("node").agg(F.min(F.struct("doc_id", "own")).alias("one")).select("one.own")
    sets = materialize(_sets(docs, materialize(owns, "owns"), width), "sets")
    star_of = lambda x: x.select(F.col("all")[0].alias("a"), F.explode(F.slice("all", 2, F.size("all"))).alias("b")).distinct()
    wide, crowds, narrow = buckets.where(F.size("all") > hot), None, buckets
    star = star_of(buckets)
    if wide.limit(1).count():
        roots = components(star_of(wide))
        crowds = materialize(roots.select("node", F.col("root").alias("crowd")).union(roots.select("root", "root").distinct()), "crowds")
        narrow = buckets.where(F.size("all") <= hot)
        star = star_of(narrow)
        for c in "ab":  # pairs of one crowd are the crowd's
            star = star.join(crowds.select(F.col("node").alias(c), F.col("crowd").alias(f"c{c}")), c, "left")
        star = star.where("ca IS NULL OR cb IS NULL OR ca != cb").select("a", "b")
    found = _verified(star, sets, least)
    found = materialize(found if crowds is None else found.union(crowd_links(crowds, sets, least, hot)), "star")
    roots = components(found)
    members = narrow.select("bucket", F.explode("all").alias("node")).join(roots, "node", "left").select("bucket", "node", F.coalesce("root", "node").alias("root"))
    members = members.withColumn("crowd", F.col("node")) if crowds is None else members.join(crowds, "node", "left").select("bucket", "node", "root", F.coalesce("crowd", "node").alias("crowd"))
    apart = members.groupBy("bucket").agg(F.collect_list(F.struct("root", "node", "crowd")).alias("m"), F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo < hi")
    other = lambda x, y: (y["root"] > x["root"]) & (y["crowd"] != x["crowd"])
    cross = apart.select(F.explode("m").alias("x"), "m").select("x", F.explode(F.filter("m", lambda y: other(F.col("x"), y))).alias("y"))
    cross = cross.select(F.least("x.node", "y.node").alias("a"), F.greatest("x.node", "y.node").alias("b")).distinct().join(star, ["a", "b"], "left_anti")
    return found.union(_verified(cross, sets, least))


def print_links(signed: DataFrame) -> DataFrame:
    """Links (a, b) of nodes by fingerprints: a fingerprint that several sets have, or that links to another, is a node itself."""
    of = signed.select("node", "fp").distinct()
    near = materialize(simhash.links(of.select("fp").distinct()), "prints")
    some = near.select(F.explode(F.array("a", "b")).alias("fp")).union(of.groupBy("fp").count().where("count > 1").select("fp"))
    node = lambda c: F.xxhash64(F.lit("fingerprint"), c)
    return near.select(node("a").alias("a"), node("b").alias("b")).union(of.join(some.distinct(), "fp", "left_semi").select("node", node("fp")))


def keep_one(docs: DataFrame, width: int = 5, least: float = 0.8) -> DataFrame:
    """The documents with one row of each component: the smallest by doc_id (null last), then by hash of the row."""
    signed = materialize(signatures(docs, width), "signed")
    rank = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "own")
    nodes = signed.groupBy("node").agg(F.min(rank).alias("one"))
    roots = components(links(docs, signed, width, least).union(print_links(signed)))
    found = nodes.join(roots, "node", "left").groupBy(F.coalesce("root", "node")).agg(F.min("one").alias("one"))
    found = materialize(found.select("one.own"), "kept")
    same = F.xxhash64(docs["doc_id"].cast("long"), docs["text"].cast("string").cast("binary")) == found["own"]
    return one_of_equal(docs.join(found, same, "left_semi"))
