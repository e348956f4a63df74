"""Token counts by a linear longest-match automaton.

Greedy word pieces: a word is cut into the longest piece that starts it and then, again and again, the longest
continuation piece.  The pieces' trie gets failure links, so one pass over a word's bytes counts its pieces: each link
stands for the pieces that are complete by then, whose number is stored with it, and no piece is ever built.

The vocabulary is a file of a public tokenizer (JSON with model.vocab, byte-level): pieces that begin with the space
mark start a word, the others go on with it.  Words part at ASCII white space.  A word that can't be cut counts as one
unknown token.  Counts of words are kept per worker, at most ``remember`` bytes of them.

Defined results: null and empty texts have no tokens; other columns are not read; repeated rows each count.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import plain_docs

VOCABULARY = "/opt/tokenizers/byte_bpe_50k.json"
DEAD = -1


def byte_alphabet() -> dict[str, int]:
    """Character to byte of byte-level vocabularies: printable bytes stand for themselves, others follow from U+0100."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def read_pieces(path: str = VOCABULARY) -> tuple[set[bytes], set[bytes]]:
    """Pieces that start a word (the empty one is the bare space mark, which any word may start with), and those that
    continue one."""
    with open(path, encoding="utf-8") as f:
        vocabulary = json.load(f)["model"]["vocab"]
    of, starts, others = byte_alphabet(), set(), set()
    for piece in vocabulary:
        if all(c in of for c in piece):
            data = bytes(of[c] for c in piece)
            (starts if data[:1] == b" " else others).add(data[1:] if data[:1] == b" " else data)
    return starts, others - {b""}


class Automaton:
    """States of the trie: 0 starts a word, 1 continues one; both share one table of (state, byte) to state."""

    def __init__(self, starts: set[bytes], others: set[bytes]):
        step: dict[int, int] = {}
        depth_order: list[tuple[int, int, int]] = []  # parent, byte, state, by depth
        ends, n = {}, 2
        for root, pieces in ((0, starts), (1, others)):
            for piece in pieces:
                at = root
                for b in piece:
                    to = step.get(at << 8 | b)
                    if to is None:
                        to = step[at << 8 | b] = n
                        n += 1
                    at = to
                ends[at] = True
        layer = [0, 1]
        children: dict[int, list[int]] = {}
        for key, to in step.items():
            children.setdefault(key >> 8, []).append(key & 255)
        while layer:
            below = []
            for p in layer:
                for b in children.get(p, ()):
                    to = step[p << 8 | b]
                    depth_order.append((p, b, to))
                    below.append(to)
            layer = below
        fail, popped = np.full(n, DEAD, np.int64), np.zeros(n, np.int64)
        if b"" in starts:  # a word that no longer piece starts
            fail[0], popped[0] = 1, 1
        for p, b, to in depth_order:
            if ends.get(to):
                fail[to], popped[to] = 1, 1
                continue
            z, k = fail[p], popped[p]
            while z != DEAD and (int(z) << 8 | b) not in step:
                k += popped[z]
                z = fail[z]
            if z != DEAD:
                fail[to], popped[to] = step[int(z) << 8 | b], k
        self.step, self.fail, self.popped = step, fail.tolist(), popped.tolist()

    def count(self, word: bytes) -> int:
        """Number of pieces; 0 if the word can't be cut."""
        step, fail, popped, at, n = self.step, self.fail, self.popped, 0, 0
        for b in word:
            while (to := step.get(at << 8 | b)) is None:
                n += popped[at]
                at = fail[at]
                if at == DEAD:
                    return 0
            at = to
        while at != 1:
            n += popped[at]
            at = fail[at]
            if at == DEAD:
                return 0
        return n


def token_counts(docs: DataFrame, vocabulary: str | None = None, remember: int = 64_000_000) -> DataFrame:
    """doc_id, n_words, n_tokens (unknown words included, one each), n_unknown.  vocabulary: a path; without one, that of the
    session's setting ``uncertain_agg.vocabulary``."""
    vocabulary = vocabulary or docs.sparkSession.conf.get("uncertain_agg.vocabulary", VOCABULARY)
    pieces = docs.sparkSession.sparkContext.broadcast(read_pieces(vocabulary))  # the vocabulary's size, whatever the input

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton, known, held = Automaton(*pieces.value), {}, 0
        for b in batches:
            out = []
            for t in b.column("text"):
                words = (t.as_py() or b"").split()
                counts = list(map(known.get, words))
                for i, c in enumerate(counts):
                    if c is None:
                        held += len(words[i]) + 100
                        if held > remember:
                            known.clear()
                            held = len(words[i]) + 100
                        counts[i] = known[words[i]] = automaton.count(words[i])
                unknown = counts.count(0)
                out.append((len(words), sum(counts) + unknown, unknown))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), *(pa.array([r[k] for r in out], pa.int64()) for k in range(3))], ["doc_id", "n_words", "n_tokens", "n_unknown"])

    return plain_docs(docs).mapInArrow(run, "doc_id long, n_words long, n_tokens long, n_unknown long")
