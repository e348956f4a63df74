from __future__ import annotations

import random

import numpy as np
import pytest
from pyspark.sql import Row
from pyspark.sql import functions as F
from pyspark.sql import types as T

from tests.llm import brute
from uncertain_agg.llm import decontaminate, exchange, lines, lm_score, mixing, quality, shingles, simhash, substring, tokens, toxicity, urls
from uncertain_agg.llm.common import components
from uncertain_agg.llm.exchange import unpack_docs

DOCS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])
#: Names that the operators use inside, as other columns of the input.
CLASH = ("block", "key", "size", "w", "line", "own", "host", "src", "fp", "bucket", "id", "place", "good", "y", "score", "_text", "_doc", "k1", "target", "spans")


def norm(rows):
    return sorted(rows, key=repr)


@pytest.fixture(scope="module")
def real(spark, tiny):
    return spark.read.parquet(f"{tiny}/documents.parquet").cache()


@pytest.fixture(scope="module")
def pairs(real):
    return [(r.doc_id, r.text) for r in real.collect()]


@pytest.fixture(scope="module")
def odd():
    rng = random.Random(5)
    words = ["alpha", "Beta", "gamma", "delta", "épsilon", "zeta", "eta", "theta", "42"]
    long = " ".join(rng.choice(words) for _ in range(30_000))
    passage = " ".join(rng.choice(words) for _ in range(60))
    base = [(None, None), (None, "no id here"), (1, ""), (2, None), (3, " \t\n\x0b\x0c\r "), (4, "a"), (5, "one two"), (6, "one two three"), (7, long), (8, long + " tail"), (9, "x" * 5000)]
    base += [(10, "a b c d e f g h " * 20), (11, passage), (12, "before " + passage + " after"), (13, passage + "\n" + passage), (14, "dup"), (14, "dup"), (15, "a\u00a0b\u2003c \x00 d")]
    base += [(16, "this line is long enough to judge\nthis line is long enough to judgE\nthis line is long enough to judge!\nshort"), (17, "this line is long enough to judge")]
    return base


def frame(spark, rows, clash=True):
    df = spark.createDataFrame([(d, t, "en" if t else None, None if d == 1 else f"s{(d or 0) % 3}", len(t or "")) for d, t in rows], DOCS)
    return df.withColumns({c: F.lit(c) for c in CLASH}) if clash else df


def test_fingerprints(spark, real, pairs, odd):
    for df, rows in ((real, pairs), (frame(spark, odd), odd)):
        got = simhash.near_duplicates(df).collect()
        want = brute.components([(d, brute.fingerprint(t)) for d, t in rows])
        assert norm((r.doc_id, int(r.fingerprint, 16), r.component_id) for r in got) == norm(want)
        assert all(len(r.fingerprint) == 16 for r in got)


def test_anchors_cover():
    rng = np.random.default_rng(3)
    code = simhash.Anchors(2)
    x = rng.integers(-(1 << 63), 1 << 63, 400, dtype=np.int64)
    _, home, is_home = simhash.Anchors(0).visits(x)
    assert is_home.all() and len(home) == len(x)
    for flips in (0, 1, 2):
        y = x.copy()
        for i in range(len(y)):
            for b in rng.choice(64, flips, replace=False):
                y[i] ^= np.int64(-(1 << 63)) if b == 63 else np.int64(1) << np.int64(b)
        at, anchor, _ = code.visits(y)
        met = set(zip(at.tolist(), anchor.tolist()))
        assert all((i, int(h)) in met for i, h in enumerate(home))
        assert len(at) < 110 * len(x)


@pytest.mark.parametrize("dense", [0, 4, 10_000])
def test_dense_groups(spark, dense):
    rng = random.Random(dense)
    centre = rng.getrandbits(64)
    prints = {rng.getrandbits(64) for _ in range(60)}
    prints |= {centre ^ sum(1 << b for b in rng.sample(range(64), rng.randint(0, 3))) for _ in range(150)}
    signed = [p - (1 << 64) if p >> 63 else p for p in prints]
    got = components(simhash.links(spark.createDataFrame([(p,) for p in signed], "fp long"), 2, dense))
    root = {r.node: r.root for r in got.collect()}
    want = brute.components([(s, s & (1 << 64) - 1) for s in signed])
    assert {s: root.get(s, s) for s in signed} == {s: c for s, _, c in want}


@pytest.mark.parametrize(("threshold", "dense"), [(0, 0), (1, 0), (1, 10_000), (2, 0), (3, 0), (3, 10_000)])
def test_any_threshold(spark, threshold, dense):
    rng = random.Random(threshold)
    centre = rng.getrandbits(64)
    prints = {rng.getrandbits(64) for _ in range(20)} | {centre ^ sum(1 << b for b in rng.sample(range(64), rng.randint(0, 4))) for _ in range(40)}
    signed = [p - (1 << 64) if p >> 63 else p for p in prints]
    got = components(simhash.links(spark.createDataFrame([(p,) for p in signed], "fp long"), threshold, dense))
    root = {r.node: r.root for r in got.collect()}
    want = brute.components([(s, s & (1 << 64) - 1) for s in signed], threshold)
    assert {s: root.get(s, s) for s in signed} == {s: c for s, _, c in want}


def test_equal_rows_keep_the_least(spark):
    rows = [(1, "same text here", "en", s, 3) for s in ("c", "a", "b")] + [(2, "other words stand here now", "en", "z", 9)]
    df = spark.createDataFrame(rows, DOCS)
    for n in (1, 3):
        assert norm((r.doc_id, r.source) for r in shingles.keep_one(df.repartition(n)).collect()) == [(1, "a"), (2, "z")]
        assert norm((r.doc_id, r.source) for r in simhash.keep_one(df.repartition(n)).collect()) == [(1, "a"), (2, "z")]


def test_keep_one(spark, odd):
    kept = simhash.keep_one(frame(spark, odd))
    want = {(d, t) for (d, t), (_, _, c) in zip(odd, brute.components([(d, brute.fingerprint(t)) for d, t in odd])) if d == c}
    assert {(r.doc_id, r.text) for r in kept.collect()} == want
    assert kept.count() == len(want)


def test_components_with_hubs(spark):
    edges = [(500, i) for i in range(1000, 1200)] + [(i, 7000 - i) for i in range(1000, 1100)] + [(5990, i) for i in range(300, 340)]
    edges += [(1, 2), (2, 3), (8000, 8000)] + [(9000 + i, 9500) for i in range(30)]
    root = {}

    def find(x):
        while root.setdefault(x, x) != x:
            x = root[x]
        return x

    for a, b in edges:
        x, y = find(a), find(b)
        root[max(x, y)] = min(x, y)
    want = {x: find(x) for x in root if find(x) != x}
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == want


def test_components_of_a_chain(spark):
    n = 200
    order = random.Random(1).sample(range(n), n)
    chain = spark.createDataFrame([(order[i], order[i + 1]) for i in range(n - 1)] + [(1000, 1001)], "a long, b long")
    assert {(r.node, r.root) for r in components(chain).collect()} == {(i, 0) for i in range(1, n)} | {(1001, 1000)}


def test_toxicity(spark, small):
    docs, labels = (spark.read.parquet(f"{small}/{t}.parquet") for t in ("documents", "labels"))
    got = {r.doc_id: r for r in toxicity.toxicity(docs, labels).collect()}
    assert len(got) == docs.count() and all(0 <= r.score <= 1 for r in got.values())
    import zlib

    assert all(r.held_out == (zlib.crc32(str(d).encode()) % 5 == 0) for d, r in got.items())
    truth = {r.doc_id: r.toxic for r in labels.collect()}
    held = [(truth[d], r.predicted) for d, r in got.items() if r.held_out and d in truth]
    assert sum(a == b for a, b in held) / len(held) >= 0.9
    again = {r.doc_id: r.score for r in toxicity.toxicity(docs.repartition(5), labels).collect()}
    assert again == {d: r.score for d, r in got.items()}
    # labels that are held out are not read
    flipped = labels.withColumn("toxic", F.when(toxicity.held_out("doc_id"), 1 - F.col("toxic")).otherwise(F.col("toxic")))
    assert {r.doc_id: r.score for r in toxicity.toxicity(docs, flipped).collect()} == again


def test_offending_sentences(spark):
    rows = [(i, f"good day number {i}. calm words here." + (" you utter scoundrel!" if i % 2 else "")) for i in range(200)]
    docs = frame(spark, rows)
    labels = spark.createDataFrame([(i, 1, i % 2) for i in range(200)], "doc_id long, quality int, toxic int")
    model = toxicity.fit(docs, labels)
    found = toxicity.offending_sentences(docs, model).collect()
    assert {r.doc_id for r in found} == {i for i in range(200) if i % 2}
    assert {r.sentence for r in found} == {"you utter scoundrel"}
    assert {r.doc_id for r in toxicity.clean_docs(docs, labels).collect()} == {i for i in range(200) if not i % 2}


def test_toxicity_edges(spark, odd):
    docs = frame(spark, odd)
    for rows in ([], [(5, None, None), (None, 1, 1)], [(5, 1, 1), (5, 1, 0), (6, 1, 1)]):
        labels = spark.createDataFrame(rows, "doc_id long, quality int, toxic int")
        got = toxicity.toxicity(docs, labels).collect()
        assert len(got) == len(odd) and all(0 <= r.score < 0.5 for r in got)


@pytest.mark.parametrize("block_words", [4_000_000, 100])
def test_decontamination(spark, tiny, real, pairs, odd, block_words):
    bench = spark.read.parquet(f"{tiny}/benchmark.parquet")
    items = [(r.item_id, r.text) for r in bench.collect()] + [(None, "never used"), (900, None), (901, "  "), (902, "two three"), (903, "ALPHA beta"), (903, "one two three")]
    more = spark.createDataFrame(items, "item_id long, text string").withColumn("key", F.lit(1))
    rows = pairs + odd + [(70, "x " + items[3][1].upper() + " y"), (71, items[4][1][:40])]
    got = [tuple(r) for r in decontaminate.decontaminate(frame(spark, rows), more, block_words=block_words).collect()]
    assert norm(got) == norm(brute.contamination(rows, items))
    bad = {(d, t) for (d, t), x in zip(rows, brute.contamination(rows, items)) if x[-1]}
    kept = decontaminate.clean_docs(frame(spark, rows), more, block_words=block_words)
    assert norm((r.doc_id, r.text) for r in kept.collect()) == norm(r for r in rows if r not in bad)


@pytest.mark.parametrize("block_words", [4_000_000, 100])
def test_without_hits(spark, tiny, pairs, odd, block_words):
    bench = spark.read.parquet(f"{tiny}/benchmark.parquet")
    items = [(r.item_id, r.text) for r in bench.collect()]
    rows = pairs + odd + [(70, "before it; " + items[3][1].upper() + ", after it")]
    df = frame(spark, rows)
    got = decontaminate.without_hits(df, bench, block_words=block_words)
    assert got.columns == df.columns
    cut = got.collect()
    hits = brute.contamination(rows, items)
    assert norm((r.doc_id, len(brute.item_words(r.text))) for r in cut) == norm((d, n - h) for d, n, h, *_ in hits)
    assert {(r.doc_id, r.text) for r in cut} >= {r for r, x in zip(rows, hits) if not x[2]}
    assert all(r.n_chars == len(r.text) for r in cut if r.text is not None)
    assert decontaminate.decontaminate(got, bench).where("n_hit > 0").count() <= sum(x[2] > 0 for x in hits)


def test_cut_spans():
    text = "Keep this, then DROP these words; and keep that.".encode()
    assert decontaminate.cut_spans(text, [(3, 6)]) == b"Keep this, then ; and keep that."
    assert decontaminate.cut_spans(None, []) is None


def test_urls(spark, small):
    pages = spark.read.parquet(f"{small}/pages.parquet")
    extra = [None, "", "no scheme/at all", "HTTP://A.Example.COM/en/7?x", "http://com/en/", "x://a.net", "x://a.net?/de/", "x://b.org/es/#f", "x://example.net/de/8/y", "x://aexample.com/en/7", "x://e://f/g", "http://h/a\nb?c"]
    odd = spark.createDataFrame([(1000 + i, u, None) for i, u in enumerate(extra)], "page_id long, url string, html string")
    both = pages.unionByName(odd).withColumns({"host": F.lit("h"), "path": F.lit("p"), "bad": F.lit(9), "n": F.lit(1)})
    docs, labels = (spark.read.parquet(f"{small}/{t}.parquet") for t in ("documents", "labels"))
    got = urls.url_verdicts(both, docs, labels).collect()
    assert len(got) == both.count()
    at = {r.page_id: r.url for r in both.collect()}
    for r in got:
        host, path, rule, verdict = brute.url_parts(at[r.page_id])
        assert (r.host, r.path, r.rule) == (host, path, rule), at[r.page_id]
        assert r.verdict == verdict if rule else r.verdict in ("allow", "block")
    assert urls.url_verdicts(both.limit(0), docs, labels).count() == 0
    assert {r.verdict for r in urls.url_verdicts(both, docs.limit(0), labels).where("rule IS NULL").collect()} == {"allow"}
    assert urls.url_verdicts(both, outcome=F.lit(1), limit=0.5).where("rule IS NULL AND verdict = 'allow'").count() == 0


def test_page_outcomes(spark, small):
    """Learned from labelled documents alone; a plain version gives the same outcomes."""
    docs, labels, pages = (spark.read.parquet(f"{small}/{t}.parquet") for t in ("documents", "labels", "pages"))
    marked = {r.doc_id: r.quality for r in labels.collect()}
    got = {r.page_id: r.bad for r in urls.parsed(pages, None, docs, labels, 20_000).collect()}
    rows = pages.collect()
    want = brute.bad_pages([r.html for r in rows], [(r.doc_id, r.text) for r in docs.collect()], marked)
    assert got == {r.page_id: b for r, b in zip(rows, want)} and 0 < sum(want) < len(want)


def test_outcomes_on_held_out_documents(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    held = F.col("doc_id") % 5 == 0
    weights = urls.ending_weights(docs, labels.where(~held))
    met = docs.join(labels.where(held), "doc_id").join(F.broadcast(weights.withColumn("k", F.lit(1))), F.lit(1) == F.col("k"))
    found = {(r.quality, r.bad): r["count"] for r in met.select("quality", urls.is_bad(F.col("text"), F.col("weights")).alias("bad")).groupBy("quality", "bad").count().collect()}
    assert found[0, 1] / (found[0, 1] + found.get((0, 0), 0)) > 0.6
    assert found.get((1, 1), 0) / found[1, 0] < 0.02


def test_domains(spark):
    rows = {"a.example.co.uk": ("example.co.uk", "co.uk"), "co.uk": ("co.uk", "uk"), "user@www.example.com:8080": ("example.com", "com"), "10.0.0.1:80": ("10.0.0.1", "[0-9]"), "localhost": ("localhost", "localhost"), "": ("", ""), "b.example.com.au": ("example.com.au", "com.au")}
    got = urls.with_domain(spark.createDataFrame([(h,) for h in rows], "host string")).collect()
    assert {r.host: (r.domain, r.suffix) for r in got} == rows


def test_reputation_shrinks(spark):
    rows = [("good.example.com", 0)] * 400 + [("bad.example.com", 1)] * 300 + [("new.example.com", 1)] + [("x.other.org", 0)] * 50 + [("y.third.org", 1)]
    got = {r.host: r for r in urls.reputation(spark.createDataFrame(rows, "host string, bad int")).collect()}
    assert got["bad.example.com"].lower > 0.9 and got["good.example.com"].upper < 0.1
    assert 0.1 < got["new.example.com"].mean < 1 and got["new.example.com"].lower < got["bad.example.com"].lower
    assert got["y.third.org"].mean < 0.9


def test_mixing(spark, real, odd):
    for df in (real, frame(spark, [(d, t) for d, t in odd if d != 7]), real.withColumn("source", F.when(F.col("doc_id") < 150, "big").otherwise(F.col("source")))):
        got = mixing.mix(df).collect()
        assert len(got) == df.count()
        assert norm(map(tuple, mixing.mix(df.repartition(7)).collect())) == norm(map(tuple, got))
        sizes = {}
        for r in df.collect():
            sizes[r.source] = sizes.get(r.source, 0) + len(brute.blank_words(r.text))
        want = brute.fill(sizes)
        of = {}
        for s in sizes:
            of.setdefault((sizes[s], round(want[s], 3)), []).append(s)
        assert {(r.source_size, round(r.target, 3)) for r in got} == set(of)
        for at, names in of.items():
            taken = sum(r.taken for r in got if (r.source_size, round(r.target, 3)) == at)
            assert abs(taken - at[1] * len(names)) <= 8 * len(names) + 0.01 * at[1] * len(names)
        assert all(0 <= r.taken <= 3 * r.size for r in got)
    assert mixing.mix(real.limit(0)).count() == 0


def test_mixing_with_larger_blocks(spark, real):
    got = mixing.mix(real, slots=2000).collect()
    assert all(0 <= r.taken <= 3 * r.size for r in got)
    total = sum(r.size for r in got)
    assert abs(sum(r.taken for r in got) - total) < 0.02 * total


def test_tokens(spark, odd, pairs):
    starts, others = tokens.read_pieces()
    got = {r.doc_id: r for r in tokens.token_counts(frame(spark, pairs)).collect()}
    for d, t in pairs[:60]:
        counts = [brute.pieces(w, starts, others) for w in t.encode().split()]
        assert (got[d].n_words, got[d].n_unknown) == (len(counts), counts.count(0))
        assert got[d].n_tokens == sum(counts) + counts.count(0)
    rng = random.Random(8)
    own = {bytes(rng.choice(b"ab") for _ in range(rng.randint(1, 5))) for _ in range(12)}, {bytes(rng.choice(b"ab") for _ in range(rng.randint(1, 6))) for _ in range(9)}
    automaton = tokens.Automaton(*own)
    for _ in range(3000):
        word = bytes(rng.choice(b"abc" if rng.random() < 0.05 else b"ab") for _ in range(rng.randint(1, 14)))
        assert automaton.count(word) == brute.pieces(word, *own), word
    assert tokens.token_counts(frame(spark, odd)).count() == len(odd)


@pytest.mark.parametrize("least", [50, 250_000])
def test_substrings(spark, real, pairs, odd, least):
    for df, rows in ((real, pairs), (frame(spark, odd), odd)):
        got = substring.removal_spans(df, least=least).drop("spans").collect()
        assert norm(map(tuple, got)) == norm(brute.substrings(rows))
    for r in substring.removal_spans(real, least=least).collect():
        assert sum(s.b - s.a for s in r.spans) == r.n_removed
        assert all(x.b < y.a for x, y in zip(r.spans, r.spans[1:]))


@pytest.mark.parametrize("order", [1, 2, 3, 4])
def test_lm_scores(spark, pairs, odd, order):
    for rows, least in ((pairs[:80], 2000), (odd, 1_000_000)):
        got = norm((r.doc_id, r.n_words, r.n_backoff, round(r.log_score, 4)) for r in lm_score.lm_scores(frame(spark, rows), order=order, least=least).collect())
        assert got == norm((d, n, k, round(s, 4)) for d, n, k, s in brute.backoff(rows, order))


def test_count_table(spark, pairs):
    got = lm_score.count_table(frame(spark, pairs[:80]), 2, 2000).collect()
    words = [brute.blank_words(t) for _, t in pairs[:80]]
    every = brute.Counter(tuple(w[i : i + n]) for w in words for n in (1, 2) for i in range(len(w) - n + 1))
    assert len(got) == len({r.hash for r in got}) == len(every) + 1
    assert sorted(r["count"] for r in got) == sorted([*every.values(), sum(map(len, words))])


def test_repeated_rows_spread(spark):
    """Equal rows, null ones too, do not land in one block, and each counts for the others."""
    rows = [(1, "a b c " * 12)] * 3000 + [(None, None)] * 3000
    df = frame(spark, rows).repartition(4)
    held = [len(unpack_docs(r.payload)) for r in exchange.in_blocks(df, 10).collect()]
    assert sum(held) == 6000
    per = exchange.in_blocks(df, 10).collect()
    by = {}
    for r in per:
        by[r.block] = by.get(r.block, 0) + len(unpack_docs(r.payload))
    assert max(by.values()) < 1200
    got = substring.removal_spans(df, least=100).groupBy("doc_id", "n_words", "n_removed").count().collect()
    assert norm(map(tuple, got)) == norm([(1, 36, 36, 3000), (None, 0, 0, 3000)])


def test_window_identity():
    """Windows that share 64 bits of hash but not the 16 further ones stay apart."""
    h, more = np.array([5, 5, 7, 5, 5], np.uint64), np.array([1, 2, 1, 1, 2], np.uint64)
    first, back, times = substring._distinct(h, more)
    assert sorted(zip(h[first], more[first], times)) == [(5, 1, 2), (5, 2, 2), (7, 1, 1)]
    assert all((h[first][k], more[first][k]) == (x, y) for k, x, y in zip(back, h, more))


def test_quality(spark, tiny, pairs, odd):
    labels = spark.read.parquet(f"{tiny}/labels.parquet")
    for rows in (pairs, odd):
        got = quality.quality(frame(spark, rows), labels).collect()
        assert norm((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in got) == norm(brute.quality(rows))
        assert not any(r.kept and r.base_failed for r in got)
        assert all(r.kept == (not r.base_failed and r.mean_ratio >= -0.1) for r in got)
    none = quality.quality(frame(spark, pairs), labels.limit(0)).collect()
    assert all(r.mean_ratio == 0 for r in none)


def test_edit_distance():
    rng = random.Random(4)
    for _ in range(6000):
        a = "".join(rng.choice("abé") for _ in range(rng.randint(0, 14)))
        b = list(a) if rng.random() < 0.7 else [rng.choice("abé") for _ in range(rng.randint(0, 14))]
        for _ in range(rng.randint(0, 4)):
            i = rng.randint(0, len(b))
            b[i : i + rng.randint(0, 1)] = rng.choice(["", "a", "é", "z"])
        b = "".join(b)
        for most in (0, 1, 2, 3):
            assert lines.edit_distance_within(a, b, most) == (brute.edits(a, b) <= most), (a, b, most)


def test_segment_keys_find_all():
    rng = random.Random(2)
    for most in (1, 2, 3):
        for _ in range(600):
            a = "".join(rng.choice("abcd") for _ in range(rng.randint(8, 40)))
            b = list(a)
            for _ in range(most):
                i = rng.randint(0, len(b))
                b[i : i + rng.randint(0, 1)] = rng.choice(["", "a", "b", "z"])
            b = "".join(b)
            if a != b and abs(len(a) - len(b)) <= most and brute.edits(a, b) <= most:
                short, long = sorted((a, b), key=len)
                index = {k for k, probe in lines.segment_keys(short, most) if not probe}
                assert index & {k for k, _ in lines.segment_keys(long, most)}, (a, b, most)


@pytest.mark.parametrize(("edits", "hot"), [(1, 0), (1, 3), (1, 10_000), (2, 10)])
def test_line_dedup(spark, pairs, odd, edits, hot):
    rng = random.Random(9)
    base = ["the quick brown fox jumps over it", "ünïcode lines are counted in points", "aaaaaaaaaaaaaaaaaaaaaaaaaaaaa"]
    family = []
    for d in range(100, 140):
        own = []
        for x in base:
            y = list(x)
            for _ in range(rng.randint(0, 2)):
                i = rng.randint(0, len(y) - 1)
                y[i : i + rng.randint(0, 1)] = rng.choice(["", "a", "q"])
            own.append("".join(y))
        family.append((d, "\n".join(own)))
    for rows in (pairs[:60] + odd, family):
        df = frame(spark, rows)
        found = lines.line_report(df, edits=edits, hot=hot).collect()
        import hashlib

        want = [(d, c, n, len(g), k, hashlib.sha256(",".join(map(str, g)).encode()).hexdigest()) for d, c, n, g, k in brute.line_dedup(rows, edits)]
        assert norm(map(tuple, found)) == norm(want)
        cut = lines.without_repeats(df, edits=edits, hot=hot)
        assert cut.columns == df.columns
        assert norm((r.doc_id, r.text) for r in cut.collect()) == norm(brute.line_dedup_text(rows, most=edits))
        assert all(r.n_chars == len(r.text) for r in cut.collect() if r.text)


def test_neighbour_keys():
    """Equal keys exactly where the lines equal each other but for one character."""
    rng = random.Random(11)
    lines_ = {"".join(rng.choice("ab") for _ in range(rng.randint(1, 6))) for _ in range(60)}
    of = {}
    for x in lines_:
        keys, kinds = lines.neighbour_keys(x)
        want = [(0, x[:i] + "?" + x[i + 1 :]) for i in range(len(x))] + [(1, x)] + [(2, x[:i] + x[i + 1 :]) for i in range(len(x)) if x[i : i + 1] != x[i + 1 : i + 2]]
        assert [k for k, _ in want] == kinds.tolist()
        for (kind, text), key in zip(want, keys.tolist()):
            assert of.setdefault((kind == 0, text), key) == key
    assert len(set(of.values())) == len(of)


def test_a_crowd_of_very_long_lines(spark):
    """A hundred lines of 200,000 characters that differ in one: keys and distances grow with the length alone."""
    rng = random.Random(12)
    base = "".join(rng.choice("abcdefgh ") for _ in range(200_000))
    at = rng.randrange(len(base))
    crowd = [(i, base[:at] + chr(200 + i) + base[at + 1 :]) for i in range(12)]
    got = lines.line_report(frame(spark, crowd), hot=10, short=True, whole=True).collect()
    assert all(r.class_id == 0 and r.n_links == 11 and r.n_removed == (r.doc_id > 0) for r in got) and len(got) == 12
    x, y = base, base[:at] + "zz" + base[at + 5 :]
    assert not lines.edit_distance_within(x, y, 2) and lines.edit_distance_within(x, base[:at] + "zz" + base[at + 2 :], 3)


def test_other_scripts_have_pieces():
    starts, others = tokens.read_pieces()
    automaton = tokens.Automaton(starts, others)
    for word in ("한국어", "中文", "日本語", "word", "ü"):
        assert automaton.count(word.encode()) == brute.pieces(word.encode(), starts, others) > 0


def test_ratio_of_quality(spark, small):
    """The mean log ratio, by hand with the engine's bucket numbers."""
    docs, labels = (spark.read.parquet(f"{small}/{t}.parquet") for t in ("documents", "labels"))
    n = 512
    each = quality._parts(docs).select("doc_id", quality._features(n).alias("f")).collect()
    good = {r.doc_id for r in labels.where("quality = 1").collect()}
    raw, target = brute.Counter(), brute.Counter()
    for r in each:
        raw.update(r.f)
        if r.doc_id in good:
            target.update(r.f)
    a, b = sum(target.values()), sum(raw.values())
    ratio = [brute.math.log((target[k] + 1) / (a + n)) - brute.math.log((raw[k] + 1) / (b + n)) for k in range(n)]
    got = {r.doc_id: r for r in quality.quality(docs, labels, buckets=n).collect()}
    for r in each:
        mean = sum(ratio[k] for k in r.f) / max(1, len(r.f))
        assert abs(got[r.doc_id].mean_ratio - mean) < 1e-9
        assert got[r.doc_id].kept == (not got[r.doc_id].base_failed and got[r.doc_id].mean_ratio >= -0.1)
        assert len(r.f) == max(0, 2 * got[r.doc_id].n_words - 1)


def test_empty_tables(spark, tiny):
    none = frame(spark, [])
    labels, bench = (spark.read.parquet(f"{tiny}/{t}.parquet") for t in ("labels", "benchmark"))
    for df in (simhash.near_duplicates(none), simhash.keep_one(none), toxicity.toxicity(none, labels), decontaminate.decontaminate(none, bench), mixing.mix(none), tokens.token_counts(none), substring.substring_dedup(none), lm_score.lm_scores(none), quality.quality(none, labels), lines.line_report(none), lines.without_repeats(none)):
        assert df.collect() == []
    some = frame(spark, [(1, "some words here")])
    assert decontaminate.decontaminate(some, bench.limit(0)).collect() == [Row(doc_id=1, n_words=3, n_hit=0, n_items=0, items_sha256="e3b0c44298fc1c149afbf4c8996fb92427ae41e4649b934ca495991b7852b855", contaminated=False)]
