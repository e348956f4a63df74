"""Plain versions of the operators, for small inputs."""

from __future__ import annotations

import hashlib
import math
import re
from collections import Counter

import xxhash


def blank_words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def lower(text):
    return re.sub("[A-Z]", lambda m: m[0].lower(), text or "")


def fingerprint(text):
    w = blank_words(lower(text))
    grams = [" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))] if w else []
    h = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def components(prints, threshold=2):
    """prints: list of (doc_id, fingerprint); returns list of (doc_id, fingerprint, component)."""
    root = list(range(len(prints)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(prints)):
        for j in range(i):
            if (prints[i][1] ^ prints[j][1]).bit_count() <= threshold:
                root[find(i)] = find(j)
    least = {}
    for i, (d, _) in enumerate(prints):
        if d is not None:
            least[find(i)] = min(d, least.get(find(i), d))
    return [(d, f, least.get(find(i))) for i, (d, f) in enumerate(prints)]


def item_words(text):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", lower(text))


def contamination(docs, items, width=13):
    windows = []
    for item, text in items:
        w = item_words(text)
        if item is not None and w:
            windows += [(str(item), w[i : i + width]) for i in range(max(1, len(w) - width + 1))]
    by_start = {}
    for item, win in windows:
        by_start.setdefault(win[0], []).append((item, win))
    out = []
    for d, text in docs:
        w = item_words(text)
        hit, found = set(), set()
        for i in range(len(w)):
            for item, win in by_start.get(w[i], ()):
                if w[i : i + len(win)] == win:
                    hit.update(range(i, i + len(win)))
                    found.add(item)
        out.append((d, len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w)))
    return out


def substrings(docs, width=35):
    words = [blank_words(t) for _, t in docs]
    seen = Counter(tuple(w[i : i + width]) for w in words for i in range(len(w) - width + 1))
    out = []
    for (d, _), w in zip(docs, words):
        gone = set()
        for i in range(len(w) - width + 1):
            if seen[tuple(w[i : i + width])] > 1:
                gone.update(range(i, i + width))
        kept = [x for i, x in enumerate(w) if i not in gone]
        out.append((d, len(w), len(gone), hashlib.sha256(" ".join(kept).encode()).hexdigest()))
    return out


def quality(docs):
    out = []
    for d, text in docs:
        w, text = blank_words(text), text or ""
        lines = [x for x in text.split("\n") if blank_words(x)]
        seen = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
        rep = {j for i in range(len(w) - 2) if seen[tuple(w[i : i + 3])] > 1 for j in range(i, i + 3)}
        out.append((d, len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(rep), len(w) < 50 or 100 * len(rep) > 50 * len(w)))
    return out


def edits(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(last + (x != y), row[j] + 1, row[j - 1] + 1)
    return row[-1]


def within(a, b, most):
    """Whether a and b are within so many edits: the table's cells near the diagonal alone."""
    if abs(len(a) - len(b)) > most:
        return False
    far = most + 1
    row = {j: j for j in range(min(most, len(b)) + 1)}
    for i, x in enumerate(a, 1):
        new = {}
        for j in range(max(0, i - most), min(len(b), i + most) + 1):
            new[j] = min(row.get(j, far) + 1, new.get(j - 1, far) + 1, row.get(j - 1, far) + (j > 0 and x != b[j - 1]) if j else far)
        row = new
    return row.get(len(b), far) <= most


def line_dedup(docs, most=1, min_chars=20, short=False):
    """(doc_id, class_id, n_lines, removed line numbers, n_links) of each document; short: shorter lines that are not blank are
    judged by equal texts alone."""
    judged = lambda x: len(x) >= min_chars or (short and blank_words(x))
    place = lambda d, i: ((d is not None, d or 0), i)
    first = {}
    for d, text in docs:
        for i, line in enumerate((text or "").split("\n")):
            if judged(line):
                first[line] = min(first.get(line, place(d, i)), place(d, i))
    long = [x for x in first if len(x) >= min_chars]
    links = {x: [y for y in long if y != x and within(x, y, most)] if len(x) >= min_chars else [] for x in first}
    out = []
    for d, text in docs:
        lines, gone, n, least = (text or "").split("\n"), [], 0, [d]
        for i, line in enumerate(lines):
            if judged(line):
                n += len(links[line])
                least += [first[x][0][1] if first[x][0][0] else None for x in (line, min(links[line], key=first.get, default=line))]
                if first[line] < place(d, i) or any(first[y] < first[line] for y in links[line]):
                    gone.append(i)
        out.append((d, min((x for x in least if x is not None), default=None), len(lines), gone, n))
    return out


def line_dedup_text(docs, **kw):
    out = []
    for (d, text), (_, _, _, gone, _) in zip(docs, line_dedup(docs, **kw)):
        out.append((d, "\n".join(x for i, x in enumerate(text.split("\n")) if i not in gone) if gone else text))
    return out


def backoff(docs, order=2, alpha=0.4):
    words = [blank_words(t) for _, t in docs]
    grams = lambda w: Counter(tuple(w[i : i + n]) for n in range(1, order + 1) for i in range(len(w) - n + 1))
    every, n_all = sum(map(grams, words), Counter()), sum(map(len, words))
    out = []
    for (d, _), w in zip(docs, words):
        own, rest = grams(w), max(1, n_all - len(w))
        c = lambda g: every[g] - own[g]

        def s(g):
            if len(g) == 1:
                return (c(g) or alpha) / rest
            return c(g) / max(1, c(g[:-1])) if c(g) > 0 else alpha * s(g[1:])

        total, lost = 0.0, 0
        for i in range(len(w)):
            g = tuple(w[max(0, i - order + 1) : i + 1])
            total += math.log(s(g))
            lost += len(g) > 1 and c(g) <= 0
        out.append((d, len(w), lost, total))
    return out


def pieces(word, starts, others):
    n, at, own = 0, 0, starts
    while at < len(word):
        to = next((k for k in range(len(word), at, -1) if word[at:k] in own), None)
        if to is None and own is starts and b"" in starts:
            to = 0
        if to is None:
            return 0
        n, at, own = n + 1, to, others
    return n


def fill(sizes, weights=(5, 2, 1), repeats=3):
    """Targets by repeated resharing; sizes: {source: size}."""
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    total, full = sum(sizes.values()), set()
    while True:
        left = total - sum(repeats * sizes[s] for s in full)
        free = sum(weight[s] for s in names if s not in full)
        target = {s: float(repeats * sizes[s]) if s in full else left * weight[s] / free for s in names}
        more = {s for s in names if s not in full and target[s] > repeats * sizes[s]}
        if not more:
            return target
        full |= more


RULES = [("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/")]


def url_parts(url):
    if url is None or "://" not in url:
        return "", "", None, None
    rest = url.split("://", 1)[1]
    host = re.match(r"[^/?#]*", rest)[0]
    path = re.match(r"[^?#]*", rest[len(host) :])[0]
    host = lower(host)
    best = max((r for r in RULES if (host == r[1] or host.endswith("." + r[1])) and path.startswith(r[2])), key=lambda r: len(r[1] + r[2]), default=None)
    return host, path, best and best[1] + best[2], best and best[0]


def bad_pages(pages, docs, labels, ending=3, buckets=8192):
    """1 for each page whose words end more like those of bad documents than like those of good ones."""
    import html

    bucket = lambda w: int(hashlib.md5(w[-ending:].encode()).hexdigest()[:4], 16) % buckets
    counts = {0: Counter(), 1: Counter()}
    text = dict(docs)
    for d, q in labels.items():
        counts[q].update(map(bucket, blank_words(text.get(d))))
    n = {q: sum(c.values()) for q, c in counts.items()}
    weight = lambda b: math.log((counts[0][b] + 1) / (n[0] + buckets)) - math.log((counts[1][b] + 1) / (n[1] + buckets))
    out = []
    for page in pages:
        shown = re.sub(r"(?is)<(script|style)[^>]*>.*?</(script|style)>|<!--.*?-->", " ", page or "")
        shown = html.unescape(re.sub(r"(?s)<[^>]*>", " ", shown))
        out.append(int(sum(weight(bucket(w)) for w in blank_words(shown)) > 0))
    return out


def similar_components(docs, width=5, least=0.8):
    """The smallest doc_id of each document's component, by the similarity of sets of word shingles."""
    sets = []
    for _, text in docs:
        w = blank_words(lower(text))
        sets.append({tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))} if w else set())
    root = list(range(len(docs)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(docs)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if sets[i] == sets[j] or (both and both >= least * (len(sets[i]) + len(sets[j]) - both)):
                root[max(find(i), find(j))] = min(find(i), find(j))
    low = {}
    for i, (d, _) in enumerate(docs):
        low[find(i)] = min(d, low.get(find(i), d))
    return [low[find(i)] for i in range(len(docs))]
