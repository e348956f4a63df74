"""Finite distributions over integers, and their convolutions.

A Pmf has sorted distinct int64 values and float64 masses.  Sums of values go over a dense grid (by FFT when both sides
are long) whenever the grid is not much longer than the pairs, MIN and MAX over cumulative masses, all else over pairs.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable
from dataclasses import dataclass

import numpy as np

from .algebra import BOTTOM, TOP, Monoid

THETAS = ["=", "<>", "<", "<=", ">", ">="]
FFT_FROM = 512


class BudgetExceeded(RuntimeError):
    """A distribution or a tree grew beyond its bound."""


@dataclass(frozen=True)
class Pmf:
    values: np.ndarray
    masses: np.ndarray

    @staticmethod
    def of(items: Iterable[tuple[int, float]]) -> Pmf:
        rows = list(items)
        return collect(np.array([v for v, _ in rows], np.int64), np.array([p for _, p in rows], float))

    @staticmethod
    def point(value: int) -> Pmf:
        return Pmf(np.array([value], np.int64), np.ones(1))

    @staticmethod
    def bernoulli(p: float) -> Pmf:
        return Pmf.of([(0, 1.0 - p), (1, p)])

    def items(self) -> list[tuple[int, float]]:
        return list(zip(self.values.tolist(), self.masses.tolist(), strict=True))

    def map(self, f: Callable) -> Pmf:
        return collect(np.asarray(f(self.values), np.int64), self.masses)

    def mean(self) -> float:
        return float(self.values @ self.masses)

    def variance(self) -> float:
        return float((self.values - self.mean()) ** 2 @ self.masses)

    def tail(self, c: int) -> float:
        """Mass at c or above."""
        return float(self.masses[np.searchsorted(self.values, c) :].sum())

    def quantile(self, q: float) -> int:
        return int(self.values[min(np.searchsorted(np.cumsum(self.masses), q - 1e-12), len(self.values) - 1)])

    def __len__(self) -> int:
        return len(self.values)


def collect(values: np.ndarray, masses: np.ndarray) -> Pmf:
    """Masses of equal values joined, empty ones dropped."""
    found, at = np.unique(values, return_inverse=True)
    total = np.bincount(at, masses, len(found))
    keep = total > 0
    return Pmf(found[keep], total[keep])


def grid_convolve(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Product of two mass vectors; FFT for long ones, checked and redone directly if precision suffers."""
    if min(len(a), len(b)) < FFT_FROM:
        return np.convolve(a, b)
    n = len(a) + len(b) - 1
    size = 1 << (n - 1).bit_length()
    out = np.fft.irfft(np.fft.rfft(a, size) * np.fft.rfft(b, size), size)[:n]
    if out.min() < -1e-12 or abs(out.sum() - a.sum() * b.sum()) > 1e-9:
        return np.convolve(a, b)
    return np.maximum(out, 0.0)


def add(p: Pmf, q: Pmf, cap: int | None = None) -> Pmf:
    """Sum of independent values; with a cap (values not negative) all mass above it gathers in cap + 1."""
    step = max(1, int(np.gcd.reduce(np.concatenate((np.diff(p.values), np.diff(q.values), [0])))))  # units of the grid
    span = int(p.values[-1] - p.values[0] + q.values[-1] - q.values[0]) // step + 1
    if span <= 4 * len(p) * len(q) + 64:
        out = grid_convolve(_dense(p, step), _dense(q, step))
        values = np.arange(span, dtype=np.int64) * step + int(p.values[0] + q.values[0])
        keep = out > 0
        done = Pmf(values[keep], out[keep])
    else:
        done = by_pairs(p, q, np.add)
    return done if cap is None else capped(done, cap)


def capped(p: Pmf, cap: int) -> Pmf:
    return p if not len(p) or p.values[-1] <= cap else p.map(lambda v: np.minimum(v, cap + 1))


def _dense(p: Pmf, step: int) -> np.ndarray:
    out = np.zeros(int(p.values[-1] - p.values[0]) // step + 1)
    out[(p.values - p.values[0]) // step] = p.masses
    return out


def by_pairs(p: Pmf, q: Pmf, op: Callable, most: int = 50_000_000) -> Pmf:
    """Any binary operation of independent values, over all pairs of support values."""
    if len(p) * len(q) > most:
        raise BudgetExceeded(f"{len(p)} x {len(q)} support values")
    return collect(np.asarray(op(p.values[:, None], q.values[None, :]), np.int64).ravel(), (p.masses[:, None] * q.masses[None, :]).ravel())


def multiply(p: Pmf, q: Pmf) -> Pmf:
    return by_pairs(p, q, np.multiply)


def either(p: Pmf, q: Pmf) -> Pmf:
    """Boolean or of independent presences: one minus the product of absences."""
    return Pmf.bernoulli(1.0 - (1.0 - float(p.masses[p.values != 0].sum())) * (1.0 - float(q.masses[q.values != 0].sum())))


def both(p: Pmf, q: Pmf) -> Pmf:
    return Pmf.bernoulli(float(p.masses[p.values != 0].sum()) * float(q.masses[q.values != 0].sum()))


def least(p: Pmf, q: Pmf) -> Pmf:
    """Minimum: survival functions multiply."""
    values = np.union1d(p.values, q.values)
    survive = _above(p, values) * _above(q, values)
    masses = np.concatenate(([1.0], survive[:-1])) - survive
    masses[np.abs(masses) < 1e-18] = 0
    return collect(values, masses)


def _above(p: Pmf, at: np.ndarray) -> np.ndarray:
    tail = np.concatenate((np.cumsum(p.masses[::-1])[::-1], [0.0]))
    return tail[np.searchsorted(p.values, at, side="right")]


def greatest(p: Pmf, q: Pmf) -> Pmf:
    flip = least(_negated(p), _negated(q))
    return _negated(flip)


def _negated(p: Pmf) -> Pmf:
    return Pmf(-p.values[::-1], p.masses[::-1])


def combine(p: Pmf, q: Pmf, monoid: Monoid, cap: int | None = None) -> Pmf:
    """The monoid's sum of independent values."""
    if monoid.name in ("SUM", "COUNT"):
        return add(p, q, cap)
    if monoid.name == "MIN":
        return least(p, q)
    if monoid.name == "MAX":
        return greatest(p, q)
    return by_pairs(p, q, monoid.plus)


def weigh(presence: Pmf, value: Pmf, act: Callable) -> Pmf:
    """Action of an independent presence on a value."""
    return by_pairs(presence, value, act)


def compare(p: Pmf, theta: str, q: Pmf) -> float:
    """P[p theta q] of independent values, by cumulative masses of q."""
    upto = np.concatenate(([0.0], np.cumsum(q.masses)))
    below, at_most = upto[np.searchsorted(q.values, p.values)], upto[np.searchsorted(q.values, p.values, side="right")]
    part = {"=": at_most - below, "<>": upto[-1] - (at_most - below), "<": upto[-1] - at_most, "<=": upto[-1] - below, ">": below, ">=": at_most}[theta]
    return float(p.masses @ part)


def holds(a: int, theta: str, b: int) -> bool:
    return {"=": a == b, "<>": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[theta]


def mixture(parts: list[tuple[float, Pmf]]) -> Pmf:
    """Weighted average of mutually exclusive branches."""
    return collect(np.concatenate([p.values for _, p in parts]), np.concatenate([w * p.masses for w, p in parts]))


def many(parts: list[Pmf], monoid: Monoid, cap: int | None = None) -> Pmf:
    """Monoid sum of many independent values, in a balanced tree so that long vectors meet long vectors."""
    parts = list(parts) or [Pmf.point(monoid.neutral)]
    while len(parts) > 1:
        parts = [combine(parts[i], parts[i + 1], monoid, cap) if i + 1 < len(parts) else parts[i] for i in range(0, len(parts), 2)]
    return parts[0]


def binomial(n: int, p: float) -> np.ndarray:
    """Masses of n equal independent presences."""
    if n == 1:
        return np.array([1.0 - p, p])
    if p <= 0 or p >= 1:
        out = np.zeros(n + 1)
        out[n if p >= 1 else 0] = 1.0
        return out
    k = np.arange(n)
    logs = np.concatenate(([0.0], np.cumsum(np.log((n - k) / (k + 1.0)) + np.log(p / (1.0 - p)))))
    out = np.exp(logs - logs.max())
    return out / out.sum()


def tree_convolve(rows: list[np.ndarray]) -> np.ndarray:
    """Product of many mass vectors, short ones first, in an order that depends on their content alone."""
    rows = sorted(rows, key=lambda x: (len(x), x.tobytes())) or [np.ones(1)]
    while len(rows) > 1:
        rows = [grid_convolve(rows[i], rows[i + 1]) if i + 1 < len(rows) else rows[i] for i in range(0, len(rows), 2)]
    return rows[0]


#: Mass that a window of a long vector may leave outside, below what a double adds to one; values from which a vector is long.
OUTSIDE, LONG = 1e-25, 1 << 20


def windowed(parts: list[tuple[int, np.ndarray, float, float]], most: float) -> tuple[int, np.ndarray]:
    """(low, masses) of the sum of independent (low, masses, mean, variance), in windows around the means.

    By Bernstein's inequality a sum of independent terms, none further than ``most`` from its mean, lies outside its window with
    a probability below OUTSIDE; a window grows with the standard deviation and not with the support."""
    far = most * -math.log(OUTSIDE) / 3

    def cut(low: int, masses: np.ndarray, mean: float, variance: float) -> tuple[int, np.ndarray, float, float]:
        reach = far + math.sqrt(far * far - 2 * math.log(OUTSIDE) * max(variance, 0.0))
        a, z = max(0, math.floor(mean - reach) - low), min(len(masses), math.ceil(mean + reach) - low + 1)
        return low + a, masses[a:z], mean, variance

    rows = sorted((cut(*x) for x in parts), key=lambda x: (len(x[1]), x[0], x[1].tobytes()))
    while len(rows) > 1:
        pairs = [(rows[i], rows[i + 1]) for i in range(0, len(rows) - 1, 2)]
        rows = [cut(x[0] + y[0], grid_convolve(x[1], y[1]), x[2] + y[2], x[3] + y[3]) for x, y in pairs] + rows[2 * len(pairs) :]
    return rows[0][:2]


def _power(x: np.ndarray, n: int) -> np.ndarray:
    out = None
    while n:
        if n & 1:
            out = x if out is None else grid_convolve(out, x)
        n >>= 1
        x = grid_convolve(x, x) if n else x
    return out


def grid_of_terms(values: np.ndarray, p: np.ndarray, max_support: int = 20_000_000, counts: np.ndarray | None = None, down: np.ndarray | None = None) -> tuple[int, np.ndarray]:
    """Dense masses of a sum of independent terms: (least value, masses).  A term adds its value with probability p, takes it
    off with probability ``down`` (0 without it) and occurs ``counts`` times (once without it).  Terms of one value meet on a
    grid of that step, which is stretched once at the end.  A support of over LONG values is kept in a window (see
    ``windowed``), if that is shorter; what is kept must fit ``max_support``."""
    span = int((np.abs(values) * (1 if counts is None else counts)).sum()) * (1 if down is None else 2) + 1
    long = span > min(LONG, max_support)
    if long:
        n, lost = (1 if counts is None else counts), (0.0 if down is None else down)
        spread = float((np.square(values.astype(np.float64)) * n * (p + lost - np.square(p - lost))).sum())
        most = 2 * float(np.abs(values).max())
        need = 2 * (most * 58 / 3 + math.sqrt((most * 58 / 3) ** 2 + 116 * spread))
        if min(need, span) > max_support:
            raise BudgetExceeded(f"support of up to {span} values, a window of {need:.0f}")
        long = need < span
    n_of = [1] * len(values) if counts is None else counts.tolist()
    lose = [0.0] * len(values) if down is None else down.tolist()
    terms = sorted(zip(values.tolist(), p.tolist(), lose, n_of, strict=True))
    if len(terms) <= 16 and down is None and counts is None or not terms:
        low, out = 0, np.ones(1)
        for v, q, _, _ in terms:
            size, new = len(out), np.zeros(len(out) + abs(v))
            new[abs(v) if v < 0 else 0 :][:size] += (1.0 - q) * out
            new[0 if v < 0 else v :][:size] += q * out
            low, out = low + min(v, 0), new
        return low, out
    low, stretched = 0, []
    at = 0
    while at < len(terms):
        v, rows, below, first = terms[at][0], [], 0, at
        while at < len(terms) and terms[at][0] == v:
            _, q, r, n = terms[at]
            if v:
                rows.append(binomial(n, q) if not r else _power(np.array([r, max(0.0, 1.0 - q - r), q]), n))
                below += n if r else 0
            at += 1
        if not v:
            continue
        step = abs(v)
        if long:
            same = terms[first:at]
            laws = [(-n if r else 0, x, n * (q - r), n * (q + r - (q - r) ** 2)) for (_, q, r, n), x in zip(same, rows, strict=True)]
            start, compact = windowed(laws, 2.0)
            mean, variance = sum(x[2] for x in laws) * v, sum(x[3] for x in laws) * v * v
            if v < 0:
                start, compact = -(start + len(compact) - 1), compact[::-1]
            wide = np.zeros((len(compact) - 1) * step + 1)
            wide[::step] = compact
            stretched.append((start * step, wide, mean, variance))
            continue
        compact = tree_convolve(rows)
        up = len(compact) - 1 - below
        if v < 0:
            compact, below, up = compact[::-1], up, below
        wide = np.zeros((len(compact) - 1) * step + 1)
        wide[::step] = compact
        low -= below * step
        stretched.append(wide)
    return windowed(stretched, most) if long else (low, tree_convolve(stretched))


def finite(value: int) -> int | None:
    """A kernel value as a result has it: NULL for the infinite neutral elements."""
    return None if value in (TOP, BOTTOM) else value
