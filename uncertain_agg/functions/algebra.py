"""Monoids, semirings, the action of a semiring on a monoid, and checks of their laws.

Values are integers; a monoid's neutral element may be infinite, for which TOP and BOTTOM stand inside kernels (a NULL in
result tables).  Kernels work on numpy arrays, so every operation here is an ufunc-like function of arrays.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from itertools import product

import numpy as np
from pyspark.sql import DataFrame, SparkSession

TOP, BOTTOM = 1 << 62, -(1 << 62)


@dataclass(frozen=True)
class Monoid:
    """A commutative monoid of aggregate values."""

    name: str
    plus: Callable
    neutral: int
    idempotent: bool = False


@dataclass(frozen=True)
class Semiring:
    """A commutative semiring of tuple presences."""

    name: str
    plus: Callable
    times: Callable
    zero: int = 0
    one: int = 1


SUM = Monoid("SUM", lambda a, b: a + b, 0)
COUNT = Monoid("COUNT", lambda a, b: a + b, 0)
MIN = Monoid("MIN", np.minimum, TOP, True)
MAX = Monoid("MAX", np.maximum, BOTTOM, True)
PROD = Monoid("PROD", lambda a, b: a * b, 1)
NATURAL = Semiring("N", lambda a, b: a + b, lambda a, b: a * b)
BOOLEAN = Semiring("B", np.maximum, np.minimum)

MONOIDS: dict[str, Monoid] = {m.name: m for m in (SUM, COUNT, MIN, MAX, PROD)}
SEMIRINGS: dict[str, Semiring] = {s.name: s for s in (NATURAL, BOOLEAN)}
#: Numbers of the monoids in expression tokens, of built-in ones first.
CODES: list[str] = ["SUM", "COUNT", "MIN", "MAX", "PROD"]
_ACTIONS: dict[tuple[str, str], Callable] = {}


def register_monoid(name: str, plus: Callable, neutral: int, idempotent: bool = False) -> Monoid:
    """Add a monoid of one's own; it gets the next token number."""
    MONOIDS[name] = Monoid(name, plus, neutral, idempotent)
    if name not in CODES:
        CODES.append(name)
    return MONOIDS[name]


def register_semiring(name: str, plus: Callable, times: Callable, zero: int = 0, one: int = 1) -> Semiring:
    SEMIRINGS[name] = Semiring(name, plus, times, zero, one)
    return SEMIRINGS[name]


def register_action(semiring: Semiring, monoid: Monoid, act: Callable) -> None:
    _ACTIONS[semiring.name, monoid.name] = act


_BUILT_IN = (frozenset(MONOIDS), frozenset(SEMIRINGS))


def own_registrations() -> tuple:
    """What was registered beyond the built-in ones, to send along with kernels."""
    return [m for n, m in MONOIDS.items() if n not in _BUILT_IN[0]], [r for n, r in SEMIRINGS.items() if n not in _BUILT_IN[1]], list(_ACTIONS.items()), list(CODES)


def restore(found: tuple) -> None:
    """Registrations of the driver in a worker."""
    monoids, semirings, actions, codes = found
    MONOIDS.update({m.name: m for m in monoids})
    SEMIRINGS.update({r.name: r for r in semirings})
    _ACTIONS.update(actions)
    CODES[:] = codes


def action(semiring: Semiring, monoid: Monoid) -> Callable:
    """The function of (presence, value) that weighs a value by a presence."""
    if own := _ACTIONS.get((semiring.name, monoid.name)):
        return own
    if monoid.name == "SUM" or monoid.name == "COUNT":
        return lambda s, m: s * m
    if monoid.name == "PROD":
        return lambda s, m: m**s
    return lambda s, m: np.where(np.asarray(s) != semiring.zero, m, monoid.neutral)


class UnlawfulPair(ValueError):
    pass


def pair(semiring: Semiring, monoid: Monoid, allow_unlawful: bool = False) -> Callable:
    """The action, if the pair obeys the laws: Boolean presences only suit idempotent monoids, since with them two
    producers of one value would count once."""
    if semiring.name == "B" and not monoid.idempotent and not allow_unlawful:
        raise UnlawfulPair(f"Boolean presences are too small for {monoid.name}: use natural numbers, or allow_unlawful=True")
    return action(semiring, monoid)


def laws(semiring: Semiring, monoid: Monoid | None = None, scalars: tuple = (0, 1, 2, 3), values: tuple = (0, 1, 2, 5)) -> list[tuple[str, bool]]:
    """Each law over all triples of the samples."""
    if semiring.name == "B":
        scalars = (0, 1)
    same = lambda a, b: bool(np.all(np.asarray(a) == np.asarray(b)))
    every = lambda law, *sets: all(law(*x) for x in product(*sets))
    add, mul, zero, one = semiring.plus, semiring.times, semiring.zero, semiring.one
    out = [
        ("scalar sum associates", every(lambda a, b, c: same(add(add(a, b), c), add(a, add(b, c))), scalars, scalars, scalars)),
        ("scalar sum commutes", every(lambda a, b: same(add(a, b), add(b, a)), scalars, scalars)),
        ("scalar product associates", every(lambda a, b, c: same(mul(mul(a, b), c), mul(a, mul(b, c))), scalars, scalars, scalars)),
        ("scalar product commutes", every(lambda a, b: same(mul(a, b), mul(b, a)), scalars, scalars)),
        ("zero is neutral, one is neutral", every(lambda a: same(add(a, zero), a) and same(mul(a, one), a), scalars)),
        ("zero annihilates", every(lambda a: same(mul(a, zero), zero), scalars)),
        ("product distributes over sum", every(lambda a, b, c: same(mul(a, add(b, c)), add(mul(a, b), mul(a, c))), scalars, scalars, scalars)),
    ]
    if monoid is None:
        return out
    plus, neutral, act = monoid.plus, monoid.neutral, action(semiring, monoid)
    with_neutral = (*values, neutral)
    return out + [
        ("value sum associates", every(lambda a, b, c: same(plus(plus(a, b), c), plus(a, plus(b, c))), values, values, values)),
        ("value sum commutes", every(lambda a, b: same(plus(a, b), plus(b, a)), values, values)),
        ("neutral value", every(lambda a: same(plus(a, neutral), a), with_neutral)),
        ("action over a sum of values", every(lambda s, a, b: same(act(s, plus(a, b)), plus(act(s, a), act(s, b))), scalars, values, values)),
        ("action of a sum of scalars", every(lambda s, t, a: same(act(add(s, t), a), plus(act(s, a), act(t, a))), scalars, scalars, values)),
        ("action of a product of scalars", every(lambda s, t, a: same(act(mul(s, t), a), act(s, act(t, a))), scalars, scalars, values)),
        ("action on neutral, action of zero", every(lambda s, a: same(act(s, neutral), neutral) and same(act(zero, a), neutral), scalars, values)),
        ("action of one", every(lambda a: same(act(one, a), a), values)),
    ]


def check_laws(spark: SparkSession, semiring: Semiring, monoid: Monoid | None = None) -> DataFrame:
    """(semiring, monoid, law, ok) rows."""
    rows = [(semiring.name, monoid.name if monoid else None, law, ok) for law, ok in laws(semiring, monoid)]
    return spark.createDataFrame(rows, "semiring string, monoid string, law string, ok boolean")
