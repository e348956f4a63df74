"""Presence expressions and weighted sums: tokens in Spark columns, trees in kernels.

In a column an expression is an array of tokens in postfix order, so that operators compose expressions with ``concat``
and stay in the JVM.  It is self-contained: a variable's distribution stands right before it.

    PT  value, p              a point of the support of the variable that follows
    VAR arg = id, val = k     the variable, after k points; k = 0: two-valued with probability p
    CONST val
    ADD n, MUL n              sum and product of presences
    ACT val, arg = monoid     the value val weighted by the presence before it
    MSUM n, val = monoid      sum of n weighted values
    COND arg = comparison     0 or 1: the last two compared

In kernels an expression is a nested tuple; equal expressions are equal tuples, which serve as memo keys.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column
from pyspark.sql import functions as F

from .algebra import CODES, MONOIDS
from .pmf import THETAS, Pmf

PT, VAR, CONST, ADD, MUL, ACT, MSUM, COND = range(8)
TOKEN = "struct<op: tinyint, arg: bigint, val: bigint, p: double>"
EXPR = f"array<{TOKEN}>"


def token(op: int, arg=0, val=0, p=0.0) -> Column:
    cols = (F.lit(op).cast("tinyint").alias("op"), _col(arg).cast("long").alias("arg"), _col(val).cast("long").alias("val"), _col(p).cast("double").alias("p"))
    return F.struct(*cols)


def _col(x) -> Column:
    return x if isinstance(x, Column) else F.lit(x)


def var(var_id, p) -> Column:
    """A variable that is 1 with probability p, else 0."""
    return F.array(token(VAR, var_id, 0, p))


def var_dist(var_id, points: Column) -> Column:
    """A variable with the law in points: an array of structs (val, prob)."""
    steps = F.transform(points, lambda x: F.struct(F.lit(PT).cast("tinyint").alias("op"), F.lit(0).cast("long").alias("arg"), x["val"].cast("long").alias("val"), x["prob"].cast("double").alias("p")))
    return F.concat(steps, F.array(token(VAR, var_id, F.size(points))))


def const(value) -> Column:
    return F.array(token(CONST, 0, value))


def times(*parts: Column) -> Column:
    return parts[0] if len(parts) == 1 else F.concat(*parts, F.array(token(MUL, len(parts))))


def plus_all(parts: Column) -> Column:
    """Sum of an array of expressions; a single one stays as it is."""
    return F.when(F.size(parts) == 1, F.element_at(parts, 1)).otherwise(F.concat(F.flatten(parts), F.array(token(ADD, F.size(parts)))))


def act(ann: Column, value: Column, monoid: str) -> Column:
    return F.concat(ann, F.array(token(ACT, CODES.index(monoid), value)))


def msum_all(terms: Column, monoid: str) -> Column:
    return F.concat(F.flatten(terms), F.array(token(MSUM, F.size(terms), CODES.index(monoid))))


def cond(left: Column, theta: str, right: Column) -> Column:
    return F.concat(left, right, F.array(token(COND, THETAS.index(theta))))


def variables(ann: Column) -> Column:
    """Sorted distinct variable ids of an expression."""
    return F.array_sort(F.array_distinct(F.transform(F.filter(ann, lambda t: t["op"] == VAR), lambda t: t["arg"])))


# --- kernel side -----------------------------------------------------------------------------------------------------

Expr = tuple
ZERO, ONE = ("c", 0), ("c", 1)


def decode(op: np.ndarray, arg: np.ndarray, val: np.ndarray, p: np.ndarray, laws: dict[int, Pmf]) -> Expr:
    """Tree of a token sequence; the laws of its variables are added to ``laws``."""
    stack: list[Expr] = []
    points: list[tuple[int, float]] = []
    for o, a, v, q in zip(op.tolist(), arg.tolist(), val.tolist(), p.tolist(), strict=True):
        if o == PT:
            points.append((v, q))
        elif o == VAR:
            if a not in laws:
                laws[a] = Pmf.of(points) if v else Pmf.bernoulli(q)
            points = []
            stack.append(("v", a))
        elif o == CONST:
            stack.append(("c", v))
        elif o in (ADD, MUL, MSUM):
            kids = [stack.pop() for _ in range(a)][::-1]
            stack.append(plus(kids) if o == ADD else product(kids) if o == MUL else msum(CODES[v], kids))
        elif o == ACT:
            stack.append(weighted(CODES[a], stack.pop(), v))
        else:
            right, left = stack.pop(), stack.pop()
            stack.append(("?", THETAS[a], left, right))
    if len(stack) != 1:
        raise ValueError("not one expression")
    return stack[0]


def plus(kids) -> Expr:
    """Sum of presences: nested sums flattened, constants folded."""
    flat, constant = [], 0
    for k in kids:
        for x in k[1] if k[0] == "+" else (k,):
            if x[0] == "c":
                constant += x[1]
            else:
                flat.append(x)
    if constant or not flat:
        flat.append(("c", constant))
    return flat[0] if len(flat) == 1 else ("+", tuple(sorted(flat)))


def product(kids) -> Expr:
    flat, constant = [], 1
    for k in kids:
        for x in k[1] if k[0] == "*" else (k,):
            if x[0] == "c":
                constant *= x[1]
            else:
                flat.append(x)
    if constant == 0:
        return ZERO
    if constant != 1 or not flat:
        flat.append(("c", constant))
    return flat[0] if len(flat) == 1 else ("*", tuple(sorted(flat)))


def weighted(monoid: str, presence: Expr, value: int) -> Expr:
    return ("a", monoid, presence, value)


def msum(monoid: str, kids) -> Expr:
    flat = [x for k in kids for x in (k[2] if k[0] == "m" and k[1] == monoid else (k,))]
    return ("m", monoid, tuple(sorted(flat)))


def free(e: Expr, memo: dict | None = None) -> frozenset[int]:
    """Variables of an expression."""
    if memo is not None and e in memo:
        return memo[e]
    if e[0] == "v":
        out = frozenset((e[1],))
    elif e[0] == "c":
        out = frozenset()
    elif e[0] in "+*":
        out = frozenset().union(*(free(k, memo) for k in e[1]))
    elif e[0] == "a":
        out = free(e[2], memo)
    elif e[0] == "m":
        out = frozenset().union(*(free(k, memo) for k in e[2]))
    else:
        out = free(e[2], memo) | free(e[3], memo)
    if memo is not None:
        memo[e] = out
    return out


def substitute(e: Expr, x: int, value: int) -> Expr:
    if e[0] == "v":
        return ("c", value) if e[1] == x else e
    if e[0] == "c":
        return e
    if e[0] == "+":
        return plus([substitute(k, x, value) for k in e[1]])
    if e[0] == "*":
        return product([substitute(k, x, value) for k in e[1]])
    if e[0] == "a":
        return ("a", e[1], substitute(e[2], x, value), e[3])
    if e[0] == "m":
        return ("m", e[1], tuple(sorted((substitute(k, x, value) for k in e[2]))))
    return ("?", e[1], substitute(e[2], x, value), substitute(e[3], x, value))


def occurrences(e: Expr, out: dict[int, int]) -> dict[int, int]:
    if e[0] == "v":
        out[e[1]] = out.get(e[1], 0) + 1
    elif e[0] in "+*":
        for k in e[1]:
            occurrences(k, out)
    elif e[0] == "a":
        occurrences(e[2], out)
    elif e[0] == "m":
        for k in e[2]:
            occurrences(k, out)
    elif e[0] == "?":
        occurrences(e[2], out)
        occurrences(e[3], out)
    return out


def value_of(e: Expr, at: dict[int, int], boolean: bool = False) -> int:
    """The expression's value under a valuation; boolean: presences add up by or."""
    from .algebra import BOOLEAN, NATURAL, action
    from .pmf import holds

    s = BOOLEAN if boolean else NATURAL
    if e[0] == "v":
        return at[e[1]]
    if e[0] == "c":
        return e[1]
    if e[0] == "+":
        return int(reduce(s.plus, (value_of(k, at, boolean) for k in e[1])))
    if e[0] == "*":
        return int(reduce(s.times, (value_of(k, at, boolean) for k in e[1])))
    if e[0] == "a":
        there = value_of(e[2], at, boolean)  # a constant may stand for a sum of ones, which or makes one
        return int(action(s, MONOIDS[e[1]])(min(there, 1) if boolean else there, e[3]))
    if e[0] == "m":
        m = MONOIDS[e[1]]
        return int(reduce(m.plus, (value_of(k, at, boolean) for k in e[2]), m.neutral))
    return int(holds(value_of(e[2], at, boolean), e[1], value_of(e[3], at, boolean)))


def from_arrow(column: pa.ListArray | pa.ChunkedArray, laws_of=None) -> list[tuple[Expr, dict[int, Pmf]] | None]:
    """Expressions and variable laws of a column of token arrays."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    offsets = column.offsets.to_numpy()
    fields = column.values
    op, arg, val, p = (fields.field(k).to_numpy(zero_copy_only=False) for k in ("op", "arg", "val", "p"))
    out: list[tuple[Expr, dict[int, Pmf]] | None] = []
    for i in range(len(column)):
        if not column[i].is_valid:
            out.append(None)
            continue
        a, b = offsets[i], offsets[i + 1]
        laws: dict[int, Pmf] = {} if laws_of is None else laws_of[i]
        out.append((decode(op[a:b], arg[a:b], val[a:b], p[a:b], laws), laws))
    return out
