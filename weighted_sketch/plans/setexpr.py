"""Set expressions: syntax, normal forms, compilation to columns and SQL.

Syntax, from the tightest: `~x` (complement in the universe), `x & y`, `x - y`, `x ^ y` (symmetric difference),
`x | y`; parentheses; names of letters, digits, `_`, `.` and `:`.
A cube is a pair of frozen sets (present, absent); sets in neither are free. A full cube names every set.
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterable
from dataclasses import dataclass
from functools import reduce
from itertools import product

from pyspark.sql import Column
from pyspark.sql import functions as F

MAX_TRUTH_TABLE = 16


class Expr:
    def __and__(self, other: Expr) -> Expr:
        return Both(self, other)

    def __or__(self, other: Expr) -> Expr:
        return Either(self, other)

    def __sub__(self, other: Expr) -> Expr:
        return Both(self, Not(other))

    def __xor__(self, other: Expr) -> Expr:
        return Either(Both(self, Not(other)), Both(Not(self), other))

    def __invert__(self) -> Expr:
        return Not(self)


@dataclass(frozen=True)
class Name(Expr):
    name: str


@dataclass(frozen=True)
class Not(Expr):
    x: Expr


@dataclass(frozen=True)
class Both(Expr):
    x: Expr
    y: Expr


@dataclass(frozen=True)
class Either(Expr):
    x: Expr
    y: Expr


def S(name: str) -> Name:
    return Name(name)


_TOKEN = re.compile(r"\s*(?:([A-Za-z0-9_.:]+)|(.))")
_LEVELS: list[dict[str, Callable[[Expr, Expr], Expr]]] = [{"|": lambda a, b: a | b}, {"^": lambda a, b: a ^ b}, {"-": lambda a, b: a - b}, {"&": lambda a, b: a & b}]


def parse_set_expr(text: str) -> Expr:
    """The expression of a text; operators of one level associate to the left."""
    tokens = [(m.group(1), m.group(2)) for m in _TOKEN.finditer(text.strip())]
    at = 0

    def sign() -> str | None:
        return tokens[at][1] if at < len(tokens) else None

    def level(depth: int) -> Expr:
        nonlocal at
        if depth == len(_LEVELS):
            return unary()
        left = level(depth + 1)
        while sign() in _LEVELS[depth]:
            make = _LEVELS[depth][tokens[at][1]]
            at += 1
            left = make(left, level(depth + 1))
        return left

    def unary() -> Expr:
        nonlocal at
        if at >= len(tokens):
            raise ValueError(f"the expression ends too early: {text!r}")
        name, mark = tokens[at]
        at += 1
        if name:
            return Name(name)
        if mark == "~":
            return Not(unary())
        if mark == "(":
            inner = level(0)
            if sign() != ")":
                raise ValueError(f"a parenthesis is open in {text!r}")
            at += 1
            return inner
        raise ValueError(f"unexpected {mark!r} in {text!r}")

    out = level(0)
    if at != len(tokens):
        raise ValueError(f"something follows the expression in {text!r}")
    return out


def parsed(e: Expr | str) -> Expr:
    return parse_set_expr(e) if isinstance(e, str) else e


def fold(e: Expr, name, negate, both, either):
    """The expression with other operations in place of its own."""
    if isinstance(e, Name):
        return name(e.name)
    if isinstance(e, Not):
        return negate(fold(e.x, name, negate, both, either))
    return (both if isinstance(e, Both) else either)(fold(e.x, name, negate, both, either), fold(e.y, name, negate, both, either))


def names(e: Expr | str) -> list[str]:
    return sorted(fold(parsed(e), lambda n: frozenset([n]), lambda x: x, lambda x, y: x | y, lambda x, y: x | y))


def holds(e: Expr, members: Iterable[str]) -> bool:
    """Whether an element that lies in just these sets lies in the expression."""
    own = set(members)
    return fold(e, lambda n: n in own, lambda x: not x, lambda x, y: x and y, lambda x, y: x or y)


def support(e: Expr | str) -> list[str]:
    """The sets that the expression depends on; others only widen the universe and with it the error."""
    e, every = parsed(e), names(e)
    if len(every) > MAX_TRUTH_TABLE:
        return every
    masks = [holds(e, [n for i, n in enumerate(every) if mask >> i & 1]) for mask in range(1 << len(every))]
    return [n for i, n in enumerate(every) if any(masks[mask] != masks[mask ^ (1 << i)] for mask in range(len(masks)))]


def compile_flags(e: Expr | str, flags: dict[str, Column]) -> Column:
    return fold(parsed(e), lambda n: flags[n], lambda x: ~x, lambda x, y: x & y, lambda x, y: x | y)


def compile_mask(e: Expr | str, mask: Column, order: list[str]) -> Column:
    """The expression on a bit mask of memberships; bit i belongs to order[i]."""
    return compile_flags(e, {n: mask.bitwiseAND(F.lit(1 << i)) != 0 for i, n in enumerate(order)})


def to_sql(e: Expr | str, flag: Callable[[str], str]) -> str:
    return fold(parsed(e), flag, lambda x: f"(NOT {x})", lambda x, y: f"({x} AND {y})", lambda x, y: f"({x} OR {y})")


Cube = tuple[frozenset, frozenset]


def to_fdnf(e: Expr | str, how: str = "truth", over: list[str] | None = None) -> list[Cube]:
    """Disjoint full cubes with at least one present set, by truth table or by rewriting the syntax."""
    e = parsed(e)
    every = sorted(set(over or names(e)) | set(names(e)))
    if how == "truth":
        if len(every) > MAX_TRUTH_TABLE:
            raise ValueError(f"a truth table of {len(every)} sets is too large; evaluate on flags instead")
        members = (frozenset(n for i, n in enumerate(every) if mask >> i & 1) for mask in range(1, 1 << len(every)))
        return sorted(((m, frozenset(every) - m) for m in members if holds(e, m)), key=_order)
    cubes: set[Cube] = set()
    for present, absent in _distributed(e, True):
        if present & absent:
            continue
        free = [n for n in every if n not in present | absent]
        for choice in product((True, False), repeat=len(free)):
            p = present | {n for n, c in zip(free, choice, strict=True) if c}
            if p:
                cubes.add((frozenset(p), frozenset(every) - p))
    return sorted(cubes, key=_order)


def _order(cube: Cube):
    return sorted(cube[0]), sorted(cube[1])


def _distributed(e: Expr, positive: bool) -> set[Cube]:
    """Overlapping cubes: complements pushed to the names, intersections distributed over unions."""
    if isinstance(e, Name):
        one = frozenset([e.name])
        return {(one, frozenset())} if positive else {(frozenset(), one)}
    if isinstance(e, Not):
        return _distributed(e.x, not positive)
    left, right = _distributed(e.x, positive), _distributed(e.y, positive)
    if isinstance(e, Either) == positive:
        return left | right
    return {(a | c, b | d) for (a, b), (c, d) in product(left, right) if not (a | c) & (b | d)}


def to_ddnf(e: Expr | str) -> list[Cube]:
    """Fewer, larger cubes that are still disjoint: merged prime cubes, a cover, and what each adds to the ones before."""
    full = to_fdnf(e, "truth")
    level, primes = set(full), set()
    while level:
        merged, used = set(), set()
        cubes = sorted(level, key=_order)
        for i, (p, a) in enumerate(cubes):
            for q, b in cubes[i + 1 :]:
                if p | a == q | b and len(p ^ q) == 1 and len(a ^ b) == 1 and p ^ q == a ^ b:
                    merged.add((p & q, a & b))
                    used |= {(p, a), (q, b)}
        primes |= level - used
        level = merged
    left, cover = set(full), []
    while left:
        best = max(sorted(primes, key=_order), key=lambda c: sum(_inside(x, c) for x in left))
        cover.append(best)
        left = {x for x in left if not _inside(x, best)}
    out: list[Cube] = []
    for cube in cover:
        parts = [cube]
        for earlier in out:
            parts = [piece for part in parts for piece in _without(part, earlier)]
        out += parts
    return out


def _inside(full: Cube, cube: Cube) -> bool:
    return cube[0] <= full[0] and cube[1] <= full[1]


def _without(cube: Cube, other: Cube) -> list[Cube]:
    """Disjoint cubes that cover cube but not other."""
    if cube[0] & other[1] or cube[1] & other[0]:
        return [cube]
    out, (present, absent) = [], cube
    for n in sorted(other[0] - cube[0]):
        out.append((present, absent | {n}))
        present = present | {n}
    for n in sorted(other[1] - cube[1]):
        out.append((present | {n}, absent))
        absent = absent | {n}
    return out


def union_of(parts: list[Expr]) -> Expr:
    return reduce(lambda a, b: a | b, parts)
