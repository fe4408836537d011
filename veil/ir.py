"""Expressions and query steps: immutable trees that the planner reads before Spark sees anything."""

from __future__ import annotations

from dataclasses import dataclass
from typing import Any


class Expr:
    def __add__(self, o): return Bin("+", self, wrap(o))
    def __radd__(self, o): return Bin("+", wrap(o), self)
    def __sub__(self, o): return Bin("-", self, wrap(o))
    def __rsub__(self, o): return Bin("-", wrap(o), self)
    def __mul__(self, o): return Bin("*", self, wrap(o))
    def __rmul__(self, o): return Bin("*", wrap(o), self)
    def __neg__(self): return Bin("*", wrap(-1), self)
    def __eq__(self, o): return Cmp("=", self, wrap(o))
    def __ne__(self, o): return Cmp("<>", self, wrap(o))
    def __lt__(self, o): return Cmp("<", self, wrap(o))
    def __le__(self, o): return Cmp("<=", self, wrap(o))
    def __gt__(self, o): return Cmp(">", self, wrap(o))
    def __ge__(self, o): return Cmp(">=", self, wrap(o))
    def __and__(self, o): return Logic("and", self, o)
    def __or__(self, o): return Logic("or", self, o)
    def __invert__(self): return Not(self)
    def isin(self, *values): return In(self, tuple(values))
    def between(self, a, b): return (self >= a) & (self <= b)
    def has_word(self, w): return HasWord(self, w)
    def is_null(self): return IsNull(self)
    __hash__ = object.__hash__


@dataclass(frozen=True, eq=False)
class Col(Expr):
    name: str


@dataclass(frozen=True, eq=False)
class Lit(Expr):
    value: Any


@dataclass(frozen=True, eq=False)
class Bin(Expr):
    op: str
    a: Expr
    b: Expr


@dataclass(frozen=True, eq=False)
class Cmp(Expr):
    op: str
    a: Expr
    b: Expr


@dataclass(frozen=True, eq=False)
class Logic(Expr):
    op: str
    a: Expr
    b: Expr


@dataclass(frozen=True, eq=False)
class Not(Expr):
    a: Expr


@dataclass(frozen=True, eq=False)
class In(Expr):
    a: Expr
    values: tuple


@dataclass(frozen=True, eq=False)
class HasWord(Expr):
    a: Expr
    word: str


@dataclass(frozen=True, eq=False)
class IsNull(Expr):
    a: Expr


@dataclass(frozen=True, eq=False)
class If(Expr):
    """a where the condition holds, else zero."""

    cond: Expr
    a: Expr


def wrap(x) -> Expr:
    return x if isinstance(x, Expr) else Lit(x)


@dataclass(frozen=True, eq=False)
class Agg:
    """sum, avg_parts (sum and count), count, min, max, count_distinct or product over an expression."""

    kind: str
    a: Expr | None = None


def Sum(a): return Agg("sum", wrap(a))
def Count(a=None): return Agg("count", None if a is None else wrap(a))
def Min(a): return Agg("min", wrap(a))
def Max(a): return Agg("max", wrap(a))
def Distinct(a): return Agg("distinct", wrap(a))
def Product(a): return Agg("product", wrap(a))


def columns(e) -> set[str]:
    """Names that an expression reads."""
    if isinstance(e, Col):
        return {e.name}
    out: set[str] = set()
    for v in vars(e).values() if isinstance(e, (Expr, Agg)) else ():
        if isinstance(v, (Expr, Agg)):
            out |= columns(v)
    return out


def text(e: Expr) -> str:
    """An expression as a string, equal for equal ones."""
    match e:
        case Col(n):
            return n
        case Lit(v):
            return repr(v)
    return f"{type(e).__name__}({','.join(text(v) if isinstance(v, Expr) else repr(v) for v in vars(e).values())})"

