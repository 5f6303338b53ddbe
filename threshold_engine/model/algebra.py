"""Immutable expressions between a query and its DataFrame."""

from __future__ import annotations

from dataclasses import dataclass

from .query import Atom


class Expr:
    cols: tuple[str, ...]

    @property
    def children(self) -> tuple[Expr, ...]:
        return ()


def _union(*parts) -> tuple[str, ...]:
    return tuple(dict.fromkeys(c for p in parts for c in p))


@dataclass(frozen=True)
class Scan(Expr):
    atom: Atom

    @property
    def cols(self):
        return self.atom.variables


@dataclass(frozen=True)
class Join(Expr):
    left: Expr
    right: Expr

    @property
    def cols(self):
        return _union(self.left.cols, self.right.cols)

    @property
    def children(self):
        return (self.left, self.right)


@dataclass(frozen=True)
class Project(Expr):
    """Set projection."""

    child: Expr
    keep: tuple[str, ...]

    @property
    def cols(self):
        return self.keep

    @property
    def children(self):
        return (self.child,)


@dataclass(frozen=True)
class Prune(Expr):
    child: Expr
    keys: tuple[str, ...]
    witness: tuple[str, ...]
    t: int

    @property
    def cols(self):
        return _union(self.keys, self.witness)

    @property
    def children(self):
        return (self.child,)


@dataclass(frozen=True)
class Saturated(Expr):
    """keys with `count`, the least of t and the product of the parts' capped counts; stands for a Prune whose witnesses nobody reads."""

    parts: tuple[Expr, ...]
    keys: tuple[str, ...]
    t: int

    @property
    def cols(self):
        return (*self.keys, "_count")

    @property
    def children(self):
        return self.parts


@dataclass(frozen=True)
class BoundedCount(Expr):
    child: Expr
    keys: tuple[str, ...]
    lo: int
    hi: int | None

    @property
    def cols(self):
        return self.keys

    @property
    def children(self):
        return (self.child,)


def walk(e: Expr):
    yield e
    for c in e.children:
        yield from walk(c)


def width(e: Expr) -> int:
    """Most columns of a node; witness columns of pruned sets count only where they are keys."""

    def riders(x: Expr) -> frozenset[str]:
        if isinstance(x, Prune):
            return frozenset(x.witness)
        out = frozenset().union(*map(riders, x.children)) if x.children else frozenset()
        return out & frozenset(x.cols)

    return max(len(set(x.cols) - riders(x)) for x in walk(e) if not isinstance(x, (BoundedCount, Saturated)))
