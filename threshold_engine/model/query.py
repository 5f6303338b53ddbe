"""Queries: atoms over DataFrames, conjunctions of atoms, threshold and limit queries over them."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Atom:
    """A relation with columns named by variables; a variable used twice asks for equal columns."""

    name: str
    df: DataFrame
    binding: tuple[tuple[str, str], ...]  # (column, variable)
    where: Column | None = None

    @property
    def variables(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(v for _, v in self.binding))

    def frame(self) -> DataFrame:
        """The set of bindings; rows where a variable is null never join and are left out when it joins or counts."""
        d = self.df if self.where is None else self.df.where(self.where)
        first: dict[str, str] = {}
        for c, v in self.binding:
            if v in first:
                d = d.where(F.col(first[v]) == F.col(c))
            first.setdefault(v, c)
        return d.select(*[F.col(c).alias(v) for v, c in first.items()])


def atom(df: DataFrame, binding: dict[str, str], where: Column | None = None, name: str = "R") -> Atom:
    return Atom(name, df, tuple(binding.items()), where)


@dataclass(frozen=True)
class PathAtom:
    """Pairs of nodes joined by a labelled path of bounded length; becomes an Atom over the pairs it allows."""

    edges: DataFrame
    path: object  # graph.rpq.PathExpr
    source: str
    target: str
    directed: bool = True

    def to_atom(self) -> Atom:
        from ..graph.rpq import path_pairs

        return atom(path_pairs(self.edges, self.path, directed=self.directed), {"src": self.source, "dst": self.target}, name="path")


@dataclass(frozen=True)
class ConjunctiveQuery:
    atoms: tuple[Atom, ...]
    out: tuple[str, ...]

    @property
    def variables(self) -> tuple[str, ...]:
        return tuple(dict.fromkeys(v for a in self.atoms for v in a.variables))

    def project(self, out) -> ConjunctiveQuery:
        return replace(self, out=tuple(out))


def cq(*atoms, out) -> ConjunctiveQuery:
    flat = tuple(a.to_atom() if isinstance(a, PathAtom) else a for a in atoms)
    q = ConjunctiveQuery(flat, tuple(out))
    if missing := set(q.out) - set(q.variables):
        raise ValueError(f"output variables that no atom has: {sorted(missing)}")
    return q


@dataclass(frozen=True)
class ThresholdQuery:
    """Keys x for which p has lo to hi distinct y; domain is a query or a frame that x must also satisfy."""

    p: ConjunctiveQuery
    x: tuple[str, ...]
    y: tuple[str, ...]
    lo: int
    hi: int | None = None
    domain: ConjunctiveQuery | DataFrame | None = None
    notes: tuple[str, ...] = field(default=())

    def __post_init__(self):
        have = set(self.p.variables)
        if set(self.x) & set(self.y):
            raise ValueError("a variable can't be key and counted at once")
        if missing := set(self.y) - have:
            raise ValueError(f"counted variables that no atom has: {sorted(missing)}")
        if self.lo < 0 or (self.hi is not None and self.hi < 0):
            raise ValueError("bounds can't be negative")
        if self.domain is None and (missing := set(self.x) - have):
            raise ValueError(f"key variables that no atom has: {sorted(missing)}")
        if self.lo == 0 and self.domain is None and (self.hi is None or self.lo <= self.hi):
            raise ValueError("lo = 0 needs a domain: keys without any member are not in p")

    @property
    def hidden(self) -> tuple[str, ...]:
        return tuple(v for v in self.p.variables if v not in self.x and v not in self.y)


@dataclass(frozen=True)
class LimitQuery:
    q: ConjunctiveQuery
    t: int
