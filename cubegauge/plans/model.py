"""Declaring a cube: dimensions, their levels, and the checks a declaration must pass."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass, field
from itertools import product

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

HASHABLE = (
    T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.StringType, T.BooleanType, T.DateType, T.TimestampType,
    T.TimestampNTZType, T.DecimalType, T.DoubleType, T.FloatType,
)


@dataclass(frozen=True)
class Dimension:
    """Groupable attributes of one dimension, finest first; they are columns of the flat view.

    By default each level is the parent of the one before. ``parents`` replaces that where two attributes are
    alternative parents of one child (``{"part": ("brand", "type")}``).
    """

    name: str
    levels: tuple[str, ...]
    parents: dict[str, tuple[str, ...]] | None = field(default=None, compare=False)

    def edges(self) -> list[tuple[str, str]]:
        """(child, parent) pairs that must be functional dependencies."""
        if self.parents is not None:
            return [(c, p) for c, ps in self.parents.items() for p in ps]
        return list(zip(self.levels, self.levels[1:]))

    def children(self, level: str) -> list[str]:
        """Levels right below ``level``."""
        return [c for c, p in self.edges() if p == level and c in self.levels]

    def ancestors(self, level: str) -> set[str]:
        """Levels that ``level`` determines, itself left out."""
        found: set[str] = set()
        todo = [level]
        while todo:
            up = {p for c, p in self.edges() if c == todo[-1]} - found
            todo.pop()
            found |= up
            todo += up
        return found

    def tops(self) -> list[str]:
        """Levels without a parent."""
        below = {c for c, _ in self.edges()}
        return [x for x in self.levels if x not in below]


@dataclass(frozen=True)
class GroupBy:
    """One combination: for each dimension 0 (all members) or the 1-based number of a level."""

    gid: int
    levels: tuple[int, ...]
    columns: tuple[str, ...]

    @property
    def label(self) -> str:
        return ",".join(self.columns) or "()"


@dataclass(frozen=True)
class CubeSpec:
    dims: tuple[Dimension, ...]

    def __post_init__(self) -> None:
        names = [x for d in self.dims for x in d.levels]
        if not self.dims or any(not d.levels for d in self.dims):
            raise ValueError("a cube needs dimensions with levels")
        if len(set(names)) != len(names):
            raise ValueError("a level may appear once")

    @property
    def columns(self) -> list[str]:
        return [x for d in self.dims for x in d.levels]

    def n_groupbys(self) -> int:
        n = 1
        for d in self.dims:
            n *= len(d.levels) + 1
        return n

    def groupbys(self) -> Iterator[GroupBy]:
        """All combinations with at most one level of each dimension, numbered in mixed radix, last dimension fastest."""
        for gid, levels in enumerate(product(*(range(len(d.levels) + 1) for d in self.dims))):
            yield GroupBy(gid, levels, tuple(d.levels[a - 1] for d, a in zip(self.dims, levels) if a))

    def base_only(self) -> CubeSpec:
        """The cube without hierarchies: the finest level of each dimension."""
        return CubeSpec(tuple(Dimension(d.name, d.levels[:1]) for d in self.dims))


class InvalidCube(ValueError):
    pass


def violations(df: DataFrame, child: str, parent: str) -> DataFrame:
    """Children with more than one parent: ``(child, parents)``; empty if the dependency holds."""
    pairs = df.select(F.col(child).alias("child"), F.col(parent).alias("parent")).distinct()
    return pairs.groupBy("child").agg(F.count("*").alias("parents")).where("parents > 1")


def orphans(fact: DataFrame, key: str, dim: DataFrame, dim_key: str) -> DataFrame:
    """Fact rows whose key no dimension row has; null keys are members, not orphans."""
    return fact.where(F.col(key).isNotNull()).join(dim, fact[key] == dim[dim_key], "left_anti")


def check(flat: DataFrame, spec: CubeSpec, dependencies: bool = True) -> None:
    """Raise ``InvalidCube`` if a level is missing, cannot be hashed, or does not determine its parent."""
    kinds = {f.name: f.dataType for f in flat.schema.fields}
    for c in spec.columns:
        if c not in kinds:
            raise InvalidCube(f"no column {c}")
        if not isinstance(kinds[c], HASHABLE):
            raise InvalidCube(f"{c} of type {kinds[c].simpleString()} is no scalar level")
    for d in spec.dims if dependencies else ():
        for child, parent in d.edges():
            if not violations(flat, child, parent).isEmpty():
                raise InvalidCube(f"{child} does not determine {parent}")


def chosen(spec: CubeSpec, combos: Sequence[GroupBy] | None) -> list[GroupBy]:
    return list(spec.groupbys()) if combos is None else list(combos)
