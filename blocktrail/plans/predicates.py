"""Predicates as small trees: what the index can answer, and the residual that every block is filtered by again."""

from __future__ import annotations

from collections.abc import Iterator, Mapping
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from blocktrail.functions.keys import encode_literal


class Predicate:
    def __and__(self, other: Predicate) -> And:
        return And((self, other))

    def __or__(self, other: Predicate) -> Or:
        return Or((self, other))

    def column(self) -> Column:
        raise NotImplementedError

    def sql(self) -> str:
        raise NotImplementedError


def _literal(value: object) -> str:
    if value is None:
        return "NULL"
    return str(value) if isinstance(value, (int, float)) and not isinstance(value, bool) else str(value).lower() if isinstance(value, bool) else "'" + str(value).replace("'", "''") + "'"


@dataclass(frozen=True)
class Eq(Predicate):
    name: str
    value: object

    def column(self) -> Column:
        return F.col(self.name) == F.lit(self.value)

    def sql(self) -> str:
        return f"{self.name} = {_literal(self.value)}"


@dataclass(frozen=True)
class In(Predicate):
    name: str
    values: tuple

    def column(self) -> Column:
        return F.col(self.name).isin(*self.values)

    def sql(self) -> str:
        return f"{self.name} IN ({', '.join(map(_literal, self.values))})"


@dataclass(frozen=True)
class And(Predicate):
    parts: tuple[Predicate, ...]

    def column(self) -> Column:
        return reduce(Column.__and__, (p.column() for p in self.parts))

    def sql(self) -> str:
        return " AND ".join(f"({p.sql()})" for p in self.parts)


@dataclass(frozen=True)
class Or(Predicate):
    parts: tuple[Predicate, ...]

    def column(self) -> Column:
        return reduce(Column.__or__, (p.column() for p in self.parts))

    def sql(self) -> str:
        return " OR ".join(f"({p.sql()})" for p in self.parts)


@dataclass(frozen=True)
class Residual(Predicate):
    """Anything else (ranges, NOT, LIKE, IS NULL): never answered from the index."""

    text: str

    def column(self) -> Column:
        return F.expr(self.text)

    def sql(self) -> str:
        return self.text


def leaves(p: Predicate) -> Iterator[Eq | In]:
    if isinstance(p, (Eq, In)):
        yield p
    elif isinstance(p, (And, Or)):
        for part in p.parts:
            yield from leaves(part)


def indexed_leaves(p: Predicate, kinds: Mapping[str, T.DataType]) -> list[Eq | In]:
    return [x for x in dict.fromkeys(leaves(p)) if x.name in kinds]


def probe_rows(found: list[Eq | In], kinds: Mapping[str, T.DataType]) -> list[tuple[int, str, str]]:
    """(probe_id, column, key): literals are cast to the column's type first; what cannot be cast can equal nothing."""
    rows = []
    for i, leaf in enumerate(found):
        for value in leaf.values if isinstance(leaf, In) else (leaf.value,):
            if (key := encode_literal(value, kinds[leaf.name])) is not None:
                rows.append((i, leaf.name, key))
    return rows


def probes_of(spark: SparkSession, found: list[Eq | In], kinds: Mapping[str, T.DataType]) -> DataFrame:
    return spark.createDataFrame(probe_rows(found, kinds), "probe_id int, column string, key string")


def answered(p: Predicate, found: list[Eq | In], ids: str = "ids") -> str | None:
    """Condition on the probes that named a block (an array of their numbers); None if the index cannot narrow the
    predicate. A part of a conjunction that is no probe is left to the residual; one such branch of a disjunction refuses
    all of it."""
    if isinstance(p, (Eq, In)):
        return f"array_contains({ids}, {found.index(p)})" if p in found else None
    if isinstance(p, And):
        parts = [x for x in (answered(q, found, ids) for q in p.parts) if x]
        return " AND ".join(f"({x})" for x in parts) if parts else None
    if isinstance(p, Or):
        parts = [answered(q, found, ids) for q in p.parts]
        return " OR ".join(f"({x})" for x in parts) if all(parts) else None
    return None


def combined(p: Predicate, found: list[Eq | In], named: Mapping[int, set[int]]) -> set[int] | None:
    """The same on sets of block numbers per probe."""
    if isinstance(p, (Eq, In)):
        return set(named.get(found.index(p), ())) if p in found else None
    if isinstance(p, (And, Or)):
        parts = [combined(q, found, named) for q in p.parts]
        if isinstance(p, And):
            known = [x for x in parts if x is not None]
            return set.intersection(*known) if known else None
        return None if any(x is None for x in parts) else set().union(*parts)
    return None


def values_of(p: Predicate, name: str) -> set | None:
    """The values that a column must have one of for the predicate to hold; None if the predicate does not say."""
    if isinstance(p, Eq):
        return {p.value} if p.name == name else None
    if isinstance(p, In):
        return set(p.values) if p.name == name else None
    if isinstance(p, (And, Or)):
        parts = [values_of(q, name) for q in p.parts]
        if isinstance(p, And):
            known = [x for x in parts if x is not None]
            return set.intersection(*known) if known else None
        return None if any(x is None for x in parts) else set().union(*parts)
    return None
