"""Declaring a star: dimensions with keys and categorical attributes, a fact table, and how they are linked."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

_NEEDS_BINS = (T.DecimalType, T.DoubleType, T.FloatType, T.TimestampType, T.TimestampNTZType)


@dataclass(frozen=True)
class Attribute:
    """``expr`` is SQL over the row of its table. An array gives an item for each distinct element."""

    name: str
    expr: str | None = None

    @property
    def sql(self) -> str:
        return self.expr or self.name


def attributes(*names: str, **exprs: str) -> list[Attribute]:
    return [Attribute(n) for n in names] + [Attribute(n, e) for n, e in exprs.items()]


@dataclass(frozen=True)
class Dimension:
    """``inner`` makes it an arm of a snowflake: ``frame`` is then the inner fact table, with ``tid`` as its key."""

    name: str
    frame: DataFrame
    tid: str
    attributes: list[Attribute]
    inner: StarSchema | None = None

    def with_role(self, prefix: str) -> Dimension:
        """The same dimension in another role: attribute names get a prefix."""
        return replace(self, name=f"{prefix}{self.name}", attributes=[Attribute(f"{prefix}{a.name}", a.sql) for a in self.attributes])

    def where(self, condition: str) -> Dimension:
        return replace(self, frame=self.frame.where(condition))


@dataclass(frozen=True)
class StarSchema:
    """``links``: dimension name -> SQL over the fact row. ``fact_attributes`` form a dimension of their own.

    ``dangling``: what happens to fact rows that point nowhere: ``drop`` (as a natural join does) or ``error``.
    """

    fact: DataFrame
    links: dict[str, str]
    dimensions: list[Dimension]
    fact_attributes: list[Attribute] = field(default_factory=list)
    dangling: str = "drop"

    def validate(self) -> StarSchema:
        names = [a.name.lower() for a in self.all_attributes]
        twice = sorted({n for n in names if names.count(n) > 1})
        if twice:
            raise ValueError(f"attribute names must be unique over all dimensions; give roles to {', '.join(twice)}")
        if set(self.links) != {d.name for d in self.dimensions}:
            raise ValueError("links and dimensions must name the same dimensions")
        for d in self.dimensions:
            check_categorical(d.frame, d.attributes)
        check_categorical(self.fact, self.fact_attributes)
        return self

    @property
    def all_attributes(self) -> list[Attribute]:
        """In declared order; an inner star's come where its dimension stands."""
        out: list[Attribute] = []
        for d in self.dimensions:
            out += d.attributes + (d.inner.all_attributes if d.inner else [])
        return out + self.fact_attributes

    def where(self, condition: str) -> StarSchema:
        return replace(self, fact=self.fact.where(condition))


def check_categorical(frame: DataFrame, attributes: list[Attribute]) -> None:
    kinds = frame.select(*[F.expr(a.sql).alias(f"x{i}") for i, a in enumerate(attributes)]).schema
    for a, kind in zip(attributes, kinds, strict=True):
        if isinstance(kind.dataType, _NEEDS_BINS):
            raise TypeError(f"{a.name} is {kind.dataType.simpleString()}: put it in bins first")
