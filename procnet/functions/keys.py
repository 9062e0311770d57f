"""Sort keys: a direction and a place for nulls for each column, ties broken by a unique id."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class OrderKey:
    column: str
    desc: bool = False
    nulls_first: bool = True

    @classmethod
    def parse(cls, spec: str | OrderKey) -> OrderKey:
        if isinstance(spec, OrderKey):
            return spec
        return cls(spec[1:], True) if spec.startswith("-") else cls(spec)

    def order(self, flip: bool = False) -> Column:
        c, desc, first = F.col(self.column), self.desc != flip, self.nulls_first != flip
        if desc:
            return c.desc_nulls_first() if first else c.desc_nulls_last()
        return c.asc_nulls_first() if first else c.asc_nulls_last()


Keys = Sequence[str | OrderKey] | str
Ids = Sequence[str] | str


def listed(x) -> list:
    return [x] if isinstance(x, (str, OrderKey)) else list(x)


def order_by(keys: Keys, id: Ids, flip: bool = False) -> list[Column]:  # noqa: A002
    """Columns for a window or sort: the keys, then the id; flip gives the exact opposite order."""
    out = [OrderKey.parse(k).order(flip) for k in listed(keys)]
    return out + [OrderKey(c).order(flip) for c in listed(id)]


def orderable(kind: T.DataType) -> bool:
    if isinstance(kind, (T.MapType, T.VariantType)):
        return False
    if isinstance(kind, T.ArrayType):
        return orderable(kind.elementType)
    return all(orderable(f.dataType) for f in kind.fields) if isinstance(kind, T.StructType) else True


def check(df: DataFrame, keys: Keys, id: Ids) -> None:  # noqa: A002
    """Raise unless all key and id columns exist and have an order."""
    kinds = {f.name: f.dataType for f in df.schema.fields}
    for c in [OrderKey.parse(k).column for k in listed(keys)] + listed(id):
        if c not in kinds:
            raise ValueError(f"no column {c}")
        if not orderable(kinds[c]):
            raise TypeError(f"{c} has no order: {kinds[c].simpleString()}")


def unique(df: DataFrame, id: Ids) -> DataFrame:  # noqa: A002
    """Ids that occur more than once; empty if the id may break ties."""
    return df.groupBy(*listed(id)).agg(F.count("*").alias("n")).where("n > 1")


def packed(df: DataFrame, keys: Keys, id: Ids) -> Column:  # noqa: A002
    """One struct that compares as the keys and the id do; descending columns must be numbers, dates or timestamps."""
    kinds = {f.name: f.dataType for f in df.schema.fields}
    parts = []
    for i, k in enumerate(map(OrderKey.parse, listed(keys))):
        c = F.col(k.column)
        if k.nulls_first == k.desc:  # structs put nulls first; a flag moves them
            parts.append((c.isNull() if not k.nulls_first else c.isNotNull()).alias(f"n{i}"))
        elif not k.nulls_first:
            parts.append(c.isNull().alias(f"n{i}"))
        if k.desc:
            kind = kinds[k.column]
            if isinstance(kind, T.TimestampType):
                c = -F.unix_micros(c)
            elif isinstance(kind, T.DateType):
                c = -F.unix_date(c)
            elif isinstance(kind, T.NumericType):
                c = -c
            else:
                raise TypeError(f"{k.column}: a descending {kind.simpleString()} can't be packed; use a window method")
        parts.append(c.alias(f"k{i}"))
    return F.struct(*parts, *[F.col(c).alias(f"id{i}") for i, c in enumerate(listed(id))])
