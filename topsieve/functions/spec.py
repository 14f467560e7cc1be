"""Sort specifications, and keys that can be compared in the JVM, in Arrow and in Python alike."""

from __future__ import annotations

from dataclasses import dataclass
from typing import Any

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Column names that the operators use for themselves, beside those of keys.
RESERVED = frozenset({"__kind", "__run", "__n", "__name", "__pid", "__pos", "__rank", "__at", "__first"})
#: Filler values of a key's type, for rows whose key is null or NaN.
_FILL = {T.StringType: "", T.BinaryType: b"", T.BooleanType: False}


@dataclass(frozen=True)
class SortKey:
    """A column name or SQL expression, its direction, and where nulls go (Spark's default: first if ascending, last if descending)."""

    expr: str
    asc: bool = True
    nulls_first: bool | None = None

    @property
    def nulls_lead(self) -> bool:
        return self.asc if self.nulls_first is None else self.nulls_first

    def order(self) -> Column:
        c = F.expr(self.expr)
        if self.asc:
            return c.asc_nulls_first() if self.nulls_lead else c.asc_nulls_last()
        return c.desc_nulls_first() if self.nulls_lead else c.desc_nulls_last()


@dataclass(frozen=True)
class SortSpec:
    """An ordered list of sort keys. Each key becomes two columns: a rank (rising; it puts nulls and NaN in their places) and a value without either."""

    keys: tuple[SortKey, ...]

    @classmethod
    def of(cls, *keys: str | SortKey) -> SortSpec:
        """Strings are "expr", "expr desc", "expr asc nulls last" and so on."""
        return cls(tuple(k if isinstance(k, SortKey) else _parse(k) for k in keys))

    def order(self) -> list[Column]:
        return [k.order() for k in self.keys]

    def columns(self) -> list[str]:
        return [f"__{kind}{i}" for i in range(len(self.keys)) for kind in "rk"]

    def directions(self) -> list[tuple[str, bool]]:
        """(key column, ascending?) in the order of comparison."""
        return [x for i, k in enumerate(self.keys) for x in ((f"__r{i}", True), (f"__k{i}", k.asc))]

    def key_order(self) -> list[Column]:
        return [F.col(c).asc() if asc else F.col(c).desc() for c, asc in self.directions()]

    def with_key(self, df: DataFrame) -> DataFrame:
        """df and its key columns. Maps and variants can't be ordered; names of key columns (__r0, __k0 ...) are reserved."""
        if clash := {c.lower() for c in df.columns} & (set(self.columns()) | RESERVED):
            raise ValueError(f"reserved column names: {sorted(clash)}")
        out = {}
        for i, k in enumerate(self.keys):
            c = F.expr(k.expr)
            kind = df.select(c).schema[0].dataType
            if isinstance(kind, (T.MapType, T.VariantType)):
                raise TypeError(f"{k.expr} can't be ordered")
            lead = F.when(c.isNull(), -2 if k.nulls_lead else 2)
            if isinstance(kind, (T.FloatType, T.DoubleType)):
                lead = lead.when(F.isnan(c), 1 if k.asc else -1)
                fill: Any = F.when(F.isnan(c) | c.isNull(), F.lit(0.0)).otherwise(c + F.lit(0.0)).cast(kind)
            elif isinstance(kind, (T.ArrayType, T.StructType, T.DayTimeIntervalType, T.YearMonthIntervalType)):
                fill = c
            elif isinstance(kind, (T.DateType, T.TimestampType, T.TimestampNTZType)):
                fill = F.coalesce(_number(k.expr, kind), F.lit(0).cast("long"))
            else:
                fill = F.coalesce(c, F.lit(_FILL.get(type(kind), 0)).cast(kind))
            out[f"__r{i}"], out[f"__k{i}"] = lead.otherwise(0).cast("byte"), fill
        return df.withColumns(out)

    def bound(self, key: tuple) -> Bound:
        return Bound(key, tuple(asc for _, asc in self.directions()))

    def not_after(self, key: tuple) -> Column:
        """Rows whose key columns are at or before `key` in query order."""
        parts = list(zip(self.directions(), key, strict=True))
        (col, asc), v = parts[-1]
        keep = F.col(col) <= F.lit(v) if asc else F.col(col) >= F.lit(v)
        for (col, asc), v in reversed(parts[:-1]):
            before = F.col(col) < F.lit(v) if asc else F.col(col) > F.lit(v)
            keep = before | ((F.col(col) == F.lit(v)) & keep)
        return keep

    def raw_not_after(self, key: tuple, df: DataFrame) -> Column:
        """A weaker condition on df's leading raw column alone, which reaches the Parquet scan. Keeps nulls and NaN wherever they may lead."""
        k, rank, v = self.keys[0], key[0], key[1]
        c = F.expr(k.expr)
        if rank != 0:
            return F.lit(True)
        bound = _literal(v, df.select(c).schema[0].dataType)
        keep = c <= bound if k.asc else c >= bound  # Spark's NaN is above all numbers, as wanted for either direction
        return keep | c.isNull() if k.nulls_lead else keep

    def arrow_not_after(self, table: pa.Table | pa.RecordBatch, key: tuple) -> pa.Array:
        parts = list(zip(self.directions(), key, strict=True))
        keep = None
        for (col, asc), v in reversed(parts):
            c = table.column(col)
            s = pa.scalar(v, c.type)
            if keep is None:
                keep = pc.less_equal(c, s) if asc else pc.greater_equal(c, s)
            else:
                keep = pc.or_(pc.less(c, s) if asc else pc.greater(c, s), pc.and_(pc.equal(c, s), keep))
        return keep

    def arrow_sort(self, table: pa.Table) -> pa.Table:
        return table.take(pc.sort_indices(table, [(c, "ascending" if asc else "descending") for c, asc in self.directions()]))

    def key_at(self, table: pa.Table, i: int) -> tuple:
        return tuple(table.column(c)[i].as_py() for c, _ in self.directions())


def _number(expr: str, kind: T.DataType) -> Column:
    """Times as whole numbers: days or microseconds since 1970."""
    if isinstance(kind, T.DateType):
        return F.unix_date(F.expr(expr)).cast("long")
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(F.expr(expr))
    return F.expr(f"timestampdiff(MICROSECOND, timestamp_ntz'1970-01-01 00:00:00', {expr})")


def _literal(v, kind: T.DataType) -> Column:
    """The inverse of _number(), foldable."""
    if isinstance(kind, T.DateType):
        return F.date_from_unix_date(F.lit(v).cast("int"))
    if isinstance(kind, T.TimestampType):
        return F.timestamp_micros(F.lit(v))
    if isinstance(kind, T.TimestampNTZType):
        return F.expr(f"timestampadd(MICROSECOND, {v}L, timestamp_ntz'1970-01-01 00:00:00')")
    return F.lit(v)


def _parse(text: str) -> SortKey:
    words, nulls = text.split(), None
    low = [w.lower() for w in words]
    if len(low) > 2 and low[-2] == "nulls" and low[-1] in ("first", "last"):
        nulls, words, low = low[-1] == "first", words[:-2], low[:-2]
    asc = True
    if len(low) > 1 and low[-1] in ("asc", "desc"):
        asc, words = low[-1] == "asc", words[:-1]
    return SortKey(" ".join(words), asc, nulls)


class Bound:
    """A key in query order: a < b if a comes before b."""

    __slots__ = ("key", "asc")

    def __init__(self, key: tuple, asc: tuple[bool, ...]):
        self.key, self.asc = key, asc

    def __lt__(self, other: Bound) -> bool:
        for a, b, asc in zip(self.key, other.key, self.asc, strict=True):
            if a != b:
                return (a < b) == asc
        return False

    def __eq__(self, other) -> bool:
        return self.key == other.key

    def __le__(self, other: Bound) -> bool:
        return not other < self

    def __hash__(self) -> int:
        return hash(self.key)


@dataclass(frozen=True)
class Budget:
    """Memory of one operator, in rows or bytes."""

    rows: int | None = None
    bytes: int = 1 << 30

    def rows_for(self, row_bytes: float) -> int:
        return self.rows if self.rows is not None else max(1, int(self.bytes / max(row_bytes, 1)))


@dataclass(frozen=True)
class FunctionalDependency:
    """The left columns determine the right ones."""

    left: frozenset[str]
    right: frozenset[str]

    @classmethod
    def of(cls, left: str, right: str) -> FunctionalDependency:
        return cls(frozenset(left.split()), frozenset(right.split()))


def reduce_order(by: SortSpec, dependencies: list[FunctionalDependency]) -> SortSpec:
    """Leaves out sort keys that the keys before them determine, as well as repeated ones."""
    known: set[str] = set()
    kept = []
    for k in by.keys:
        closure = set(known)
        while more := [d for d in dependencies if d.left <= closure and not d.right <= closure]:
            for d in more:
                closure |= d.right
        if k.expr not in closure:
            kept.append(k)
            known.add(k.expr)
    return SortSpec(tuple(kept))
