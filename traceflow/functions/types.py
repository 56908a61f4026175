"""Record types: inheritance, bit fields, scattered bits, enumerations, and an open registry of extension types with their operators."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class BitField:
    """`width` bits of integer column `base`, the lowest at `offset`."""

    name: str
    base: str
    offset: int
    width: int

    def sql(self) -> str:
        return f"(shiftright(`{self.base}`, {self.offset}) & {(1 << self.width) - 1})"

    def column(self) -> Column:
        return F.expr(self.sql())


@dataclass(frozen=True)
class ScatteredBits:
    """Bits of several integer columns put side by side, the most significant part first: (column, offset, width)."""

    name: str
    parts: tuple[tuple[str, int, int], ...]

    def sql(self) -> str:
        out = ""
        for base, offset, width in self.parts:
            bits = BitField("", base, offset, width).sql()
            out = f"(shiftleft({out}, {width}) | {bits})" if out else bits
        return out

    def column(self) -> Column:
        return F.expr(self.sql())


@dataclass(frozen=True)
class EnumType:
    """Named values of a coded field; a label in a query is folded to its code."""

    name: str
    codes: tuple[tuple[str, int], ...]

    def code(self, label: str) -> int:
        return dict(self.codes)[label]

    def encode(self, label: Column) -> Column:
        return F.create_map(*[F.lit(x) for kv in self.codes for x in kv])[label]

    def decode(self, code: Column) -> Column:
        return F.create_map(*[F.lit(x) for label, c in self.codes for x in (c, label)])[code]


@dataclass(frozen=True)
class RecordType:
    """Fields (name, type), derived fields, and for a child type the condition under which a parent record is one."""

    name: str
    fields: tuple[tuple[str, str], ...]
    parent: RecordType | None = None
    when: str | None = None
    derived: tuple[BitField | ScatteredBits, ...] = ()
    computed: tuple[tuple[str, str], ...] = ()

    def all_fields(self) -> tuple[tuple[str, str], ...]:
        return (*(self.parent.all_fields() if self.parent else ()), *self.fields)

    def is_a(self, other: RecordType) -> bool:
        return self == other or (self.parent is not None and self.parent.is_a(other))

    def view(self, df: DataFrame) -> DataFrame:
        """A record of the parent (or raw) type as one of this type: discriminator first, then its own fields."""
        if self.parent is not None:
            df = self.parent.view(df)
        if self.when:
            df = df.where(self.when)
        if self.derived:
            df = df.selectExpr("*", *[f"{d.sql()} AS `{d.name}`" for d in self.derived])
        for name, expression in self.computed:
            df = df.withColumn(name, F.expr(expression))
        return df


@dataclass
class ExtensionType:
    name: str
    spark: str
    operators: dict[str, Callable[..., Column]] = field(default_factory=dict)
    codecs: dict[str, tuple[Callable[[Column], Column], Callable[[Column], Column]]] = field(default_factory=dict)


_types: dict[str, ExtensionType] = {}


def register_type(t: ExtensionType) -> ExtensionType:
    """Operators may carry the same name in several types; the field's type picks one."""
    _types[t.name] = t
    return t


def operator(type_name: str, op: str) -> Callable[..., Column]:
    return _types[type_name].operators[op]


def codec(type_name: str, form: str) -> tuple[Callable[[Column], Column], Callable[[Column], Column]]:
    return _types[type_name].codecs[form]


register_type(
    ExtensionType(
        "micros_clock",
        "bigint",
        {
            "eq": lambda a, b: a == b,
            "lt": lambda a, b: a < b,
            "lte": lambda a, b: a <= b,
            "gt": lambda a, b: a > b,
            "interval": lambda a, micros: F.floor(a / F.lit(micros)),
            "diff": lambda a, b: a - b,
        },
        {  # (encode, decode)
            "text": (lambda c: c.cast("string"), lambda c: c.cast("bigint")),
            "network": (lambda c: F.unhex(F.lpad(F.hex(c), 16, "0")), lambda c: F.conv(F.hex(c), 16, -10).cast("bigint")),
            "host": (lambda c: F.unhex(_swap(F.lpad(F.hex(c), 16, "0"))), lambda c: F.conv(_swap(F.hex(c)), 16, -10).cast("bigint")),
        },
    )
)


def _swap(hexed: Column) -> Column:
    return F.concat(*[F.substring(hexed, 15 - 2 * k, 2) for k in range(8)])
