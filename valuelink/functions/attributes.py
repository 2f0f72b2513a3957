"""Attributes of a catalog and the canonical form in which their values are compared.

A value is (family, number, string): families never meet, whole numbers, dates and times compare as longs,
everything else as strings. Strings over 64 bytes are represented by a 128-bit digest. No value is rounded: in
numeric mode a number is a long if it is whole and fits, else the shortest text of the double that it equals, else its own
decimal digits.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import types as T

from valuelink.sources.catalog import Catalog

INLINE_BYTES = 64
#: Families whose values are longs.
WHOLE = ("int", "boolean", "timestamp", "date")


@dataclass(frozen=True)
class Attribute:
    id: int
    source: str
    table: str
    column: str
    family: str
    value: str
    nested: bool = False
    kind: str = ""
    scale: int = 0
    signed_zero: bool = False

    @property
    def name(self) -> str:
        return f"{self.table}.{self.column}"

    def keys(self) -> tuple[str, str]:
        """SQL of the number part and of the string part."""
        v, none = self.value, "cast(null as {})"
        if self.family in ("int", "boolean"):
            return f"cast({v} as bigint)", none.format("string")
        if self.family == "timestamp":
            return f"unix_micros(cast({v} as timestamp))", none.format("string")
        if self.family == "date":
            return f"cast(unix_date({v}) as bigint)", none.format("string")
        if self.family == "double":
            return none.format("bigint"), f"cast({self.real()} as string)"
        if self.family == "decimal":
            return none.format("bigint"), f"cast(cast({v} as decimal(38,10)) as string)" if self.scale <= 10 else f"cast({v} as string)"
        if self.family == "number":
            return self._number()
        s = f"cast({v} as string)"
        return none.format("bigint"), f"if(octet_length({s}) <= {INLINE_BYTES}, {s}, concat('digest of ', md5({s})))"

    def real(self) -> str:
        """SQL of a double, of one zero unless ``signed_zero``; doubles that a grouping holds equal have one text, and others differ."""
        return f"cast({self.value} as double)" if self.signed_zero else f"if({self.value} = 0, 0D, cast({self.value} as double))"

    def _number(self) -> tuple[str, str]:
        """By kind of column: "int", "double", "decimal", or "string" whose values read as numbers.

        Decimals and texts of up to 16 characters are told apart by the double that they read as; longer ones keep their digits.
        """
        v = self.value
        if self.kind == "int":
            return f"cast({v} as bigint)", "cast(null as string)"
        digits = {"double": "''", "decimal": rf"regexp_replace(cast({v} as string), r'\.?0+$', '')", "string": f"trim({v})"}[self.kind]
        d = f"cast({v} as double)" if self.kind == "double" else f"try_cast({digits} as double)"
        short = "true" if self.kind == "double" else f"length({digits}) <= 16"
        whole = f"({short} and abs({d}) < 9.2e18D and {d} % 1 = 0)"
        number = f"if({whole}, cast({d} as bigint), null)"
        if self.kind == "string":
            number = f"coalesce(try_cast({digits} as bigint), {number})"
        if self.kind == "decimal":
            number = f"if({v} % 1 = 0, try_cast({v} as bigint), null)"
        return number, f"if({number} is not null, null, if({short}, cast({d} as string), {digits}))"


def family_of(kind: T.DataType, mode: str = "typed") -> str | None:
    """None for types that are not compared (maps, structs, binary, intervals)."""
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType, T.LongType)):
        typed = "int"
    elif isinstance(kind, (T.FloatType, T.DoubleType)):
        typed = "double"
    elif isinstance(kind, T.DecimalType):
        typed = "decimal"
    elif isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        typed = "timestamp"
    elif isinstance(kind, T.DateType):
        typed = "date"
    elif isinstance(kind, T.BooleanType):
        typed = "boolean"
    elif isinstance(kind, T.StringType):
        typed = "string"
    else:
        return None
    if mode == "numeric":
        return "number" if typed in ("int", "double", "decimal") else typed
    if mode == "text":
        return "string" if typed in ("int", "string", "boolean", "date") else typed
    return typed


def attribute_registry(cat: Catalog, mode: str = "typed", explode_nested: bool = False, columns: list[str] | None = None, numeric_strings: list[str] = (), signed_zero: bool = False) -> list[Attribute]:
    """Comparable attributes in a fixed order. ``columns`` keeps only the named table.column ones;
    ``numeric_strings`` (table.column) are read as numbers in numeric mode; ``explode_nested`` adds
    array elements as a virtual attribute column[*]; ``signed_zero`` tells -0.0 from 0.0 in doubles, as their texts do."""
    out: list[Attribute] = []
    for table, df in cat.tables.items():
        for f in df.schema.fields:
            name = f"{table}.{f.name}"
            if columns is not None and name not in columns:
                continue
            family, value, column, nested = family_of(f.dataType, mode), f"`{f.name}`", f.name, False
            if isinstance(f.dataType, T.ArrayType) and explode_nested:
                family, column, nested = family_of(f.dataType.elementType, mode), f"{f.name}[*]", True
            if mode == "numeric" and name in numeric_strings:
                family, value = "number", f"if(try_cast({value} as double) is null, null, {value})"
            if family:
                own = f.dataType.elementType if nested else f.dataType
                out.append(Attribute(len(out), cat.source_of.get(table, ""), table, column, family, value, nested, family_of(own) or "", getattr(own, "scale", 0), signed_zero))
    return out
