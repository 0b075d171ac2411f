"""A project's declared model: nested fields with occurrence bounds, kept in the schema itself."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

TYPES = {"string": T.StringType(), "int": T.IntegerType(), "long": T.LongType(), "date": T.DateType(), "price": T.StructType([T.StructField("amount", T.DecimalType(12, 2)), T.StructField("currency", T.StringType())])}


@dataclass(frozen=True)
class Field:
    name: str
    kind: str | tuple[Field, ...] = "string"
    lo: int = 1
    hi: int | None = 1

    def to_struct_field(self) -> T.StructField:
        inner = TYPES[self.kind] if isinstance(self.kind, str) else T.StructType([f.to_struct_field() for f in self.kind])
        many = self.hi is None or self.hi > 1
        meta = {"lo": self.lo} | ({} if self.hi is None else {"hi": self.hi})
        return T.StructField(self.name, T.ArrayType(inner) if many else inner, self.lo == 0 or many, meta)


@dataclass(frozen=True)
class DomainModel:
    fields: tuple[Field, ...]

    def schema(self) -> T.StructType:
        return T.StructType([f.to_struct_field() for f in self.fields])

    def bounds(self) -> dict[str, tuple[int, int | None]]:
        return {f.name: (f.lo, f.hi) for f in self.fields}

    def type_errors(self, raw: DataFrame) -> DataFrame:
        """By simple field, values of a text table that the model's type refuses."""
        checks = []
        for f in self.fields:
            if isinstance(f.kind, str) and f.kind not in ("string", "price"):
                checks.append(F.count_if(F.col(f.name).isNotNull() & F.col(f.name).try_cast(TYPES[f.kind]).isNull()).alias(f.name))
        return raw.agg(*checks)


#: The retail model of the worked example: records of one manufacturer each, with one or more options.
RETAIL = DomainModel((Field("manufacturer"), Field("option", (Field("details"), Field("price", "price"), Field("cpu"), Field("memory")), 1, None)))
