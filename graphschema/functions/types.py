"""A lattice of data types: boolean; int < bigint < decimal < double; date < timestamp; anything else meets in string."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T

NUMBERS = ("int", "bigint", "decimal", "double")
TIMES = ("date", "timestamp")


def name_of(kind: T.DataType) -> str:
    """Lattice name of a Spark type; arrays elementwise; structs and maps are text on export."""
    if isinstance(kind, T.ArrayType):
        return f"array<{name_of(kind.elementType)}>"
    if isinstance(kind, (T.ByteType, T.ShortType, T.IntegerType)):
        return "int"
    if isinstance(kind, T.LongType):
        return "bigint"
    if isinstance(kind, T.DecimalType):
        return "decimal"
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        return "double"
    if isinstance(kind, (T.TimestampType, T.TimestampNTZType)):
        return "timestamp"
    return {T.BooleanType: "boolean", T.DateType: "date"}.get(type(kind), "string")


def lub(a: str | None, b: str | None) -> str | None:
    """Least type that holds values of both; None is the bottom."""
    if a is None or b is None or a == b:
        return a or b
    for chain in (NUMBERS, TIMES):
        if a in chain and b in chain:
            return chain[max(chain.index(a), chain.index(b))]
    if a.startswith("array<") and b.startswith("array<"):
        return f"array<{lub(a[6:-1], b[6:-1])}>"
    return "string"


def lub_all(names: list[str]) -> str | None:
    return reduce(lub, names, None)


def lub_column(names: Column) -> Column:
    """lub_all() of a set of names without arrays, as a column: all equal, or all in one chain, or string."""
    distinct = F.array_distinct(names)

    def chain(kinds: tuple[str, ...]) -> Column:
        best = reduce(lambda out, k: F.when(F.array_contains(distinct, k), F.lit(k)).otherwise(out), kinds, F.lit(None).cast("string"))
        return F.when(F.size(F.array_except(distinct, F.array(*map(F.lit, kinds)))) == 0, best)

    return F.when(F.size(distinct) == 0, F.lit(None).cast("string")).when(F.size(distinct) == 1, F.element_at(distinct, 1)).otherwise(F.coalesce(chain(NUMBERS), chain(TIMES), F.lit("string")))


def json_type(value: Column) -> Column:
    """Lattice name of a JSON scalar given as text."""
    return (
        F.when(value.isNull(), F.lit(None).cast("string"))
        .when(F.lower(value).isin("true", "false"), F.lit("boolean"))
        .when(value.rlike(r"^-?\d{1,9}$"), F.lit("int"))
        .when(value.rlike(r"^-?\d{10,18}$"), F.lit("bigint"))
        .when(value.rlike(r"^-?\d+(\.\d+)?([eE][-+]?\d+)?$"), F.lit("double"))
        .when(value.rlike(r"^\d{4}-\d\d-\d\d$"), F.lit("date"))
        .when(value.rlike(r"^\d{4}-\d\d-\d\d[T ]\d\d:\d\d(:\d\d(\.\d+)?)?"), F.lit("timestamp"))
        .otherwise(F.lit("string"))
    )


def spark_type(name: str) -> T.DataType:
    if name.startswith("array<"):
        return T.ArrayType(spark_type(name[6:-1]))
    return {"boolean": T.BooleanType(), "int": T.IntegerType(), "bigint": T.LongType(), "decimal": T.DecimalType(38, 18), "double": T.DoubleType(), "date": T.DateType(), "timestamp": T.TimestampType()}.get(name, T.StringType())
