"""Feature vectors: bit i says that a row satisfies feature i.  Up to 62 features are one 64-bit integer; more are an
array of such words, and everything downstream (reduction, clustering, catalog, skip check) takes either form."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD_BITS = 62


def vector_sql(filters: list[str]) -> str:
    """SQL text of the vector; a filter that is NULL counts as not satisfied.  Valid in Spark and in DuckDB."""
    return " + ".join(f"CASE WHEN coalesce(({f}), false) THEN {1 << i} ELSE 0 END" for i, f in enumerate(filters)) or "0"


def bits(filters: list[str]) -> Column:
    """One codegen projection: the OR of shifted booleans."""
    out = F.lit(0).cast("long")
    for i, f in enumerate(filters):
        bit = F.coalesce(F.expr(f"({f})"), F.lit(False)).cast("long")
        out = out.bitwiseOR(F.shiftleft(bit, i))
    return out


def word_columns(filters: list[str]) -> list[Column]:
    """The words of the vector, one column each; a single 0 where there are no filters."""
    return [bits(filters[i : i + WORD_BITS]) for i in range(0, len(filters), WORD_BITS)] or [F.lit(0).cast("long")]


def with_vector(df: DataFrame, filters: list[str], name: str = "fv") -> DataFrame:
    """Augmentation: all filters of a row in one narrow pass."""
    found = word_columns(filters)
    return df.withColumn(name, found[0] if len(found) == 1 else F.array(*found))


def count_vectors(df: DataFrame, keys: tuple[str, ...] = ("part_key",), name: str = "fv") -> DataFrame:
    """Reduce: distinct vectors with their number of rows; partial aggregation keeps the exchange tiny."""
    return df.groupBy(*keys, name).agg(F.count("*").alias("n"))


def n_words(m: int) -> int:
    return max(1, -(-m // WORD_BITS))


def split(v: int, m: int) -> list[int]:
    """A vector's words."""
    return [(v >> (i * WORD_BITS)) & ((1 << WORD_BITS) - 1) for i in range(n_words(m))]


def join(ws) -> int:
    """The vector of its words, or of the one integer that it is."""
    return sum(int(w) << (i * WORD_BITS) for i, w in enumerate(ws)) if hasattr(ws, "__iter__") else int(ws)


def text(v: int, m: int) -> str:
    """Bits in feature order, first feature first."""
    return "".join(str(v >> i & 1) for i in range(m))


def parse(s: str) -> int:
    return sum(1 << i for i, c in enumerate(s) if c == "1")
