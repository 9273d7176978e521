"""Column expressions on paths (arrays of ascending ranks); all run inside the JVM."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def chunk_key(path: Column | str, n: int) -> Column:
    """Presence bits of the n most frequent items; rank 1 is the highest bit."""
    if not 1 <= n <= 62:
        raise ValueError("a bitmask holds 1 to 62 items")
    top = F.filter(path, lambda r: r <= n)
    return F.aggregate(top, F.lit(0).cast("long"), lambda a, r: a + F.call_function("shiftleft", F.lit(1).cast("long"), F.lit(n) - r))


def chunk_bits(chunk: Column | str, n: int) -> Column:
    return F.lpad(F.conv(F.col(chunk).cast("string") if isinstance(chunk, str) else chunk.cast("string"), 10, 2), n, "0")


def common_prefix(a: Column, b: Column) -> Column:
    """Length of the common prefix of two arrays."""
    differ = F.filter(F.sequence(F.lit(1), F.greatest(F.least(F.size(a), F.size(b)), F.lit(1))), lambda k: ~F.get(a, k - 1).eqNullSafe(F.get(b, k - 1)))
    shorter = F.least(F.size(a), F.size(b))
    return F.when(a.isNull() | b.isNull() | (shorter == 0), F.lit(0)).otherwise(F.coalesce(F.get(differ, F.lit(0)) - 1, shorter))


def prefixes(path: Column | str) -> Column:
    """All non-empty prefixes of a path, shortest first."""
    column = F.col(path) if isinstance(path, str) else path
    return F.when(F.size(column) > 0, F.transform(F.sequence(F.lit(1), F.size(column)), lambda k: F.slice(column, F.lit(1), k))).otherwise(F.array().cast("array<array<int>>"))


def pattern_text(items: Column | str) -> Column:
    return F.array_join(F.array_sort(items), ",")


def register(spark: SparkSession) -> None:
    """The two path functions as SQL functions, inlined by the optimiser."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION chunk_bits(chunk BIGINT, n INT) RETURNS STRING RETURN lpad(conv(cast(chunk AS STRING), 10, 2), n, '0')")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION common_prefix_len(a ARRAY<INT>, b ARRAY<INT>) RETURNS INT RETURN aggregate(zip_with(a, b, (x, y) -> x <=> y), named_struct('n', 0, 'same', true), (s, e) -> named_struct('n', s.n + cast(s.same AND e AS INT), 'same', s.same AND e), s -> s.n)")
