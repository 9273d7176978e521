"""Table functions."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql.functions import udtf


@udtf(returnType="pattern: string, k: int")
class expand_patterns:
    """Every combination of a single path's ranks, of up to ``cap`` items; 2^n - 1 rows without a cap."""

    def eval(self, path: list, cap: int):
        for k in range(1, min(cap, len(path)) + 1):
            for chosen in combinations(path, k):
                yield ",".join(map(str, chosen)), k
