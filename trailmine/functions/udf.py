"""Python functions for SQL and for tests; no hot path uses them."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import functions as F
from pyspark.sql.functions import udtf


def mask_udf(query: tuple[str, ...]):
    """The keyword mask row by row: a twin of the column expression, for tests."""

    @F.udf("long")
    def mask(kws):
        return sum(1 << i for i, q in enumerate(query) if q in (kws or ()))

    return mask


@udtf(returnType="set_key: string, size: int")
class PlaceSubsets:
    """Subsets of a size of an array of places."""

    def eval(self, places: list, size: int):
        for c in combinations(sorted(set(places or ())), size):
            yield "|".join(map(str, c)), size
