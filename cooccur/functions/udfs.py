"""User code where functions don't reach: plug-in tokenisers, a table function, a grouped merge."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf


def tokenizer(fn: Callable[[str], list[str]]):
    """An Arrow-batched column function from a function of one text; a null text has no tokens."""

    @pandas_udf(T.ArrayType(T.StringType()))
    def run(texts: pd.Series) -> pd.Series:
        return texts.map(lambda t: fn(t) if t is not None else [])

    return run


@udtf(returnType=T.StructType().add("w", T.StringType()).add("u", T.StringType()))
class NeighbourPairs:
    """``SELECT * FROM neighbour_pairs(tokens, m)``."""

    def eval(self, tokens: list, m: int) -> Iterator[tuple[str, str]]:
        for i, w in enumerate(tokens or []):
            for j in range(max(0, i - m), min(len(tokens), i + m + 1)):
                if j != i:
                    yield w, tokens[j]


@pandas_udf(T.MapType(T.StringType(), T.LongType()))
def merge_maps(stripes: pd.Series) -> dict:
    """Grouped aggregate: the element-wise sum of maps.  It has no partial phase; prefer ``stripes.merge``."""
    out: dict[str, int] = {}
    for h in stripes:
        for u, c in dict(h or {}).items():
            out[u] = out.get(u, 0) + c
    return out
