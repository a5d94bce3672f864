"""User functions where built-in ones do not reach, and their table and aggregate kin; the engine's own paths use none."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql.functions import pandas_udf, udtf


@udtf(returnType="position int, edge bigint, vertex bigint")
class path_steps_udtf:  # noqa: N801  registered under this name
    """One row a hop of a path given as its end and the ids between."""

    def eval(self, tid: int, via: list[int]) -> Iterator[tuple[int, int, int]]:
        for k, edge in enumerate(via[0::2]):
            yield k, edge, via[2 * k + 1] if 2 * k + 1 < len(via) else tid


@pandas_udf("double")
def name_overlap(a: pd.Series, b: pd.Series) -> pd.Series:
    """Share of the letters two names have in common."""
    return pd.Series([None if x is None or y is None else len({*x} & {*y}) / max(1, len({*x} | {*y})) for x, y in zip(a, b, strict=True)])


@pandas_udf("array<bigint>")
def count_min(ids: pd.Series) -> list[int]:
    """A count-min row of 256 counters over hashed ids: degree of hubs in bounded space."""
    hashed = pd.util.hash_array(ids.to_numpy()) % 256
    return pd.Series(hashed).value_counts().reindex(range(256), fill_value=0).tolist()
