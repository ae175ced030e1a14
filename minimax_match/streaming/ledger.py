"""A running ledger of provider capacity over a stream of requests."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

GRANT = "p_id bigint, request bigint, asked bigint, given bigint, free bigint"


def grant_requests(requests: DataFrame) -> DataFrame:
    """Grants (p_id, request, asked, given, free) for a stream of (p_id, request, w, room).

    A provider starts with the room of its first request and gives each request, in the order of its number
    within a batch, what is left; what it holds survives restarts in the state store.
    """

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        rows = pd.concat(list(batches)).sort_values("request")
        free = state.get[0] if state.exists else int(rows["room"].iloc[0])
        out = []
        for request, asked in zip(rows["request"].tolist(), rows["w"].tolist()):
            given = min(asked, free)
            free -= given
            out.append((key[0], request, asked, given, free))
        state.update((free,))
        yield pd.DataFrame(out, columns=["p_id", "request", "asked", "given", "free"])

    return requests.groupBy("p_id").applyInPandasWithState(run, GRANT, "free bigint", "append", GroupStateTimeout.NoTimeout)
