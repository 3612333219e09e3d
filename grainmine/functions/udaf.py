"""A grouped aggregate for convenience: does a typed pattern occur in a group?  For groups that fit a task: buckets of a sequence, as ``by_bucket`` makes them, rather than whole sequences."""

from __future__ import annotations

from collections.abc import Mapping

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

from grainmine.plans.automaton import Event, of_skeleton, relabel, run
from grainmine.plans.skeleton import Skeleton


def occurs(skeleton: Skeleton, types: Mapping) -> Column:
    """Aggregate over event_id, ts, etype and the tick columns of the skeleton's granularities."""
    aut = relabel(of_skeleton(skeleton), types)
    grans = skeleton.grans()

    def kernel(event_id: pd.Series, ts: pd.Series, etype: pd.Series, *ticks: pd.Series) -> bool:
        whole = [None if pd.isna(v) else int(v) for t in ticks for v in t]
        n = len(event_id)
        rows = [Event(int(i), t, e, tuple((g, whole[k * n + j]) for k, g in enumerate(grans))) for j, (i, t, e) in enumerate(zip(event_id, ts, etype, strict=True))]
        return bool(run(aut, sorted(rows, key=lambda e: (e.ts, e.event_id))))

    names = ["event_id", "ts", "etype", *("k_" + g.replace("-", "") for g in grans)]
    # hints by hand: the number of tick columns depends on the skeleton
    kernel.__annotations__ = {"event_id": pd.Series, "ts": pd.Series, "etype": pd.Series, "return": bool}
    return pandas_udf(kernel, "boolean", F.PandasUDFType.GROUPED_AGG)(*names)
