"""A stateful block builder: rows of a series are held until a block is full, then leave as one frame."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from specres.codecs import encode_batch, options_for

OUT = "series_id string, block_no long, pos0 long, codec string, n int, k tinyint, t_min long, t_max long, nulls array<int>, payload binary, crc long"
STATE = "block_no long, pos0 long, t array<long>, v array<long>, gone array<boolean>"


def encode_stream(sdf: DataFrame, n: int = 2048, codec: str = "specres", lateness: str = "10 minutes", k: int = 0) -> DataFrame:
    """Frames of a stream with ``series_id, ts (timestamp), t (long order), v (long)`` and, if series can end, ``ends (boolean)``.

    Within a trigger rows are ordered by t. A full block leaves at once; a short one leaves when the watermark has
    passed the series' last row by ``lateness`` or a row says that the series ends, which has no value itself and
    drops the state. Missing values are kept. Late rows beyond the watermark are dropped by it. State is one open
    block for each series; of a series that only paused its two counters stay.
    """
    import zlib

    options = options_for(codec)
    seconds = pd.Timedelta(lateness).total_seconds()
    # missing values and the end are columns of their own: pandas would turn a long with nulls into a double
    ends = F.coalesce(F.col("ends"), F.lit(False)) if "ends" in sdf.columns else F.lit(False)
    plain = sdf.select("series_id", "ts", "t", F.coalesce("v", F.lit(0).cast("long")).alias("v"), F.col("v").isNull().alias("gone"), ends.alias("ends"))

    def build(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        number, begin, *held = state.get if state.exists else (0, 0, [], [], [])
        times, values, gone = (list(x) for x in held)
        out = []

        def leave(count: int) -> None:
            nonlocal number, begin, times, values, gone
            x = np.array([values[:count]], np.int64)
            missing = np.flatnonzero(gone[:count]).tolist()
            out.append((key[0], number, begin, codec, count, k, min(times[:count]), max(times[:count]), missing, encode_batch(x, options)[0].payload, zlib.crc32(x.tobytes())))
            number, begin, times, values, gone = number + 1, begin + count, times[count:], values[count:], gone[count:]

        paused, ended, latest = state.hasTimedOut, False, None
        if not paused:
            new = pd.concat(list(batches)).sort_values("t", kind="stable")
            latest = int(new["ts"].max().timestamp() * 1000)
            ended = bool(new["ends"].any())
            new = new[~new["ends"]]
            for column, name in ((times, "t"), (values, "v"), (gone, "gone")):
                column += new[name].tolist()
        while len(values) >= n:
            leave(n)
        if (paused or ended) and values:
            leave(len(values))
        if ended:
            state.remove()
        else:
            state.update((number, begin, times, values, gone))
            if latest is not None:
                state.setTimeoutTimestamp(max(latest, state.getCurrentWatermarkMs()) + int(seconds * 1000) + 1)
        yield pd.DataFrame(out, columns=[c.split()[0] for c in OUT.split(", ")])

    grouped = plain.withWatermark("ts", lateness).groupBy("series_id")
    return grouped.applyInPandasWithState(build, OUT, STATE, "append", GroupStateTimeout.EventTimeTimeout)


def stream_tumbling(sdf: DataFrame, at: str, width: str, lateness: str, *aggs, by: tuple[str, ...] = ()) -> DataFrame:
    return sdf.withWatermark(at, lateness).groupBy(*by, F.window(at, width).alias("w")).agg(*aggs)


def stream_sliding(sdf: DataFrame, at: str, width: str, slide: str, lateness: str, *aggs, by: tuple[str, ...] = ()) -> DataFrame:
    return sdf.withWatermark(at, lateness).groupBy(*by, F.window(at, width, slide).alias("w")).agg(*aggs)


def stream_session(sdf: DataFrame, at: str, gap: str, lateness: str, *aggs, by: tuple[str, ...] = ()) -> DataFrame:
    return sdf.withWatermark(at, lateness).groupBy(*by, F.session_window(at, gap).alias("w")).agg(*aggs)
