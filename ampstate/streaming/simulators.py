"""A small circuit simulator for each user of an event stream, its state kept compressed between batches."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from ampstate.codecs import Bound, get
from ampstate.codecs.base import decode_any
from ampstate.operators.gates import Gate
from ampstate.plans.blocks import update_one


def user_states(gates: DataFrame, n: int, delta: float = 0.0) -> DataFrame:
    """user_id, steps, norm2, bytes after each batch from (user_id, ts, event_id, name, target, controls), n at most 10.

    The state of a user is one frame of a block codec, a few kilobytes; gates of a batch are taken in order of time.
    """
    if n > 10:
        raise ValueError("10 qubits at most for each user")

    def step(key: tuple, frames: Iterator[pd.DataFrame], state) -> Iterator[pd.DataFrame]:
        if state.exists:
            payload, steps = state.get
            amp = decode_any(payload).view(np.complex128).copy()
        else:
            amp, steps = np.zeros(1 << n, np.complex128), 0
            amp[0] = 1
        rows = pd.concat(list(frames)).sort_values(["ts", "event_id"])
        for r in rows.itertuples():
            gate = Gate(r.name, int(r.target), tuple(int(c) for c in r.controls))
            update_one(amp, gate, sum(1 << c for c in gate.controls))
            steps += 1
        frame = get("bitplane" if delta else "lossless").encode(amp.view(np.float64), Bound.rel(delta))
        state.update((frame, steps))
        yield pd.DataFrame({"user_id": [key[0]], "steps": [steps], "norm2": [float(np.vdot(amp, amp).real)], "bytes": [len(frame)]})

    rows = gates.select("user_id", "ts", "event_id", F.col("name"), "target", "controls")
    return rows.groupBy("user_id").applyInPandasWithState(step, "user_id long, steps long, norm2 double, bytes long", "payload binary, steps long", "update", GroupStateTimeout.NoTimeout)
