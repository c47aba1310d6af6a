"""Vectorised functions where built-in expressions have no word for the meaning."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pandas as pd
from pyspark.sql.functions import pandas_udf
from pyspark.sql.types import DoubleType, LongType

from driftledger.operators import chunking


#: Bytes taken in at a time: a residue times x^(8 * 512) plus the residue of the next 512 bytes.
_STEP = 512


@pandas_udf(LongType())
def rabin_fingerprint(content: pd.Series) -> pd.Series:
    """Residue of a whole content by the test polynomial.

    The fingerprint is linear, so a stretch of bytes is the XOR of one table entry for each
    byte, looked up at once; the residue so far is moved on by such a table too.
    """
    profile = chunking.TEST
    entries = chunking.tables(replace(profile, window=_STEP + 4))

    def residue(raw: bytes) -> int:
        x = 0
        for at in range(0, len(raw), _STEP):
            piece = np.frombuffer(x.to_bytes(4, "big") + raw[at : at + _STEP], np.uint8)
            x = int(np.bitwise_xor.reduce(entries[np.arange(len(piece) - 1, -1, -1), piece]))
        return x

    return pd.Series([residue(raw or b"") for raw in content], dtype="int64")


@pandas_udf(DoubleType())
def lag_area(ts_us: pd.Series, lag_us: pd.Series) -> float:
    """Time-weighted mean lag of one group: each value holds until the next."""
    order = np.argsort(ts_us.to_numpy(), kind="stable")
    t, v = ts_us.to_numpy()[order].astype(float), lag_us.to_numpy()[order].astype(float)
    span = t[-1] - t[0] if len(t) else 0.0
    return float((np.diff(t) * v[:-1]).sum() / span) if span else float(v.mean() if len(v) else 0.0)
