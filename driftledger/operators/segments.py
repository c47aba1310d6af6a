"""Files larger than a task: segments with overlap are cut apart and joined again."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftledger.operators import chunking


def segments(files: DataFrame, size: int, window: int) -> DataFrame:
    """Rows (seq, base, part, n): ``part`` starts window - 1 bytes before ``base``, but at the file's start."""
    n = F.octet_length("content").cast("long")
    rows = files.where(n > 0).select("seq", "content", n.alias("n"), F.explode(F.sequence(F.lit(0).cast("long"), n - 1, F.lit(size).cast("long"))).alias("base"))
    lead = F.least(F.col("base"), F.lit(window - 1).cast("long"))
    return rows.select("seq", "base", "n", lead.alias("lead"), F.substring(F.col("content"), (F.col("base") - lead + 1).cast("int"), (lead + size).cast("int")).alias("part"))


def read_segments(files: DataFrame, size: int, profile: chunking.Profile = chunking.TEST) -> DataFrame:
    """Blocks (seq, off, len) of files cut by segment: natural cuts are local, the cap is applied to the small table of cuts."""

    def run(frames):
        lookup = chunking._lookup(profile)
        for frame in frames:
            seqs, cuts = [], []
            for seq, base, n, lead, part in zip(frame["seq"], frame["base"], frame["n"], frame["lead"], frame["part"]):
                found = chunking.natural_cuts(np.frombuffer(part, np.uint8), profile, lookup) + (base - lead)
                found = found[(found > base) | (base == 0)]
                found = found[found < n]
                if base + size >= n:
                    found = np.append(found, n)
                seqs.append(np.full(len(found), seq))
                cuts.append(found)
            yield pd.DataFrame({"seq": np.concatenate(seqs), "cut": np.concatenate(cuts)}).astype("int64") if seqs else pd.DataFrame({"seq": [], "cut": []}).astype("int64")

    cut = segments(files, size, profile.window).mapInPandas(run, "seq long, cut long").distinct()
    return chunking.enforce_max(cut, ["seq"], profile.max_len).select("seq", "off", "len")
