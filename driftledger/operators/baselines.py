"""What other schemes would send, ship and store: each a row (scheme, lan_bytes, wan_bytes, stored_bytes, hooks, total).

``writes``: (vm, seq, n_bytes, writes), one row for each version with the number of times it
was written. ``fps``: its blocks. A row's columns are expressions over the few sums it
needs, so each scheme reads no more than it must; ``total`` are the bytes of all writes,
which savings refer to.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from driftledger.operators import metrics

#: Scheme: (LAN, WAN, stored, hooks) as names of sums.
SCHEMES = {
    "forward": ("total", "total", "total", "hooks"),
    "backup_dedup": ("total", "total", "once", "hooks"),
    "network": ("total", "once", "once", "none"),
    "storage": ("total", "once", "once", "hooks"),
    "whole_file": ("whole", "whole", "whole", "files"),
    "intra_host": ("per_host", "per_host", "per_host", "files"),
    "two_round": ("once", "once", "once", "files"),
}


def _sum(name: str, writes: DataFrame, fps: DataFrame, whole: DataFrame) -> DataFrame:
    """One row with one of the sums that schemes are made of."""
    if name in ("once", "per_host"):
        keys = ["digest"] if name == "once" else ["vm", "digest"]
        return fps.groupBy(*keys).agg(F.first("len").alias("len")).agg(F.coalesce(F.sum("len"), F.lit(0)).alias(name))
    if name == "whole":
        return whole.groupBy("digest").agg(F.first("len").alias("len")).agg(F.coalesce(F.sum("len"), F.lit(0)).alias(name))
    return writes.agg(F.coalesce(F.sum("writes"), F.lit(0)).alias("hooks") if name == "hooks" else F.count(F.lit(1)).alias("files"))


def compare(schemes: list[str], writes: DataFrame, fps: DataFrame, whole: DataFrame) -> DataFrame:
    """Rows of the given schemes; ``whole`` holds the whole files as blocks."""
    needed = {c for s in schemes for c in SCHEMES[s]} - {"total", "none"}
    total = writes.agg(F.coalesce(F.sum(F.col("n_bytes") * F.col("writes")), F.lit(0)).alias("total"))
    one = reduce(lambda a, b: a.crossJoin(b), (_sum(n, writes, fps, whole) for n in sorted(needed)), total).withColumn("none", F.lit(0).cast("long"))
    cells = [F.struct(F.lit(s).alias("scheme"), *(F.col(c).alias(a) for c, a in zip(SCHEMES[s], ("lan_bytes", "wan_bytes", "stored_bytes", "hooks")))) for s in schemes]
    out = one.select(F.explode(F.array(*cells)).alias("x"), "total").select("x.*", "total")
    return out.select("scheme", "lan_bytes", "wan_bytes", "stored_bytes", "hooks", metrics.milli(F.col("total") - F.col("lan_bytes"), F.col("total")).alias("saving_milli"))
