"""SQL surface: inlined SQL functions and a table function for blocks."""

from __future__ import annotations

import numpy as np
from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from driftledger.operators import chunking


def register(spark: SparkSession) -> None:
    """Temporary SQL functions; Catalyst inlines their bodies."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION aggregator_of(content BINARY, n INT) RETURNS BIGINT RETURN shiftright(cast(conv(substring(sha2(substring(content, 1, 4096), 256), 1, 8), 16, 10) AS BIGINT) * n, 32)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION saving_milli(dedup_milli BIGINT) RETURNS BIGINT RETURN 1000 - 1000000 div dedup_milli")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION sleep_us(part BIGINT, whole BIGINT) RETURNS BIGINT RETURN 5000000 * part div (whole - part)")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION awake_clock(t BIGINT, wake BIGINT, sleep BIGINT) RETURNS BIGINT RETURN (t div (wake + sleep)) * wake + least(t % (wake + sleep), wake)")


class ContentBlocks:
    """Blocks of one content."""

    def __init__(self):
        self.lookup = chunking._lookup(chunking.TEST)

    def eval(self, content: bytes):
        if content:
            cuts = chunking.bounded(chunking.natural_cuts(np.frombuffer(bytes(content), np.uint8), chunking.TEST, self.lookup), len(content), chunking.TEST.max_len)
            start = 0
            for k, cut in enumerate(cuts.tolist()):
                yield k, start, cut - start
                start = cut


def register_udtf(spark: SparkSession) -> None:
    spark.udtf.register("content_blocks", udtf(ContentBlocks, returnType="blk_no long, off long, len long"))
