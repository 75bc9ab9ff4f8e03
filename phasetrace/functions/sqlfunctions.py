"""The digests and the expansion of descriptors as functions of SQL."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf


class ExpandDescriptors:
    """Rows (seq, site) of a folded form given as arrays of depth, reps and site in pre-order; a descriptor's site is null."""

    def eval(self, depth, reps, site):
        from phasetrace.operators.rsd import unfold

        for i, s in enumerate(unfold([(d, r, s) for d, r, s in zip(depth, reps, site)]), 1):
            yield i, s


expand_descriptors = udtf(ExpandDescriptors, returnType="seq: bigint, site: bigint")


def register(spark: SparkSession) -> None:
    """Makes site_digest(text), stack_signature(frames) and expand_descriptors(depth, reps, site) known to a session's SQL."""
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION site_digest(x STRING) RETURNS BIGINT RETURN CAST(conv(substring(md5(CAST(x AS BINARY)), 1, 15), 16, 10) AS BIGINT) & 576460752303423487"
    )
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION path_weight(n BIGINT) RETURNS BIGINT RETURN n % 10 + 1")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION stack_signature(frames ARRAY<STRING>) RETURNS BIGINT RETURN "
        "aggregate(transform(frames, f -> CAST(conv(substring(md5(CAST(f AS BINARY)), 1, 15), 16, 10) AS BIGINT) & 576460752303423487), CAST(0 AS BIGINT), (a, d) -> a ^ d)"
    )
    spark.udtf.register("expand_descriptors", expand_descriptors)
