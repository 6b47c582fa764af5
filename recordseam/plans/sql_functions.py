"""The methods as SQL functions: register once, then use them in any query."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.functions import udf, udtf
from pyspark.sql.types import DoubleType, IntegerType, StringType, StructField, StructType

from recordseam.functions import sequences
from recordseam.options import MinerOptions


@udtf(returnType=StructType([StructField(c, StringType() if c == "pattern" else DoubleType() if c == "valid_rate" else IntegerType()) for c in ("region_id", "pattern", "start_pos", "end_pos", "n_records", "valid_rate")]))
class MineRegions:
    """mine_regions(html): a row per data region of a page."""

    def eval(self, html: str) -> Iterator[tuple]:
        from recordseam.plans.pipeline import region_rows

        for _, n, pattern, _, start, end, size, rate, _ in region_rows(0, html, MinerOptions()):
            yield n, ",".join(map(str, pattern)), start, end, size, rate


def register(spark: SparkSession) -> None:
    """mine_regions (table function), usability, pattern_similarity and valid_rate (scalar functions)."""
    spark.udtf.register("mine_regions", MineRegions)
    spark.udf.register("usability", udf(lambda gap, ids: float(sequences.usability(gap or [], ids or [])), "double", useArrow=True))
    spark.udf.register("pattern_similarity", udf(lambda a, b: float(sequences.pattern_similarity(a, b)) if a else None, "double", useArrow=True))
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION valid_rate(matches BIGINT, gaps BIGINT) RETURNS DOUBLE RETURN try_divide(matches, matches + gaps)")
