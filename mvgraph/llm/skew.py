"""Look-ups by a key that may be hot."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from mvgraph.llm.arrays import partitions

#: Look-up rows that are broadcast, for each shuffle partition at most; the bound holds by counting, whatever the data.
HEAVY = 4


def lookup(rows: DataFrame, facts: DataFrame, keys: list[str], weight: str) -> DataFrame:
    """Left join of rows with facts (unique keys), where ``weight`` counts the rows that a fact will meet.

    A fact that meets more than a 1/(HEAVY * partitions) part of all is heavy. There are at most HEAVY * partitions
    of those, so they are broadcast; their rows, which need nothing more, are dealt by a salt instead of the hot key.
    Give ``facts`` with its lineage cut: it is read three times.
    """
    n = partitions(rows.sparkSession)
    total = facts.agg(F.sum(weight)).first()[0] or 0
    limit = max(256, total // (HEAVY * n))
    values = [c for c in facts.columns if c not in (*keys, weight)]
    heavy = facts.where(F.col(weight) > limit).select(*keys, *(F.col(c).alias(f"__h_{c}") for c in values), F.lit(True).alias("__heavy"))
    light = facts.where(F.col(weight) <= limit).select(*keys, *values, F.lit(0).alias("__salt"))
    spread = F.pmod(F.xxhash64(*rows.columns), F.lit(1 << 30)).cast("int") + 1
    met = rows.join(F.broadcast(heavy), keys, "left").withColumn("__salt", F.when(F.col("__heavy"), spread).otherwise(F.lit(0)))
    both = met.join(light.hint("shuffle_hash"), [*keys, "__salt"], "left")
    return both.select(*rows.columns, *(F.coalesce(f"__h_{c}", c).alias(c) for c in values))
