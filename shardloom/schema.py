"""Schemas of the tables that methods exchange, and a check at their boundary."""

from __future__ import annotations

from pyspark.sql import DataFrame

EDGES = "src long, dst long"
SHARD_MAP = "node long, shard int"
BOUNDS = "shard int, lo long, hi long"
BALLOTS = "node long, shard int, votes long"
WISHES = "node long, i int, j int, gain long"
QUEUE_HIST = "i int, j int, gain double, cnt long"
FLOWS = "i int, j int, x long"
THRESHOLDS = "i int, j int, cut_gain double, ties long"
CITIES = "city int, country int, region int, pop long, avg_deg double, lat double, lon double, cost double"
CITY_MAP = "city int, shard int, frac double, cum_lo double, cum_hi double"
QUERIES = "query_id long, ts timestamp, node long"
HISTORY = "round int, wanting long, moved long, predicted double, realised long, locality double, violations long"


def require(df: DataFrame, schema: str) -> DataFrame:
    """df with the columns of the schema, cast to its types; fails if one is missing."""
    fields = [x.strip().split(" ") for x in schema.split(",")]
    missing = [n for n, _ in fields if n not in df.columns]
    if missing:
        raise ValueError(f"missing columns {missing} in {df.columns}")
    return df.select(*[df[n].cast(t).alias(n) for n, t in fields])
