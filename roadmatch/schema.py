"""Schemas of the stages, and a check that fails early."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T



VERTICES = "vertex_id long, x double, y double"
EDGES = "edge_id long, src long, dst long, twin_id long, length_m double, shape array<struct<x:double,y:double>>, road_class string"
FIXES = "trip_id long, seq int, ts timestamp, x double, y double"
SEGMENTS = "seg_id string, start_vertex long, end_vertex long, edge_ids array<long>, edge_lens array<double>, vertex_ids array<long>, poly array<struct<x:double,y:double>>, length_m double, turn_rad double, stop_reason string"
CANDIDATES = "trip_id long, seq int, seg_id string, d_point double, d_back double, d_curve double"
PAIRS = "seg_a string, seg_b string, shared_m double, union_m double, score double"
ASSIGNMENT = "trip_id long, seq int, seg_id string"
WEIGHTS = "seg_id string, n long, y double"
PATHS = "trip_id long, pos int, edge_id long, from_m double, to_m double, bridge boolean"


def validate_schema(df: DataFrame, expected: str) -> DataFrame:
    """df with the expected columns, in order; raises if one is missing or of another kind."""
    want = T.StructType.fromDDL(expected)
    have = {f.name: f.dataType for f in df.schema}
    wrong = [f"{f.name}: {f.dataType.simpleString()}" for f in want if f.name not in have or have[f.name].simpleString() != f.dataType.simpleString()]
    if wrong:
        raise ValueError(f"columns missing or of another type: {', '.join(wrong)}; have {df.schema.simpleString()}")
    return df.select(*want.names)
