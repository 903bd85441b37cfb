"""Sliding-window stream joins on Spark: exact and approximate joins, a unit-time cost model, planning and allocation."""
