"""Named queries over the test tables and the DuckDB SQL that says the same, a module for each section."""

from . import allocation, applications, approximation, costs, joins, live, rates, structures, surrounding, windows, workloads
from .base import ORACLES, QUERIES

__all__ = ["ORACLES", "QUERIES", "allocation", "applications", "approximation", "costs", "joins", "live", "rates", "structures", "surrounding", "windows", "workloads"]
