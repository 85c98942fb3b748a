"""All registered queries of the library and their DuckDB statements."""

from __future__ import annotations

from geoagg.workloads import ORACLES, QUERIES, comparison, core, experiments, extras, surface, sweeps

__all__ = ["ORACLES", "QUERIES", "comparison", "core", "experiments", "extras", "surface", "sweeps"]
