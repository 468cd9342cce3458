"""Every query of the engine, and the DuckDB SQL that must give the same rows."""

from __future__ import annotations

from linkage_engine.catalogues import hierarchy, operators, streams, trees

QUERIES: dict = {}
ORACLES: dict = {}
for _part in (trees, hierarchy, operators, streams):
    QUERIES |= _part.QUERIES
    ORACLES |= _part.ORACLES
