"""All registered queries of the conflation engine and their SQL."""

from __future__ import annotations

from conflate.plans import geometry, matching, media

QUERIES = matching.Q | geometry.Q | media.Q
SQL = matching.SQL | geometry.SQL | media.SQL
