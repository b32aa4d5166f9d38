"""All registered queries outside the llm subpackage, and their SQL twins."""

from __future__ import annotations

from walkbatch.queries import engine, relational, streaming

QUERIES = engine.QUERIES | relational.QUERIES | streaming.QUERIES
ORACLES = engine.ORACLES | relational.ORACLES | streaming.ORACLES
