"""All queries outside the training-data operators: name to DataFrame function, and name to DuckDB SQL."""

from proxgraph.plans import measures, relational
from proxgraph.streaming import events

QUERIES: dict = measures.QUERIES | relational.QUERIES | events.QUERIES
ORACLES: dict = measures.ORACLES | relational.ORACLES | events.ORACLES
