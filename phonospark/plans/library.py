"""All queries of the library and their SQL by name."""

from __future__ import annotations

from ..streaming import queries as streaming
from ..streaming import sql as streaming_sql
from . import ablation, baselines, baselines_sql, evaluation, evaluation_sql, relational, relational_sql, romanisation, romanisation_sql

QUERIES = {**romanisation.QUERIES, **evaluation.QUERIES, **baselines.QUERIES, **ablation.QUERIES, **relational.QUERIES, **streaming.QUERIES}
ORACLE_SQL = {**romanisation_sql.ORACLE_SQL, **evaluation_sql.ORACLE_SQL, **baselines_sql.ORACLE_SQL, **relational_sql.ORACLE_SQL, **streaming_sql.ORACLE_SQL}
