"""All registered queries of the path engine, and the SQL that checks them."""

from __future__ import annotations

from pathviews.registry import conjunctive, evaluation, language, surroundings, words

QUERIES = language.QUERIES | evaluation.QUERIES | conjunctive.QUERIES | surroundings.QUERIES | words.QUERIES
ORACLE_SQL = language.ORACLE_SQL | evaluation.ORACLE_SQL | conjunctive.ORACLE_SQL | surroundings.ORACLE_SQL | words.ORACLE_SQL
