"""Evaluation: reach sets, lazy view-first evaluation, unrolled and recursive plans, conjunctive queries with a cache."""
