"""Queries of the corpus operators and their SQL twins."""

from __future__ import annotations

from functools import wraps

import corpus_pipeline
from boxmine.llm import queries as q
from boxmine.shipping import ship


def shipped(f):
    @wraps(f)
    def run(spark, sf_dir):
        ship(spark)
        return f(spark, sf_dir)

    return run


def queries() -> dict:
    return {name: shipped(f) for name, f in vars(q).items() if name.startswith("op") and callable(f)} | {"pipeline": corpus_pipeline.run}


def oracle_sql() -> dict:
    return q.SQL | ({"pipeline": corpus_pipeline.ORACLE_SQL} if corpus_pipeline.ORACLE_SQL else {})
