"""All queries of the library and their twins, by name."""

from __future__ import annotations

from importlib import import_module

MODULES = ("method_queries", "study_queries", "operator_queries", "stream_queries")


def steady(query):
    """The query in a session whose unions claim no partitioning.

    Spark 4.1 lets a join rely on the partitions of a union, which adaptive execution may still coalesce apart from each other;
    now and then such a join fails with unequal numbers of partitions. The setting may be changed at any time.
    """

    def run(spark, sf_dir):
        spark.conf.set("spark.sql.unionOutputPartitioning", "false")
        return query(spark, sf_dir)

    return run


def _gathered(kind: str) -> dict:
    out: dict = {}
    for m in MODULES:
        out |= getattr(import_module(f"headmod.plans.{m}"), kind)
    return out


def queries() -> dict:
    return {name: steady(q) for name, q in _gathered("QUERIES").items()}


def oracles() -> dict:
    return _gathered("ORACLES")
