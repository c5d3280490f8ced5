"""Direction-free path queries over forests of ordered labelled trees, on Spark."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from treepaths.lang import PathSyntaxError, parse
from treepaths.plans.interval import evaluate, explain
from treepaths.plans.pairs import evaluate_pairs
from treepaths.plans.schedule import IllegalSchedule, Move, Schedule, Start
from treepaths.sources.store import NodeStore, TagStore

__all__ = ["IllegalSchedule", "Move", "NodeStore", "PathSyntaxError", "Schedule", "Start", "TagStore", "count", "evaluate", "evaluate_pairs", "exists", "explain", "parse"]


def count(store: NodeStore, query: str, by: str = "doc_id", strategy="minimum") -> DataFrame:
    """``(by, cnt)``: answers for each document that has any."""
    return evaluate(store, query, strategy).groupBy(by).agg(F.count("*").alias("cnt"))


def exists(store: NodeStore, query: str, by: str = "doc_id", strategy="minimum") -> DataFrame:
    """The documents that have an answer."""
    return evaluate(store, query, strategy).select(by).distinct()
