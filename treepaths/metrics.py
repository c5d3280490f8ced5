"""Measures of the experiments: times, averages, ratios, split times, and how work grows with document size."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import median

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from treepaths.lang import parse
from treepaths.plans import interval, local
from treepaths.sources import store
from treepaths.tree import TokenEngine, shred_html


def drained(df: DataFrame) -> None:
    """Run a plan to its last row without keeping any."""
    df.write.format("noop").mode("overwrite").save()


def seconds(run: Callable[[], object], repeat: int = 3) -> float:
    """The median time of some runs."""
    took = []
    for _ in range(repeat):
        began = time.perf_counter()
        run()
        took.append(time.perf_counter() - began)
    return median(took)


def average(times: dict[str, float]) -> float:
    return sum(times.values()) / max(1, len(times))


def ratios(times: dict[str, dict[str, float]], base: str) -> dict[str, dict[str, float]]:
    """For each query, each way's time over that of ``base``."""
    return {q: {w: round(t / max(1e-9, ways[base]), 2) for w, t in ways.items() if w != base} for q, ways in times.items()}


def fit(sizes: list[float], times: list[float]) -> dict[str, float]:
    """Least-squares line of time over size, and the share of the variance that it explains."""
    slope, base = np.polyfit(sizes, times, 1)
    rest = np.array(times) - (slope * np.array(sizes) + base)
    spread = ((np.array(times) - np.mean(times)) ** 2).sum()
    return {"slope": float(slope), "base": float(base), "r2": float(1 - (rest**2).sum() / spread) if spread else 1.0}


def split_time(spark: SparkSession, sf_dir: str, query: str, strategy: str = "minimum") -> dict[str, float]:
    """Seconds to translate a query, to shred the pages, and to run it on them: what the outside store is charged with."""
    began = time.perf_counter()
    steps = parse(query)
    nodes = store.TagStore(store.materialise(store.shred_pages(spark.read.parquet(f"{sf_dir}/pages.parquet")), "charged-nodes"))
    shredded = time.perf_counter()
    df = interval.evaluate(nodes, query, strategy)
    planned = time.perf_counter()
    drained(df)
    return {"translate": planned - shredded, "shred": shredded - began, "query": time.perf_counter() - planned, "steps": float(len(steps))}


def work(pages: DataFrame, query: str, strategy: str) -> DataFrame:
    """``(nodes, moves)`` of every page: its size, and the primitive moves that the token engine fires on it."""
    steps = parse(query)

    def run(batches):
        for batch in batches:
            rows = []
            for html in batch.column("html").to_pylist():
                t = shred_html(html or "")
                engine = TokenEngine(t)
                engine.run(steps, strategy)
                rows.append((len(t.names), engine.cost["moves_fired"]))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], ["nodes", "moves"])

    return pages.select("html").mapInArrow(run, "nodes long, moves long")


def scaling(pages: DataFrame, query: str) -> DataFrame:
    """How moves grow with a document's nodes, by module: slope and share of the variance that the line explains."""
    out = None
    for strategy in ("top_down", "bottom_up", "minimum"):
        line = work(pages, query, strategy).agg(F.lit(strategy).alias("module"), F.regr_slope("moves", "nodes").alias("slope"), F.regr_r2("moves", "nodes").alias("r2"), F.sum("moves").alias("moves"))
        out = line if out is None else out.union(line)
    return out


def queries() -> dict:
    def pages(spark, d):
        return spark.read.parquet(f"{d}/pages.parquet")

    def split(spark, d):
        return spark.createDataFrame([(k, v) for k, v in split_time(spark, d, "//nav//a").items()], "part string, seconds double")

    def averages(spark, d):
        html = pages(spark, d)
        times = {w: seconds(lambda w=w: drained(local.evaluate_pages(html, "//nav//a", w)), 1) for w in ("binary_td", "binary_bu", "binary_min", "local")}
        return spark.createDataFrame([*times.items(), ("average", average(times))], "way string, seconds double")

    return {"c_scaling": lambda s, d: scaling(pages(s, d), "//nav//a"), "c_split_time": split, "c_average": averages}
