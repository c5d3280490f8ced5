"""All queries of the path engine, with SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import functions as F

from treepaths import metrics, workloads
from treepaths.lang import parse
from treepaths.functions import udf
from treepaths.operators import relational as ops
from treepaths.operators import trees
from treepaths.plans import interval, local, pairs
from treepaths.plans.schedule import mixed, single
from treepaths.sources import store
from treepaths.streaming import windows
from treepaths.tree import SetEngine  # noqa: F401

MODULES = {"td": "top_down", "bu": "bottom_up", "min": "minimum", "minval": "by_value", "cost": "cost", "adaptive": "adaptive"}
PAGE_RUNS = {"local": "m_{}_local", "succinct": "m_{}_succinct", "binary_td": "m_{}_binary_td", "binary_bu": "m_{}_binary_bu", "binary_min": "m_{}_binary_min", "binary_mixed": "m_{}_binary_mixed", "succinct_min": "m_{}_succinct_min", "nocache": "m_{}_nocache"}


def _pages(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/pages.parquet")


def _method(w, strategy):
    return lambda spark, d: w.shape(interval.evaluate(store.STORES[w.store](spark, d), w.query, strategy))


def _simple(w) -> bool:
    return all(not s.filters for s in parse(w.query))


def _measures() -> dict:
    def selectivity(spark, d):
        s = store.corpus(spark, d)
        hit = interval.evaluate(s, "//document[.//toxic=1]").count()
        return spark.createDataFrame([("document", s.count("document"), hit)], "name string, cnt long, hit long")

    def size(spark, d):
        return store.pages(spark, d).nodes.agg(F.count("*").alias("nodes"), F.max("level").cast("long").alias("depth"))

    def bytes_per_node(spark, d):
        return local.storage_bytes(_pages(spark, d)).agg(*[F.sum(c).alias(c) for c in ("nodes", "pointer_bytes", "succinct_bytes")]).withColumn("ratio", F.col("succinct_bytes") / F.col("pointer_bytes"))

    out = {"c_selectivity": selectivity, "c_size": size, "c_bytes_per_node": bytes_per_node, "op_name_stats": lambda s, d: store.pages(s, d).stats(), "op_succinct_encode": lambda s, d: store.succinct_pages(_pages(s, d))}
    for how in ("top_down", "bottom_up", "minimum"):
        out[f"c_tokens_{how}"] = lambda s, d, how=how: local.costs(_pages(s, d), "//nav//a", how)
    out["c_tokens_nocache"] = lambda s, d: local.costs(_pages(s, d), "//b/ancestor::p", "bottom_up", False)
    out["c_cache_hits"] = lambda s, d: local.costs(_pages(s, d), "//b/ancestor::p", "bottom_up", True)
    return out


MEASURE_SQL = {
    "c_selectivity": "select 'document' as name, (select count(*) from documents) as cnt, (select count(*) from documents where doc_id in (select doc_id from labels where toxic = 1)) as hit",
    "c_size": workloads.TAGS + "select count(*) as nodes, max(level)::bigint as depth from n",
    "op_name_stats": workloads.TAGS + "select name, count(*) as cnt from n group by name",
}


def queries() -> dict:
    out: dict = {}
    for key, w in workloads.W.items():
        for short, name in MODULES.items():
            out[f"m_{key}_{short}"] = _method(w, name)
        n = len(parse(w.query))
        if n > 1:
            out[f"m_{key}_fixed"] = _method(w, single(n - 1, n))
            out[f"m_{key}_mixed"] = _method(w, mixed(n))
        if w.store in ("pages", "corpus", "conv"):
            out[f"m_{key}_pairs"] = lambda s, d, w=w, n=n: w.shape(pairs.evaluate(store.STORES[w.store](s, d), w.query, single(n, n, filters="before") if n < 3 else mixed(n)))
        if w.store == "pages":
            for how, label in PAGE_RUNS.items():
                out[label.format(key)] = lambda s, d, w=w, how=how: local.evaluate_pages(_pages(s, d), w.query, how)
            out[f"b_{key}_builtin"] = lambda s, d, w=w: local.builtin(_pages(s, d), w.query)
            out[f"b_{key}_relational"] = lambda s, d, w=w: local.relational(store.pages(s, d).nodes, w.query).select(F.col("doc_id").alias("page_id"), F.col("node_id").alias("pre"), "name")
            if _simple(w):
                out[f"b_{key}_structural"] = lambda s, d, w=w: local.structural(store.pages(s, d).nodes, w.query).select(F.col("doc_id").alias("page_id"), F.col("node_id").alias("pre"))
                if all(s.axis in ("child", "descendant") for s in parse(w.query)):
                    out[f"b_{key}_forward"] = lambda s, d, w=w: local.evaluate_pages(_pages(s, d), w.query, "forward")
    return out | _measures() | metrics.queries() | ops.queries() | trees.queries() | udf.queries() | windows.queries()


def oracle_sql() -> dict[str, str]:
    out: dict[str, str] = {}
    for key in queries():
        for w_key in sorted(workloads.W, key=len, reverse=True):
            if key[2:].startswith(w_key + "_"):
                sql = workloads.W[w_key].sql
                if key.endswith(("_builtin", "_structural")):
                    sql = sql.replace("select v.page_id, v.pre::bigint as pre, v.name from n v", "select v.page_id, v.pre::bigint as pre from n v")
                out[key] = sql
                break
    return out | MEASURE_SQL | ops.oracle_sql() | trees.oracle_sql() | udf.oracle_sql() | windows.oracle_sql()
