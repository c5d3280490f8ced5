"""Path queries as functions: Arrow UDFs over html text, table functions, and a DataFrame transform.

``register`` puts ``tp_eval``, ``tp_exists``, ``tp_count``, ``tp_first``, ``tp_shred`` and ``tp_path`` into a session's SQL.
Null html has no answers; a malformed path raises ``PathSyntaxError`` in the task.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import lru_cache

import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, BooleanType, LongType, StringType, StructType

from treepaths.lang import parse
from treepaths.plans import interval
from treepaths.sources import folder, store
from treepaths.tree import SetEngine, shred_html
from treepaths.workloads import TAGS, W

#: Types as objects: workers import this module without a session that could parse a schema string.
ANSWERS = ArrayType(StructType().add("pre", LongType()).add("name", StringType()).add("value", StringType()))
NODES = StructType().add("page_id", LongType()).add("pre", LongType()).add("parent", LongType()).add("level", LongType()).add("name", StringType()).add("value", StringType())
PATHS = StructType().add("page_id", LongType()).add("pre", LongType()).add("name", StringType())

parsed = lru_cache(256)(parse)


def answers(html: str | None, query: str) -> tuple[list[int], object]:
    tree = shred_html(html or "")
    return SetEngine(tree).run(parsed(query)).tolist(), tree


@pandas_udf(ANSWERS)
def tp_eval(html: pd.Series, query: pd.Series) -> pd.Series:
    def one(h, q):
        hits, t = answers(h, q)
        return [{"pre": v, "name": t.names[v], "value": t.value[v]} for v in hits]

    return pd.Series([one(h, q) for h, q in zip(html, query)])


@pandas_udf(BooleanType())
def tp_exists(html: pd.Series, query: pd.Series) -> pd.Series:
    return pd.Series([bool(answers(h, q)[0]) for h, q in zip(html, query)], dtype=bool)


@pandas_udf(LongType())
def tp_count(html: pd.Series, query: pd.Series) -> pd.Series:
    return pd.Series([len(answers(h, q)[0]) for h, q in zip(html, query)], dtype="int64")


@pandas_udf(LongType())
def tp_first(html: pd.Series, query: pd.Series) -> pd.Series:
    return pd.Series([min(answers(h, q)[0], default=None) for h, q in zip(html, query)], dtype="Int64")


@udtf(returnType=NODES)
class Shred:
    """Nodes of each row ``(page_id, html)`` of a table argument."""

    def eval(self, row) -> Iterator[tuple]:
        t = shred_html(row["html"] or "")
        for v in range(1, len(t.names)):
            yield row["page_id"], v, t.parent[v] or None, t.level[v], t.names[v], t.value[v]


@udtf(returnType=PATHS)
class Path:
    """Answers of a query in each row ``(page_id, html)`` of a table argument."""

    def eval(self, row, query: str) -> Iterator[tuple]:
        hits, t = answers(row["html"], query)
        for v in hits:
            yield row["page_id"], v, t.names[v]


def register(spark: SparkSession) -> None:
    for name, f in (("tp_eval", tp_eval), ("tp_exists", tp_exists), ("tp_count", tp_count), ("tp_first", tp_first)):
        spark.udf.register(name, f)
    spark.udtf.register("tp_shred", Shred)
    spark.udtf.register("tp_path", Path)


def select(query: str, strategy="minimum") -> Callable[[DataFrame], DataFrame]:
    """For ``DataFrame.transform`` on a table of pages or of nodes: the answers of a path query."""

    def run(df: DataFrame) -> DataFrame:
        nodes = df if "node_id" in df.columns else store.shred_pages(df)
        return interval.evaluate(store.TagStore(nodes), query, strategy)

    return run


def _sql(text: str) -> Callable[[SparkSession, str], DataFrame]:
    def query(spark: SparkSession, sf_dir: str) -> DataFrame:
        register(spark)
        spark.read.parquet(f"{sf_dir}/pages.parquet").createOrReplaceTempView("pages")
        return spark.sql(text)

    return query


def _name_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A SQL function over the kept node table."""
    store.pages(spark, sf_dir).nodes.createOrReplaceTempView("tp_nodes")
    spark.sql("create or replace temporary function tp_name_count(n string) returns bigint return (select count(*) from tp_nodes t where t.name = n)")
    return spark.sql("select 'li' as name, tp_name_count('li') as cnt union all select 'a', tp_name_count('a')")


def _bytes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A function over whole Arrow arrays."""

    @F.arrow_udf("long")
    def size(html: pa.Array) -> pa.Array:
        return pc.cast(pc.binary_length(html.cast(pa.large_binary())), pa.int64())

    return spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", size("html").alias("bytes"))


HIT = "v.name = 'a' and exists (select 1 from n a where a.page_id = v.page_id and a.name = 'nav' and list_contains(v.path, a.pre))"


def queries() -> dict:
    return {
        "op_udf_eval": _sql("select page_id, a.pre as pre, a.name as name from (select page_id, explode(tp_eval(html, '//nav//a')) as a from pages)"),
        "op_udf_exists": _sql("select page_id, tp_exists(html, '//nav//a') as v from pages"),
        "op_udf_count": _sql("select page_id, tp_count(html, '//nav//a') as v from pages"),
        "op_udf_first": _sql("select page_id, coalesce(tp_first(html, '//nav//a'), 0) as v from pages"),
        "op_udtf_shred": _sql("select page_id, pre, name from tp_shred(table(select page_id, html from pages))"),
        "op_udtf_eval": _sql("select page_id, pre, name from tp_path(table(select page_id, html from pages), '//nav//a')"),
        "op_df_api": lambda s, d: s.read.parquet(f"{d}/pages.parquet").transform(select("//nav//a")).select(F.col("doc_id").alias("page_id"), F.col("node_id").alias("pre"), "name"),
        "op_sqlfunc": _name_count,
        "op_arrow_udf": _bytes,
        "op_source_custom": lambda s, d: folder.read(s, f"{d}/pages.parquet").select(F.col("doc_id").alias("page_id"), F.col("node_id").alias("pre"), "name"),
    }


def oracle_sql() -> dict[str, str]:
    per = TAGS + "select p.page_id, {} as v from pages p left join (select v.page_id, v.pre from n v where " + HIT + ") h on h.page_id = p.page_id group by p.page_id"
    return {
        "op_udf_eval": W["w_a2p"].sql,
        "op_udtf_eval": W["w_a2p"].sql,
        "op_arrow_udf": "select page_id, octet_length(encode(html))::bigint as bytes from pages",
        "op_df_api": W["w_a2p"].sql,
        "op_udf_exists": per.replace("{}", "count(h.pre) > 0"),
        "op_udf_count": per.replace("{}", "count(h.pre)"),
        "op_udf_first": per.replace("{}", "coalesce(min(h.pre), 0)::bigint"),
        "op_source_custom": TAGS + "select page_id, pre::bigint as pre, name from n",
        "op_udtf_shred": TAGS + "select page_id, pre::bigint as pre, name from n",
        "op_sqlfunc": TAGS + "select name, count(*) as cnt from n where name in ('li', 'a') group by name",
    }
