"""Operators on node tables: links, pair counts of every axis, axis sets, profiles, serialised and succinct forms.

All of them are linear in the nodes: pair counts come from levels and sibling counts, never from pairs, and every window
is partitioned by a document's parent.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from treepaths.plans import interval
from treepaths.plans.local import to_xml
from treepaths.sources import store
from treepaths.automaton import FC, FC_BACK, NS, NS_BACK
from treepaths.tree import Succinct, encode, shred_html
from treepaths.workloads import TAGS

AXES = "self child parent descendant ancestor descendant-or-self ancestor-or-self following-sibling preceding-sibling following preceding".split()


def links(nodes: DataFrame) -> DataFrame:
    """``(doc_id, node_id, fc, ns, ps, fp)``: first child, next and previous sibling, and the parent of a first child (0: the document)."""
    own = nodes.select("doc_id", "node_id", F.coalesce("parent_id", F.lit(0)).alias("parent"))
    siblings = Window.partitionBy("doc_id", "parent").orderBy("node_id")
    beside = own.withColumns({"ns": F.lead("node_id").over(siblings), "ps": F.lag("node_id").over(siblings)})
    first = own.groupBy("doc_id", "parent").agg(F.min("node_id").alias("fc")).withColumnRenamed("parent", "node_id")
    return beside.join(first, ["doc_id", "node_id"], "left").select("doc_id", "node_id", "fc", "ns", "ps", F.when(F.col("ps").isNull(), F.col("parent")).alias("fp"))


def pair_counts(nodes: DataFrame, axis: str) -> DataFrame:
    """``(doc_id, cnt)``: how many pairs of elements the axis relates in each document."""
    own = nodes.select("doc_id", "level", F.coalesce("parent_id", F.lit(0)).alias("parent"))
    if axis.endswith("sibling"):
        sizes = own.groupBy("doc_id", "parent").agg(F.count("*").alias("n"))
        return sizes.groupBy("doc_id").agg(F.sum(F.expr("n * (n - 1) div 2")).alias("cnt"))
    n, above = F.count("*"), F.sum(F.col("level").cast("long") - 1)
    cnt = {"self": n, "child": F.count_if(F.col("parent") > 0), "parent": F.count_if(F.col("parent") > 0), "descendant": above, "ancestor": above, "descendant-or-self": above + n, "ancestor-or-self": above + n}
    if axis in ("following", "preceding"):  # of two elements, one is above the other or one ends before the other starts
        return own.groupBy("doc_id").agg(n.alias("n"), above.alias("above")).select("doc_id", F.expr("n * (n - 1) div 2 - above").alias("cnt"))
    return own.groupBy("doc_id").agg(cnt[axis].cast("long").alias("cnt"))


def _trees(pages: DataFrame, schema: str, rows) -> DataFrame:
    kinds = [{"long": pa.int64(), "string": pa.string()}[c.split()[1]] for c in schema.split(", ")]
    names = [c.split()[0] for c in schema.split(", ")]

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                part = batch.slice(at, 64)
                out = [r for i, h in zip(part.column("page_id").to_pylist(), part.column("html").to_pylist()) for r in rows(i, shred_html(h or ""))]
                if out:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), kinds)], names)

    return pages.select("page_id", "html").mapInArrow(run, schema)


def name_paths(pages: DataFrame) -> DataFrame:
    """``(path, cnt)``: the distinct name paths from the top to an element, and how many elements have each."""

    def rows(_, t):
        seen: dict[str, int] = {}
        paths = [""]
        for v in range(1, len(t.names)):
            paths.append(f"{paths[max(t.parent[v], 0)]}/{t.names[v]}")
            seen[paths[v]] = seen.get(paths[v], 0) + 1
        return seen.items()

    return _trees(pages, "path string, n long", rows).groupBy("path").agg(F.sum("n").alias("cnt"))


def serialised(pages: DataFrame) -> DataFrame:
    """``(page_id, xml)``: each page's tree as XML, the elements' numbers as attributes."""
    return _trees(pages, "page_id long, xml string", lambda i, t: [(i, to_xml(t))])


def decoded(packed: DataFrame) -> DataFrame:
    """``(page_id, pre, name)`` of every element, back from the succinct rows."""

    def run(batches):
        for batch in batches:
            for row in batch.to_pylist():
                t = Succinct(row).decode()
                n = len(t.names)
                if n > 1:
                    yield pa.RecordBatch.from_arrays([pa.array([row["doc_id"]] * (n - 1), pa.int64()), pa.array(range(1, n), pa.int64()), pa.array(list(t.names)[1:], pa.string())], ["page_id", "pre", "name"])

    return packed.mapInArrow(run, "page_id long, pre long, name string")


def navigated(pages: DataFrame) -> DataFrame:
    """``(page_id, pre, fc, ns, ps, fp)`` of every element by navigation on the succinct form alone; null where a move leads nowhere."""

    def rows(page_id, t):
        form = Succinct(encode(t))
        at = lambda v, m: w if (w := form.move(v, m)) >= 0 else None
        return [(page_id, v, *(at(v, m) for m in (FC, NS, NS_BACK, FC_BACK))) for v in range(1, form.n)]

    return _trees(pages, "page_id long, pre long, fc long, ns long, ps long, fp long", rows)


def packed_bits(nodes: DataFrame) -> DataFrame:
    """``(page_id, bits)``: the parentheses of each document as text, put together by an aggregate function over its nodes."""

    @F.pandas_udf("string")
    def bits(node: pd.Series, end: pd.Series) -> str:
        order = np.argsort(node.to_numpy())
        ends = np.concatenate([[end.max()], end.to_numpy()[order]])
        closing = np.bincount(ends.astype(int), minlength=len(ends))  # nodes that end with each node
        return "".join("1" + "0" * n for n in closing.tolist())

    return nodes.groupBy(F.col("doc_id").alias("page_id")).agg(bits("node_id", "end_id").alias("bits"))


def _nodes(s, d) -> DataFrame:
    return store.pages(s, d).nodes


def _html(s, d) -> DataFrame:
    return s.read.parquet(f"{d}/pages.parquet")


def _sink(s, d) -> DataFrame:
    """Nodes written as a table with a folder for each name, and one name read back: the others' folders are not opened."""
    path = store.shared_path(s, "nodes-by-name")
    _nodes(s, d).select("doc_id", "node_id", "end_id", "parent_id", "level", "value", "name").write.partitionBy("name").parquet(path)
    return s.read.parquet(path).where(F.col("name") == "li").select(F.col("doc_id").alias("page_id"), F.col("node_id").alias("pre"))


NODE_SQL = TAGS + "select page_id, pre::bigint as pre, name from n"
LINKS = TAGS + "select page_id, pre::bigint as pre, {} as v from (select page_id, pre, coalesce(parent, 0) as parent, path from n) v"
LINK_SQL = {
    "fc": "(select min(c.pre)::bigint from n c where c.page_id = v.page_id and c.parent = v.pre)",
    "ns": "(select min(c.pre)::bigint from n c where c.page_id = v.page_id and coalesce(c.parent, 0) = v.parent and c.pre > v.pre)",
    "ps": "(select max(c.pre)::bigint from n c where c.page_id = v.page_id and coalesce(c.parent, 0) = v.parent and c.pre < v.pre)",
    "fp": "case when not exists (select 1 from n c where c.page_id = v.page_id and coalesce(c.parent, 0) = v.parent and c.pre < v.pre) then v.parent::bigint end",
}
#: Whether b is on the axis of a.
PAIR = {
    "self": "a.pre = b.pre", "child": "b.parent = a.pre", "parent": "a.parent = b.pre", "descendant": "list_contains(b.path, a.pre)", "ancestor": "list_contains(a.path, b.pre)",
    "descendant-or-self": "(a.pre = b.pre or list_contains(b.path, a.pre))", "ancestor-or-self": "(a.pre = b.pre or list_contains(a.path, b.pre))",
    "following-sibling": "(coalesce(a.parent, 0) = coalesce(b.parent, 0) and b.pre > a.pre)", "preceding-sibling": "(coalesce(a.parent, 0) = coalesce(b.parent, 0) and b.pre < a.pre)",
    "following": "(b.pre > a.pre and not list_contains(b.path, a.pre))", "preceding": "(b.pre < a.pre and not list_contains(a.path, b.pre))",
}
STORE_SQL = {
    "star": {"site": "1", "regions": "1", "suppliers": "1", "parts": "1"} | {"region": "(select count(*) from region)", "nation": "(select count(*) from nation)"}
    | {n: f"(select count(*) from {t})" for t, ns in {"customer": "customer c_name c_acctbal c_mktsegment", "supplier": "supplier s_name s_acctbal", "part": "part p_name p_brand p_type p_size p_retailprice"}.items() for n in ns.split()}
    | {n: "(select count(*) from orders join customer on o_custkey = c_custkey)" for n in "order o_orderstatus o_orderpriority o_totalprice o_orderdate".split()}
    | {n: "(select count(*) from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey)" for n in "lineitem l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate".split()},
    "corpus": {"site": "1", "corpus": "1"} | {n: "(select count(*) from documents)" for n in "document lang source n_chars".split()} | {n: "(select count(*) from labels)" for n in "label quality toxic".split()},
    "conv": {"site": "1", "conversations": "1", "conversation": "(select count(distinct conv_id) from conversations)", "turn": "(select count(*) from conversations)", "role": "(select count(*) from conversations)", "text": "(select count(*) from conversations)"},
    "events": {"site": "1", "users": "1", "user": "(select count(distinct user_id) from events)"} | {n: "(select count(*) from events)" for n in "event event_type value ts props k".split()},
}


def queries() -> dict:
    out = {f"op_links_{k}": lambda s, d, k=k: links(_nodes(s, d)).select(F.col("doc_id").alias("page_id"), F.col("node_id").alias("pre"), F.col(k).alias("v")) for k in LINK_SQL}
    for a in AXES:
        key = a.replace("-", "_")
        out[f"op_axis_{key}"] = lambda s, d, a=a: pair_counts(_nodes(s, d), a).withColumnRenamed("doc_id", "page_id")
        out[f"op_axis_set_{key}"] = lambda s, d, a=a: interval.evaluate(store.pages(s, d), f"//li/{a}::*").select(F.col("doc_id").alias("page_id"), F.col("node_id").alias("pre"))
    for name in STORE_SQL:
        out[f"op_shred_{name}"] = lambda s, d, name=name: store.STORES[name](s, d).stats()
    return out | {
        "op_shred_html": lambda s, d: store.shred_pages(_html(s, d)).select(F.col("doc_id").alias("page_id"), F.col("node_id").alias("pre"), "name"),
        "op_succinct_nav": lambda s, d: navigated(_html(s, d)),
        "op_udaf_encode": lambda s, d: packed_bits(_nodes(s, d)).select("page_id", F.length("bits").cast("long").alias("n"), F.length(F.replace("bits", F.lit("0"), F.lit(""))).cast("long").alias("opens"), F.length(F.regexp_extract("bits", "^1*", 0)).cast("long").alias("first")),
        "op_sink_nodes": _sink,
        "op_depth_hist": lambda s, d: _nodes(s, d).groupBy(F.col("level").cast("long").alias("level")).agg(F.count("*").alias("cnt")),
        "op_subtree_size": lambda s, d: _nodes(s, d).select(F.col("doc_id").alias("page_id"), F.col("node_id").alias("pre"), (F.col("end_id") - F.col("node_id")).alias("below")),
        "op_path_summary": lambda s, d: name_paths(_html(s, d)),
        "op_serialize": lambda s, d: serialised(_html(s, d)).where("xml <> ''").select("page_id", F.regexp_count("xml", F.lit("<[a-z]")).cast("long").alias("elements")),
        "op_succinct_roundtrip": lambda s, d: decoded(store.succinct_pages(_html(s, d))),
        "op_doc_order": lambda s, d: interval.evaluate(store.pages(s, d), "//li//a", order=True).select(F.col("doc_id").alias("page_id"), F.col("node_id").alias("pre")),
        "op_count_answers": lambda s, d: interval.evaluate(store.pages(s, d), "//li//a").groupBy(F.col("doc_id").alias("page_id")).agg(F.count("*").alias("cnt")),
    }


def oracle_sql() -> dict[str, str]:
    out = {f"op_links_{k}": LINKS.format("{}").replace("{}", v) for k, v in LINK_SQL.items()}
    for a in AXES:
        key = a.replace("-", "_")
        out[f"op_axis_{key}"] = TAGS + f"select p.page_id, coalesce(c, 0)::bigint as cnt from (select distinct page_id from n) p left join (select a.page_id, count(*) as c from n a join n b on a.page_id = b.page_id and {PAIR[a]} group by a.page_id) x on x.page_id = p.page_id"
        out[f"op_axis_set_{key}"] = TAGS + f"select distinct b.page_id, b.pre::bigint as pre from n a join n b on a.page_id = b.page_id and {PAIR[a]} where a.name = 'li'"
    for name, counts in STORE_SQL.items():
        out[f"op_shred_{name}"] = " union all ".join(f"select '{n}' as name, {c}::bigint as cnt" for n, c in counts.items())
    under = TAGS + "select v.page_id{} from n v where v.name = 'a' and exists (select 1 from n a where a.page_id = v.page_id and a.name = 'li' and list_contains(v.path, a.pre)){}"
    return out | {
        "op_shred_html": NODE_SQL,
        "op_succinct_nav": TAGS + "select page_id, pre::bigint as pre, " + ", ".join(f"{v} as {k}" for k, v in LINK_SQL.items()) + " from (select page_id, pre, coalesce(parent, 0) as parent, path from n) v",
        "op_udaf_encode": TAGS + "select page_id, 2 * (count(*) + 1) as n, count(*) + 1 as opens, (1 + min(coalesce(gap, c)))::bigint as first from (select page_id, count(*) over (partition by page_id) as c, case when level <> pre then pre - 1 end as gap from n) group by page_id",
        "op_sink_nodes": TAGS + "select page_id, pre::bigint as pre from n where name = 'li'",
        "op_succinct_roundtrip": NODE_SQL,
        "op_depth_hist": TAGS + "select level::bigint as level, count(*) as cnt from n group by level",
        "op_subtree_size": TAGS + "select v.page_id, v.pre::bigint as pre, (select count(*) from n b where b.page_id = v.page_id and list_contains(b.path, v.pre)) as below from n v",
        "op_path_summary": TAGS + "select p as path, count(*) as cnt from (select v.page_id, v.pre, coalesce((select string_agg('/' || a.name, '' order by a.pre) from n a where a.page_id = v.page_id and list_contains(v.path, a.pre)), '') || '/' || any_value(v.name) as p from n v group by v.page_id, v.pre, v.path) group by p",
        "op_serialize": TAGS + "select page_id, count(*) as elements from n group by page_id",
        "op_doc_order": under.replace("{}", ", v.pre::bigint as pre", 1).replace("{}", ""),
        "op_count_answers": under.replace("{}", ", count(*) as cnt", 1).replace("{}", " group by v.page_id"),
    }
