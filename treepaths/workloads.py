"""The experiment workloads on the given tables, with SQL for their answers."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import functions as F


@dataclass(frozen=True)
class Workload:
    store: str
    query: str
    columns: tuple[tuple[str, str], ...]
    sql: str

    def shape(self, df):
        return df.select(*[F.col(a).alias(b) for a, b in self.columns])


LINE = (("key1", "l_orderkey"), ("key2", "l_linenumber"), ("key3", "l_partkey"), ("key4", "l_suppkey"))
LINE_SQL = "l_orderkey, l_linenumber::bigint as l_linenumber, l_partkey, l_suppkey"
ORDER, CUSTOMER, DOC, TURN, EVENT = (("key1", "o_orderkey"),), (("key1", "c_custkey"),), (("key1", "doc_id"),), (("key1", "conv_id"), ("key2", "turn")), (("key1", "event_id"),)
PAGE = (("doc_id", "page_id"), ("node_id", "pre"), ("name", "name"))
TREE = "/site/regions/region/nation/customer/order"
#: Page nodes by a fold over tags: void tags never open, an end tag closes down to its namesake.
TAGS = r"""
with recursive raw as (select page_id, regexp_replace(regexp_replace(html, '<!--.*?-->|<![^>]*>', '', 'gs'), '(<(script|style)[^>]*>).*?(</(script|style))', '\1\3', 'gs') as h from pages),
tags as (select page_id, list_transform(regexp_extract_all(h, '</?[A-Za-z][A-Za-z0-9-]*'), lambda x: lower(x)) as t from raw),
f as (
  select page_id, 0 as i, 0 as pre, cast([] as integer[]) as st, cast([] as varchar[]) as sn, cast(null as varchar) as name, cast([] as integer[]) as path from tags
  union all
  select page_id, i + 1, pre + opens::int,
    case when opens and not void then list_append(st, pre + 1) when not opens and list_contains(sn, tag) then st[1:len(sn) - list_position(list_reverse(sn), tag)] else st end,
    case when opens and not void then list_append(sn, tag) when not opens and list_contains(sn, tag) then sn[1:len(sn) - list_position(list_reverse(sn), tag)] else sn end,
    case when opens then tag end, st
  from (select f.*, t.t[f.i + 1][2:2] <> '/' as opens, ltrim(t.t[f.i + 1], '</') as tag,
          ltrim(t.t[f.i + 1], '</') in ('area','base','br','col','embed','hr','img','input','link','meta','source','track','wbr') as void
        from f join tags t using (page_id) where f.i < len(t.t))
),
n as (select page_id, pre, name, path, len(path) + 1 as level, path[-1] as parent from f where name is not null)
"""


def page_sql(where: str) -> str:
    return TAGS + f"select v.page_id, v.pre::bigint as pre, v.name from n v where {where}"


def has(name: str, of: str = "v") -> str:
    return f"exists (select 1 from n a where a.page_id = {of}.page_id and a.name = '{name}' and list_contains({of}.path, a.pre))"


def up(*names: str) -> str:
    """The chain of names above v, nearest first; the last one is at the top."""
    out, last = "v.level = " + str(len(names) + 1), "v"
    for i, n in enumerate(names):
        out += f" and exists (select 1 from n u{i} where u{i}.page_id = {last}.page_id and u{i}.pre = {last}.parent and u{i}.name = '{n}'"
        last = f"u{i}"
    return out + ")" * len(names)


W = {
    "w_a1": Workload("star", TREE + "/lineitem", LINE, f"select {LINE_SQL} from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey"),
    "w_a1p": Workload("pages", "/html/body/nav/ul/li/a", PAGE, page_sql("v.name = 'a' and " + up("li", "ul", "nav", "body", "html"))),
    "w_a2": Workload("star", "//customer//l_returnflag", (*LINE, ("value", "l_returnflag")), f"select {LINE_SQL}, l_returnflag from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey"),
    "w_a2p": Workload("pages", "//nav//a", PAGE, page_sql("v.name = 'a' and " + has("nav"))),
    "w_a2c": Workload("conv", "//conversation//role", (*TURN, ("value", "role")), "select conv_id, turn, role from conversations"),
    "w_a3": Workload("star", "/site/regions/region//o_orderdate", ORDER, "select o_orderkey from orders join customer on o_custkey = c_custkey"),
    "w_a3p": Workload("pages", "/html/body//b", PAGE, page_sql("v.name = 'b' and exists (select 1 from n a join n h on a.page_id = h.page_id and a.parent = h.pre where a.page_id = v.page_id and a.name = 'body' and a.level = 2 and h.name = 'html' and list_contains(v.path, a.pre))")),
    "w_a4": Workload("star", TREE + "[lineitem/l_returnflag]/o_orderdate", ORDER, "select o_orderkey from orders where exists (select 1 from lineitem where l_orderkey = o_orderkey)"),
    "w_a4d": Workload("corpus", "/site/corpus/document[label/quality]/source", (*DOC, ("value", "source")), "select d.doc_id, source from documents d where exists (select 1 from labels l where l.doc_id = d.doc_id)"),
    "w_a5": Workload("star", TREE + "[descendant::l_returnflag]/o_orderdate", ORDER, "select o_orderkey from orders where exists (select 1 from lineitem where l_orderkey = o_orderkey)"),
    "w_a5d": Workload("corpus", "/site/corpus/document[descendant::toxic]/source", (*DOC, ("value", "source")), "select d.doc_id, source from documents d where exists (select 1 from labels l where l.doc_id = d.doc_id)"),
    "w_a6": Workload("corpus", "/site/corpus/document[label/quality and label/toxic]/lang", (*DOC, ("value", "lang")), "select d.doc_id, lang from documents d where exists (select 1 from labels l where l.doc_id = d.doc_id)"),
    "w_a6s": Workload("star", "/site/regions/region/nation/customer[order/lineitem and order/o_orderstatus]/c_name", (*CUSTOMER, ("value", "c_name")), "select c_custkey, c_name from customer where exists (select 1 from orders join lineitem on l_orderkey = o_orderkey where o_custkey = c_custkey)"),
    "w_a7": Workload("star", "//lineitem", LINE, f"select {LINE_SQL} from lineitem"),
    "w_a7p": Workload("pages", "//p", PAGE, page_sql("v.name = 'p'")),
    "w_b2": Workload("pages", "//br/ancestor::p/b/br", PAGE, page_sql("v.name = 'br' and exists (select 1 from n b join n p on p.page_id = b.page_id and p.pre = b.parent where b.page_id = v.page_id and b.pre = v.parent and b.name = 'b' and p.name = 'p')")),
    "w_b2s": Workload("star", "//l_returnflag/ancestor::order/o_orderstatus", (*ORDER, ("value", "o_orderstatus")), "select o_orderkey, o_orderstatus from orders where exists (select 1 from lineitem where l_orderkey = o_orderkey)"),
    "w_b3": Workload("star", TREE + "/lineitem[following-sibling::lineitem]", LINE, f"select {LINE_SQL} from (select *, row_number() over (partition by l_orderkey order by l_linenumber desc, l_partkey desc, l_suppkey desc, l_quantity desc, l_extendedprice desc, l_shipdate desc) as r from lineitem) where r > 1"),
    "w_b3c": Workload("conv", "//turn[following-sibling::turn]", TURN, "select conv_id, turn from conversations c where exists (select 1 from conversations d where d.conv_id = c.conv_id and d.turn > c.turn)"),
    "w_b3e": Workload("events", "//event[following-sibling::event]", EVENT, "select event_id from (select event_id, row_number() over (partition by user_id order by ts desc, event_id desc) as r from events) where r > 1"),
    "w_b4": Workload("star", TREE + "/lineitem[preceding-sibling::lineitem]", LINE, f"select {LINE_SQL} from (select *, row_number() over (partition by l_orderkey order by l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_shipdate) as r from lineitem) where r > 1"),
    "w_b4p": Workload("pages", "//li[preceding-sibling::li]", PAGE, page_sql("v.name = 'li' and exists (select 1 from n s where s.page_id = v.page_id and s.parent = v.parent and s.name = 'li' and s.pre < v.pre)")),
    "w_q1": Workload("star", "//suppliers//s_acctbal", (("key1", "s_suppkey"), ("num", "s_acctbal")), "select s_suppkey, s_acctbal from supplier"),
    "w_q1d": Workload("corpus", "//corpus//toxic", DOC, "select doc_id from labels"),
    "w_q2": Workload("events", "/site/users/user/event[props/k=42]", EVENT, "select event_id from events where try_cast(json_extract_string(props, '$.k') as double) = 42"),
    "w_q2s": Workload("star", "/site/parts/part[p_size=42]", (("key1", "p_partkey"),), "select p_partkey from part where p_size = 42"),
    "w_q3": Workload("corpus", "//document[.//toxic=1]/source", (*DOC, ("value", "source")), "select doc_id, source from documents where doc_id in (select doc_id from labels where toxic = 1)"),
    "w_q3s": Workload("star", "//order[.//l_quantity=42]/o_orderdate", ORDER, "select o_orderkey from orders where o_orderkey in (select l_orderkey from lineitem where l_quantity = 42)"),
    "w_q4": Workload("corpus", "//document[.//quality=1]/source", (*DOC, ("value", "source")), "select doc_id, source from documents where doc_id in (select doc_id from labels where quality = 1)"),
    "w_q4s": Workload("star", "//customer[.//o_orderpriority='1-URGENT']/c_name", (*CUSTOMER, ("value", "c_name")), "select c_custkey, c_name from customer where c_custkey in (select o_custkey from orders where o_orderpriority = '1-URGENT')"),
    "w_q5": Workload("corpus", "//document[.//quality=1 and .//toxic=1]/source", (*DOC, ("value", "source")), "select doc_id, source from documents where doc_id in (select doc_id from labels where quality = 1) and doc_id in (select doc_id from labels where toxic = 1)"),
    "w_q5s": Workload("star", "//order[.//l_returnflag='R' and .//o_orderpriority='1-URGENT']/o_orderdate", ORDER, "select o_orderkey from orders where o_orderpriority = '1-URGENT' and o_orderkey in (select l_orderkey from lineitem where l_returnflag = 'R')"),
    "w_q6": Workload("star", "//order[o_orderpriority='1-URGENT']", ORDER, "select o_orderkey from orders where o_orderpriority = '1-URGENT'"),
    "w_q6e": Workload("events", "//event[event_type='purchase']", EVENT, "select event_id from events where event_type = 'purchase'"),
    "w_x1": Workload("star", "//customer[not(order/o_orderpriority='1-URGENT')]", CUSTOMER, "select c_custkey from customer where c_custkey not in (select o_custkey from orders where o_orderpriority = '1-URGENT')"),
    "w_x2": Workload("star", "//part[p_type='PROMO' or p_size=42]", (("key1", "p_partkey"),), "select p_partkey from part where p_type = 'PROMO' or p_size = 42"),
    "w_x3": Workload("star", "//nation[customer[order[lineitem/l_quantity=50]]]", (("key1", "n_nationkey"),), "select n_nationkey::bigint as n_nationkey from nation where n_nationkey in (select c_nationkey from customer join orders on o_custkey = c_custkey join lineitem on l_orderkey = o_orderkey where l_quantity = 50)"),
    "w_x4": Workload("star", "//l_returnflag/parent::lineitem", LINE, f"select {LINE_SQL} from lineitem"),
    "w_x5": Workload("pages", "//h1/following::footer", PAGE, page_sql("v.name = 'footer' and exists (select 1 from n h where h.page_id = v.page_id and h.name = 'h1' and h.pre < v.pre and not list_contains(v.path, h.pre))")),
    "w_x6": Workload("pages", "//footer/preceding::h1", PAGE, page_sql("v.name = 'h1' and exists (select 1 from n f where f.page_id = v.page_id and f.name = 'footer' and f.pre > v.pre and not list_contains(f.path, v.pre))")),
    "w_x7": Workload("corpus", "//label/*", (*DOC, ("name", "name")), "select doc_id, 'quality' as name from labels union all select doc_id, 'toxic' from labels"),
    "w_x8": Workload("pages", "//b/ancestor-or-self::b", PAGE, page_sql("v.name = 'b'")),
    "w_x9": Workload("pages", "//nav/descendant-or-self::*/self::li", PAGE, page_sql("v.name = 'li' and " + has("nav"))),
    "w_x10": Workload("conv", "//turn[role='system']/following-sibling::turn", TURN, "select conv_id, turn from conversations c where exists (select 1 from conversations d where d.conv_id = c.conv_id and d.role = 'system' and d.turn < c.turn)"),
    "w_x10p": Workload("pages", "//article/preceding-sibling::div", PAGE, page_sql("v.name = 'div' and exists (select 1 from n a where a.page_id = v.page_id and a.name = 'article' and a.parent = v.parent and a.pre > v.pre)")),
    "w_x11": Workload("corpus", "//document[(lang='de' or lang='fr') and not(label/toxic=1)]/source", (*DOC, ("value", "source")), "select doc_id, source from documents where lang in ('de', 'fr') and doc_id not in (select doc_id from labels where toxic = 1)"),
    "w_x12": Workload("star", "//lineitem[l_linenumber=1 and l_quantity=50]/parent::order/o_orderdate", ORDER, "select o_orderkey from orders where o_orderkey in (select l_orderkey from lineitem where l_linenumber = 1 and l_quantity = 50)"),
    "w_x13": Workload("star", "//nosuchname/order", ORDER, "select o_orderkey from orders where false"),
}
