"""Node stores: trees over the given tables, one lazy branch of plan for each element name.

Every row of a branch is a node with the columns of ``NODE``. A node is identified by ``(doc_id, sp, frag, node_id)``:
``sp`` is its place on the spine, the few nodes above the anchors (customers, documents, pages and so on); ``frag`` is
the anchor's key (-1 on the spine); ``node_id`` counts within the anchor's fragment. These numbers come from the tables' own keys or from windows within
one parent, and order by them is document order. Numbers that need a window are given once: the numbered rows are
written to the shared folder, a table for each element name, and kept for the session as long as the source files stay the same.

An ``Element`` is a name whose nodes are the rows of one table; the columns are its leaves. A name test is so a
choice of table and columns before Spark plans anything, a leaf of a row needs no join, and a comparison is a pushed filter.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable
from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from treepaths.tree import encode, shred_html

NODE = "doc_id long, sp int, sp_end int, frag long, node_id long, end_id long, psp int, pfrag long, parent_id long, level int, kind string, name string, value string, num double, key1 long, key2 long, key3 long, key4 long"
COLUMNS = [c.split()[0] for c in NODE.split(", ")]
KINDS = dict(c.split() for c in NODE.split(", "))
ID = ["doc_id", "sp", "frag", "node_id"]
#: Bits of a node number for the leaves of a line, the lines of an order, the orders of a customer.
LEAF_BITS, LINE_BITS, TURN_BITS = 5, 28, 30
LAST = (1 << 63) - 1
#: Spine nodes that are joined by broadcasting at most; a larger spine is refused.
SPINE_LIMIT = 1_000_000


def shared_path(spark: SparkSession, name: str) -> str:
    """A new path below ``spark.checkpoint.dir``; where that is unset and the master is local (tests), below a temporary folder."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        path = tempfile.mkdtemp(prefix="treepaths-")
        atexit.register(shutil.rmtree, path, ignore_errors=True)
        root = f"file://{path}"
        spark.conf.set("spark.checkpoint.dir", root)
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str) -> DataFrame:
    path = shared_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def _lit(x, kind: str) -> Column:
    return (x if isinstance(x, Column) else F.lit(x)).cast(kind)


def node(df: DataFrame, name: str, level: int, ids: dict, keys: list, value: Column | None = None, num: Column | None = None, more: tuple[str, ...] = ()) -> DataFrame:
    """A branch: ``ids`` gives the identity columns that differ from the defaults; the columns ``more`` of ``df`` follow."""
    d = {"doc_id": 0, "sp": 0, "sp_end": ids.get("sp", 0), "frag": -1, "node_id": 0, "end_id": ids.get("node_id", 0), "psp": ids.get("sp", 0), "pfrag": ids.get("frag", -1), "parent_id": 0} | ids
    keys = [*keys, *[None] * 4][:4]
    row = d | {"level": level, "kind": "elem", "name": name, "value": value, "num": num} | {f"key{i + 1}": k for i, k in enumerate(keys)}
    return df.select(*[_lit(row[c], KINDS[c]).alias(c) for c in COLUMNS], *more)


@dataclass(frozen=True)
class Leaf:
    """An element below a row's own: its column (None: it only holds others), its place below, the last place in it, how it is compared, and the holders between."""

    column: str | None
    at: int
    kind: str = "text"
    last: int = 0
    under: tuple[str, ...] = ()


@dataclass(frozen=True, eq=False)
class Element:
    """A name whose nodes are the rows of one table.

    ``rows`` has the columns of ``NODE`` for the element itself and then the leaves' columns. ``above`` names all that hold it, nearest
    first. ``up`` tells for those that are elements which own columns hold the identity of the holder: ``(its column, own column)``.
    ``whole``: every row is known to have its holders.
    """

    name: str
    rows: DataFrame
    above: tuple[str, ...]
    leaves: dict[str, Leaf] = field(default_factory=dict)
    up: dict[str, tuple[tuple[str, str], ...]] = field(default_factory=dict)
    whole: bool = True

    def chain(self, name: str) -> tuple[str, ...]:
        """The names from below this element down to a leaf."""
        return () if name == self.name else (*self.leaves[name].under, name)

    def named(self, df: DataFrame, chain: tuple[str, ...]) -> DataFrame:
        """Rows ``df`` as nodes: the element itself, or the leaf at the end of the chain."""
        if not chain:
            return df.select(*COLUMNS)
        leaf = self.leaves[chain[-1]]
        holder = self.leaves[leaf.under[-1]].at if leaf.under else 0
        value = F.col(leaf.column).cast("string") if leaf.column else F.lit(None).cast("string")
        num = F.col(leaf.column).cast("double") if leaf.kind == "num" else value.try_cast("double")
        own = {"sp_end": F.col("sp"), "node_id": F.col("node_id") + leaf.at, "end_id": F.col("node_id") + max(leaf.at, leaf.last), "psp": F.col("sp"), "pfrag": F.col("frag"), "parent_id": F.col("node_id") + holder, "level": (F.col("level") + len(chain)).cast("int"), "name": F.lit(chain[-1]), "value": value, "num": num}
        return df.select(*[own.get(c, F.col(c)).alias(c) for c in COLUMNS])

    def compared(self, name: str, const: str | float) -> Column:
        """Whether a leaf equals the constant; never null."""
        leaf = self.leaves.get(name)
        if leaf is None or leaf.column is None:
            return F.lit(False)
        column = F.col(leaf.column)
        if isinstance(const, str):
            same = column if dict(self.rows.dtypes)[leaf.column] == "string" else column.cast("string")
        else:
            same = column.cast("double") if leaf.kind == "num" else column.cast("string").try_cast("double")
        return same == const


class NodeStore:
    """What an evaluator needs: nodes by name, all nodes, and counts by name.

    ``elements`` are read as rows; ``spine`` gives the level of each spine name and ``places`` its nodes. All nodes are of one document, whose id is 0.
    """

    single = True

    def __init__(self, spark: SparkSession, elements: list[Element], spine: dict[str, int] | None = None, places: DataFrame | None = None):
        self.spark, self.spine = spark, spine or {}
        self.elements = {e.name: e for e in elements}
        self.places = places
        self._counts: dict[tuple, int] = {}
        self._all: DataFrame | None = None

    def names(self) -> list[str]:
        return [*self.spine, *dict.fromkeys(n for e in self.elements.values() for n in (e.name, *e.leaves))]

    def rows(self, test: str) -> tuple[Element, tuple[str, ...]] | None:
        """The element, and the chain of leaves in its rows, that alone has nodes of that name."""
        if test == "*" or test in self.spine:
            return None
        found = [e for e in self.elements.values() if test == e.name or test in e.leaves]
        return (found[0], found[0].chain(test)) if len(found) == 1 else None

    def _branches(self, test: str) -> list[DataFrame]:
        out = [self.places.where(F.col("name") == n).select(*COLUMNS) for n in self.spine if test in ("*", n)]
        return out + [e.named(e.rows, e.chain(n)) for e in self.elements.values() for n in (e.name, *e.leaves) if test in ("*", n)]

    def by_name(self, test: str) -> DataFrame:
        """Nodes that pass a name test. For all names they are written as one table, so that plans do not hold a branch for each name."""
        if test == "*" and self._all is not None:
            return self._all
        parts = self._branches(test)
        out = self.spark.createDataFrame([], NODE) if not parts else parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        if test == "*":
            out = self._all = materialise(out, "all-nodes")
        return out

    def by_value(self, test: str, const: str | float) -> DataFrame:
        """Nodes of a name whose text equals the constant; a number compares as one."""
        at = self.rows(test)
        if at is None:
            df = self.by_name(test)
            return df.where(F.col("value") == const) if isinstance(const, str) else df.where(F.col("num") == const)
        return at[0].named(at[0].rows.where(at[0].compared(test, const)), at[1])

    @property
    def nodes(self) -> DataFrame:
        return self.by_name("*")

    def anywhere(self, test: str) -> tuple[bool, bool]:
        """Whether nodes of that name lie on the spine, and in fragments."""
        names = self.names() if test == "*" else [test]
        return any(n in self.spine for n in names), any(n not in self.spine for n in names)

    def count(self, test: str, const: str | float | None = None) -> int:
        """Rarity of a name test, with a constant that of the comparison; counted once and kept with the store."""
        key = (test, const)
        if key not in self._counts:
            at = self.rows(test)
            if const is None and at and at[1]:
                self._counts[key] = self.count(at[0].name)  # a leaf is there once for each row
            elif const is None and at:
                self._counts[key] = at[0].rows.count()
            else:
                self._counts[key] = (self.by_name(test) if const is None else self.by_value(test, const)).count()
        return self._counts[key]

    def stats(self) -> DataFrame:
        return self.nodes.groupBy("name").agg(F.count("*").alias("cnt"))


class TagStore(NodeStore):
    """One table of nodes of many documents, such as shredded pages; without a spine and without rows of leaves."""

    single = False

    def __init__(self, nodes: DataFrame):
        super().__init__(nodes.sparkSession, [])
        self.table = nodes

    def rows(self, test: str) -> None:
        return None

    def by_name(self, test: str) -> DataFrame:
        return self.table if test == "*" else self.table.where(F.col("name") == test)

    def anywhere(self, test: str) -> tuple[bool, bool]:
        return False, True


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _stamp(spark: SparkSession, sf_dir: str, tables: tuple[str, ...]) -> tuple:
    """Bytes, files and time of the last change of each table: other files, another stamp."""
    out = []
    for t in tables:
        path = spark._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/{t}.parquet")
        system = path.getFileSystem(spark._jsc.hadoopConfiguration())
        held = system.getContentSummary(path)
        out.append((t, held.getLength(), held.getFileCount(), system.getFileStatus(path).getModificationTime()))
    return tuple(out)


_kept: dict[tuple, tuple] = {}


def _once(spark: SparkSession, sf_dir: str, name: str, tables: tuple[str, ...], make: Callable[[], NodeStore]) -> NodeStore:
    """The store made for this session and folder, made anew when a table's files have changed."""
    key, stamp = (name, sf_dir), (spark.sparkContext.applicationId, *_stamp(spark, sf_dir, tables))
    if _kept.get(key, (None, None))[0] != stamp:
        _kept[key] = (stamp, make())
    return _kept[key][1]


def _within(number: Column, bits: int, what: str) -> Column:
    return F.when(number < (1 << bits), number.cast("long")).otherwise(F.raise_error(F.lit(f"more than {(1 << bits) - 1} {what}")).cast("long"))


PARENT = (("doc_id", "doc_id"), ("sp", "psp"), ("frag", "pfrag"), ("node_id", "parent_id"))
ANCHOR = (("doc_id", "doc_id"), ("sp", "sp"), ("frag", "frag"))
ORDER_LEAVES = {"o_orderstatus": Leaf("o_orderstatus", 1), "o_orderpriority": Leaf("o_orderpriority", 2), "o_totalprice": Leaf("o_totalprice", 3, "num"), "o_orderdate": Leaf("o_orderdate", 4)}
LINE_LEAVES = {n: Leaf(n, i, k) for i, (n, k) in enumerate((("l_linenumber", "num"), ("l_quantity", "num"), ("l_extendedprice", "num"), ("l_discount", "num"), ("l_tax", "num"), ("l_returnflag", "text"), ("l_linestatus", "text"), ("l_shipdate", "text")), 1)}


def _star_spine(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, int]:
    """Nodes of site/regions/region/nation, the place of each nation, and the place after the regions; nations without a region have none."""
    regions = _table(spark, sf_dir, "region").where("r_regionkey is not null").select("r_regionkey").distinct()
    nations = _table(spark, sf_dir, "nation").where("n_nationkey is not null").select("n_regionkey", "n_nationkey").dropDuplicates(["n_nationkey"]).join(regions, F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "r_regionkey")
    held = regions.join(nations.groupBy("r_regionkey").agg(F.count("*").alias("n")), "r_regionkey", "left").na.fill(0)
    before = F.sum(F.col("n") + 1).over(Window.orderBy("r_regionkey").rowsBetween(Window.unboundedPreceding, -1))  # a small dimension in one task
    regions = held.select("r_regionkey", (F.coalesce(before, F.lit(0)) + 2).alias("s"), "n")
    nations = nations.join(regions.select("r_regionkey", F.col("s").alias("p")), "r_regionkey")
    nations = nations.select("n_nationkey", "p", (F.col("p") + F.row_number().over(Window.partitionBy("r_regionkey").orderBy("n_nationkey"))).alias("s"))
    rows = regions.selectExpr("'region' as n", "s", "s + n as e", "1 as p", "r_regionkey as k").union(nations.selectExpr("'nation'", "s", "s", "p", "n_nationkey"))
    rows = materialise(rows.selectExpr("n", "cast(s as int) as s", "cast(e as int) as e", "cast(p as int) as p", "cast(k as long) as k"), "spine")
    last = rows.count() + 2
    if last > SPINE_LIMIT:
        raise ValueError(f"{last} regions and nations are more than the {SPINE_LIMIT} that a spine may have")
    top = [("suppliers", last, last, 0, None), ("parts", last + 1, last + 1, 0, None), ("site", 0, last + 1, -1, None), ("regions", 1, last - 1, 0, None)]
    return rows.union(spark.createDataFrame(top, rows.schema)), rows.where("n = 'nation'").select(F.col("k").alias("nation"), "s"), last


def star(spark: SparkSession, sf_dir: str) -> NodeStore:
    """site/regions/region/nation/customer/order/lineitem, site/suppliers/supplier, site/parts/part.

    Rows whose holder does not exist are no nodes. Keys are taken to be unique; equal lines of an order are ordered arbitrarily.
    """
    t = lambda n: _table(spark, sf_dir, n)

    def make() -> NodeStore:
        spine, place, last = _star_spine(spark, sf_dir)
        depth = {"site": 1, "regions": 2, "suppliers": 2, "parts": 2, "region": 3, "nation": 4}
        level = F.element_at(F.create_map(*[F.lit(x) for kv in depth.items() for x in kv]), F.col("n"))
        places = node(spine, F.col("n"), level, {"sp": F.col("s"), "sp_end": F.col("e"), "psp": F.col("p"), "pfrag": -1, "parent_id": F.when(F.col("p") >= 0, 0)}, [F.col("k")])
        path = ("nation", "region", "regions", "site")
        customers = t("customer").join(place, F.col("c_nationkey") == F.col("nation")).where("c_custkey is not null")
        customers = materialise(customers.select(F.col("s").alias("sp"), "c_custkey", "c_name", "c_acctbal", "c_mktsegment"), "customer-rows")
        anchor = {"sp": F.col("sp"), "frag": F.col("c_custkey"), "end_id": LAST, "pfrag": -1}
        customer = Element("customer", node(customers, "customer", 5, anchor, [F.col("c_custkey")], more=("c_name", "c_acctbal", "c_mktsegment")), path, {"c_name": Leaf("c_name", 1), "c_acctbal": Leaf("c_acctbal", 2, "num"), "c_mktsegment": Leaf("c_mktsegment", 3)})
        turn = F.row_number().over(Window.partitionBy("o_custkey").orderBy("o_orderkey"))
        held = t("orders").where("o_orderkey is not null").join(customers.select("c_custkey", "sp"), F.col("o_custkey") == F.col("c_custkey"))
        orders = held.withColumn("own", F.shiftleft(_within(turn, TURN_BITS, "orders of a customer"), LINE_BITS + LEAF_BITS))
        orders = materialise(orders.select("sp", "o_custkey", "own", "o_orderkey", *ORDER_LEAVES), "order-rows")
        ids = {"sp": F.col("sp"), "frag": F.col("o_custkey"), "node_id": F.col("own"), "end_id": F.col("own") + ((1 << LINE_BITS + LEAF_BITS) - 1), "pfrag": F.col("o_custkey")}
        order = Element("order", node(orders, "order", 6, ids, [F.col("o_orderkey")], more=tuple(ORDER_LEAVES)), ("customer", *path), ORDER_LEAVES, {"customer": ANCHOR})
        line = F.row_number().over(Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate"))
        lines = t("lineitem").withColumn("line", line).join(orders.select("o_orderkey", "o_custkey", "own", "sp"), F.col("l_orderkey") == F.col("o_orderkey"))
        lines = lines.withColumn("line", F.col("own") + F.shiftleft(_within(F.col("line"), LINE_BITS, "lines of an order"), LEAF_BITS))
        keys = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey")
        lines = materialise(lines.select("sp", "o_custkey", "own", "line", *dict.fromkeys([*keys, *LINE_LEAVES])), "lineitem-rows")
        ids = {"sp": F.col("sp"), "frag": F.col("o_custkey"), "node_id": F.col("line"), "end_id": F.col("line") + ((1 << LEAF_BITS) - 1), "pfrag": F.col("o_custkey"), "parent_id": F.col("own")}
        lineitem = Element("lineitem", node(lines, "lineitem", 7, ids, [F.col(c) for c in keys], more=tuple(LINE_LEAVES)), ("order", "customer", *path), LINE_LEAVES, {"order": PARENT, "customer": ANCHOR})
        out = [customer, order, lineitem]
        for table, top, where, key, columns in (("supplier", "suppliers", last, "s_suppkey", (("s_name", "text"), ("s_acctbal", "num"))), ("part", "parts", last + 1, "p_partkey", (("p_name", "text"), ("p_brand", "text"), ("p_type", "text"), ("p_size", "num"), ("p_retailprice", "num")))):
            leaves = {c: Leaf(c, i, k) for i, (c, k) in enumerate(columns, 1)}
            out.append(Element(table, node(t(table).where(F.col(key).isNotNull()), table, 3, {"sp": where, "frag": F.col(key), "end_id": LAST, "pfrag": -1}, [F.col(key)], more=tuple(leaves)), (top, "site"), leaves))
        return NodeStore(spark, out, depth, places)

    return _once(spark, sf_dir, "star", ("region", "nation", "customer", "orders", "lineitem", "supplier", "part"), make)


def _chain(spark: SparkSession, *names: str) -> dict:
    """A spine that is a chain."""
    rows = [(n, i, len(names) - 1, i - 1, i + 1) for i, n in enumerate(names)]
    df = spark.createDataFrame(rows, "n string, s int, e int, p int, l int")
    places = node(df, F.col("n"), F.col("l"), {"sp": F.col("s"), "sp_end": F.col("e"), "psp": F.col("p"), "pfrag": -1, "parent_id": F.when(F.col("p") >= 0, 0)}, [])
    return {"spine": {n: i + 1 for i, n in enumerate(names)}, "places": places}


def events(spark: SparkSession, sf_dir: str) -> NodeStore:
    """site/users/user/event{event_type, value, ts, props{k}}, events by time and id; events without a user are no nodes."""

    def make() -> NodeStore:
        turn = F.row_number().over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
        own = F.shiftleft(_within(turn, TURN_BITS, "events of a user"), LEAF_BITS)
        rows = _table(spark, sf_dir, "events").where("user_id is not null").withColumn("own", own).withColumn("k", F.get_json_object("props", "$.k"))
        rows = materialise(rows.select("user_id", "own", "event_id", "event_type", "value", "ts", "k").withColumnsRenamed({"value": "amount"}), "event-rows")
        anchor = {"sp": 1, "frag": F.col("user_id"), "end_id": LAST, "pfrag": -1}
        user = Element("user", node(rows.select("user_id").distinct(), "user", 3, anchor, [F.col("user_id")]), ("users", "site"))
        ids = {"sp": 1, "frag": F.col("user_id"), "node_id": F.col("own"), "end_id": F.col("own") + 31, "pfrag": F.col("user_id")}
        leaves = {"event_type": Leaf("event_type", 1), "value": Leaf("amount", 2, "num"), "ts": Leaf("ts", 3), "props": Leaf(None, 4, last=5), "k": Leaf("k", 5, under=("props",))}
        event = Element("event", node(rows, "event", 4, ids, [F.col("event_id")], more=("event_type", "amount", "ts", "k")), ("user", "users", "site"), leaves, {"user": ANCHOR})
        return NodeStore(spark, [user, event], **_chain(spark, "site", "users"))

    return _once(spark, sf_dir, "events", ("events",), make)


def corpus(spark: SparkSession, sf_dir: str) -> NodeStore:
    """site/corpus/document{lang, source, n_chars, label{quality, toxic}?}; labels without a document stand alone."""

    def make() -> NodeStore:
        docs, labels = (_table(spark, sf_dir, t).where("doc_id is not null").withColumnRenamed("doc_id", "doc") for t in ("documents", "labels"))
        ids = {"sp": 1, "frag": F.col("doc"), "end_id": 63, "pfrag": -1}
        leaves = {"lang": Leaf("lang", 1), "source": Leaf("source", 2), "n_chars": Leaf("n_chars", 3, "num")}
        document = Element("document", node(docs, "document", 3, ids, [F.col("doc")], more=tuple(leaves)), ("corpus", "site"), leaves)
        ids = ids | {"node_id": 4, "end_id": 6, "pfrag": F.col("doc")}
        flags = {"quality": Leaf("quality", 1, "num"), "toxic": Leaf("toxic", 2, "num")}
        label = Element("label", node(labels, "label", 4, ids, [F.col("doc")], more=tuple(flags)), ("document", "corpus", "site"), flags, {"document": ANCHOR}, whole=False)
        return NodeStore(spark, [document, label], **_chain(spark, "site", "corpus"))

    return _once(spark, sf_dir, "corpus", ("documents", "labels"), make)


def conversations(spark: SparkSession, sf_dir: str) -> NodeStore:
    """site/conversations/conversation/turn{role, text}, turns by number."""

    def make() -> NodeStore:
        t = _table(spark, sf_dir, "conversations").where("conv_id is not null and turn is not null").withColumnRenamed("text", "words")
        anchor = {"sp": 1, "frag": F.col("conv_id"), "end_id": LAST, "pfrag": -1}
        conversation = Element("conversation", node(t.select("conv_id").distinct(), "conversation", 3, anchor, [F.col("conv_id")]), ("conversations", "site"))
        own = F.shiftleft(F.col("turn").cast("long") + 1, LEAF_BITS)
        ids = {"sp": 1, "frag": F.col("conv_id"), "node_id": own, "end_id": own + 31, "pfrag": F.col("conv_id")}
        leaves = {"role": Leaf("role", 1), "text": Leaf("words", 2)}
        turn = Element("turn", node(t, "turn", 4, ids, [F.col("conv_id"), F.col("turn")], more=("role", "words")), ("conversation", "conversations", "site"), leaves, {"conversation": ANCHOR})
        return NodeStore(spark, [conversation, turn], **_chain(spark, "site", "conversations"))

    return _once(spark, sf_dir, "conv", ("conversations",), make)


def shred_pages(pages: DataFrame) -> DataFrame:
    """Nodes of every page's html; a page is a document and a fragment of its own.

    Null html is a document without nodes, pages without an id are left out, and ids are taken to be unique.
    """

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                part, out = batch.slice(at, 64), []
                for page_id, html in zip(part.column("page_id").to_pylist(), part.column("html").to_pylist()):
                    t = shred_html(html or "")
                    out += [(page_id, v, t.end[v], t.parent[v] if t.parent[v] > 0 else None, t.level[v], t.names[v], t.value[v]) for v in range(1, len(t.names))]
                if out:
                    kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.string(), pa.string()]
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out), kinds)], ["doc_id", "node_id", "end_id", "parent_id", "level", "name", "value"])

    got = pages.where("page_id is not null").select("page_id", "html").mapInArrow(run, "doc_id long, node_id long, end_id long, parent_id long, level int, name string, value string")
    extra = {"sp": 0, "sp_end": 0, "frag": 0, "psp": 0, "pfrag": 0}
    made = got.withColumns({k: F.lit(v) for k, v in extra.items()} | {"kind": F.lit("elem"), "num": F.col("value").try_cast("double"), "key1": F.col("doc_id"), "key2": F.col("node_id")} | {f"key{i}": F.lit(None) for i in (3, 4)})
    return made.select(*[F.col(c).cast(k).alias(c) for c, k in (x.split() for x in NODE.split(", "))])


def pages(spark: SparkSession, sf_dir: str) -> TagStore:
    """html trees, shredded once for each session and state of the files, and kept as a table whose files are sorted by element name, so that a name test reads few row groups."""

    def make() -> TagStore:
        path = shared_path(spark, "page-nodes")
        shred_pages(_table(spark, sf_dir, "pages")).sortWithinPartitions("name", "doc_id", "node_id").write.parquet(path)
        return TagStore(spark.read.schema(NODE).parquet(path))

    return _once(spark, sf_dir, "pages", ("pages",), make)


def succinct_pages(pages: DataFrame) -> DataFrame:
    """One packed row for each page: the succinct form."""
    schema = "doc_id long, n int, parens binary, name_codes array<int>, names array<string>, text_pos array<int>, texts array<string>"

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                part = batch.slice(at, 64)
                rows = [{"doc_id": i} | encode(shred_html(h or "")) for i, h in zip(part.column("page_id").to_pylist(), part.column("html").to_pylist())]
                kinds = pa.schema([("doc_id", pa.int64()), ("n", pa.int32()), ("parens", pa.binary()), ("name_codes", pa.list_(pa.int32())), ("names", pa.list_(pa.string())), ("text_pos", pa.list_(pa.int32())), ("texts", pa.list_(pa.string()))])
                yield pa.RecordBatch.from_pylist(rows, kinds)

    return pages.select("page_id", "html").mapInArrow(run, schema)


STORES = {"star": star, "events": events, "corpus": corpus, "conv": conversations, "pages": pages}
