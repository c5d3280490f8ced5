"""Document-local engines and baselines over pages: each page is evaluated whole inside a task, without any shuffle."""

from __future__ import annotations

from collections.abc import Callable
from html import escape

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treepaths.lang import Pred, Step, parse
from treepaths.tree import SetEngine, Succinct, TokenEngine, Tree, encode, forward_only, naive, pointer_bytes, shred_html

COUNTERS = ("created", "moved", "joined", "deleted", "moves_fired", "cache_hits", "reservations", "rounds")
RUNS: dict[str, Callable[[Tree, tuple[Step, ...]], object]] = {
    "local": lambda t, s: SetEngine(t).run(s).tolist(),
    "succinct": lambda t, s: SetEngine(Succinct(encode(t))).run(s).tolist(),
    "succinct_min": lambda t, s: TokenEngine(Succinct(encode(t))).run(s, "minimum"),
    "binary_td": lambda t, s: TokenEngine(t).run(s, "top_down"),
    "binary_bu": lambda t, s: TokenEngine(t).run(s, "bottom_up"),
    "binary_min": lambda t, s: TokenEngine(t).run(s, "minimum"),
    "binary_mixed": lambda t, s: TokenEngine(t).run(s, "mixed"),
    "nocache": lambda t, s: TokenEngine(t, memo=False).run(s, "bottom_up"),
    "forward": forward_only,
    "naive": naive,
}


def evaluate_pages(pages: DataFrame, query: str, how: str = "local") -> DataFrame:
    """``(page_id, pre, name)`` of the answers in every page's tree; null html has none."""
    steps = parse(query)

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 64):
                part, rows = batch.slice(at, 64), []
                for page_id, html in zip(part.column("page_id").to_pylist(), part.column("html").to_pylist()):
                    t = shred_html(html or "")
                    rows += [(page_id, int(v), t.names[v]) for v in RUNS[how](t, steps)]
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows), (pa.int64(), pa.int64(), pa.string()))], ["page_id", "pre", "name"])

    return pages.select("page_id", "html").mapInArrow(run, "page_id long, pre long, name string")


def costs(pages: DataFrame, query: str, strategy: str, memo: bool = True) -> DataFrame:
    """Work counters of the token engine, summed over all pages (rounds: the most)."""
    steps = parse(query)

    def run(batches):
        for batch in batches:
            rows = []
            for html in batch.column("html").to_pylist():
                engine = TokenEngine(shred_html(html or ""), memo)
                engine.run(steps, strategy)
                rows.append([engine.cost[c] for c in COUNTERS])
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], list(COUNTERS))

    got = pages.select("html").mapInArrow(run, ", ".join(f"{c} long" for c in COUNTERS))
    return got.agg(*[(F.max if c == "rounds" else F.sum)(c).alias(c) for c in COUNTERS])


def storage_bytes(pages: DataFrame) -> DataFrame:
    """``(page_id, nodes, pointer_bytes, succinct_bytes)``: what either storage form of a page holds in memory, measured; texts and names included."""

    def run(batches):
        for batch in batches:
            rows = []
            for page_id, html in zip(batch.column("page_id").to_pylist(), batch.column("html").to_pylist()):
                t = shred_html(html or "")
                rows.append((page_id, len(t.names), pointer_bytes(t), Succinct(encode(t)).nbytes()))
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*rows)], ["page_id", "nodes", "pointer_bytes", "succinct_bytes"])

    return pages.select("page_id", "html").mapInArrow(run, "page_id long, nodes long, pointer_bytes long, succinct_bytes long")


def to_xml(t: Tree) -> str:
    """The tree as XML whose elements carry their numbers."""
    out, stack = [], []
    for v in range(1, len(t.names)):
        while stack and t.end[stack[-1]] < v:
            out.append(f"</{t.names[stack.pop()]}>")
        out.append(f'<{t.names[v]} n="{v}">{escape("".join(c for c in t.value[v] or "" if c >= " " or c in "\t\n\r")).replace("\r", "&#13;")}')
        stack.append(v)
    out += [f"</{t.names[v]}>" for v in reversed(stack)]
    return "".join(out)


def builtin(pages: DataFrame, query: str) -> DataFrame:
    """Spark's own xpath() on serialised pages, asked for node numbers: the platform's evaluator as a baseline."""

    def run(batches):
        for batch in batches:
            xml = [to_xml(shred_html(h or "")) or None for h in batch.column("html").to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column("page_id").cast(pa.int64()), pa.array(xml, pa.string())], ["page_id", "xml"])

    xml = pages.select("page_id", "html").mapInArrow(run, "page_id long, xml string")
    return xml.where("xml is not null").select("page_id", F.explode(F.xpath("xml", F.lit(f"{query}/@n"))).alias("n")).select("page_id", F.col("n").cast("long").alias("pre"))


EDGE = {
    "child": "b.parent_id = a.node_id", "parent": "a.parent_id = b.node_id",
    "descendant": "b.node_id > a.node_id and b.node_id <= a.end_id", "ancestor": "b.node_id < a.node_id and a.node_id <= b.end_id",
    "descendant-or-self": "b.node_id >= a.node_id and b.node_id <= a.end_id", "ancestor-or-self": "b.node_id <= a.node_id and a.node_id <= b.end_id",
    "following-sibling": "b.parent_id <=> a.parent_id and b.node_id > a.node_id", "preceding-sibling": "b.parent_id <=> a.parent_id and b.node_id < a.node_id",
    "following": "b.node_id > a.end_id", "preceding": "b.end_id < a.node_id", "self": "b.node_id = a.node_id",
}


def _test(test: str) -> Column:
    return F.lit(True) if test == "*" else F.col("b.name") == test


KEPT = ("doc_id", "node_id", "end_id", "parent_id", "name", "value", "num")


def _step(ctx: DataFrame, nodes: DataFrame, step: Step, carry: tuple[str, ...] = ()) -> DataFrame:
    """One interval join, forwards; ``carry`` columns of the contexts go along."""
    met = ctx.alias("a").join(nodes.alias("b"), F.expr(f"a.doc_id = b.doc_id and {EDGE[step.axis]}") & _test(step.test))
    return met.select(*[F.col(f"b.{c}").alias(c) for c in KEPT], *[F.col(f"a.{c}").alias(c) for c in carry]).distinct()


def _holding(ctx: DataFrame, nodes: DataFrame, p: Pred) -> DataFrame:
    """The contexts for which a filter holds."""
    if p.kind == "and":
        for q in p.parts:
            ctx = _holding(ctx, nodes, q)
        return ctx
    if p.kind == "or":
        out = _holding(ctx, nodes, p.parts[0])
        for q in p.parts[1:]:
            out = out.union(_holding(ctx, nodes, q))
        return out.distinct()
    if p.kind == "not":
        return ctx.join(_holding(ctx, nodes, p.parts[0]).select("doc_id", "node_id"), ["doc_id", "node_id"], "left_anti").select(*KEPT)
    now = ctx.withColumn("host", F.col("node_id"))
    for s in p.path:
        now = _step(now, nodes, s, ("host",))
        for f in s.filters:
            good = _holding(now.select(*KEPT).distinct(), nodes, f).select("doc_id", "node_id")
            now = now.join(good, ["doc_id", "node_id"], "left_semi").select(*KEPT, "host")
    if p.const is not None:
        now = now.where((F.col("value") if isinstance(p.const, str) else F.col("num")) == p.const)
    hosts = now.select("doc_id", F.col("host").alias("node_id")).distinct()
    return ctx.join(hosts, ["doc_id", "node_id"], "left_semi").select(*KEPT)


def _from_root(nodes: DataFrame, step: Step) -> DataFrame:
    first = F.col("level") == 1 if step.axis == "child" else F.lit(step.axis.startswith("descendant"))
    return nodes.alias("b").where(first & _test(step.test))


def relational(nodes: DataFrame, query: str) -> DataFrame:
    """Set at a time, always forwards: one interval join for each step and each filter's step, over the whole node table."""
    steps = parse(query)
    nodes = nodes.select(*KEPT, "level")
    now = _from_root(nodes, steps[0]).select(*KEPT)
    for i, s in enumerate(steps):
        now = _step(now, nodes, s) if i else now
        for f in s.filters:
            now = _holding(now, nodes, f)
    return now


def structural(nodes: DataFrame, query: str) -> DataFrame:
    """Edge by edge: the name lists of both ends are joined into pairs, then the pairs are stitched along the path. No filters."""
    steps = parse(query)
    if any(s.filters for s in steps):
        raise ValueError("structural joins take paths without filters")
    nodes = nodes.select(*KEPT, "level")
    lists = [nodes.alias("b").where(_test(s.test)) for s in steps]
    now = _from_root(nodes, steps[0]).select("doc_id", F.col("node_id").alias("at"))
    for a, b, s in zip(lists, lists[1:], steps[1:]):
        pairs = a.alias("a").join(b.alias("b"), F.expr(f"a.doc_id = b.doc_id and {EDGE[s.axis]}")).selectExpr("b.doc_id", "a.node_id as at", "b.node_id as to")
        now = now.join(pairs, ["doc_id", "at"]).select("doc_id", F.col("to").alias("at")).distinct()
    return now.withColumnRenamed("at", "node_id")
