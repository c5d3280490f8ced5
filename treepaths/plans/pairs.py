"""Tokens with both their ends as rows: segments of a path as tables of (first node, last node), moved, joined and retired as a schedule says.

The set engine is for answers; this one keeps which node leads to which, at the price of joins whose results may be larger than either side.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from treepaths.lang import INVERSE, Step, parse, parse_relative
from treepaths.plans.interval import Engine, Nodes
from treepaths.plans.schedule import Schedule, Start
from treepaths.sources.store import COLUMNS, ID, NodeStore

def _node(name: str) -> Column:
    return F.struct(*COLUMNS).alias(name)



def _pre(p: str) -> Column:
    return F.struct(F.col(f"{p}.sp"), F.col(f"{p}.frag"), F.col(f"{p}.node_id"))


def _post(p: str) -> Column:
    last = F.lit((1 << 63) - 1)
    inside = F.struct(F.col(f"{p}.sp").alias("sp"), F.col(f"{p}.frag").alias("frag"), F.col(f"{p}.end_id").alias("node_id"))
    return F.when(F.col(f"{p}.frag") < 0, F.struct(F.col(f"{p}.sp_end").alias("sp"), last.alias("frag"), last.alias("node_id"))).otherwise(inside)


def _same(a: str, b: str, columns: tuple[tuple[str, str], ...]) -> Column:
    out = F.col(f"{a}.doc_id") == F.col(f"{b}.doc_id")
    for x, y in columns:
        out = out & F.col(f"{a}.{x}").eqNullSafe(F.col(f"{b}.{y}"))
    return out


def _on(axis: str, a: str, b: str) -> list[Column]:
    """Conditions of disjoint joins that together give all pairs with ``b`` on the axis of ``a``; each has the equal columns that there are."""
    if axis in INVERSE and axis in ("parent", "ancestor", "ancestor-or-self", "preceding-sibling", "preceding"):
        return _on(INVERSE[axis], b, a)
    if axis == "self":
        return [_same(a, b, (("sp", "sp"), ("frag", "frag"), ("node_id", "node_id")))]
    if axis == "child":
        return [_same(a, b, (("sp", "psp"), ("frag", "pfrag"), ("node_id", "parent_id"))) & F.col(f"{b}.parent_id").isNotNull()]
    if axis == "following-sibling":
        return [_same(a, b, (("psp", "psp"), ("pfrag", "pfrag"), ("parent_id", "parent_id"))) & (_pre(b) > _pre(a))]
    if axis == "following":
        return [_same(a, b, ()) & (_pre(b) > _post(a))]
    if axis == "descendant-or-self":
        return [*_on("descendant", a, b), *_on("self", a, b)]
    inside = _same(a, b, (("sp", "sp"), ("frag", "frag"))) & (F.col(f"{a}.frag") >= 0) & (F.col(f"{b}.node_id") > F.col(f"{a}.node_id")) & (F.col(f"{b}.node_id") <= F.col(f"{a}.end_id"))
    high, low = F.col(f"{a}.sp"), F.col(f"{b}.sp")
    below = _same(a, b, ()) & (F.col(f"{a}.frag") < 0) & (low <= F.col(f"{a}.sp_end")) & ((low > high) | (F.col(f"{b}.frag") >= 0) & (low >= high))
    return [inside, below]


class PairEngine:
    """Schedules over tables of tokens ``(src, dst)``; ``src`` is null at the root. ``sizes`` holds, after a counted run, the tokens created, moved, joined and deleted."""

    def __init__(self, store: NodeStore):
        self.store, self.sets = store, Engine(store)

    def _join(self, tokens: DataFrame, nodes: DataFrame, axis: str, up: bool) -> DataFrame:
        n = nodes.select(_node("n"))
        conds = _on(axis, "n", "src") if up else _on(axis, "dst", "n")
        if not self.store.spine and len(conds) > 1 and axis in ("descendant", "ancestor", "descendant-or-self", "ancestor-or-self"):
            del conds[1]  # nothing lies on a spine
        out = None
        for cond in conds:
            met = tokens.join(n, cond).select(*([F.col("n").alias("src"), "dst"] if up else ["src", F.col("n").alias("dst")]))
            out = met if out is None else out.union(met)
        return out

    def _gate(self, tokens: DataFrame, end: str, step: Step, mode: str, skip: int | None = None) -> DataFrame:
        """Reservations at either end of a token: only tokens whose node holds all filters stay."""
        if not any(k != skip for k in range(len(step.filters))):
            return tokens
        held = Nodes(tokens.select(f"{end}.*").dropDuplicates(ID), *self.store.anywhere(step.test), single=self.store.single)
        good = self.sets.gate(held, step, mode, skip).plain().select(*[F.col(c).alias(f"good_{c}") for c in ID])
        on = F.lit(True)
        for c in ID:
            on = on & (F.col(f"{end}.{c}") == F.col(f"good_{c}"))
        return tokens.join(good, on, "left_semi")

    def run(self, steps: tuple[Step, ...], plan: Schedule) -> DataFrame:
        """Tokens from the root to the target, each pair once."""
        plan.validate(steps)
        held: dict[tuple[int, int], DataFrame] = {}
        for op in plan.ops:
            if isinstance(op, Start):
                if op.state:
                    own = self.sets.started(steps, op, plan.filters).plain()
                    held[op.state, op.state] = own.select(_node("src"), _node("dst"))
                else:
                    held[0, 0] = None
                continue
            axis, low = steps[op.step - 1].axis, op.step - 1
            if op.up:
                at = next(k for k in held if k[0] == op.step)
                tokens, key = held.pop(at), (low, at[1])
                if not low:
                    keep = F.col("src.level") == 1 if axis == "child" else F.lit(axis in ("descendant", "descendant-or-self"))
                    tokens = tokens.where(keep).select(F.lit(None).cast(tokens.schema["src"].dataType).alias("src"), "dst").distinct()
                    if met := next((k for k in held if k[1] == 0), None):
                        held.pop(met)
                    held[key] = tokens
                    continue
                tokens = self._join(tokens, self.sets.nodes(steps[low - 1].test).plain(), axis, True)
            else:
                at = next(k for k in held if k[1] == low)
                tokens, key = held.pop(at), (at[0], op.step)
                nodes = self.sets.nodes(steps[op.step - 1].test).plain()
                if tokens is None:
                    keep = F.col("level") == 1 if axis == "child" else F.lit(axis in ("descendant", "descendant-or-self"))
                    found = nodes.where(keep).select(_node("dst"))
                    tokens = found.select(F.lit(None).cast(found.schema["dst"].dataType).alias("src"), "dst")
                else:
                    tokens = self._join(tokens, nodes, axis, False)
            end = key[0] if op.up else key[1]
            other = next((k for k in held if k[1 if op.up else 0] == end), None)
            if other:
                one, two = (held.pop(other), tokens) if op.up else (tokens, held.pop(other))
                key = (other[0], key[1]) if op.up else (key[0], other[1])
                if one is None:  # the root's own token
                    tokens = two
                else:
                    left, right = one.select("src", F.col("dst").alias("mid")), two.select(F.col("src").alias("mid2"), "dst")
                    tokens = left.join(right, _same("mid", "mid2", (("sp", "sp"), ("frag", "frag"), ("node_id", "node_id")))).select("src", "dst")
            else:
                tokens = self._gate(tokens, "src" if op.up else "dst", steps[end - 1], plan.filters)
            held[key] = tokens.distinct()
        return held[0, len(steps)]


def evaluate(store: NodeStore, query: str, plan: Schedule) -> DataFrame:
    """Answers of an absolute path, as the set engine gives them, through tokens with both ends."""
    return PairEngine(store).run(parse(query), plan).select("dst.*")


def evaluate_pairs(store: NodeStore, query: str, contexts: DataFrame) -> DataFrame:
    """``(src, dst)``: which nodes a relative path leads to from each of the given nodes (with the columns of ``NODE``), each pair once."""
    engine, steps = PairEngine(store), parse_relative(query)
    tokens = contexts.dropDuplicates(ID).select(_node("src"), _node("dst"))
    for step in steps:
        tokens = engine._join(tokens, engine.sets.nodes(step.test).plain(), step.axis, False)
        tokens = engine._gate(tokens.distinct(), "dst", step, "after")
    return tokens.distinct()
