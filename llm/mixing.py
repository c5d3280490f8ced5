"""Mixing by iterative proportional fitting: token weights raked to source, language and topic shares, then sampling."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from llm.common import WORD_REGEX, materialise

OTHER = "(other)"
#: Production targets. Values that a dimension does not name count as (other), so the table of cells never grows with the data.
SOURCES = {f"src{i}": 1.0 for i in range(20)} | {OTHER: 1.0}
LANGUAGES = {"en": 55.0, "de": 15.0, "fr": 15.0, "es": 13.0, OTHER: 2.0}
TOPICS = {"prose": 80.0, "table": 8.0, "symbols": 4.0, "shouting": 4.0, "brief": 4.0}
#: Share of upper case among all letters of a whole text from which it counts as shouting.
SHOUTING = 0.9
FRACTION, ROUNDS, TOLERANCE, SEED = 0.4, 500, 1e-9, 11


def topic(text: Column) -> Column:
    """The topic, by the register that a text's form shows (its subject is not learnt); null text gives null."""
    n = F.greatest(F.length(text), F.lit(1))
    share = lambda p: F.regexp_count(text, F.lit(p)) / n
    capitals = F.regexp_count(text, F.lit(r"\p{Lu}"))
    letters = F.length(F.regexp_replace(text, r"\P{L}+", ""))
    shouting = (capitals > 0) & (capitals >= SHOUTING * letters)
    return F.when(F.coalesce(F.length(text), F.lit(0)) < 200, "brief").when(share(r"\|") > 0.02, "table").when(share(r"[#*$%&<>]") > 0.05, "symbols").when(shouting, "shouting").otherwise("prose")


def rake(tokens: np.ndarray, targets: list[np.ndarray], fraction: float, rounds: int = ROUNDS, tolerance: float = TOLERANCE) -> np.ndarray:
    """Expected tokens of each cell, at most those it has, whose margins are in proportion to the targets as far as they can be.

    Iterative proportional fitting over every dimension in turn; cells that would need more tokens than they have are
    filled, and the others fitted on. Target shares of values without tokens are shared out among the rest.
    """
    total = tokens.sum() * fraction
    out = tokens * fraction
    if not total:
        return out
    goals = []
    for d, t in enumerate(targets):
        own = tokens.sum(axis=tuple(i for i in range(tokens.ndim) if i != d))
        g = np.where(own > 0, t, 0.0)
        goals.append(total * (g / g.sum() if g.sum() else own / own.sum()))
    for _ in range(rounds):
        last = out
        for d, goal in enumerate(goals):
            axes = tuple(i for i in range(tokens.ndim) if i != d)
            margin = out.sum(axis=axes)
            factor = np.divide(goal, margin, out=np.zeros_like(goal), where=margin > 0)
            out = np.minimum(out * np.expand_dims(factor, axes), tokens)
        if np.abs(out - last).max() <= tolerance * total:
            break
    return out


def cells_of(rows: DataFrame, keys: list[list[str]]) -> np.ndarray:
    """Tokens by cell of ``rows(d0, d1, d2, tokens)``: at most one row for each cell of the targets reaches the driver."""
    out, at = np.zeros([len(k) for k in keys]), [{v: i for i, v in enumerate(k)} for k in keys]
    for r in rows.groupBy("d0", "d1", "d2").agg(F.sum("tokens").alias("n")).collect():
        out[tuple(a[r[i]] for i, a in enumerate(at))] = r["n"]
    return out


def mix(docs: DataFrame, keep: list[str] | None = None, sources: dict[str, float] = SOURCES, languages: dict[str, float] = LANGUAGES, topics: dict[str, float] = TOPICS, fraction: float = FRACTION, seed: int = SEED) -> DataFrame:
    """``(row, tokens, topic, weight, probability, sampled)`` for every row of ``docs``; ``row`` is a struct of its columns, or of those in ``keep``.

    Tokens are words between white space. A row is sampled with its cell's expected tokens over the tokens it has, by a
    hash of its id and text, so the choice does not depend on tasks; equal rows share their fate. ``weight`` is a
    sampled row's inverse probability. Null source, language or text count as (other), (other) and brief; rows without words
    have probability 0, an empty table gives none. Texts are read once: what they amount to is written, with ``row``.
    """
    named = lambda c, t: F.when(c.isin(*t), c).otherwise(OTHER)
    text = docs["text"]
    dims = [named(docs["source"], sources), named(docs["lang"], languages), F.coalesce(topic(text), F.lit("brief"))]
    words = F.coalesce(F.regexp_count(text, F.lit(WORD_REGEX)), F.lit(0)).cast("long")
    roll = F.shiftrightunsigned(F.xxhash64(F.lit(seed), docs["doc_id"], text), 11) / float(1 << 53)
    row = F.struct(*[docs[c] for c in keep or docs.columns])
    own = materialise(docs.select(row.alias("row"), words.alias("tokens"), *[d.alias(f"d{i}") for i, d in enumerate(dims)], roll.alias("roll")), "described")
    keys = [list(dict.fromkeys([*t, OTHER])) for t in (sources, languages, topics)]
    cells = cells_of(own, keys)
    goals = [np.array([t.get(k, 0.0) for k in ks]) for ks, t in zip(keys, (sources, languages, topics))]
    kept = rake(cells, goals, fraction)
    chance = np.divide(kept, cells, out=np.zeros_like(cells), where=cells > 0)
    index = [F.element_at(F.create_map(*[F.lit(x) for i, v in enumerate(k) for x in (v, i)]), F.col(f"d{n}")) for n, k in enumerate(keys)]
    table = F.lit([float(x) for x in chance.ravel()])
    p = F.element_at(table, (index[0] * len(keys[1]) + index[1]) * len(keys[2]) + index[2] + 1)
    out = own.withColumn("probability", F.when(F.col("tokens") == 0, 0.0).otherwise(p)).withColumn("sampled", F.col("roll") < F.col("probability"))
    return out.select("row", "tokens", F.col("d2").alias("topic"), F.when(F.col("sampled"), 1 / F.col("probability")).alias("weight"), "probability", "sampled")


def sample(docs: DataFrame, **targets) -> DataFrame:
    """The sampled rows of ``docs``, with their own columns, whatever their names; see :func:`mix` for odd rows."""
    return mix(docs, **targets).where("sampled").select("row.*")


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang", "source")
    return mix(docs, ["doc_id", "source", "lang"]).select("row.*", "topic", "tokens", "probability", "weight", "sampled")
