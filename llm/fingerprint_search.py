"""Document fingerprints: weighted SimHash, permuted block tables for search, and the sensitivity query."""

from __future__ import annotations

import hashlib
import math
from collections import Counter
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from llm.common import materialise, partitions, pick, slices

BITS = 128
SEED = 7
SENSITIVITY = "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, hi long, lo long"


def fingerprint(text: bytes) -> bytes:
    """128 signed-bit votes of the words' bigrams (a lone word stands for itself), each weighted 1 + ln(count).

    Text without words gives zero bytes. Words are those between ASCII white space, A-Z lower-cased.
    """
    words = text.lower().split()
    if not words:
        return bytes(BITS // 8)
    terms = Counter(zip(words, words[1:])) if len(words) > 1 else Counter([(words[0],)])
    digest = xxhash.xxh3_128_digest
    raw = np.frombuffer(b"".join([digest(b" ".join(t), SEED) for t in terms]), np.uint8).reshape(-1, BITS // 8)
    counts = np.fromiter(terms.values(), np.int64, len(terms))
    total, votes = 0.0, np.zeros(BITS)
    for n in np.unique(counts):  # few different counts: whole-number votes for each, weighted once
        group, weight = raw[counts == n], 1 + math.log(n)
        total += weight * len(group)
        for at in range(0, len(group), 4096):
            votes += weight * np.unpackbits(group[at : at + 4096], axis=1).sum(axis=0, dtype=np.int64)
    return np.packbits(2 * votes > total).tobytes()


def likeness(a: bytes, b: bytes) -> float:
    return 1 - (int.from_bytes(a, "big") ^ int.from_bytes(b, "big")).bit_count() / BITS


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, fp)`` with the fingerprint as two longs ``hi`` and ``lo``; null text counts as empty."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            fps = [fingerprint(x or b"") for x in part.column("text").cast(pa.binary()).to_pylist()]
            ends = [[int.from_bytes(f[i : i + 8], "big", signed=True) for f in fps] for i in (0, 8)]
            yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), *[pa.array(x, pa.int64()) for x in ends]], ["doc_id", "hi", "lo"])

    return pick(docs, doc_id=id_col, text=text_col).mapInArrow(run, "doc_id long, hi long, lo long")


def _tables(radius: int, blocks: int) -> list[tuple[int, int]]:
    """Masks (hi, lo) of the permuted tables: each puts ``blocks - radius`` of the blocks first, and some table's first bits agree for any pair within the radius."""
    if not 0 <= radius < blocks <= BITS:
        raise ValueError("need 0 <= radius < blocks")
    edges = [BITS * i // blocks for i in range(blocks + 1)]
    masks = []
    for kept in combinations(range(blocks), blocks - radius):
        whole = sum((1 << edges[k + 1]) - (1 << edges[k]) for k in kept)
        masks.append(tuple(x - (1 << 64) if x >> 63 else x for x in (whole >> 64, whole & (1 << 64) - 1)))
    return masks


def search(queries: DataFrame, fps: DataFrame, radius: int = 6, blocks: int = 8) -> DataFrame:
    """All ``(query_id, doc_id, distance)`` with fingerprints within ``radius`` bits, exactly.

    Both sides are tables of ``(doc_id, hi, lo)``. Distinct fingerprints are matched, so copies meet once; the matches
    are given for one id of each fingerprint, the least (join on ``hi, lo`` for the other copies).
    """
    masks = F.array(*[F.struct(F.lit(i).alias("table"), F.lit(h).cast("long").alias("mh"), F.lit(m).cast("long").alias("ml")) for i, (h, m) in enumerate(_tables(radius, blocks))])

    def keyed(df: DataFrame, name: str) -> DataFrame:
        one = df.groupBy("hi", "lo").agg(F.min("doc_id").alias(name)).withColumn("t", F.explode(masks))
        hi, lo = F.col("hi").bitwiseAND(F.col("t.mh")), F.col("lo").bitwiseAND(F.col("t.ml"))
        return one.select(name, F.col("hi").alias(f"{name}_hi"), F.col("lo").alias(f"{name}_lo"), F.col("t.table").alias("table"), hi.alias("kh"), lo.alias("kl"))

    bits = lambda x: F.bit_count(F.col(f"query_id_{x}").bitwiseXOR(F.col(f"doc_id_{x}")))
    met = keyed(queries, "query_id").join(keyed(fps, "doc_id"), ["table", "kh", "kl"])
    return met.select("query_id", "doc_id", (bits("hi") + bits("lo")).alias("distance")).where(F.col("distance") <= radius).distinct()


def with_next(docs: DataFrame, tasks: int | None = None) -> DataFrame:
    """Rows dealt to tasks by descending id, each task's rows followed by a copy of the row after its last one.

    Columns ``bucket, turn, doc_id, text, extra``; within a bucket, order by ``turn, doc_id desc``. Bounds are
    approximate quantiles of the ids, as many as tasks, and so is the list of rows that are copied. Null ids come last,
    equal ids in the order of their texts' hashes.
    """
    spark = docs.sparkSession
    tasks = tasks or 2 * partitions(spark)
    ids = docs.agg(F.percentile_approx("doc_id", [i / tasks for i in range(1, tasks)], 10 * tasks).alias("q") if tasks > 1 else F.array().cast("array<long>").alias("q"), F.count("*").alias("n")).first()
    bounds = sorted({int(x) for x in ids["q"] or []}, reverse=True)
    tie = F.xxhash64("text")
    bucket = F.lit(0)
    if bounds:
        bucket = F.size(F.filter(F.array(*[F.lit(b).cast("long") for b in bounds]), lambda b: F.col("doc_id").isNull() | (b >= F.col("doc_id"))))
    dealt = docs.select(bucket.alias("bucket"), "doc_id", "text", tie.alias("tie"))
    first = dealt.select("bucket", "doc_id", "tie").groupBy("bucket").agg(F.min(F.struct(F.coalesce(-F.col("doc_id"), F.lit((1 << 63) - 1)).alias("k"), "tie", "doc_id")).alias("f")).orderBy("bucket").collect()
    if not first:
        return dealt.select("bucket", F.lit(0).alias("turn"), "doc_id", "text", "tie", F.lit(False).alias("extra"))
    after = {r["bucket"]: first[i - 1]["bucket"] for i, r in enumerate(first)}  # whose rows this bucket's first one follows
    heads = spark.createDataFrame([(after[r["bucket"]], r["f"]["doc_id"], r["f"]["tie"]) for r in first], "to int, head long, head_tie long")
    copied = dealt.join(F.broadcast(heads), F.col("doc_id").eqNullSafe(F.col("head")) & (F.col("tie") == F.col("head_tie")))
    copied = copied.select(F.col("to").alias("bucket"), F.lit(1).alias("turn"), "doc_id", "text", "tie", F.lit(True).alias("extra"))
    rows = dealt.select("bucket", F.lit(0).alias("turn"), "doc_id", "text", "tie", F.lit(False).alias("extra")).union(copied)
    return rows.repartitionById(len(bounds) + 1, F.col("bucket")).sortWithinPartitions("bucket", "turn", F.col("doc_id").desc_nulls_last(), "tie")


def edited(text: str, following: str) -> str:
    """The last third (rounded down) of ``text``'s code points replaced by the first as many of ``following``."""
    k = len(text) // 3
    return text[: len(text) - k] + following[:k]


def sensitivity(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of every text and of its edited text, with the likeness to the edited and to the next text.

    The next text is that of the next lower id, after the last that of the first; a lone row is followed by itself.
    Null texts are empty, repeated rows are rows of their own. Returns doc_id, n_chars, edited_sha256, fingerprint,
    edited_fingerprint, near_edited, near_next, and the fingerprint as two longs ``hi`` and ``lo``.
    """
    docs = docs.select(docs[id_col].alias("doc_id"), F.coalesce(docs[text_col], F.lit("")).alias("text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        before, out = None, []
        for part in slices(batches):
            for bucket, doc_id, raw, extra in zip(part.column("bucket").to_pylist(), part.column("doc_id").to_pylist(), part.column("text").cast(pa.binary()).to_pylist(), part.column("extra").to_pylist()):
                fp = fingerprint(raw)
                if before and before[0] == bucket:
                    _, last_id, last, last_fp = before
                    text = last.decode("utf-8", "replace")
                    new = edited(text, raw[: 4 * (len(text) // 3)].decode("utf-8", "ignore")).encode()
                    new_fp = fingerprint(new) if new != last else last_fp
                    ends = [int.from_bytes(last_fp[i : i + 8], "big", signed=True) for i in (0, 8)]
                    out.append((last_id, len(text), hashlib.sha256(new).hexdigest(), last_fp.hex(), new_fp.hex(), likeness(last_fp, new_fp), likeness(last_fp, fp), *ends))
                before = None if extra else (bucket, doc_id, raw, fp)
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*out), (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64(), pa.int64(), pa.int64()))], [c.split()[0] for c in SENSITIVITY.split(", ")])
                out = []

    return with_next(docs).mapInArrow(run, SENSITIVITY)


def with_neighbours(rows: DataFrame, asked: Column, radius: int = 3, blocks: int = 4) -> DataFrame:
    """``rows(doc_id, hi, lo, ...)``, a written table, with ``n_near``: how many other fingerprints of all rows lie within the radius.

    The rows for which ``asked`` holds are queries, searched through the block tables; others have null. Equal fingerprints count once.
    """
    fps = rows.select("doc_id", "hi", "lo")
    met = search(fps.where(asked), fps, radius, blocks).groupBy("query_id").agg(F.count(F.when(F.col("distance") > 0, 1)).alias("n_near"))
    heads = fps.where(asked).groupBy("hi", "lo").agg(F.min("doc_id").alias("query_id")).join(met, "query_id").select("hi", "lo", "n_near")
    told = rows.where(asked).join(heads, ["hi", "lo"]).select(*rows.columns, "n_near")
    return rows.where(~F.coalesce(asked, F.lit(False))).withColumn("n_near", F.lit(None).cast("long")).union(told)


def query(spark, sf_dir: str) -> DataFrame:
    rows = materialise(sensitivity(spark.read.parquet(f"{sf_dir}/documents.parquet")), "sensitivity")
    return with_neighbours(rows, F.col("doc_id") % 100 == 0).drop("hi", "lo")
