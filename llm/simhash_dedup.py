"""SimHash near-duplicates by meet-in-the-middle ball hashing."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from llm.common import as_bytes, joined, materialise, pick, remove, slices
from llm.components import components

RADIUS = 3
SEED = 42
HALF = 32
#: Least hashes that a sketch keeps (16 bits each), and the bands that bring likenesses of 0.8 together: 1 - (1 - 0.8**5)**24 is over 0.9999.
SKETCH, BANDS, BAND_ROWS = 128, 24, 5
#: Buckets of at most so many texts compare all of them with each other at once; of crowded ones, blocks of BLOCK texts are compared with each other.
CROWD, BLOCK = 4, 128
#: Pairs whose sketches agree in a smaller share are not verified: at a likeness of 0.8, 128 independent places do so once in 10^7 pairs.
PLAUSIBLE = 0.6
#: Likeness of two texts' sets of shingle hashes at which they are near-duplicates. Sketches only bring candidates together; sets decide.
LIKENESS = 0.8


def shingle_hashes(text: bytes, shingle: int) -> np.ndarray:
    """XXH64 of the word shingles in order, repeats included, as rows of 8 big-endian bytes; A-Z is lower-cased."""
    words = text.lower().split()
    if not words:
        return np.zeros((0, 8), np.uint8)
    if len(words) <= shingle:
        grams = [b" ".join(words)]
    else:
        joined, ends, at = b" ".join(words), [], -1
        for w in words:
            at += len(w) + 1
            ends.append(at)
        starts = [0, *[e + 1 for e in ends[: len(words) - shingle]]]
        grams = [joined[a:b] for a, b in zip(starts, ends[shingle - 1 :])]
    digest = xxhash.xxh64_digest
    return np.frombuffer(b"".join([digest(g, SEED) for g in grams]), np.uint8).reshape(-1, 8)


def fingerprint(text: bytes, shingle: int) -> int:
    """64-bit SimHash of the word shingles (repeats count); no word gives zero."""
    return _fold(shingle_hashes(text, shingle))


def _fold(raw: np.ndarray) -> int:
    votes = np.zeros(64, np.int64)
    for at in range(0, len(raw), 8192):
        votes += np.unpackbits(raw[at : at + 8192], axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * votes > len(raw)).tobytes(), "big", signed=True)


_DRAWS = np.random.default_rng(8).integers(0, 1 << 64, (2, SKETCH, 1), np.uint64) | np.uint64(1)


def sketch(raw: np.ndarray) -> bytes | None:
    """16 bits of each of SKETCH least hashes of a text's shingles; None without shingles."""
    if not len(raw):
        return None
    hashes, least = raw.view(">u8").ravel().astype(np.uint64), np.full(SKETCH, np.iinfo(np.uint64).max)
    for at in range(0, len(hashes), 2048):
        least = np.minimum(least, ((hashes[at : at + 2048] ^ _DRAWS[0]) * _DRAWS[1]).min(axis=1))
    return ((least * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(48)).astype("<u2").tobytes()


def fingerprints(docs: DataFrame, shingle: int = 3, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, fp)`` for every row; null text counts as empty (fingerprint zero)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            fps = [fingerprint(t, shingle) for t in as_bytes(part.column("text"))]
            yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array(fps, pa.int64())], ["doc_id", "fp"])

    return pick(docs, doc_id=id_col, text=text_col).mapInArrow(run, "doc_id long, fp long")


def sketches(docs: DataFrame, shingle: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, fp, sketch)`` for every row; the sketch of a text without words is null."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            hashes = [shingle_hashes(t, shingle) for t in as_bytes(part.column("text"))]
            columns = [part.column("doc_id").cast(pa.int64()), pa.array(map(_fold, hashes), pa.int64()), pa.array(map(sketch, hashes), pa.binary())]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "fp", "sketch"])

    return pick(docs, doc_id=id_col, text=text_col).mapInArrow(run, "doc_id long, fp long, sketch binary")


def shingle_sets(docs: DataFrame, shingle: int = 5, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, fp, hashes)`` for every row, the hashes being the distinct ones of its shingles, in order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            raw = [shingle_hashes(t, shingle) for t in as_bytes(part.column("text"))]
            sets = [np.unique(r.view(">u8").ravel().astype("<u8")).tobytes() for r in raw]
            yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array(map(_fold, raw), pa.int64()), pa.array(sets, pa.binary())], ["doc_id", "fp", "hashes"])

    return pick(docs, doc_id=id_col, text=text_col).mapInArrow(run, "doc_id long, fp long, hashes binary")


def band(i: int):
    """The i-th band of a sketch."""
    return F.substring("sketch", 1 + i * 2 * BAND_ROWS, 2 * BAND_ROWS)


def memberships(nodes: DataFrame) -> DataFrame:
    """``(node, key)`` of ``nodes(node, sketch)``: the buckets of the sketches' bands."""
    keys = F.array(*[F.xxhash64(F.lit(i), band(i)) for i in range(BANDS)])
    return nodes.where("sketch is not null").select("node", F.explode(keys).alias("key"))


def candidates(members: DataFrame) -> DataFrame:
    """``members(node, key)`` to the pairs ``(a, b)`` that a bucket brings together.

    In buckets of up to CROWD nodes these are all pairs, at most (CROWD - 1) / 2 for each node. In larger ones each node meets the
    least and the largest one, which links most copies; all that is left to compare there after that is compared in blocks (see :func:`rest`).
    """
    sizes = members.groupBy("key").agg(F.count("*").alias("n"), F.min("node").alias("low"), F.max("node").alias("high")).where("low < high")
    known = joined(members.select("node", "key"), sizes, "key")
    few = known.where(F.col("n") <= CROWD)
    pairs = joined(few.select("key", F.col("node").alias("a")), few.select("key", F.col("node").alias("b")), "key").where("a < b").select("a", "b")
    many = known.where(F.col("n") > CROWD).select("node", F.explode(F.array("low", "high")).alias("hub")).where("node <> hub")
    return pairs.union(many.select(F.least("node", "hub"), F.greatest("node", "hub"))).distinct()


def crowds(members: DataFrame, labels: DataFrame) -> DataFrame:
    """Members of buckets of over CROWD nodes that are not all one component by now, with their ``label``."""
    own = joined(members, labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
    open_ = own.groupBy("key").agg(F.count("*").alias("n"), F.min("label").alias("l"), F.max("label").alias("h")).where((F.col("n") > CROWD) & (F.col("l") < F.col("h"))).select("key")
    return joined(own, open_, "key")


def blocks(members: DataFrame) -> DataFrame:
    """``members(node, key, label)`` to ``(node, label, key, one, two, side)``: every two members of a bucket with different labels share a ``(key, one, two)``, on different sides unless one = two.

    A label of at least BLOCK members in a bucket has blocks of its own, which need not meet each other; the others share blocks. So a
    group of copies that are linked by now is sent only once for each block of other members.
    """
    counts = members.groupBy("key", "label").agg(F.count("*").alias("n"))
    counts = counts.withColumn("own", F.col("n") >= BLOCK)
    shared = counts.where(~F.col("own")).groupBy("key").agg(F.sum("n").alias("n"))
    part = lambda n: F.ceil(F.col(n) / BLOCK).cast("int")
    big = counts.where("own").select("key", "label", part("n").alias("parts"))
    small = shared.select("key", F.lit(None).cast("long").alias("label"), part("n").alias("parts"))
    units = big.union(small).select("key", "label", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part")).select("key", F.struct("label", "part").alias("unit"))
    other = units.select("key", F.col("unit").alias("two"))
    apart_ = (F.col("one.label").isNull() & F.col("two.label").isNull()) | ~F.col("one.label").eqNullSafe(F.col("two.label"))
    pairs = joined(units.withColumnRenamed("unit", "one"), other, "key").where((F.col("one") <= F.col("two")) & apart_)
    sides = pairs.select("key", "one", "two", F.explode(F.when(F.col("one") == F.col("two"), F.array("one")).otherwise(F.array("one", "two"))).alias("unit"))
    sides = sides.select("key", F.xxhash64("unit").alias("unit"), F.xxhash64("one").alias("one"), F.xxhash64("two").alias("two"), (F.col("unit") == F.col("two")).alias("side"))
    told = joined(joined(members, big.withColumnRenamed("parts", "own"), ["key", "label"], "left"), small.select("key", F.col("parts").alias("shared")), "key", "left")
    unit = F.when(F.col("own").isNull(), F.struct(F.lit(None).cast("long").alias("label"), F.pmod(F.xxhash64("label", "node"), F.col("shared")).cast("int").alias("part")))
    unit = unit.otherwise(F.struct("label", F.pmod(F.xxhash64("label", "node"), F.col("own")).cast("int").alias("part")))
    return joined(told.select("key", "node", "label", F.xxhash64(unit).alias("unit")), sides, ["key", "unit"]).select("node", "label", "key", "one", "two", "side")


def same_set(x: np.ndarray, y: np.ndarray, likeness: float) -> bool:
    """Whether two sets of distinct hashes share at least ``likeness`` of their union."""
    least, most = sorted((len(x), len(y)))
    same = len(np.intersect1d(x, y, assume_unique=True)) if least >= likeness * most else 0
    return same >= likeness * (least + most - same)


def spanning(node: list[int], label: list[int], side: list[bool], sketched: np.ndarray, held: list[np.ndarray], likeness: float, within: bool, least: float = PLAUSIBLE) -> list[tuple[int, int]]:
    """Links that join up, beside the labels, all members of a block (``within``) or of two, of which any two of different labels are so alike."""
    root = {x: x for x in label}

    def top(x: int) -> int:
        while root[x] != x:
            root[x] = x = root[root[x]]
        return x

    out, labels, sides = [], np.array(label), np.array(side)
    for i in range(len(node) - 1):
        due = labels[i + 1 :] != labels[i]
        if not within:
            due &= sides[i + 1 :] != sides[i]
        js = i + 1 + np.flatnonzero(due)
        for j in js[(sketched[js] == sketched[i]).sum(axis=1) >= least * SKETCH].tolist():
            one, two = top(label[i]), top(label[j])
            if one != two and same_set(held[i], held[j], likeness):
                root[max(one, two)] = min(one, two)
                out.append((min(node[i], node[j]), max(node[i], node[j])))
    return out


def rest(members: DataFrame, nodes: DataFrame, docs: DataFrame, likeness: float, shingle: int, id_col: str, text_col: str) -> DataFrame:
    """Links between members of crowded buckets ``members(node, key, label)``: all that have different labels are compared, however many a bucket holds; written.

    Blocks bring sketches and sets to each other, and give back only links that join members which are not linked yet: rows stay in
    proportion to the blocks' members though their comparisons do not.
    """
    ends = materialise(joined(nodes, members.select("node").distinct(), "node").select("node", "fp", "sketch"), "crowd-nodes")
    held = materialise(hashed(ends, docs, shingle, id_col, text_col), "crowd-sets")
    known = joined(ends.select("node", "sketch"), held, "node")
    sent = joined(blocks(members), known, "node")

    def run(batch: pa.Table) -> pa.Table:
        c = {k: batch.column(k).to_pylist() for k in ("node", "label", "side", "sketch", "hashes")}
        within = batch.column("one")[0].as_py() == batch.column("two")[0].as_py()
        sets = [np.frombuffer(x, "<u8") for x in c["hashes"]]
        found = spanning(c["node"], c["label"], c["side"], np.frombuffer(b"".join(c["sketch"]), "<u2").reshape(-1, SKETCH), sets, likeness, within)
        return pa.table({"a": pa.array([x for x, _ in found], pa.int64()), "b": pa.array([y for _, y in found], pa.int64())})

    out = materialise(sent.groupBy("key", "one", "two").applyInArrow(run, "a long, b long").distinct(), "crowd-links")
    remove(ends)
    remove(held)
    return out


def plausible(pairs: DataFrame, nodes: DataFrame, least: float = PLAUSIBLE) -> DataFrame:
    """The ``pairs(a, b)`` whose sketches agree in at least that share of their places."""
    held = nodes.select("node", "sketch")
    both = joined(joined(pairs, held.toDF("a", "sa"), "a"), held.toDF("b", "sb"), "b").select("a", "b", "sa", "sb")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches, 4096):
            one, two = (np.frombuffer(b"".join(part.column(c).to_pylist()), "<u2").reshape(-1, SKETCH) for c in ("sa", "sb"))
            yield part.select(["a", "b"]).filter(pa.array((one == two).sum(axis=1) >= least * SKETCH))

    return both.mapInArrow(run, "a long, b long")


def verified(pairs: DataFrame, held: DataFrame, likeness: float) -> DataFrame:
    """The ``pairs(a, b)`` whose sets in ``held(node, hashes)`` share at least ``likeness`` of their union."""
    both = joined(joined(pairs, held.toDF("a", "sa"), "a"), held.toDF("b", "sb"), "b").select("a", "b", "sa", "sb")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in slices(batches):
            keep = [same_set(np.frombuffer(x.as_buffer(), "<u8"), np.frombuffer(y.as_buffer(), "<u8"), likeness) for x, y in zip(part.column("sa"), part.column("sb"))]
            yield part.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return both.mapInArrow(run, "a long, b long")


def hashed(ends: DataFrame, docs: DataFrame, shingle: int, id_col: str, text_col: str) -> DataFrame:
    """``(node, hashes)`` of ``ends(node, fp)``, one row each; only their texts are hashed again."""
    texts = docs.join(ends.select(F.col("node").alias("__node")).hint("shuffle_hash"), docs[id_col] == F.col("__node"), "left_semi")
    held = shingle_sets(texts, shingle, id_col, text_col).withColumnRenamed("doc_id", "node")
    return joined(held, ends.select("node", "fp"), ["node", "fp"], "left_semi").dropDuplicates(["node"]).select("node", "hashes")


def compared(pairs: DataFrame, nodes: DataFrame, docs: DataFrame, likeness: float, shingle: int, id_col: str, text_col: str) -> DataFrame:
    """The ``pairs(a, b)`` whose texts' shingle sets are exactly so alike, written."""
    pairs = materialise(plausible(pairs, nodes), "candidates")
    ends = materialise(joined(nodes, pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "node").select("node", "fp"), "candidate-nodes")
    held = materialise(hashed(ends, docs, shingle, id_col, text_col), "shingle-sets")
    out = materialise(verified(pairs, held, likeness), "alike")
    for table in (pairs, ends, held):
        remove(table)
    return out


def apart(pairs: DataFrame, labels: DataFrame) -> DataFrame:
    """The ``pairs(a, b)`` whose nodes are of different components by ``labels(node, label)``; nodes without a label are their own."""
    told = joined(joined(pairs, labels.toDF("a", "la"), "a", "left"), labels.toDF("b", "lb"), "b", "left")
    return told.where(F.coalesce("la", "a") != F.coalesce("lb", "b")).select("a", "b")


def alike(nodes: DataFrame, known: DataFrame, docs: DataFrame, likeness: float, shingle: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Links ``(a, b)`` of ``nodes(node, fp, sketch)``, with those ``known``, whose texts' shingle sets are exactly so alike; written.

    At first every node is compared with the least one that it meets; of its other pairs, only those whose nodes are not linked by
    then. Crowded buckets, whose nodes meet two others only, are compared in full after that, unless all their nodes are linked.
    """
    members, links = materialise(memberships(nodes), "bands"), known
    met = materialise(candidates(members), "met")
    for pairs in (met.groupBy("b").agg(F.min("a").alias("a")).select("a", "b"), met):
        pairs = pairs if pairs is not met else apart(met, labels)
        links = links.union(compared(pairs, nodes, docs, likeness, shingle, id_col, text_col))
        labels = components(links, "simhash-so-far")
    remove(met)
    left = materialise(crowds(members, labels), "crowds")
    remove(members)
    return links if left.isEmpty() else links.union(rest(left.select("node", "key", "label"), nodes, docs, likeness, shingle, id_col, text_col))


def ball(radius: int) -> list[int]:
    """Masks that change up to ``radius`` bits, as signed longs.

    For two changed bits only pairs within one half are needed: of three differing bits, two lie in the same half.
    """
    signed = lambda m: m - (1 << 64) if m >> 63 else m
    masks = [0, *[1 << i for i in range(64)]]
    if radius > 1:
        masks += [1 << i | 1 << j for h in (0, HALF) for i in range(h, h + HALF) for j in range(i + 1, h + HALF)]
    return [signed(m) for m in masks]


def _array(values: list[int]):
    return F.array(*[F.lit(v).cast("long") for v in values])


def _half_keys(fp, masks: list[int]):
    """Keys of both halves, each changed by every mask; the half's number is part of the key."""

    def keys(half, number: int):
        return F.transform(_array(masks), lambda m: half.bitwiseXOR(m).bitwiseOR(F.lit(number << 33)))

    return F.explode(F.flatten(F.array(keys(fp.bitwiseAND(F.lit(0xFFFFFFFF)), 0), keys(F.shiftrightunsigned(fp, 32), 1))))


def links(nodes: DataFrame) -> DataFrame:
    """``nodes(node, fp)``, one row per distinct fingerprint, to ``(a, b)`` that connect exactly what lies within 3 bits.

    First, every fingerprint emits the variants of each of its halves within half the radius (one bit); it goes on only
    if another fingerprint has such a half, as three differing bits leave one half with at most one. Those that go on
    emit their whole variants: one bit away, and two bits away for odd parity. Two fingerprints at distance 1 or 3 differ in parity, those
    at distance 2 meet halfway, so every pair within the radius meets at some variant. Of those that meet at a variant
    at distances d1 <= 1 and d2 <= 2, all are within 3 bits of the least member with d1 <= 1: linking to that one
    verifies and keeps every connection with rows in proportion to the variants, however many meet.
    """
    halves = nodes.select(_half_keys(F.col("fp"), [0]).alias("key")).groupBy("key").agg(F.count("*").alias("held"))
    flips = [0, *[1 << i for i in range(HALF)]]
    near = nodes.select("node", "fp", _half_keys(F.col("fp"), flips).alias("key"))
    own = (F.col("key") == F.col("fp").bitwiseAND(F.lit(0xFFFFFFFF))) | (F.col("key") == F.shiftrightunsigned("fp", 32).bitwiseOR(F.lit(1 << 33)))
    near = near.withColumn("least", F.when(own, 2).otherwise(1))
    live = joined(near, halves, "key").where("held >= least").select("node", "fp").distinct()
    odd = F.bit_count("fp") % 2 == 1
    variants = live.select("node", "fp", F.explode(F.when(odd, _array(ball(2))).otherwise(_array(ball(1)))).alias("mask"))
    variants = variants.select(F.col("fp").bitwiseXOR(F.col("mask")).alias("variant"), "node", (F.bit_count("mask") <= 1).alias("close"))
    met = Window.partitionBy("variant")
    near = variants.select("node", F.min(F.when(F.col("close"), F.col("node"))).over(met).alias("hub"))
    return near.where("node <> hub").select(F.col("hub").alias("a"), F.col("node").alias("b")).distinct()


def near_duplicates(docs: DataFrame, shingle: int = 3, id_col: str = "doc_id", text_col: str = "text", likeness: float | None = None) -> DataFrame:
    """``(doc_id, fp, component_id)`` per row of ``docs``.

    Fingerprints within 3 bits link; ``component_id`` is the least doc_id reachable. With ``likeness``, texts whose
    shingle sets are at least so alike link as well: three bits of a fingerprint hold only the closest copies.
    Equal texts share a fingerprint and so a component; rows with a null id join no others and take the component of
    their fingerprint, if it has one. Repeated rows come back as often as they came. Empty tables give empty results.
    """
    fps = materialise(fingerprints(docs, shingle, id_col, text_col) if likeness is None else sketches(docs, shingle, id_col, text_col), "fingerprints")
    nodes = materialise(fps.where("doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("node")), "nodes")
    linked = links(nodes.select("node", "fp"))
    extra = []
    if likeness is not None:
        extra = materialise(joined(nodes, fps.select(F.col("doc_id").alias("node"), "fp", "sketch"), ["node", "fp"]).dropDuplicates(["node", "fp"]), "sketches")
        linked = alike(extra, materialise(linked, "ball-links"), docs, likeness, shingle, id_col, text_col)
        extra = [extra]
    labels = components(linked, "simhash")
    whole = joined(nodes, labels, "node", "left").select("fp", F.coalesce("label", "node").alias("component_id"))
    whole = materialise(whole, "classes")
    for table in (labels, nodes, *extra):
        remove(table)
    return joined(fps, whole, "fp", "left").select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, shingle: int = 5, id_col: str = "doc_id", text_col: str = "text", likeness: float = LIKENESS) -> DataFrame:
    """The rows of ``docs`` whose id is the least of its near-duplicate component (rows without an id stay)."""
    classes = near_duplicates(docs, shingle, id_col, text_col, likeness)
    dropped = classes.where("doc_id is not null and doc_id <> component_id").select(F.col("doc_id").alias("__dropped")).distinct()
    return docs.join(dropped.hint("shuffle_hash"), docs[id_col] == dropped["__dropped"], "left_anti")


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return near_duplicates(docs).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
