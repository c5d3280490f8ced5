"""Packing along a Hilbert curve: neighbouring documents share training sequences."""

from __future__ import annotations

import json
import os
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from llm.common import as_bytes, materialise, partitions, pick, slices

LENGTH = 4096
DIMS, BITS, BUCKETS = 4, 15, 256
#: Distinct words whose ids a worker keeps, and tokens of a range partition, about.
CACHE, RANGE_TOKENS = 600_000, 1 << 26
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


#: The normaliser and the pre-tokenizer whose work the fast path below does itself.
SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
NORMALISERS = [("NFC", None), ("Replace", r"\s+"), ("Lowercase", None)]
#: Code points below this are their own normal form C and have lower-case forms that need no context.
LATIN = 0x250


def _byte_letters() -> dict[int, str]:
    """Byte-level BPE's spelling of each Latin code point: printable bytes stand for themselves, the others follow from 256 on."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    letter = {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(sorted({*range(256)} - shown))}
    return {c: "".join(letter[b] for b in chr(c).encode()) for c in range(LATIN)}


class Encoder(dict):
    """Ids (little-endian unsigned 32-bit) by white-space chunk; the tokenizer drops white space, so chunks are independent.

    A chunk seen for the first time is split here and its pieces go to the BPE model alone, if it is of printable Latin code
    points and holds no special token's text; any other chunk, or another tokenizer's, goes through the whole tokenizer.
    """

    def __init__(self, path: str):
        super().__init__()
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.raw = [i.to_bytes(4, "little") for i in range(self.tokenizer.get_vocab_size())]
        made = json.loads(self.tokenizer.to_str())
        steps = [(n["type"], n.get("pattern", {}).get("Regex")) for n in (made["normalizer"] or {}).get("normalizers", [])]
        cuts = (made["pre_tokenizer"] or {}).get("pretokenizers", [])
        self.known = steps == NORMALISERS and len(cuts) == 2 and cuts[0].get("pattern") == {"Regex": SPLIT} and cuts[0]["invert"] and cuts[1]["type"] == "ByteLevel" and not cuts[1]["add_prefix_space"] and not cuts[1]["use_regex"]
        self.split = regex.compile(SPLIT).findall
        self.letters = _byte_letters()
        self.special = regex.compile("|".join(regex.escape(t["content"]) for t in made["added_tokens"]) or "(?!)").search
        self.pieces: dict[str, bytes] = {}

    def _piece(self, piece: str) -> bytes:
        ids = b"".join([self.raw[t.id] for t in self.model.tokenize(piece.translate(self.letters))])
        if len(self.pieces) < CACHE:
            self.pieces[piece] = ids
        return ids

    def __missing__(self, chunk: bytes) -> bytes:
        text = chunk.decode("utf-8", "replace")
        low = text.lower()
        if self.known and text.isprintable() and (low.isascii() or ord(max(low)) < LATIN) and not self.special(text):
            known = self.pieces
            ids = b"".join([known.get(p) or self._piece(p) for p in self.split(low)])
        else:
            ids = np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        if len(self) < CACHE:
            self[chunk] = ids
        return ids

    def encode(self, texts: list[bytes], end: int) -> list[bytes]:
        tail, ids = end.to_bytes(4, "little"), self.__getitem__
        return [b"".join(map(ids, t.split())) + tail for t in texts]


@lru_cache(1)
def encoder(path: str) -> Encoder:
    return Encoder(path)


def hilbert_keys(points: np.ndarray, bits: int = BITS) -> np.ndarray:
    """Position along the Hilbert curve of points with whole coordinates below 2**bits (rows: points)."""
    x = points.astype(np.int64).T.copy()
    dims = len(x)
    q = 1 << (bits - 1)
    while q > 1:  # undo the excess work of the curve's rotations, from the highest bit down
        low = q - 1
        for i in range(dims):
            on = (x[i] & q) != 0
            swap = np.where(on, 0, (x[0] ^ x[i]) & low)
            x[0] ^= np.where(on, low, swap)
            x[i] ^= swap
        q >>= 1
    for i in range(1, dims):  # Gray code
        x[i] ^= x[i - 1]
    turn = np.zeros_like(x[0])
    q = 1 << (bits - 1)
    while q > 1:
        turn ^= np.where((x[-1] & q) != 0, q - 1, 0)
        q >>= 1
    x ^= turn
    key = np.zeros_like(x[0])
    for b in range(bits - 1, -1, -1):
        for i in range(dims):
            key = key << 1 | x[i] >> b & 1
    return key


def _projection() -> np.ndarray:
    return np.random.default_rng(20).standard_normal((BUCKETS, DIMS)).astype(np.float32)


def curve_keys(ids: list[bytes]) -> np.ndarray:
    """Hashed term-frequency vectors (log counts, unit length), projected to few dimensions, as Hilbert positions."""
    vectors = np.zeros((len(ids), BUCKETS), np.float32)
    for v, raw in zip(vectors, ids):
        tokens = np.frombuffer(raw, "<u4")
        v[:] = np.bincount((tokens * np.uint32(2654435761)) >> np.uint32(24), minlength=BUCKETS)
    vectors = np.log1p(vectors)
    vectors /= np.maximum(np.linalg.norm(vectors, axis=1, keepdims=True), 1e-9)
    spread = np.clip((vectors @ _projection() + 4) / 8, 0, 1 - 1e-6)  # a unit vector's projections are standard normal
    return hilbert_keys((spread * (1 << BITS)).astype(np.int64))


def tokenised(docs: DataFrame, tokenizer: str, end: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, key, tokens, ids)`` for every row; ids as 16-bit numbers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = encoder(tokenizer)
        for part in slices(batches, 128):
            ids = coder.encode(as_bytes(part.column("text")), end)
            short = [np.frombuffer(i, "<u4").astype("<u2").tobytes() for i in ids]
            yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array(curve_keys(ids), pa.int64()), pa.array([len(i) // 4 for i in ids], pa.int64()), pa.array(short, pa.binary())], ["doc_id", "key", "tokens", "ids"])

    return pick(docs, doc_id=id_col, text=text_col).mapInArrow(run, "doc_id long, key long, tokens long, ids binary")


def _powers(n: int) -> list[int]:
    """The powers of two that make up ``n``, largest first."""
    return [1 << b for b in range(n.bit_length() - 1, -1, -1) if n >> b & 1]


def _cut(pieces: list[tuple], sizes: list[int], sequence: int) -> Iterator[tuple]:
    """Deal a run of pieces ``(doc_id, start, ids, doc_tokens)`` to sequences of the given sizes."""
    queue, at = [list(p) for p in pieces], 0
    for k, size in enumerate(sizes):
        offset = 0
        while offset < size:
            doc_id, start, ids, total = queue[at]
            n = min(len(ids), size - offset)
            yield doc_id, start, n, zlib.crc32(ids[:n].astype("<u4").tobytes()), total, sequence + k, offset
            offset += n
            if n == len(ids):
                at += 1
            else:
                queue[at] = [doc_id, start + n, ids[n:], total]


def pack(docs: DataFrame, tokenizer: str, end: int = 2, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per piece of the sequences that all rows of ``docs`` fill.

    Documents are range-sorted by the Hilbert key of their hashed vectors (then id) and laid end to end along the curve; every
    ``length`` tokens a sequence ends. What is left at the end of a range becomes sequences of powers of two, so no
    token is padding. Null text is empty: its document is the end token alone. Repeated rows are packed as often as they come;
    copies are neighbours. Each id lies in exactly one piece. The vocabulary must have fewer than 65,536 ids.
    """
    from tokenizers import Tokenizer

    if Tokenizer.from_file(tokenizer).get_vocab_size() > 1 << 16:
        raise ValueError("the vocabulary has over 65,536 ids")
    ids = materialise(tokenised(docs, tokenizer, end, id_col, text_col), "ids")
    total = ids.agg(F.sum("tokens")).first()[0] or 0
    ranges = max(partitions(ids.sparkSession), -(-total // RANGE_TOKENS))
    ordered = ids.repartitionByRange(ranges, "key", "doc_id").sortWithinPartitions("key", "doc_id").withColumn("part", F.spark_partition_id().cast("long"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, sequence = [], 0, 0

        def batch(rows: list[tuple]) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*rows)], [x.split()[0] for x in PIECES.split(", ")])

        for part in slices(batches, 128):
            rows: list[tuple] = []
            for doc_id, raw, at in zip(part.column("doc_id").to_pylist(), part.column("ids").to_pylist(), part.column("part").to_pylist()):
                sequence = sequence or at << 40
                doc = np.frombuffer(raw, "<u2")
                start = 0
                while start < len(doc):
                    n = min(len(doc) - start, length - size)
                    held.append((doc_id, start, doc[start : start + n], len(doc)))
                    start, size = start + n, size + n
                    if size == length:
                        rows += _cut(held, [length], sequence)
                        held, size, sequence = [], 0, sequence + 1
            if rows:
                yield batch(rows)
        if held:
            yield batch(list(_cut(held, _powers(size), sequence)))

    return ordered.select("doc_id", "ids", "part").mapInArrow(run, PIECES)


def query(spark, sf_dir: str) -> DataFrame:
    from llm._tokenizer_assets import path

    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet"), path("word_bpe_49k.json"))
