"""Greedy word-piece lengths by a linear longest-match automaton."""

from __future__ import annotations

import json
from collections.abc import Iterable, Iterator
from functools import lru_cache

import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from llm.common import as_bytes, pick, slices

#: Fixed value: how the word vocabulary's tokenizer cuts text into words.
WORD_PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"
#: Added to the last byte of a word and of the pieces that end one, so that a piece takes the end only together with that byte.
END = 256
#: Distinct words whose counts a worker keeps; later ones are counted anew each time.
CACHE = 800_000


class Automaton:
    """Trie of pieces (byte strings, their last byte with or without END) whose failure links carry popped-token counts.

    ``fail[s]`` is where matching goes on when state ``s`` cannot be extended: the state of what is left of its string
    after the greedy pieces that are certain by then, ``popped[s]`` in number, are taken off; -1 if there is none. Every
    symbol of a word moves or pops, so a word takes time linear in its length. A vocabulary without all single bytes,
    open and closed, leaves some words without pieces; these count as one unknown token.
    """

    def __init__(self, pieces: Iterable[tuple[int, ...]]):
        self.next: list[dict[int, int]] = [{}]
        self.final, parent, self.depth = [False], [(0, 0)], [0]
        for piece in pieces:
            at = 0
            for c in piece:
                if c not in self.next[at]:
                    self.next[at][c] = len(self.next)
                    self.next.append({})
                    self.final.append(False)
                    parent.append((at, c))
                    self.depth.append(self.depth[at] + 1)
                at = self.next[at][c]
            self.final[at] = at != 0
        self.fail, self.popped = [-1] * len(self.next), [0] * len(self.next)
        for s in sorted(range(1, len(self.next)), key=self.depth.__getitem__):
            if self.final[s]:
                self.fail[s], self.popped[s] = 0, 1
                continue
            p, c = parent[s]
            z, n = self.fail[p], self.popped[p]
            while z >= 0 and c not in self.next[z]:
                n += self.popped[z]
                z = self.fail[z]
            if z >= 0:
                self.fail[s], self.popped[s] = self.next[z][c], n

    def count(self, word: Iterable[int]) -> int:
        at, n, move, fail, popped = 0, 0, self.next, self.fail, self.popped
        for c in word:
            while c not in move[at]:
                if fail[at] < 0 or at == 0:
                    return 1
                n += popped[at]
                at = fail[at]
            at = move[at][c]
        while at:
            if fail[at] < 0:
                return 1
            n += popped[at]
            at = fail[at]
        return n


def byte_letters() -> dict[str, int]:
    """The letters that byte-level vocabularies write for bytes: printable ones for themselves, the others from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in plain]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


def symbols(word: bytes | list[int]) -> tuple[int, ...]:
    """The bytes of a word (or of a piece that ends one), the last of them closed."""
    return (*word[:-1], word[-1] + END)


def pieces_of(vocabulary: Iterable[str], end: str = "</w>") -> Iterator[tuple[int, ...]]:
    letters = byte_letters()
    for piece in vocabulary:
        closed = piece.endswith(end) and piece != end
        body = piece.removesuffix(end) if closed else piece
        if all(c in letters for c in body):
            piece = [letters[c] for c in body]
            yield symbols(piece) if closed else tuple(piece)


@lru_cache(1)
def counter(path: str) -> "Counts":
    with open(path, encoding="utf-8") as f:
        return Counts(Automaton(pieces_of(json.load(f)["model"]["vocab"])))


class Counts(dict):
    """Piece counts by white-space chunk (bytes), filled as asked."""

    def __init__(self, automaton: Automaton):
        super().__init__()
        self.automaton, self.cut = automaton, regex.compile(WORD_PATTERN)

    def __missing__(self, chunk: bytes) -> int:
        n = sum(self.automaton.count(symbols(w.encode())) for w in self.cut.findall(chunk.decode("utf-8", "replace").lower()))
        if len(self) < CACHE:
            self[chunk] = n
        return n


def token_counts(docs: DataFrame, vocabulary: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``(doc_id, n_words, n_pieces)`` for every row; null and empty texts count zero. Whole texts are counted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(vocabulary)
        for part in slices(batches):
            words = [t.split() for t in as_bytes(part.column("text"))]
            yield pa.RecordBatch.from_arrays([part.column("doc_id").cast(pa.int64()), pa.array([len(w) for w in words], pa.int64()), pa.array([sum(map(count.__getitem__, w)) for w in words], pa.int64())], ["doc_id", "n_words", "n_pieces"])

    return pick(docs, doc_id=id_col, text=text_col).mapInArrow(run, "doc_id long, n_words long, n_pieces long")


def query(spark, sf_dir: str) -> DataFrame:
    from llm._tokenizer_assets import path

    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet"), path("word_bpe_49k.json"))
