"""Benchmark decontamination by greedy string tiling.

Texts are words of letters, digits and non-ASCII characters; case is folded in ASCII and Latin-1.  A document and a
benchmark item that share a seed (a string of ``min_match`` words) are compared by tiling: the longest common strings of
words that are not yet marked are found by running Karp-Rabin hashing with a falling search length and marked as tiles,
until no tile of ``min_match`` words is left.  The share of the item's words under tiles is its coverage.  Tiles need no
common order, so a passage whose parts were moved is found as well.

Seeds of the benchmark are joined to the documents' words in one scan: a block of benchmark items of at most
``BLOCK_WORDS`` words goes to all executors as sorted hash arrays (its size is bounded by that number); a larger
benchmark is taken in several blocks, one scan for each.  Before tiling, the share of the item's words that stand in any
shared seed bounds the coverage from above, and pairs under the threshold leave.

Defined cases: null and empty texts match nothing; items with fewer than ``min_match`` words are never matched; rows that
repeat an id, of documents or items, are matched one by one and reported once for each pair of ids, with the figures of the
pair of rows that matched the largest share; null ids are reported as null; ``clean`` judges each row by its own text, with or
without id, and keeps all other columns as they are.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bestpick.llm import common as C

BLOCK_WORDS = 1_000_000
_SEPARATOR = np.array([b < 128 and not chr(b).isalnum() for b in range(256)])


def folded(data: np.ndarray) -> np.ndarray:
    """Lower case in ASCII and in the Latin-1 letters of UTF-8; no length changes."""
    out = C._LOWER[data]
    if len(out) > 1:
        upper = np.flatnonzero((data[:-1] == 0xC3) & (data[1:] >= 0x80) & (data[1:] <= 0x9E) & (data[1:] != 0x97)) + 1
        out[upper] += 0x20
    return out


def words_of(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return C.word_hashes(folded(data), offsets, _SEPARATOR)


# ------------------------------------------------------------------ tiling


def tiles(item: list[int], text: list[int], min_match: int) -> list[tuple[int, int, int]]:
    """Greedy string tiling of two word strings: (place in item, place in text, length), none overlapping on a side."""
    free_item, free_text, found = [True] * len(item), [True] * len(text), []
    length = max(min_match, min(len(item), len(text)))
    while True:
        longest, matches = 0, []
        table: dict[int, list[int]] = {}
        for j, h in _rolling(text, free_text, length):
            table.setdefault(h, []).append(j)
        for i, h in _rolling(item, free_item, length):
            for j in table.get(h, ()):
                k = 0
                while i + k < len(item) and j + k < len(text) and item[i + k] == text[j + k] and free_item[i + k] and free_text[j + k]:
                    k += 1
                if k >= length:
                    longest = max(longest, k)
                    matches.append((k, i, j))
        if longest > 2 * length:
            length = longest  # a far longer match exists: look for its like first
            continue
        for k, i, j in sorted(matches, key=lambda m: (-m[0], m[1], m[2])):
            if all(free_item[i : i + k]) and all(free_text[j : j + k]):
                free_item[i : i + k] = free_text[j : j + k] = [False] * k
                found.append((i, j, k))
        if length == min_match:
            if not matches:
                return found
            continue  # shorter rests of matches that overlapped a tile
        length = length // 2 if length > 2 * min_match else min_match


_P, _M = 1_000_003, (1 << 61) - 1


def _rolling(words: list[int], free: list[bool], length: int) -> Iterator[tuple[int, int]]:
    """(place, Karp-Rabin hash) of the strings of ``length`` free words."""
    out, h, run = pow(_P, length, _M), 0, 0
    for at, w in enumerate(words):
        if not free[at]:
            h = run = 0
            continue
        h = (h * _P + w) % _M
        run += 1
        if run > length:
            h = (h - words[at - length] * out) % _M
        if run >= length:
            yield at - length + 1, h


# ------------------------------------------------------------------ the scan


class Block:
    """Benchmark items as word hashes, and their seeds as sorted hashes with item and place."""

    def __init__(self, items: list[tuple[int | None, str | None]], min_match: int):
        texts = [(t or "").encode() for _, t in items]
        offsets = np.concatenate(([0], np.cumsum([len(t) for t in texts]))).astype(np.int64)
        words, rows = words_of(np.frombuffer(b"".join(texts), np.uint8), offsets)
        self.ids = [i for i, _ in items]
        edges = np.searchsorted(rows, np.arange(len(items) + 1))
        self.words = [words[a:b] for a, b in zip(edges[:-1], edges[1:], strict=True)]
        seed, at = C.grams(words, rows, min_match)
        order = np.argsort(seed, kind="stable")
        self.seed, at = seed[order], at[order]
        self.item = rows[at].astype(np.int64)
        self.place = at - edges[self.item]


def _covered(places: np.ndarray, n: int) -> int:
    """Words in the union of the n-word strings at these places."""
    places = np.unique(places)
    return int(np.minimum(np.diff(places), n).sum() + n) if len(places) else 0


def _found(batches: Iterator[pa.RecordBatch], block: Block, min_match: int, percent: int) -> Iterator[tuple[pa.RecordBatch, list[tuple[int, int, int, int, int]]]]:
    """Rows with their (row, number of the item, matched, words, tiles)."""
    for rows, data, offsets in C.chunks(batches):
        words, where = words_of(data, offsets)
        gram, at = C.grams(words, where, min_match)
        lo = np.searchsorted(block.seed, gram, "left")
        hit = np.flatnonzero((lo < len(block.seed)) & (block.seed[np.minimum(lo, len(block.seed) - 1)] == gram)) if len(block.seed) else np.zeros(0, int)
        found = []
        for row in np.unique(where[at[hit]]):
            own = hit[where[at[hit]] == row]
            distinct = np.unique(gram[own])
            first, last = np.searchsorted(block.seed, distinct, "left"), np.searchsorted(block.seed, distinct, "right")
            seeds = np.concatenate([np.arange(a, b) for a, b in zip(first, last, strict=True)])
            for item in np.unique(block.item[seeds]):
                text = block.words[item]
                shared = seeds[block.item[seeds] == item]
                if _covered(block.place[shared], min_match) * 100 < percent * len(text):
                    continue
                mine = at[own][np.isin(gram[own], block.seed[shared])]  # only words in shared seeds can be under tiles
                part, before = [], None
                for start in mine.tolist():
                    if before is None or start >= before + min_match:
                        part.append(-1 - len(part))  # nothing matches a gap
                        part += words[start : start + min_match].tolist()
                    else:
                        part += words[before + min_match : start + min_match].tolist()
                    before = start
                got = tiles(text.tolist(), part, min_match)
                matched = sum(k for _, _, k in got)
                if matched * 100 >= percent * len(text):
                    found.append((int(row), int(item), matched, len(text), len(got)))
        yield rows, found


def _pairs(batches: Iterator[pa.RecordBatch], block: Block, min_match: int, percent: int) -> Iterator[pa.RecordBatch]:
    for rows, found in _found(batches, block, min_match, percent):
        if found:
            row, item, *figures = zip(*found, strict=True)
            ids = [rows.column("doc_id").take(pa.array(row, pa.int64())), pa.array([block.ids[i] for i in item], pa.int64())]
            yield pa.RecordBatch.from_arrays([*ids, *(pa.array(x, pa.int64()) for x in figures)], ["doc_id", "item_id", "matched", "words", "tiles"])


def _without(batches: Iterator[pa.RecordBatch], block: Block, min_match: int, percent: int) -> Iterator[pa.RecordBatch]:
    for rows, found in _found(batches, block, min_match, percent):
        if found:
            clean_ = np.ones(rows.num_rows, bool)
            clean_[[row for row, *_ in found]] = False
            rows = rows.filter(pa.array(clean_))
        yield rows


def _blocks(benchmark: DataFrame, min_match: int) -> Iterator[Broadcast]:
    """The benchmark in broadcast blocks of bounded size."""
    items = benchmark.select(F.col("item_id").cast("long").alias("item_id"), "text")
    blocks = int(C.text_bytes(items) // (2 * BLOCK_WORDS) + 1)  # a word and its gap have two bytes at least
    for k in range(blocks):
        own = items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k)
        yield items.sparkSession.sparkContext.broadcast(Block([tuple(r) for r in own.collect()], min_match))


def leaks(docs: DataFrame, benchmark: DataFrame, min_match: int = 5, percent: int = 50) -> DataFrame:
    """(doc_id, item_id, matched, words, tiles) for the pairs whose tiles cover enough of the item's words."""
    C.prepare(docs.sparkSession)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    schema = "doc_id long, item_id long, matched long, words long, tiles long"
    found = [C.in_arrow(docs, lambda it, b=block: _pairs(it, b.value, min_match, percent), schema) for block in _blocks(benchmark, min_match)]
    most = F.max(F.struct((F.col("matched") / F.col("words")).alias("share"), "matched", "words", "tiles")).alias("x")
    return reduce(DataFrame.union, found).groupBy("doc_id", "item_id").agg(most).select("doc_id", "item_id", "x.matched", "x.words", "x.tiles")


def clean(docs: DataFrame, benchmark: DataFrame, min_match: int = 5, percent: int = 50) -> DataFrame:
    """The rows without a leak, with all their columns; one scan, nothing is shuffled."""
    C.prepare(docs.sparkSession)
    for block in _blocks(benchmark, min_match):
        docs = C.in_arrow(docs, lambda it, b=block: _without(it, b.value, min_match, percent), docs.schema)
    return docs


def op6_decontamination(spark, sf_dir: str) -> DataFrame:
    return leaks(C.documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
