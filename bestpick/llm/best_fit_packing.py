"""Packing of tokenised documents into sequences by a grouping genetic algorithm over islands.

A document is its token ids and one end id.  Only documents longer than a sequence are cut: all pieces but the first are
full sequences, the first holds the rest.  The pieces that do not fill a sequence are dealt at random into *blocks* of
bounded size; each block is packed on its own:

* a chromosome is a grouping of the block's pieces into bins; the start is best-fit decreasing and, on the other
  islands, best fit over shuffled orders;
* crossover injects the best-filled whole bins of one parent into the other, removes the bins that hold a piece twice,
  and best-fits the displaced pieces, longest first; mutation dissolves a few of the emptiest bins in the same way;
* fitness is the number of bins, then the mean squared fill (fuller bins leave room that is easier to use);
* a block evolves on several islands at once (one task each); between epochs every island sends its elite to the next
  one on a ring.  A block stops as soon as its grouping needs no more bins than its tokens do at least.

Bins that end a block underfilled are dissolved, and their pieces packed again across blocks in a second level.  Every
step is seeded by block, island and epoch, so a task that runs again after a lost executor gives the same packing.

Defined cases: a null text counts as empty and packs its end id; repeated rows are packed once each (rows are told apart
by an ordinal); an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import bisect
import random
import zlib
from collections.abc import Iterator
from functools import cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bestpick.llm import common as C

# ------------------------------------------------------------------ tokens

#: Fixed value: the splitting pattern that byte-level BPE files of this family are made for.
_SPLIT = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""


def _byte_of() -> dict[str, int]:
    """The character that stands for each byte in byte-level BPE files: printable ones for themselves, the rest from 256 on."""
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(rest)}


@cache
def encoder(path: str):
    """``ids(text)`` of a byte-level BPE file as the tokenizers library gives them without adding special tokens.

    Ids of these files follow the order of the merges, so the ids serve tiktoken's encoder as ranks; it gives the
    library's ids several times faster (the tests compare both).  A special token's string inside a text is that token,
    as by the library's default.  Files with another model, normaliser or splitting, or with added tokens that take
    more than their own string, go through the library itself.
    """
    import json
    import os

    with open(path, encoding="utf-8") as f:
        told = json.load(f)
    model, before = told["model"], told.get("pre_tokenizer") or {}
    known = model.get("type") == "BPE" and not told.get("normalizer") and before.get("type") == "ByteLevel" and not before.get("add_prefix_space") and before.get("use_regex", True)
    added = {x["content"]: x["id"] for x in told.get("added_tokens", [])}
    plain = not any(x.get(flag) for x in told.get("added_tokens", []) for flag in ("single_word", "lstrip", "rstrip"))
    if known and plain and not any(a != b and a.startswith(b) for a in added for b in added):
        import tiktoken

        byte_of = _byte_of()
        ranks = {bytes(byte_of[c] for c in token): i for token, i in model["vocab"].items() if token not in added}
        own = tiktoken.Encoding("own", pat_str=_SPLIT, mergeable_ranks=ranks, special_tokens=added)
        return lambda text: np.array(own.encode(text, allowed_special="all") if any(a in text for a in added) else own.encode_ordinary(text), np.uint32)
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    library = Tokenizer.from_file(path)
    return lambda text: np.array(library.encode(text, add_special_tokens=False).ids, np.uint32)


def _pieces(batches: Iterator[pa.RecordBatch], path: str, limit: int, end: int) -> Iterator[pa.RecordBatch]:
    ids_of = encoder(path)
    for batch in batches:
        for lo in range(0, batch.num_rows, 200):
            rows = batch.slice(lo, 200)
            doc, row, piece, start, length, crc = [], [], [], [], [], []
            for d, r, text in zip(rows.column("doc_id").to_pylist(), rows.column("row").to_pylist(), rows.column("text").to_pylist(), strict=True):
                ids = np.append(ids_of(text or ""), np.uint32(end)).astype("<u4")
                first = (len(ids) - 1) % limit + 1
                edges = [0, *range(first, len(ids) + 1, limit)]
                for i, (a, b) in enumerate(zip(edges[:-1], edges[1:], strict=True)):
                    doc.append(d)
                    row.append(r)
                    piece.append(i)
                    start.append(a)
                    length.append(b - a)
                    crc.append(zlib.crc32(ids[a:b].tobytes()))
            yield pa.RecordBatch.from_arrays([pa.array(doc, pa.int64()), pa.array(row, pa.int64()), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())], ["doc_id", "row", "piece", "start", "length", "ids_crc32"])


# ------------------------------------------------------------------ the genetic algorithm


class Bins:
    """A grouping: bins of item numbers with their room, open bins by room for best fit, and the fitness.

    Bins are never changed in place, so groupings share the bins that they have in common and a child costs what differs.
    """

    def __init__(self, bins: list[list[int]], room: list[int], size: list[int], limit: int):
        self.bins, self.room, self.size, self.limit = bins, room, size, limit
        self.open = sorted((r, k) for k, r in enumerate(room) if r)
        self._where: list[int] | None = None
        self._fitness: tuple[int, float] | None = None

    @classmethod
    def of(cls, bins: list[list[int]], size: list[int], limit: int) -> Bins:
        return cls(bins, [limit - sum(size[i] for i in b) for b in bins], size, limit)

    def put(self, items: list[int]) -> Bins:
        """Each item into the fullest bin that still takes it, the longest item first."""
        for item in sorted(items, key=lambda i: (-self.size[i], i)):
            self._put(item)
        return self

    def _put(self, item: int) -> None:
        need = self.size[item]
        at = bisect.bisect_left(self.open, (need, -1))
        if at < len(self.open):
            room, k = self.open.pop(at)
            self.bins[k] = [*self.bins[k], item]
        else:
            room, k = self.limit, len(self.bins)
            self.bins.append([item])
            self.room.append(room)
        self.room[k] = room - need
        if room > need:
            bisect.insort(self.open, (room - need, k))

    @property
    def where(self) -> list[int]:
        """Bin by item."""
        if self._where is None:
            self._where = [0] * len(self.size)
            for k, b in enumerate(self.bins):
                for i in b:
                    self._where[i] = k
        return self._where

    @property
    def fitness(self) -> tuple[int, float]:
        """Number of bins, then the mean squared fill; lower is better."""
        if self._fitness is None:
            self._fitness = len(self.bins), -sum((self.limit - r) ** 2 for r in self.room) / max(1, len(self.bins))
        return self._fitness

    def without(self, gone: set[int]) -> Bins:
        kept = [k for k in range(len(self.bins)) if k not in gone]
        return Bins([self.bins[k] for k in kept], [self.room[k] for k in kept], self.size, self.limit)


def best_fit(items: list[int], size: list[int], limit: int) -> Bins:
    out = Bins([], [], size, limit)
    for i in items:
        out._put(i)
    return out


def crossover(one: Bins, two: Bins, rng: random.Random) -> Bins:
    """Injects well-filled bins of ``two`` into ``one``, drops the bins of ``one`` that clash, best-fits the displaced."""
    where = one.where
    news = [k for k, b in enumerate(two.bins) if len({where[i] for i in b}) > 1 or len(one.bins[where[b[0]]]) != len(b)]
    if not news:
        return one
    full = [k for k in news if not two.room[k]] or [min(news, key=lambda k: two.room[k])]
    injected = rng.sample(full, rng.randint(1, len(full)))
    taken = {i for k in injected for i in two.bins[k]}
    gone = {where[i] for i in taken}
    child = one.without(gone)
    child = Bins(child.bins + [two.bins[k] for k in injected], child.room + [two.room[k] for k in injected], one.size, one.limit)
    return child.put([i for k in gone for i in one.bins[k] if i not in taken])


def mutate(bins: Bins, rng: random.Random) -> Bins:
    """Dissolves the two emptiest bins and a few others and best-fits their pieces."""
    emptiest = sorted(range(len(bins.bins)), key=lambda k: -bins.room[k])[:2]
    gone = {*emptiest, *rng.sample(range(len(bins.bins)), min(len(bins.bins), 4))}
    return bins.without(gone).put([i for k in sorted(gone) for i in bins.bins[k]])


def evolve(start: list[Bins], generations: int, population: int, rng: random.Random) -> list[Bins]:
    """A population after some generations, best first; ends early when the best needs no more bins than its tokens do."""
    least = -(-sum(start[0].size) // start[0].limit)
    pool = sorted(start, key=lambda b: b.fitness)
    for _ in range(generations):
        if len(pool[0].bins) <= least:
            break
        one, two = (min(rng.sample(pool, min(2, len(pool))), key=lambda b: b.fitness) for _ in range(2))
        child = crossover(one, two, rng)
        if child is one or rng.random() < 0.5:
            child = mutate(child, rng)
        pool = sorted([*pool, child], key=lambda b: b.fitness)[:population]
    return pool


_ISLAND = pa.schema([("key", pa.int64()), ("block", pa.int64()), ("island", pa.int32()), ("done", pa.bool_()), ("ids", pa.list_(pa.int64())), ("size", pa.list_(pa.int32())), ("bins", pa.list_(pa.int32()))])


def _grouped(flat: list[int]) -> list[list[int]]:
    out: list[list[int]] = [[] for _ in range(max(flat, default=-1) + 1)]
    for i, k in enumerate(flat):
        out[k].append(i)
    return [b for b in out if b]


def _epoch(limit: int, epoch: int, islands: int, generations: int, population: int, last: bool):
    """One epoch of one island; its rows are the chromosomes that it holds (none yet: the block's pieces only)."""

    def run(rows: list[dict]) -> Iterator[dict]:
        rows.sort(key=lambda r: r["bins"] or [])
        head = rows[0]
        ids, size, block, island = head["ids"], head["size"], head["block"], head["island"]
        rng = random.Random(f"{block}:{island}:{epoch}")
        least = -(-sum(size) // limit)
        pool = [Bins.of(_grouped(r["bins"]), size, limit) for r in rows if r["bins"]]
        if not pool:
            order = sorted(range(len(size)), key=lambda i: (-size[i], i))
            pool = [best_fit(order, size, limit)]
            if len(pool[0].bins) > least:
                for _ in range(population - 1):
                    mixed = sorted(order, key=lambda i: -size[i] * rng.uniform(0.8, 1.2))
                    pool.append(best_fit(mixed, size, limit))
        pool = evolve(pool, generations, population, rng)
        base = {"block": block, "ids": ids, "size": size}
        if last or len(pool[0].bins) <= least:
            yield base | {"key": block * islands + island, "island": island, "done": True, "bins": pool[0].where}
            return
        for i, bins in enumerate(pool):
            yield base | {"key": block * islands + island, "island": island, "done": False, "bins": bins.where}
            if i == 0:  # the elite migrates
                to = (island + 1) % islands
                yield base | {"key": block * islands + to, "island": to, "done": False, "bins": bins.where}

    return run


def _packed(items: DataFrame, limit: int, block: int, islands: int, epochs: int, generations: int, population: int, seed: int) -> DataFrame:
    """(id, bin, fill): ``items(id, length)`` packed; bins are (block, number) pairs as one long."""
    spark = items.sparkSession
    n = items.count()
    blocks = max(1, -(-n // block))
    dealt = items.withColumn("block", F.pmod(F.xxhash64("id", F.lit(seed)), F.lit(blocks)))
    start = dealt.groupBy("block").agg(F.array_sort(F.collect_list(F.struct("id", "length"))).alias("own")).select("block", F.col("own.id").alias("ids"), F.col("own.length").cast("array<int>").alias("size"))
    state = start.withColumn("island", F.explode(F.sequence(F.lit(0), F.lit(islands - 1)))).select((F.col("block") * islands + F.col("island")).alias("key"), "block", "island", F.lit(False).alias("done"), "ids", "size", F.lit(None).cast("array<int>").alias("bins"))
    scratch = C.Scratch(spark)
    finished = None
    for epoch in range(epochs):
        state = scratch.write(C.by_key(state, blocks * islands, _epoch(limit, epoch, islands, generations, population, epoch == epochs - 1), _ISLAND), f"epoch-{epoch}")
        done = state.filter("done")
        finished = done if finished is None else finished.union(done)
        state = state.filter("not done").join(done.select("block").distinct(), "block", "left_anti").select(*_ISLAND.names)
        if epoch < epochs - 1 and not state.limit(1).count():
            break
    best = finished.groupBy("block").agg(F.min_by(F.struct("ids", "size", "bins"), F.struct(F.array_max("bins"), "island")).alias("x"))
    flat = best.select("block", F.explode(F.arrays_zip("x.ids", "x.size", "x.bins")).alias("p")).select(F.col("p.ids").alias("id"), F.col("p.size").alias("length"), (F.col("block") * (1 << 24) + F.col("p.bins")).alias("bin"))
    return scratch.write(flat, "packed")


def pack(docs: DataFrame, path: str, limit: int = 1024, end: int = 2, block: int = 4096, islands: int = 3, epochs: int = 3, generations: int = 12, population: int = 6) -> DataFrame:
    """One row for each piece: doc_id, piece, start, length, ids_crc32, sequence_id and its offset there."""
    spark = docs.sparkSession
    scratch = C.Scratch(spark)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").withColumn("row", F.monotonically_increasing_id())
    schema = "doc_id long, row long, piece int, start long, length long, ids_crc32 long"
    pieces = scratch.write(C.in_arrow(docs, lambda it: _pieces(it, path, limit, end), schema), "pieces")
    loose = pieces.filter(F.col("length") < limit).select(F.col("row").alias("id"), "length")  # a row has one such piece at most
    options = (limit, block, islands, epochs, generations, population)
    first = _packed(loose, *options, seed=1)
    fill = first.groupBy("bin").agg(F.sum("length").alias("fill"))
    closed = fill.filter(F.col("fill") * 100 >= 97 * limit)
    again = _packed(first.join(closed, "bin", "left_anti").select("id", "length"), *options, seed=2)
    placed = first.join(closed.select("bin"), "bin").select("id", (F.col("bin") * 3).alias("sequence_id")).union(again.select("id", (F.col("bin") * 3 + 1).alias("sequence_id")))
    small = pieces.filter(F.col("length") < limit).join(placed, pieces["row"] == placed["id"]).drop("id")
    from pyspark.sql import Window

    order = Window.partitionBy("sequence_id").orderBy(F.desc("length"), "row").rowsBetween(Window.unboundedPreceding, -1)
    small = small.withColumn("offset", F.coalesce(F.sum("length").over(order), F.lit(0)))
    full = pieces.filter(F.col("length") == limit).withColumn("sequence_id", F.monotonically_increasing_id() * 3 + 2).withColumn("offset", F.lit(0).cast("long"))
    names = ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"]
    return small.select(*names).union(full.select(*names))


def op10_best_fit_packing(spark, sf_dir: str) -> DataFrame:
    from bestpick import _tokenizer_assets

    return pack(C.documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.json"))
