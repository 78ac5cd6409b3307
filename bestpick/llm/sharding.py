"""Sharding of documents by a minimax contiguous partition, in DataFrame operations only.

Documents with equal texts form an atomic group; groups are ordered by a digest of their text, which spreads hot and large
groups evenly and gives the same order on every run.  The partition cuts this order into contiguous shards so that the
largest shard is as small as possible: the smallest feasible capacity is found by binary search, and a capacity is
checked greedily, filling each shard until the next group does not fit.

The groups stay distributed.  The driver sees cells: sums over digest prefixes.  Whatever the exact groups are, the
optimum lies between the capacity for cells that can be cut anywhere and the one for cells that cannot be cut, and each
greedy cut between two known places.  Only the cells at those places are opened (to ``16 ** DIGITS`` finer cells each);
after a few rounds they hold single groups and the search is exact.

Slots are numbered inside slices of a shard (by a hash of the row) that are offset by the counts of the slices before,
so no task numbers a whole shard.

Defined cases: a null text has no bytes and is grouped with empty ones; size is the bytes of the text plus 1; repeated
rows belong to one group and get their own slots; with fewer groups than shards the last shards stay empty; an empty
table gives no rows; ``shard`` keeps the text and all other columns, but for those with the names of its results (size,
text_crc32, shard, slot; in any case of letters), which the results replace.
"""

from __future__ import annotations

from bisect import bisect_right

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from bestpick.llm import common as C

DIGITS = 3


def _greedy(sizes: list[int], capacity: int) -> list[int]:
    """Indices at which new shards begin; a group over the capacity stands alone."""
    cuts, fill = [], 0
    for i, s in enumerate(sizes):
        if fill and fill + s > capacity:
            cuts.append(i)
            fill = 0
        fill += s
    return cuts


def minimax(sizes: list[int], shards: int) -> tuple[int, list[int]]:
    """Least capacity for which the greedy check needs no more shards, and its cuts."""
    low, high = max([0, *sizes, -(-sum(sizes) // shards)]), sum(sizes)
    while low < high:
        mid = (low + high) // 2
        if len(_greedy(sizes, mid)) < shards:
            high = mid
        else:
            low = mid + 1
    return low, _greedy(sizes, low)


def _doubtful(cells: list[tuple[str, int, int]], shards: int) -> list[str]:
    """Prefixes of the cells of several groups in which a cut of the optimum may lie."""
    edge = [0]
    for _, size, _ in cells:
        edge.append(edge[-1] + size)
    single = [size for _, size, n in cells if n == 1]
    low = max([-(-edge[-1] // shards), *single])
    high = minimax([size for _, size, _ in cells], shards)[0]
    near = far = 0
    found = set()
    for _ in range(shards - 1):
        near = edge[bisect_right(edge, near + low) - 1]
        far = edge[min(bisect_right(edge, far + high), len(cells))]
        first, last = bisect_right(edge, near) - 1, bisect_right(edge, far) - 1
        found.update(p for p, _, n in cells[max(0, first - 1) : last + 1] if n > 1)
    return sorted(found)


def boundaries(groups: DataFrame, shards: int) -> list[str]:
    """Digest prefixes at which the shards after the first begin, for ``groups(digest, size)``."""

    def summed(rows: DataFrame, digits: int) -> list[tuple[str, int, int]]:
        return [tuple(r) for r in rows.groupBy(F.substring("digest", 1, digits).alias("p")).agg(F.sum("size"), F.count(F.lit(1))).collect()]

    cells = sorted(summed(groups, DIGITS))
    while todo := _doubtful(cells, shards):
        opened = set(todo)
        cells = [c for c in cells if c[0] not in opened]
        for digits in {len(p) for p in todo}:
            own = [p for p in todo if len(p) == digits]
            cells += summed(groups.filter(F.substring("digest", 1, digits).isin(own)), min(32, digits + DIGITS))
        cells.sort()
    return [cells[i][0] for i in minimax([c[1] for c in cells], shards)[1]]


_ADDED = ("size", "text_crc32", "shard", "slot")
_DIGEST, _SLICE, _OWN, _BEFORE = (f"bestpick_{x}" for x in ("digest", "slice", "own", "before"))


def shard(docs: DataFrame, shards: int = 8, slice_rows: int = 1_000_000) -> DataFrame:
    """``docs`` with size, text_crc32, shard and slot.

    Texts are read twice: first only ids, sizes and digests are kept to find the cuts; then rows are dealt with the columns
    that the caller goes on to use.
    """
    text = F.coalesce(docs["text"], F.lit(""))
    scratch = C.Scratch(docs.sparkSession)
    size, digest = (F.octet_length(text) + 1).cast("long"), F.md5(text.cast("binary"))
    facts = scratch.write(docs.select("doc_id", size.alias("size"), digest.alias("digest")), "facts")
    groups = scratch.write(facts.groupBy("digest").agg(F.sum("size").alias("size")), "groups")
    cuts = boundaries(groups, shards)
    slices = facts.count() // (shards * slice_rows) + 16

    def place(key: Column, own_digest: Column) -> tuple[Column, Column]:
        return sum((own_digest >= c).cast("int") for c in cuts) if cuts else F.lit(0), F.pmod(F.xxhash64(key, own_digest), F.lit(slices))

    number, part = place(F.col("doc_id"), F.col("digest"))
    counts = facts.groupBy(number.alias("shard"), part.alias(_SLICE)).agg(F.count(F.lit(1)).alias("rows"))
    before = counts.select("shard", _SLICE, (F.sum("rows").over(Window.partitionBy("shard").orderBy(_SLICE)) - F.col("rows")).alias(_BEFORE))
    kept = [c for c in docs.columns if c.lower() not in _ADDED]
    rows = docs.select(*kept, size.alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), digest.alias(_DIGEST))
    number, part = place(F.col("doc_id"), F.col(_DIGEST))
    placed = rows.withColumns({"shard": number, _SLICE: part})
    own = F.row_number().over(Window.partitionBy("shard", _SLICE).orderBy("doc_id", _DIGEST)) - 1
    joined = placed.withColumn(_OWN, own).join(before, ["shard", _SLICE])
    return joined.select(*kept, "size", "text_crc32", "shard", (F.col(_BEFORE) + F.col(_OWN)).cast("long").alias("slot"))


def op4_sharding(spark, sf_dir: str) -> DataFrame:
    rows = shard(C.documents(spark, sf_dir).select("doc_id", "text"))
    return rows.select("doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
