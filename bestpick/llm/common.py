"""Shared parts of the training-data operators: scratch tables, Arrow chunking, packed columns, hashing, components.

Hot paths work on whole byte buffers with numpy inside ``mapInArrow`` / ``applyInPandas``; a chunk never holds more than
``CHUNK`` bytes of text, and a single longer text is cut into segments, so memory stays bounded by the chunk size.
"""

from __future__ import annotations

import atexit
import ctypes
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager, suppress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bestpick.shipping import ship

CHUNK = 512 << 10
U = np.uint64


# ------------------------------------------------------------------ scratch tables in the shared folder


class Scratch:
    """Tables written to the folder that the cluster shares (``spark.checkpoint.dir``), removed when the session's process ends.

    A written table cuts the lineage: a lost executor costs only the stages after it.  Where the setting is absent (tests
    on one machine) a temporary folder is used.
    """

    def __init__(self, spark: SparkSession):
        self.spark = spark
        prepare(spark)
        base = spark.conf.get("spark.checkpoint.dir", None)
        if not base:
            held = spark.sparkContext._jsc.sc().getCheckpointDir()
            base = held.get() if held.isDefined() else None
        if not base:
            if not spark.sparkContext.master.startswith("local["):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            base = "file://" + tempfile.gettempdir()
        self.root = f"{base.rstrip('/')}/bestpick-{uuid.uuid4().hex}"
        atexit.register(self.clear)

    def write(self, df: DataFrame, name: str) -> DataFrame:
        path = f"{self.root}/{name}"
        with shuffles_removed(self.spark):
            df.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, name: str) -> None:
        try:
            jvm = self.spark._jvm
            path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}" if name else self.root)
            path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)
        except Exception:  # the session may be gone already at exit; the folder is then the cluster's to clear
            pass

    def clear(self) -> None:
        if self.spark.sparkContext._jsc is not None:
            self.drop("")


#: Rows and bytes of an Arrow batch between Spark and Python: with long texts Spark's default of 10,000 rows makes an
#: executor hold several hundred MB outside its heap.
ARROW = {"spark.sql.execution.arrow.maxRecordsPerBatch": 1000, "spark.sql.execution.arrow.maxBytesPerBatch": 4 << 20}


def prepare(spark: SparkSession) -> None:
    """Ships the package and bounds the Arrow batches of the session, where the user has not done so."""
    ship(spark)
    for name, value in ARROW.items():
        if spark.conf.get(name, None) is None:
            spark.conf.set(name, str(value))


@contextmanager
def shuffles_removed(spark: SparkSession) -> Iterator[None]:
    """Spark removes the shuffle files of each statement run in here as soon as the statement has ended."""
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        spark.conf.unset(name) if before is None else spark.conf.set(name, before)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def text_bytes(docs: DataFrame, column: str = "text") -> int:
    return int(docs.select(F.sum(F.octet_length(F.coalesce(F.col(column), F.lit(""))).cast("long"))).first()[0] or 0)


def parallelism(spark: SparkSession) -> int:
    return max(8, spark.sparkContext.defaultParallelism)


# ------------------------------------------------------------------ Arrow chunks and packed columns


def strings(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string column; null counts as empty."""
    if column.null_count:
        column = column.fill_null("")
    kind = np.int64 if pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type) else np.int32
    _, where, data = column.buffers()
    offsets = np.frombuffer(where, kind)[column.offset : column.offset + len(column) + 1].astype(np.int64) if where is not None and len(column) else np.zeros(len(column) + 1, np.int64)
    return (np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)), offsets


def chunks(batches: Iterator[pa.RecordBatch], text: str = "text", limit: int = CHUNK) -> Iterator[tuple[pa.RecordBatch, np.ndarray, np.ndarray]]:
    """(rows, bytes, offsets) of at most ``limit`` bytes each, or of one longer row; offsets start at 0."""
    for batch in batches:
        data, offsets = strings(batch.column(text))
        first = 0
        while first < batch.num_rows:
            last = max(first + 1, int(np.searchsorted(offsets, offsets[first] + limit, "right")) - 1)
            yield batch.slice(first, last - first), data[offsets[first] : offsets[last]], offsets[first : last + 1] - offsets[first]
            first = last


def pack(array: np.ndarray) -> bytes:
    """Byte planes: equal high bytes stand together, which the shuffle's compression then removes."""
    array = np.ascontiguousarray(array)
    return array.view(np.uint8).reshape(len(array), array.itemsize).T.tobytes() if len(array) else b""


def unpack(data: bytes, kind) -> np.ndarray:
    size = np.dtype(kind).itemsize
    return np.ascontiguousarray(np.frombuffer(data, np.uint8).reshape(size, -1).T).view(kind).ravel() if data else np.zeros(0, kind)


def joined(blobs, kind) -> np.ndarray:
    parts = [unpack(b, kind) for b in blobs if b]
    return np.concatenate(parts) if parts else np.zeros(0, kind)


def scattered(key: np.ndarray, columns: dict[str, np.ndarray]) -> list[dict]:
    """One packed row for each key that occurs; the order inside a key is kept."""
    if not len(key):
        return []
    order = np.argsort(key, kind="stable")
    key = key[order]
    edges = np.concatenate(([0], np.flatnonzero(np.diff(key)) + 1, [len(key)]))
    return [{"key": int(key[a])} | {k: pack(v[order[a:b]]) for k, v in columns.items()} for a, b in zip(edges[:-1], edges[1:], strict=True)]


def runs(*keys: np.ndarray) -> np.ndarray:
    """True where a row differs from the row before it in any of the sorted keys."""
    out = np.zeros(len(keys[0]), bool)
    if len(out):
        out[0] = True
        for k in keys:
            out[1:] |= k[1:] != k[:-1]
    return out


# ------------------------------------------------------------------ hashing

_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
#: One random 64-bit value for each byte value.
TABLE = np.random.default_rng(20240229).integers(1, 1 << 63, 256, dtype=np.uint64) * U(2) + U(1)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit moves about half of the output bits."""
    x = x ^ (x >> U(32))
    x = x * U(0xD6E8FEB86659FD93)
    x ^= x >> U(32)
    x = x * U(0xD6E8FEB86659FD93)
    x ^= x >> U(32)
    return x


class Powers:
    """Powers of the base and of its inverse, grown as far as needed."""

    up = np.ones(1, U)
    down = np.ones(1, U)

    @classmethod
    def to(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < n:
            size = max(n, 2 * len(cls.up))
            for name, base in (("up", _BASE), ("down", _INVERSE)):
                steps = np.full(size, base, U)
                steps[0] = 1
                setattr(cls, name, np.cumprod(steps, dtype=U))
        return cls.up[:n], cls.down[:n]


def prefix_hash(data: np.ndarray) -> np.ndarray:
    """Prefix sums of byte values times powers of the base: any range's hash follows from two of them."""
    up, _ = Powers.to(len(data) + 1)
    out = np.zeros(len(data) + 1, U)
    np.cumsum(TABLE[data] * up[: len(data)], dtype=U, out=out[1:])
    return out


def range_hash(prefix: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    _, down = Powers.to(len(prefix))
    return mix((prefix[end] - prefix[start]) * down[start])


_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def word_hashes(data: np.ndarray, offsets: np.ndarray, space: np.ndarray = _SPACE, fold: np.ndarray = _LOWER) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each word after folding, and the row that it stands in.  Words never cross rows; long rows go in segments."""
    hashes, rows = [], []
    n, at = len(data), 0
    while at < n:
        end = min(n, at + CHUNK)
        while end < n:  # a cut stands at a space or at a row's end only
            near = data[end : min(n, end + 65536)]
            gap = np.flatnonzero(space[near])
            nxt = int(offsets[np.searchsorted(offsets, end, "left")])
            stop = min(end + int(gap[0]) if len(gap) else n + 1, nxt)
            if stop <= end + len(near):
                end = stop
                break
            end += len(near)
        part = fold[data[at:end]]
        word = ~space[part]
        inside = np.zeros(len(part) + 1, bool)
        inside[1:-1] = word[1:] & word[:-1]
        lo, hi = np.searchsorted(offsets, [at, end], "left")
        inner = offsets[lo:hi] - at
        inside[inner[(inner >= 0) & (inner <= len(part))]] = False
        edge = np.zeros(len(part) + 1, bool)
        edge[:-1] = word & ~inside[:-1]
        start = np.flatnonzero(edge)
        edge[:] = False
        edge[1:] = word & ~inside[1:]
        stop_ = np.flatnonzero(edge)
        hashes.append(range_hash(prefix_hash(part), start, stop_))
        rows.append((np.searchsorted(offsets, start + at, "right") - 1).astype(np.uint32))
        at = end
    if not hashes:
        return np.zeros(0, U), np.zeros(0, np.uint32)
    return np.concatenate(hashes), np.concatenate(rows)


def grams(words: np.ndarray, rows: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash and place of each string of n words inside one row."""
    if len(words) < n:
        return np.zeros(0, U), np.zeros(0, np.int64)
    h = np.zeros(len(words) - n + 1, U)
    for i in range(n):
        h += mix(words[i : len(words) - n + 1 + i] + U(i)) * U(_ODD[i % 16] + 2 * (i // 16))
    whole = np.flatnonzero(rows[: len(h)] == rows[n - 1 :])
    return mix(h[whole]), whole


_ODD = [pow(0xC2B2AE3D27D4EB4F, i + 1, 1 << 64) | 1 for i in range(16)]


def shingles(words: np.ndarray, rows: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the n-word shingles and their rows; a row with fewer than n words gives all of them as one."""
    if not len(words):
        return words, rows
    first = np.flatnonzero(runs(rows))
    count = np.diff(np.append(first, len(rows)))
    out, at = grams(words, rows, n)
    where = rows[at]
    short = count < n
    if short.any():
        h = np.zeros(int(short.sum()), U)
        f, c = first[short], count[short]
        for i in range(n - 1):
            has = c > i
            h[has] += mix(words[f[has] + i] + U(i)) * U(_ODD[i % 16])
        out, where = np.concatenate((out, mix(h + c.astype(U)))), np.concatenate((where, rows[f]))
    return out, where


# ------------------------------------------------------------------ joins on hot keys, connected components

#: Cells that the rows of one key are dealt over.
CELLS = 256


def spread_join(rows: DataFrame, side: DataFrame, keys: str | list[str], by: str, how: str = "inner") -> DataFrame:
    """``rows`` joined (``inner`` or ``left``) with ``side``, which has one row for each key; keys are not null.

    Rows of a key are dealt over ``CELLS`` cells by the hash of column ``by``.  Only the cells that occur, few for the
    hottest key, meet their key in one task; the rows meet their cell.
    """
    keys = [keys] if isinstance(keys, str) else keys
    dealt = rows.withColumn("cell", F.pmod(F.xxhash64(by), F.lit(CELLS)))
    cells = dealt.select(*keys, "cell").distinct().join(side, keys, how)
    return dealt.join(cells, [*keys, "cell"]).drop("cell")


def components(edges: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """(node, label) with the smallest node of each component, for the nodes of ``edges(a, b)``.

    Each round takes the least label over a node's neighbours and then follows the label's own label, so a path of
    length d needs about log d rounds.  Hot nodes and labels are dealt over cells.  No part of the graph reaches the
    driver, only whether something changed does.
    """
    both = scratch.write(edges.select("a", "b").union(edges.select("b", "a")).filter("a <> b").distinct(), f"{name}-edges")
    now = scratch.write(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("a"), F.min("b")).alias("label")), f"{name}-0")
    step = 0
    while True:
        near = spread_join(both, now.withColumnRenamed("node", "b"), "b", "a").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("near"))
        low = now.join(near, "node").select("node", F.col("label").alias("was"), F.least("label", "near").alias("label"))
        up = now.select(F.col("node").alias("label"), F.col("label").alias("top"))
        after = spread_join(low, up, "label", "node").select("node", "was", F.least("label", "top").alias("label"))
        step += 1
        after = scratch.write(after, f"{name}-{step}")
        moved = after.filter("was <> label").limit(1).count()
        scratch.drop(f"{name}-{step - 1}")
        now = after.select("node", "label")
        if not moved:
            return now


# ------------------------------------------------------------------ packed rows between stages

PACKED = pa.schema([("key", pa.int64()), ("kind", pa.int32()), *((name, pa.binary()) for name in "abcdefg")])
_OUT_ROWS, _OUT_BYTES = 500, 1 << 20


def _batched(rows: Iterator[dict], schema: pa.Schema) -> Iterator[pa.RecordBatch]:
    held, size = [], 0
    for row in rows:
        held.append(row)
        size += sum(len(x) for x in row.values() if isinstance(x, (bytes, np.ndarray)))
        if len(held) >= _OUT_ROWS or size >= _OUT_BYTES:
            yield pa.RecordBatch.from_pylist(held, schema=schema)
            held, size = [], 0
    if held:
        yield pa.RecordBatch.from_pylist(held, schema=schema)


def _memory_returned() -> None:
    """Gives what this worker has freed back to the system, for workers live on between tasks beside the executor's other ones."""
    pa.default_memory_pool().release_unused()
    with suppress(OSError, AttributeError):  # not every C library can
        ctypes.CDLL(None).malloc_trim(0)


def in_arrow(df: DataFrame, run, schema) -> DataFrame:
    """``mapInArrow`` whose tasks leave no memory behind in their worker."""

    def task(batches):
        yield from run(batches)
        _memory_returned()

    return df.mapInArrow(task, schema)


def mapped(df: DataFrame, rows_of, schema: pa.Schema = PACKED) -> DataFrame:
    """``rows_of`` gets a task's record batches and yields dicts; absent columns are null."""
    from pyspark.sql.pandas.types import from_arrow_schema

    return in_arrow(df, lambda batches: _batched(rows_of(batches), schema), from_arrow_schema(schema))


def _by_key(batches: Iterator[pa.RecordBatch]) -> Iterator[list[dict]]:
    """The rows of one key after another, from batches in the order of their keys."""
    held: list[dict] = []
    for batch in batches:
        for at in range(0, batch.num_rows, 64):
            for row in batch.slice(at, 64).to_pylist():
                if held and row["key"] != held[0]["key"]:
                    yield held
                    held = []
                held.append(row)
    if held:
        yield held


_KEYS, _PARTITIONS = 2, 50_000


def by_key(df: DataFrame, keys: int, rows_of, schema: pa.Schema = PACKED) -> DataFrame:
    """``rows_of`` gets the rows of one key as dicts and gives dicts.

    Keys are numbers under ``keys``, or names whose rows are as few.  A key names its partition; a partition
    takes a few keys (more of them where there would be too many partitions), sorted by Spark, and Python sees one key after
    another.  Memory follows the largest key, the number of tasks and files does not follow the number of keys.
    """
    from pyspark.sql.pandas.types import from_arrow_schema

    def run(batches):
        for rows in _by_key(batches):
            yield from _batched(rows_of(rows), schema)

    parts = min(keys, max(2 * parallelism(df.sparkSession), min(-(-keys // _KEYS), _PARTITIONS)))
    placed = df.repartitionById(parts, F.pmod("key", F.lit(parts)).cast("int"))
    return in_arrow(placed.sortWithinPartitions("key"), run, from_arrow_schema(schema))


def column(rows: list[dict], name: str, kind) -> np.ndarray:
    return joined([r[name] for r in rows], kind)
