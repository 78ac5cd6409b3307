"""Removal of repeated byte strings over a whole corpus by suffix sorting of the places that can repeat.

A byte is removed if it lies in a string of ``width`` bytes that also starts earlier: in a document with a smaller id, or
earlier in the same document.  Strings never cross documents and are judged on the input.

A suffix array over every byte of a corpus would shuffle each byte many times, so sorting is kept to where it decides:

1. *Anchors.*  Of the ``gram``-byte strings inside a window of ``width`` bytes the one with the least hash (leftmost on
   ties) is the window's anchor.  Equal windows have equal anchors, so only windows under one anchor can be equal.
   Neighbouring windows share anchors: there is about one for each ``(width - gram) / 2`` bytes.
2. *Contexts.*  Windows with one anchor make a run; its bytes are hashed.  Among runs with equal anchor and context all
   but the first are repeats as a whole; this is settled first inside a map task, then by anchor.  Copies of a
   document or passage, however many, therefore send one run for each context and task.
   A context so frequent that one gathering holds an anchor with over ``MANY`` of them goes on without this step.
3. *Suffix sort.*  Where an anchor has several contexts, the first run of each context goes on with its bytes.  Their
   windows are sorted deep-shallow: multikey quicksort on 8-byte characters to ``SHALLOW`` bytes, then blind tries over
   each group that still shares its prefix.  Equal neighbours in this order are equal strings.  Anchors with more windows
   than one sort takes are split first: windows are told apart by the anchor's place in them, in steps of ``STEP`` places,
   and by all bytes that the windows of such a step have in common (``width - STEP + 1`` of them).
4. The removed intervals of a document are joined to it, merged and cut out.

Defined cases: null text counts as empty; shorter documents than ``width`` stay whole; documents without id take no part
and stay whole; rows that repeat an id and its text count as one document (nothing is removed because of the repetition);
different texts under one id are different documents, which come in the order of a hash of their text (their tag, 0 for
all other documents); other columns are kept by ``cut`` and ignored by the digest query.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from numpy.lib.stride_tricks import sliding_window_view
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from bestpick.llm import common as C

SHALLOW = 16
GATHER = 400_000  # runs that a map task gathers before it sends them on
MANY = 64  # contexts of one anchor in a gathering beyond which they are not settled any further
STEP = 9
_RANGE_BYTES = 16 << 20  # text for each range of anchors
_SORTED = 250_000  # windows for each sort


# ------------------------------------------------------------------ anchors


def _pieces(batches: Iterator[pa.RecordBatch], width: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, int]]:
    """(ids, tags, bytes, offsets, bytes before) with every window of every document in exactly one piece."""
    for rows, data, offsets in C.chunks(batches):
        ids, tags = (rows.column(x).to_numpy(zero_copy_only=False) for x in ("doc_id", "tag"))
        if len(data) <= 2 * C.CHUNK:
            yield ids, tags, data, offsets, 0
            continue
        for at in range(0, len(data) - width + 1, C.CHUNK):
            part = data[at : at + C.CHUNK + width - 1]
            yield ids, tags, part, np.array([0, len(part)]), at


def anchors(data: np.ndarray, offsets: np.ndarray, width: int, gram: int) -> tuple[np.ndarray, ...]:
    """(row, start in it, windows, place of the anchor after the start, anchor hash, context hash) for each run of windows that share an anchor."""
    n = len(data)
    if n < width:
        return tuple(np.zeros(0, k) for k in (np.int64, np.uint32, np.uint8, np.uint8, C.U, C.U))
    prefix = C.prefix_hash(data)
    _, down = C.Powers.to(n + 1)
    value = C.mix((prefix[gram:] - prefix[:-gram]) * down[: n - gram + 1])
    place = np.arange(len(value), dtype=np.int32)
    hashed, span = value, 1
    grams = width - gram + 1

    def lower(value, place, shift):
        right = value[shift:] < value[:-shift]
        return np.where(right, value[shift:], value[:-shift]), np.where(right, place[shift:], place[:-shift])

    while 2 * span <= grams:
        value, place = lower(value, place, span)
        span *= 2
    if span < grams:
        value, place = lower(value, place, grams - span)
    inner = offsets[(offsets > 0) & (offsets < n)]
    crossing = np.zeros(n + 1, np.int32)
    np.add.at(crossing, np.maximum(inner - width + 1, 0), 1)
    np.add.at(crossing, inner, -1)
    start = np.flatnonzero(np.cumsum(crossing[: len(place)]) == 0)
    if not len(start):
        return anchors(data[:0], offsets[:1], width, gram)
    place = place[start]
    first = np.flatnonzero(np.concatenate(([True], (start[1:] != start[:-1] + 1) | (place[1:] != place[:-1]))))
    count = np.diff(np.append(first, len(start)))
    a, p = start[first], place[first]
    row = np.searchsorted(offsets, a, "right") - 1
    context = C.mix(C.range_hash(prefix, a, a + count - 1 + width) + (p - a).astype(C.U))
    return row, (a - offsets[row]).astype(np.uint32), count.astype(np.uint8), (p - a).astype(np.uint8), hashed[p], context


def _ordered(*keys: np.ndarray) -> np.ndarray:
    """Order by these keys, the first one first; keys that are 0 everywhere (tags mostly are) cost nothing."""
    return np.lexsort([k for k in keys[::-1] if k is keys[0] or k.any()])


def merged(doc: np.ndarray, tag: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, ...]:
    """Maximal intervals by document, in order."""
    if not len(doc):
        return doc, tag, start, end
    order = _ordered(doc, tag, start)
    doc, tag, start, end = doc[order], tag[order], start[order].astype(np.int64), end[order].astype(np.int64)
    far = np.cumsum(C.runs(doc, tag)) << 34
    reach = np.maximum.accumulate(end + far)
    new = np.ones(len(doc), bool)
    new[1:] = start[1:] + far[1:] > reach[:-1]
    at = np.flatnonzero(new)
    last = np.append(at[1:], len(doc)) - 1
    return doc[at], tag[at], start[at].astype(np.uint32), (reach[last] - far[last]).astype(np.uint32)


#: Columns of packed runs and their types: anchor, context, document, tag, start, windows, place of the anchor.
_RUN = {"a": C.U, "b": C.U, "c": np.int64, "d": np.int64, "e": np.uint32, "f": np.uint8, "g": np.uint8}


def _settled(run: list[np.ndarray], width: int) -> tuple[list[np.ndarray], tuple[np.ndarray, ...]]:
    """First run of each (anchor, context), and the intervals that all the others cover."""
    order = _ordered(*run[:5])
    run = [x[order] for x in run]
    anchor, context, doc, tag, start, count, _ = run
    new = C.runs(anchor, context)
    head = np.flatnonzero(new)[np.cumsum(new) - 1] if len(new) else np.zeros(0, int)
    later = (doc != doc[head]) | (tag != tag[head]) | (start != start[head])
    end = start.astype(np.int64) + count + width - 1
    return [x[new] for x in run], merged(doc[later], tag[later], start[later], end[later])


def _contexts(anchor: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For runs of different contexts in the order of anchors: contexts of the run's anchor, and the run's number there."""
    at = np.flatnonzero(C.runs(anchor))
    size = np.diff(np.append(at, len(anchor)))
    return np.repeat(size, size), np.arange(len(anchor)) - np.repeat(at, size)


def _intervals(key: int, doc, tag, start, end) -> Iterator[dict]:
    if len(doc):
        yield {"key": key, "kind": 1, "a": C.pack(doc), "b": C.pack(tag), "c": C.pack(start), "d": C.pack(end)}


def _open(key: int, run: list[np.ndarray], which: np.ndarray) -> Iterator[dict]:
    """Runs that go on to the suffix sort."""
    if which.any():
        yield {"key": key, "kind": 2} | {n: C.pack(x[which]) for n, x in zip(_RUN, run, strict=True) if n != "b"}


def _runs_of(batches, width: int, gram: int, parts: int) -> Iterator[dict]:
    held: list[list[np.ndarray]] = [[] for _ in _RUN]
    count = 0

    def flush():
        if not held[0]:
            return
        firsts, cut = _settled([np.concatenate(x) for x in held], width)
        for x in held:
            x.clear()
        if not len(firsts[0]):
            return
        block = int(firsts[0][len(firsts[0]) // 2] % C.U(parts))
        yield from _intervals(block, *cut)
        many, number = _contexts(firsts[0])
        passing = (many > MANY) & (number >= 2)  # two contexts show the anchor's other runs that it has several
        yield from _open(block, firsts, passing)
        firsts = [x[~passing] for x in firsts]
        for row in C.scattered((firsts[0] % C.U(parts)).astype(np.int64), dict(zip(_RUN, firsts, strict=True))):
            yield row | {"kind": 0}

    for ids, tags, data, offsets, before in _pieces(batches, width):
        row, start, many, place, anchor, context = anchors(data, offsets, width, gram)
        for kept, new in zip(held, (anchor, context, ids[row].astype(np.int64), tags[row].astype(np.int64), start + np.uint32(before), many, place), strict=True):
            kept.append(new)
        count += len(row)
        if count >= GATHER:
            yield from flush()
            count = 0
    yield from flush()


def _contexts_of(rows: list[dict], width: int) -> Iterator[dict]:
    yield from (r for r in rows if r["kind"] > 0)
    own = [r for r in rows if r["kind"] == 0]
    if not own:
        return
    firsts, cut = _settled([C.column(own, n, kind) for n, kind in _RUN.items()], width)
    yield from _intervals(own[0]["key"], *cut)
    yield from _open(own[0]["key"], firsts, _contexts(firsts[0])[0] > 1)


# ------------------------------------------------------------------ deep-shallow sorting


def _supers(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Eight bytes from each place as one character, in byte order."""
    return sliding_window_view(data, 8)[at].view(">u8").ravel().astype(C.U)


_SMALL = 4096


def _partitioned(keys: np.ndarray) -> np.ndarray:
    """Order of the keys by ternary partitioning; parts under _SMALL are sorted at once."""
    stack, done = [(np.arange(len(keys)), False)], []
    while stack:
        part, equal = stack.pop()
        if equal or len(part) < _SMALL:
            done.append(part if equal else part[np.argsort(keys[part], kind="stable")])
            continue
        k = keys[part]
        pivot = np.sort(k[:: len(k) // 9][:9])[4]
        stack += [(part[k > pivot], False), (part[k == pivot], True), (part[k < pivot], False)]
    return np.concatenate(done) if done else np.zeros(0, int)


def _multikey(data: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order by the first SHALLOW bytes, and where a new prefix begins in it.

    The order by one 8-byte character leaves ranges of equal strings, which are then ordered by the next character:
    long ranges one by one, all short ones together.
    """
    keys = _supers(data, starts)
    order = _partitioned(keys)
    new = C.runs(keys[order])
    for depth in range(8, SHALLOW, 8):
        at = np.flatnonzero(new)
        size = np.diff(np.append(at, len(order)))
        group = np.repeat(np.arange(len(at)), size)
        keys = _supers(data, starts[order] + depth)
        for g in np.flatnonzero(size >= _SMALL):
            own = slice(at[g], at[g] + size[g])
            by = _partitioned(keys[own])
            order[own], keys[own] = order[own][by], keys[own][by]
        short = np.flatnonzero((size[group] > 1) & (size[group] < _SMALL))
        by = short[np.lexsort((keys[short], group[short]))]
        order[short], keys[short] = order[by], keys[by]
        new |= C.runs(group, keys)
    return order, new


def deep_shallow(data: np.ndarray, starts: np.ndarray, limit: int) -> tuple[np.ndarray, np.ndarray]:
    """Order of the strings of ``limit`` bytes at ``starts``, and a flag where a string differs from the one before it.

    ``data`` must reach 8 bytes beyond the last string.  After the multikey quicksort each group that shares SHALLOW
    bytes becomes a blind trie.  All tries grow together, level by level: a node keeps only the depth at which its
    strings first differ (found by comparing them with the node's first one) and branches on that byte; the bytes
    between are skipped blindly.  A node whose strings do not differ before ``limit`` is a leaf of equal strings.
    """
    order, new = _multikey(data, starts)
    deep = sliding_window_view(data, limit - SHALLOW)
    at = np.flatnonzero(new)
    size = np.diff(np.append(at, len(order)))
    group = np.repeat(np.arange(len(at)), size)
    open_ = np.flatnonzero(size[group] > 1)  # positions in the order whose trie still has to branch
    while len(open_):
        g = group[open_]
        head = np.flatnonzero(C.runs(g))
        leader = np.repeat(open_[head], np.diff(np.append(head, len(g))))
        differ = np.empty(len(open_), np.int64)
        for lo in range(0, len(open_), 65536):
            part = slice(lo, lo + 65536)
            unlike = deep[starts[order[open_[part]]] + SHALLOW] != deep[starts[order[leader[part]]] + SHALLOW]
            differ[part] = np.where(unlike.any(1), unlike.argmax(1) + SHALLOW, limit)
        depth = np.repeat(np.minimum.reduceat(differ, head), np.diff(np.append(head, len(g))))
        branching = depth < limit
        open_, g, depth = open_[branching], g[branching], depth[branching]
        if not len(open_):
            break
        byte = data[starts[order[open_]] + depth]
        by = np.lexsort((byte, g))
        order[open_] = order[open_[by]]
        byte = byte[by]
        begins = C.runs(g, byte)
        new[open_[begins]] = True
        group = np.cumsum(new) - 1
        size = np.bincount(group)
        open_ = open_[size[group[open_]] > 1]
    return order, new


# ------------------------------------------------------------------ from suspects to repeated windows

_SUSPECT = "doc_id long, tag long, anchor long, start long, count int, place int"


def _suspects(batches) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for own in zip(*(batch.column(x).to_pylist() for x in "cdaefg"), strict=True):
            doc, tag, anchor, start, count, place = (C.unpack(x, _RUN[n]) for x, n in zip(own, "cdaefg", strict=True))
            yield pa.RecordBatch.from_arrays([pa.array(doc), pa.array(tag), pa.array(anchor.view(np.int64)), pa.array(start.astype(np.int64)), pa.array(count.astype(np.int32)), pa.array(place.astype(np.int32))], ["doc_id", "tag", "anchor", "start", "count", "place"])


def _split(anchor: int, start: int, count: int, place: int, width: int, own: bytes) -> Iterator[tuple[int, int, int]]:
    """(finer anchor, start, windows) for the steps of a run; equal windows get equal finer anchors."""
    for step in range(max(0, place - count + 1) // STEP, place // STEP + 1):
        first, last = max(0, place - STEP * step - STEP + 1), min(count - 1, place - STEP * step)
        common = start + place - STEP * step
        yield xxhash.xxh3_64_intdigest(own[common : common + width - STEP + 1], seed=(anchor + step) % (1 << 64)), start + first, last - first + 1


def _spans(batches, width: int, parts: int, hot: np.ndarray) -> Iterator[dict]:
    """Bytes of the suspected runs by range of anchors; the runs of ``hot`` anchors are split, and their equal parts settled."""
    held, parted, size = [], {}, 0

    def flush():
        covered, first = [], []
        for (anchor, data), places in parted.items():
            places.sort()
            first.append((anchor, *places[0], len(data) - width + 1, data))
            covered += [(d, t, s, s + len(data)) for d, t, s in places if (d, t, s) != places[0]]
        parted.clear()
        by: dict[int, list] = {}
        for x in held + first:
            by.setdefault(x[0] % parts, []).append(x)
        held.clear()
        if covered:
            doc, tag, start, end = (np.array(x, np.int64) for x in zip(*covered, strict=True))
            yield from _intervals(next(iter(by)), *merged(doc, tag, start, end))
        for key, own in by.items():
            anchor, doc, tag, start, count, data = zip(*own, strict=True)
            yield {"key": key, "kind": 0, "a": C.pack(np.array(anchor, C.U)), "b": C.pack(np.array(doc, np.int64)), "c": C.pack(np.array(tag, np.int64)), "d": C.pack(np.array(start, np.uint32)), "e": C.pack(np.array(count, np.uint8)), "f": b"".join(data)}

    for batch in batches:
        data, offsets = C.strings(batch.column("text"))
        for i, (doc, tag, runs) in enumerate(zip(batch.column("doc_id").to_pylist(), batch.column("tag").to_pylist(), batch.column("runs"), strict=True)):
            own = data[offsets[i] : offsets[i + 1]].tobytes()
            at = runs.values
            anchors_ = at.field("anchor").to_numpy().view(C.U)
            is_hot = np.isin(anchors_, hot) if len(hot) else np.zeros(len(anchors_), bool)
            for anchor, start, count, place, splits in zip(anchors_.tolist(), *(at.field(x).to_pylist() for x in ("start", "count", "place")), is_hot.tolist(), strict=True):
                if splits:
                    for finer, first, many in _split(anchor, start, count, place, width, own):
                        part = own[first : first + many - 1 + width]
                        parted.setdefault((finer, part), []).append((doc, tag, first))
                        size += len(part)
                else:
                    held.append((anchor, doc, tag, start, count, own[start : start + count - 1 + width]))
                    size += count - 1 + width
                if size >= 8 << 20:
                    yield from flush()
                    size = 0
    yield from flush()


def _repeats(rows: list[dict], width: int) -> Iterator[dict]:
    yield from (r for r in rows if r["kind"] == 1)
    rows = [r for r in rows if r["kind"] == 0]
    if not rows:
        return
    key = int(rows[0]["key"])
    anchor, doc, tag = (C.column(rows, n, kind) for n, kind in (("a", C.U), ("b", np.int64), ("c", np.int64)))
    start, count = C.column(rows, "d", np.uint32).astype(np.int64), C.column(rows, "e", np.uint8).astype(np.int64)
    data = np.frombuffer(b"".join(r["f"] for r in rows) + bytes(8), np.uint8)
    place = np.concatenate(([0], np.cumsum(count - 1 + width)))[:-1]
    by = np.argsort(anchor, kind="stable")
    anchor, doc, tag, start, count, place = (x[by] for x in (anchor, doc, tag, start, count, place))
    fresh = np.flatnonzero(C.runs(anchor))
    total = np.concatenate(([0], np.cumsum(count)))
    lo = 0
    while lo < len(fresh):  # whole anchors, as many as make about _SORTED windows
        hi = max(lo + 1, int(np.searchsorted(total[fresh], total[fresh[lo]] + _SORTED)))
        a, b = fresh[lo], fresh[hi] if hi < len(fresh) else len(doc)
        many = count[a:b]
        own = np.repeat(np.arange(a, b), many)
        step = np.arange(len(own)) - np.repeat(np.cumsum(many) - many, many)
        order, new = deep_shallow(data, place[own] + step, width)
        own, s = own[order], (start[own] + step)[order]
        d, t = doc[own], tag[own]
        by = _ordered(np.cumsum(new), d, t, s)
        d, t, s = d[by], t[by], s[by]
        head = np.flatnonzero(new)[np.cumsum(new) - 1]
        later = (d != d[head]) | (t != t[head]) | (s != s[head])
        yield from _intervals(key, *merged(d[later], t[later], s[later], s[later] + width))
        lo = hi


def _flat(batches) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for doc, tag, start, end in zip(*(batch.column(x).to_pylist() for x in "abcd"), strict=True):
            yield pa.RecordBatch.from_arrays([pa.array(C.unpack(doc, np.int64)), pa.array(C.unpack(tag, np.int64)), pa.array(C.unpack(start, np.uint32).astype(np.int64)), pa.array(C.unpack(end, np.uint32).astype(np.int64))], ["doc_id", "tag", "start", "end"])


def tagged(docs: DataFrame, scratch: C.Scratch) -> DataFrame:
    """``docs`` with the document's tag: 0, or a hash of the text where an id has several different texts."""
    text = F.xxhash64(F.coalesce(docs["text"], F.lit("")))
    several = docs.filter("doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("bestpick_tagged")).agg(F.min(text).alias("low"), F.max(text).alias("high")).filter("low < high").select("bestpick_tagged")
    several = scratch.write(several, "several")
    return docs.join(several, docs["doc_id"].cast("long") == several["bestpick_tagged"], "left").withColumn(_TAG, F.when(F.col("bestpick_tagged").isNull(), F.lit(0).cast("long")).otherwise(text)).drop("bestpick_tagged")


_TAG, _SPANS = "bestpick_tag", "bestpick_spans"


def repeats(docs: DataFrame, width: int = 100, gram: int = 32, scratch: C.Scratch | None = None, sorted_windows: int = _SORTED) -> DataFrame:
    """(doc_id, tag, spans) for ``docs`` with tags: the intervals of bytes to remove, as an array of (start, end), not yet merged across stages."""
    spark = docs.sparkSession
    scratch = scratch or C.Scratch(spark)
    if not 8 <= gram <= width - 1 or width <= SHALLOW or width < STEP + 8 or width - gram > 254:
        raise ValueError("gram must be at least 8 and under width, and width over 16")
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(_TAG).alias("tag"), "text").filter("doc_id is not null and text is not null")
    total = C.text_bytes(docs)
    parts = int(max(2 * C.parallelism(spark), total // _RANGE_BYTES + 1))
    sent = C.mapped(docs.filter(F.octet_length("text") >= width), lambda it: _runs_of(it, width, gram, parts))
    settled = scratch.write(C.by_key(sent, parts, lambda rows: _contexts_of(rows, width)), "settled")
    open_ = scratch.write(C.in_arrow(settled.filter("kind = 2"), _suspects, _SUSPECT), "open")
    windows = open_.select(F.sum("count").cast("long")).first()[0] or 0
    finer = int(max(2 * C.parallelism(spark), windows // (2 * sorted_windows) + 1))
    most = max(sorted_windows, windows >> 20)  # so no more than 2 ** 20 anchors (8 MB) have more windows, whatever the corpus
    hot = [r[0] for r in open_.groupBy("anchor").agg(F.sum("count").alias("n")).filter(F.col("n") > most).select("anchor").collect()] if windows > most else []
    hot = spark.sparkContext.broadcast(np.array(sorted(hot), np.int64).view(C.U))
    runs = open_.groupBy("doc_id", "tag").agg(F.collect_set(F.struct("anchor", "start", "count", "place")).alias("runs"))
    spans = C.mapped(docs.join(runs, ["doc_id", "tag"]), lambda it: _spans(it, width, finer, hot.value))
    sorted_ = scratch.write(C.by_key(spans, finer, lambda rows: _repeats(rows, width)), "sorted")
    scratch.drop("open")
    flat = C.in_arrow(settled.filter("kind = 1").select(*"abcd").union(sorted_.select(*"abcd")), _flat, "doc_id long, tag long, start long, end long")
    return flat.groupBy("doc_id", "tag").agg(F.collect_set(F.struct("start", "end")).alias("spans"))


def _kept(spans, data: np.ndarray) -> tuple[np.ndarray, int, int]:
    """What is left of the bytes, bytes removed, maximal removed intervals."""
    if spans is None or not len(spans):
        return data, 0, 0
    at = spans.field("start").to_numpy(), spans.field("end").to_numpy()
    same = np.zeros(len(at[0]), np.int64)
    _, _, start, end = merged(same, same, *at)
    keep = np.zeros(len(data) + 1, np.int32)
    np.add.at(keep, start, 1)
    np.add.at(keep, end, -1)
    keep = np.cumsum(keep[:-1]) == 0
    return data[keep], int((~keep).sum()), len(start)


def _digested(batches) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        data, offsets = C.strings(batch.column("text"))
        rows = []
        for i, spans in enumerate(batch.column(_SPANS)):
            own = data[offsets[i] : offsets[i + 1]]
            left, removed, n = _kept(spans.values, own)
            rows.append((len(own), removed, n, hashlib.sha256(left.tobytes()).hexdigest()))
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *(pa.array(x) for x in zip(*rows, strict=True))] if rows else [batch.column("doc_id"), *(pa.array([], k) for k in (pa.int64(), pa.int64(), pa.int64(), pa.string()))], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def _with_spans(docs: DataFrame, width: int) -> DataFrame:
    """``docs`` with the spans to remove (null: none) as a further column."""
    scratch = C.Scratch(docs.sparkSession)
    docs = tagged(docs, scratch)
    spans = repeats(docs, width, scratch=scratch).select(F.col("doc_id").alias("bestpick_spans_id"), F.col("tag").alias("bestpick_spans_tag"), F.col("spans").alias(_SPANS))
    return docs.join(spans, (docs["doc_id"].cast("long") == F.col("bestpick_spans_id")) & (F.col(_TAG) == F.col("bestpick_spans_tag")), "left").drop("bestpick_spans_id", "bestpick_spans_tag", _TAG)


def digest(docs: DataFrame, width: int = 100) -> DataFrame:
    """Sizes and hash of what is left of each document."""
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return C.in_arrow(_with_spans(docs, width), _digested, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def cut(docs: DataFrame, width: int = 100) -> DataFrame:
    """``docs`` with the repeated bytes cut out of ``text``; a character cut in half goes as a whole, a null stays null.

    A column ``n_chars`` follows the new text; all other columns stay as they are.
    """

    def texts(batches) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            source = batch.column("text")
            data, offsets = C.strings(source)
            left = []
            for i, spans in enumerate(batch.column(_SPANS)):
                own = _kept(spans.values, data[offsets[i] : offsets[i + 1]])[0]
                left.append(own.tobytes().decode("utf-8", "ignore") if source[i].is_valid else None)
            columns = [pa.array(left, pa.string()) if n == "text" else batch.column(n) for n in names]
            yield pa.RecordBatch.from_arrays(columns, names)

    names = docs.columns
    out = C.in_arrow(_with_spans(docs, width), texts, docs.schema)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in names else out


def op9_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    return digest(C.documents(spark, sf_dir))
