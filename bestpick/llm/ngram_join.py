"""N-gram Jaccard self-join of documents with rare-first prefix filtering.

A document is the set of its distinct n-word shingles (64-bit hashes).  Two different sets link when
``100 * |x and y| >= percent * |x or y|``.  The join runs in these steps:

1. *Classes.*  Documents with equal sets form one class (the set's digest is its id), so exact copies are never paired.
2. *Document frequency.*  A map task gathers sets and sends every shingle of its distinct sets once with its count,
   packed by hash range with the place of one set in the gathering; a range task adds the counts and answers the
   gatherings for shingles of several sets.  Places of further sets stay with the gathering, so a shingle of very many
   documents reaches its range once for each gathering.  A shingle of one set cannot match and is only counted from here on.
3. *Rare-first prefix.*  A class orders its shingles by (frequency, hash).  With more single shingles than the
   prefix is long it has no partner at all and leaves; otherwise its remaining prefix shingles become postings.
4. *Links.*  For each posting list one pivot (the class with the fewest shingles of its own) is compared with the rest:
   the number of candidates is linear in the postings, also inside a group of thousands of near copies.  Components are
   formed, and the round repeats on lists that still hold several components.  Last, all pairs of *different*
   components that share a prefix shingle are compared, so no link between components is lost.
5. Every candidate pair passes length, positional and suffix filters and is then verified once by its exact overlap.

Pairs inside one component need no comparison, because only the component is returned.

Defined cases: a null or empty text, or one without words, has an empty set and links with nothing; fewer than n words
make one shingle of all words; repeated rows and equal texts share a class; null ids are kept and count as no id when the
smallest id of a component is sought; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from bestpick.llm import common as C

#: Shingles that a map task gathers before it sends them on, and shingles for each range task.
GATHER, RANGE = 800_000, 700_000
_SUFFIX_PARTS = 8
_BANDS = 64  # size bands for each doubling of the set size


def _sets(batches: Iterator[pa.RecordBatch], n: int, parts: int) -> Iterator[dict]:
    """Sets by gathering: a row with ids, digests and sizes, and the shingles by hash range with the place of their set.

    A gathering is named by its task's partition and its number there, so a task that runs again sends the same rows.
    """
    from pyspark import TaskContext

    ids, digests, sizes, held, owner, count, start = [], [], [], [], [], 0, 0
    name = TaskContext.get().partitionId()

    def flush() -> Iterator[dict]:
        if not ids:
            return
        d = np.concatenate(digests)
        own = {"d": C.pack(np.array([name]))}
        yield {"key": name, "kind": 1, "a": C.pack(np.concatenate(ids)), "b": C.pack(d), "c": C.pack(np.concatenate(sizes))}
        _, first, same = np.unique(d, return_index=True, return_inverse=True)
        sends = first[same] == np.arange(len(d))  # equal sets of a gathering send their shingles once
        h, o = np.concatenate(held), np.concatenate(owner)
        h, o = h[sends[o]], o[sends[o]]
        order = np.argsort(h)
        h, o = h[order], o[order]
        new = C.runs(h)
        if not new.all():
            yield {"key": name, "kind": 2, "a": C.pack(h[~new]), "b": C.pack(o[~new])}
        many = np.diff(np.append(np.flatnonzero(new), len(h))).astype(np.uint32)
        h, o = h[new], o[new]
        for row in C.scattered(_range(h, parts), {"a": h, "b": o, "c": many}):
            yield row | own | {"kind": 0}

    for rows, data, offsets in C.chunks(batches, limit=C.CHUNK):
        words, where = C.word_hashes(data, offsets)
        h, r = C.shingles(words, where, n)
        order = np.lexsort((h, r))
        h, r = h[order], r[order]
        new = C.runs(r, h)
        h, r = h[new], r[new]
        size = np.bincount(r, minlength=rows.num_rows).astype(np.uint32)
        digest = np.zeros(rows.num_rows, C.U)
        if len(h):
            at = np.flatnonzero(C.runs(r))
            digest[r[at]] = C.mix(np.add.reduceat(C.mix(h), at) + size[r[at]])
        ids.append(np.array([-(1 << 63) if x is None else x for x in rows.column("doc_id").to_pylist()], np.int64))
        digests.append(digest)
        sizes.append(size)
        held.append(h)
        owner.append(r + np.uint32(start))
        start += rows.num_rows
        count += len(h)
        if count >= GATHER or start >= 1 << 20:
            yield from flush()
            ids, digests, sizes, held, owner, count, start = [], [], [], [], [], 0, 0
            name += 1 << 32
    yield from flush()


def _range(h: np.ndarray, parts: int) -> np.ndarray:
    """Number of a hash's range among equal ones."""
    return (((h >> C.U(32)) * C.U(parts)) >> C.U(32)).astype(np.int64)


def _frequencies(rows: list[dict]) -> Iterator[dict]:
    """Number of sets for each shingle of a range, sent back to the gatherings for shingles of several sets."""
    yield from (r for r in rows if r["kind"] > 0)
    rows = [r for r in rows if r["kind"] == 0]
    if not rows:
        return
    parts_of = [C.unpack(r["a"], C.U) for r in rows]
    h, many = np.concatenate(parts_of), C.column(rows, "c", np.uint32)
    order = np.argsort(h, kind="stable")
    first = C.runs(h[order])
    df = np.empty(len(h), np.uint32)
    df[order] = np.add.reduceat(many[order], np.flatnonzero(first)).astype(np.uint32)[np.cumsum(first) - 1]
    at = 0
    for r, own in zip(rows, parts_of, strict=True):
        f = df[at : at + len(own)]
        at += len(own)
        keep = f > 1
        if keep.any():
            yield {"key": int(C.unpack(r["d"], np.int64)[0]), "kind": 0, "a": C.pack(own[keep]), "b": C.pack(C.unpack(r["b"], np.uint32)[keep]), "c": C.pack(f[keep])}


_CLASS = pa.schema([("kind", pa.int32()), ("digest", pa.int64()), ("size", pa.int64()), ("alone", pa.int64()), ("toks", pa.list_(pa.int64())), ("parts", pa.list_(pa.int32())), ("a", pa.binary()), ("b", pa.binary()), ("c", pa.binary())])


def _prefixes(percent: int):
    """The sets of a gathering that can have a partner, each with its shared shingles, rarest first."""

    def run(rows: list[dict]) -> Iterator[dict]:
        for info in (r for r in rows if r["kind"] == 1):
            yield {k: info[k] for k in ("kind", "a", "b", "c")}
            own, further = ([r for r in rows if r["kind"] == kind] for kind in (0, 2))
            digest, sizes = C.unpack(info["b"], C.U).view(np.int64), C.unpack(info["c"], np.uint32)
            h, o, df = C.column(own, "a", C.U), C.column(own, "b", np.uint32), C.column(own, "c", np.uint32)
            if further:
                by, more = np.argsort(h), C.column(further, "a", C.U)
                h, o, df = np.concatenate((h, more)), np.concatenate((o, C.column(further, "b", np.uint32))), np.concatenate((df, df[by][np.searchsorted(h[by], more)]))
            order = np.lexsort((h, df, o))
            h, o = h[order], o[order]
            edges = np.append(np.flatnonzero(C.runs(o)), len(o))
            for a, b in zip(edges[:-1], edges[1:], strict=True):
                n = int(sizes[o[a]])
                alone = n - int(b - a)
                if alone < n - (percent * n + 99) // 100 + 1:
                    yield {"kind": 0, "digest": int(digest[o[a]]), "size": n, "alone": alone, "toks": h[a:b].view(np.int64), "parts": np.bincount((h[a:b] >> C.U(61)).astype(np.int64), minlength=_SUFFIX_PARTS).astype(np.int32)}

    return run


def _members(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for a, b, c in zip(*(batch.column(x).to_pylist() for x in "abc"), strict=True):
            i = C.unpack(a, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(i, mask=i == -(1 << 63)), pa.array(C.unpack(b, C.U).view(np.int64)), pa.array(C.unpack(c, np.uint32).astype(np.int64))], ["doc_id", "digest", "n_shingles"])


def _needed(percent: int, x: Column, y: Column) -> Column:
    """Least overlap of two linked sets of these sizes."""
    return F.ceil((F.lit(percent) * (x + y)) / F.lit(100.0 + percent) - F.lit(1e-9))


def _passes(percent: int, x: str, y: str) -> Column:
    """Length, positional and suffix filters for the first shingle that two classes share in their orders."""
    size = lambda s: F.col(f"{s}.size")
    rest = lambda s: F.col(f"{s}.size") - F.col(f"{s}.pos")
    need = _needed(percent, size(x), size(y))
    length = (size(x) * 100 >= size(y) * percent) & (size(y) * 100 >= size(x) * percent)
    positional = F.least(rest(x), rest(y)) + 1 >= need
    common = F.aggregate(F.zip_with(F.col(f"{x}.parts"), F.col(f"{y}.parts"), lambda a, b: F.least(a, b)), F.lit(0), lambda a, b: a + b)
    return length & positional & (common >= need)


def _verified(pairs: DataFrame, classes: DataFrame, percent: int) -> DataFrame:
    """The pairs (a, b) whose sets overlap enough.  Each pair occurs once."""
    x = classes.select(F.col("digest").alias("a"), F.col("size").alias("sa"), F.col("toks").alias("ta"))
    y = classes.select(F.col("digest").alias("b"), F.col("size").alias("sb"), F.col("toks").alias("tb"))
    both = F.size(F.array_intersect("ta", "tb"))
    return pairs.join(x, "a").join(y, "b").filter(both * 100 >= (F.col("sa") + F.col("sb") - both) * percent).select("a", "b")


def link_classes(docs: DataFrame, n: int = 4, percent: int = 85, pivot_rounds: int = 2, scratch: C.Scratch | None = None) -> tuple[DataFrame, DataFrame]:
    """(doc_id, digest, n_shingles) of all documents and (node, label) of the classes that link with another class."""
    spark = docs.sparkSession
    scratch = scratch or C.Scratch(spark)
    docs = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    parts = max(2 * C.parallelism(spark), C.text_bytes(docs) // (6 * RANGE) + 1)
    counted = C.by_key(C.mapped(docs, lambda it: _sets(it, n, parts)), parts, _frequencies)
    found = scratch.write(C.by_key(counted, parts, _prefixes(percent), _CLASS), "found")
    members = C.in_arrow(found.filter("kind = 1").select("a", "b", "c"), _members, "doc_id long, digest long, n_shingles long")
    # equal sets of different gatherings have equal rows
    classes = scratch.write(found.filter("kind = 0").select("digest", "size", "alone", "toks", "parts").dropDuplicates(["digest"]), "distinct")

    reach = F.expr(f"size - ({percent} * size + 99) div 100 + 1 - alone").cast("int")
    posts = scratch.write(classes.select("digest", "size", "alone", "parts", F.posexplode(F.slice("toks", 1, reach)).alias("i", "tok")).select("tok", "digest", "size", "alone", "parts", (F.col("alone") + F.col("i") + 1).alias("pos")), "postings")
    links, labels = None, None
    row = F.struct("digest", "size", "pos", "parts", "label")
    for step in range(pivot_rounds + 1):
        now = posts.withColumn("label", F.col("digest")) if labels is None else posts.join(labels.withColumnRenamed("node", "digest"), "digest", "left").withColumn("label", F.coalesce("label", "digest"))
        lists = now.groupBy("tok").agg(F.min("label").alias("low"), F.max("label").alias("high"), F.min("size").alias("least"), F.min_by(row, F.struct(F.col("alone") / F.col("size"), -F.col("size"), "digest")).alias("p")).filter("low < high").drop("low", "high")
        x = now.select("tok", row.alias("x"))
        if step < pivot_rounds:
            pairs = x.join(lists, "tok").filter((F.col("x.label") != F.col("p.label")) & _passes(percent, "x", "p")).select(F.least("x.digest", "p.digest").alias("a"), F.greatest("x.digest", "p.digest").alias("b")).distinct()
        else:
            # every pair of different components: the larger set asks the size bands that its position still allows
            cap = F.floor((F.col("x.size") - F.col("x.pos") + 1) * (100.0 + percent) / percent + 1e-9) - F.col("x.size")
            band = lambda s: F.floor(F.log2(s.cast("double")) * _BANDS).cast("int")
            open_ = x.join(lists.select("tok", "least"), "tok").withColumn("cap", cap).filter("cap >= least")
            asks = open_.withColumn("to", F.least("cap", F.col("x.size"))).filter(f"100 * to >= {percent} * x.size").select("tok", "x", F.explode(F.sequence(band(F.ceil(F.col("x.size") * percent / 100.0 - 1e-9)), band(F.col("to")))).alias("band"))
            gives = open_.select("tok", F.col("x").alias("y"), F.col("cap").alias("y_cap"), band(F.col("x.size")).alias("band"))
            pairs = asks.join(gives, ["tok", "band"]).filter((F.col("x.label") != F.col("y.label")) & ((F.col("x.size") > F.col("y.size")) | ((F.col("x.size") == F.col("y.size")) & (F.col("x.digest") > F.col("y.digest")))) & (F.col("y_cap") >= F.col("x.size")) & _passes(percent, "x", "y")).select(F.least("x.digest", "y.digest").alias("a"), F.greatest("x.digest", "y.digest").alias("b")).distinct()
        fresh = scratch.write(_verified(pairs, classes, percent), f"links-{step}")
        if not fresh.limit(1).count():
            if step < pivot_rounds:
                continue
            break
        links = fresh if links is None else links.union(fresh)
        labels = C.components(links, scratch, f"components-{step}")
    scratch.drop("postings")
    if labels is None:
        labels = spark.createDataFrame([], "node long, label long")
    return members, labels


def components(docs: DataFrame, n: int = 4, percent: int = 85, scratch: C.Scratch | None = None) -> DataFrame:
    """(doc_id, n_shingles, component_id) for every row of ``docs``; component_id is the smallest linked doc_id."""
    scratch = scratch or C.Scratch(docs.sparkSession)
    members, labels = link_classes(docs, n, percent, scratch=scratch)
    full = members.filter("n_shingles > 0")
    least = full.groupBy("digest").agg(F.min("doc_id").alias("own"))
    linked = labels.withColumnRenamed("node", "digest").join(least, "digest")
    lowest = linked.groupBy("label").agg(F.min("own").alias("component_id"))
    named = C.spread_join(linked.select("digest", "label"), lowest, "label", "digest").select("digest", "component_id")
    classes = scratch.write(least.join(named, "digest", "left").select("digest", F.coalesce("component_id", "own").alias("component_id")), "named")
    found = C.spread_join(full, classes, "digest", "doc_id").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))
    return found.union(members.filter("n_shingles = 0").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id")))


def keep_one(docs: DataFrame, n: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` without the documents that link, over others or directly, with one of a smaller id.

    Documents with an empty set or without id stay; rows that repeat an id stay or go together.
    """
    spark = docs.sparkSession
    scratch = C.Scratch(spark)
    found = components(docs, n, percent, scratch).filter("component_id < doc_id").select(F.col("doc_id").alias("linked_id")).distinct()
    found = C.Scratch(spark).write(found, "linked")
    scratch.drop("")  # the join's own tables go before the texts are shuffled
    return docs.join(found, docs["doc_id"] == found["linked_id"], "left_anti")


def op1_ngram_join(spark, sf_dir: str) -> DataFrame:
    return components(C.documents(spark, sf_dir))
