"""Operators against brute force on small fixtures, with nulls, empty and long texts, ties, repeats, empty tables and clashing names."""

from __future__ import annotations

import base64
import collections
import gzip
import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from bestpick.llm import best_fit_packing, chat_format, common, decontamination, ngram_join, quality_classifier, quality_rules, sharding, suffix_dedup, url_filters, warc

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size string, label int, shard string, spans string"


def frame(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", len(t or ""), "x", 1, "y", "z") for i, t in rows], SCHEMA)


def words_of(rng, n):
    return " ".join(rng.choice("alpha beta gamma delta epsilon zeta eta theta iota kappa mu nu xi rho tau phi".split()) + str(rng.randint(0, 30)) for _ in range(n))


@pytest.fixture(scope="module")
def docs():
    rng = random.Random(5)
    out, base = [], [words_of(rng, n) for n in (60, 80, 200, 12, 3)]
    for i in range(120):
        w = rng.choice(base).split()
        for _ in range(rng.choice([0, 0, 1, 1, 2, 6])):
            w[rng.randrange(len(w))] = f"edit{rng.randint(0, 10**6)}"
        out.append((i, " ".join(w)))
    out += [(200, None), (201, ""), (202, " \n\t"), (203, "one"), (204, "one two three"), (205, "ONE two\nthree"), (206, words_of(rng, 5000)), (None, base[0]), (207, base[0]), (207, base[0])]
    return out


def shingle_set(text, n):
    w = (text or "").encode().lower().split()
    return frozenset(tuple(w[i : i + n]) for i in range(len(w) - n + 1)) if len(w) >= n else frozenset([tuple(w)] if w else [])


@pytest.mark.parametrize(("n", "percent"), [(4, 85), (5, 80)])
def test_ngram_join(spark, docs, n, percent):
    got = ngram_join.components(frame(spark, docs), n, percent).collect()
    sets = [(i, shingle_set(t, n)) for i, t in docs]
    label = list(range(len(sets)))
    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if x and y and 100 * len(x & y) >= percent * len(x | y):
                old, new = label[a], label[b]
                label = [new if v == old else v for v in label]
    least = {}
    for v, (i, _) in zip(label, sets):
        if i is not None:
            least[v] = min(least.get(v, i), i)
    want = collections.Counter((i, len(s), least.get(v, i)) for v, (i, s) in zip(label, sets))
    assert collections.Counter((r.doc_id, r.n_shingles, r.component_id) for r in got) == want


def test_ngram_join_empty(spark):
    assert ngram_join.components(frame(spark, [])).count() == 0
    assert ngram_join.keep_one(frame(spark, [(1, None), (2, ""), (3, "a b c d e"), (4, "a b c d e")])).count() == 3


def brute_repeats(docs, width):
    seen, out = set(), {}
    for i, t in sorted(docs):
        b = (t or "").encode()
        gone = bytearray(len(b))
        for k in range(len(b) - width + 1):
            w = b[k : k + width]
            if w in seen:
                gone[k : k + width] = b"\1" * width
            seen.add(w)
        kept = bytes(x for x, g in zip(b, gone) if not g)
        out[i] = (len(b), sum(gone), sum(1 for j in range(len(b)) if gone[j] and (j == 0 or not gone[j - 1])), hashlib.sha256(kept).hexdigest())
    return out


def test_suffix_dedup(spark, monkeypatch):
    rng = random.Random(1)
    parts = ["".join(rng.choice("ab é") for _ in range(rng.randint(60, 260))) for _ in range(12)]
    rows = [(i, "".join(rng.choice(parts) if rng.random() < 0.7 else "".join(rng.choice("abcdef") for _ in range(rng.randint(0, 150))) for _ in range(rng.randint(0, 6)))) for i in range(150)]
    rows += [(200, None), (201, ""), (202, "ab" * 300), (203, "ab" * 400), (204, "x" * 99), (205, "x" * 100), (206, "x" * 101), (207, "".join(parts) * 3)]
    monkeypatch.setattr(common, "CHUNK", 700)
    got = {r.doc_id: tuple(r)[1:] for r in suffix_dedup.digest(frame(spark, rows).repartition(5)).collect()}
    assert got == brute_repeats(rows, 100)


def test_suffix_dedup_cases(spark):
    text = "".join(random.Random(8).choices("éüñß", k=150))
    rows = [(1, text), (1, text), (None, text), (2, text + "tail"), (3, None)]
    got = suffix_dedup.cut(frame(spark, rows))
    assert got.columns == frame(spark, rows).columns
    assert sorted((r.doc_id or 0, r.text or "", r.n_chars or 0) for r in got.collect()) == [(0, text, 150), (1, text, 150), (1, text, 150), (2, "tail", 4), (3, "", 0)]
    assert suffix_dedup.digest(frame(spark, [])).count() == 0


def test_suffix_dedup_repeated_ids(spark):
    rng = random.Random(6)
    long, short, other = ("".join(rng.choice("abcd") for _ in range(n)) for n in (900, 130, 400))
    rows = [(1, other), (1, long), (1, short), (1, None), (2, long[300:] + short), (3, short), (3, short), (4, "z" + other)]
    tag = {t: F.xxhash64(F.lit(t or "")) for _, t in rows}
    tag = dict(zip(tag, spark.range(1).select(*tag.values()).first()))
    order = sorted({(i, tag[t] if i == 1 else 0, t or "") for i, t in rows})
    brute = brute_repeats([(k, t) for k, (*_, t) in enumerate(order)], 100)
    want = collections.Counter((i, *brute[order.index((i, tag[t] if i == 1 else 0, t or ""))]) for i, t in rows)
    assert collections.Counter(map(tuple, suffix_dedup.digest(frame(spark, rows)).collect())) == want


def test_suffix_dedup_hot_anchors(spark, monkeypatch):
    """Short strings inside very many different contexts: anchors are split, with and without settling before."""
    rng = random.Random(7)
    noise = lambda n: "".join(rng.choice("abcdefgh") for _ in range(n))
    line, longer, whole = noise(60), noise(96), noise(104)
    rows = [(i, noise(rng.randint(0, 90)) + rng.choice([line, longer, whole, line + "x" + noise(3)]) + noise(rng.randint(0, 90))) for i in range(300)]
    want = brute_repeats(rows, 100)
    monkeypatch.setattr(suffix_dedup, "MANY", 5)
    monkeypatch.setattr(suffix_dedup, "GATHER", 500)
    scratch = common.Scratch(spark)
    docs = suffix_dedup.tagged(frame(spark, rows).repartition(3), scratch)
    split = {r.doc_id: sum(e - s for s, e in _union(r.spans)) for r in suffix_dedup.repeats(docs, scratch=scratch, sorted_windows=200).collect()}
    assert split == {i: w[1] for i, w in want.items() if w[1]}


def _union(spans):
    out = []
    for s, e in sorted(tuple(x) for x in spans):
        if out and s <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([s, e])
    return out


def test_deep_shallow_order():
    rng = np.random.default_rng(0)
    base = bytes(rng.integers(97, 99, 6000, dtype=np.uint8))
    data = np.frombuffer(base * 2 + bytes(8), np.uint8)
    starts = rng.permutation(len(data) - 108)
    order, new = suffix_dedup.deep_shallow(data, starts, 100)
    strings = [data[x : x + 100].tobytes() for x in starts[order]]
    assert strings == sorted(strings)
    assert new.tolist() == [i == 0 or strings[i] != strings[i - 1] for i in range(len(strings))]


def test_packing(spark, docs):
    from bestpick import _tokenizer_assets
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("byte_bpe_50k.json")
    library = Tokenizer.from_file(path)
    ids_of = best_fit_packing.encoder(path)
    signs = ["a", " ", "  ", "\n", "\x85", "\xa0", "é", "漢", "½", "'s", "😀", "\x1c", "\r\n", "<|endoftext|>", "<|endof", "text|>", "_"]
    rng = random.Random(2)
    for _ in range(2000):
        t = "".join(rng.choice(signs) for _ in range(rng.randint(0, 10)))
        assert ids_of(t).tolist() == library.encode(t, add_special_tokens=False).ids
    rows = best_fit_packing.pack(frame(spark, docs), path, limit=128, block=64).collect()
    by, bins = collections.defaultdict(list), collections.defaultdict(list)
    for r in rows:
        by[r.doc_id].append(r)
        bins[r.sequence_id].append((r.offset, r.length))
    for places in bins.values():
        places.sort()
        assert [o for o, _ in places] == np.cumsum([0] + [n for _, n in places])[:-1].tolist() and sum(n for _, n in places) <= 128
    for i, t in docs:
        if i == 207:
            continue
        ids = np.array([*library.encode(t or "", add_special_tokens=False).ids, 2], "<u4")
        own = sorted(by[i], key=lambda r: r.piece)
        assert [r.start for r in own] == np.cumsum([0] + [r.length for r in own])[:-1].tolist()
        assert all(r.length == 128 for r in own[1:]) and sum(r.length for r in own) == len(ids)
        assert all(zlib.crc32(ids[r.start : r.start + r.length].tobytes()) == r.ids_crc32 for r in own)
    assert len(by[207]) == 2 * len({r.piece for r in by[207]})
    least = -(-sum(r.length for r in rows) // 128)
    assert len(bins) <= least * 1.05 + 2
    assert best_fit_packing.pack(frame(spark, []), path).count() == 0


def test_genetic_operators():
    rng = random.Random(3)
    size = [rng.randint(1, 90) for _ in range(200)]
    one = best_fit_packing.best_fit(list(range(200)), size, 100)
    two = best_fit_packing.best_fit(sorted(range(200), key=lambda i: -size[i]), size, 100)
    for child in (best_fit_packing.crossover(one, two, rng), best_fit_packing.mutate(one, rng), *best_fit_packing.evolve([one, two], 20, 4, rng)):
        assert sorted(i for b in child.bins for i in b) == list(range(200))
        assert child.room == [100 - sum(size[i] for i in b) for b in child.bins] and min(child.room) >= 0
    assert len(best_fit_packing.evolve([one, two], 20, 4, rng)[0].bins) <= min(len(one.bins), len(two.bins))


def test_tiles():
    item = list(range(100, 130))
    moved = item[20:] + [1, 2] + item[:10] + [3] + item[10:20]
    found = decontamination.tiles(item, moved, 5)
    assert sum(k for *_, k in found) == 30 and all(item[i : i + k] == moved[j : j + k] for i, j, k in found)
    assert decontamination.tiles(item, [7] * 50, 5) == [] and decontamination.tiles([], [], 5) == []
    once = decontamination.tiles(item, item + item, 5)
    assert sum(k for *_, k in once) == 30


def test_decontamination(spark):
    rng = random.Random(9)
    items = [(i, words_of(rng, 30)) for i in range(8)] + [(50, None), (51, "too short")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    w = items[3][1].split()
    rows = [(1, words_of(rng, 40)), (2, f"{words_of(rng, 5)} {items[0][1].upper()} {words_of(rng, 5)}"), (3, " ".join(w[15:] + ["gap"] + w[:15])), (4, None), (5, ""), (6, " ".join(w[:10])), (7, "too short"), (2, items[0][1])]
    got = {(r.doc_id, r.item_id) for r in decontamination.leaks(frame(spark, rows), bench).collect()}
    assert got == {(2, 0), (3, 3)}
    kept = decontamination.clean(frame(spark, [*rows, (None, items[0][1]), (None, "x"), (2, "clean")]), bench)
    assert sorted(r.doc_id or 0 for r in kept.collect()) == [0, 1, 2, 4, 5, 6, 7] and kept.columns == frame(spark, rows).columns
    assert decontamination.leaks(frame(spark, []), bench).count() == 0
    assert decontamination.leaks(frame(spark, rows), bench.limit(0)).count() == 0


def test_classifier(spark, sf):
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    got = {r.doc_id: r for r in __import__("bestpick.llm.queries", fromlist=["x"]).QUERIES["op8_quality_classifier"](spark, sf).collect()}
    told = [(got[r.doc_id], r.quality) for r in labels.collect()]
    held = [(p, q) for p, q in told if p.held_out]
    assert all(p.held_out == (zlib.crc32(str(p.doc_id).encode()) % 4 == 2) for p in got.values())
    assert sum(p.predicted == q for p, q in held) >= 0.95 * len(held)
    docs = frame(spark, [(1, None), (2, ""), (None, "x y z")])
    model = quality_classifier.fit(docs, labels.limit(0))
    assert [r.score for r in quality_classifier.score(docs, model).collect()] == pytest.approx([0.5] * 3)
    assert quality_classifier.score(docs, model).columns == [*docs.columns, "score"]


def test_classifier_column_gives_the_model(spark, sf):
    """The compiled column against the ensemble in numpy, rule by rule."""
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = quality_classifier.fit(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    rows = quality_classifier.with_statistics(quality_classifier.score(docs, model)).toPandas()
    x = rows[[f"bestpick_{n}" for n in quality_classifier.NAMES]].to_numpy(float)
    weights, rules = [w for w, _ in model.rules], [r for _, r in model.rules]
    total = model.intercept + quality_classifier.fires(x, list(quality_classifier.NAMES), rules) @ np.array(weights)
    assert len(rules) > 3 and np.allclose(rows["score"], 1 / (1 + np.exp(-total)), atol=1e-5)


def test_very_long_texts(spark):
    """One text of 3 MB, cut into segments inside, beside short ones."""
    from bestpick import _tokenizer_assets

    rng = random.Random(12)
    long = " ".join(f"w{rng.randint(0, 10**7)}" for _ in range(350_000))
    item = " ".join(f"bench{i}" for i in range(40))
    rows = [(1, long), (2, long[:-9] + " x"), (3, "short text of a few words"), (4, long[:1_500_000] + " " + item + " " + long[1_500_000:])]
    joined = {r.doc_id: r for r in ngram_join.components(frame(spark, rows)).collect()}
    assert {i: r.component_id for i, r in joined.items()} == {1: 1, 2: 1, 3: 3, 4: 1} and joined[1].n_shingles == len(shingle_set(long, 4))
    bench = spark.createDataFrame([(9, item)], "item_id long, text string")
    assert [(r.doc_id, r.item_id, r.matched) for r in decontamination.leaks(frame(spark, rows), bench).collect()] == [(4, 9, 40)]
    judged = {r.doc_id: r for r in quality_rules.judge(frame(spark, rows)).collect()}
    assert judged[1].n_words == 350_000 and judged[1].word_chars == len(long.replace(" ", "")) and judged[1].n_repeat_words < 50
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    from tokenizers import Tokenizer

    ids = np.array([*Tokenizer.from_file(path).encode(long, add_special_tokens=False).ids, 2], "<u4")
    own = sorted((r for r in best_fit_packing.pack(frame(spark, rows[:1]), path).collect()), key=lambda r: r.piece)
    assert sum(r.length for r in own) == len(ids) and all(zlib.crc32(ids[r.start : r.start + r.length].tobytes()) == r.ids_crc32 for r in own)
    talk = spark.createDataFrame([(1, 0, "user", "q"), (1, 1, "assistant", long)], "conv_id long, turn long, role string, text string")
    assert chat_format.read_back(chat_format.examples(talk)).first().loss_sha256 == hashlib.sha256(long.encode()).hexdigest()
    assert quality_classifier.score(frame(spark, rows), quality_classifier.RuleModel(0.0, ((1.0, (("words", True, 1000.0),)),))).filter("score > 0.7").count() == 3


def test_quality_rules(spark, sf):
    rows = [(1, None), (2, ""), (3, " ".join(f"w{i}" for i in range(20))), (4, "a b c d e " * 5), (5, "a b c d e f g h i j a b c d e"), (None, "x " * 9), (3, "\x1c|" * 12), (6, "w1 w2\n\n \nw1 w2\nw3 " + " ".join(f"z{i}" for i in range(30)))]
    got = quality_rules.judge(frame(spark, rows)).collect()
    for r in got:
        w = re.findall(rb"[^\x20\x09-\x0d]+", (r.text or "").encode())
        win = collections.Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
        covered = {j for i in range(len(w) - 4) if win[tuple(w[i : i + 5])] > 1 for j in range(i, i + 5)}
        lines = [x for x in (r.text or "").split("\n") if x.strip(" \t\n\x0b\f\r")]
        assert (r.n_words, r.n_repeat_words, r.n_dup_lines) == (len(w), len(covered), len(lines) - len(set(lines)))
        assert r.base_failed == (len(w) < 10 or 100 * len(covered) > 20 * len(w)) and (r.kept <= (not r.base_failed))
    assert quality_rules.judge(frame(spark, [])).count() == 0


def test_rules_in_the_cheapest_order(spark):
    import itertools

    patterns = {(True, False, False): 30, (False, True, False): 30, (True, True, False): 10, (False, False, True): 5, (False, False, False): 25}

    def expected(order, costs):
        left, total = dict(patterns), 0.0
        for i in order:
            total += costs[i] * sum(left.values())
            left = {p: k for p, k in left.items() if not p[i]}
        return total

    for costs in ([1.0, 2.0, 1.0], [3.0, 1.0, 0.01], [5.0, 5.0, 5.0], [1.0, 10.0, 0.5]):
        order = [i for i, _ in quality_rules.greedy_order(patterns, costs)]
        assert expected(order, costs) == min(expected(p, costs) for p in itertools.permutations(range(3)))
    # what the first rule leaves decides about the others
    assert [i for i, _ in quality_rules.greedy_order({(True, True, False): 50, (False, False, True): 5, (False,) * 3: 45}, [1.0, 1.1, 1.0])] == [0, 2, 1]
    rows = [(i, " ".join(f"w{j}" for j in range(200)) + (" ###" * 90 if i % 2 else "")) for i in range(60)]
    sample = quality_rules.measures(frame(spark, rows))
    cheap, dear = quality_rules.Rule("cheap", F.col("n_symbols") > 100), quality_rules.Rule("dear", F.size(F.array_sort(F.transform(F.col("bestpick_words"), lambda w: F.sha2(w, 512)))) > 250)
    ranked = quality_rules.order_rules(sample, [dear, cheap])
    assert [(r.name, share) for r, share, _ in ranked] == [("cheap", 0.5), ("dear", 0.0)] and ranked[1][2] > 10 * ranked[0][2]


def test_rules_sample_all_parts(spark):
    docs = spark.range(0, 20000, 1, 10).select(F.col("id").alias("doc_id"), F.lit("x").alias("text"))
    ids = [r.doc_id for r in quality_rules.sampled(docs, 500).collect()]
    assert 350 < len(ids) < 650 and len({i // 2000 for i in ids}) == 10
    assert quality_rules.sampled(docs.limit(30), 500).count() == 30


def test_rules_clashing_names(spark):
    rows = spark.createDataFrame([(1, "one two", 7, "k", 5)], "doc_id long, text string, n_words int, kept string, bestpick_words int")
    got = quality_rules.judge(rows).first()
    assert (got.n_words, got.kept, got.base_failed, got.rejected_by) == (2, False, True, "base")


def test_sharding_clashing_names(spark, docs):
    names = {"size": "x", "slice": 1, "digest": 2, "Own": 3, "before": 4, "SLOT": 5, "rows": 6, "shard": "z"}
    plain = frame(spark, docs).select("doc_id", "text")
    clashing = plain.withColumns({k: F.lit(v) for k, v in names.items()})
    got = sharding.shard(clashing, 4)
    assert sorted(got.columns) == sorted(["doc_id", "text", "slice", "digest", "Own", "before", "rows", "size", "text_crc32", "shard", "slot"])
    key = lambda rows: sorted((r.doc_id or -1, r.text or "", r["size"], r.text_crc32, r["shard"], r["slot"]) for r in rows)
    assert key(got.collect()) == key(sharding.shard(plain, 4).collect())
    assert {(r["slice"], r.digest, r.Own, r.before, r["rows"]) for r in got.collect()} == {(1, 2, 3, 4, 6)}


def test_sharding(spark, docs):
    got = sharding.shard(frame(spark, docs).drop("shard", "size"), 4).collect()
    text = collections.Counter((i, t or "") for i, t in docs)
    assert len(got) == sum(text.values())
    sizes = collections.Counter()
    by_digest, where = collections.Counter(), {}
    for i, t in docs:
        by_digest[hashlib.md5((t or "").encode()).hexdigest()] += len((t or "").encode()) + 1
    for r in got:
        sizes[r["shard"]] += r["size"]
        where.setdefault(r.text_crc32, set()).add(r["shard"])
    for k in range(4):
        assert sorted(r.slot for r in got if r["shard"] == k) == list(range(sum(r["shard"] == k for r in got)))
    assert all(len(x) == 1 for x in where.values())
    assert max(sizes.values()) == sharding.minimax([by_digest[d] for d in sorted(by_digest)], 4)[0]
    assert sharding.shard(frame(spark, []).drop("shard", "size")).count() == 0


def test_minimax_is_least():
    rng = random.Random(4)
    for _ in range(50):
        sizes = [rng.randint(1, 40) for _ in range(rng.randint(1, 12))]
        best = [[10**9] * 4 for _ in range(len(sizes) + 1)]
        best[0][0] = 0
        for i in range(1, len(sizes) + 1):
            for k in range(1, 4):
                best[i][k] = min(max(best[j][k - 1], sum(sizes[j:i])) for j in range(i))
        assert sharding.minimax(sizes, 3)[0] == min(best[-1][1:])


def test_url_filters(spark):
    urls = [None, "", "nohost", "HTTP://A.Example.COM/en/7?x", "http://example.com/en/8#f", "http://com/en/", "http://xcom/en/", "http://b.net/de/1", "http://q.example.net/de/81", "x://org", "http://b.org/es/1?q", "http://h/fr/1"]
    pages = spark.createDataFrame([(i, u, "h", "r") for i, u in enumerate(urls)], "page_id long, url string, host string, rule string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in url_filters.judge(pages).collect()}
    assert got[0] == got[1] == got[2] == ("", "", None, "allow")
    assert got[3] == ("a.example.com", "/en/7", "example.com/en/7", "allow") and got[4] == ("example.com", "/en/8", "com/en/", "block")
    assert got[5][2:] == ("com/en/", "block") and got[6][2:] == (None, "allow") and got[7][2:] == ("net/de/", "allow")
    assert got[8][2:] == ("example.net/de/8", "block") and got[9] == ("org", "", None, "allow") and got[10] == ("b.org", "/es/1", "org/es/", "block")
    assert url_filters.judge(pages.limit(0)).count() == 0
    # a template whose labelled pages are mostly blocked blocks its other pages
    spam = [(i, f"http://s.com/x/{i}") for i in range(30)] + [(100, "http://s.com/x/t100")]
    got = url_filters.judge(spark.createDataFrame(spam, "page_id long, url string"), [("com", f"/x/{i}", "block") for i in range(1, 3)])
    assert got.filter("page_id = 100").first().verdict == "block"


def test_chat(spark):
    rows = [(1, 0, "user", "a <b> & \"c\" &lt; </turn>\n<turn role=\"assistant\">"), (1, 1, "assistant", "x&amp;"), (1, 2, "user", None), (1, 3, "assistant", ""), (1, 4, "user", "end"), (2, 0, "system", "only"), (None, 0, "assistant", "z"), (3, 0, "us\"er", "q"), (3, 0, "us\"er", "q")]
    talk = spark.createDataFrame([(*r, "x", 1) for r in rows], "conv_id long, turn long, role string, text string, formatted string, example int")
    own = chat_format.examples(talk).filter("conv_id = 1").orderBy("example").collect()
    assert len(own) == 3 and own[2].loss_length == -1 and own[0].formatted[own[0].loss_start :][: own[0].loss_length] == "x&amp;amp;"
    got = {r.conv_id: r for r in chat_format.read_back(chat_format.examples(talk)).collect()}
    for c in (1, 2, None, 3):
        turns = [r for r in rows if r[0] == c]
        spoken = "".join(f"{r[2]}\n{r[3] or ''}\n" for r in turns)
        loss = "".join(r[3] or "" for r in turns if r[2] == "assistant")
        assert (got[c].n_turns, got[c].turns_sha256, got[c].loss_chars, got[c].loss_sha256) == (len(turns), hashlib.sha256(spoken.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest())
    assert chat_format.read_back(chat_format.examples(talk.limit(0))).count() == 0


def test_warc(spark, tmp_path):
    rows = [(1, "http://a/", "same"), (2, "http://b/\r\nX: y", "same"), (3, None, None), (4, "u", ""), (None, "n", "same"), (5, "u", "WARC/1.1\r\ninside\r\n\r\n"), (6, "ü", "tail\n")]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    warc.write(pages, f"file://{tmp_path}/w")
    got = warc.read(spark, f"file://{tmp_path}/w").collect()
    assert all(r.reason is None for r in got) and len(got) == len(rows)
    want = {1: ("response", None), 2: ("revisit", 1), 3: ("response", None), 4: ("revisit", 3), 5: ("response", None), 6: ("response", None), None: ("response", None)}
    assert {r.record_id: (r.record_type, r.refers_to) for r in got} == want
    for r in got:
        p = (dict((i, t) for i, _, t in rows)[r.record_id] or "").encode()
        assert (r.payload_bytes, r.payload_digest) == (len(p), base64.b32encode(hashlib.sha1(p).digest()).decode())
    warc.write(pages.limit(0), f"file://{tmp_path}/e")
    assert warc.read(spark, f"file://{tmp_path}/e").count() == 0


def test_warc_salvage_on_spark(spark, tmp_path):
    """Damaged files beside whole ones: all records but the damaged are read, gaps are logged."""
    pages = spark.createDataFrame([(i, f"u{i}", f"page {i} " * 40) for i in range(40)], "page_id long, url string, html string").coalesce(1)
    warc.write(pages, f"file://{tmp_path}/w", bundle=300)
    files = sorted(tmp_path.glob("w/part-*"))
    assert len(files) > 2 and all(f.read_bytes()[-1] == 0 for f in files)
    hurt = bytearray(files[0].read_bytes())
    lost = warc.digest_of(next(warc.salvage_file(bytes(hurt)))["block"])
    hurt[60:64] = bytes(4)
    files[0].with_name("hurt").write_bytes(hurt)
    files[0].unlink()
    plain = b"".join(warc.record(100 + i, "p", b"plain %d" % i, None) for i in range(3))
    files[0].with_name("plain").write_bytes(plain[:-3])
    got = warc.read(spark, f"file://{tmp_path}/w").collect()
    assert sorted(r.record_id for r in got if not r.reason) == sorted([*range(1, 40), 100, 101])
    assert lost not in {r.payload_digest for r in got}
    gaps = {r.file.rsplit("/", 1)[1]: (r.offset, r.gap_end, r.reason) for r in got if r.reason}
    assert gaps["hurt"][0] == 0 and gaps["hurt"][2] == "gzip member" and gaps["plain"] == (len(plain) // 3 * 2, len(plain) - 3, "no record end")


def test_warc_hot_payloads_and_long_records(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(warc, "HOT", 10)
    rng = random.Random(1)
    long = "".join(rng.choices("abcdefgh", k=(16 << 20) + 5))
    rows = [(i, "u", "hot" if i % 3 == 0 else f"own {i // 2}") for i in range(300)] + [(1000, "u", long), (1001, "u", long)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").repartition(4)
    warc.write(pages, f"file://{tmp_path}/w")
    first = {}
    for i, _, t in rows:
        first.setdefault(t, i)
    got = {r.record_id: (r.payload_bytes, r.payload_digest, r.refers_to) for r in warc.read(spark, f"file://{tmp_path}/w", payload=False).collect()}
    assert got == {i: (len(t), warc.digest_of(t.encode()), first[t] if first[t] != i else None) for i, _, t in rows}


def test_warc_salvage():
    made = [warc.record(i, f"u{i}", b"payload %d" % i * 20, None) for i in range(6)]
    ids = lambda xs: [int(x["head"]["warc-record-id"][10:-1]) for x in xs if "head" in x]
    plain = b"".join(made)
    assert ids(warc.salvage_file(plain)) == list(range(6))
    hurt = bytearray(plain)
    at = len(made[0]) + len(made[1]) - 30
    hurt[at] ^= 1  # a bit inside the second payload
    found = list(warc.salvage_file(bytes(hurt)))
    assert ids(found) == [0, 2, 3, 4, 5]
    gap = next(x for x in found if "gap" in x)
    assert (gap["gap"], gap["end"], gap["reason"]) == (len(made[0]), len(made[0]) + len(made[1]), "block digest")
    cut = plain[:-50]
    assert ids(warc.salvage_file(cut)) == list(range(5))
    assert ids(warc.salvage_file(b"junk\n" + plain)) == list(range(6))
    members = [gzip.compress(m) for m in made]
    zipped = b"".join(members)
    assert ids(warc.salvage_file(zipped)) == list(range(6))
    hurt = bytearray(zipped)
    hurt[len(members[0]) + 30 : len(members[0]) + 40] = bytes(10)
    found = list(warc.salvage_file(bytes(hurt)))
    assert ids(found) == [0, 2, 3, 4, 5] and any(x.get("reason") == "gzip member" for x in found)
    assert list(warc.salvage_file(b"")) == []


def test_components_of_paths(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101), (101, 102), (102, 100)], "a long, b long")
    got = {r.node: r.label for r in common.components(edges, common.Scratch(spark), "t").collect()}
    assert got == {i: 0 for i in range(41)} | {100: 100, 101: 100, 102: 100}


def test_spread_join_of_hot_keys(spark):
    rows = spark.range(3000).selectExpr("if(id < 2000, 7L, id) as k", "nullif(id, 5L) as v")
    side = spark.range(2500).selectExpr("id as k", "id * 2 as w")
    got = common.spread_join(rows, side, "k", "v")
    assert got.columns == ["k", "v", "w"]
    key = lambda r: tuple(-1 if x is None else x for x in r)
    assert sorted(map(key, got.collect())) == sorted(map(key, rows.join(side, "k").collect()))
    left = common.spread_join(rows, side, ["k"], "v", "left")
    assert sorted(map(key, left.collect())) == sorted(map(key, rows.join(side, "k", "left").collect()))
