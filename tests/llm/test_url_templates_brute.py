"""The path-template tree against a version that walks each node in memory."""

import collections
import random
import re

from bestpick.llm import url_filters


def _split(url):
    url = url or ""
    at = url.find("://")
    rest = url[at + 3 :] if at >= 0 else ""
    host = re.match(r"[^/?#]*", rest)[0]
    return re.sub("[A-Z]", lambda m: m[0].lower(), host), re.match(r"[^?#]*", rest[len(host) :])[0]


def _rule(host, path, rules):
    fits = [(len(h + p), h, p, v) for h, p, v in rules if (host == h or host.endswith(f".{h}")) and path.startswith(p)]
    return (lambda best: (best[1] + best[2], best[3]))(max(fits)) if fits else (None, None)


def _shape(segment):
    if segment is None:
        return "end"
    if segment == "":
        return "slash"
    return "number" if re.fullmatch("[0-9]+", segment) else "mixed" if re.search("[0-9]", segment) else "word"


def _get(segments, i):
    return segments[i] if i < len(segments) else None


def _walk(node, level, prefix, out):
    """``node``: (path, segments, pages, good, bad) of one template at one level."""
    children = collections.defaultdict(list)
    for x in node:
        children[_get(x[1], level)].append(x)
    alone, real = len(node) == 1, [s for s in children if s is not None]
    crowded = len(real) >= 8 and sum(x[2] for x in node) < 4 * len(real)
    wild = {s: s is not None and (_shape(s) in ("number", "mixed") or crowded) for s in children}
    shapes = {s: "+".join(sorted({_shape(_get(x[1], level + 1)) for x in own})) for s, own in children.items()}
    pool = collections.defaultdict(lambda: [0, 0])
    for s in real:
        if not wild[s]:
            pool[shapes[s]][0] += sum(x[3] for x in children[s])
            pool[shapes[s]][1] += sum(x[4] for x in children[s])
    following = collections.defaultdict(list)
    for s, own in children.items():
        if s is None:
            step = ""
        elif wild[s]:
            step = "/*"
        else:
            good, bad = sum(x[3] for x in own), sum(x[4] for x in own)
            rate = (pool[shapes[s]][1] + 1) / (sum(pool[shapes[s]]) + 2)
            n = good + bad
            alike = n == 0 or abs(bad / n - rate) <= 1.96 * (rate * (1 - rate) / n) ** 0.5
            step = f"/<{shapes[s]}>" if alike else f"/{s}"
        for x in own:
            if alone:
                rest = ["/*" if _shape(x[1][i]) in ("number", "mixed") else f"/<{_shape(_get(x[1], i + 1))}>" for i in range(level + 1, len(x[1]))]
                out[x[0]] = prefix + step + "".join(rest)
            elif s is None:
                out[x[0]] = prefix
            else:
                following[prefix + step].append(x)
    for template, own in following.items():
        _walk(own, level + 1, template, out)


def brute(urls, rules):
    """(host, path, rule, verdict, template) by url, and how many pages without a rule are blocked."""
    split = [(*_split(u), *_rule(*_split(u), rules)) for u in urls]
    hosts = collections.defaultdict(dict)
    for host, path, _, verdict in split:
        x = hosts[host].setdefault(path, [path, [] if path == "" else (path[1:] if path.startswith("/") else path).split("/"), 0, 0, 0])
        x[2] += 1
        x[3] += verdict == "allow"
        x[4] += verdict == "block"
    out = {}
    for host, paths in hosts.items():
        named, evidence = {}, collections.defaultdict(lambda: [0, 0])
        _walk(list(paths.values()), 0, "", named)
        for path, x in paths.items():
            evidence[named[path]][0] += x[3]
            evidence[named[path]][1] += x[4]
        for path, template in named.items():
            good, bad = evidence[template]
            out[host, path] = template, "block" if (good + 2) / (good + bad + 3) < url_filters.PURITY else "allow"
    return [(h, p, rule, verdict or out[h, p][1], out[h, p][0]) for h, p, rule, verdict in split]


def _compared(spark, urls, rules):
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict, r.template) for r in url_filters.judge(pages, rules).collect()}
    want = brute(urls, rules)
    assert len(got) == len(urls) and {i: (got[i], w) for i, w in enumerate(want) if got[i] != w} == {}
    return want


def test_given_pages(spark, sf):
    urls = [r.url for r in spark.read.parquet(f"{sf}/pages.parquet").orderBy("page_id").select("url").collect()]
    want = _compared(spark, urls, url_filters.RULES)
    told = [w for w in want if w[2] is None]
    assert any(w[3] == "block" for w in told) and any(w[3] == "allow" for w in told)  # the method decides


def test_random_trees(spark):
    rng = random.Random(11)
    segment = lambda: rng.choice(["a", "b", "news", "shop", "", "7", "12", "x9", "p"] + [f"w{c}" for c in "abcdefghijkl"])
    urls = [f"http://{rng.choice(['h.com', 'g.com', 'big.org'])}" + "".join(f"/{segment()}" for _ in range(rng.randint(0, 6))) for _ in range(900)] + [None, "x", "http://h.com", "http://h.com/", "://", "http://H.com/a/b?q#f"] * 2
    rules = [("h.com", "/a", "block"), ("h.com", "/news", "allow"), ("g.com", "/b/", "block"), ("big.org", "/shop/7", "block"), ("org", "/p", "allow")]
    want = _compared(spark, urls, rules)
    assert {w[3] for w in want if w[2] is None} == {"block", "allow"}
