from bestpick.llm import url_filters


def _verdicts(spark, urls, rules):
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    return {r.path: (r.verdict, r.template) for r in url_filters.judge(pages, rules).collect()}


def test_labels_reach_similar_siblings_without_rule(spark):
    ruled, other = [f"http://h.com/en/{i}" for i in range(4)], ["http://h.com/fr/1", "http://h.com/it/2"]
    got = _verdicts(spark, [*ruled, *other, "http://h.com/fr2/a/b"], [("h.com", "/en/", "block")])
    assert got["/fr/1"][0] == got["/it/2"][0] == "block" and got["/fr/1"][1] == got["/en/0"][1]
    assert got["/fr2/a/b"][0] == "allow"  # another structure
    assert _verdicts(spark, [*ruled, *other], [("h.com", "/en/", "allow")])["/fr/1"][0] == "allow"


def test_contradicting_siblings_decide_nothing(spark):
    urls = [f"http://h.com/{s}/{i}" for s in ("en", "de", "fr") for i in range(30)]
    got = _verdicts(spark, urls, [("h.com", "/en/", "block"), ("h.com", "/de/", "allow")])
    assert got["/fr/1"][0] == "allow" and len({got[f"/{s}/1"][1] for s in ("en", "de", "fr")}) == 3


def test_branches_that_part_below_the_fourth_level(spark):
    urls = [f"http://h.com/a/b/c/d/{s}/{i}" for s in ("spam", "news") for i in range(30)] + ["http://h.com/a/b/c/d/spam/x1", "http://h.com/a/b/c/d/news/x1", "http://h.com/a", "http://g.com/" + "p/7/" * 200]
    rules = [("h.com", f"/a/b/c/d/{s}/{i}", v) for s, v in (("spam", "block"), ("news", "allow")) for i in range(1, 10)]
    got = _verdicts(spark, urls, rules)
    assert len(got) == len(urls) and got["/a/b/c/d/spam/x1"][0] == "block" and got["/a/b/c/d/news/x1"][0] == "allow"
