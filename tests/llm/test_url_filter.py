import random

import numpy as np

from pairbits.llm import queries, support, url_filter


def brute(url, rules, default="allow"):
    host, path = url_filter.split_url(url)
    fits = [(len(r), r.index("/"), r, v) for v, r in rules if (host == r[: r.index("/")] or host.endswith("." + r[: r.index("/")])) and path.startswith(r[r.index("/") :])]
    return (host, path, *(max(fits)[2:] if fits else (None, default)))


def test_split():
    assert url_filter.split_url("http://A.Com/X?q#f") == ("a.com", "/X")
    assert url_filter.split_url("x://a?b://c") == ("a", "")
    assert url_filter.split_url("no scheme") == url_filter.split_url(None) == url_filter.split_url("") == ("", "")
    assert url_filter.split_url("http://É.com#a/b") == ("É.com", "")


def test_rules(spark):
    rnd = random.Random(1)
    labels = ["com", "net", "example", "www", "a", "b"]
    rules = queries.URL_RULES + [("block", "a.com/x"), ("allow", "com/x/"), ("block", "b.net/"), ("allow", "a.b.net/")]
    urls = [None, "", "nothing", "http://", "http://com", "http://com/", "HTTP://WWW.EXAMPLE.COM/en/1", "http://notexample.com/en/", "http://net/es/ü"]
    urls += [f"http://{'.'.join(rnd.choice(labels) for _ in range(rnd.randrange(1, 5)))}{rnd.choice(['', '/', '/en/', '/en', '/x', '/x/y', '/es/q?r', '/fr/#z'])}" for _ in range(300)]
    df = spark.createDataFrame([(i, u, "mine", 3) for i, u in enumerate(urls)], "page_id long, url string, host string, key int").repartition(3)
    out = url_filter.judge(df, rules)
    assert out.columns == ["page_id", "url", "key", "host", "path", "rule", "verdict"]
    for r in out.collect():
        want = brute(r["url"], rules)
        assert (r["host"], r["path"], r["rule"], r["verdict"]) == want, r
    assert url_filter.judge(df.limit(0), rules).count() == 0
    assert {r["verdict"] for r in url_filter.judge(df, [], default="block").collect()} == {"block"}


def test_long_hosts():
    """Only suffixes that a rule could have are tried."""
    host = "a." * 20_000 + "www.example.com"
    tried = url_filter.candidates(host, "/en/x", [1, 4], len("www.example.com"))
    assert sorted(tried) == sorted(h + p for h in ("www.example.com", "example.com", "com") for p in ("/", "/en/"))
    assert url_filter.candidates(host, "/", [1], -1) == []
    assert url_filter.candidates("com", "/", [1], 3) == ["com/"] and url_filter.candidates("xcom", "/", [1], 3) == []


def test_collisions_are_confirmed(spark):
    """Two rules under one digest: the stored strings decide."""
    folder = support.mounted(support.shared_dir(spark, "rules"))
    index = url_filter.RuleIndex.build(folder, [("block", "a/"), ("allow", "b/")])
    keys = np.load(f"{folder}/key.npy")
    keys[:] = keys[0]
    support.atomic_save(f"{folder}/key.npy", keys)
    index = url_filter.RuleIndex(folder)
    import xxhash

    real = xxhash.xxh64_intdigest
    url_filter.xxhash.xxh64_intdigest = lambda b: int(keys[0])
    try:
        found = index.find(["a/", "b/", "c/"])
        assert [index.rule(int(p))[0] if p >= 0 else None for p in found] == ["a/", "b/", None]
    finally:
        url_filter.xxhash.xxh64_intdigest = real
