import random

from edgemine.llm import url_filter

RULES = [("com", "/en/", "block"), ("example.com", "/en/7", "allow"), ("net", "/de/", "allow"), ("example.net", "/de/8", "block"), ("org", "/es/", "block"), ("a.org", "", "block"), ("org", "/", "allow"), ("", "", "block")]


def brute(url, rules, default="allow"):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        rest = rest.split("#")[0].split("?")[0]
        host = rest.split("/")[0]
        path = rest[len(host) :]
        host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host)
    fit = [(len(h) + len(p), len(h), v == "block", h + p, v) for h, p, v in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = max(fit, default=None)
    return host, path, best and best[3], best[4] if best else default


def test_against_brute_force(spark, monkeypatch):
    rng = random.Random(1)
    hosts = ["com", "EXAMPLE.com", "www.example.com", "x.net", "a.example.net", "b.a.org", "a.org", "notexample.com", "example.com.", "ÄB.org", "u@example.com:80"]
    paths = ["", "/", "/en/7", "/en/712?x=1", "/en/", "/de/8#top", "/de/9?://", "/es/1", "/es", "#/en/", "?a=/en/"]
    urls = [f"{rng.choice(['http', 'https', 'ftp'])}://{h}{p}" for h in hosts for p in paths] + [None, "", "example.com/en/", "://", "://com/en/x", "http://" + "x" * 30000 + ".com/en/" + "y" * 30000]
    pages = spark.createDataFrame([(i // 2 if i % 3 else None, u, "more") for i, u in enumerate(urls * 2)], "page_id long, url string, host string")
    for rules in (RULES, RULES[:5], []):
        table = spark.createDataFrame(rules, "host string, path string, verdict string")
        expected = sorted((str(i // 2 if i % 3 else None), *map(str, brute(u, rules))) for i, u in enumerate(urls * 2))
        assert sorted(tuple(map(str, r)) for r in url_filter.judged(pages, table).collect()) == expected
    monkeypatch.setattr(url_filter, "BROADCAST_RULES", 0)
    table = spark.createDataFrame([*RULES, (None, "/", "block")], "host string, path string, verdict string")
    expected = sorted((str(i // 2 if i % 3 else None), *map(str, brute(u, RULES))) for i, u in enumerate(urls * 2))
    assert sorted(tuple(map(str, r)) for r in url_filter.judged(pages, table).collect()) == expected
    assert url_filter.judged(pages.limit(0), table).count() == 0
