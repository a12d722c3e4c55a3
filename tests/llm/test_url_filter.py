from evenmine.llm import url_filter as uf

LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def brute(url, rules, default="allow"):
    rest = url.split("://", 1)[1] if url and "://" in url else ""
    host = rest
    for c in "/?#":
        host = host.split(c, 1)[0]
    path = rest[len(host) :]
    for c in "?#":
        path = path.split(c, 1)[0]
    host = host.translate(LOWER)
    fits = [(len(h + p), a == "block", h + p, a) for a, h, p in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    best = min(fits, key=lambda x: (-x[0], not x[1], x[2]), default=None)
    return host, path, best and best[2], best[3] if best else default


URLS = [None, "", "no scheme", "http://", "https://A.Example.ORG/es/1?q=/en/1#x", "http://example.org/en/123", "http://org/", "http://xorg/", "http://a.com/fr/", "http://com/de/x", "http://b.com",
        "http://example.org?x", "http://example.org#y", "http://u:p@example.org:80/es/", "ftp://é.example.org/es/é", "x://y://z.org/a", "http://example.org/es/" + "a" * 5000, "http://example.org/es/1"]


def run(spark, urls, rules, **more):
    frame = spark.createDataFrame([(i, u, "h") for i, u in enumerate(urls)], "page_id long, url string, host string")
    out = uf.judge_urls(frame, uf.rules_frame(spark, rules), **more).collect()
    return {r["page_id"]: (r["host"], r["path"], r["rule"], r["verdict"]) for r in out}


def test_against_brute_force_both_ways(spark):
    rules = uf.RULES + [("block", "org", "/es/1"), ("allow", "org", "/es/1"), ("block", "example.org", "")]
    expected = {i: brute(u, rules) for i, u in enumerate(URLS)}
    assert run(spark, URLS, rules) == expected
    assert run(spark, URLS, rules, broadcast_rows=0) == expected


def test_no_rules_nulls_repeats_and_empty(spark):
    assert {v[2:] for v in run(spark, URLS, [(None, None, None)]).values()} == {(None, "allow")}
    assert run(spark, ["http://a.org/x"] * 3, [("block", "org", "/"), ("block", "org", "/"), ("block", None, "/")])[1][3] == "block"
    assert run(spark, [], uf.RULES) == {}
