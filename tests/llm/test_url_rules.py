import re

from loopsql.llm import url_rules

URLS = [
    "http://example.com/en/1", "https://www.example.com/en/x?y", "http://a.b.www.example.com/en/", "http://notexample.com/en/", "http://example.com", "http://EXAMPLE.com/EN/",
    "http://x.net/es/", "http://x.net/fr/a#b", "http://x.net/de/", "http://net/es/1", "ftp://spam-farm.example.org/q", "http://m.casino-win.example.net/en/1", "http://example.org/",
    None, "", "no scheme", "://", "http://", "http://h?x://y/en/", "http://example.com:80/en/", "http://exämple.com/en/", "http://xspam-farm.example.org/",
]
SITE = [("com/", "allow"), ("example.com/en/", "block"), ("www.example.com/en/", "allow"), ("net/es/", "block"), ("net/fr/", "block")]


def judged(url):
    host = path = ""
    if url is not None and "://" in url:
        rest = url.split("://", 1)[1]
        host = re.split("[/?#]", rest, maxsplit=1)[0]
        path = re.split("[?#]", rest[len(host) :], maxsplit=1)[0]
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in host)
    fits = []
    for rule, verdict in SITE:
        h, p = rule.split("/", 1)
        if (host == h or host.endswith("." + h)) and path.startswith("/" + p):
            fits.append((len(rule), rule, verdict))
    if fits:
        _, rule, verdict = max(fits)
        return host, path, rule, verdict
    spam = any(re.match(r"(?:[^/]*\.)?" + w + r"\.[^/]*(?:/|\Z)", host + path) for w in ("spam-farm", "casino-win", "adult-x", "free-bets"))
    return host, path, None, "block" if spam else "allow"


def test_against_brute_force(spark):
    pages = spark.createDataFrame([(i, u, "clash", "kept") for i, u in enumerate(URLS)] + [(0, URLS[0], "clash", "kept")], "page_id long, url string, rule string, more string")
    got = url_rules.judge_urls(pages)
    assert set(got.columns) == {"page_id", "url", "more", "host", "path", "rule", "verdict"}
    rows = got.collect()
    assert len(rows) == len(URLS) + 1
    for r in rows:
        assert (r.host, r.path, r.rule, r.verdict) == judged(r.url), r.url


def test_rarest_token_indexes_a_rule():
    buckets, bare = url_rules.index_part(list(url_rules.SITE_RULES), {"com": 90, "example": 80, "en": 70, "www": 5, "net": 50, "es": 3, "fr": 4})
    stored = {r.name: t for b in buckets for t, r in b}
    assert stored == {"com/": "com", "example.com/en/": "en", "www.example.com/en/": "www", "net/es/": "es", "net/fr/": "fr"} and not bare


def test_many_parts_and_bare_rules(spark):
    many = tuple(url_rules.site_rule(f"h{i}.test", "/", "block") for i in range(30))
    bare = url_rules.Rule("bare", "q{3}", (), "block", 4)
    pages = spark.createDataFrame([(1, "http://h7.test/"), (2, "http://h70.test/"), (3, "http://x/qqq")], "page_id long, url string")
    old, url_rules.RULES_A_PART = url_rules.RULES_A_PART, 8
    try:
        got = {r.page_id: r.rule for r in url_rules.judge_urls(pages, site_rules=(*many, bare)).collect()}
    finally:
        url_rules.RULES_A_PART = old
    assert got == {1: "h7.test/", 2: None, 3: "bare"}


def test_no_python_and_no_shuffle(spark, data):
    from loopsql.plans.inspect import exchanges, uses_python

    got = url_rules.judge_urls(spark.read.parquet(f"{data}/pages.parquet"))
    assert not uses_python(got) and exchanges(got) == 0
    assert url_rules.judge_urls(spark.createDataFrame([], "page_id long, url string")).count() == 0
