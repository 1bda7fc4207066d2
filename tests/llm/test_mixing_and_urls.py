from collections import defaultdict

import pytest

from sensegroup.llm import mixing, url_filter
from sensegroup.llm.registry import URL_RULES

DOCS = "doc_id long, text string, source string, size int, key string"


def rows(n, source, words, first=0):
    return [(first + i, "word " * words, source, 1, "k") for i in range(n)]


def level(sizes, weights):
    """Targets by handing out the excess again and again."""
    target, total = {}, sum(sizes.values())
    open_ = dict(weights)
    while open_:
        left = total - sum(target.values())
        share = {s: left * w / sum(open_.values()) for s, w in open_.items()}
        over = [s for s in open_ if share[s] > 3 * sizes[s]]
        if not over:
            return target | share
        for s in over:
            target[s] = 3 * sizes[s]
            del open_[s]
    return target


def test_targets_epochs_and_nearness(spark):
    docs = rows(400, "a", 10) + rows(30, "b", 7, 1000) + rows(5, "ä", 3, 2000) + rows(100, None, 9, 3000) + [(9999, None, "a", 1, "k"), (9998, "  ", "b", 1, "k")]
    plan = mixing.plan_mix(spark.createDataFrame(docs, DOCS).repartition(7)).collect()
    assert len(plan) == len(docs)
    sizes, taken, target = defaultdict(int), defaultdict(int), {}
    for r in plan:
        sizes[r.source] += r.size
        taken[r.source] += r.taken
        target[r.source] = r.target
        assert r.taken <= 3 * r.size and (r.taken % r.size == 0 if r.size else r.taken == 0)
    want = level(sizes, dict(zip(["a", "b", "ä", None], [1, 2, 3, 1])))
    for s in sizes:
        assert target[s] == pytest.approx(want[s], abs=1e-5) and abs(taken[s] - target[s]) <= 10
    again = mixing.plan_mix(spark.createDataFrame(docs, DOCS).repartition(3)).collect()
    assert sorted(map(str, again)) == sorted(map(str, plan))
    mixed = mixing.mix(spark.createDataFrame(docs, DOCS))
    assert mixed.columns == ["doc_id", "text", "source", "size", "key"]
    assert mixed.count() == sum(r.times for r in plan)


def test_repeated_and_no_rows(spark):
    docs = spark.createDataFrame([(1, "a b", "s", 1, "k")] * 3 + [(None, "c", None, 1, "k")], DOCS)
    assert len(mixing.plan_mix(docs).collect()) == 4
    assert mixing.plan_mix(docs.limit(0)).count() == 0 and mixing.mix(docs.limit(0)).count() == 0


def judge(url, rules=URL_RULES):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        end = min((rest.find(c) for c in "/?#" if c in rest), default=len(rest))
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in rest[:end])
        rest = rest[end:]
        path = rest[: min((rest.find(c) for c in "?#" if c in rest), default=len(rest))]
    fits = [(len(h + p), h + p, v) for h, p, v in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
    _, rule, verdict = max(fits, default=(0, None, "allow"))
    return host, path, rule, verdict


URLS = [
    None, "", "no scheme", "http://", "http://net", "http://NET/", "http://x.net/a?b#c", "https://a.b.example.net/en/1", "https://example.net/en", "http://Example.COM/de/x", "http://notexample.com/de/x",
    "http://a.org/fr/", "http://a.org?x=/fr/", "a://b://c.net/x", "http://é.net/ü", "http://u@h.net:80/", "http://x.net\n/y", "http://.net/", "http://net./", "x://" + "a." * 300 + "net/" + "p" * 5000,
]


def test_verdicts_against_a_plain_form(spark):
    pages = spark.createDataFrame([(i, u, 1) for i, u in enumerate(URLS)] + [(0, None, 1), (6, URLS[6], 1)], "page_id long, url string, host int")
    rules = spark.createDataFrame(URL_RULES, "rule_host string, rule_path string, verdict string")
    got = url_filter.judge_urls(pages, rules).collect()
    assert len(got) == len(URLS) + 2
    for r in got:
        assert (r.host, r.path, r.rule, r.verdict) == judge(URLS[r.page_id])
    assert {r.verdict for r in url_filter.judge_urls(pages, rules.limit(0), "block").collect()} == {"block"}
    odd = [("example.com", "/d", "allow"), ("com", "/de/x", "block")]
    got = url_filter.judge_urls(pages, spark.createDataFrame(odd, "rule_host string, rule_path string, verdict string")).collect()
    assert all((r.rule, r.verdict) == judge(URLS[r.page_id], odd)[2:] for r in got)
    assert url_filter.judge_urls(pages.limit(0), rules).count() == 0


def test_noise_alone_spreads_over_many_ranges_and_targets_hold(spark):
    docs = spark.createDataFrame([(i, "12 34 56 " * (1 + i % 3), "digits" if i < 9000 else None, 1, "k") for i in range(12000)], DOCS)
    keys = docs.select(mixing.F.floor(mixing.F.log2(-mixing.F.ln(mixing.draw(mixing.F.col("doc_id"), 17)) / 0.05) * mixing.RANGES_PER_DOUBLING).alias("r"))
    assert keys.groupBy("r").count().agg({"count": "max"}).first()[0] < 12
    plan = mixing.plan_mix(docs).collect()
    for source in ("digits", None):
        rows = [r for r in plan if r.source == source]
        assert abs(sum(r.taken for r in rows) - rows[0].target) <= 9 and len({r.times for r in rows}) <= 2


def test_mixed_rows_keep_clashing_columns(spark):
    names = "doc_id long, text string, source string, plan_times int, row string, key_range int, size string, target double, more int"
    docs = spark.createDataFrame([(i, "a b", "s", i, "r", 5, "z", 1.0, 2) for i in range(10)], names)
    mixed = mixing.mix(docs)
    assert mixed.columns == docs.columns
    assert mixed.filter("plan_times = doc_id AND row = 'r' AND key_range = 5 AND size = 'z' AND more = 2").count() == mixed.count() == 10


def test_many_sources_without_a_broadcast(spark, monkeypatch):
    docs = spark.createDataFrame([(i, "word " * (i % 7), f"s{i % 50}" if i % 50 else None, 1, "k") for i in range(2000)], DOCS)
    want = sorted(map(str, mixing.plan_mix(docs).collect()))
    monkeypatch.setattr(mixing, "MOST_SOURCES", 3)
    assert sorted(map(str, mixing.plan_mix(docs).collect())) == want


def test_hosts_and_paths_of_any_length(spark):
    import time

    rules = spark.createDataFrame([*URL_RULES, ("a.b.c.d", "/x/", "block")], "rule_host string, rule_path string, verdict string")
    urls = ["http://" + "a." * 200_000 + "net/", "http://" + "net." * 100_000 + "org/fr/" + "p/" * 300_000, "http://" + "x." * 50_000 + "a.b.c.d/x/"]
    begun = time.time()
    got = {r.page_id: (r.rule, r.verdict) for r in url_filter.judge_urls(spark.createDataFrame([*enumerate(urls)], "page_id long, url string"), rules).collect()}
    assert got == {0: ("net/", "block"), 1: ("org/fr/", "allow"), 2: ("a.b.c.d/x/", "block")} and time.time() - begun < 30
