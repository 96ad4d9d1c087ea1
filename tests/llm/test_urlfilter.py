import random
import re

import pytest

from zonering.llm import common, queries, urlfilter

RULES = "host string, path string, verdict string"


def parts(url):
    m = re.match(r"(?s)^.*?://([^/?#]*)([^?#]*)", url or "")
    return (re.sub("[A-Z]", lambda x: x[0].lower(), m[1]), m[2]) if m else ("", "")


def brute(urls, rules, listed):
    known = {h + re.sub("/$", "", p) for h, p in map(parts, listed) if h}
    out = []
    for i, url in urls:
        host, path = parts(url)
        fits = [(len(h) + len(p), len(h), v, h + p) for h, p, v in rules if (host == h or host.endswith("." + h)) and path.startswith(p)]
        if fits:
            best = max(fits)
            out.append((i, host, path, best[3], best[2]))
        else:
            out.append((i, host, path, None, "block" if host and host + re.sub("/$", "", path) in known else "allow"))
    return sorted(out, key=str)


def run(spark, urls, rules, listed):
    pages = spark.createDataFrame([(i, u, "r", 1) for i, u in urls], "page_id long, url string, rule string, HOST int")
    out = urlfilter.filter_urls(pages, spark.createDataFrame(rules, RULES), spark.createDataFrame([(u,) for u in listed], "url string") if listed is not None else None)
    return sorted(((r.page_id, r.host, r.path, r.rule, r.verdict) for r in out.collect()), key=str)


def urls():
    rng = random.Random(5)
    hosts = ["com", "example.com", "a.example.com", "b.a.Example.COM", "net", "x.net", "notexample.com", "", "org."]
    paths = ["", "/", "/en", "/en/", "/en/7", "/en/71/x", "/de/8", "/de/9?q=/en/", "/é#://x/y", "/en/\n7"]
    out = [(i, rng.choice(["http://", "https://", "://", "HTTP://u@"]) + rng.choice(hosts) + rng.choice(paths)) for i in range(300)]
    return [*out, (900, None), (901, ""), (902, "example.com/en/"), (903, "x://"), (3, out[3][1]), (None, out[4][1]), (904, "http://" + "a." * 400 + "com" + "/en/" * 500)]


def test_against_brute_force(spark):
    u = urls()
    rules = [*queries.URL_RULES, ("com", "/en/7", "block"), ("a.example.com", "", "allow")]
    assert run(spark, u, rules, [x[1] for x in u[:40]]) == brute(u, rules, [x[1] for x in u[:40]])
    assert run(spark, u, queries.URL_RULES, None) == brute(u, queries.URL_RULES, [])
    assert run(spark, u, [], [u[0][1], None, ""]) == brute(u, [], [u[0][1]])


@pytest.mark.parametrize("hot", [1 << 17, 5])
def test_large_lists_and_hot_urls(spark, monkeypatch, hot):
    """The filter as rows instead of an array, verdicts by a shuffle instead of a broadcast."""
    look = urlfilter.looked_up
    monkeypatch.setattr(urlfilter, "ARRAY_BLOCKS", 0)
    monkeypatch.setattr(urlfilter, "SENT_BLOCKS", 0)
    monkeypatch.setattr(urlfilter, "looked_up", lambda *a, **k: look(*a, **k, max_rows=0))
    for m in (common, urlfilter):
        monkeypatch.setattr(m, "HOT_ROWS", hot)
    u = urls()
    assert run(spark, u, queries.URL_RULES, [x[1] for x in u[:40]]) == brute(u, queries.URL_RULES, [x[1] for x in u[:40]])


def test_rules_of_many_lengths(spark):
    rules = [("com", "/" + "p" * n, "block") for n in range(100)]
    u = [(n, "http://a.com/" + "p" * (n % 130)) for n in range(260)]
    assert run(spark, u, rules, None) == brute(u, rules, [])


def test_filter_of_many_keys_stays_sharp(spark):
    """More keys than the array has room for."""
    n = 5_000_000
    keys = spark.range(n).selectExpr("concat('k', id) AS key")
    assert n * urlfilter.BITS_PER_KEY // 64 > urlfilter.ARRAY_BLOCKS
    probe = spark.range(n - 20_000, n + 60_000, 1, 8).selectExpr(f"id < {n} AS there", "concat('k', id) AS key")
    got = {r.there: r["count"] for r in urlfilter.sifted(probe, keys, n).groupBy("there").count().collect()}
    assert got[True] == 20_000 and got.get(False, 0) < 0.02 * 60_000


def test_empty(spark):
    assert run(spark, [], queries.URL_RULES, []) == []


def test_filter_has_no_false_negatives_and_few_false_positives(spark):
    keys = spark.range(20_000).selectExpr("concat('k', id) AS key")
    words, blocks = urlfilter.bloom(keys, 20_000)
    probe = spark.range(60_000).selectExpr("concat('k', id) AS key", "id < 20000 AS there")
    from pyspark.sql import functions as F

    got = {r.there: (r.p, r.n) for r in probe.groupBy("there").agg(F.count_if(urlfilter.passes(F.col("key"), words.scalar(), blocks)).alias("p"), F.count("*").alias("n")).collect()}
    assert got[True] == (20_000, 20_000) and got[False][0] < 0.02 * got[False][1]
    small, few = urlfilter.bloom(keys, 20_000, max_blocks=8)  # a filter that is too small only lets more pass
    assert few == 8 and probe.where("there").where(~urlfilter.passes(F.col("key"), small.scalar(), few)).count() == 0


def test_native(spark, sf):
    plan = queries.op4_url_filter(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan and "NestedLoop" not in plan
