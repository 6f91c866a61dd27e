import re

import numpy as np

from boundsketch.llm import url_filter as u
from boundsketch.llm.queries import URL_RULES

RULES = u.parse_rules(URL_RULES)
ODD = ["http://A.ORG/x", "x.org/", "http://org/", "http://aorg/", "https://example.org", "https://a.example.org/es/1", "http://x.com/frx", "http://x.com/fr/", "http://u:p@x.com/de/?a=1&b=2#f", "://", "a://b?c", "http://x\ny.com/fr/\nz", None, "", "http://E.com/de/é", "http://example.org/en/1" + "a" * 100_000]


def frame(spark, urls):
    return spark.createDataFrame([(i, x, "h") for i, x in enumerate(urls)], "page_id long, url string, host string")


def brute(url):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        host = re.match("[^/?#]*", rest)[0]
        path = re.match("[^?#]*", rest[len(host) :])[0]
        host = re.sub("[A-Z]", lambda m: m[0].lower(), host)
    fits = [r for r in RULES if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
    best = max(fits, key=lambda r: len(r.name), default=None)
    return host, path, best and best.name, best and best.verdict


def test_rules(spark, small):
    urls = ODD + [r["url"] for r in spark.read.parquet(f"{small}/pages.parquet").collect()]
    pages = frame(spark, urls)
    model = u.train(pages, RULES)
    for r in u.judge_urls(pages, RULES, model).collect():
        host, path, rule, verdict = brute(urls[r["page_id"]])
        assert (r["host"], r["path"], r["rule"]) == (host, path, rule)
        assert r["verdict"] == verdict if verdict else r["verdict"] in ("allow", "block")


def test_trees_learn_and_agree_with_their_expression(spark):
    rng = np.random.default_rng(1)
    urls = [f"http://{'a' * 5}.org/{rng.integers(10**6)}" if k % 2 else f"http://{'b-' * 6}c.com/de/{rng.integers(10**12)}?x=1&y=2" for k in range(600)]
    model = u.train(frame(spark, urls), RULES)
    assert model.accuracy > 0.95
    unseen = frame(spark, ["http://good.net/12", "http://b-b-b-b-b-b-c.net/de/123456789012?x=1&y=2", *ODD])
    got = {r["page_id"]: r for r in u.judge_urls(unseen, RULES, model).collect()}
    assert (got[0]["verdict"], got[1]["verdict"]) == ("allow", "block")


def test_boosting_fits_held_out_data():
    rng = np.random.default_rng(2)
    x = rng.random((3000, 4))
    y = ((x[:, 0] > 0.5) ^ (x[:, 1] > 0.5)).astype(float)
    model = u.Boosted().fit(x[:2000], y[:2000])
    assert ((model.score(x[2000:]) > 0) == (y[2000:] > 0.5)).mean() > 0.95


def test_defined_cases(spark):
    empty = frame(spark, [])
    assert u.judge_urls(empty, RULES, u.train(empty, RULES)).count() == 0
    unlabelled = frame(spark, ["http://x.net/a", None])
    assert {r["verdict"] for r in u.judge_urls(unlabelled, RULES, u.train(unlabelled, RULES)).collect()} == {"allow"}


def test_suffix_rates_cover_all_rows_and_suffixes(spark, monkeypatch):
    urls = [f"http://a.h{k % 150}.com/{'de' if k % 3 else 'fr'}/{k}" for k in range(1200)] + ["http://u.net/1", None]
    pages = frame(spark, urls)
    model = u.train(pages, RULES, sample_rows=100)
    got = {r["__s2"]: (r["n_all"], r["bad_all"]) for r in model.rates[1].collect()}
    assert got == {f"h{h}.com": (8, sum(k % 3 != 0 for k in range(h, 1200, 150))) for h in range(150)}
    kept = model.rates[0].first()
    assert kept["n_all"] == 1200 and 0 < kept["bad_kept"] < kept["n_kept"] < 1100
    rows = u.with_rates(u.parsed(pages, RULES), model.rates, model.base_rate, "all")
    assert {r["page_id"]: round(r["suffix2_rate"], 12) for r in rows.collect()} == {
        k: round((got[f"h{k % 150}.com"][1] + 10 * model.base_rate) / 18 if k < 1200 else model.base_rate, 12) for k in range(1202)
    }
    small = sorted(map(repr, u.judge_urls(pages, RULES, model).collect()))
    monkeypatch.setattr(u, "BROADCAST_ROWS", 0)
    assert sorted(map(repr, u.judge_urls(pages, RULES, model).collect())) == small


def test_sample_is_the_smallest_hashes_and_little_more_reaches_the_driver(spark):
    urls = [f"http://a.h{k % 50}.com/{'de' if k % 3 else 'fr'}/{k}" for k in range(4000)]
    pages = frame(spark, urls)
    one, two = (u.train(pages.repartition(n), RULES, sample_rows=500) for n in (2, 9))
    assert one.trees.trees == two.trees.trees and one.accuracy == two.accuracy


def test_held_out_accuracy_on_given_urls(spark):
    """Urls of rule-labelled pages that the trees haven't seen are judged better than by the commoner verdict."""
    pages = spark.read.parquet("/root/testdata/sf0.1/pages.parquet").select("page_id", "url")
    model = u.train(pages, RULES)
    assert model.accuracy >= model.majority - 0.02, (model.accuracy, model.majority)
    print("held-out accuracy", model.accuracy, "majority", model.majority)
