import math

from pyspark.sql import functions as F

from mdlseq.llm import urls


def split(url):
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    cut = min([rest.find(c) for c in "/?#" if c in rest] or [len(rest)])
    host, rest = rest[:cut], rest[cut:]
    cut = min([rest.find(c) for c in "?#" if c in rest] or [len(rest)])
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in host), rest[:cut]


def decide(host, path):
    best = max((r for r in urls.RULES if (host == r[1] or host.endswith("." + r[1])) and path.startswith(r[2])), key=lambda r: len(r[1]) + len(r[2]), default=None)
    return (best[1] + best[2], best[0]) if best else (None, None)


ROWS = [
    "http://a.example.net/en/1", "https://EXAMPLE.net/de/2?x=/en/", "http://net/x", "http://fnet/x", "http://b.example.com/de/", "http://b.example.com/de",
    "ftp://c.org/fr/9#t", "http://c.org/en/9", "no scheme", None, "", "http://", "http://h?q", "http://é.ORG/fr/ä", "x://y://z/net/", "http://a.net", "http://line\nbreak.net/a\nb",
]


def test_rules_match_plain_code(spark):
    pages = spark.createDataFrame([(i, u, "own") for i, u in enumerate(ROWS)] + [(0, ROWS[0], "own")], "page_id long, url string, note string")
    out = urls.judge_urls(pages).collect()
    assert len(out) == len(ROWS) + 1
    for r in out:
        host, path = split(ROWS[r.page_id])
        assert (r.host, r.path) == (host, path)
        rule, verdict = decide(host, path)
        assert r.rule == rule
        assert r.verdict == verdict if rule else r.verdict in ("allow", "block")
        assert (r.ratio is None) == (rule is not None)
    assert urls.judge_urls(pages.limit(0)).count() == 0


def test_models_are_distributions_and_learn():
    model = urls.CharModel([b"abc", b"abd"], 3)
    for b in range(256):
        got = urls.CharModel.log_likelihood(model, b"ab" + bytes([b]))
        assert got < 0
    contexts = [model.log_likelihood(bytes([b])) for b in range(256) if b != 3]
    assert sum(math.exp(x) for x in contexts) <= 1
    good = [f"http://site{i}.org/articles/{i}" for i in range(80)]
    bad = [f"http://casino{i}.biz/win?{i}" for i in range(80)]
    judge = urls.UrlJudge(good, bad)
    right = [judge.ratio(f"http://site{i}.org/articles/{i}") >= judge.threshold for i in range(200, 260)]
    wrong = [judge.ratio(f"http://casino{i}.biz/win?{i}") >= judge.threshold for i in range(200, 260)]
    assert all(right) and not any(wrong)


def plain_ratio(url, accepted, rejected, order):
    """Both likelihoods by counting substrings again for every byte."""

    def log_likelihood(texts, text):
        pad = lambda t: b"\x02" * order + t + b"\x03"
        grams = {}
        for t in map(pad, texts):
            for i in range(order, len(t)):
                for n in range(order + 1):
                    grams.setdefault(t[i - n : i], []).append(t[i])
        total, own = 0.0, pad(text)
        for i in range(order, len(own)):
            p = 1 / 256
            for n in range(order + 1):
                after = grams.get(own[i - n : i])
                if not after:
                    break
                p = (after.count(own[i]) + len(set(after)) * p) / (len(after) + len(set(after)))
            total += math.log(p)
        return total

    fit = [[u.encode() for i, u in enumerate(x) if i % 4] for x in (accepted, rejected)]
    raw = url.encode()
    return (log_likelihood(fit[0], raw) - log_likelihood(fit[1], raw)) / (len(raw) + 1)


def test_ratio_matches_plain_counting():
    good = [f"http://a{i}.org/fr/page{i * 7}" for i in range(20)]
    bad = [f"http://x{i}.net/buy?{i}" for i in range(20)]
    judge = urls.UrlJudge(good, bad, 3)
    for url in ("http://a1.org/fr/page9", "http://x.net/é", "", "http://new.com/" + "y" * 3000):
        assert abs(judge.ratio(url) - plain_ratio(url, good, bad, 3)) < 1e-9


def test_every_labelled_url_counts(spark):
    """More labelled URLs than any bound on them: ratios are those of plain counts over all of them."""
    good = [f"http://a{i}.org/fr/page{i * 7}" for i in range(4500)]
    bad = [f"http://x{i}.net/buy?{i}" for i in range(300)]
    asked = ["http://a17.com/fr/page119", "http://x5.biz/buy?9", "", None, "http://\u00e9.de/" + "y" * 500]
    pages = spark.createDataFrame([(i, u) for i, u in enumerate(good + bad + bad[:9] + asked)], "page_id long, url string")
    fold = {r.url: r.f for r in pages.select("url", F.pmod(F.xxhash64(F.col("url").cast("binary")), F.lit(urls.FOLDS)).alias("f")).collect()}
    models = [urls.CharModel([u.encode() for u in x if fold[u]], 3) for x in (good, bad)]
    plain = lambda u: (models[0].log_likelihood(u.encode()) - models[1].log_likelihood(u.encode())) / (len(u.encode()) + 1)
    out = {r.page_id: r for r in urls.judge_urls(pages, order=3).collect()}
    assert len(out) == pages.count()
    first = len(good) + len(bad) + 9
    for k, url in enumerate(asked):
        assert abs(out[first + k].ratio - plain(url or "")) < 1e-9
    assert (out[first].verdict, out[first + 1].verdict) == ("allow", "block")


def test_threshold_is_the_best_cut(spark):
    held = [(x / 10, "allow") for x in (1, 5, 6, 7, 9)] + [(x / 10, "block") for x in (-8, -2, 0, 2, 8)]
    got = urls.best_threshold(spark.createDataFrame(held, "ratio double, label string").repartition(5))
    wrong = lambda c: sum(r < c for r, l in held if l == "allow") + sum(r >= c for r, l in held if l == "block")
    assert abs(got - 0.35) < 1e-12 and wrong(got) == min(wrong(r) for r, _ in held)
    assert urls.best_threshold(spark.createDataFrame([(1.0, "allow")], "ratio double, label string")) == 0.0
