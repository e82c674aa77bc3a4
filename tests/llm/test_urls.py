import numpy as np
import pytest
from pyspark.sql import functions as F

from twigstats.llm import urls


@pytest.fixture(scope="module")
def model(spark):
    return urls.fit(urls.labelled_urls(spark))


def brute(url):
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    cut = min([i for c in "/?#" if (i := rest.find(c)) >= 0], default=len(rest))
    host = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in rest[:cut])
    rest = rest[cut:]
    return host, rest[: min([i for c in "?#" if (i := rest.find(c)) >= 0], default=len(rest))]


def brute_rule(host, path):
    fits = []
    for action, rule in urls.RULES:
        h, p = rule.split("/", 1)
        if (host == h or host.endswith("." + h)) and path.startswith("/" + p):
            fits.append((len(rule), rule, action))
    return max(fits)[1:] if fits else (None, None)


URLS = [None, "", "x", "http://", "http://A.Example.COM/en/7?q", "https://com/en/1", "s://xcom/en/1", "s://a.com/EN/1", "ftp://b.net/de/8#x", "a://example.net/de/81", "a://sub.example.net/de/8", "a://notexample.net/de/8", "a://o.org/es/", "a://o.org/es", "http://h?x://y.com/en/", "b://ÄÉ.org/é/ü", "://com/en/", "a://b://c.com/en/", "http://spam-farm.example.org/fr/1", "http://x\ny.com/en/\n3", "h://" + "z" * 3000 + ".com/fr/" + "y" * 9000]


def test_hosts_paths_rules(spark, model):
    d = spark.createDataFrame([(i, u, "h") for i, u in enumerate(URLS)], "page_id bigint, url string, host string")
    got = {r.page_id: r for r in urls.judge(d, model).collect()}
    for i, u in enumerate(URLS):
        host, path = brute(u)
        rule, action = brute_rule(host, path)
        r = got[i]
        assert (r.host, r.path, r.rule) == (host, path, rule), u
        assert r.verdict == (action or ("block" if r.score >= 0.5 else "allow")) and 0 <= r.score <= 1
    assert urls.judge(d.limit(0), model).count() == 0


REAL_GOOD = [
    "https://en.wikipedia.org/wiki/Gradient_descent", "https://github.com/apache/spark/pull/1234", "https://www.bbc.co.uk/news/world-12345678", "https://www.nytimes.com/2020/05/01/science/space-weather.html",
    "https://stackoverflow.com/questions/11227809/why-is-it-faster", "https://docs.python.org/3/library/json.html", "https://www.lemonde.fr/planete/article/2021/03/02/climat.html", "https://arxiv.org/abs/1706.03762",
    "https://www.ox.ac.uk/admissions/", "https://www.deutschebahn.com/de/fahrplan", "https://www.gov.uk/browse/tax", "https://www.goodreads.com/book/show/11",
]
REAL_BAD = [
    "http://www.best-online-casino-slots.com/play", "http://freeporn-videos.net/xxx/1", "https://viagra-pills-cheap.biz/order", "http://torrent-warez.ru/cracked/keygen", "https://buy-followers-fast.com/", "http://hot-singles-hookup.com/cam",
    "https://crypto-giveaway-bitcoin.io/claim", "http://payday-loan-fast-cash.com/en/1", "https://poker-betting-jackpot.net/bonus", "http://replica-watches-shop.com/rolex",
]


def test_model_on_urls_of_the_web(spark, model):
    """Real-shaped URLs, none of which the labelled table knows."""
    urls_ = REAL_GOOD + REAL_BAD
    d = spark.createDataFrame(list(enumerate(urls_)), "page_id bigint, url string")
    got = {r.page_id: r.verdict for r in urls.judge(d, model, []).collect()}
    wrong = [u for i, u in enumerate(urls_) if got[i] != ("allow" if i < len(REAL_GOOD) else "block")]
    assert len(wrong) <= 2, wrong


def test_held_out_accuracy(spark):
    """Fitted on two thirds of the labelled table, judged on the rest."""
    rows = [(r.url, r.label) for r in urls.labelled_urls(spark, 900).collect()]
    model = urls.fit(spark.createDataFrame(rows[:600], "url string, label int"))
    d = spark.createDataFrame([(y, u) for u, y in rows[600:]], "page_id bigint, url string")
    hits = [(r.page_id == 1) == (r.verdict == "block") for r in urls.judge(d, model, []).collect()]
    assert sum(hits) / len(hits) > 0.88  # 0.917 measured


def test_fit_is_gradient_descent(spark, monkeypatch):
    """The same logistic regression by plain gradient descent over weights, in numpy."""
    monkeypatch.setattr(urls, "MOST_LABELLED", 60)
    rows = [(r.url, r.label) for r in urls.labelled_urls(spark, 60).collect()]
    bias, got = urls.fit(spark.createDataFrame(rows, "url string, label int"))
    d = urls._with_grams(spark.createDataFrame(rows, "url string, label int"), F.col("url")).collect()
    x = np.zeros((len(d), urls.DIM + 1))
    for i, r in enumerate(d):
        np.add.at(x[i], r["_g"], 1)
        x[i] /= np.linalg.norm(x[i])
    x[:, -1] = 1  # the bias
    y = np.array([r.label for r in d], float)
    n, ones = len(y), y.sum()
    c = np.sqrt(np.where(y == 1, n / (2 * ones), n / (2 * (n - ones))))
    w = np.zeros(urls.DIM + 1)
    for _ in range(urls.ROUNDS):
        w = w * (1 - urls.RATE * urls.DECAY) + urls.RATE / n * x.T @ (c * (y - 1 / (1 + np.exp(-x @ w))))
    assert np.allclose([*got, bias], w, atol=2e-6)


def test_hot_and_long_urls(spark, model):
    rows = [(i, "http://hot.example.com/en/same") for i in range(300)] + [(300, "http://a.b/" + "x" * 200_000)]
    got = urls.judge(spark.createDataFrame(rows, "page_id bigint, url string"), model).collect()
    assert len(got) == 301 and len({(r.verdict, r.score) for r in got if r.page_id < 300}) == 1


def test_no_labels(spark):
    bias, w = urls.fit(spark.createDataFrame([], "url string, label int"))
    assert bias == 0 and not any(w)
