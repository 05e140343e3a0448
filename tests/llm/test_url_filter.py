"""Rules, templates, merging, purity and verdicts against plain Python."""

import random
import re
from collections import Counter

import pytest

from ccengine.llm import url_filter
from ccengine.llm.url_filter import RULES, Rule, filter_urls, held_out_accuracy
from tests.helpers import SMALL

LARGE = "/root/testdata/sf0.1"

KINDS = [("{date}", r"\d{4}-\d\d(-\d\d)?"), ("{num}", r"\d+"), ("{hex}", r"(?=.*\d)[0-9a-fA-F-]{8,}"), ("{num}.", r"\d+\.([A-Za-z0-9]+)"), ("{mixed}", r"(?=.*\d).{16,}")]


def split_url(url):
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    host = re.match(r"[^/?#]*", rest)[0]
    return host.lower(), re.match(r"[^?#]*", rest[len(host):])[0]


def rule_of(host, path, rules):
    fits = [(len(r.host + r.path), r.host + r.path, r.verdict) for r in rules if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
    return max(fits, default=None)


def kind(seg):
    for name, pattern in KINDS:
        if m := re.fullmatch(pattern, seg):
            return name + m[1] if name.endswith(".") else name
    return seg


def up(domain):
    if len(domain) > 253:
        return [""]
    return [] if domain == "" else [domain.split(".", 1)[1]] + up(domain.split(".", 1)[1]) if "." in domain else [""]


def judged(urls, rules, fanout=32, support=4.0, strength=2.0, least=5, z=1.96, reject_below=0.3, extra=()):
    paths = Counter(split_url(u) for u in urls)
    rows = {}
    for host, path in paths:
        segs = path.removeprefix("/").split("/")
        rows[host, path] = [kind(s) for s in segs], [kind(s) == s and s != "" for s in segs]
    for level in range(max((len(t) for t, _ in rows.values()), default=0)):
        kids = {}
        for (host, path), (t, lit) in rows.items():
            if level < len(t) and lit[level]:
                kids.setdefault((host, tuple(t[:level])), Counter())[t[level]] += paths[host, path]
        for (host, _), (t, lit) in rows.items():
            if level < len(t) and lit[level]:
                k = kids[host, tuple(t[:level])]
                if len(k) > fanout and k.total() < len(k) * support:
                    t[level], lit[level] = "*", False
    form = {key: ("/" + "/".join(t), "/" + "/".join("+" if y else x for x, y in zip(t, lit))) for key, (t, lit) in rows.items()}
    told = {key: rule_of(*key, rules) for key in rows}
    label = {key: [paths[key] * (told[key] is not None and told[key][2] == v) for v in ("allow", "block")] for key in rows}
    for url, good in extra:
        if split_url(url) in label:
            label[split_url(url)][0 if good else 1] += 1
    nodes = {}
    for key, (g, b) in label.items():
        if g + b:
            for domain in [key[0], *up(key[0])]:
                node = nodes.setdefault((domain, *form[key]), [0, 0])
                node[0] += g
                node[1] += b
    pool = {}
    for (domain, _, shape), (g, b) in nodes.items():
        if g + b >= least:
            p = pool.setdefault((domain, shape, (8 * g + g + b) // (2 * (g + b))), [0, 0])
            p[0] += g
            p[1] += b
    counts = {}
    for (domain, template, shape), (g, b) in nodes.items():
        pg, pb = pool.get((domain, shape, (8 * g + g + b) // (2 * (g + b))), (0, 0))
        if g + b >= least and abs(g / (g + b) - pg / (pg + pb)) <= z * (pg * pb / (pg + pb) ** 2 / (g + b)) ** 0.5 + 1e-12:
            g, b = pg, pb
        counts[domain, template] = g, b
    smooth = lambda g, b, q: (g + strength * q) / (g + b + strength)
    top = [(shape, c) for (domain, _, shape), c in nodes.items() if domain == ""]
    everything = smooth(sum(c[0] for _, c in top), sum(c[1] for _, c in top), 0.5)

    def purity(domain, template, shape):
        mine = counts.get((domain, template), (0, 0))
        if domain == "":
            own = [c for s, c in top if s == shape]
            return smooth(*mine, smooth(sum(c[0] for c in own), sum(c[1] for c in own), everything)) if own else everything
        return smooth(*mine, purity(up(domain)[0], template, shape))

    out = {}
    for key in rows:
        p = purity(key[0], *form[key])
        out[key] = (told[key][1] if told[key] else None, told[key][2] if told[key] else "block" if p < reject_below else "allow", form[key][0], round(p, 9))
    return out


def some_urls(seed):
    rng = random.Random(seed)
    hosts = [f"{a}{b}.{c}" for a in ("", "www.", "m.a.") for b in ("example", "shop", "x") for c in ("net", "com", "org", "co.uk")] + ["net", "examplenet", "", "a." * 200 + "example.net", "A.B.Example.ORG"]
    urls = [None, "", "no scheme", "http:///x", "://", "http://net", "http://net?x://y/z", "http://example.net/" + "a/" * 3000]
    for _ in range(700):
        segs = [rng.choice(["en", "de", "fr", "es"]), *(rng.choice(["news", "2020-01", "12", "12.html", "deadbeef01", "a1b2c3d4e5f6g7h8i9", "", f"t{rng.randrange(60)}x", "Big"]) for _ in range(rng.randrange(4)))]
        urls.append(f"http{rng.choice(['', 's'])}://{rng.choice(hosts)}/{'/'.join(segs)}{rng.choice(['', '?q=1', '#a/b'])}")
    return urls + urls[:40]


@pytest.mark.parametrize("seed,options", [(1, {}), (2, {"fanout": 3, "support": 2.5, "least": 2}), (3, {"fanout": 1, "support": 9.0, "strength": 0.5})])
def test_against_plain_python(spark, seed, options):
    urls = some_urls(seed)
    rules = (*RULES, Rule("co.uk", "/en", "block"), Rule("co.uk", "/en/ne", "allow"), Rule("examplenet", "", "allow"))
    extra = [("http://www.x.com/en/news", 1), ("https://shop.com/es/12", 0), ("http://unseen.host/a", 0)]
    df = spark.createDataFrame([(i, u, "z", 0) for i, u in enumerate(urls)], "page_id bigint, url string, HOST string, salt_ int").repartition(5)
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict, r.template, round(r.purity, 9)) for r in filter_urls(df, rules, spark.createDataFrame(extra, "url string, good int"), **options).collect()}
    want = judged(urls, rules, extra=extra, **options)
    assert got == {i: (*split_url(u), *want[split_url(u)]) for i, u in enumerate(urls)}


def test_joins_beyond_the_broadcast_bound_agree(spark, monkeypatch):
    from ccengine.llm import common

    monkeypatch.setattr(common, "BROADCAST_ROWS", 0)
    monkeypatch.setattr(common, "HOT_SHARE", 0.05)
    urls = some_urls(4) + ["http://www.x.com/en/news"] * 300
    got = {r.page_id: (r.rule, r.verdict, r.template, round(r.purity, 9)) for r in filter_urls(spark.createDataFrame(list(enumerate(urls)), "page_id bigint, url string"), fanout=3).collect()}
    want = judged(urls, RULES, fanout=3)
    assert got == {i: want[split_url(u)] for i, u in enumerate(urls)}


def test_templates_say_what_rules_would(spark):
    told = held_out_accuracy(spark.read.parquet(f"{LARGE}/pages.parquet"))
    assert told["urls"] > 100 and told["accuracy"] >= 0.95 and told["commoner_verdict"] < 0.7


def test_no_page_and_no_label(spark):
    df = spark.createDataFrame([(1, "http://a.b/c"), (1, "http://a.b/c"), (None, None)], "page_id bigint, url string")
    assert filter_urls(df.limit(0)).count() == 0
    assert [(r.verdict, r.purity) for r in filter_urls(df).collect()] == [("allow", 0.5)] * 3
    none = spark.createDataFrame([], "host string, path string, verdict string")
    assert filter_urls(df, none).count() == 3
    assert url_filter.op7_url_filter(spark, SMALL).count() == 50
