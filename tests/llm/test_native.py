"""Line dedup, decontamination, mixing, url filter: the operators on DataFrame functions."""

import hashlib
import re
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from ccengine.llm.decontaminate import OP5_SQL, containment_pairs, drop_contaminated, op5_decontamination, tuned_bits
from ccengine.llm.line_dedup import OP1_SQL, drop_shared_lines, op1_line_dedup
from ccengine.llm.mixing import mix_sources, permuted, source_targets
from ccengine.llm.url_filter import RULES, Rule, filter_urls, host_and_path, template_purity, templates
from tests.helpers import SMALL, agrees

WORDS = re.compile("[^\\x20\\x09-\\x0D]+")


def docs(spark, rows):
    return spark.createDataFrame(rows, "doc_id bigint, text string, source string, n_lines string")


def no_python(df):
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Pandas|Arrow(Eval|Map)|MapIn", plan)


def test_op1_agrees_with_sql(spark):
    df = op1_line_dedup(spark, SMALL)
    no_python(df)
    assert agrees(df, OP1_SQL, SMALL)


def test_line_dedup_by_brute_force(spark):
    rows = [(i, f"Shared LINE {'é' if i % 2 else 'É'} \t\nown {i}\n\n x ", "s", "clash") for i in range(12)] + [(50, None, None, None), (51, "", "s", None), (None, "x\nx", "s", None), (7, "x", "s", None), (52, "a\r\nb\r\n", "s", None), (53, "long\n" * 20000 + "x", None, None)]
    got = Counter((r.doc_id, r.text, r.n_lines, r.n_dropped, r.source) for r in drop_shared_lines(docs(spark, rows), min_docs=6).collect())
    strip = lambda x: x.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)})
    seen = defaultdict(set)
    for i, text, *_ in rows:
        for line in (text or "").split("\n"):
            seen[strip(line)].add(i)
    want = Counter()
    for i, text, source, _ in rows:
        lines = (text or "").split("\n")
        kept = [x for x in lines if not strip(x) or len(seen[strip(x)]) < 6]
        want[(i, "\n".join(kept), len(lines), len(lines) - len(kept), source)] += 1
    assert got == want


def test_line_dedup_of_nothing(spark):
    assert drop_shared_lines(docs(spark, [])).columns == ["doc_id", "text", "source", "n_lines", "n_dropped"]
    assert drop_shared_lines(docs(spark, [])).count() == 0


def test_op5_agrees_with_sql(spark):
    df = op5_decontamination(spark, SMALL)
    no_python(df)
    assert agrees(df, OP5_SQL, SMALL)


@pytest.mark.parametrize("short", [True, False])
def test_containment_by_brute_force(spark, short):
    said = [f"w{i * 7 % 101}" for i in range(300)]
    items = [(1, " ".join(said[10:40])), (2, " ".join(said[100:130]) + "!"), (3, None), (4, ""), (5, "too few words"), (6, " ".join(said[200:260])), (1, " ".join(said[10:40]))]
    if short:
        items.append((7, " ".join(said[60:65])))
    cut = said[100:130]
    cut[14] = "changed"
    rows = [(1, " ".join(said).upper(), "s", "z"), (2, None, "s", None), (3, "", None, None), (4, "pre " + ", ".join(cut) + " post", "s", None), (None, " ".join(said[195:262]), "s", None), (6, " ".join(said[200:230]), "s", None), (7, "x y " * 30000 + " ".join(said[55:70]), "s", None), (4, "pre " + ", ".join(cut) + " post", "s", None)]

    def runs(text):
        w = [x for x in re.split(r"[^\w]+|_", (text or "").lower()) if x]
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)}

    want = {(d, i, len(runs(t) & runs(x)), len(runs(x))) for d, t, *_ in rows for i, x in items if runs(x) and len(runs(t) & runs(x)) >= 0.8 * len(runs(x))}
    got = [(r.doc_id, r.item_id, r.n_shared, r.n_item) for r in containment_pairs(docs(spark, rows), spark.createDataFrame(items, "item_id bigint, text string")).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    left = drop_contaminated(docs(spark, rows), spark.createDataFrame(items, "item_id bigint, text string"))
    assert sorted(str(r.doc_id) for r in left.collect()) == sorted(str(d) for d, *_ in rows if d not in {x[0] for x in want})
    assert left.columns == ["doc_id", "text", "source", "n_lines"]


def test_containment_of_nothing(spark):
    items = spark.createDataFrame([], "item_id bigint, text string")
    assert containment_pairs(docs(spark, [(1, "a b c d e f", "s", None)]), items).count() == 0
    assert containment_pairs(docs(spark, []), items).count() == 0


def test_bins_follow_the_shortest_item():
    assert tuned_bits(1, 0.8, 1e-9) == 64 and 0 < tuned_bits(10, 0.8, 1e-9) < 64 and tuned_bits(200, 0.8, 1e-9) == 0


def targets_by_rounds(sizes, weights=(1, 2, 3), most=3):
    names = sorted(sizes, key=lambda s: (s is None, s))
    weight = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    total, capped = sum(sizes.values()), set()
    while True:
        free = [s for s in names if s not in capped]
        rest = total - sum(most * sizes[s] for s in capped)
        out = {s: most * sizes[s] if s in capped else rest * weight[s] / sum(weight[x] for x in free) for s in names}
        over = {s for s in free if out[s] > most * sizes[s] + 1e-9}
        if not over:
            return out
        capped |= over


@pytest.mark.parametrize("sizes", [{"a": 100, "b": 5, "c": 1, "d": 900, None: 40}, {"a": 10}, {"a": 0, "b": 7}, {f"s{i:02}": (i * 37) % 50 for i in range(25)}])
def test_targets_by_rounds_of_resharing(spark, sizes):
    got = {r.source: r.target for r in source_targets(spark.createDataFrame(list(sizes.items()), "source string, source_size bigint")).collect()}
    assert got == pytest.approx(targets_by_rounds(sizes))


def test_permutations(spark):
    for n in (1, 2, 7, 1000):
        a, b = ([r.p for r in spark.range(n).select(permuted(F.col("id"), F.lit(n).cast("long"), F.lit(s)).alias("p")).collect()] for s in (1, 2))
        assert sorted(a) == sorted(b) == list(range(n)) and (n < 100 or a != b)


def test_mix_by_brute_force(spark):
    rows = [(i, f"w{i} " * (i % 40), f"s{i % 4}" if i % 7 else None, None) for i in range(300)] + [(900, None, "s1", None), (901, " \n ", "s9", None), (950, "same row", "s1", None), (950, "same row", "s1", None), (None, "no id here", "s2", None), (902, "long " * 50000, "s3", None)]
    mix = mix_sources(docs(spark, rows), block_words=16, shard_blocks=64)
    no_python(mix.documents)
    got, again = mix.documents.collect(), mix_sources(docs(spark, rows).repartition(5), block_words=16, shard_blocks=64).documents.collect()
    assert sorted(got, key=str) == sorted(again, key=str) and len(got) == len(rows)
    size = {i: len(WORDS.findall(t or "")) for i, t, *_ in rows}
    sizes = Counter()
    for i, t, s, _ in rows:
        sizes[s] += len(WORDS.findall(t or ""))
    want = targets_by_rounds(dict(sizes))
    assert all(r.size == size[r.doc_id] and r.taken <= 3 * r.size for r in got)
    sources = {r.source: r for r in mix.sources.collect()}
    assert {s: r.target for s, r in sources.items()} == pytest.approx(want)
    blocks = mix.blocks.collect()
    words, held = Counter(), {}
    for i, t, *_ in rows:
        held.setdefault(i, set()).update(WORDS.findall(t or ""))
    for b in blocks:
        assert b.n_words == len(b.text.split(" ")) == sum(b.doc_words) <= 16
        words[b.source] += b.n_words
        at = 0
        for d, n in zip(b.doc_ids, b.doc_words):
            said, at = b.text.split(" ")[at : at + n], at + n
            assert set(said) <= held[d]
    for s, target in want.items():
        assert abs(words[s] - target) <= 1
    taken = Counter()
    for b in blocks:
        for d, n in zip(b.doc_ids, b.doc_words):
            taken[d] += n
    told = Counter()
    for r in got:
        told[r.doc_id] += r.taken
    assert +taken == +told
    slots = Counter(b.shard for b in blocks)
    assert len(blocks) == len({(b.shard, b.slot) for b in blocks}) and all(n == 64 for s, n in slots.items() if s != max(slots)) and all(b.slot < 64 for b in blocks)
    assert sum(words.values()) == sum(r.taken for r in got)
    assert max(Counter((b.source, b.block) for b in blocks).values()) <= 3 and len({b.shard for b in blocks}) > 1


def test_targets_are_met_to_the_word(spark):
    """Sources of all sizes around those of a block, at all targets: the last slots may be parts, short blocks among them."""
    rows = [(100 * s + i, "w " * n, f"s{s:02}", None) for s, n in enumerate([1, 2, 15, 16, 17, 31, 32, 33, 47, 100, 161, 3, 250, 7]) for i in range(1 + s % 3)]
    for weights in ((1, 2, 3), (1, 50, 7), (5, 1, 1)):
        mix = mix_sources(docs(spark, rows), weights, block_words=16, shard_blocks=8)
        words = Counter()
        for b in mix.blocks.collect():
            words[b.source] += b.n_words
        assert all(abs(words[r.source] - r.target) <= 0.51 for r in mix.sources.collect())


def test_counts_of_shards_are_multinomial(spark):
    """Squared deviations of the sources' counts by shard, against what draws by the targets give."""
    rows = [(i, "w " * 160, f"s{i % 5}", None) for i in range(1500)]
    mix = mix_sources(docs(spark, rows), block_words=16, shard_blocks=100)
    n = {r.source: r.n_slots for r in mix.sources.collect()}
    total = sum(n.values())
    counts = Counter((b.shard, b.source) for b in mix.blocks.select("shard", "source").collect())
    shards = total // 100
    chi = sum((counts[j, s] - 100 * k / total) ** 2 / (100 * k / total) for j in range(shards) for s, k in n.items())
    freedom = (shards - 1) * (len(n) - 1)
    assert abs(chi - freedom) <= 4 * (2 * freedom) ** 0.5 and shards >= 100


OP3_SQL = r"""
WITH d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS r FROM d GROUP BY source),
w AS (SELECT *, (r - 1) % 3 + 1 AS weight, 3 * source_size AS cap FROM s),
l AS (SELECT max((t - coalesce(c, 0)) / (tw - coalesce(cw, 0))) AS level FROM (SELECT sum(source_size) OVER () AS t, sum(weight) OVER () AS tw,
      sum(cap) OVER (ORDER BY cap / weight, r ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS c, sum(weight) OVER (ORDER BY cap / weight, r ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS cw FROM w))
SELECT doc_id, size, source_size, least(weight * level, cap)::DOUBLE AS target FROM d JOIN w ON d.source IS NOT DISTINCT FROM w.source, l
"""


def test_op3_sizes_and_targets_agree_with_sql(spark):
    from ccengine.llm.mixing import op3_mixing
    from tests.helpers import MIDDLE

    got = op3_mixing(spark, MIDDLE).withColumn("target", F.round("target", 6))
    assert agrees(got.drop("taken"), f"SELECT * REPLACE (round(target, 6) AS target) FROM ({OP3_SQL})", MIDDLE)
    sums = op3_mixing(spark, MIDDLE).groupBy("source_size", "target").agg(F.sum("taken").alias("t"))
    assert sums.where("abs(t - target) > 1").count() == 0


def test_mix_of_nothing(spark):
    mix = mix_sources(docs(spark, []))
    assert mix.documents.count() == mix.blocks.count() == mix.sources.count() == 0


def urls(spark, values):
    return spark.createDataFrame([(i, u, "x") for i, u in enumerate(values)], "page_id bigint, url string, template string")


def test_hosts_paths_and_rules(spark):
    given = ["http://A.Example.NET/en/1?x#y", "https://b.net", "x.com/de/", None, "ftp://é.example.com/de/7#a?b", "http://example.com?q=/de/", "a://b://c/d", "http://notexample.com/de/1", "https://w.org/fr/", "http://org/fr/x", "http://x.org/FR/", "://", "http://h.net/"]
    got = {r.page_id: (r.host, r.path, r.rule) for r in filter_urls(urls(spark, given)).collect()}

    def by_hand(u):
        if u is None or "://" not in u:
            return "", "", None
        rest = u.split("://", 1)[1]
        host = re.match("[^/?#]*", rest)[0]
        path = re.match("[^?#]*", rest[len(host) :])[0]
        host = host.translate({c: c + 32 for c in range(65, 91)})
        fits = [r for r in RULES if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path)]
        return host, path, max(fits, key=lambda r: len(r.text)).text if fits else None

    assert got == {i: by_hand(u) for i, u in enumerate(given)}


def test_templates(spark):
    rows = [("h", f"/tag/word{'abcdefghij'[i % 10]}{'xyzuvw'[i // 10]}/list", 1) for i in range(60)] + [("h", "/item/12345", 4), ("h", "/item/77.html", 2), ("h", "/a/2024-01-02/deadbeef01", 1), ("h", "", 1), ("h", "/" + "/".join("abcdefghi"), 1)]
    got = {r.path: (r.template, r.shape) for r in templates(spark.createDataFrame(rows, "host string, path string, n bigint")).collect()}
    assert got["/tag/wordax/list"] == ("/tag/*/list", "/+/*/+") and got["/item/12345"][0] == "/item/{num}" and got["/item/77.html"][0] == "/item/{num}.html"
    assert got["/a/2024-01-02/deadbeef01"][0] == "/a/{date}/{hex}" and got["/a/b/c/d/e/f/g/h/i"][0] == "/a/b/c/d/e/f/g/h/i" and len(got) == 65
    cut = {r.path: r.template for r in templates(spark.createDataFrame(rows, "host string, path string, n bigint"), depth=6).collect()}
    assert cut["/a/b/c/d/e/f/g/h/i"] == "/a/b/c/d/e/f/**" and cut["/item/12345"] == "/item/{num}"


def test_alike_branches_are_merged(spark):
    rows = [("h", "/x/1", 40, 3, 37), ("h", "/y/1", 9, 1, 8), ("h", "/z/1", 40, 39, 1), ("h", "/q/1", 3, 0, 0)]
    got = {r.path: r.purity for r in template_purity(spark.createDataFrame(rows, "host string, path string, n bigint, good bigint, bad bigint")).collect()}
    assert got["/x/1"] == pytest.approx(got["/y/1"]) and got["/z/1"] > 0.9 and got["/x/1"] < 0.3
    # Without a label of its own, a template goes by its shape.
    assert got["/q/1"] == pytest.approx((43 + 2 * (43 + 1) / (89 + 2)) / (89 + 2))


def test_labels_reject_templates_where_they_are_and_below(spark):
    given = [f"http://www.win.org/p/{i}" for i in range(6)] + [f"http://good.org/p/{i}" for i in range(6)] + ["http://good.org/p/1"]
    labels = spark.createDataFrame([(f"https://win.org/p/{i}", 0) for i in range(9)] + [(f"http://good.org/p/{i}", 1) for i in range(5)], "url string, good int")
    seen = given + [f"https://win.org/p/{i}" for i in range(9)]
    got = [r.verdict for r in filter_urls(urls(spark, seen), labels=labels).orderBy("page_id").collect()]
    assert got == ["block"] * 6 + ["allow"] * 7 + ["block"] * 9
    df = filter_urls(urls(spark, []))
    no_python(df)
    assert df.count() == 0
    many = tuple(Rule(f"h{i}.org", "/", "block") for i in range(10_001))
    assert [r.rule for r in filter_urls(urls(spark, ["http://x.h10000.org/a", "http://h.org"]), rules=many).orderBy("page_id").collect()] == ["h10000.org/", None]


def test_rare_templates_go_with_the_domains_above(spark):
    """A template seen once goes with the same template on the domains above; where no label speaks of it, with its shape."""
    ruled = [f"http://a{i}.example.net/de/{i}" for i in range(40)] + [f"http://good{i}.org/fr/{i}" for i in range(40)]
    free = ["http://new.org/de/1", "http://new.com/fr/1", "http://new.com/it/7", "http://new.com/some/other/place"]
    got = {r.page_id: r.verdict for r in filter_urls(urls(spark, ruled + free)).collect()}
    assert [got[i] for i in range(len(got))] == ["block"] * 40 + ["allow"] * 40 + ["block", "allow", "allow", "allow"]
