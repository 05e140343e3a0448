"""URL filter: given rules first, then a tree of path templates for each host that learns from labelled urls.

Native. A segment that looks variable (numbers, dates, hex, file names with
numbers) becomes a typed wildcard; then, level by level, literal children of a
node that are many and rare become `*`. Templates that differ only in literal
segments are branches of one shape; branches of a host whose labelled purity
doesn't differ more than chance allows are merged.

Labels are urls that a rule speaks of, and those that the caller gives. They
count for the template on their host and on each domain above it, up to all
hosts. A template's purity is its share of good labels, smoothed toward that of
the same template one domain up, and so on; at the top toward its shape's share,
that of all labels, and a prior. So a host without labels goes by what its
domain's, or in the end all, hosts show under that template.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ccengine.llm.common import ascii_lower, met, met_by_weight, pick, read
from ccengine.plans.checkpoints import cut, cut_observed

#: Fixed value: the longest name that can have domains above it.
LONGEST_NAME = 253

@dataclass(frozen=True)
class Rule:
    host: str
    path: str
    verdict: str

    @property
    def text(self) -> str:
        return self.host + self.path


#: Fixed values of the production query.
RULES = (Rule("net", "/", "block"), Rule("example.net", "/en/", "allow"), Rule("example.com", "/de/", "block"), Rule("org", "/fr/", "allow"))


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host: after the first :// up to / ? # or the end, A-Z lower-cased. Path: from there up to ? or #. Both empty without ://."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.char_length(url))).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    return ascii_lower(F.regexp_extract(rest, "^([^/?#]*)", 1)), F.regexp_extract(rest, "^[^/?#]*([^?#]*)", 1)


def domains(host: Column) -> Column:
    """The host and all domains above it, the last of which is empty; hosts too long for a name have only that one above."""
    parts = F.split(host, "\\.")
    up = F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.array_join(F.slice(parts, i, F.size(parts)), "."))
    return F.array_distinct(F.concat(F.when(F.char_length(host) <= LONGEST_NAME, up).otherwise(F.array(host)), F.array(F.lit(""))))


def rule_table(spark: SparkSession, rules: tuple[Rule, ...] | DataFrame) -> DataFrame:
    """(host, path, verdict), one verdict a host and path: block if there are both."""
    if not isinstance(rules, DataFrame):
        rules = spark.createDataFrame([(r.host, r.path, r.verdict) for r in rules], "host string, path string, verdict string")
    return rules.groupBy("host", "path").agg(F.max("verdict").alias("verdict"))


def with_rules(paths: DataFrame, rules: DataFrame) -> DataFrame:
    """paths(host, path, ...), each host and path once, with r: struct(size, rule, verdict) of the longest rule that fits, or null.

    A rule fits its host and all subdomains, if the path starts with the rule's;
    equal lengths go to the later text. Rules are met by equality: of each url
    the ends of its host and the beginnings of its path that are as long as a rule's.
    """
    told = rules.select(F.col("host").alias("domain"), F.col("path").alias("start"), F.struct(F.char_length(F.concat("host", "path")).alias("size"), F.concat("host", "path").alias("rule"), "verdict").alias("r"))
    told, seen = cut_observed(told, rows=F.count(F.lit(1)), lengths=F.collect_set(F.char_length("start")), labels=F.coalesce(F.max(F.size(F.split("domain", "\\."))), F.lit(0)))
    lengths = F.array(*(F.lit(n) for n in sorted(seen["lengths"]))).cast("array<int>")
    starts = F.transform(F.filter(lengths, lambda n: n <= F.char_length("path")), lambda n: F.substring(F.col("path"), F.lit(1), n))
    parts = F.split("host", "\\.")
    ends = F.transform(F.sequence(F.lit(1), F.least(F.lit(max(seen["labels"], 1)), F.size(parts))), lambda n: F.array_join(F.slice(parts, F.size(parts) - n + 1, n), "."))
    asked = paths.select("host", "path", F.explode(ends).alias("domain")).select("host", "path", "domain", F.explode(starts).alias("start"))
    best = met(asked, told, ["domain", "start"], seen["rows"], ["host", "path"]).groupBy("host", "path").agg(F.max("r").alias("r"))
    return paths.join(best, ["host", "path"], "left")


def typed(segment: Column) -> Column:
    """A wildcard by what the segment looks like, or the segment itself."""
    kinds = (("{date}", "^[0-9]{4}-[0-9]{2}(-[0-9]{2})?$"), ("{num}", "^[0-9]+$"), ("{hex}", "^(?=.*[0-9])[0-9a-fA-F-]{8,}$"), ("{num}.", "^[0-9]+\\.[A-Za-z0-9]+$"), ("{mixed}", "^(?=.*[0-9]).{16,}$"))
    out = segment
    for name, pattern in reversed(kinds):
        made = F.concat(F.lit("{num}."), F.regexp_extract(segment, "\\.([A-Za-z0-9]+)$", 1)) if name.endswith(".") else F.lit(name)
        out = F.when(segment.rlike(pattern), made).otherwise(out)
    return out


def templates(paths: DataFrame, depth: int | None = None, fanout: int = 32, support: float = 4.0) -> DataFrame:
    """paths(host, path, n, ...) with template and shape (the template with its literals as +).

    Literal children of a node become `*` if they are more than fanout and have
    fewer than support urls each on average; upper levels first, so that lower
    ones count the children of all that became one. With a depth, the segments
    below it are one `**`. Levels that no more than fanout paths reach can't
    hold such a node and are not looked at.
    """
    parts = F.split(F.regexp_replace("path", "^/", ""), "/")
    kinds, literal = F.transform(parts, typed), F.transform(parts, lambda s: (typed(s) == s) & (s != ""))
    if depth is not None:
        deep = F.size(parts) > depth
        kinds = F.when(deep, F.concat(F.slice(kinds, 1, depth), F.array(F.lit("**")))).otherwise(kinds)
        literal = F.when(deep, F.concat(F.slice(literal, 1, depth), F.array(F.lit(False)))).otherwise(literal)
    df = cut(paths.withColumns({"t": kinds, "lit": literal}))
    reach = [r[0] for r in df.select(F.size("t").alias("m")).orderBy(F.desc("m")).limit(fanout + 1).collect()]
    for level in range(reach[-1] if len(reach) > fanout else 0):
        seg, above = F.get("t", F.lit(level)), F.array_join(F.slice("t", 1, level), "/")
        kids = df.where(F.coalesce(F.get("lit", F.lit(level)), F.lit(False))).groupBy("host", above.alias("above"), seg.alias("seg")).agg(F.sum("n").alias("n"))
        nodes = kids.groupBy("host", "above").agg(F.count(F.lit(1)).alias("k"), F.sum("n").alias("n"))
        wide, seen = cut_observed(nodes.where((F.col("k") > fanout) & (F.col("n") < F.col("k") * support)).select("host", "above", F.lit(True).alias("wide")), rows=F.count(F.lit(1)))
        if seen["rows"]:
            df = met(df.withColumn("above", above), wide, ["host", "above"], seen["rows"], ["path"], "left")
            star = F.coalesce("wide", F.lit(False)) & F.coalesce(F.get("lit", F.lit(level)), F.lit(False))
            put = lambda name, value: F.when(star, F.transform(name, lambda x, i: F.when(i == level, F.lit(value)).otherwise(x))).otherwise(F.col(name))
            df = cut(df.withColumns({"t": put("t", "*"), "lit": put("lit", False)}).drop("above", "wide"))
    told = lambda x: F.concat(F.lit("/"), F.array_join(x, "/"))
    return df.withColumns({"template": told(F.col("t")), "shape": told(F.zip_with("t", "lit", lambda s, y: F.when(y, F.lit("+")).otherwise(s)))}).drop("t", "lit")


def _smooth(good, bad, toward, strength: float):
    return (good + strength * toward) / (good + bad + strength)


def merged(nodes: DataFrame, z: float, least: int) -> DataFrame:
    """nodes(domain, shape, template, good, bad, ...) with g and b: the counts of all branches of the shape for those that are alike.

    Branches with at least `least` labels are pooled by their share of good
    labels, to the nearest quarter; one whose share lies within z standard
    errors of its pool's is like the others there. All others keep their own.
    """
    known = F.col("good") + F.col("bad")
    near = F.when(known >= least, F.floor((F.col("good") * 8 + known) / (known * 2)))
    classed = nodes.withColumn("near", near)
    pool, seen = cut_observed(classed.where("near is not null").groupBy("domain", "shape", "near").agg(F.sum("good").alias("pg"), F.sum("bad").alias("pb")), rows=F.count(F.lit(1)))
    both = met(classed, pool, ["domain", "shape", "near"], seen["rows"], ["template"], "left")
    p = F.col("pg") / (F.col("pg") + F.col("pb"))
    alike = F.coalesce(F.abs(F.col("good") / known - p) <= z * F.sqrt(p * (1 - p) / known) + 1e-12, F.lit(False))
    return both.withColumns({"g": F.when(alike, F.col("pg")).otherwise(F.col("good")), "b": F.when(alike, F.col("pb")).otherwise(F.col("bad"))}).drop("pg", "pb", "near")


def template_purity(labelled: DataFrame, prior: float = 0.5, strength: float = 2.0, z: float = 1.96, least: int = 5, **tree) -> DataFrame:
    """labelled(host, path, n, good, bad, ...), each host and path once, with template and purity.

    purity = (g + strength * q) / (g + b + strength), where g and b are the
    labels of the template on its host, or of all branches that it is merged
    with, and q is the purity of the same template on the domain above. On the
    domain of all hosts, q is the share of the template's shape, smoothed toward
    that of all labels, and that toward prior. Where a template has no label on
    a domain, its purity there is that of the domain above.
    """
    placed = templates(labelled, **tree)
    branch = cut(placed.groupBy("host", "template", "shape").agg(F.sum("good").alias("good"), F.sum("bad").alias("bad"), F.count(F.lit(1)).alias("paths")))
    nodes = branch.where("good + bad > 0").select("template", "shape", "good", "bad", F.explode(domains(F.col("host"))).alias("domain"))
    nodes = cut(merged(nodes.groupBy("domain", "template", "shape").agg(F.sum("good").alias("good"), F.sum("bad").alias("bad")), z, least))
    top, seen = cut_observed(nodes.where("domain = ''").groupBy("shape").agg(F.sum("good").alias("sg"), F.sum("bad").alias("sb")), rows=F.count(F.lit(1)), g=F.coalesce(F.sum("sg"), F.lit(0)), b=F.coalesce(F.sum("sb"), F.lit(0)))
    all_labels = _smooth(seen["g"], seen["b"], prior, strength)
    of_shape = top.select("shape", _smooth(F.col("sg"), F.col("sb"), F.lit(all_labels), strength).alias("of_shape"))

    # From all hosts down to the node itself: each domain's counts over the purity of the one above.
    names = domains(F.col("domain"))
    chain = nodes.select("domain", "template", "shape", F.posexplode(names).alias("up", "above"))
    counts = nodes.select(F.col("domain").alias("above"), "template", "g", "b")
    n_nodes = nodes.count()
    steps = met(chain, counts, ["above", "template"], n_nodes, ["domain"]).groupBy("domain", "template", "shape").agg(F.sort_array(F.collect_list(F.struct((-F.col("up")).alias("at"), "g", "b"))).alias("steps"))
    steps = met(steps, of_shape, ["shape"], seen["rows"], ["domain", "template"])
    q = F.aggregate("steps", F.col("of_shape"), lambda q, x: _smooth(x["g"], x["b"], q, strength))
    learnt = steps.select("domain", "template", q.alias("q"))

    # A branch goes by the nearest domain that has labels of its template.
    asked = branch.select("host", "template", "shape", "paths", F.posexplode(domains(F.col("host"))).alias("up", "domain"))
    near = met(asked, learnt, ["domain", "template"], n_nodes, ["host"], "left").groupBy("host", "template", "shape", "paths").agg(F.min(F.when(F.col("q").isNotNull(), F.struct("up", "q"))).alias("x"))
    near = met(near, of_shape, ["shape"], seen["rows"], ["host"], "left")
    scored = cut(near.select("host", "template", "paths", F.coalesce("x.q", "of_shape", F.lit(all_labels)).alias("purity")))
    total = scored.agg(F.coalesce(F.sum("paths"), F.lit(0))).first()[0]
    return met_by_weight(placed.drop("shape", "good", "bad"), scored, ["host", "template"], "paths", total).drop("paths")


def filter_urls(pages: DataFrame, rules: tuple[Rule, ...] | DataFrame = RULES, labels: DataFrame | None = None, reject_below: float = 0.3, id_col: str = "page_id", url_col: str = "url", **options) -> DataFrame:
    """One row a page: page_id, host, path, rule, verdict, template, purity.

    The longest fitting rule decides; other urls are blocked if their template's
    purity is below reject_below. rules: (host, path, verdict) as Rules or as a
    table of any size. Labels: a url with a rule is good if the rule allows it,
    else bad; labels(url, good) adds what the caller knows of other urls, good 1
    or 0. Null urls and urls without :// have an empty host and path and are a
    host of their own. Repeated rows count each. Extra columns are ignored; an
    empty table gives an empty one. Without any label all purities are the prior.
    """
    host, path = host_and_path(F.col("url"))
    rows = pick(pages, page_id=id_col, url=url_col).select("page_id", host.alias("host"), path.alias("path"))
    distinct = with_rules(rows.groupBy("host", "path").agg(F.count(F.lit(1)).alias("n")), rule_table(pages.sparkSession, rules))
    none = F.lit(0).cast("long")
    good, bad = (F.when(F.col("r.verdict") == verdict, F.col("n")).otherwise(none) for verdict in ("allow", "block"))
    known = distinct.select("host", "path", "n", "r", good.alias("good"), bad.alias("bad"))
    if labels is not None:
        own = pick(labels, url="url", good="good").where("good is not null").select(host.alias("host"), path.alias("path"), F.col("good").cast("int").alias("good"))
        own = own.groupBy("host", "path").agg(F.sum(F.when(F.col("good") > 0, 1).otherwise(0)).alias("g"), F.sum(F.when(F.col("good") > 0, 0).otherwise(1)).alias("b"))
        known = known.join(own, ["host", "path"], "left").withColumns({"good": F.col("good") + F.coalesce("g", none), "bad": F.col("bad") + F.coalesce("b", none)}).drop("g", "b")
    judged, seen = cut_observed(template_purity(known, **options), rows=F.coalesce(F.sum("n"), F.lit(0)))
    verdict = F.coalesce("r.verdict", F.when(F.col("purity") < reject_below, F.lit("block")).otherwise(F.lit("allow")))
    judged = judged.select("host", "path", "n", F.col("r.rule").alias("rule"), verdict.alias("verdict"), "template", "purity")
    return met_by_weight(rows, judged, ["host", "path"], "n", seen["rows"]).select("page_id", "host", "path", "rule", "verdict", "template", "purity")


def held_out_accuracy(pages: DataFrame, rules: tuple[Rule, ...] = RULES, folds: int = 5, reject_below: float = 0.3, **options) -> dict:
    """How often the templates say what the rule says of urls whose whole host was kept out of the labels, and how often the commoner verdict would."""
    host, path = host_and_path(F.col("url"))
    rows = pick(pages, url="url").select(host.alias("host"), path.alias("path")).groupBy("host", "path").agg(F.count(F.lit(1)).alias("n"))
    ruled = with_rules(rows, rule_table(pages.sparkSession, rules))
    out = F.pmod(F.crc32(F.col("host").cast("binary")), F.lit(folds)) == 0
    none = F.lit(0).cast("long")
    good, bad = (F.when(~out & (F.col("r.verdict") == verdict), F.col("n")).otherwise(none) for verdict in ("allow", "block"))
    judged = template_purity(ruled.select("host", "path", "n", "r", good.alias("good"), bad.alias("bad")), **options).where(out & F.col("r").isNotNull())
    said = F.when(F.col("purity") < reject_below, F.lit("block")).otherwise(F.lit("allow"))
    right = F.sum(F.when(said == F.col("r.verdict"), F.col("n")).otherwise(none))
    allowed = F.sum(F.when(F.col("r.verdict") == "allow", F.col("n")).otherwise(none))
    told = judged.agg(F.sum("n").alias("urls"), right.alias("right"), allowed.alias("allowed")).first()
    n = told["urls"] or 0
    return {"urls": n, "accuracy": told["right"] / n if n else 0.0, "commoner_verdict": max(told["allowed"], n - told["allowed"]) / n if n else 0.0}


def op7_url_filter(spark, sf_dir: str) -> DataFrame:
    return filter_urls(read(spark, sf_dir, "pages").select("page_id", "url"))
