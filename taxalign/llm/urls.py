"""URL filtering: explicit host and path rules, then a learned tree of path templates.

Per host the paths form a tree. Level by level, variable segments become a wildcard, and
branches under one parent that have labels enough, as have their siblings, and do not
differ from them more than chance allows are merged. A branch without labels is never merged
with a labelled one. A leaf of the tree is a template; it is rejected when it has labels
enough and its smoothed share of bad ones is high.

Labels come from a column of the caller, else from the rules (a page that a block rule
decides is a bad example, one that an allow rule decides a good one), else from words in the
host's name that speak for spam, so a template of such a host is learned as bad.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from taxalign.session import stage

#: Rules as (host, path, verdict).
RULES = [
    ("net", "/", "block"),
    ("example.net", "/en/", "allow"),
    ("example.com", "/de/", "block"),
    ("org", "/fr/", "allow"),
]
#: Levels of a path that are told apart; what lies deeper shares its template.
DEPTH = 4
#: A segment is variable if it has a digit or is one of more than so many under its parent.
SIBLINGS = 12
#: Labelled pages that a branch, its siblings, or a template needs before its labels count.
ENOUGH = 5
#: Standard deviations by which a branch's share of bad labels must differ from its siblings' to stay apart.
APART = 1.96
#: Words of a host's name that label its pages as bad.
SPAM_WORDS = ["ads", "betting", "casino", "escort", "pills", "poker", "porn", "spam", "viagra", "warez"]
#: Parts that the pages of one parent branch are dealt to when its decisions are joined to them.
SALT = 16
#: Weight of the prior, in labelled pages, and the share of bad labels that rejects a template.
WEIGHT = 4.0
REJECT = 0.8

_AZ, _az = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    """Lower-cased (A-Z) host, empty for null or without ``://``."""
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")), _AZ, _az)


def path_of(url: Column) -> Column:
    """Path up to ``?`` or ``#``, empty for null or without ``://``."""
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def rule_of(host: Column, path: Column, rules=RULES) -> Column:
    """``struct<rule, verdict>`` of the longest rule that fits, null if none does."""
    found = None
    for h, p, verdict in sorted(rules, key=lambda r: (-len(r[0] + r[1]), r)):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        value = F.struct(F.lit(h + p).alias("rule"), F.lit(verdict).alias("verdict"))
        found = F.when(fits, value) if found is None else found.when(fits, value)
    return found if found is not None else F.lit(None).cast("struct<rule:string,verdict:string>")


def spam_host(host: Column, words=SPAM_WORDS) -> Column:
    """Whether a word of the list stands in the host's name, between dots and hyphens."""
    return host.rlike("(^|[.-])(" + "|".join(words) + ")([.-]|$)")


def _share(bad: Column, labelled: Column) -> Column:
    """Share of bad labels with one label of either kind added."""
    return (bad + 1) / (labelled + 2)


def _apart(cb: Column, cl: Column, rb: Column, rl: Column) -> Column:
    """By how many standard deviations two smoothed shares differ."""
    one, two = _share(cb, cl), _share(rb, rl)
    return F.abs(one - two) / F.sqrt(one * (1 - one) / (cl + 2) + two * (1 - two) / (rl + 2))


def _every_salt(rows: DataFrame) -> DataFrame:
    return rows.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALT - 1))))


def template_tree(
    pages: DataFrame, depth: int = DEPTH, siblings: int = SIBLINGS, apart: float = APART, enough: int = ENOUGH
) -> tuple[DataFrame, DataFrame]:
    """Grow the tree over ``pages(page_id, host, path, bad, ...)``; ``bad`` is 1, 0 or null.

    Returns (assigned, templates): ``assigned`` is ``pages`` with a ``template``, and
    ``templates(host, template, n, labelled, bad)``. Segments with a digit are one branch. At
    every level pages are summed per (host, parent, segment); only decisions per parent, and
    per branch that departs from its parent's, are joined back, to pages dealt by a salt, so
    no host and no path lands in one task. Branches are decided one by one, without ties.
    """
    segments = F.filter(F.split("path", "/"), lambda s: s != "")
    t = pages.withColumn("seg", segments).withColumn("template", F.lit(""))
    t = t.withColumn("salt", F.pmod(F.xxhash64("page_id", "path"), F.lit(SALT)).cast("int"))
    for k in range(depth):
        here = F.get("seg", F.lit(k))
        t = t.withColumn("s", F.when(here.rlike("[0-9]"), F.lit("*")).otherwise(here))
        child = stage(
            t.where("s is not null")
            .groupBy("host", "template", "s")
            .agg(F.count("bad").alias("cl"), F.sum(F.coalesce("bad", F.lit(0))).alias("cb")),
            "branches",
        )
        parent = child.groupBy("host", "template").agg(
            F.count(F.lit(1)).alias("kinds"), F.sum("cl").alias("pl"), F.sum("cb").alias("pb")
        )
        # branches with labels enough, held against all their siblings
        told = child.where((F.col("cl") >= enough) & (F.col("s") != "*")).join(parent, ["host", "template"])
        rb, rl = F.col("pb") - F.col("cb"), F.col("pl") - F.col("cl")
        differs = (rl >= enough) & (_apart(F.col("cb"), F.col("cl"), rb, rl) > apart)
        alike = (rl >= enough) & ~differs
        many = F.col("kinds") > siblings
        own = told.select(
            "host", "template", "s", F.when(many & differs, F.col("s")).when(~many & alike, F.lit("+")).alias("own")
        ).where("own is not null")
        usual = parent.select("host", "template", (F.col("kinds") > siblings).alias("many"))
        t = t.join(_every_salt(usual), ["host", "template", "salt"], "left").join(
            _every_salt(own), ["host", "template", "s", "salt"], "left"
        )
        step = F.coalesce("own", F.when(F.col("many"), F.lit("*")).otherwise(F.col("s")))
        t = t.withColumn("template", F.when(F.col("s").isNull(), F.col("template")).otherwise(F.concat("template", F.lit("/"), step)))
        t = stage(t.drop("s", "many", "own"), "tree")
    sums = t.groupBy("host", "template").agg(
        F.count(F.lit(1)).alias("n"), F.count("bad").alias("labelled"), F.sum(F.coalesce("bad", F.lit(0))).alias("bad")
    )
    return t.drop("seg"), sums


def judge(
    pages: DataFrame, rules=RULES, label: str | None = None, weight: float = WEIGHT, reject: float = REJECT, words=SPAM_WORDS
) -> DataFrame:
    """``page_id, host, path, rule, verdict, template, purity``: one row per page.

    A rule decides where one fits. Otherwise the template does: its share of bad labels,
    drawn towards that of all labelled pages by ``weight`` pages, blocks from ``reject`` on if
    ``ENOUGH`` of its pages have labels. Null or odd urls have an empty host and path; repeated
    rows get a row each; an empty table gives none; other columns are not looked at.
    """
    label_of = F.col(label).cast("int") if label else F.lit(None).cast("int")
    rows = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"), label_of.alias("given"))
    rows = rows.withColumn("r", rule_of(F.col("host"), F.col("path"), rules))
    from_rule = F.when(F.col("r.verdict") == "block", 1).when(F.col("r.verdict") == "allow", 0)
    from_words = F.when(spam_host(F.col("host"), words), 1)
    rows = rows.withColumn("bad", F.coalesce("given", from_rule, from_words)).drop("given")
    assigned, templates = template_tree(rows)
    templates = stage(templates, "templates")
    prior = templates.agg((F.coalesce(F.sum("bad"), F.lit(0)) / F.greatest(F.sum("labelled"), F.lit(1))).alias("prior"))
    scored = templates.crossJoin(F.broadcast(prior)).select(  # one row
        "host",
        "template",
        "labelled",
        ((F.col("bad") + weight * F.col("prior")) / (F.col("labelled") + weight)).alias("purity"),
    )
    known = assigned.join(_every_salt(scored), ["host", "template", "salt"])
    learned = F.when((F.col("labelled") >= ENOUGH) & (F.col("purity") >= reject), "block").otherwise("allow")
    return known.select(
        "page_id",
        "host",
        "path",
        F.col("r.rule").alias("rule"),
        F.coalesce("r.verdict", learned).alias("verdict"),
        "template",
        F.round("purity", 6).alias("purity"),
    )


def digest(pages: DataFrame) -> DataFrame:
    """The contract's columns, and the template and purity behind the verdict."""
    return judge(pages)
