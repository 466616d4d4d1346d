"""Negative evidence: bags of names that differ from one another, and rejection by category."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Fixed value: sentence pattern of an enumeration after a cue.
_CUE = r"([\w#][\w# ]*?),? {cue} ([\w#][^.;:\n]*)"


def _bag(df: DataFrame, source: str, clean: bool) -> DataFrame:
    """``bag_id, source, clean, node, key`` from ``bag_id, node``; blank names and bags of one are out."""
    rows = df.where("node is not null and node <> ''").select("bag_id", "node").distinct()
    many = rows.groupBy("bag_id").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("bag_id")
    return rows.join(many, "bag_id").select(
        F.concat(F.lit(source + ":"), F.col("bag_id").cast("string")).alias("bag_id"),
        F.lit(source).alias("source"),
        F.lit(clean).alias("clean"),
        "node",
        F.col("node").alias("key"),
    )


def reject_by_category(claims: DataFrame, member: DataFrame, catpair: DataFrame, mode: str = "any") -> DataFrame:
    """Claims whose ends have a matching category pair.

    ``member(cat_id, ent_id)`` covers both sides, ``catpair(c1, c2)`` the pairs above the
    threshold. With ``any`` one match saves a claim, with ``all`` every category of both
    ends must match some category of the other end.
    """
    ends = claims.select("x", "y").distinct()
    cx = member.select(F.col("ent_id").alias("x"), F.col("cat_id").alias("c1")).distinct()
    cy = member.select(F.col("ent_id").alias("y"), F.col("cat_id").alias("c2")).distinct()
    both = catpair.select("c1", "c2").union(catpair.select(F.col("c2"), F.col("c1"))).distinct()
    if mode == "any":
        good = ends.join(cx, "x").join(cy, "y").join(both, ["c1", "c2"], "left_semi").select("x", "y").distinct()
    elif mode == "all":
        every = ends.join(cx, "x").join(cy, "y")
        hit = every.join(both.withColumn("hit", F.lit(1)), ["c1", "c2"], "left").fillna(0, ["hit"])
        one = hit.groupBy("x", "y", "c1").agg(F.max("hit").alias("h")).groupBy("x", "y").agg(F.min("h").alias("hx"))
        two = hit.groupBy("x", "y", "c2").agg(F.max("hit").alias("h")).groupBy("x", "y").agg(F.min("h").alias("hy"))
        good = one.join(two, ["x", "y"]).where("hx = 1 and hy = 1").select("x", "y")
    else:
        raise ValueError("mode must be any or all")
    return claims.join(good, ["x", "y"], "left_semi").select(*claims.columns)


def curated_bags(member: DataFrame) -> DataFrame:
    """A curated category is a clean bag."""
    return _bag(member.where("side = 'curated'").select(F.col("cat_id").alias("bag_id"), F.col("ent_id").alias("node")), "curated", True)


def enumerations(df: DataFrame, id_col: str, text_col: str, cue: str = "such as") -> DataFrame:
    """``id, nth, head, items``: enumerations after a cue, split at commas and the last and/or."""
    pattern = F.lit(_CUE.format(cue=cue))
    found = F.arrays_zip(
        F.regexp_extract_all(text_col, pattern, F.lit(1)).alias("head"), F.regexp_extract_all(text_col, pattern, F.lit(2)).alias("tail")
    )
    rows = df.select(F.col(id_col).alias("id"), F.posexplode(found).alias("nth", "m"))
    items = F.transform(F.split("m.tail", r",\s*(?:and |or )?|\s+and\s+|\s+or\s+"), lambda x: F.lower(F.trim(x)))
    return rows.select("id", "nth", F.lower(F.trim("m.head")).alias("head"), F.array_distinct(F.filter(items, lambda x: x != "")).alias("items"))


def enumeration_bags(df: DataFrame, id_col: str, text_col: str, cue: str = "such as") -> DataFrame:
    """The items of one enumeration differ."""
    rows = enumerations(df, id_col, text_col, cue)
    return _bag(rows.select(F.concat_ws("/", F.col("id").cast("string"), F.col("nth").cast("string")).alias("bag_id"), F.explode("items").alias("node")), "enumeration", False)


def isa_from_sentences(df: DataFrame, id_col: str, text_col: str, cue: str = "such as") -> DataFrame:
    """``child, parent, t``: the same sentences read as category facts."""
    rows = enumerations(df, id_col, text_col, cue)
    return rows.select(F.explode("items").alias("child"), F.col("head").alias("parent")).groupBy("child", "parent").agg(F.count(F.lit(1)).alias("t"))


def run_bags(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """Runs "a, b and c" without a cue; three single words at least."""
    pattern = r"\w+(?:, \w+)+,? and \w+"
    rows = df.select(F.col(id_col).alias("id"), F.posexplode(F.regexp_extract_all(text_col, F.lit(pattern), F.lit(0))).alias("nth", "run"))
    items = F.transform(F.split("run", r",? and |, "), lambda x: F.lower(x))
    return _bag(rows.select(F.concat_ws("/", F.col("id").cast("string"), F.col("nth").cast("string")).alias("bag_id"), F.explode(items).alias("node")), "run", False)


def list_bags(pages: DataFrame, id_col: str, html_col: str, item_tag: str = "li", title_like: str | None = None) -> DataFrame:
    """The items of one list page, with their links stripped."""
    rows = pages.where(F.lower(F.regexp_extract(html_col, "(?is)<title>(.*?)</title>", 1)).like(title_like)) if title_like else pages
    items = F.regexp_extract_all(html_col, F.lit(rf"(?s)<{item_tag}>(.*?)</{item_tag}>"), F.lit(1))
    cells = F.transform(items, lambda x: F.lower(F.trim(F.regexp_replace(x, "<[^>]*>", ""))))
    return _bag(rows.select(F.col(id_col).alias("bag_id"), F.explode(cells).alias("node")), "list", False)


def table_cells(df: DataFrame, id_col: str, text_col: str, col_sep: str = r" \| ") -> DataFrame:
    """``id, row, col, cell`` of texts whose lines are rows and whose separators make columns."""
    rows = df.where(F.col(text_col).rlike(col_sep)).select(F.col(id_col).alias("id"), F.posexplode(F.split(text_col, "\n")).alias("row", "line"))
    cells = rows.where(F.col("line").rlike(col_sep)).select("id", "row", F.posexplode(F.split("line", col_sep)).alias("col", "cell"))
    return cells.select("id", "row", "col", F.lower(F.trim("cell")).alias("cell")).where("cell <> ''")


def table_bags(df: DataFrame, id_col: str, text_col: str, col_sep: str = r" \| ") -> DataFrame:
    """The entity column of a table: the text column with the largest share of distinct cells, the leftmost of equals."""
    cells = table_cells(df, id_col, text_col, col_sep)
    share = cells.groupBy("id", "col").agg(
        (F.countDistinct("cell") / F.count(F.lit(1))).alias("share"), F.count(F.lit(1)).alias("n"), F.avg(F.when(F.col("cell").rlike("[a-z]"), 1.0).otherwise(0.0)).alias("texty")
    )
    best = (
        share.where("texty >= 0.5")
        .withColumn("rank", F.row_number().over(Window.partitionBy("id").orderBy(F.round("share", 9).desc(), F.desc("n"), "col")))
        .where("rank = 1")
    )
    return _bag(cells.join(best.select("id", "col"), ["id", "col"]).select(F.col("id").alias("bag_id"), F.col("cell").alias("node")), "table", False)


def group_bags(df: DataFrame, group: str, item: str, source: str = "group") -> DataFrame:
    """Items listed together differ: authors of one paper, lines of one order."""
    return _bag(df.select(F.col(group).alias("bag_id"), F.col(item).alias("node")), source, False)


def conflict_bags(df: DataFrame, ent: str, key: str, attr: str) -> DataFrame:
    """Bags of two: entities that agree on ``key`` but differ in a single-valued ``attr``."""
    a = df.select(F.col(key).alias("k"), F.col(ent).alias("a"), F.col(attr).alias("va")).distinct()
    b = df.select(F.col(key).alias("k"), F.col(ent).alias("b"), F.col(attr).alias("vb")).distinct()
    pairs = a.join(b, "k").where("a < b and va <> vb").select("a", "b").distinct()
    named = pairs.withColumn("bag_id", F.concat_ws("~", "a", "b"))
    return _bag(named.select("bag_id", F.explode(F.array("a", "b")).alias("node")), "conflict", False)


def bag_quality(bags: DataFrame, edges: DataFrame, strong: float = 0.9) -> DataFrame:
    """``source, pairs, contradicted, quality``: share of a source's bag pairs that no strong edge contradicts.

    Pairs are counted from bag sizes; only edges are joined, never all pairs of a bag.
    """
    sizes = bags.groupBy("source", "bag_id").agg(F.countDistinct("key").alias("n"))
    pairs = sizes.groupBy("source").agg(F.sum(F.col("n") * (F.col("n") - 1) / 2).cast("long").alias("pairs"))
    held = edges.where(F.round("w", 9) >= strong).select("u", "v")
    left = bags.select("bag_id", "source", F.col("node").alias("u"), F.col("key").alias("ku"))
    right = bags.select("bag_id", F.col("node").alias("v"), F.col("key").alias("kv"))
    against = (
        held.join(left, "u").join(right, ["v", "bag_id"]).where("ku <> kv").groupBy("source").agg(F.count(F.lit(1)).alias("contradicted"))
    )
    return pairs.join(against, "source", "left").select(
        "source", "pairs", F.coalesce("contradicted", F.lit(0)).alias("contradicted"), (1 - F.coalesce("contradicted", F.lit(0)) / F.col("pairs")).alias("quality")
    )


def is_clean(bags: DataFrame, edges: DataFrame, min_w: float = 0.5) -> DataFrame:
    """Witnesses ``key1, key2, w`` against a set of bags: different keys tied by strong evidence. Clean if none."""
    names = bags.select("node", "key").distinct()
    u = names.select(F.col("node").alias("u"), F.col("key").alias("key1"))
    v = names.select(F.col("node").alias("v"), F.col("key").alias("key2"))
    return edges.where(F.round("w", 9) >= min_w).join(u, "u").join(v, "v").where("key1 <> key2").select("key1", "key2", "w")


def split_clean(bags: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(terminals, dirty): clean bags are one set of mutually distinct nodes, dirty ones stay apart."""
    terminals = bags.where("clean").select("node", "key").distinct()
    return terminals, bags.where("not clean")
