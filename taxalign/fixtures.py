"""The stand-in taxonomies, derived from the given tables by fixed expressions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from taxalign.session import load, unsent

#: Discount from which a link row points to the next part instead.
WRONG = 0.095


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``p_partkey, size, ent, brand, type, name, noun``, all lower case."""
    return unsent(load(spark, sf_dir, "part")).select(
        "p_partkey",
        F.col("p_size").alias("size"),
        F.lower(F.concat_ws(" ", "p_brand", "p_type", "p_name")).alias("ent"),
        F.lower("p_brand").alias("brand"),
        F.lower("p_type").alias("type"),
        F.lower("p_name").alias("name"),
        F.lower(F.substring_index("p_name", " ", -1)).alias("noun"),
    )


def curated_entity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Distinct curated entities ``ent, brand, type, name, noun``."""
    return parts(spark, sf_dir).drop("p_partkey", "size").distinct()


def mention_row(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every line item as a mention of its part in the surface form its line number chooses."""
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_suppkey", "l_partkey", "l_linenumber", "l_discount")
    rows = li.join(parts(spark, sf_dir), li.l_partkey == F.col("p_partkey"))
    v, ent = F.col("l_linenumber"), F.col("ent")
    size = F.char_length(ent)
    form = (
        F.when(v == 1, ent)
        .when(v == 2, F.concat_ws(" ", "type", "name", "brand"))
        .when(v == 3, F.concat_ws(" ", "name", F.lit("by"), "brand", "type"))
        .when(v == 4, F.concat_ws(" ", "brand", "name"))
        .when(v == 5, F.concat(F.substr(ent, F.lit(1), size - 2), F.substr(ent, size, F.lit(1))))
        .when(v == 6, F.concat(F.lit("sku "), F.substr(F.md5(ent), F.lit(1), F.lit(6))))
        .otherwise(F.concat(F.lit("the "), ent, F.lit(" line")))
    )
    return rows.select(
        "l_orderkey", "l_suppkey", "l_partkey", "ent", form.alias("form"), v.alias("v"), "l_discount", "brand", "type", "name", "noun"
    )


def gold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``mention, entity``: the truth, several entities for ambiguous forms."""
    return mention_row(spark, sf_dir).select(F.col("form").alias("mention"), F.col("ent").alias("entity")).distinct()


def link(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``form, ent, t``: link evidence with its wrong rows."""
    rows = mention_row(spark, sf_dir).where("v in (2, 3, 6)").select("form", "ent", "l_partkey", "l_discount")
    after = parts(spark, sf_dir).select((F.col("p_partkey") - 1).alias("l_partkey"), F.col("ent").alias("next"))
    target = F.when(F.col("l_discount") >= WRONG, F.coalesce("next", "ent")).otherwise(F.col("ent"))
    return rows.join(after, "l_partkey", "left").groupBy("form", target.alias("ent")).agg(F.count(F.lit(1)).alias("t"))


def disambiguation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``form, ent``: short forms with every entity of the same brand and name."""
    forms = mention_row(spark, sf_dir).where("v = 4").select("form", "brand", "name").distinct()
    return forms.join(curated_entity(spark, sf_dir).select("brand", "name", "ent"), ["brand", "name"]).select("form", "ent")


def mention_category(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``form, noun, brand``: the harvested categories of every form."""
    return mention_row(spark, sf_dir).select("form", "noun", "brand").distinct()


def leaf_member(spark: SparkSession, sf_dir: str, side: str) -> DataFrame:
    """``cat_id, ent_id``: the finest categories of a side, noun and brand together."""
    cat = F.concat_ws("/", "noun", "brand").alias("cat_id")
    if side == "curated":
        return curated_entity(spark, sf_dir).select(cat, F.col("ent").alias("ent_id"))
    return mention_category(spark, sf_dir).select(cat, F.col("form").alias("ent_id"))


def leaf_table(spark: SparkSession, sf_dir: str, side: str) -> DataFrame:
    """``cat_id, instance, attr``: tables of the finest categories; an instance says what its row is like."""
    cat = F.concat_ws("/", "noun", "brand").alias("cat_id")
    says = [F.concat_ws(" ", F.lit(k), F.col(k)) for k in ("type", "name", "noun", "brand")]
    if side == "curated":
        return curated_entity(spark, sf_dir).select(cat, F.col("ent").alias("instance"), F.explode(F.array(*says)).alias("attr"))
    rows = mention_row(spark, sf_dir).select(cat, F.concat_ws("/", "l_orderkey", "v", "l_suppkey", "l_partkey").alias("instance"), *["type", "name", "noun", "brand"])
    return rows.select("cat_id", "instance", F.explode(F.array(*says)).alias("attr"))


def redirect(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``form, ent``: misspelled names that lead to their entity, of lines with a discount of 5 percent or more."""
    return mention_row(spark, sf_dir).where("v = 5 and l_discount >= 0.05").select("form", "ent")


def sentence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``id, text``: sentences with the published patterns, rendered from lines of some quantity."""
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_quantity")
    rows = mention_row(spark, sf_dir).where("v in (3, 6)").withColumnRenamed("l_orderkey", "id")
    rows = rows.join(li, (F.col("id") == li.l_orderkey) & (F.col("v") == li.l_linenumber) & (li.l_quantity >= 25))
    nick = F.concat(F.col("ent"), F.lit(", whose nickname is "), F.col("form"), F.lit("."))
    known = F.concat(F.col("ent"), F.lit(", also known as "), F.col("form"), F.lit("."))
    return rows.select(F.concat_ws("/", "id", "v").alias("id"), F.when(F.col("v") == 6, nick).otherwise(known).alias("text"))


def listing_page(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``page_id, html``: a page titled as a list for every noun, and one without such a title for every brand."""
    ents = curated_entity(spark, sf_dir)
    page = lambda by, title: ents.groupBy(F.col(by).alias("page_id")).agg(
        F.concat(F.lit(f"<title>{title}"), F.first(by), F.lit("</title>"), F.array_join(F.transform(F.sort_array(F.collect_list("ent")), lambda x: F.concat(F.lit("<li>"), x, F.lit("</li>"))), "")).alias("html")
    )
    return page("noun", "List of ").unionByName(page("brand", "About "))


def catalog(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``id, text``: every supplier's sentence "items such as a, b and c" and its table of name, type and size."""
    parts_ = parts(spark, sf_dir)
    sold = load(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey").distinct()
    rows = sold.join(parts_, sold.l_partkey == F.col("p_partkey")).select("l_suppkey", "ent", "type", "size").distinct()
    table = F.array_join(F.sort_array(F.collect_list(F.concat_ws(" | ", "ent", "type", "size"))), "\n")
    names = F.sort_array(F.collect_set("ent"))
    every = F.concat_ws(" and ", F.array_join(F.slice(names, 1, F.greatest(F.size(names) - 1, F.lit(1))), ", "), F.when(F.size(names) > 1, F.element_at(names, -1)))
    return rows.groupBy(F.col("l_suppkey").alias("id")).agg(F.concat(F.lit("items such as "), every, F.lit("."), F.lit("\n"), table).alias("text"))


def member(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``side, cat_id, ent_id`` of both taxonomies."""
    ents = curated_entity(spark, sf_dir)
    rows = mention_row(spark, sf_dir)

    def cat(df: DataFrame, side: str, kind: str, value, who: str) -> DataFrame:
        return df.select(
            F.lit(side).alias("side"), F.concat(F.lit(kind + "/"), value).alias("cat_id"), F.col(who).alias("ent_id")
        )

    out = cat(ents, "curated", "type", F.col("type"), "ent")
    out = out.unionByName(cat(ents, "curated", "noun", F.col("noun"), "ent"))
    out = out.unionByName(cat(ents, "curated", "brand", F.col("brand"), "ent"))
    for kind, value in (("noun", F.col("noun")), ("name", F.col("name")), ("brand", F.col("brand")), ("supplier", F.col("l_suppkey").cast("string"))):
        out = out.unionByName(cat(rows, "harvested", kind, value, "form"))
    return out.distinct()


def isa(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``side, child_cat, parent_cat, p``: places as a tree, names under nouns, curated categories under a root."""
    nation, region = load(spark, sf_dir, "nation"), load(spark, sf_dir, "region")
    place = nation.join(region, nation.n_regionkey == region.r_regionkey).select(
        F.lit("curated").alias("side"), F.concat(F.lit("nation/"), "n_name").alias("child_cat"), F.concat(F.lit("region/"), "r_name").alias("parent_cat")
    )
    top = region.select(F.lit("curated").alias("side"), F.concat(F.lit("region/"), "r_name").alias("child_cat"), F.lit("root").alias("parent_cat"))
    ents = curated_entity(spark, sf_dir)
    names = ents.select(F.lit("harvested").alias("side"), F.concat(F.lit("name/"), "name").alias("child_cat"), F.concat(F.lit("noun/"), "noun").alias("parent_cat"))
    nouns = ents.select(F.lit("harvested").alias("side"), F.concat(F.lit("noun/"), "noun").alias("child_cat"), F.lit("root").alias("parent_cat"))
    return place.unionByName(top).unionByName(names).unionByName(nouns).distinct().withColumn("p", F.lit(1.0))
