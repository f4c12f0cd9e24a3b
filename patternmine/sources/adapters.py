"""Relations of the workloads, made from the given tables.  All are sets."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patternmine.catalog import Catalog
from patternmine.functions import cents, words
from patternmine.sources.readers import load
from patternmine.sources.scratch import store


def basket_words(spark: SparkSession, sf_dir: str, lang: str | None = "en", least: int = 4) -> DataFrame:
    docs = load(spark, sf_dir, "documents")
    docs = docs.filter(F.col("lang") == lang) if lang else docs
    return docs.select(F.col("doc_id").alias("basket"), F.explode(words(F.col("text"), least)).alias("item"))


def basket_lines(spark: SparkSession, sf_dir: str, item: str = "l_suppkey") -> DataFrame:
    return load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("basket"), F.col(item).alias("item")).distinct()


def basket_brands(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = load(spark, sf_dir, "part").select("p_partkey", "p_brand")
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    return lines.join(part, F.col("l_partkey") == F.col("p_partkey")).select(F.col("l_orderkey").alias("basket"), F.col("p_brand").alias("item")).distinct()


def order_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("basket"), cents(F.col("o_totalprice")).alias("weight"))


def document_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents").select(F.col("doc_id").alias("basket"), F.col("n_chars").alias("weight"))


def _customer_lines(spark: SparkSession, sf_dir: str, flag: str | None = None) -> DataFrame:
    lines = load(spark, sf_dir, "lineitem")
    if flag:
        lines = lines.filter(F.col("l_returnflag") == flag)
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return lines.select("l_orderkey", "l_partkey", "l_suppkey").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))


def returns(spark: SparkSession, sf_dir: str, item: str, flag: str | None = "R") -> DataFrame:
    """(customer, item of a line) with the lines' flag; "p_brand" goes through the part."""
    lines = _customer_lines(spark, sf_dir, flag)
    if item == "p_brand":
        part = load(spark, sf_dir, "part").select("p_partkey", "p_brand")
        lines = lines.join(part, F.col("l_partkey") == F.col("p_partkey"))
    return lines.select("o_custkey", item)


def customers_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")


def supplier_nation(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "supplier").select("s_nationkey", "s_suppkey")


def nation_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = load(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey")
    return lines.join(supplier_nation(spark, sf_dir), F.col("l_suppkey") == F.col("s_suppkey")).select("s_nationkey", "l_partkey")


def titles(spark: SparkSession, sf_dir: str) -> DataFrame:
    title = F.regexp_extract("html", r"<title>([^<]*)</title>", 1)
    return load(spark, sf_dir, "pages").select(F.col("page_id").alias("doc"), F.explode(words(title, 2)).alias("word"))


def _anchors(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = F.regexp_extract_all("html", F.lit(r'<a href="([^"]*)">([^<]*)</a>'), F.lit(2))
    return load(spark, sf_dir, "pages").select("page_id", F.posexplode(found).alias("pos", "text"))


def anchors(spark: SparkSession, sf_dir: str) -> DataFrame:
    name = F.concat_ws("#", F.col("page_id").cast("string"), F.col("pos").cast("string"))
    return _anchors(spark, sf_dir).select(name.alias("anchor"), F.explode(words(F.col("text"), 2)).alias("word"))


def links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Anchors with a word, their page, and a stand-in target (paths resolve to no given page)."""
    name = F.concat_ws("#", F.col("page_id").cast("string"), F.col("pos").cast("string"))
    n = load(spark, sf_dir, "pages").agg(F.count(F.lit(1)).alias("n_pages"))
    spoken = _anchors(spark, sf_dir).filter(F.size(words(F.col("text"), 2)) > 0)
    return spoken.crossJoin(F.broadcast(n)).select(name.alias("anchor"), F.col("page_id").alias("src"), ((F.col("page_id") * 7 + F.col("pos") + 1) % F.col("n_pages")).alias("dst"))


def arcs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Parts on consecutive lines of one order, the first one returned."""
    lines = load(spark, sf_dir, "lineitem")
    a = lines.filter(F.col("l_returnflag") == "R").select("l_orderkey", (F.col("l_linenumber") + 1).alias("l_linenumber"), F.col("l_partkey").alias("src"))
    b = lines.select("l_orderkey", "l_linenumber", F.col("l_partkey").alias("dst"))
    return a.join(b, ["l_orderkey", "l_linenumber"]).filter(F.col("src") != F.col("dst")).select("src", "dst").distinct()


def basket_catalog(spark, baskets: DataFrame, weights: DataFrame | None = None, counted: bool = False) -> Catalog:
    """``baskets`` (basket, item) must be a set already; weights are keyed by basket.

    ``counted``: baskets may be large, so they are stored and pairs counted by blocks.
    """
    cat = Catalog(spark)
    cat.register("baskets", store(baskets) if counted else baskets, ["basket", "item"], key=["basket", "item"], counted=counted)
    if weights is not None:
        cat.register("importance", weights, ["basket", "weight"], key=["basket"])
    return cat


def dense_medical(spark: SparkSession, sf_dir: str) -> Catalog:
    """Customers as patients: returned suppliers, bought brands, nation, suppliers of the nation."""
    cat = Catalog(spark)
    cat.register("exhibits", returns(spark, sf_dir, "l_suppkey"))
    cat.register("treatments", returns(spark, sf_dir, "p_brand", None))
    cat.register("diagnoses", customers_nation(spark, sf_dir), key=["c_custkey"])
    cat.register("causes", supplier_nation(spark, sf_dir), key=["s_suppkey"])
    return cat


def word_medical(spark: SparkSession, sf_dir: str) -> Catalog:
    """Documents as patients: words, source, language, and each language's own lexicon."""
    docs = load(spark, sf_dir, "documents")
    cat = Catalog(spark)
    said = docs.select("doc_id", F.explode(words(F.col("text"))).alias("word"))
    cat.register("exhibits", said, key=["doc_id", "word"])
    cat.register("treatments", docs.select("doc_id", "source"), key=["doc_id"])
    cat.register("diagnoses", docs.select("doc_id", "lang"), key=["doc_id"])
    good = load(spark, sf_dir, "labels").filter(F.col("quality") == 1).select("doc_id")
    lexicon = docs.join(good, "doc_id", "left_semi").select("lang", F.explode(words(F.col("text"))).alias("word"))
    cat.register("causes", lexicon)
    return cat


def part_medical(spark: SparkSession, sf_dir: str) -> Catalog:
    """Customers as patients: returned parts, suppliers, nation, parts of the nation's suppliers."""
    cat = Catalog(spark)
    cat.register("exhibits", returns(spark, sf_dir, "l_partkey"))
    cat.register("treatments", returns(spark, sf_dir, "l_suppkey", None))
    cat.register("diagnoses", customers_nation(spark, sf_dir), key=["c_custkey"])
    cat.register("causes", nation_parts(spark, sf_dir))
    return cat


def several_diseases(spark: SparkSession, sf_dir: str) -> Catalog:
    """Patients with several diseases and a view that says which symptoms these explain."""
    from patternmine.model import branch, match, var

    cat = Catalog(spark)
    cat.register("exhibits", returns(spark, sf_dir, "l_suppkey"))
    cat.register("treatments", returns(spark, sf_dir, "p_brand", "R"))
    shipped = _customer_lines(spark, sf_dir, "A").join(supplier_nation(spark, sf_dir), F.col("l_suppkey") == F.col("s_suppkey"))
    cat.register("diseases", shipped.select("o_custkey", "s_nationkey"))
    cat.register("causes", supplier_nation(spark, sf_dir), key=["s_suppkey"])
    p, d, s = var("p d s")
    cat.define_view("explained", branch((p, s), [match("diseases", p, d), match("causes", d, s)]))
    return cat


def web(spark: SparkSession, sf_dir: str) -> Catalog:
    cat = Catalog(spark)
    cat.register("in_title", titles(spark, sf_dir), key=["doc", "word"])
    cat.register("in_anchor", anchors(spark, sf_dir), key=["anchor", "word"])
    cat.register("link", links(spark, sf_dir), key=["anchor"])
    return cat


def graph(spark: SparkSession, sf_dir: str) -> Catalog:
    cat = Catalog(spark)
    cat.register("arc", arcs(spark, sf_dir), key=["src", "dst"])
    return cat
