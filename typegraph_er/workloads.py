"""Workloads derived from the given tables by functions of keys alone."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .functions.text import letter_words, normalise_name, words
from .model import TypedGraph, label_id


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def offers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Products seen by two sources: (rid, entity, source, title, manufacturer, price, description array)."""
    docs = table(spark, sf_dir, "documents").select("doc_id", letter_words(F.col("text")).alias("ws"))
    n = table(spark, sf_dir, "documents").agg(F.count(F.lit(1)).alias("n"))  # one row
    p = table(spark, sf_dir, "part").join(F.broadcast(n)).withColumn("doc_id", F.col("p_partkey") % F.col("n")).withColumn("off", F.expr("cast(p_partkey % 5 + 9 * (p_partkey div n) as int)"))
    p = p.join(docs, "doc_id")
    k = F.col("p_partkey")
    shorter = F.concat(F.substring("p_name", 1, 1), F.expr("substring(p_name, 3)"))
    title = (
        F.when(k % 4 == 0, F.concat_ws(" ", "p_name", "p_size"))
        .when(k % 4 == 1, F.concat_ws(" ", shorter, "p_type", "p_size"))
        .when(k % 4 == 2, F.concat_ws(" ", "p_size", "p_type", "p_name"))
        .otherwise(F.concat_ws(" ", "p_name", F.lit("new"), "p_type", "p_size"))
    )
    price = F.when(k % 7 == 0, F.lit(None)).when(k % 3 == 0, F.col("p_retailprice") * 0.95).otherwise(F.col("p_retailprice"))
    a = p.select((2 * k).alias("rid"), k.alias("entity"), F.lit("A").alias("source"), F.concat_ws(" ", "p_name", "p_type", "p_size").alias("title"), F.col("p_brand").alias("manufacturer"), F.col("p_retailprice").alias("price"), F.expr("slice(ws, 1 + off, 8)").alias("description"))
    b = p.where(k % 5 != 0).select((2 * k + 1).alias("rid"), k.alias("entity"), F.lit("B").alias("source"), title.alias("title"), F.when(k % 20 == 1, F.col("p_brand")).alias("manufacturer"), price.alias("price"), F.expr("slice(ws, 3 + off, 6)").alias("description"))
    return a.unionByName(b)


def offer_words(records: DataFrame) -> DataFrame:
    """(rid, word): distinct words of title, manufacturer and description."""
    every = F.concat(words(F.col("title")), F.coalesce(words(F.col("manufacturer")), F.array().cast("array<string>")), F.coalesce("description", F.array().cast("array<string>")))
    return records.select("rid", F.explode(F.array_distinct(every)).alias("word"))


def offers_graph(records: DataFrame) -> TypedGraph:
    from .operators.build import bipartite

    return bipartite(offer_words(records), "product", "rid", "word", "word")


def with_nulls(records: DataFrame, rate: int) -> DataFrame:
    """Price and manufacturer removed where key % 100 < rate."""
    gone = F.col("entity") % 100 < rate
    return records.withColumns({"price": F.when(~gone, F.col("price")), "manufacturer": F.when(~gone, F.col("manufacturer"))})


def vocabulary(spark: SparkSession, sf_dir: str, least: int = 5, top: int = 1500) -> DataFrame:
    """(rank, surname): the `top` words of documents by count, then word; ranks from 0."""
    w = table(spark, sf_dir, "documents").select(F.explode(letter_words(F.col("text"))).alias("surname")).where(F.length("surname") >= least)
    w = w.groupBy("surname").count().orderBy(F.desc("count"), "surname").limit(top)
    return w.select((F.row_number().over(W.orderBy(F.desc("count"), "surname")) - 1).alias("rank"), "surname")


def citations(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """(papers, refs): papers (cite, entity, c, title array), refs (ref, entity, cite, k, written, name)."""
    o = table(spark, sf_dir, "orders").where("o_orderkey % 20 = 0").select("o_orderkey")
    parts = table(spark, sf_dir, "lineitem").where("l_orderkey % 20 = 0").select(F.col("l_orderkey").alias("o_orderkey"), "l_partkey").distinct()
    docs = table(spark, sf_dir, "documents")
    n = docs.agg(F.count(F.lit(1)).alias("n"))
    cites = o.join(parts.select("o_orderkey").distinct(), "o_orderkey", "left_semi").withColumn("c", F.explode(F.expr("sequence(0, cast((o_orderkey div 20) % 3 as int))")))
    cites = cites.withColumn("cite", 4 * F.col("o_orderkey") + F.col("c"))
    text = docs.select("doc_id", F.expr("slice(array_remove(split(lower(text), '[^\\\\p{L}]+'), ''), 1, 8)").alias("ws"))
    t = cites.join(F.broadcast(n)).withColumn("doc_id", F.expr("(o_orderkey div 20) % n")).join(text, "doc_id")
    title = F.when(F.col("c") == 1, F.concat(F.slice("ws", 1, 2), F.slice("ws", 4, 5))).when((F.col("c") == 2), F.expr("slice(ws, 1, greatest(size(ws) - 2, 0))")).otherwise(F.col("ws"))
    papers = t.select("cite", F.col("o_orderkey").alias("entity"), "c", title.alias("title"))
    ranked = parts.withColumn("k", F.row_number().over(W.partitionBy("o_orderkey").orderBy("l_partkey")) - 1)
    names = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), F.substring_index("p_name", " ", 1).alias("given"))
    r = cites.join(ranked, "o_orderkey").join(names, "l_partkey").withColumn("rank", F.col("l_partkey") % 1500).join(F.broadcast(vocabulary(spark, sf_dir)), "rank")
    form = (F.col("k") + F.col("c")) % 4
    written = (
        F.when(form == 0, F.concat_ws(" ", "given", "surname"))
        .when(form == 1, F.concat(F.substring("given", 1, 1), F.lit(". "), F.col("surname")))
        .when(form == 2, F.concat_ws(", ", "surname", "given"))
        .otherwise(F.concat(F.substring("surname", 1, 2), F.expr("substring(surname, 4)")))
    )
    refs = r.select((F.col("cite") * 32 + F.col("k")).alias("ref"), F.col("l_partkey").alias("entity"), "cite", "k", written.alias("written"))
    return papers, refs.withColumn("name", normalise_name(F.col("written")))


def coauthors(refs: DataFrame) -> DataFrame:
    """(ref, names): the sorted other names on the same citation."""
    a, b = refs.select("cite", "ref"), refs.select("cite", F.col("ref").alias("other"), "name")
    return a.join(b, "cite").where("ref <> other").groupBy("ref").agg(F.sort_array(F.collect_set("name")).alias("names"))


def citations_graph(papers: DataFrame, refs: DataFrame) -> TypedGraph:
    """Four types: name, author, paper, word."""
    one = F.lit(1.0)
    word = papers.select("cite", F.explode("title").alias("word")).unionByName(refs.select("cite", F.explode(words(F.regexp_replace("written", "[.,]", ""))).alias("word"))).distinct()
    e = refs.select(F.lit("name").alias("t"), label_id(F.col("name")).alias("x"), F.lit("author").alias("u"), F.col("ref").alias("y"), one.alias("w"))
    e = e.unionByName(refs.select(F.lit("author").alias("t"), F.col("ref").alias("x"), F.lit("paper").alias("u"), F.col("cite").alias("y"), one.alias("w")))
    e = e.unionByName(word.select(F.lit("paper").alias("t"), F.col("cite").alias("x"), F.lit("word").alias("u"), label_id(F.col("word")).alias("y"), one.alias("w")))
    v = refs.select(F.lit("name").alias("vtype"), label_id(F.col("name")).alias("vid"), F.col("name").alias("label")).distinct()
    v = v.unionByName(refs.select(F.lit("author").alias("vtype"), F.col("ref").alias("vid"), F.col("written").alias("label")))
    v = v.unionByName(papers.select(F.lit("paper").alias("vtype"), F.col("cite").alias("vid"), F.concat_ws(" ", "title").alias("label")))
    v = v.unionByName(word.select(F.lit("word").alias("vtype"), label_id(F.col("word")).alias("vid"), F.col("word").alias("label")).distinct())
    return TypedGraph(("name", "author", "paper", "word"), v, e)


def sample(df: DataFrame, key: str, tenths: int) -> DataFrame:
    return df.where(F.col(key) % 10 < tenths)


def truth(records: DataFrame, t: str, key: str) -> DataFrame:
    return records.select(F.lit(t).alias("t"), F.col(key).alias("x"), "entity")
