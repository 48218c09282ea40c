"""Texts and labelled records of the experiments, made from the given tables without chance."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from segmatch.functions.text import units, word_rows, words
from segmatch.plans import dictionary
from segmatch.sources.tables import table


def articles(spark: SparkSession, sf_dir: str, most: int | None = None) -> DataFrame:
    """(text_id, text) of all benchmark items, or of a workload of the ``most`` first."""
    items = table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("text_id"), "text")
    return items if most is None else items.orderBy("text_id").limit(most)


def citations(spark: SparkSession, sf_dir: str, most: int | None = None, tokens: int | None = None) -> DataFrame:
    """(text_id, text) of all conversation turns; or, as an experiment's workload, the ``most`` first, cut to ``tokens`` words."""
    key = (F.col("conv_id") * 100 + F.col("turn")).alias("text_id")
    said = words(F.col("text"))
    turns = table(spark, sf_dir, "conversations").select(key, F.array_join(said if tokens is None else F.slice(said, 1, tokens), " ").alias("text"))
    turns = turns.groupBy("text_id").agg(F.min("text").alias("text"))
    return turns if most is None else turns.orderBy("text_id").limit(most)


def article_words(spark: SparkSession, sf_dir: str, most: int | None = None) -> DataFrame:
    return word_rows(articles(spark, sf_dir, most))


def order_lines(spark: SparkSession, sf_dir: str, most: int | None = None) -> DataFrame:
    """(text_id, customer, nation, part, brand, supplier): one line of each order, or of the ``most`` first orders."""
    line = F.row_number().over(W.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"))
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    if most is not None:
        orders = F.broadcast(orders.orderBy("o_orderkey", "o_custkey").limit(most))
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice")
    lines = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).withColumn("line", line).where("line = 1")
    nation = table(spark, sf_dir, "nation").select("n_nationkey", "n_name")
    return (
        lines.join(table(spark, sf_dir, "customer").select("c_custkey", "c_name", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
        .join(F.broadcast(nation), F.col("c_nationkey") == F.col("n_nationkey"))
        .join(table(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
        .join(table(spark, sf_dir, "supplier").select("s_suppkey", "s_name"), F.col("l_suppkey") == F.col("s_suppkey"))
        .select(F.col("o_orderkey").cast("long").alias("text_id"), F.col("c_name").alias("customer"), F.col("n_name").alias("nation"), F.col("p_name").alias("part"), F.col("p_brand").alias("brand"), F.col("s_name").alias("supplier"))
    )


#: Fields of an order line in the order of its text, with their labels, and what stands before each.
ORDER_FIELDS = [("customer", "Customer", ""), ("nation", "Nation", ","), ("part", "Part", "."), ("supplier", "Supplier", ".")]


def field_spans(parts: list[tuple[Column, Column]]) -> Column:
    """Gold spans of (units array, label) parts that follow each other."""
    out, before = [], F.lit(0)
    for u, label in parts:
        out.append(F.struct((before + 1).cast("int").alias("t"), (before + F.size(u)).cast("int").alias("u"), label.alias("y")))
        before = before + F.size(u)
    return F.filter(F.array(*out), lambda s: s["u"] >= s["t"])


def labelled_orders(spark: SparkSession, sf_dir: str, most: int | None = None) -> DataFrame:
    """(text_id, text, segs): an order line as text, its fields as gold spans."""
    rows = order_lines(spark, sf_dir, most)
    parts: list[tuple[Column, Column]] = []
    for name, label, mark in ORDER_FIELDS:
        if mark:
            parts.append((F.array(F.lit(mark)), F.lit("other")))
        parts.append((units(F.col(name)), F.lit(label)))
    text = F.concat_ws(" ", *[x for name, _, mark in ORDER_FIELDS for x in ([F.lit(mark)] if mark else []) + [F.col(name)]])
    return rows.select("text_id", text.alias("text"), field_spans(parts).alias("segs"))


def order_indexes(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """The dictionaries of order lines."""
    return {
        "customer": dictionary.names(spark, sf_dir, "customer", "c_name"),
        "nation": dictionary.names(spark, sf_dir, "nation", "n_name"),
        "part": dictionary.names(spark, sf_dir, "part", "p_name"),
        "supplier": dictionary.names(spark, sf_dir, "supplier", "s_name"),
    }


def labelled_citations(spark: SparkSession, sf_dir: str, most: int = 500, flip: int = 0, marks: bool = True, dicts: dict[str, DataFrame] | None = None) -> DataFrame:
    """(text_id, text, segs): records of a title, an author and a venue in two orders, with a change of the title or author.

    Record k takes rid (k*7919, k*104729, k*31) modulo the dictionary's size; k + ``flip`` modulo 2 sets the order, k modulo
    5 the change: none, last title word dropped, first two swapped, a word put in, the author's first word an initial.
    Without ``marks``, no delimiters part the fields. ``dicts``: whole dictionaries (rid, toks) by name, where they are made already.
    """
    ks = spark.range(most).select(F.col("id").alias("k"))
    out = ks
    for name, build, factor in (("title", dictionary.titles, 7919), ("author", dictionary.authors, 104729), ("venue", dictionary.venues, 31)):
        d = (dicts or {}).get(name)
        d = build(spark, sf_dir) if d is None else d
        n = d.agg(F.count("*").alias("n"))
        picked = ks.crossJoin(F.broadcast(n)).select("k", (F.pmod(F.col("k") * factor, F.col("n")) + 1).alias("rid"))
        out = out.join(picked.join(d, "rid").select("k", F.col("toks").alias(name)), "k")
    t, a = F.col("title"), F.col("author")
    kind = F.pmod("k", F.lit(5))
    changed = (
        F.when(kind == 1, F.slice(t, 1, F.size(t) - 1))
        .when(kind == 2, F.concat(F.array(t[1], t[0]), F.slice(t, 3, 100)))
        .when(kind == 3, F.concat(F.slice(t, 1, 2), F.array(F.concat(F.lit("zz"), F.col("k").cast("string"))), F.slice(t, 3, 100)))
        .otherwise(t)
    )
    title = F.transform(changed, lambda x, i: F.when(i == 0, F.initcap(x)).otherwise(x))
    author = F.transform(F.when(kind == 4, F.concat(F.array(F.substring(a[0], 1, 1)), F.slice(a, 2, 100))).otherwise(a), lambda x: F.initcap(x))
    venue = F.col("venue")
    comma, dot = (F.array(F.lit(","))), (F.array(F.lit(".")))
    first = F.pmod(F.col("k") + flip, F.lit(2)) == 0
    label = lambda x, y: F.when(first, F.lit(x)).otherwise(F.lit(y))
    one, two = F.when(first, author).otherwise(title), F.when(first, title).otherwise(author)
    parts = [(one, label("Author", "Title")), (comma, F.lit("other")), (two, label("Title", "Author")), (dot, F.lit("other")), (venue, F.lit("Venue"))]
    parts = parts if marks else parts[::2]
    return out.select(F.col("k").alias("text_id"), F.array_join(F.concat(*[p for p, _ in parts]), " ").alias("text"), field_spans(parts).alias("segs"))


def page_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(text_id, text) of all web pages: their whole html without scripts, styles, tags and character references."""
    bare = F.col("html")
    for pattern in MARKUP:
        bare = F.regexp_replace(bare, pattern, " ")
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("text_id"), bare.alias("text"))


#: What ``page_texts`` takes out, in this order.
MARKUP = [r"(?s)<!--.*?-->", r"(?s)<script.*?</script>", r"(?s)<style.*?</style>", r"(?s)<[^>]*>", r"&#?[a-zA-Z0-9]+;"]
