"""Record builders: every given table as records (record_id, items sorted and distinct, meta) or as edges (src, dst)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from colocate.session import ordered_parts, table

HREF = 'href="([^"]*)"'
HOST = "^[a-zA-Z]+://([^/?#]+)"


def word_id(word: Column) -> Column:
    """28-bit id: the first seven hexadecimal digits of the word's MD5."""
    return F.conv(F.substring(F.md5(word.cast("binary")), 1, 7), 16, 10).cast("long")


def as_set(items: Column) -> Column:
    return F.sort_array(F.array_distinct(items))


def doc_tokens(spark: SparkSession, sf_dir: str, stop_df: float | None = None) -> DataFrame:
    """Distinct lower-cased letter runs of each document; stop_df drops words in more than this share of documents."""
    docs = table(spark, sf_dir, "documents").filter("doc_id IS NOT NULL")
    words = F.array_distinct(F.regexp_extract_all(F.lower(F.coalesce("text", F.lit(""))), F.lit(r"(\p{L}+)"), F.lit(1)))
    records = docs.select(F.col("doc_id").alias("record_id"), as_set(F.transform(words, word_id)).alias("items"), F.struct("lang", "source").alias("meta"))
    if stop_df is None:
        return records
    n = records.count()
    stop = records.select(F.explode("items").alias("item")).groupBy("item").count().filter(F.col("count") > stop_df * n).select("item")
    # at most (mean items) / stop_df words can be that frequent
    words = F.broadcast(stop.agg(F.collect_list("item").alias("stop")))
    return records.crossJoin(words).select("record_id", F.array_except("items", "stop").alias("items"), "meta")


def baskets(pairs: DataFrame) -> DataFrame:
    """(record_id, item) rows to records."""
    return pairs.groupBy("record_id").agg(F.array_sort(F.collect_set("item")).alias("items"))


def order_baskets(spark, sf_dir) -> DataFrame:
    return baskets(table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("record_id"), F.col("l_partkey").alias("item")))


def customer_baskets(spark, sf_dir) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    return baskets(lines.join(orders, lines.l_orderkey == orders.o_orderkey).select(F.col("o_custkey").alias("record_id"), F.col("l_partkey").alias("item")))


def supplier_parts(spark, sf_dir) -> DataFrame:
    return baskets(table(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("record_id"), F.col("l_partkey").alias("item")))


def order_attrs(spark, sf_dir) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_returnflag")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority")
    parts = table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_type")
    rows = lines.join(orders, lines.l_orderkey == orders.o_orderkey).join(parts, lines.l_partkey == parts.p_partkey)
    words = F.explode(F.array("p_brand", "p_type", "o_orderpriority", "l_returnflag"))
    return baskets(rows.select(F.col("l_orderkey").alias("record_id"), words.alias("w")).select("record_id", word_id(F.col("w")).alias("item")))


def page_links(spark, sf_dir) -> DataFrame:
    pages = table(spark, sf_dir, "pages")
    links = F.regexp_extract_all(F.coalesce("html", F.lit("")), F.lit(HREF), F.lit(1))
    return pages.select(F.col("page_id").alias("record_id"), as_set(F.transform(links, word_id)).alias("items"), F.struct("url").alias("meta"))


def user_days(spark, sf_dir) -> DataFrame:
    """(user, day) records of distinct event types; record_id = user_id * 100000 + day number."""
    events = table(spark, sf_dir, "events")
    day = F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date")).cast("long")
    return baskets(events.select((F.col("user_id") * 100000 + day).alias("record_id"), word_id(F.col("event_type")).alias("item")))


def vectors(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("record_id"), F.col("embedding").alias("items"), F.struct("label").alias("meta"))


def _pairs_in_group(members: DataFrame, low: int, high: int) -> DataFrame:
    """Directed edges between the members (key, v) of keys with low..high members; the bound keeps the self-join linear."""
    sizes = members.groupBy("key").agg(F.count("*").alias("n")).filter(F.col("n").between(low, high)).select("key")
    kept = members.join(sizes, "key")
    other = kept.select("key", F.col("v").alias("dst"))
    return kept.join(other, "key").filter("v <> dst").select(F.col("v").alias("src"), "dst").distinct()


def line_graph(spark, sf_dir, shortest: int = 20, most: int = 50) -> DataFrame:
    """Edges between documents that share a trimmed line found in 2..most documents."""
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("v"), F.explode(F.split("text", "\n")).alias("line"))
    lines = docs.select("v", F.trim("line").alias("line")).filter(F.length("line") >= shortest)
    return _pairs_in_group(lines.select("v", F.xxhash64("line").alias("key")).distinct(), 2, most)


def page_graph(spark, sf_dir, most: int = 20) -> DataFrame:
    """Edges between pages that share (host, href), or an href found on at most ``most`` pages."""
    pages = table(spark, sf_dir, "pages")
    links = pages.select(F.col("page_id").alias("v"), F.regexp_extract("url", HOST, 1).alias("host"), F.explode(F.array_distinct(F.regexp_extract_all("html", F.lit(HREF), F.lit(1)))).alias("href"))
    by_host = _pairs_in_group(links.select("v", F.struct("host", "href").alias("key")), 2, 1 << 30)
    return by_host.unionByName(_pairs_in_group(links.select("v", F.col("href").alias("key")), 2, most)).distinct()


def part_graph(spark, sf_dir) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("key"), F.col("l_partkey").alias("v")).distinct()
    return _pairs_in_group(rows, 2, 1 << 20)


def adjacency(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """(src, dst) edges and nodes (record_id) to one record for each node, isolated ones too."""
    lists = edges.groupBy(F.col("src").alias("record_id")).agg(F.array_sort(F.collect_set("dst")).alias("items"))
    return nodes.select("record_id").join(lists, "record_id", "left").select("record_id", F.coalesce("items", F.array().cast("array<bigint>")).alias("items"))


def edges_of(records: DataFrame) -> DataFrame:
    return records.select(F.col("record_id").alias("src"), F.explode("items").alias("dst"))


def doc_nodes(spark, sf_dir) -> DataFrame:
    return table(spark, sf_dir, "documents").select(F.col("doc_id").alias("record_id"))


def order_graphs(spark, sf_dir) -> DataFrame:
    """One labelled graph for each order: nodes customer and parts, an edge customer -> part for each line, labelled by its number."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber")
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    rows = lines.join(orders, lines.l_orderkey == orders.o_orderkey)
    parts = rows.groupBy(F.col("l_orderkey").alias("record_id"), "o_custkey").agg(F.array_sort(F.collect_set("l_partkey")).alias("parts"), F.array_sort(F.collect_list(F.struct("l_linenumber", "l_partkey"))).alias("lines"))
    labels = F.concat(F.array("o_custkey"), "parts")
    edges = F.transform("lines", lambda x: F.struct(F.lit(0).cast("long").alias("src"), F.array_position("parts", x["l_partkey"]).alias("dst"), x["l_linenumber"].cast("long").alias("label")))
    return parts.select("record_id", labels.alias("labels"), edges.alias("edges"))


def conversation_trees(spark, sf_dir) -> DataFrame:
    """One tree for each conversation: its turns as a chain, labelled by the role's word id."""
    turns = table(spark, sf_dir, "conversations").groupBy(F.col("conv_id").alias("record_id")).agg(F.array_sort(F.collect_list(F.struct("turn", "role"))).alias("t"))
    edges = F.transform(F.slice("t", 2, F.size("t")), lambda x, k: F.struct(k.cast("long").alias("src"), (k + 1).cast("long").alias("dst"), x["turn"].cast("long").alias("label")))
    return turns.select("record_id", F.transform("t", lambda x: word_id(x["role"])).alias("labels"), edges.alias("edges"))


def encode_graph(labels: Column, edges: Column) -> Column:
    """Labels, -1, then source, destination and label of each edge, in one array."""
    return F.concat(labels, F.array(F.lit(-1).cast("long")), F.flatten(F.transform(edges, lambda e: F.array(e["src"], e["dst"], e["label"]))))


def decode_graph(flat: Column) -> tuple[Column, Column]:
    """(labels, edges) of an encoded graph."""
    cut = F.array_position(flat, F.lit(-1).cast("long"))
    labels = F.slice(flat, F.lit(1), (cut - 1).cast("int"))
    tail = F.slice(flat, (cut + 1).cast("int"), F.size(flat))
    n = (F.size(tail) / 3).cast("int")
    edges = F.when(n == 0, F.array().cast("array<struct<src:bigint,dst:bigint,label:bigint>>")).otherwise(
        F.transform(F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0))), lambda k: F.struct(F.get(tail, k * 3).alias("src"), F.get(tail, k * 3 + 1).alias("dst"), F.get(tail, k * 3 + 2).alias("label")))
    )
    return labels, edges


def is_tree(labels: Column, edges: Column) -> Column:
    """V-1 edges, and every node but one has exactly one parent."""
    children = F.transform(edges, lambda e: e["dst"])
    return (F.size(edges) == F.size(labels) - 1) & (F.size(F.array_distinct(children)) == F.size(edges))


def region_tree(spark, sf_dir) -> DataFrame:
    """(parent, child, level) of region -> nation -> customer -> order; ids are prefixed by level."""
    nation, customer, orders, region = (table(spark, sf_dir, t) for t in ("nation", "customer", "orders", "region"))
    name = lambda level, c: F.concat(F.lit(level), F.col(c).cast("string"))
    return (
        region.select(F.lit("root").alias("parent"), name("r", "r_regionkey").alias("child"), F.lit(1).alias("level"))
        .unionByName(nation.select(name("r", "n_regionkey").alias("parent"), name("n", "n_nationkey").alias("child"), F.lit(2).alias("level")))
        .unionByName(customer.select(name("n", "c_nationkey").alias("parent"), name("c", "c_custkey").alias("child"), F.lit(3).alias("level")))
        .unionByName(orders.select(name("c", "o_custkey").alias("parent"), name("o", "o_orderkey").alias("child"), F.lit(4).alias("level")))
    )


def chained_pages(spark, sf_dir) -> DataFrame:
    """A web graph of the given pages whose size is that of their links: each page leads to the next page, by id, that has the same href."""
    pages = table(spark, sf_dir, "pages")
    links = pages.select(F.col("page_id").alias("src"), F.explode(F.array_distinct(F.regexp_extract_all(F.coalesce("html", F.lit("")), F.lit(HREF), F.lit(1)))).alias("href"))
    following = links.select("src", F.lead("src").over(Window.partitionBy("href").orderBy("src")).alias("dst"))
    return adjacency(following.filter("dst IS NOT NULL"), pages.select(F.col("page_id").alias("record_id")))


def record_numbers(records: DataFrame) -> DataFrame:
    """Consecutive record_no from 0 in the order of record_id: counts of range partitions give each partition's first number."""
    ordered = ordered_parts(records, "record_id")
    counts = ordered.groupBy("part").agg(F.count("*").alias("n"))
    # one row for each partition
    starts = counts.withColumn("start", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("part", "start")
    inside = F.row_number().over(Window.partitionBy("part").orderBy("record_id"))
    return ordered.withColumn("inside", inside).join(F.broadcast(starts), "part").withColumn("record_no", (F.col("start") + F.col("inside") - 1).cast("long")).drop("part", "inside", "start")
