"""Surrounding operators: scans, sinks, projections, joins, aggregations, windows, sorts, set operations and scalar functions."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from colocate.functions.hashing import jaccard, record_coin, record_coin_sql
from colocate.operators import policies
from colocate.plans import twins as S
from colocate.plans.methods import _held, _round_robin, joined
from colocate.plans.registry import query
from colocate.session import ensure_checkpoint_dir, table
from colocate.sources import flatrec
from colocate.sources import records as R

COLUMNS = {
    "region": "r_regionkey, r_name", "nation": "n_nationkey, n_name, n_regionkey", "customer": "c_custkey, c_mktsegment", "supplier": "s_suppkey, s_nationkey", "part": "p_partkey, p_brand", "orders": "o_orderkey, o_orderpriority",
    "lineitem": "l_orderkey, l_partkey", "events": "event_id, user_id, event_type", "documents": "doc_id, lang, source", "embeddings": "vec_id, label", "pages": "page_id, url", "benchmark": "item_id, text", "labels": "doc_id, quality, toxic", "conversations": "conv_id, turn, role",
}
for _t, _c in COLUMNS.items():
    query(f"scan_parquet_{_t}", f"SELECT {_c} FROM {_t}")(lambda spark, d, t=_t, c=_c: table(spark, d, t).selectExpr(*c.split(", ")))


def scratch(spark, name: str) -> str:
    """A fresh folder beside the checkpoints."""
    return f"{ensure_checkpoint_dir(spark)}/{name}-{uuid.uuid4().hex}"


# sources and sinks


@query("flatrec_roundtrip", f"WITH {S.LINKS} SELECT record_id, array_to_string(items, ',') AS items, url AS meta FROM tok JOIN pages ON page_id = record_id")
def _(spark, d):
    flatrec.register(spark)
    path = scratch(spark, "flatrec")
    R.page_links(spark, d).select("record_id", "items", F.col("meta.url").alias("meta")).write.format("flatrec").option("path", path).mode("append").save()
    return spark.read.format("flatrec").option("path", path).load().select("record_id", joined("items").alias("items"), "meta")


@query("flatrec_fixed", "SELECT vec_id AS record_id, len(embedding) AS n, round(embedding[1], 5) AS first, round(embedding[64], 5) AS last FROM embeddings")
def _(spark, d):
    flatrec.register(spark)
    path = scratch(spark, "flatrec")
    R.vectors(spark, d).select("record_id", "items", F.lit(None).cast("string").alias("meta")).write.format("flatrec").option("path", path).option("itemType", "float4").option("fixed", "true").mode("append").save()
    back = spark.read.format("flatrec").option("path", path).option("itemType", "float4").load()
    return back.select("record_id", F.size("items").cast("long").alias("n"), F.round(F.get("items", F.lit(0)), 5).alias("first"), F.round(F.get("items", F.lit(63)), 5).alias("last"))


@query("binaryfile_scan", "SELECT 5 AS files")
def _(spark, d):
    path = scratch(spark, "binary")
    table(spark, d, "region").repartition(5, "r_regionkey").select(F.col("r_name").alias("value"), "r_regionkey").write.partitionBy("r_regionkey").text(path)
    return spark.read.format("binaryFile").option("recursiveFileLookup", "true").option("pathGlobFilter", "*.txt").load(path).filter("length > 0").agg(F.count("*").alias("files"))


@query("meta_xml", "SELECT page_id AS record_id, url FROM pages")
def _(spark, d):
    path = scratch(spark, "xml")
    table(spark, d, "pages").select(F.col("page_id").alias("record_id"), "url").write.format("xml").option("rowTag", "record").save(path)
    return spark.read.format("xml").option("rowTag", "record").schema("record_id bigint, url string").load(path)


@query("machine_partitioned_sink", f"WITH {S.TOK}, {S.round_robin(8)} SELECT record_id, machine_id FROM plc WHERE machine_id = 3")
def _(spark, d):
    path, records = scratch(spark, "machines"), R.doc_tokens(spark, d)
    policies.materialize(_round_robin(records), records, path, 8)
    return spark.read.parquet(path).filter("machine_id = 3").select("record_id", "machine_id")


for _f in ("csv", "json", "orc"):

    @query(f"sink_{_f}", "SELECT c_custkey, c_name, c_mktsegment FROM customer")
    def _(spark, d, f=_f):
        path, rows = scratch(spark, f), table(spark, d, "customer").select("c_custkey", "c_name", "c_mktsegment")
        rows.write.format(f).save(path)
        return spark.read.format(f).schema(rows.schema).load(path)


# projections and filters

_TWO = f"WITH {S.TOK}, {S.sig(2)}"
query("project_signature", f"{_TWO} SELECT record_id, h1 FROM sig")(lambda spark, d: _minhash(2).sign(R.doc_tokens(spark, d)).select("record_id", "h1"))


def _minhash(k):
    from colocate.functions.hashing import MinHash

    return MinHash(k)


query("filter_nonempty", f"WITH {S.LINKS} SELECT record_id FROM tok WHERE len(items) > 0")(lambda spark, d: R.page_links(spark, d).filter(F.size("items") > 0).select("record_id"))
query("filter_item_contains", f"WITH {S.ORDERS} SELECT record_id FROM tok WHERE list_contains(items, 5)")(lambda spark, d: R.order_baskets(spark, d).filter(F.array_contains("items", 5)).select("record_id"))
query("filter_between_dates", "SELECT l_orderkey, l_linenumber FROM lineitem WHERE l_shipdate >= TIMESTAMP '1995-01-01' AND l_shipdate < TIMESTAMP '1995-03-01'")(
    lambda spark, d: table(spark, d, "lineitem").filter("l_shipdate >= timestamp'1995-01-01' AND l_shipdate < timestamp'1995-03-01'").select("l_orderkey", "l_linenumber")
)
query("filter_in_like_rlike", "SELECT page_id FROM pages WHERE url LIKE 'https%' AND regexp_matches(url, 'example\\.(com|net)') AND page_id % 3 IN (0, 1)")(
    lambda spark, d: table(spark, d, "pages").filter(F.col("url").like("https%") & F.col("url").rlike(r"example\.(com|net)") & (F.col("page_id") % 3).isin(0, 1)).select("page_id")
)
query("case_when_skew_class", f"WITH {S.TOK} SELECT record_id, CASE WHEN len(items) > 800 THEN 'long' WHEN len(items) > 100 THEN 'mid' ELSE 'short' END AS class FROM tok")(
    lambda spark, d: R.doc_tokens(spark, d).select("record_id", F.when(F.size("items") > 800, "long").when(F.size("items") > 100, "mid").otherwise("short").alias("class"))
)
query("null_handling", "SELECT d.doc_id, coalesce(quality, -1) AS quality, quality IS NOT DISTINCT FROM NULL AS missing, nullif(lang, 'en') AS lang FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")(
    lambda spark, d: table(spark, d, "documents")
    .select("doc_id", "lang")
    .join(table(spark, d, "labels"), "doc_id", "left")
    .select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.col("quality").eqNullSafe(F.lit(None)).alias("missing"), F.nullif(F.col("lang"), F.lit("en")).alias("lang"))
)
query("struct_projection", "SELECT doc_id AS record_id, lang, source FROM documents")(lambda spark, d: R.doc_tokens(spark, d).select("record_id", "meta.*"))

# joins

_EP = f"WITH {S.LINE_EDGES}, tok AS (SELECT doc_id AS record_id FROM documents), {S.round_robin(8)} SELECT src, dst, machine_id FROM edges JOIN plc ON record_id = src"


def _edges_and_places(spark, d):
    return R.line_graph(spark, d), _round_robin(R.doc_nodes(spark, d)).withColumnRenamed("record_id", "src")


for _kind in ("broadcast", "merge", "shuffle_hash"):

    @query({"broadcast": "join_broadcast_hash", "merge": "join_sort_merge", "shuffle_hash": "join_shuffle_hash"}[_kind], _EP)
    def _(spark, d, kind=_kind):
        edges, placed = _edges_and_places(spark, d)
        return edges.join(placed.hint(kind), "src").select("src", "dst", "machine_id")


for _how, _sql in (("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):

    @query(f"join_{_how}", f"SELECT coalesce(d.doc_id, l.doc_id) AS doc_id, lang, toxic FROM (SELECT doc_id, lang FROM documents) d {_sql} JOIN (SELECT doc_id, toxic FROM labels) l ON d.doc_id = l.doc_id")
    def _(spark, d, how=_how):
        docs = table(spark, d, "documents").select("doc_id", "lang")
        return docs.join(table(spark, d, "labels").select("doc_id", "toxic"), "doc_id", how)


query("join_left_semi", "SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE toxic = 1)")(lambda spark, d: table(spark, d, "documents").select("doc_id").join(table(spark, d, "labels").filter("toxic = 1"), "doc_id", "left_semi"))
query("join_left_anti", "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")(lambda spark, d: table(spark, d, "documents").select("doc_id").join(table(spark, d, "labels"), "doc_id", "left_anti"))
_SIZES = "g AS (SELECT l_suppkey AS s, count(*) AS n FROM lineitem GROUP BY 1)"


def _supplier_sizes(spark, d):
    return table(spark, d, "lineitem").groupBy(F.col("l_suppkey").alias("s")).agg(F.count("*").alias("n"))


@query("join_theta_nested_loop", f"WITH {_SIZES} SELECT a.s AS a, b.s AS b FROM g a JOIN g b ON a.s < b.s AND abs(a.n - b.n) <= 2")
def _(spark, d):
    g = _supplier_sizes(spark, d)
    a, b = g.select(F.col("s").alias("a"), F.col("n").alias("an")), g.select(F.col("s").alias("b"), F.col("n").alias("bn"))
    return a.join(b, (F.col("a") < F.col("b")) & (F.abs(F.col("an") - F.col("bn")) <= 2)).select("a", "b")


@query("join_range", "WITH r AS (SELECT n_nationkey AS m, n_nationkey * 60 AS lo, n_nationkey * 60 + 59 AS hi FROM nation) SELECT c_custkey, m FROM customer JOIN r ON c_custkey BETWEEN lo AND hi")
def _(spark, d):
    r = table(spark, d, "nation").select(F.col("n_nationkey").alias("m"), (F.col("n_nationkey") * 60).alias("lo"), (F.col("n_nationkey") * 60 + 59).alias("hi"))
    return table(spark, d, "customer").join(F.broadcast(r), F.col("c_custkey").between(F.col("lo"), F.col("hi"))).select("c_custkey", "m")


_SPAN = "s AS (SELECT l_suppkey AS s, min(l_shipdate) AS lo, min(l_shipdate) + INTERVAL 20 DAY AS hi FROM lineitem GROUP BY 1)"


@query("join_interval", f"WITH {_SPAN} SELECT a.s AS a, b.s AS b FROM s a JOIN s b ON a.s < b.s AND a.lo <= b.hi AND b.lo <= a.hi")
def _(spark, d):
    s = table(spark, d, "lineitem").groupBy(F.col("l_suppkey").alias("s")).agg(F.min("l_shipdate").alias("lo")).withColumn("hi", F.col("lo") + F.expr("INTERVAL 20 DAYS"))
    a, b = s.select(F.col("s").alias("a"), F.col("lo").alias("alo"), F.col("hi").alias("ahi")), s.select(F.col("s").alias("b"), F.col("lo").alias("blo"), F.col("hi").alias("bhi"))
    return a.join(b, (F.col("a") < F.col("b")) & (F.col("alo") <= F.col("bhi")) & (F.col("blo") <= F.col("ahi"))).select("a", "b")


@query(
    "join_asof",
    "WITH p AS (SELECT user_id, ts, max(value) AS v FROM events WHERE event_type = (SELECT min(event_type) FROM events) GROUP BY 1, 2) SELECT e.event_id, p.v AS last_value FROM events e ASOF LEFT JOIN p ON e.user_id = p.user_id AND e.ts >= p.ts",
)
def _(spark, d):
    """Latest earlier state of the same user: one shuffle by user, then a running last over both kinds of rows."""
    events = table(spark, d, "events")
    first = events.agg(F.min("event_type").alias("t"))
    states = events.join(F.broadcast(first), F.col("event_type") == F.col("t")).groupBy("user_id", "ts").agg(F.max("value").alias("v"))
    rows = events.select("user_id", "ts", "event_id", F.lit(None).cast("double").alias("v"), F.lit(1).alias("k")).unionByName(states.select("user_id", "ts", F.lit(None).cast("long").alias("event_id"), "v", F.lit(0).alias("k")))
    w = Window.partitionBy("user_id").orderBy("ts", "k").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("last_value", F.last("v", ignorenulls=True).over(w)).filter("k = 1").select("event_id", "last_value")


query("join_self_inverted", f"WITH {S.LINKS}, i AS (SELECT record_id, unnest(items) AS item FROM tok) SELECT a.record_id AS a, b.record_id AS b, count(*) AS common FROM i a JOIN i b USING (item) WHERE a.record_id < b.record_id GROUP BY 1, 2")(
    lambda spark, d: _inverted(R.page_links(spark, d))
)


def _inverted(records):
    i = R.edges_of(records)
    return i.select(F.col("src").alias("a"), "dst").join(i.select(F.col("src").alias("b"), "dst"), "dst").filter("a < b").groupBy("a", "b").agg(F.count("*").alias("common"))


query("join_cross", "SELECT r_regionkey, m FROM region, range(8) t(m)")(lambda spark, d: table(spark, d, "region").select("r_regionkey").crossJoin(spark.range(8).select(F.col("id").alias("m"))))


@query("join_lateral", "SELECT n_nationkey, c_custkey FROM nation, LATERAL (SELECT c_custkey FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) t")
def _(spark, d):
    nation, customer = table(spark, d, "nation"), table(spark, d, "customer")
    top = customer.where(F.col("c_nationkey") == F.col("n_nationkey").outer()).orderBy(F.desc("c_acctbal"), "c_custkey").limit(2).select("c_custkey")
    return nation.lateralJoin(top).select("n_nationkey", "c_custkey")


@query(
    "join_star",
    "SELECT r_name, p_brand, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2",
)
def _(spark, d):
    t = lambda name: table(spark, d, name)
    rows = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    rows = rows.join(t("region"), F.col("n_regionkey") == F.col("r_regionkey")).join(t("part"), F.col("l_partkey") == F.col("p_partkey")).join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey"))
    return rows.groupBy("r_name", "p_brand").agg(F.count("*").alias("n"))


@query("join_skew_salted", f"WITH {S.TOK}, i AS (SELECT record_id, unnest(items) AS item FROM tok), h AS (SELECT item, count(*) AS df FROM i GROUP BY item) SELECT record_id, CAST(sum(df) AS BIGINT) AS df_sum FROM i JOIN h USING (item) GROUP BY 1")
def _(spark, d, salts: int = 8):
    """Popular items are spread over salts on the large side and repeated on the small one."""
    i = R.edges_of(R.doc_tokens(spark, d)).select(F.col("src").alias("record_id"), F.col("dst").alias("item"))
    h = i.groupBy("item").agg(F.count("*").alias("df"))
    salted = i.withColumn("salt", (record_coin(F.col("record_id")) % salts).cast("int"))
    spread = h.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return salted.join(spread, ["item", "salt"]).groupBy("record_id").agg(F.sum("df").alias("df_sum"))


# aggregations

_I = f"WITH {S.TOK}, i AS (SELECT record_id, unnest(items) AS item FROM tok)"


def _items(spark, d):
    return R.edges_of(R.doc_tokens(spark, d)).select(F.col("src").alias("record_id"), F.col("dst").alias("item"))


query("agg_item_histogram", f"{_I} SELECT item, count(*) AS n FROM i GROUP BY item")(lambda spark, d: _items(spark, d).groupBy("item").agg(F.count("*").alias("n")))
query("agg_partial_final", f"{_I} SELECT item, count(*) AS n FROM i GROUP BY item")(
    lambda spark, d: _items(spark, d).withColumn("salt", F.col("record_id") % 4).groupBy("item", "salt").agg(F.count("*").alias("p")).groupBy("item").agg(F.sum("p").alias("n"))
)
query("agg_distinct_items", f"{_I} SELECT count(DISTINCT item) AS n FROM i")(lambda spark, d: _items(spark, d).agg(F.countDistinct("item").alias("n")))
query("agg_approx_distinct")(lambda spark, d: _items(spark, d).agg(F.approx_count_distinct("item", 0.02).alias("n")))
query("agg_hll_per_machine")(lambda spark, d: _held(spark, d).groupBy("machine_id").agg(F.hll_sketch_agg("item").alias("s")).agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("n")))
query("agg_grouping_sets", "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang, source), (lang), ())")(
    lambda spark, d: table(spark, d, "documents").groupingSets([[F.col("lang"), F.col("source")], [F.col("lang")], []], F.col("lang"), F.col("source")).agg(F.count("*").alias("n"))
)
query("agg_cube", "SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)")(lambda spark, d: table(spark, d, "documents").cube("lang", "source").agg(F.count("*").alias("n")))
query("agg_rollup_prefix", f"WITH {S.TOK}, {S.sig(2)} SELECT h1, h2, count(*) AS n FROM sig GROUP BY ROLLUP (h1, h2)")(lambda spark, d: _minhash(2).sign(R.doc_tokens(spark, d)).rollup("h1", "h2").agg(F.count("*").alias("n")))
query(
    "agg_pivot_load",
    f"WITH {S.TOK}, {S.round_robin(8)}, {S.serial(8, name='ser')} SELECT machine_id, CAST(sum(n) FILTER (p = 'round_robin') AS BIGINT) AS round_robin, CAST(sum(n) FILTER (p = 'serial') AS BIGINT) AS serial FROM (SELECT 'round_robin' AS p, machine_id, len(items) AS n FROM plc JOIN tok USING (record_id) UNION ALL SELECT 'serial', machine_id, len(items) FROM ser JOIN tok USING (record_id)) GROUP BY 1",
)(
    lambda spark, d: _round_robin(R.doc_tokens(spark, d))
    .withColumn("p", F.lit("round_robin"))
    .unionByName(policies.place_serial(R.doc_tokens(spark, d), 8).withColumn("p", F.lit("serial")))
    .join(R.doc_tokens(spark, d).select("record_id", F.size("items").cast("long").alias("n")), "record_id")
    .groupBy("machine_id")
    .pivot("p", ["round_robin", "serial"])
    .agg(F.sum("n"))
)
query("agg_collect_set", "SELECT source, array_to_string(list_sort(list(DISTINCT lang)), ',') AS langs FROM documents GROUP BY source")(lambda spark, d: table(spark, d, "documents").groupBy("source").agg(F.array_join(F.array_sort(F.collect_set("lang")), ",").alias("langs")))
query("agg_percentile_group_size", f"WITH {S.TOK} SELECT quantile_cont(len(items), 0.5) AS p50, quantile_cont(len(items), 0.9) AS p90 FROM tok")(
    lambda spark, d: R.doc_tokens(spark, d).agg(F.percentile(F.size("items"), F.lit(0.5)).alias("p50"), F.percentile(F.size("items"), F.lit(0.9)).alias("p90"))
)
query("agg_percentile_approx")(lambda spark, d: R.doc_tokens(spark, d).agg(F.percentile_approx(F.size("items"), 0.5).alias("p50")))
query("agg_max_by", "SELECT l_suppkey, arg_max(l_partkey, l_quantity * 1000000000 + l_orderkey * 10 + l_linenumber) AS part FROM lineitem GROUP BY 1")(
    lambda spark, d: table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.max_by("l_partkey", F.struct("l_quantity", "l_orderkey", "l_linenumber")).alias("part"))
)
query("agg_stddev_load", f"WITH {S.TOK} SELECT round(stddev_samp(len(items)), 6) AS sd, round(var_pop(len(items)), 4) AS v FROM tok")(lambda spark, d: R.doc_tokens(spark, d).agg(F.round(F.stddev_samp(F.size("items")), 6).alias("sd"), F.round(F.var_pop(F.size("items")), 4).alias("v")))
query("agg_filter_clause", "SELECT source, count(*) FILTER (lang = 'en') AS en, count(*) AS n FROM documents GROUP BY source")(lambda spark, d: table(spark, d, "documents").groupBy("source").agg(F.count(F.when(F.col("lang") == "en", 1)).alias("en"), F.count("*").alias("n")))
query("agg_having_frequent", f"{_I} SELECT item, count(*) AS n FROM i GROUP BY item HAVING count(*) >= 300")(lambda spark, d: _items(spark, d).groupBy("item").agg(F.count("*").alias("n")).filter("n >= 300"))
query("agg_mode", "SELECT c_nationkey, count(*) AS n FROM customer GROUP BY 1 ORDER BY n DESC, c_nationkey LIMIT 1")(
    lambda spark, d: table(spark, d, "customer").groupBy("c_nationkey").agg(F.count("*").alias("n")).agg(F.max(F.struct("n", -F.col("c_nationkey"))).alias("m")).select((-F.col("m.col2")).alias("c_nationkey"), "m.n")
)
query("agg_bool_and", "SELECT bool_and(n_chars >= 0) AS ok, bool_or(lang = 'fr') AS fr FROM documents")(lambda spark, d: table(spark, d, "documents").agg(F.bool_and(F.col("n_chars") >= 0).alias("ok"), F.bool_or(F.col("lang") == "fr").alias("fr")))
query("agg_bit_xor_checksum", f"SELECT bit_xor({record_coin_sql('doc_id')}) AS checksum FROM documents")(lambda spark, d: table(spark, d, "documents").agg(F.bit_xor(record_coin(F.col("doc_id"))).alias("checksum")))

# windows

query("win_row_number_topk", "SELECT l_suppkey, l_orderkey, l_linenumber FROM (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber) AS n FROM lineitem) WHERE n <= 3")(
    lambda spark, d: table(spark, d, "lineitem").withColumn("n", F.row_number().over(Window.partitionBy("l_suppkey").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber"))).filter("n <= 3").select("l_suppkey", "l_orderkey", "l_linenumber")
)


def _over(name, sql, fn, keys="PARTITION BY c_nationkey ORDER BY c_mktsegment"):
    def run(spark, d):
        w = Window.partitionBy("c_nationkey").orderBy(*(["c_mktsegment"] if "c_custkey" not in keys else ["c_acctbal", "c_custkey"]))
        return table(spark, d, "customer").select("c_custkey", *[c.alias(a) for a, c in fn(w).items()])

    query(name, f"SELECT c_custkey, {sql} FROM customer WINDOW w AS ({keys})")(run)


_BY_BALANCE = "PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey"
_over("win_rank_dense_rank", "rank() OVER w AS r, dense_rank() OVER w AS dr", lambda w: {"r": F.rank().over(w), "dr": F.dense_rank().over(w)})
_over("win_ntile", "ntile(4) OVER w AS q", lambda w: {"q": F.ntile(4).over(w)}, _BY_BALANCE)
_over("win_lag_lead_block_edges", "lag(c_acctbal) OVER w AS before, lead(c_acctbal, 2) OVER w AS after", lambda w: {"before": F.lag("c_acctbal").over(w), "after": F.lead("c_acctbal", 2).over(w)}, _BY_BALANCE)
_over("win_percent_rank_cume_dist", "round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c", lambda w: {"p": F.round(F.percent_rank().over(w), 6), "c": F.round(F.cume_dist().over(w), 6)})
_over("win_first_last_value", "first_value(c_custkey) OVER w AS f, last_value(c_custkey) OVER w AS l", lambda w: {"f": F.first("c_custkey").over(w), "l": F.last("c_custkey").over(w)}, _BY_BALANCE)
query("win_running_sum_bytes", "SELECT doc_id, CAST(sum(n_chars) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS BIGINT) AS total FROM documents")(
    lambda spark, d: table(spark, d, "documents").select("doc_id", F.sum("n_chars").over(Window.partitionBy("source").orderBy("doc_id").rowsBetween(Window.unboundedPreceding, 0)).alias("total"))
)
query("win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n FROM events")(
    lambda spark, d: table(spark, d, "events").select("event_id", F.count("*").over(Window.partitionBy("user_id").orderBy(F.col("ts").cast("timestamp").cast("double")).rangeBetween(-86400, 0)).alias("n"))
)
query("win_count_prefix", f"WITH {S.TOK}, {S.sig(2)} SELECT record_id, count(*) OVER (PARTITION BY h1) AS n1, count(*) OVER (PARTITION BY h1, h2) AS n2 FROM sig")(
    lambda spark, d: _minhash(2).sign(R.doc_tokens(spark, d)).select("record_id", F.count("*").over(Window.partitionBy("h1")).alias("n1"), F.count("*").over(Window.partitionBy("h1", "h2")).alias("n2"))
)
query(
    "win_islands",
    "SELECT source, min(doc_id) AS first_id, max(doc_id) AS last_id FROM (SELECT doc_id, source, lang, row_number() OVER (PARTITION BY source ORDER BY doc_id) - row_number() OVER (PARTITION BY source, lang ORDER BY doc_id) AS g FROM documents) GROUP BY source, lang, g",
)(
    lambda spark, d: table(spark, d, "documents")
    .withColumn("g", F.row_number().over(Window.partitionBy("source").orderBy("doc_id")) - F.row_number().over(Window.partitionBy("source", "lang").orderBy("doc_id")))
    .groupBy("source", "lang", "g")
    .agg(F.min("doc_id").alias("first_id"), F.max("doc_id").alias("last_id"))
    .select("source", "first_id", "last_id")
)
query("win_moving_avg_load", "SELECT doc_id, round(avg(n_chars) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 6) AS a FROM documents")(
    lambda spark, d: table(spark, d, "documents").select("doc_id", F.round(F.avg("n_chars").over(Window.partitionBy("source").orderBy("doc_id").rowsBetween(-2, 2)), 6).alias("a"))
)

# sorts, limits, samples

query("sort_lexicographic_matrix", f"WITH {S.TOK}, {S.sig(2)} SELECT record_id, h1, h2 FROM sig ORDER BY h1, h2, record_id")(lambda spark, d: _minhash(2).sign(R.doc_tokens(spark, d)).select("record_id", "h1", "h2").orderBy("h1", "h2", "record_id"))
query("sort_nulls_first_last", "SELECT doc_id, toxic FROM documents LEFT JOIN labels USING (doc_id) ORDER BY toxic DESC NULLS LAST, doc_id LIMIT 50")(
    lambda spark, d: table(spark, d, "documents").select("doc_id").join(table(spark, d, "labels").select("doc_id", "toxic"), "doc_id", "left").orderBy(F.desc_nulls_last("toxic"), "doc_id").limit(50)
)
query("topk_items", f"{_I} SELECT item, count(*) AS n FROM i GROUP BY item ORDER BY n DESC, item LIMIT 20")(lambda spark, d: _items(spark, d).groupBy("item").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "item").limit(20))
query("topk_per_group", "SELECT source, doc_id FROM (SELECT source, doc_id, row_number() OVER (PARTITION BY source ORDER BY n_chars DESC, doc_id) AS n FROM documents) WHERE n <= 2")(
    lambda spark, d: table(spark, d, "documents").withColumn("n", F.row_number().over(Window.partitionBy("source").orderBy(F.desc("n_chars"), "doc_id"))).filter("n <= 2").select("source", "doc_id")
)
query("limit_offset", "SELECT c_custkey FROM customer ORDER BY c_custkey LIMIT 10 OFFSET 20")(lambda spark, d: table(spark, d, "customer").select("c_custkey").orderBy("c_custkey").offset(20).limit(10))
query("sample_hash_deterministic", f"SELECT doc_id FROM documents WHERE {record_coin_sql('doc_id')} % 10 = 0")(lambda spark, d: table(spark, d, "documents").filter(record_coin(F.col("doc_id")) % 10 == 0).select("doc_id"))

# set operations

for _name, _op, _fn in (
    ("union_all", "UNION ALL", lambda a, b: a.unionAll(b)),
    ("union_distinct", "UNION", lambda a, b: a.union(b).distinct()),
    ("intersect", "INTERSECT", lambda a, b: a.intersect(b)),
    ("intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)),
    ("except", "EXCEPT", lambda a, b: a.subtract(b)),
    ("except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
):
    query(f"set_{_name}", f"SELECT l_partkey AS p FROM lineitem WHERE l_quantity < 10 {_op} SELECT l_partkey FROM lineitem WHERE l_quantity > 40")(
        lambda spark, d, fn=_fn: fn(table(spark, d, "lineitem").filter("l_quantity < 10").select(F.col("l_partkey").alias("p")), table(spark, d, "lineitem").filter("l_quantity > 40").select(F.col("l_partkey").alias("p")))
    )

# scalar functions

query("fn_tokenize", "SELECT doc_id, len(regexp_extract_all(lower(text), '\\p{L}+')) AS n FROM documents")(lambda spark, d: table(spark, d, "documents").select("doc_id", F.size(F.regexp_extract_all(F.lower("text"), F.lit(r"(\p{L}+)"), F.lit(1))).cast("long").alias("n")))
_UK = "array_to_string(list_reverse(string_split(lower(regexp_extract(url, '^[a-zA-Z]+://([^/?#]+)', 1)), '.')), '.') || regexp_extract(url, '^[a-zA-Z]+://[^/?#]+([^?#]*)', 1)"
query("fn_url_normalize", f"SELECT page_id, {_UK} AS key FROM pages")(lambda spark, d: table(spark, d, "pages").select("page_id", policies.url_key(F.col("url")).alias("key")))
query("fn_href_extract", "SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages")(lambda spark, d: table(spark, d, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit(R.HREF), F.lit(1))).alias("href")))
query("fn_md5_id", f"SELECT p_partkey, {S.word('p_name')} AS id FROM part")(lambda spark, d: table(spark, d, "part").select("p_partkey", R.word_id(F.col("p_name")).alias("id")))
query("fn_day_bucket", "SELECT event_id, datediff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS day FROM events")(lambda spark, d: table(spark, d, "events").select("event_id", F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date")).cast("long").alias("day")))
query("fn_month_diff", "SELECT o_orderkey, (year(o_orderdate) - 1990) * 12 + month(o_orderdate) AS m FROM orders")(lambda spark, d: table(spark, d, "orders").select("o_orderkey", ((F.year("o_orderdate") - 1990) * 12 + F.month("o_orderdate")).cast("long").alias("m")))
query("fn_affine_hash", f"SELECT c_custkey, {record_coin_sql('c_custkey')} AS h FROM customer")(lambda spark, d: table(spark, d, "customer").select("c_custkey", record_coin(F.col("c_custkey")).alias("h")))
query("fn_shift_bins", "SELECT c_custkey, c_custkey >> 4 AS hi, (c_custkey << 2) & 255 AS lo FROM customer")(lambda spark, d: table(spark, d, "customer").select("c_custkey", F.shiftright("c_custkey", 4).alias("hi"), F.shiftleft("c_custkey", 2).bitwiseAND(255).alias("lo")))
query("fn_log2", "SELECT doc_id, round(log2(n_chars + 1), 6) AS l FROM documents")(lambda spark, d: table(spark, d, "documents").select("doc_id", F.round(F.log2(F.col("n_chars") + 1), 6).alias("l")))


@query(
    "fn_array_set_ops",
    f"WITH {S.ORDERS}, a AS (SELECT x.record_id, x.items AS p, y.items AS q FROM tok x JOIN tok y ON y.record_id = x.record_id + 1) SELECT record_id, len(list_distinct(list_concat(p, q))) AS u, len(list_intersect(p, q)) AS i, len(list_filter(p, lambda x: NOT list_contains(q, x))) AS e, list_sum(list_transform(p, lambda x: x * 2)) AS s FROM a",
)
def _(spark, d):
    x = R.order_baskets(spark, d)
    y = x.select((F.col("record_id") - 1).alias("record_id"), F.col("items").alias("q"))
    return x.join(y, "record_id").select(
        "record_id", F.size(F.array_union("items", "q")).cast("long").alias("u"), F.size(F.array_intersect("items", "q")).cast("long").alias("i"), F.size(F.array_except("items", "q")).cast("long").alias("e"), F.aggregate(F.transform("items", lambda v: v * 2), F.lit(0).cast("long"), lambda s, v: s + v).alias("s")
    )


query("fn_array_positions", f"WITH {S.ORDERS} SELECT record_id, unnest(list_slice(items, 1, 2)) AS item FROM tok")(lambda spark, d: R.order_baskets(spark, d).select("record_id", F.explode(F.slice("items", 1, 2)).alias("item")))


@query("fn_jaccard_arrays", f"WITH {S.ORDERS} SELECT x.record_id, round(len(list_intersect(x.items, y.items)) / (len(x.items) + len(y.items) - len(list_intersect(x.items, y.items))), 6) AS j FROM tok x JOIN tok y ON y.record_id = x.record_id + 1")
def _(spark, d):
    x = R.order_baskets(spark, d)
    y = x.select((F.col("record_id") - 1).alias("record_id"), F.col("items").alias("q"))
    return x.join(y, "record_id").select("record_id", F.round(jaccard(F.col("items"), F.col("q")), 6).alias("j"))


query("fn_map_local_sizes", f"WITH {S.TOK}, {S.round_robin(8)}, c AS (SELECT machine_id, count(*) AS n FROM plc GROUP BY 1) SELECT machine_id, n FROM c WHERE machine_id > 2")(
    lambda spark, d: _round_robin(R.doc_tokens(spark, d))
    .groupBy("machine_id")
    .agg(F.count("*").alias("n"))
    .agg(F.map_from_entries(F.collect_list(F.struct("machine_id", "n"))).alias("m"))
    .select(F.explode(F.map_filter("m", lambda k, v: k > 2)).alias("machine_id", "n"))
)
query("fn_json_props", "SELECT event_id, len(json_keys(props)) AS n FROM events")(lambda spark, d: table(spark, d, "events").select("event_id", F.size(F.json_object_keys("props")).cast("long").alias("n")))
query("fn_struct_pack", "SELECT doc_id, lang || '/' || source AS k FROM documents")(lambda spark, d: table(spark, d, "documents").select("doc_id", F.struct("lang", "source").alias("s")).select("doc_id", F.concat_ws("/", "s.lang", "s.source").alias("k")))
query("fn_decimal_price", "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(15, 2))) AS DOUBLE) AS total FROM lineitem GROUP BY 1")(
    lambda spark, d: table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.sum(F.col("l_extendedprice").cast("decimal(15,2)")).cast("double").alias("total"))
)
query("fn_interval_add", "SELECT o_orderkey, CAST(o_orderdate + INTERVAL 7 DAY AS DATE) AS due FROM orders")(lambda spark, d: table(spark, d, "orders").select("o_orderkey", F.to_date(F.col("o_orderdate") + F.expr("INTERVAL 7 DAYS")).alias("due")))

# functions that SQL can call

UDFS_SQL = f"WITH {S.ORDERS} SELECT x.record_id, round(len(list_intersect(x.items, y.items)) / (len(x.items) + len(y.items) - len(list_intersect(x.items, y.items))), 6) AS j FROM tok x JOIN tok y ON y.record_id = x.record_id + 1"


@query("udf_sql_jaccard", UDFS_SQL)
def _(spark, d):
    """A SQL function: inlined by the optimizer, no Python."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION colocate_jaccard(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS DOUBLE RETURN size(array_intersect(a, b)) / size(array_union(a, b))")
    R.order_baskets(spark, d).createOrReplaceTempView("colocate_orders")
    return spark.sql("SELECT x.record_id, round(colocate_jaccard(x.items, y.items), 6) AS j FROM colocate_orders x JOIN colocate_orders y ON y.record_id = x.record_id + 1")


@query("udtf_explode_record", "SELECT l_orderkey AS record_id, l_linenumber AS label FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def _(spark, d):
    from pyspark.sql.functions import udtf

    @udtf(returnType="src: bigint, dst: bigint, label: bigint")
    class ExplodeRecord:
        """Edges of an encoded graph."""

        def eval(self, flat):
            cut = flat.index(-1) + 1
            for k in range(cut, len(flat), 3):
                yield flat[k], flat[k + 1], flat[k + 2]

    spark.udtf.register("explode_record", ExplodeRecord)
    R.order_graphs(spark, d).select("record_id", R.encode_graph(F.col("labels"), F.col("edges")).alias("flat")).createOrReplaceTempView("colocate_graphs")
    return spark.sql("SELECT record_id, label FROM colocate_graphs, LATERAL explode_record(flat)")


@query("udaf_thinning", None)
def _(spark, d):
    """The thinning signature's level and size by a grouped Python aggregation; the native form is m_thinning_signature."""
    import pandas as pd

    from colocate.operators.thinning import ThinningSignature

    def build(pdf: pd.DataFrame) -> pd.DataFrame:
        s = ThinningSignature(5000, "set")
        s.offer(sorted(set(pdf["item"])))
        s.offer([])
        return pd.DataFrame({"machine_id": [pdf["machine_id"].iloc[0]], "level": [s.level], "size": [s.size]})

    return _held(spark, d).groupBy("machine_id").applyInPandas(build, "machine_id int, level int, size long")


__all__ = ["scratch"]
