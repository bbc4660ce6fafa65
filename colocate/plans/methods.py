"""Queries of the methods, variants, baselines and measures (N=8 machines, K=8 hashes, T=20 unless said otherwise)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from colocate.functions import hashing as H
from colocate.operators import assign, compress, itemsets, locator, measures, policies
from colocate.operators import prefix_groups as P
from colocate.operators.thinning import reservoir_sample, thinning_signatures
from colocate.plans import twins as S
from colocate.plans.registry import query
from colocate.session import cut_lineage, table
from colocate.sources import records as R

N, K, T = 8, 8, 20


def joined(array) -> F.Column:
    return F.array_join(F.transform(array, lambda x: x.cast("string")), ",")


def summary(records: DataFrame) -> DataFrame:
    items = records.select(F.size("items").alias("n"), F.aggregate("items", F.lit(0).cast("long"), lambda s, x: s + x).alias("s"))
    return items.agg(F.count("*").alias("records"), F.sum("n").alias("items"), F.sum("s").alias("item_sum"), F.max("n").cast("long").alias("longest"))


def summary_sql(tok: str) -> str:
    return f"WITH {tok} SELECT count(*) AS records, CAST(sum(len(items)) AS BIGINT) AS items, CAST(sum(list_sum(items)) AS BIGINT) AS item_sum, max(len(items)) AS longest FROM tok"


for _name, _build, _sql in (
    ("tokens_summary", R.doc_tokens, S.TOK),
    ("order_baskets", R.order_baskets, S.ORDERS),
    ("customer_baskets", R.customer_baskets, S.CUSTOMERS),
    ("supplier_parts", R.supplier_parts, "tok AS (SELECT l_suppkey AS record_id, list_sort(list(DISTINCT l_partkey)) AS items FROM lineitem GROUP BY 1)"),
    ("order_attrs", R.order_attrs, S.ATTRS),
    ("page_links", R.page_links, S.LINKS),
    ("user_days", R.user_days, f"tok AS (SELECT user_id * 100000 + datediff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS record_id, list_sort(list(DISTINCT {S.word('event_type')})) AS items FROM events GROUP BY 1)"),
):
    query(f"m_{_name}", summary_sql(_sql))(lambda spark, d, build=_build: summary(build(spark, d)))

query("m_tokens_stopped", summary_sql(S.TOK.replace("tok AS", "tok0 AS") + ", stop AS (SELECT item FROM (SELECT unnest(items) AS item FROM tok0) GROUP BY item HAVING count(*) > 0.4 * (SELECT count(*) FROM tok0)), kept AS (SELECT record_id, list(item) AS items FROM (SELECT record_id, unnest(items) AS item FROM tok0) WHERE item NOT IN (SELECT item FROM stop) GROUP BY record_id), tok AS (SELECT tok0.record_id, coalesce(kept.items, []) AS items FROM tok0 LEFT JOIN kept USING (record_id))"))(
    lambda spark, d: summary(R.doc_tokens(spark, d, stop_df=0.4))
)
for _name, _build, _sql in (("line_graph_edges", R.line_graph, S.LINE_EDGES), ("page_graph_edges", R.page_graph, S.PAGE_EDGES), ("part_graph_edges", R.part_graph, S.PART_EDGES)):
    query(f"m_{_name}", f"WITH {_sql} SELECT src, dst FROM edges")(lambda spark, d, build=_build: build(spark, d))


@query(
    "m_conversation_trees",
    f"SELECT conv_id AS record_id, count(*) AS nodes, count(*) - 1 AS edges, CAST(sum({S.word('role')}) AS BIGINT) AS label_sum, true AS tree FROM conversations GROUP BY conv_id",
)
def _(spark, d):
    flat = R.conversation_trees(spark, d).withColumn("flat", R.encode_graph(F.col("labels"), F.col("edges"))).select("record_id", "flat")
    labels, edges = R.decode_graph(F.col("flat"))
    back = flat.select("record_id", labels.alias("labels"), edges.alias("edges"))
    return back.select(
        "record_id", F.size("labels").cast("long").alias("nodes"), F.size("edges").cast("long").alias("edges"), F.aggregate("labels", F.lit(0).cast("long"), lambda s, x: s + x).alias("label_sum"), R.is_tree(F.col("labels"), F.col("edges")).alias("tree")
    )


@query(
    "m_order_graphs",
    "SELECT l_orderkey AS record_id, count(DISTINCT l_partkey) + 1 AS nodes, count(*) AS edges, CAST(sum(l_linenumber) AS BIGINT) AS label_sum FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
)
def _(spark, d):
    flat = R.order_graphs(spark, d).select("record_id", R.encode_graph(F.col("labels"), F.col("edges")).alias("flat"))
    labels, edges = R.decode_graph(F.col("flat"))
    return flat.select("record_id", F.size(labels).cast("long").alias("nodes"), edges.alias("edges")).select(
        "record_id", "nodes", F.size("edges").cast("long").alias("edges"), F.aggregate("edges", F.lit(0).cast("long"), lambda s, e: s + e["label"]).alias("label_sum")
    )


@query(
    "m_region_tree",
    "SELECT 1 AS level, count(*) AS edges FROM region UNION ALL SELECT 2, count(*) FROM nation UNION ALL SELECT 3, count(*) FROM customer UNION ALL SELECT 4, count(*) FROM orders",
)
def _(spark, d):
    return R.region_tree(spark, d).groupBy("level").agg(F.count("*").alias("edges"))


# hash families


def _signed(spark, d, family, build=R.doc_tokens):
    return family.sign(build(spark, d))


_H = ", ".join(f"h{j}" for j in range(1, K + 1))
query("m_minhash_signature", f"WITH {S.TOK}, {S.sig()} SELECT record_id, weight, {_H} FROM sig")(lambda spark, d: _signed(spark, d, H.MinHash(K)))
query("m_minhash_arrow", f"WITH {S.TOK}, {S.sig()} SELECT record_id, weight, {_H} FROM sig")(lambda spark, d: _signed(spark, d, H.MinHash(K, base="arrow")))
query("m_minhash_links", f"WITH {S.LINKS}, {S.sig()} SELECT record_id, weight, {_H} FROM sig")(lambda spark, d: _signed(spark, d, H.MinHash(K), R.page_links))
query("m_minhash_xx")(lambda spark, d: _signed(spark, d, H.MinHash(K, base="xxhash64")))


def _signed_pairs(spark, d):
    """Every id divisible by 50, and all records, with their min-hash signatures as arrays."""
    records = R.doc_tokens(spark, d)
    signature = F.array(*H.MinHash(K).signature_columns(F.col("items"))).alias("signature")
    records = cut_lineage(records.select("record_id", "items", signature))
    return measures.every_nth(records), records


def _similar_pairs(spark, d):
    """Estimate and exact similarity of every id divisible by 50 with every record that shares an item with it."""
    pairs = measures.shared_items_signed(*_signed_pairs(spark, d))
    return pairs.select(F.col("q").alias("a"), F.col("r").alias("b"), F.round(F.col("equal") / K, 6).alias("estimate"), F.col("score").alias("exact"))


_EST = " + ".join(f"CASE WHEN x.h{j} = y.h{j} THEN 1 ELSE 0 END" for j in range(1, K + 1))
_PAIR_SQL = f"""WITH {S.TOK}, {S.sig()}, qs AS (SELECT record_id, items FROM tok WHERE record_id % 50 = 0), {S.pairs_cte()},
p AS (SELECT q AS a, r AS b, round(({_EST}) / {K}, 6) AS estimate, score AS exact FROM prs JOIN sig x ON x.record_id = q JOIN sig y ON y.record_id = r)"""
query("m_signature_similarity", f"{_PAIR_SQL} SELECT a, b, estimate, exact FROM p")(_similar_pairs)
query("m_minhash_error_vs_jaccard", f"{_PAIR_SQL} SELECT count(*) AS pairs, round(avg(abs(estimate - exact / 1000000)), 5) AS mean_error FROM p")(
    lambda spark, d: measures.signature_errors(*_signed_pairs(spark, d)).select("pairs", F.round(F.col("error") / F.col("pairs"), 5).alias("mean_error"))
)
query("m_item_histogram_sampled", f"WITH {S.TOK}, {S.sample(0.3)}, {S.RANKS} SELECT item, n, rank FROM rnk")(lambda spark, d: H.item_ranks(R.doc_tokens(spark, d), 0.3))
query("m_freqrank_signature", f"WITH {S.TOK}, {S.sample(0.3)}, {S.RANKS}, {S.RANKED} SELECT record_id, weight, {S.rank_entries(K)} FROM ranked")(lambda spark, d: _signed(spark, d, H.FrequencyRank(K, 0.3)))


def _bins(spark, d, bins):
    ranked = H.FrequencyRank(1).ranked(R.doc_tokens(spark, d))
    return ranked.select("record_id", H.geometric_bin(F.col("ranks"), bins).alias("bin"))


_RANKED = f"{S.TOK}, {S.sample(1)}, {S.RANKS}, {S.RANKED}"
query("m_geometric_bins", f"WITH RECURSIVE {_RANKED}, {S.geometric(100)} SELECT record_id, bin FROM bins")(lambda spark, d: _bins(spark, d, 100))
_PROP = "cum AS (SELECT item, CAST((coalesce(sum(n) OVER (ORDER BY rank ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) * 16) // sum(n) OVER () AS BIGINT) AS bin FROM rnk)"


def proportional_bins(records: DataFrame, bins: int, fraction: float = 1.0) -> DataFrame:
    """record_id, bin of its most frequent item, edges by cumulative sampled frequency."""
    ranks = H.item_histogram(records, fraction)
    total = ranks.agg(F.sum("n").alias("total"))
    edges = ranks.crossJoin(F.broadcast(total)).select("item", F.expr(f"(before * {bins}) div total").alias("bin"))
    return records.select("record_id", F.explode("items").alias("item")).join(edges, "item").groupBy("record_id").agg(F.min("bin").alias("bin"))


def skew_test(records: DataFrame, fraction: float = 1.0) -> DataFrame:
    """Share of all item uses that the top 1 % of items have, and the bin mode it suggests."""
    ranks = H.item_ranks(records, fraction)
    n = ranks.agg(F.count("*").alias("items"), F.sum("n").alias("uses"))
    top = ranks.crossJoin(F.broadcast(n)).filter("rank * 100 < items").agg(F.sum("n").alias("top_uses"))
    return n.crossJoin(top).select("items", "uses", "top_uses", F.when(F.col("top_uses") * 5 >= F.col("uses"), "geometric").otherwise("proportional").alias("bin_mode"))


query("m_proportional_bins", f"WITH {S.TOK}, {S.sample(1)}, {S.RANKS}, {_PROP} SELECT record_id, min(bin) AS bin FROM (SELECT record_id, unnest(items) AS item FROM tok) JOIN cum USING (item) GROUP BY record_id")(
    lambda spark, d: proportional_bins(R.doc_tokens(spark, d), 16)
)
query(
    "m_skew_test",
    f"""WITH {S.TOK}, {S.sample(1)}, {S.RANKS}, n AS (SELECT count(*) AS items, CAST(sum(n) AS BIGINT) AS uses FROM rnk), t AS (SELECT CAST(sum(rnk.n) AS BIGINT) AS top_uses FROM rnk, n WHERE rank * 100 < items)
    SELECT items, uses, top_uses, CASE WHEN top_uses * 5 >= uses THEN 'geometric' ELSE 'proportional' END AS bin_mode FROM n, t""",
)(lambda spark, d: skew_test(R.doc_tokens(spark, d)))


def _planes_sql() -> str:
    family = H.CosineHash(4, 4)
    dot = lambda p: "list_sum(list_transform(list_zip(v, [" + ", ".join(map(str, p)) + "]), lambda z: z[1] * z[2]))"
    planes = family.planes()
    entry = lambda j: " + ".join(f"CASE WHEN {dot(planes[j * 4 + t])} >= 0 THEN {1 << t} ELSE 0 END" for t in range(4))
    return "WITH e AS (SELECT vec_id AS record_id, [CAST(x AS DOUBLE) FOR x IN embedding] AS v FROM embeddings) SELECT record_id, " + ", ".join(f"CAST({entry(j)} AS BIGINT) AS h{j + 1}" for j in range(4)) + " FROM e"


def _cosine(spark, d):
    vectors = R.vectors(spark, d).withColumn("items", F.transform("items", lambda x: x.cast("double")))
    return H.CosineHash(4, 4).sign(vectors).drop("weight")


query("m_cosine_signature", _planes_sql())(_cosine)
_JA, _JB = H.affine_seeds(1, 1)[0]
query(
    "m_jackknife_signature",
    f"WITH {S.TOK} SELECT record_id, len(items) AS weight, " + ", ".join(f"coalesce(list_min(list_transform(list_filter(items, lambda x: x % {K} <> {j}), lambda x: {H.affine_sql('x', _JA, _JB)})), {H.EMPTY}) AS h{j + 1}" for j in range(K)) + " FROM tok",
)(lambda spark, d: _signed(spark, d, H.JackknifeHash(K)))


def _smallest_items(items, meta, k):
    return [F.coalesce(F.get(items, F.lit(j)), F.lit(H.PAD)) for j in range(k)]


query("m_custom_hash", f"WITH {S.TOK} SELECT record_id, len(items) AS weight, " + ", ".join(f"coalesce(items[{j + 1}], {H.PAD}) AS h{j + 1}" for j in range(K)) + " FROM tok")(lambda spark, d: _signed(spark, d, H.CustomHash(_smallest_items, K)))

# prefix grouping


def _groups(spark, d, build=R.doc_tokens, family=None, **options):
    return P.group_by_prefix((family or H.MinHash(K)).sign(build(spark, d)), T, **options)


def _shown(groups: DataFrame) -> DataFrame:
    return groups.select("record_id", "depth", joined("prefix").alias("prefix"), "group_size")


_SHOW = "SELECT record_id, depth, array_to_string(prefix, ',') AS prefix, group_size FROM grp"
_GRP = f"WITH {S.TOK}, {S.sig()}, {S.groups()} {_SHOW}"
for _plan in ("windows", "rollup", "survivors"):
    query("m_prefix_groups" + ("" if _plan == "windows" else f"_{_plan}"), _GRP)(lambda spark, d, plan=_plan: _shown(_groups(spark, d, plan=plan)))
query("m_prefix_groups_skip_last", f"WITH {S.TOK}, {S.sig(3)}, {S.groups(3, skip_last=True)} {_SHOW}")(lambda spark, d: _shown(_groups(spark, d, family=H.MinHash(3), depth_rule="skip_last")))


@query("m_prefix_groups_chunked", f"WITH {S.TOK}, {S.sig()}, sigc AS (SELECT *, record_id % 2 AS chunk FROM sig), {S.groups(key='chunk', src='sigc')} SELECT record_id, chunk, depth, array_to_string(prefix, ',') AS prefix, group_size FROM grp")
def _(spark, d):
    signed = H.MinHash(K).sign(R.doc_tokens(spark, d)).withColumn("chunk", F.pmod("record_id", F.lit(2)))
    return P.group_by_prefix(signed, T, chunk="chunk").select("record_id", "chunk", "depth", joined("prefix").alias("prefix"), "group_size")


query("m_group_numbers", f"WITH {S.TOK}, {S.sig()}, {S.groups()} SELECT record_id, dense_rank() OVER (ORDER BY prefix) - 1 AS group_no FROM grp")(lambda spark, d: P.number_groups(_groups(spark, d)).select("record_id", "group_no"))
query("m_grouping_profile", f"WITH {S.TOK}, {S.sig()}, {S.groups()} SELECT depth, count(DISTINCT prefix) AS n_groups, count(*) AS n_records, max(group_size) AS largest FROM grp GROUP BY depth")(lambda spark, d: P.grouping_profile(_groups(spark, d)))
query("m_link_groups", f"WITH {S.LINE_EDGES}, {S.ADJACENCY}, {S.sig()}, {S.groups()} {_SHOW}")(lambda spark, d: _shown(_groups(spark, d, _line_records)))
query("m_freqrank_groups", f"WITH {S.TOK}, {S.sample(1)}, {S.RANKS}, {S.RANKED}, sig AS (SELECT record_id, weight, {S.rank_entries(K)} FROM ranked), {S.groups()} {_SHOW}")(lambda spark, d: _shown(_groups(spark, d, family=H.FrequencyRank(K))))
query("m_split_heavy", f"WITH {S.TOK}, {S.sig(1)}, {S.groups(1)} SELECT record_id, CASE WHEN group_size > 3 THEN (row_number() OVER (PARTITION BY prefix ORDER BY record_id) - 1) // 3 ELSE -1 END AS part FROM grp")(
    lambda spark, d: P.split_heavy(_groups(spark, d, family=H.MinHash(1)), 3).select("record_id", F.when(F.size("prefix") > 1, F.get("prefix", F.lit(1))).otherwise(F.lit(-1).cast("long")).alias("part"))
)


def _line_records(spark, d):
    return R.adjacency(R.line_graph(spark, d), R.doc_nodes(spark, d))


# placement policies

_PLC = "SELECT record_id, machine_id FROM plc"
query("m_place_single", f"WITH {S.TOK} SELECT record_id, 0 AS machine_id FROM tok")(lambda spark, d: policies.place(R.doc_tokens(spark, d), "single", N))
query("m_place_random", f"WITH {S.TOK}, {S.random_place(N)} {_PLC}")(lambda spark, d: policies.place(R.doc_tokens(spark, d), "random", N))
query("m_place_round_robin", f"WITH {S.TOK}, {S.round_robin(N)} {_PLC}")(lambda spark, d: policies.place(R.doc_tokens(spark, d), "round_robin", N))
query("m_place_round_robin_numbered", f"WITH {S.ORDERS}, plc AS (SELECT record_id, CAST((row_number() OVER (ORDER BY record_id) - 1) % {N} AS INTEGER) AS machine_id FROM tok) {_PLC}")(
    lambda spark, d: policies.place(R.order_baskets(spark, d), "round_robin", N, dense_ids=False)
)
query("m_place_serial", f"WITH {S.TOK}, {S.serial(N)} {_PLC}")(lambda spark, d: policies.place(R.doc_tokens(spark, d), "serial", N))
query("m_place_sorted_bytes", f"WITH {S.TOK}, {S.by_bytes(N, 'len(items)')} {_PLC}")(lambda spark, d: policies.place(R.doc_tokens(spark, d), "sorted", N, key=F.size("items")))
_URL = "array_to_string(list_reverse(string_split(lower(regexp_extract(url, '^[a-zA-Z]+://([^/?#]+)', 1)), '.')), '.') || regexp_extract(url, '^[a-zA-Z]+://[^/?#]+([^?#]*)', 1)"
_URL_TOK = S.LINKS.replace("SELECT page_id AS record_id", f"SELECT page_id AS record_id, {_URL} AS ukey")
query("m_place_url_order", f"WITH {_URL_TOK}, {S.by_bytes(N, 'ukey')} {_PLC}")(lambda spark, d: policies.place(R.page_links(spark, d), "sorted", N, key=policies.url_key(F.col("meta.url"))))
query(
    "m_place_bins",
    f"""WITH RECURSIVE {_RANKED}, {S.geometric(256)}, w AS (SELECT bin, CAST(sum(weight) AS BIGINT) AS w FROM bins JOIN ranked USING (record_id) GROUP BY bin),
    m AS (SELECT bin, CAST((coalesce(sum(w) OVER (ORDER BY bin ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) * {N}) // greatest(sum(w) OVER (), 1) AS INTEGER) AS machine_id FROM w) SELECT record_id, machine_id FROM bins JOIN m USING (bin)""",
)(lambda spark, d: policies.place(R.doc_tokens(spark, d), "bins", N))
query("m_place_ring", f"WITH {S.TOK}, {S.ring(N)} {_PLC}")(lambda spark, d: policies.place(R.doc_tokens(spark, d), "ring", N))


def content_placement(spark, d, n=N, family=None, **options):
    return policies.place_hashed(R.doc_tokens(spark, d), n, family or H.MinHash(K), T, "transactions", **options)


def link_placement(spark, d, n=N, build=_line_records, **options):
    return policies.place_hashed(build(spark, d), n, H.MinHash(K), T, "graph", **options)


def invariants(spark, placement: DataFrame, records: DataFrame, groups: DataFrame) -> DataFrame:
    """records, distinct ids, weight, and groups that stand on more than one machine."""
    placement = cut_lineage(placement)
    whole = placement.join(records.select("record_id", F.size("items").cast("long").alias("w")), "record_id")
    split = placement.join(groups.select("record_id", "prefix"), "record_id").groupBy("prefix").agg(F.countDistinct("machine_id").alias("m")).filter("m > 1").agg(F.count("*").alias("split_groups"))
    return whole.agg(F.count("*").alias("records"), F.countDistinct("record_id").alias("ids"), F.sum("w").alias("weight")).crossJoin(split)


def _inv_sql(tok: str) -> str:
    return f"WITH {tok} SELECT count(*) AS records, count(*) AS ids, CAST(sum(len(items)) AS BIGINT) AS weight, 0 AS split_groups FROM tok"


_LINE_TOK = f"{S.LINE_EDGES}, {S.ADJACENCY}"
_LINK_GROUPS = f"{_LINE_TOK}, {S.sig()}, {S.groups()}"
_LINKS_EXACT = f"WITH RECURSIVE {_LINK_GROUPS}, {S.assigned(N, 'links')} {_PLC}"
_PAGE_GROUPS = f"{S.sig()}, {S.groups()}, {S.assigned(N, 'content')}"
#: A machine signature that is never thinned: then the content assigner is the plain rule that its twin states.
WHOLE = 1 << 40


def page_content(spark, d, n=N, **options):
    return policies.place_hashed(R.page_links(spark, d), n, H.MinHash(K), T, "transactions", bound=WHOLE, **options)


query("m_place_content_pages", f"WITH RECURSIVE {S.LINKS}, {_PAGE_GROUPS} {_PLC}")(lambda spark, d: page_content(spark, d))
query("m_load_content_pages", S.loads(_PAGE_GROUPS, N, S.LINKS))(lambda spark, d: measures.load_stats(page_content(spark, d), R.page_links(spark, d), N))
query("m_place_links_half_balance", f"WITH RECURSIVE {_LINK_GROUPS}, {S.assigned(N, 'links', balance=0.5)} {_PLC}")(lambda spark, d: link_placement(spark, d, balance=0.5))
_POLICIES = {
    "minhash": (lambda spark, d: content_placement(spark, d), R.doc_tokens, H.MinHash(K), S.TOK),
    "hashed": (lambda spark, d: content_placement(spark, d, family=H.CustomHash(_smallest_items, K)), R.doc_tokens, H.CustomHash(_smallest_items, K), S.TOK),
    "approx": (lambda spark, d: content_placement(spark, d, family=H.FrequencyRank(K)), R.doc_tokens, H.FrequencyRank(K), S.TOK),
    "content_waves": (lambda spark, d: content_placement(spark, d, mode="waves", waves=3), R.doc_tokens, H.MinHash(K), S.TOK),
    "content_theta": (lambda spark, d: content_placement(spark, d, mode="waves", waves=3, signature_impl="theta"), R.doc_tokens, H.MinHash(K), S.TOK),
    "content_shards": (lambda spark, d: content_placement(spark, d, mode="shards"), R.doc_tokens, H.MinHash(K), S.TOK),
    "links_exact": (lambda spark, d: link_placement(spark, d), _line_records, H.MinHash(K), _LINE_TOK),
    "links_waves": (lambda spark, d: link_placement(spark, d, mode="waves", waves=3), _line_records, H.MinHash(K), _LINE_TOK),
    "links_shards": (lambda spark, d: link_placement(spark, d, mode="shards"), _line_records, H.MinHash(K), _LINE_TOK),
}
for _name, (_place, _build, _family, _tok) in _POLICIES.items():
    query(f"m_place_{_name}", _LINKS_EXACT if _name == "links_exact" else None)(lambda spark, d, place=_place: place(spark, d))
    query(f"m_place_{_name}_inv", _inv_sql(_tok))(lambda spark, d, place=_place, build=_build, family=_family: invariants(spark, place(spark, d), build(spark, d), _groups(spark, d, build, family)))
query("m_place_euclidean")(lambda spark, d: policies.place(R.vectors(spark, d), "euclidean", 10))
query("m_place_euclidean_inv", "SELECT count(*) AS records, count(DISTINCT vec_id) AS ids FROM embeddings")(
    lambda spark, d: policies.place(R.vectors(spark, d), "euclidean", 10).agg(F.count("*").alias("records"), F.countDistinct("record_id").alias("ids"))
)
query("m_place_euclidean_sets")(lambda spark, d: policies.place(policies.indicator_vectors(R.doc_tokens(spark, d)), "euclidean", N))
query("m_euclidean_purity")(
    lambda spark, d: policies.place(R.vectors(spark, d), "euclidean", 10).join(R.vectors(spark, d).select("record_id", "meta.label"), "record_id").groupBy("machine_id").agg(F.count("*").alias("n"), F.mode("label").alias("label"))
)

# signatures of machines


def _round_robin(records: DataFrame, n: int = N) -> DataFrame:
    return policies.place_round_robin(records, n)


def _held(spark, d):
    records = R.doc_tokens(spark, d)
    return records.join(_round_robin(records), "record_id").select("machine_id", F.explode("items").alias("item"))


_TA, _TB = H.affine_seeds(1, 99)[0]
_TZ = "CASE WHEN h = 0 THEN 31 ELSE length(regexp_extract(bin(h), '(0*)$', 1)) END"
_THIN = f"""{S.TOK}, {S.round_robin(N)}, dst AS (SELECT DISTINCT machine_id, item FROM (SELECT machine_id, unnest(items) AS item FROM tok JOIN plc USING (record_id))),
z AS (SELECT machine_id, item, {_TZ} AS zeros FROM (SELECT machine_id, item, {H.affine_sql("item", _TA, _TB)} AS h FROM dst)),
zc AS (SELECT machine_id, zeros, count(*) AS n FROM z GROUP BY machine_id, zeros),
zk AS (SELECT machine_id, zeros, sum(n) OVER (PARTITION BY machine_id ORDER BY zeros DESC) AS kept FROM zc),
lv AS (SELECT machine_id, coalesce(max(zeros + 1) FILTER (kept > 5000), 0) AS level FROM zk GROUP BY machine_id),
thin AS (SELECT machine_id, CAST(level AS INTEGER) AS level, item FROM z JOIN lv USING (machine_id) WHERE zeros >= level)"""
query("m_thinning_signature", f"WITH {_THIN} SELECT machine_id, level, item FROM thin")(lambda spark, d: thinning_signatures(_held(spark, d), 5000))


@query("m_signature_intersection", f"WITH {_THIN} SELECT a.machine_id AS a, b.machine_id AS b, count(*) AS shared FROM thin a JOIN thin b USING (item) WHERE a.machine_id < b.machine_id GROUP BY 1, 2")
def _(spark, d):
    thin = thinning_signatures(_held(spark, d), 5000).select(F.col("machine_id").alias("a"), "item")
    return thin.join(thin.select(F.col("a").alias("b"), "item"), "item").filter("a < b").groupBy("a", "b").agg(F.count("*").alias("shared"))


@query("m_signature_theta")
def _(spark, d):
    held = _held(spark, d)
    held.createOrReplaceTempView("colocate_held")
    return spark.sql("SELECT machine_id, theta_sketch_estimate(theta_sketch_agg(item)) AS items FROM colocate_held GROUP BY machine_id")


query("m_reservoir_sample", f"WITH {S.TOK} SELECT record_id FROM tok ORDER BY {H.affine_sql(f'(record_id % {H.PRIME})', *H.affine_seeds(1, 3)[0])}, record_id LIMIT 50")(lambda spark, d: reservoir_sample(R.doc_tokens(spark, d).select("record_id"), 50))


@query(
    "m_first_wave_votes",
    f"""WITH {S.LINE_EDGES}, {S.ADJACENCY}, {S.sig()}, {S.groups()}, {S.serial(N)}, g AS (SELECT record_id, dense_rank() OVER (ORDER BY prefix) - 1 AS group_no FROM grp)
    SELECT group_no, machine_id, count(*) AS votes FROM g JOIN edges ON src = g.record_id JOIN plc ON plc.record_id = dst GROUP BY 1, 2""",
)
def _(spark, d):
    records = _line_records(spark, d)
    groups = P.number_groups(P.group_by_prefix(H.MinHash(K).sign(records), T)).select("record_id", "group_no")
    links = groups.join(records, "record_id").select("group_no", F.explode("items").alias("record_id"))
    return links.join(policies.place_serial(records, N), "record_id").groupBy("group_no", "machine_id").agg(F.count("*").alias("votes"))


# indexes

_ISL = f"{S.TOK}, {S.serial(N)}, run AS (SELECT record_id, machine_id, row_number() OVER (ORDER BY record_id) - row_number() OVER (PARTITION BY machine_id ORDER BY record_id) AS g FROM plc), idx AS (SELECT machine_id, min(record_id) AS first_id, max(record_id) AS last_id FROM run GROUP BY machine_id, g)"


def _serial(spark, d):
    return policies.place_serial(R.doc_tokens(spark, d), N)


query("m_index_range", f"WITH {_ISL} SELECT machine_id, first_id, last_id FROM idx")(lambda spark, d: locator.range_index(_serial(spark, d)))
query("m_index_range_scattered", f"WITH {_ISL.replace(S.serial(N), S.random_place(N))} SELECT machine_id, first_id, last_id FROM idx")(lambda spark, d: locator.range_index(policies.place_random(R.doc_tokens(spark, d), N)))
query("m_index_local", f"WITH {S.TOK}, {S.random_place(N)} SELECT machine_id, row_number() OVER (PARTITION BY machine_id ORDER BY record_id) - 1 AS ordinal, record_id FROM plc")(lambda spark, d: locator.local_index(policies.place_random(R.doc_tokens(spark, d), N)))
query("m_index_global", f"WITH {S.TOK}, {S.random_place(N)} {_PLC}")(lambda spark, d: locator.global_index(policies.place_random(R.doc_tokens(spark, d), N)))
query(
    "m_index_sizes",
    f"WITH {_ISL} SELECT 'range' AS mode, count(*) * 20 * {N} AS bytes FROM idx UNION ALL SELECT 'local', count(*) * 8 FROM plc UNION ALL SELECT 'global', count(*) * 12 * {N} FROM plc UNION ALL SELECT 'none', 0",
)(lambda spark, d: locator.index_sizes(_serial(spark, d), N))
query("m_lookup_range", f"WITH {_ISL} SELECT t.record_id, idx.machine_id FROM tok t JOIN idx ON t.record_id BETWEEN first_id AND last_id")(
    lambda spark, d: locator.look_up_ranges(R.doc_nodes(spark, d), locator.range_index(_serial(spark, d)))
)
query(
    "m_lookup_fanout",
    f"WITH {S.TOK}, {S.random_place(N)}, a AS (SELECT record_id, CAST({H.record_coin_sql('record_id', 8)} % {N} AS INTEGER) AS asker, machine_id FROM plc) SELECT *, CASE WHEN asker = machine_id THEN 0 ELSE {N - 1} END AS messages FROM a",
)(lambda spark, d: locator.look_up_fanout(R.doc_nodes(spark, d), policies.place_random(R.doc_tokens(spark, d), N), N))

# redundancy and compression

query("m_replica_ring", f"WITH {S.TOK}, {S.round_robin(N)} SELECT record_id, machine_id, CAST((machine_id + 1) % {N} AS INTEGER) AS host FROM plc")(lambda spark, d: compress.ring_replica(_round_robin(R.doc_tokens(spark, d)), N))


def _encoded(spark, d, build=R.page_links, n=N, threshold=200):
    records = build(spark, d)
    return cut_lineage(compress.encode(records, _round_robin(records, n), n, threshold))


query("m_recover_machine", f"WITH {S.LINKS} SELECT record_id, 3 AS machine_id, array_to_string(items, ',') AS items FROM tok WHERE record_id % {N} = 3 AND len(items) > 0")(
    lambda spark, d: compress.recover(_encoded(spark, d), 3, N).filter(F.size("items") > 0).select("record_id", "machine_id", joined("items").alias("items"))
)


@query(
    "m_survivable_losses",
    f"""WITH {S.LINKS}, {S.round_robin(N)}, held AS (SELECT machine_id AS m, (machine_id + 1) % {N} AS h, count(*) AS n, sum(len(items)) AS i FROM plc JOIN tok USING (record_id) GROUP BY 1, 2)
SELECT a, b, CAST(coalesce(sum(n) FILTER (m IN (a, b) AND h IN (a, b)), 0) AS BIGINT) AS records_lost, CAST(coalesce(sum(i) FILTER (m IN (a, b) AND h IN (a, b)), 0) AS BIGINT) AS items_lost,
count(*) FILTER (m IN (a, b) AND h IN (a, b)) = 0 AS survives FROM range({N}) x(a), range({N}) y(b), held WHERE a < b GROUP BY a, b""",
)
def _(spark, d):
    records = R.page_links(spark, d)
    return compress.losses(compress.ring_replica(_round_robin(records), N), records, N)


query("m_compress_roundtrip", f"WITH {S.LINKS} SELECT record_id, array_to_string(items, ',') AS items FROM tok")(lambda spark, d: compress.decode(_encoded(spark, d)).select("record_id", joined("items").alias("items")))
query("m_compress_ratio")(lambda spark, d: compress.compression_ratio(_encoded(spark, d), R.page_links(spark, d)))
query("m_compress_tokens_ratio")(lambda spark, d: compress.compression_ratio(_encoded(spark, d, R.doc_tokens, N, 50), R.doc_tokens(spark, d)))
query("m_compress_global_scope", f"WITH {S.LINKS} SELECT record_id, CAST(record_id % {N} AS INTEGER) AS machine_id, array_to_string(items, ',') AS items FROM tok")(
    lambda spark, d: compress.decode(compress.encode(R.page_links(spark, d), _round_robin(R.page_links(spark, d)), N, scope="global")).select("record_id", "machine_id", joined("items").alias("items"))
)
query("m_compress_layouts")(lambda spark, d: compress.layout_sizes(_encoded(spark, d)))
query("m_lz_roundtrip", f"WITH {S.LINKS} SELECT record_id, CAST(record_id % {N} AS INTEGER) AS machine_id, array_to_string(items, ',') AS items FROM tok")(
    lambda spark, d: compress.lz_decode(compress.lz_encode(R.page_links(spark, d), _round_robin(R.page_links(spark, d)), N, 1 << 14)).select("record_id", "machine_id", joined("items").alias("items"))
)


@query("m_compress_degradation")
def _(spark, d):
    """Ratio on 1, 8 and 32 machines and its share of that on one, for min-hash and round robin."""
    records, out = cut_lineage(R.page_links(spark, d)), None
    groups = cut_lineage(policies.signature_groups(records, H.MinHash(K), T))
    for n in (1, 8, 32):
        for name, placed in (("minhash", assign.assign_groups(groups, records, n)), ("round_robin", _round_robin(records, n))):
            row = compress.compression_ratio(compress.encode(records, cut_lineage(placed), n), records).select(F.lit(name).alias("policy"), F.lit(n).alias("machines"), F.col("ratio_data").alias("ratio"))
            row = cut_lineage(row)
            out = row if out is None else out.unionByName(row)
    return compress.degradation(out)


query(
    "m_compress_pairs",
    f"""WITH {S.LINKS}, {S.round_robin(N)}, {S.sig(4)}, sigc AS (SELECT sig.*, machine_id FROM sig JOIN plc USING (record_id)), {S.groups(4, 50, key="machine_id", src="sigc")},
    i AS (SELECT grp.machine_id, grp.prefix, record_id, unnest(items) AS item FROM grp JOIN tok USING (record_id))
    SELECT x.machine_id, x.item AS a, y.item AS b, count(*) AS support, count(*) - 3 AS saving FROM i x JOIN i y USING (machine_id, prefix, record_id) WHERE x.item < y.item GROUP BY x.machine_id, x.prefix, x.item, y.item HAVING count(*) > 3""",
)(lambda spark, d: compress.pair_patterns(R.page_links(spark, d), _round_robin(R.page_links(spark, d)), 50).drop("block"))
query("m_lz_ratio")(lambda spark, d: compress.lz_ratio(R.page_links(spark, d), _round_robin(R.page_links(spark, d))))

# neighborhoods

Q = 1000
query("m_knn_global", f"WITH {S.TOK}, {S.queries_cte(Q)}, {S.pairs_cte()} SELECT q, r, score, pos FROM (SELECT *, row_number() OVER (PARTITION BY q ORDER BY score DESC, r) AS pos FROM prs) WHERE pos <= 20")(
    lambda spark, d: measures.knn_jaccard(measures.pick_queries(R.doc_tokens(spark, d), Q), R.doc_tokens(spark, d))
)


@query(
    "m_knn_local_rr",
    f"WITH {S.TOK}, {S.round_robin(N)}, {S.queries_cte(Q)}, {S.pairs_cte()} SELECT q, r, score, pos FROM (SELECT prs.*, row_number() OVER (PARTITION BY q ORDER BY score DESC, r) AS pos FROM prs JOIN plc a ON a.record_id = q JOIN plc b ON b.record_id = r WHERE a.machine_id = b.machine_id) WHERE pos <= 20",
)
def _(spark, d):
    records = R.doc_tokens(spark, d)
    pairs = measures.shared_items(measures.pick_queries(records, Q), records)
    return measures.top_k(measures.local_pairs(pairs, _round_robin(records)), 20)


def _retention(spark, d, placement):
    return measures.neighborhood_retention(R.doc_tokens(spark, d), placement, Q)


query("m_retention_rr", S.retention(S.round_robin(N), Q))(lambda spark, d: _retention(spark, d, _round_robin(R.doc_tokens(spark, d))))
query("m_retention_serial", S.retention(S.serial(N), Q))(lambda spark, d: _retention(spark, d, _serial(spark, d)))
query("m_retention_random", S.retention(S.random_place(N), Q))(lambda spark, d: _retention(spark, d, policies.place_random(R.doc_tokens(spark, d), N)))
query("m_retention_ring", S.retention(S.ring(N), Q))(lambda spark, d: _retention(spark, d, policies.place_ring(R.doc_tokens(spark, d), N)))
query("m_retention_content_pages", S.retention(_PAGE_GROUPS, Q, tok=S.LINKS))(lambda spark, d: measures.neighborhood_retention(R.page_links(spark, d), page_content(spark, d), Q))
query("m_retention_rr_pages", S.retention(S.round_robin(N), Q, tok=S.LINKS))(lambda spark, d: measures.neighborhood_retention(R.page_links(spark, d), _round_robin(R.page_links(spark, d)), Q))
query("m_retention_minhash")(lambda spark, d: _retention(spark, d, content_placement(spark, d)))
query("m_retention_theta")(lambda spark, d: _retention(spark, d, content_placement(spark, d, mode="waves", waves=8, signature_impl="theta")))
query("m_retention_waves")(lambda spark, d: _retention(spark, d, content_placement(spark, d, mode="waves", waves=8)))
query("m_retention_approx")(lambda spark, d: _retention(spark, d, content_placement(spark, d, family=H.FrequencyRank(K))))


def _labels(spark, d):
    return table(spark, d, "labels").select(F.col("doc_id").alias("record_id"), F.col("quality").alias("label"))


def _classify_sql(local: bool) -> str:
    place = f"{S.round_robin(N, 'kn')}, " if local else ""
    near = "JOIN plc a ON a.record_id = q JOIN plc b ON b.record_id = r WHERE a.machine_id = b.machine_id" if local else ""
    return f"""WITH {S.TOK}, kn AS (SELECT tok.record_id, items, quality AS label FROM tok JOIN labels ON doc_id = record_id), {place}{S.queries_cte(Q, src="kn")}, {S.pairs_cte("kn")},
    t AS (SELECT q, r FROM (SELECT q, r, row_number() OVER (PARTITION BY q ORDER BY score DESC, r) AS pos FROM prs {near}) WHERE pos <= 20),
    v AS (SELECT q, label, count(*) AS n FROM t JOIN kn ON kn.record_id = r GROUP BY 1, 2),
    b AS (SELECT q, arg_max(label, n * 2 + label) AS guess FROM v GROUP BY q)
    SELECT count(*) AS n, CAST(sum(CASE WHEN guess = label THEN 1 ELSE 0 END) AS BIGINT) AS hits, round(sum(CASE WHEN guess = label THEN 1 ELSE 0 END) / count(*), 6) AS accuracy FROM qs JOIN kn USING (record_id) LEFT JOIN b ON b.q = qs.record_id"""


query("m_knn_classify_global", _classify_sql(False))(lambda spark, d: measures.knn_classify(R.doc_tokens(spark, d), _labels(spark, d), n_queries=Q))
query("m_knn_classify_local_rr", _classify_sql(True))(lambda spark, d: measures.knn_classify(R.doc_tokens(spark, d), _labels(spark, d), placement=_round_robin(R.doc_tokens(spark, d)), n_queries=Q))

query("m_knn_classify_local_minhash")(lambda spark, d: measures.knn_classify(R.doc_tokens(spark, d), _labels(spark, d), placement=content_placement(spark, d), n_queries=Q))

# cuts and loads


def _line_cut(spark, d, placement):
    return measures.edge_cut(R.line_graph(spark, d), placement)


_NODES = "tok AS (SELECT doc_id AS record_id, [] AS items FROM documents)"
query("m_cut_rr", S.cut(f"{_NODES}, {S.round_robin(N)}", S.LINE_EDGES))(lambda spark, d: _line_cut(spark, d, _round_robin(R.doc_nodes(spark, d))))
query("m_cut_serial", S.cut(f"{_NODES}, {S.serial(N)}", S.LINE_EDGES))(lambda spark, d: _line_cut(spark, d, policies.place_serial(R.doc_nodes(spark, d), N)))
query("m_cut_random", S.cut(f"{_NODES}, {S.random_place(N)}", S.LINE_EDGES))(lambda spark, d: _line_cut(spark, d, policies.place_random(R.doc_nodes(spark, d), N)))
query("m_cut_url", S.cut(f"{_URL_TOK}, {S.by_bytes(N, 'ukey')}", S.PAGE_EDGES))(
    lambda spark, d: measures.edge_cut(R.page_graph(spark, d), policies.place(R.page_links(spark, d), "sorted", N, key=policies.url_key(F.col("meta.url"))))
)
query("m_cut_minhash", S.cut(f"{S.ADJACENCY}, {S.sig()}, {S.groups()}, {S.assigned(N, 'links')}", S.LINE_EDGES))(lambda spark, d: _line_cut(spark, d, link_placement(spark, d)))
query("m_cut_waves")(lambda spark, d: _line_cut(spark, d, link_placement(spark, d, mode="waves", waves=3)))
query("m_cut_parts_rr", S.cut(f"tok AS (SELECT p_partkey AS record_id, [] AS items FROM part), {S.round_robin(N)}", S.PART_EDGES))(
    lambda spark, d: measures.edge_cut(R.part_graph(spark, d), _round_robin(table(spark, d, "part").select(F.col("p_partkey").alias("record_id"))))
)


BALANCES = (1.0, 0.9, 0.75, 0.5)


def _balance_sql() -> str:
    row = lambda b, k: f"SELECT CAST({b} AS DOUBLE) AS balance, round(cut / greatest(edges, 1) * 100, 6) AS percent_cut, mean, stddev, spread FROM c{k}, l{k}"
    one = lambda b, k: f"""{S.assigned(N, 'links', balance=b, name=f'p{k}')},
c{k} AS (SELECT count(*) AS edges, coalesce(sum(CASE WHEN a.machine_id <> b.machine_id THEN 1 ELSE 0 END), 0) AS cut FROM edges JOIN p{k} a ON a.record_id = src JOIN p{k} b ON b.record_id = dst),
m{k} AS (SELECT m, coalesce(sum(len(items)), 0) AS load FROM range({N}) t(m) LEFT JOIN p{k} ON machine_id = m LEFT JOIN tok USING (record_id) GROUP BY m),
l{k} AS (SELECT round(avg(load), 6) AS mean, round(stddev_pop(load), 6) AS stddev, round(stddev_pop(load) / avg(load), 6) AS spread FROM m{k})"""  # noqa: E731
    return f"WITH RECURSIVE {_LINK_GROUPS}, {', '.join(one(b, k) for k, b in enumerate(BALANCES))} " + " UNION ALL ".join(row(b, k) for k, b in enumerate(BALANCES))


@query("m_balance_tradeoff", _balance_sql())
def balance_tradeoff(spark, d):
    """One row for each balance factor: cut and load spread."""
    records, edges, out = cut_lineage(_line_records(spark, d)), cut_lineage(R.line_graph(spark, d)), None
    groups = cut_lineage(policies.signature_groups(records, H.MinHash(K), T))
    for beta in BALANCES:
        placed = cut_lineage(assign.assign_by_links(groups, records, N, balance=beta))
        row = measures.edge_cut(edges, placed).crossJoin(measures.load_stats(placed, records, N)).select(F.lit(beta).alias("balance"), "percent_cut", "mean", "stddev", "spread")
        out = row if out is None else out.unionByName(row)
    return out


query("m_load_rr", S.loads(S.round_robin(N), N))(lambda spark, d: measures.load_stats(_round_robin(R.doc_tokens(spark, d)), R.doc_tokens(spark, d), N))
query("m_load_sorted", S.loads(S.by_bytes(N, "len(items)"), N))(lambda spark, d: measures.load_stats(policies.place(R.doc_tokens(spark, d), "sorted", N, key=F.size("items")), R.doc_tokens(spark, d), N))
query("m_load_minhash")(lambda spark, d: measures.load_stats(content_placement(spark, d), R.doc_tokens(spark, d), N))

# patterns

query("m_closed_global", S.closed(0.5))(lambda spark, d: itemsets.closed_itemsets(R.doc_tokens(spark, d), 0.5))
query("m_closed_local_rr", S.closed(0.6, place=S.round_robin(N)))(lambda spark, d: itemsets.closed_itemsets(R.doc_tokens(spark, d), 0.6, _round_robin(R.doc_tokens(spark, d))))
query("m_closed_local_minhash")(lambda spark, d: itemsets.pattern_counts(itemsets.closed_itemsets(R.doc_tokens(spark, d), 0.6, content_placement(spark, d))))
query("m_closed_attrs", S.closed(0.2, S.ATTRS))(lambda spark, d: itemsets.closed_itemsets(R.order_attrs(spark, d), 0.2))
query("m_pattern_gain")(lambda spark, d: pattern_gain(spark, d))


def pattern_gain(spark, d, support: float = 0.6) -> DataFrame:
    """local_total and local_distinct patterns of each policy, and their ratio to the global count."""
    records, out = cut_lineage(R.doc_tokens(spark, d)), None
    for name, placed in (("single", policies.place_single(records)), ("round_robin", _round_robin(records)), ("minhash", content_placement(spark, d))):
        row = itemsets.pattern_counts(itemsets.closed_itemsets(records, support, placed)).select(F.lit(name).alias("policy"), "local_total", "local_distinct", "truncated")
        out = row if out is None else out.unionByName(row)
    return out


# communication and related work


@query(
    "m_comm_cost",
    f"""WITH {S.LINE_EDGES}, {S.ADJACENCY}, {S.round_robin(N)}, c AS (SELECT count(*) FILTER (a.machine_id <> b.machine_id) AS cut FROM edges JOIN plc a ON a.record_id = src JOIN plc b ON b.record_id = dst)
    SELECT CAST((SELECT sum(len(items)) FROM tok JOIN plc USING (record_id) WHERE machine_id <> 0) AS BIGINT) AS items_moved, cut, cut AS messages_global, cut * {N - 1} AS messages_local_lists FROM c""",
)
def _(spark, d):
    records = _line_records(spark, d)
    return measures.communication_cost(records, R.line_graph(spark, d), _round_robin(records), N)


query("m_migration_diff", f"WITH {S.TOK}, {S.round_robin(N)}, {S.serial(N, name='nw')} SELECT record_id, plc.machine_id AS from_machine, nw.machine_id AS to_machine FROM plc JOIN nw USING (record_id) WHERE plc.machine_id <> nw.machine_id")(
    lambda spark, d: measures.migration(_round_robin(R.doc_tokens(spark, d)), _serial(spark, d))
)
_FI = "fi AS (SELECT item, count(*) AS support, count(DISTINCT machine_id) AS messages FROM it GROUP BY item HAVING count(*) >= (SELECT ceil(round(count(*) * 0.2, 9)) FROM tok))"
query(
    "m_itemset_count_distribution",
    f"""WITH {S.ATTRS}, {S.round_robin(N)}, it AS (SELECT machine_id, record_id, unnest(items) AS item FROM tok JOIN plc USING (record_id)), {_FI}, k AS (SELECT it.* FROM it JOIN fi USING (item))
    SELECT CAST(item AS VARCHAR) AS itemset, support, messages FROM fi UNION ALL SELECT CAST(a.item AS VARCHAR) || ',' || CAST(b.item AS VARCHAR), count(*), count(DISTINCT a.machine_id) FROM k a JOIN k b USING (record_id)
    WHERE a.item < b.item GROUP BY a.item, b.item HAVING count(*) >= (SELECT ceil(round(count(*) * 0.2, 9)) FROM tok)""",
)(lambda spark, d: itemsets.count_distribution(R.order_attrs(spark, d), _round_robin(R.order_attrs(spark, d)), 0.2))


def _pair_rules_sql(k: int = 4, least: int = 3) -> str:
    mins = ", ".join(f"min({H.affine_sql('record_id', a, b)}) AS m{j + 1}" for j, (a, b) in enumerate(H.affine_seeds(k, 17)))
    return f"""WITH {S.LINKS}, it AS (SELECT record_id, unnest(items) AS item FROM tok), s AS (SELECT item, count(*) AS n, {mins} FROM it GROUP BY item HAVING count(*) >= {least}),
    c AS (SELECT DISTINCT x.item, x.n, y.item AS other, y.n AS other_n FROM s x JOIN s y ON x.item < y.item AND ((x.m1 = y.m1 AND x.m2 = y.m2) OR (x.m3 = y.m3 AND x.m4 = y.m4))),
    b AS (SELECT c.item, c.other, count(*) AS common, (count(*) * 1000000) // (any_value(n) + any_value(other_n) - count(*)) AS score FROM c JOIN it a ON a.item = c.item JOIN it b ON b.item = c.other AND b.record_id = a.record_id GROUP BY c.item, c.other)
    SELECT item, other, common, score FROM b WHERE score >= 500000"""


query("m_pair_rules_minhash", _pair_rules_sql())(lambda spark, d: itemsets.pair_rules(R.page_links(spark, d)))
_BANDS = " OR ".join(f"(x.h{j} = y.h{j} AND x.h{j + 1} = y.h{j + 1})" for j in (1, 3, 5, 7))
query("m_lsh_candidates", f"WITH {S.TOK}, {S.sig()}, s AS (SELECT * FROM sig WHERE weight > 0) SELECT x.record_id AS a, y.record_id AS b FROM s x JOIN s y ON x.record_id < y.record_id AND ({_BANDS})")(lambda spark, d: itemsets.lsh_candidates(R.doc_tokens(spark, d)))
query(
    "m_shingle_communities",
    f"""WITH {S.LINKS}, {S.sig(3, 31)}, f AS (SELECT record_id, unnest([{{'j': 0, 'h': h1}}, {{'j': 1, 'h': h2}}, {{'j': 2, 'h': h3}}]) AS s FROM sig WHERE weight > 0),
    c AS (SELECT s, min({H.affine_sql("record_id", *H.affine_seeds(1, 53)[0])}) AS community FROM f GROUP BY s) SELECT community, count(DISTINCT record_id) AS n_records FROM f JOIN c USING (s) GROUP BY community HAVING count(DISTINCT record_id) > 1""",
)(lambda spark, d: itemsets.shingle_communities(R.page_links(spark, d)))
_TIDS = f"""WITH {S.ATTRS}, it AS (SELECT record_id, unnest(items) AS item FROM tok), mn AS (SELECT ceil(round(count(*) * 0.2, 9)) AS least FROM tok),
f1 AS (SELECT item, count(*) AS support FROM it GROUP BY item HAVING count(*) >= (SELECT least FROM mn)), k AS (SELECT it.* FROM it JOIN f1 USING (item)),
f2 AS (SELECT a.item AS a, b.item AS b, count(*) AS support FROM k a JOIN k b USING (record_id) WHERE a.item < b.item GROUP BY 1, 2 HAVING count(*) >= (SELECT least FROM mn)),
f3 AS (SELECT a.item AS a, b.item AS b, c.item AS c, count(*) AS support FROM k a JOIN k b USING (record_id) JOIN k c USING (record_id) WHERE a.item < b.item AND b.item < c.item GROUP BY 1, 2, 3 HAVING count(*) >= (SELECT least FROM mn)),
c3 AS (SELECT count(*) AS n FROM f2 x JOIN f2 y ON x.a = y.a AND x.b < y.b JOIN f2 z ON z.a = x.b AND z.b = y.b)"""
_SETS = "SELECT CAST(item AS VARCHAR) AS itemset, support, 1 AS level{0} FROM f1 UNION ALL SELECT a || ',' || b, support, 2{1} FROM f2 UNION ALL SELECT a || ',' || b || ',' || c, support, 3{2} FROM f3"
query("m_itemset_tid_lists", f"{_TIDS} {_SETS.format('', '', '')}")(lambda spark, d: itemsets.tid_lists(R.order_attrs(spark, d), 0.2, 3))
query("m_itemset_data_distribution", f"{_TIDS} {_SETS.format(', CAST(NULL AS BIGINT) AS candidates', ', (SELECT count(*) * (count(*) - 1) // 2 FROM f1)', ', (SELECT n FROM c3)')}")(
    lambda spark, d: itemsets.data_distribution(R.order_attrs(spark, d), _round_robin(R.order_attrs(spark, d)), 0.2, 3)
)
query("m_reachability")(lambda spark, d: itemsets.reachability_sizes(R.line_graph(spark, d)))
query("m_generated_web", summary_sql(S.CHAINS))(lambda spark, d: summary(R.chained_pages(spark, d)))


def flagship(spark, d) -> DataFrame:
    """policy, retention and load spread of min-hash placement and round robin on N machines."""
    records, out = R.doc_tokens(spark, d), None
    for name, placed in (("minhash", content_placement(spark, d)), ("round_robin", _round_robin(records))):
        row = measures.neighborhood_retention(records, placed, 200).crossJoin(measures.load_stats(placed, records, N)).select(F.lit(name).alias("policy"), "retention", "spread")
        out = row if out is None else out.unionByName(row)
    return out
