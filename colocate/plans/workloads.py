"""The experiment workloads: each returns one small table of measured values by policy and cluster size."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from colocate.functions.hashing import FrequencyRank, MinHash
from colocate.operators import assign, compress, itemsets, measures, policies
from colocate.operators.prefix_groups import group_by_prefix, number_groups
from colocate.plans import twins as S
from colocate.plans.registry import query
from colocate.service import PlacementService
from colocate.session import cut_lineage, table
from colocate.sources import records as R

K, T = 8, 20
#: Cluster sizes of the queries; ``bench.py --machines`` runs W1 and W2 on up to 1024.
MACHINES = (4, 8, 32, 128)


def _union(rows: list[DataFrame]) -> DataFrame:
    out = rows[0]
    for r in rows[1:]:
        out = out.unionByName(r)
    return out


def _tag(df: DataFrame, policy: str, n: int) -> DataFrame:
    return df.select(F.lit(policy).alias("policy"), F.lit(n).alias("machines"), *df.columns)


def neighborhoods(records: DataFrame, machines=MACHINES, n_queries: int = 1000, kind: str = "transactions", hashed: bool = True) -> DataFrame:
    """W1: share of the 20 best neighbors' similarity kept inside machines, for min-hash, approximate hashing and round robin."""
    records, placed = cut_lineage(records.select("record_id", "items")), {("round_robin", n): policies.place_round_robin(records, n) for n in machines}
    for name, family in (("minhash", MinHash(K, base="arrow")), ("approximate", FrequencyRank(K))) if hashed else ():
        groups = cut_lineage(policies.signature_groups(records, family, T))
        every = assign.assign_each(groups, records, [{"n_machines": n} for n in machines], kind)
        placed |= {(name, n): p for n, p in zip(machines, every, strict=True)}
    order = [(name, n) for n in machines for name in ("round_robin", "minhash", "approximate") if (name, n) in placed]
    kept = _kept_and_spread(records, [placed[x] for x in order], [n for _, n in order], n_queries)
    labels = records.sparkSession.createDataFrame([(at, name, n) for at, (name, n) in enumerate(order)], "at int, policy string, machines int")
    return labels.join(kept, "at").orderBy("at").select("policy", "machines", "retention", "spread")


def _kept_and_spread(records: DataFrame, placements: list[DataFrame], n: list[int], n_queries: int) -> DataFrame:
    """at, retention, spread of each placement: one pass over the records and one over their sizes serve all placements."""
    kept = measures.retention_table(records, placements, n_queries).select("at", "retention")
    return cut_lineage(kept.join(F.broadcast(measures.load_table(placements, records, n).select("at", "spread")), "at"))  # one row a placement


def cuts(records: DataFrame, edges: DataFrame | None = None, machines=MACHINES, order=None, hashed: bool = True) -> DataFrame:
    """W2: percent of edges (or of the adjacency's own links, each once) cut, for link assignment, round robin and an order key (URL order for pages)."""
    records, placed = cut_lineage(records), {}
    for n in machines:
        placed["round_robin", n] = policies.place_round_robin(records, n)
        placed["ordered", n] = cut_lineage(policies.place_sorted(records, n, order if order is not None else F.col("record_id")))
    if hashed:
        groups = cut_lineage(policies.signature_groups(records, MinHash(K), T))
        placed |= {("minhash", n): p for n, p in zip(machines, assign.assign_each(groups, records, [{"n_machines": n} for n in machines], "graph"), strict=True)}
    order = [(name, n) for n in machines for name in ("round_robin", "ordered", "minhash") if (name, n) in placed]
    cut = measures.edge_cuts(edges if edges is not None else R.edges_of(records), [placed[x] for x in order])
    return _union([cut_lineage(_tag(row.select("percent_cut").crossJoin(measures.load_stats(placed[name, n], records, n).select("spread")), name, n)) for (name, n), row in zip(order, cut, strict=True)])


def balance(records: DataFrame, edges: DataFrame, machines=MACHINES, factors=(1.0, 0.9, 0.75, 0.5)) -> DataFrame:
    """W3: cut and load by balance factor, for both ways to place a group that does not follow its links."""
    records, edges, rows = cut_lineage(records), cut_lineage(edges), []
    groups = cut_lineage(policies.signature_groups(records, MinHash(K), T))
    for n in machines:
        for fallback in ("least_loaded", "round_robin"):
            for beta in factors:
                placement = cut_lineage(assign.assign_by_links(groups, records, n, balance=beta, fallback=fallback))
                row = measures.edge_cut(edges, placement).select("percent_cut").crossJoin(measures.load_stats(placement, records, n).select("mean", "stddev", "spread"))
                rows.append(cut_lineage(row.select(F.lit(n).alias("machines"), F.lit(fallback).alias("fallback"), F.lit(beta).alias("balance"), *row.columns)))
    return _union(rows)


def compression(records: DataFrame, machines=(1, *MACHINES), kind: str = "transactions") -> DataFrame:
    """W4: itemset and LZ77 compression ratios of the partitioned data, for min-hash and round robin, and the share of the ratio on one machine."""
    records, rows = cut_lineage(records.select("record_id", "items")), []
    signed = cut_lineage(MinHash(K, base="arrow").sign(records))
    groups = cut_lineage(number_groups(group_by_prefix(signed, T)))
    by_hash = assign.assign_each(groups, records, [{"n_machines": n} for n in machines], kind)
    signed = signed.select("record_id", "weight", "h1", "h2", "h3", "h4")  # those that the compressor's blocks go by
    for n, placed in zip(machines, by_hash, strict=True):
        row = None
        for name, placement in (("minhash", placed), ("round_robin", policies.place_round_robin(records, n))):
            if row is None or n > 1:  # one machine holds the same by any policy
                encoded = compress.encode(records, placement, n, signed=signed)
                row = cut_lineage(compress.compression_ratio(encoded, records).select("ratio_data", "ratio_with_index").crossJoin(compress.lz_ratio(records, placement).select(F.col("ratio").alias("ratio_lz"))))
            rows.append(_tag(row, name, n))
    every = _union(rows)
    return every.join(compress.degradation(every.select("policy", "machines", F.col("ratio_data").alias("ratio"))).drop("ratio"), ["policy", "machines"])


def patterns(records: DataFrame, supports: tuple[float, ...], n: int = 8) -> DataFrame:
    """W5: closed patterns by relative support, globally and inside machines; totals and distinct, and whether a count was cut short."""
    records, rows = cut_lineage(records.select("record_id", "items")), []
    placed = {"global": policies.place_single(records), "minhash": policies.place_hashed(records, n, MinHash(K), T), "round_robin": policies.place_round_robin(records, n)}
    for name, placement in placed.items():
        placement = cut_lineage(placement)
        for support in supports:
            row = itemsets.pattern_counts(itemsets.closed_itemsets(records, support, placement))
            rows.append(cut_lineage(_tag(row, name, n).withColumn("support", F.lit(support))))
    return _union(rows)


def example_program(spark, sf_dir, n: int = 8) -> DataFrame:
    """W6: add, retrieve and process: records and items that each machine holds, from its own partition."""
    import pyarrow as pa

    def count(batches):
        seen: dict[int, list[int]] = {}
        for b in batches:
            for m, items in zip(b.column(b.schema.get_field_index("machine_id")).to_pylist(), b.column(b.schema.get_field_index("items")).to_pylist(), strict=True):
                row = seen.setdefault(m, [0, 0])
                row[0] += 1
                row[1] += len(items)
        yield pa.RecordBatch.from_arrays([pa.array(list(seen), pa.int32()), pa.array([v[0] for v in seen.values()], pa.int64()), pa.array([v[1] for v in seen.values()], pa.int64())], names=["machine_id", "records", "items"])

    with PlacementService(spark, n_machines=n) as service:
        service.add("documents", R.doc_tokens(spark, sf_dir), "minhash", "global")
        return cut_lineage(service.map_local("documents", count, "machine_id int, records long, items long"))


def loss_and_recovery(spark, sf_dir, n: int = 8, lost: int = 3) -> DataFrame:
    """W7: a machine's directory is deleted, verification notices, its successor's replica restores it."""
    with PlacementService(spark, n_machines=n) as service:
        service.add("pages", R.page_links(spark, sf_dir).select("record_id", "items"), "minhash", "global")
        service.replicate("pages", "itemsets")
        fs, p = service._fs(f"{service.save_path}/pages/records/machine_id={lost}")
        fs.delete(p, True)
        noticed = not service.verify_files("pages")
        service.recover("pages", lost)
        return spark.createDataFrame([(noticed, service.verify_files("pages"), service.verify_data("pages"))], "noticed boolean, files boolean, data boolean")


def euclidean(spark, sf_dir, k: int = 10) -> DataFrame:
    """W8: purity of k-means machines against the given labels."""
    vectors = R.vectors(spark, sf_dir)
    placed = policies.place(vectors, "euclidean", k).join(vectors.select("record_id", "meta.label"), "record_id")
    best = placed.groupBy("machine_id", "label").agg(F.count("*").alias("n")).groupBy("machine_id").agg(F.max("n").alias("hits"), F.sum("n").alias("n"))
    return best.agg(F.sum("n").alias("records"), F.round(F.sum("hits") / F.sum("n"), 6).alias("purity"))


def ablations(records: DataFrame, edges: DataFrame, graph: DataFrame, n: int = 8, n_queries: int = 1000) -> DataFrame:
    """W9: retention (transactions) by number of hashes, threshold, signature bound and capacity, and kept links (graph) by balance factor; one parameter moves at a time."""
    records, rows = cut_lineage(records.select("record_id", "items")), []
    moved = [("hashes", k, k, T, {}) for k in (4, 8, 16, 32)] + [("threshold", t, K, t, {}) for t in (10, 20, 50)]
    moved += [("signature_bound", w, K, T, {"bound": w}) for w in (500, 5000, 50_000)] + [("capacity", cap, K, T, {"cap_factor": cap}) for cap in (1.0, 1.1, 1.5, 8.0)]
    most, placed = max(m[2] for m in moved), {}
    signed = cut_lineage(MinHash(most, base="arrow").sign(records))  # a family of fewer hashes has the first of them
    for k, t in dict.fromkeys(m[2:4] for m in moved):  # settings of one grouping share its groups and one pass over them
        grouped = group_by_prefix(signed.select("record_id", "weight", *[f"h{j + 1}" for j in range(k)]), t)
        groups, mine = cut_lineage(number_groups(grouped)), [j for j, m in enumerate(moved) if m[2:4] == (k, t)]
        every = assign.assign_each(groups, records, [{"n_machines": n, **moved[j][4]} for j in mine], mode=policies.mode_of(groups))
        placed |= dict(zip(mine, every, strict=True))
    kept = _kept_and_spread(records, [placed[j] for j in range(len(moved))], [n] * len(moved), n_queries)
    labels = records.sparkSession.createDataFrame([(j, m[0], float(m[1])) for j, m in enumerate(moved)], "at int, parameter string, value double")
    rows.append(labels.join(kept, "at").orderBy("at").select("parameter", "value", F.col("retention").alias("kept"), "spread"))
    groups, edges = cut_lineage(policies.signature_groups(graph, MinHash(K), T)), cut_lineage(edges)
    for beta in (1.0, 0.75, 0.5, 0.0):
        placed = cut_lineage(assign.assign_by_links(groups, graph, n, balance=beta))
        row = measures.edge_cut(edges, placed).select(F.col("local_share").alias("kept")).crossJoin(measures.load_stats(placed, graph, n).select("spread"))
        rows.append(cut_lineage(row.select(F.lit("balance").alias("parameter"), F.lit(beta).alias("value"), "kept", "spread")))
    return _union(rows)


def _line_records(spark, d):
    return R.adjacency(R.line_graph(spark, d), R.doc_nodes(spark, d))


def _page_records(spark, d):
    pages = table(spark, d, "pages").select(F.col("page_id").alias("record_id"), "url")
    return R.adjacency(R.page_graph(spark, d), pages).join(pages.select("record_id", F.struct("url").alias("meta")), "record_id")


def _part_records(spark, d):
    return R.adjacency(R.part_graph(spark, d), table(spark, d, "part").select(F.col("p_partkey").alias("record_id")))


def _w1_sql(tok: str) -> str:
    """Baseline rows of W1 by SQL."""
    places = ", ".join(S.round_robin(n, name=f"p{n}") for n in MACHINES)
    row = lambda n: f"""SELECT 'round_robin' AS policy, {n} AS machines, (SELECT round(l.s / g.s, 6) FROM (SELECT sum(score) AS s FROM o WHERE n = 0 AND pos <= 20) g, (SELECT sum(score) AS s FROM o WHERE n = {n} AND pos <= 20) l) AS retention,
(SELECT round(stddev_pop(load) / avg(load), 6) FROM (SELECT m, coalesce(sum(len(items)), 0) AS load FROM range({n}) t(m) LEFT JOIN p{n} ON machine_id = m LEFT JOIN tok USING (record_id) GROUP BY m)) AS spread"""  # noqa: E731
    near = " UNION ALL ".join(f"SELECT {n} AS n, q, r, score FROM prs JOIN p{n} a ON a.record_id = q JOIN p{n} b ON b.record_id = r WHERE a.machine_id = b.machine_id" for n in MACHINES)
    return f"""WITH {tok}, {places}, {S.queries_cte(1000)}, {S.pairs_cte()}, every AS (SELECT 0 AS n, q, r, score FROM prs UNION ALL {near}),
o AS (SELECT n, score, row_number() OVER (PARTITION BY n, q ORDER BY score DESC, r) AS pos FROM every) {" UNION ALL ".join(row(n) for n in MACHINES)}"""


def _w2_sql(edges: str, nodes: str, order: str = "record_id") -> str:
    """Baseline rows of W2 by SQL; nodes is the table expression tok(record_id, items)."""
    places = ", ".join(f"{S.round_robin(n, name=f'r{n}')}, {S.by_bytes(n, order, name=f'o{n}')}" for n in MACHINES)
    row = lambda policy, p, n: f"""SELECT '{policy}' AS policy, {n} AS machines, (SELECT round(sum(CASE WHEN a.machine_id <> b.machine_id THEN 1 ELSE 0 END) / count(*) * 100, 6) FROM edges JOIN {p}{n} a ON a.record_id = src JOIN {p}{n} b ON b.record_id = dst) AS percent_cut,
(SELECT round(stddev_pop(load) / avg(load), 6) FROM (SELECT m, coalesce(sum(len(items)), 0) AS load FROM range({n}) t(m) LEFT JOIN {p}{n} ON machine_id = m LEFT JOIN tok USING (record_id) GROUP BY m)) AS spread"""  # noqa: E731
    return f"WITH {edges}, {nodes}, {places} " + " UNION ALL ".join(row(policy, p, n) for policy, p in (("round_robin", "r"), ("ordered", "o")) for n in MACHINES)


_PARTS = "tok AS (SELECT p_partkey AS record_id, coalesce(list_sort(list(dst) FILTER (dst IS NOT NULL)), []) AS items FROM part LEFT JOIN edges ON src = p_partkey GROUP BY 1)"
query("w1_neighborhoods")(lambda spark, d: neighborhoods(R.doc_tokens(spark, d)))
query("w1_neighborhoods_baseline", _w1_sql(S.TOK))(lambda spark, d: neighborhoods(R.doc_tokens(spark, d), hashed=False))
query("w1_graph_neighborhoods")(lambda spark, d: neighborhoods(_line_records(spark, d), kind="graph"))
query("w1_graph_neighborhoods_baseline", _w1_sql(f"{S.LINE_EDGES}, {S.ADJACENCY}"))(lambda spark, d: neighborhoods(_line_records(spark, d), kind="graph", hashed=False))
query("w2_cuts")(lambda spark, d: cuts(_line_records(spark, d)))
query("w2_cuts_baseline", _w2_sql(S.LINE_EDGES, S.ADJACENCY))(lambda spark, d: cuts(_line_records(spark, d), hashed=False))
query("w2_cuts_pages")(lambda spark, d: cuts(_page_records(spark, d), order=policies.url_key(F.col("meta.url"))))
query("w2_cuts_parts")(lambda spark, d: cuts(_part_records(spark, d)))
query("w2_cuts_parts_baseline", _w2_sql(S.PART_EDGES, _PARTS))(lambda spark, d: cuts(_part_records(spark, d), hashed=False))
query("w2_cuts_generated")(lambda spark, d: cuts(R.chained_pages(spark, d)))
query("w3_balance")(lambda spark, d: balance(_line_records(spark, d), R.line_graph(spark, d)))
query("w4_compression")(lambda spark, d: compression(R.page_links(spark, d)))
query("w4_compression_tokens")(lambda spark, d: compression(R.doc_tokens(spark, d)))
query("w4_compression_links")(lambda spark, d: compression(_line_records(spark, d), kind="graph"))
query("w5_patterns")(lambda spark, d: patterns(R.doc_tokens(spark, d), (0.6, 0.5)))
query("w5_patterns_attrs")(lambda spark, d: patterns(R.order_attrs(spark, d), (0.6, 0.5, 0.1)))
query("w5_patterns_pages")(lambda spark, d: patterns(R.page_links(spark, d), (0.6, 0.5, 0.1)))
query("w6_example_program")(example_program)
query("w7_loss_and_recovery", "SELECT true AS noticed, true AS files, true AS data")(loss_and_recovery)
query("w8_euclidean")(euclidean)
query("w9_ablations")(lambda spark, d: ablations(R.doc_tokens(spark, d), R.line_graph(spark, d), _line_records(spark, d)))
