"""SQL pieces of the twins: common table expressions that state the same definitions as the DataFrame code."""

from __future__ import annotations

from colocate.functions.hashing import EMPTY, PAD, PRIME, UNRANKED, affine_seeds, affine_sql, record_coin_sql
from colocate.operators.policies import ring_points

WORD = "CAST('0x' || substr(md5({w}), 1, 7) AS BIGINT)"


def word(w: str) -> str:
    return WORD.format(w=w)


TOK = rf"""tok AS (SELECT doc_id AS record_id, list_sort(list_distinct(list_transform(list_distinct(regexp_extract_all(lower(coalesce(text, '')), '\p{{L}}+')), lambda w: {word("w")}))) AS items FROM documents)"""
LINKS = f"""tok AS (SELECT page_id AS record_id, list_sort(list_distinct(list_transform(list_distinct(regexp_extract_all(coalesce(html, ''), 'href="([^"]*)"', 1)), lambda w: {word("w")}))) AS items FROM pages)"""
ORDERS = "tok AS (SELECT l_orderkey AS record_id, list_sort(list(DISTINCT l_partkey)) AS items FROM lineitem GROUP BY 1)"
CUSTOMERS = "tok AS (SELECT o_custkey AS record_id, list_sort(list(DISTINCT l_partkey)) AS items FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1)"
ATTRS = f"""tok AS (SELECT record_id, list_sort(list(DISTINCT {word("w")})) AS items FROM (SELECT l_orderkey AS record_id, unnest([p_brand, p_type, o_orderpriority, l_returnflag]) AS w
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey) GROUP BY 1)"""
LINE_EDGES = """lines AS (SELECT DISTINCT doc_id AS v, trim(line) AS key FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line)) >= 20),
big AS (SELECT key FROM lines GROUP BY key HAVING count(*) BETWEEN 2 AND 50),
edges AS (SELECT DISTINCT a.v AS src, b.v AS dst FROM lines a JOIN big USING (key) JOIN lines b USING (key) WHERE a.v <> b.v)"""
PAGE_EDGES = """hrefs AS (SELECT page_id AS v, regexp_extract(url, '^[a-zA-Z]+://([^/?#]+)', 1) AS host, unnest(list_distinct(regexp_extract_all(html, 'href="([^"]*)"', 1))) AS href FROM pages),
rare AS (SELECT href FROM hrefs GROUP BY href HAVING count(*) BETWEEN 2 AND 20),
edges AS (SELECT a.v AS src, b.v AS dst FROM hrefs a JOIN hrefs b USING (host, href) WHERE a.v <> b.v
          UNION SELECT a.v, b.v FROM hrefs a JOIN rare USING (href) JOIN hrefs b USING (href) WHERE a.v <> b.v)"""
CHAINS = """hrefs AS (SELECT page_id AS v, unnest(list_distinct(regexp_extract_all(coalesce(html, ''), 'href="([^"]*)"', 1))) AS href FROM pages),
edges AS (SELECT DISTINCT v AS src, dst FROM (SELECT v, lead(v) OVER (PARTITION BY href ORDER BY v) AS dst FROM hrefs) WHERE dst IS NOT NULL),
tok AS (SELECT p.page_id AS record_id, coalesce(list_sort(list(dst) FILTER (dst IS NOT NULL)), []) AS items FROM pages p LEFT JOIN edges ON src = p.page_id GROUP BY 1)"""
PART_EDGES = "edges AS (SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM lineitem a JOIN lineitem b USING (l_orderkey) WHERE a.l_partkey <> b.l_partkey)"
ADJACENCY = "tok AS (SELECT d.doc_id AS record_id, coalesce(list_sort(list(dst) FILTER (dst IS NOT NULL)), []) AS items FROM documents d LEFT JOIN edges ON src = d.doc_id GROUP BY 1)"


def sig(k: int = 8, seed: int = 1, name: str = "sig", src: str = "tok") -> str:
    entries = ", ".join(f"coalesce(list_min(list_transform(items, lambda x: {affine_sql('x', a, b)})), {EMPTY}) AS h{j + 1}" for j, (a, b) in enumerate(affine_seeds(k, seed)))
    return f"{name} AS (SELECT record_id, len(items) AS weight, {entries} FROM {src})"


def groups(k: int = 8, t: int = 20, skip_last: bool = False, key: str = "", src: str = "sig") -> str:
    """grp(record_id, weight, depth, prefix, group_size)."""
    k = k - 1 if skip_last else k
    head = f"{key}, " if key else ""
    counts = ", ".join(f"count(*) OVER (PARTITION BY {head}{', '.join(f'h{i}' for i in range(1, j + 1))}) AS n{j}" for j in range(1, k + 1))
    case = lambda f: f(k) if k == 1 else "CASE " + " ".join(f"WHEN n{j} < {t} THEN {f(j)}" for j in range(1, k)) + f" ELSE {f(k)} END"
    return f"""cnt AS (SELECT *, {counts} FROM {src}),
grp AS (SELECT record_id, weight, {head}{case(str)} AS depth, {case(lambda j: "[" + ", ".join(f"h{i}" for i in range(1, j + 1)) + "]")} AS prefix, {case(lambda j: f"n{j}")} AS group_size FROM cnt)"""


RANKS = """hist AS (SELECT item, count(*) AS n FROM (SELECT unnest(items) AS item FROM smp) GROUP BY item),
rnk AS (SELECT item, n, row_number() OVER (ORDER BY n DESC, item) - 1 AS rank FROM hist)"""
RANKED = f"""ranked AS (SELECT t.record_id, len(any_value(t.items)) AS weight, list_sort(list(coalesce(rank, u.item + {UNRANKED})) FILTER (u.item IS NOT NULL)) AS ranks
  FROM tok t LEFT JOIN (SELECT record_id, unnest(items) AS item FROM tok) u USING (record_id) LEFT JOIN rnk ON rnk.item = u.item GROUP BY t.record_id)"""


def sample(fraction: float) -> str:
    return "smp AS (SELECT * FROM tok)" if fraction >= 1 else f"smp AS (SELECT * FROM tok WHERE {record_coin_sql('record_id')} < {int(fraction * EMPTY)})"


def rank_entries(k: int) -> str:
    return ", ".join(f"coalesce(ranks[{j + 1}], {PAD}) AS h{j + 1}" for j in range(k))


def geometric(bins: int) -> str:
    """bins(record_id, bin) from ranked."""
    begin = "least(width - (width >> least(r - last - 1, 61)), width - 1)"
    return f"""steps AS (SELECT record_id, unnest(ranks) AS r, generate_subscripts(ranks, 1) AS pos FROM ranked),
walk AS (SELECT record_id, 1 AS pos, CAST(0 AS BIGINT) AS low, CAST({bins} AS BIGINT) AS width, CAST(-1 AS BIGINT) AS last FROM ranked
  UNION ALL SELECT w.record_id, w.pos + 1, low + {begin}, greatest(least(width - (width >> (least(r - last - 1, 61) + 1)), width) - {begin}, 1), r
  FROM walk w JOIN steps s ON s.record_id = w.record_id AND s.pos = w.pos WHERE width > 1),
bins AS (SELECT record_id, arg_max(low, pos) AS bin FROM walk GROUP BY record_id)"""


def queries_cte(n: int, seed: int = 21, src: str = "tok") -> str:
    return f"qs AS (SELECT record_id, items FROM {src} ORDER BY {record_coin_sql('record_id', seed)}, record_id LIMIT {n})"


PAIRS = """qi AS (SELECT record_id AS q, len(items) AS qn, unnest(items) AS item FROM qs),
ri AS (SELECT record_id AS r, len(items) AS rn, unnest(items) AS item FROM {src}),
prs AS (SELECT q, r, (count(*) * 1000000) // (qn + rn - count(*)) AS score FROM ri JOIN qi USING (item) WHERE q <> r GROUP BY q, r, qn, rn)"""


def pairs_cte(src: str = "tok") -> str:
    return PAIRS.format(src=src)


def retention(place: str, n: int = 100, k: int = 20, tok: str = TOK) -> str:
    """From tok and plc(record_id, machine_id)."""
    return f"""WITH RECURSIVE {tok}, {place}, {queries_cte(n)}, {pairs_cte()},
b AS (SELECT q, r, score, x.machine_id = y.machine_id AS near FROM prs JOIN plc x ON x.record_id = q JOIN plc y ON y.record_id = r),
o AS (SELECT *, row_number() OVER (PARTITION BY q ORDER BY score DESC, r) AS pos, row_number() OVER (PARTITION BY q, near ORDER BY score DESC, r) AS npos FROM b),
s AS (SELECT CAST(coalesce(sum(score) FILTER (pos <= {k}), 0) AS BIGINT) AS global_sum, CAST(coalesce(sum(score) FILTER (near AND npos <= {k}), 0) AS BIGINT) AS local_sum FROM o)
SELECT global_sum, local_sum, round(local_sum / greatest(global_sum, 1), 6) AS retention FROM s"""


def round_robin(n: int, src: str = "tok", name: str = "plc") -> str:
    return f"{name} AS (SELECT record_id, CAST(record_id % {n} AS INTEGER) AS machine_id FROM {src})"


def random_place(n: int, src: str = "tok", name: str = "plc", seed: int = 77) -> str:
    return f"{name} AS (SELECT record_id, CAST({record_coin_sql('record_id', seed)} % {n} AS INTEGER) AS machine_id FROM {src})"


def serial(n: int, src: str = "tok", name: str = "plc") -> str:
    return f"{name} AS (SELECT record_id, CAST(floor((row_number() OVER (ORDER BY record_id) - 1) * {n} / count(*) OVER ()) AS INTEGER) AS machine_id FROM {src})"


def by_bytes(n: int, key: str, src: str = "tok", name: str = "plc") -> str:
    return f"""{name} AS (SELECT record_id, CAST(least((before * {n}) // greatest(total, 1), {n - 1}) AS INTEGER) AS machine_id FROM (SELECT record_id,
  CAST(coalesce(sum(len(items) * 8) OVER (ORDER BY {key}, record_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS before, CAST(sum(len(items) * 8) OVER () AS BIGINT) AS total FROM {src}))"""


def ring(n: int, virtual: int = 8, seed: int = 13) -> str:
    points = ring_points(n, virtual, seed)
    values = ", ".join(f"({p}, {m})" for p, m in points)
    return f"""pts(pos, m) AS (VALUES {values}), crd AS (SELECT record_id, {record_coin_sql("record_id", seed + 1)} AS coin FROM tok),
plc AS (SELECT record_id, CAST(coalesce((SELECT m FROM pts WHERE pos >= coin ORDER BY pos LIMIT 1), {points[0][1]}) AS INTEGER) AS machine_id FROM crd)"""


def cut(place: str, edges: str) -> str:
    return f"""WITH RECURSIVE {edges}, {place},
c AS (SELECT count(*) AS edges, CAST(coalesce(sum(CASE WHEN a.machine_id <> b.machine_id THEN 1 ELSE 0 END), 0) AS BIGINT) AS cut FROM edges JOIN plc a ON a.record_id = src JOIN plc b ON b.record_id = dst)
SELECT edges, cut, round(cut / greatest(edges, 1) * 100, 6) AS percent_cut, round(1 - cut / greatest(edges, 1), 6) AS local_share FROM c"""


def loads(place: str, n: int, tok: str = TOK) -> str:
    return f"""WITH RECURSIVE {tok}, {place}, l AS (SELECT m, coalesce(sum(len(items)), 0) AS load FROM range({n}) t(m) LEFT JOIN plc ON plc.machine_id = m LEFT JOIN tok USING (record_id) GROUP BY m)
SELECT CAST(sum(load) AS BIGINT) AS total, CAST(max(load) AS BIGINT) AS most, round(avg(load), 6) AS mean, round(stddev_pop(load), 6) AS stddev, round(stddev_pop(load) / avg(load), 6) AS spread, round(max(load) / avg(load), 6) AS max_ratio FROM l"""


def closed(support: float, tok: str = TOK, place: str = "plc AS (SELECT record_id, CAST(0 AS INTEGER) AS machine_id FROM tok)") -> str:
    return f"""WITH RECURSIVE {tok}, {place},
it AS (SELECT machine_id, record_id, unnest(items) AS item FROM tok JOIN plc USING (record_id)),
mn AS (SELECT machine_id, CAST(ceil(round(count(*) * {support}, 9)) AS BIGINT) AS least FROM plc GROUP BY machine_id),
f AS (SELECT machine_id, item, list(record_id) AS recs, any_value(least) AS least FROM it JOIN mn USING (machine_id) GROUP BY machine_id, item HAVING count(*) >= any_value(least)),
s AS (SELECT machine_id, [item] AS items, item AS last, recs, least FROM f
  UNION ALL SELECT s.machine_id, list_append(s.items, f.item), f.item, list_intersect(s.recs, f.recs), s.least FROM s JOIN f ON f.machine_id = s.machine_id AND f.item > s.last WHERE len(list_intersect(s.recs, f.recs)) >= s.least)
SELECT machine_id, len(recs) AS support, array_to_string(items, ',') AS itemset, false AS truncated FROM s
WHERE NOT EXISTS (SELECT 1 FROM f WHERE f.machine_id = s.machine_id AND NOT list_contains(s.items, f.item) AND len(list_intersect(s.recs, f.recs)) = len(s.recs))"""


def assigned(n: int, kind: str, cap_factor: float = 1.1, balance: float = 1.0, name: str = "plc") -> str:
    """plc(record_id, machine_id) from tok and grp by a walk over the groups in number order: state is the machine of each earlier group and the machines' loads.

    links: votes are the group's links to records of earlier groups. content: votes are the items of the group that a machine holds.
    """
    if kind == "links":
        earlier = f"""{name}_e AS (SELECT a.g, b.g AS h, count(*) AS v FROM (SELECT g, unnest(items) AS dst FROM {name}_g JOIN tok USING (record_id)) a JOIN {name}_g b ON b.record_id = dst WHERE b.g < a.g GROUP BY 1, 2),
{name}_v AS (SELECT g, list({{'h': h, 'v': v}}) AS votes FROM {name}_e GROUP BY g)"""
        votes = "coalesce(CAST(list_sum(list_transform(list_filter(votes, lambda x: placed[x.h + 1] = m), lambda x: x.v)) AS BIGINT), 0)"
        fits = "c[1] < 0 AND c[2] < cap"
    else:
        earlier = f"""{name}_i AS (SELECT DISTINCT g, unnest(items) AS item FROM {name}_g JOIN tok USING (record_id)),
{name}_h AS (SELECT a.g, a.item, list(b.g) AS hs FROM {name}_i a JOIN {name}_i b ON b.item = a.item AND b.g < a.g GROUP BY 1, 2),
{name}_v AS (SELECT g, list(hs) AS votes FROM {name}_h GROUP BY g)"""
        votes = "coalesce(CAST(len(list_filter(votes, lambda hs: len(list_filter(hs, lambda h: placed[h + 1] = m)) > 0)) AS BIGINT), 0)"
        fits = "c[2] < cap"
    follows = f"({record_coin_sql('w.g + 1', 41)} < {balance * PRIME})" if balance < 1 else "true"
    return f"""{name}_g AS (SELECT record_id, dense_rank() OVER (ORDER BY prefix) - 1 AS g FROM grp),
{name}_w AS (SELECT g, CAST(sum(len(items)) AS BIGINT) AS weight FROM {name}_g JOIN tok USING (record_id) GROUP BY g),
{earlier},
{name}_s AS (SELECT g, weight, votes, (SELECT CAST({cap_factor} AS DOUBLE) * sum(weight) / {n} FROM {name}_w) AS cap FROM {name}_w LEFT JOIN {name}_v USING (g)),
{name}_walk AS (SELECT CAST(-1 AS BIGINT) AS g, CAST([] AS BIGINT[]) AS placed, CAST([{", ".join("0" for _ in range(n))}] AS BIGINT[]) AS loads
  UNION ALL SELECT g, list_append(placed, best), list_transform(loads, lambda x, i: x + CASE WHEN i = best + 1 THEN weight ELSE 0 END) FROM (
    SELECT g, weight, placed, loads, CASE WHEN len(cand) > 0 AND follows THEN list_sort(cand)[1][3] ELSE list_sort(list_transform(range({n}), lambda m: [loads[m + 1], m]))[1][2] END AS best FROM (
      SELECT s.g, weight, placed, loads, {follows} AS follows, list_filter(list_transform(range({n}), lambda m: [-{votes}, loads[m + 1], m]), lambda c: {fits}) AS cand FROM {name}_walk w JOIN {name}_s s ON s.g = w.g + 1))),
{name}_end AS (SELECT placed FROM {name}_walk ORDER BY g DESC LIMIT 1),
{name} AS (SELECT record_id, CAST(placed[g + 1] AS INTEGER) AS machine_id FROM {name}_g, {name}_end)"""
