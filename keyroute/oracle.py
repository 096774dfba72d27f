"""The registered queries in SQL, for DuckDB."""

from __future__ import annotations

SQL: dict[str, str] = {}

RUNS = """r AS (SELECT *, CAST(o_orderkey % 12 AS INTEGER) AS site, CAST(row_number() OVER (PARTITION BY o_orderkey % 12 ORDER BY o_totalprice NULLS FIRST, o_orderkey) - 1 AS BIGINT) AS local_rank FROM orders)"""
LAST = """z AS (SELECT site, max(local_rank) AS last FROM r GROUP BY site)"""


def sample(edge: str) -> str:
    at = "local_rank % 16 = 15 OR local_rank = last" if edge == "high" else "local_rank % 16 = 0"
    return f"""s AS (SELECT site, o_totalprice AS k, CASE WHEN local_rank // 16 = last // 16 THEN last % 16 + 1 ELSE 16 END AS w FROM r JOIN z USING (site) WHERE {at})"""


def cuts(tile: str = "ntile(12) OVER (ORDER BY k, w)", source: str = "s") -> str:
    return f"""c AS (SELECT CAST(tile - 1 AS INTEGER) AS range_id, max(k) AS high_incl FROM (SELECT k, {tile} AS tile FROM {source}) GROUP BY tile HAVING tile < 12)"""


ROUTED = """q AS (SELECT r.site, r.local_rank, r.o_orderkey, r.o_totalprice, CAST((SELECT count(*) FROM c WHERE c.high_incl < r.o_totalprice) AS INTEGER) AS range_id FROM r)"""
BASE = f"WITH {RUNS}, {LAST}, {sample('high')}, {cuts()}, {ROUTED}"
ORDERS = """SELECT CAST(row_number() OVER (ORDER BY o_totalprice NULLS FIRST, o_orderkey % 12, o_orderkey) AS BIGINT) AS pos, o_orderkey, o_totalprice FROM orders"""
LINE = "l_orderkey, l_linenumber, l_partkey, l_suppkey"


def ranked(table: str, order: str, fields: str, where: str = "true") -> str:
    return f"SELECT CAST(row_number() OVER (ORDER BY {order}) AS BIGINT) AS pos, {fields} FROM {table} WHERE {where}"


for name in ("krs_orders_price", "krs_key_file", "krs_packed_owners", "rrs_orders", "base_a_single_sorter", "base_b_single_merger", "base_c_merge_tree", "base_d_range_exchange", "base_native", "virtual_sink"):
    SQL[name] = ORDERS
SQL["krs_one_site"] = ranked("orders", "o_totalprice NULLS FIRST, o_orderkey", "o_orderkey, o_totalprice")
SQL["krs_lineitem_price"] = ranked("lineitem", f"l_extendedprice NULLS FIRST, l_orderkey % 12, {LINE}", f"l_extendedprice, {LINE}")
SQL["krs_multi_key_desc"] = ranked("lineitem", f"l_shipdate DESC NULLS LAST, l_quantity ASC NULLS FIRST, l_orderkey % 12, {LINE}", f"{LINE}, l_quantity")
SQL["krs_expr_predicate"] = ranked("lineitem", f"l_extendedprice * (1 - l_discount) NULLS FIRST, l_orderkey % 12, {LINE}", "l_orderkey, l_linenumber, l_extendedprice", "l_returnflag = 'R'")
SQL["krs_string_key"] = ranked("orders", "o_orderpriority NULLS FIRST, o_orderkey % 12, o_orderkey", "o_orderkey, o_orderpriority")
SQL["krs_timestamp_key"] = ranked("events", "ts NULLS FIRST, event_id % 12, event_id", "event_id, value")
SQL["krs_long_records"] = ranked("documents", "n_chars NULLS FIRST, doc_id % 12, doc_id", "doc_id, n_chars, CAST(length(text) AS BIGINT) AS text_length, md5(text) AS text_md5")
SQL["krs_own_names"] = f"SELECT pos AS place, o_orderkey, o_totalprice AS price, o_orderpriority AS priority FROM ({ORDERS}) JOIN orders USING (o_orderkey, o_totalprice)"
SQL["host_order"] = ORDERS
SQL["drain_order"] = f"SELECT pos, o_orderkey, true AS in_turn FROM ({ORDERS})"
SQL["krs_nulls_last"] = ranked("orders", "CASE WHEN o_orderkey % 97 = 0 THEN NULL WHEN o_orderkey % 89 = 0 THEN 'nan'::DOUBLE ELSE o_totalprice END ASC NULLS LAST, o_orderkey % 12, o_orderkey", "o_orderkey")

SQL["site_runs"] = f"WITH {RUNS} SELECT site, local_rank, o_orderkey, o_totalprice FROM r"
SQL["page_index"] = f"WITH {RUNS} SELECT site, local_rank // 16 AS page_no, min(o_totalprice) AS low_key, max(o_totalprice) AS high_key, min(local_rank) AS first_rank, count(*) AS n_rows FROM r GROUP BY ALL"
SQL["index_seek"] = f"WITH {RUNS}, {LAST}, {sample('high')}, {cuts()}, p AS (SELECT site, local_rank // 16 AS page_no, max(o_totalprice) AS high_key, min(local_rank) AS first_rank FROM r GROUP BY ALL) SELECT site, min(page_no) AS page_no, min(first_rank) AS first_rank FROM p WHERE high_key > (SELECT high_incl FROM c WHERE range_id = 5) GROUP BY site"
for edge in ("high", "low"):
    SQL[f"site_sample_{edge}"] = f"WITH {RUNS}, {LAST}, {sample(edge)} SELECT site, k FROM s"
SQL["site_sample_staggered"] = f"WITH {RUNS}, {LAST} SELECT site, o_totalprice AS k FROM r JOIN z USING (site) WHERE (local_rank + site * 16 // 12) % 16 = 15 OR (last < 15 AND local_rank = last)"
SQL["site_sample_every_kth"] = f"WITH {RUNS} SELECT site, o_totalprice AS k FROM r WHERE local_rank % 50 = 49"
SQL["site_sample_sketch"] = "SELECT CAST(o_orderkey % 12 AS INTEGER) AS site, CAST(20 AS BIGINT) AS n, true AS close FROM orders GROUP BY 1"
SQL["site_sample_reservoir"] = "SELECT CAST(o_orderkey % 12 AS INTEGER) AS site, CAST(least(20, count(*)) AS BIGINT) AS n, CAST(least(20, count(*)) AS BIGINT) AS different, CAST(least(20, count(*)) AS BIGINT) AS own FROM orders GROUP BY 1"
SQL["udaf_reservoir"] = "SELECT CAST(o_orderkey % 12 AS INTEGER) AS site, CAST(least(20, count(*)) AS BIGINT) AS n, CAST(least(20, count(*)) AS BIGINT) AS own FROM orders GROUP BY 1"
SQL["boundaries_sampled"] = f"WITH {RUNS}, {LAST}, {sample('high')}, {cuts()} SELECT * FROM c"
SQL["boundaries_low_edge"] = f"WITH {RUNS}, {LAST}, {sample('low')}, {cuts()} SELECT * FROM c"
SQL["boundaries_exact"] = f"WITH s AS (SELECT o_totalprice AS k, 1 AS w FROM orders), {cuts()} SELECT * FROM c"
SQL["boundaries_weighted"] = f"WITH {RUNS}, {LAST}, {sample('high')}, v AS (SELECT k, w, sum(w) OVER (ORDER BY k, w ROWS UNBOUNDED PRECEDING) - w AS below, sum(w) OVER () AS total FROM s), {cuts('least(floor(below * 12 / total) + 1, 12)', 'v')} SELECT * FROM c"
SQL["range_balance"] = BASE + " SELECT range_id, count(*) AS n_rows, round(count(*) * 12 / (SELECT count(*) FROM q), 4) AS ratio FROM q GROUP BY range_id"
SQL["range_balance_events"] = """WITH r AS (SELECT *, event_id % 12 AS site, row_number() OVER (PARTITION BY event_id % 12 ORDER BY ts, event_id) - 1 AS local_rank FROM events), z AS (SELECT site, max(local_rank) AS last FROM r GROUP BY site),
s AS (SELECT ts AS k, CASE WHEN local_rank // 16 = last // 16 THEN last % 16 + 1 ELSE 16 END AS w FROM r JOIN z USING (site) WHERE local_rank % 16 = 15 OR local_rank = last), """ + cuts() + """,
q AS (SELECT (SELECT count(*) FROM c WHERE c.high_incl < r.ts) AS range_id FROM r) SELECT CAST(range_id AS INTEGER) AS range_id, count(*) AS n_rows, round(count(*) * 12 / (SELECT count(*) FROM q), 4) AS ratio FROM q GROUP BY range_id"""
SQL["routed_keys"] = BASE + " SELECT site, range_id, count(*) AS n FROM q GROUP BY site, range_id"
SENT = "b AS (SELECT site, range_id, local_rank, CAST((row_number() OVER (PARTITION BY site, range_id ORDER BY local_rank) - 1) // 64 AS BIGINT) AS batch_no FROM q)"
SQL["round_robin_schedule"] = BASE + f", {SENT}, o AS (SELECT *, row_number() OVER (PARTITION BY site ORDER BY batch_no, range_id, local_rank) AS send_order FROM b) SELECT site, batch_no, range_id, count(*) AS n, min(send_order) AS first_sent FROM o GROUP BY ALL"
SQL["rotated_schedule"] = BASE + ", o AS (SELECT *, row_number() OVER (PARTITION BY site ORDER BY (range_id - site + 12) % 12, local_rank) AS send_order FROM q) SELECT site, range_id FROM o WHERE send_order = 1"
STEPS = "SELECT step, max(n) AS most, round(max(n) * 12 / sum(n), 4) AS ratio FROM (SELECT (send_order - 1) // {size} AS step, range_id, count(*) AS n FROM {source} GROUP BY ALL) GROUP BY step"
ALL_FIRST = "f AS (SELECT *, row_number() OVER (PARTITION BY site ORDER BY range_id, local_rank) AS send_order FROM q)"
SQL["sequential_schedule"] = BASE + f", {ALL_FIRST} " + STEPS.format(size=64, source="f")
SQL["owner_load"] = BASE + f", {SENT.replace('// 64', '// 16')}, o AS (SELECT *, row_number() OVER (PARTITION BY site ORDER BY batch_no, range_id, local_rank) AS send_order FROM b), {ALL_FIRST} SELECT *, 'round_robin' AS how FROM ({STEPS.format(size=192, source='o')}) UNION ALL SELECT *, 'sequential' AS how FROM ({STEPS.format(size=192, source='f')})"
SQL["pull_sequence"] = BASE + " SELECT range_id, row_number() OVER (PARTITION BY range_id ORDER BY o_totalprice, site, local_rank) AS pos_in_range, site FROM q"
SQL["udtf_slices"] = SQL["pull_sequence"]
SQL["ordered_sink"] = BASE + " SELECT row_number() OVER (ORDER BY o_totalprice, site, local_rank) AS pos, o_orderkey, range_id FROM q"
SQL["recovered_rank"] = "SELECT pos, site, CAST(row_number() OVER (PARTITION BY site ORDER BY pos) - 1 AS BIGINT) AS local_rank FROM (SELECT row_number() OVER (ORDER BY o_totalprice, o_orderkey % 12, o_orderkey) AS pos, CAST(o_orderkey % 12 AS INTEGER) AS site FROM orders)"
SQL["worked_example"] = """WITH e(site, run) AS (VALUES (1, 'ABGHHKLMNS'), (2, 'CDFFGMNPRSTW'), (3, 'ABCDEEJJKLPRTW')), k AS (SELECT site, generate_subscripts(string_split(run, ''), 1) AS n, unnest(string_split(run, '')) AS key FROM e)
SELECT row_number() OVER (ORDER BY key, site, n) AS pos, key, site FROM k"""
SQL["subphase_order"] = BASE + ", t AS (SELECT range_id // 3 AS subphase, count(*) AS n FROM q GROUP BY 1) SELECT CAST(subphase AS INTEGER) AS subphase, CAST(sum(n) OVER (ORDER BY subphase) - n + 1 AS BIGINT) AS first_pos, CAST(sum(n) OVER (ORDER BY subphase) AS BIGINT) AS last_pos, n FROM t"
SQL["key_file_pages"] = "WITH n AS (SELECT count(*) // 12 AS n FROM orders) SELECT 'records' AS file, CAST(ceil(n / floor(4086 / 64.0)) AS BIGINT) AS pages FROM n UNION ALL SELECT 'keys', CAST(ceil(n / floor(4086 / 8.0)) AS BIGINT) FROM n"
SQL["comparisons"] = "WITH n AS (SELECT count(*) AS n FROM orders) SELECT 'range_check' AS phase, n FROM n UNION ALL SELECT 'merge', n * 4 FROM n UNION ALL SELECT 'host', 0"

# The model, computed anew from its parameters.
SQL["cost_model_prototype"] = """WITH p AS (SELECT 16000.0 AS n, 950.0 AS ex, 150.0 AS eq, 150.0 AS dq, 4000.0 AS cm, 8000.0 AS io, 150.0 AS cp), c AS (SELECT *, ceil(n / floor(4086 / 64.0)) AS nb, ceil(n / floor(2048 / 8.0)) AS nk, ceil(n / floor(2048 / 64.0)) AS nr FROM p),
d AS (SELECT *, nb + ceil(nb / floor(4086 / 12.0)) AS reads FROM c),
e AS (SELECT *, reads * io + n * (ex + cp) + n * eq + 2 * nk * cm + n * dq + n * ceil(log2(12)) * cp AS mp, nb * io + n * ex + n * eq + nr * cm AS rp FROM d),
v AS (SELECT unnest([
{'name': 'base_pages', 'value': nb}, {'name': 'index_pages', 'value': reads - nb}, {'name': 'merge_reads', 'value': reads}, {'name': 'key_messages', 'value': nk}, {'name': 'return_messages', 'value': nr},
{'name': 'merge_io', 'value': reads * io / 1e6}, {'name': 'merge_extract', 'value': n * (ex + cp) / 1e6}, {'name': 'merge_enqueue', 'value': n * eq / 1e6}, {'name': 'merge_send', 'value': nk * cm / 1e6}, {'name': 'merge_receive', 'value': nk * cm / 1e6}, {'name': 'merge_dequeue', 'value': n * dq / 1e6}, {'name': 'merge_merge', 'value': n * 4 * cp / 1e6},
{'name': 'return_io', 'value': nb * io / 1e6}, {'name': 'return_extract', 'value': n * ex / 1e6}, {'name': 'return_enqueue', 'value': n * eq / 1e6}, {'name': 'return_send', 'value': nr * cm / 1e6},
{'name': 'merge_cpu_s', 'value': mp / 3.5e6}, {'name': 'merge_io_s', 'value': reads * 0.02}, {'name': 'merge_response_s', 'value': 2 * mp / 3.5e6}, {'name': 'return_cpu_s', 'value': rp / 3.5e6}, {'name': 'return_response_s', 'value': 2 * rp / 3.5e6}, {'name': 'sort_response_s', 'value': 45.0}, {'name': 'host_cpu_s', 'value': (192000 * dq + 6000 * cm) / 3.5e6}]) AS x FROM e)
SELECT x.name AS name, round(x.value, 4) AS value FROM v"""
TOTALS = """p AS (SELECT 1048576.0 AS a, 16384.0 AS n, 256.0 AS pg, 16384.0 AS pa, 0.044 AS t), f AS (SELECT *, (16 * 8000 + n * 1100 + 256 * 4000) / 4e6 AS scan, 16 * t AS scan_io,
(17 * 8000 + n * 1100 + n * 150 + n * 150 + n * 900) / 4e6 AS merge0, (pg / 16 * 8000 + pg * 950 + pg * 150 + pg * 4000) / 4e6 AS back, (a * 150 + a / 64 * 4000) / 32e6 AS host, (pa / 16 * 8000 + pa * 5100) / 4e6 AS serial, pa / 16 * t AS serial_io FROM p),
g AS (SELECT 'krs' AS algorithm, 5.1 + merge0 + 2 * 32 * 4000 / 4e6 + back AS cpu, 5.1 + merge0 + 2 * 32 * 4000 / 4e6 + host AS cpu_host, 1.8 + 17 * t + 16 * t AS io FROM f
UNION ALL SELECT 'rrs', 5.1 + merge0 + 2 * 256 * 4000 / 4e6 + back, 5.1 + merge0 + 2 * 256 * 4000 / 4e6 + host, 1.8 + 17 * t + 16 * t FROM f
UNION ALL SELECT 'base_a', scan + 436.0 + serial, scan + 436.0 + serial, scan_io + 160.1 + serial_io FROM f
UNION ALL SELECT 'base_b', scan + 5.1 + a * (62.5 + 450 + 900) / 4e6, scan + 5.1 + a * (62.5 + 450 + 900) / 4e6, scan_io + 1.8 FROM f
UNION ALL SELECT 'base_c', scan + 5.1 + a * (62.5 + 450 + 150) / 4e6, scan + 5.1 + a * (62.5 + 450 + 150) / 4e6, scan_io + 1.8 FROM f
UNION ALL SELECT 'base_d', scan + 5.1 + n * (62.5 + 150) / 4e6 + serial, scan + 5.1 + n * (62.5 + 150) / 4e6 + serial, scan_io + 1.8 + serial_io FROM f)"""
SQL["cost_table1"] = f"WITH {TOTALS} SELECT algorithm, round(cpu, 3) AS cpu, round(cpu_host, 3) AS cpu_host, round(io, 3) AS io, round(cpu + io, 3) AS total, round(cpu_host + io, 3) AS total_host FROM g"
ELAPSED = """5.1 + 1.8 + (17 * 8000 + 16384 * (1100 + 300) + 2 * 32 * 4000 + 16384 * ceil(log2({s})) * 150) / 4e6 + 17 * 0.044 + (256 / 16 * 8000 + 16384 * 1100 + 256 * 4000) / 4e6 + 16 * 0.044"""
KRS_MERGE = "merge0 + 2 * 32 * 4000 / 4e6 + 17 * t"
RRS_MERGE = "merge0 + 2 * 256 * 4000 / 4e6 + 17 * t"
SINGLE_MERGE, TREE_MERGE = "a * (62.5 + 450 + 900) / 4e6", "a * (62.5 + 450 + 150) / 4e6"
SENT_BYTES = (("krs", "8", KRS_MERGE), ("rrs", "64", RRS_MERGE), ("base_a", "64", "scan + scan_io"), ("base_b", "64", SINGLE_MERGE), ("base_c", "64 * 6", TREE_MERGE), ("base_d", "64", "scan + scan_io"))
SQL["burst_rate"] = f"WITH {TOTALS} " + " UNION ALL ".join(f"SELECT '{name}' AS algorithm, round(a * {width} / ({time}) / 1e6, 4) AS mb_a_second FROM f" for name, width, time in SENT_BYTES)
ALONE = (("krs", "1", "0"), ("rrs", "1", "0"), ("base_a", "scan + scan_io", "436.0 + 160.1 + serial + serial_io"), ("base_b", "scan + scan_io + 5.1 + 1.8", SINGLE_MERGE), ("base_c", "scan + scan_io + 5.1 + 1.8", TREE_MERGE), ("base_d", "scan + scan_io + 5.1 + n * (62.5 + 150) / 4e6 + 1.8", "serial + serial_io"))
SQL["utilisation"] = f"WITH {TOTALS} " + " UNION ALL ".join(f"SELECT '{name}' AS algorithm, round((64 * ({every}) + ({one})) / (64 * ({every} + {one})), 4) AS share FROM f" for name, every, one in ALONE)
SQL["cost_total_skew"] = f"WITH {TOTALS} SELECT CAST(z AS INTEGER) AS z, CAST(z AS DOUBLE) AS first_phase, round((6.9 * z + {KRS_MERGE} + back + 16 * t) / (6.9 + {KRS_MERGE} + back + 16 * t), 4) AS whole FROM f, (SELECT unnest([1, 2, 4, 8]) AS z)"
SQL["widths"] = "SELECT name, key, sink, CASE sink WHEN 'host' THEN 'krs' ELSE 'rrs' END AS choice FROM (VALUES ('lineitem', 'l_linenumber'), ('orders', 'o_totalprice'), ('orders', 'o_orderpriority'), ('documents', 'n_chars'), ('pages', 'url')) t(name, key), (VALUES ('host'), ('files')) s(sink)"
SQL["cost_growth"] = f"SELECT CAST(s AS INTEGER) AS sites, round(({ELAPSED.format(s='s')}) / ({ELAPSED.format(s='2')}), 4) AS model FROM (SELECT unnest([2, 4, 8, 16, 32, 64]) AS s)"
SQL["cost_skew"] = """WITH r AS (SELECT unnest([64, 200, 400, 1000, 2000]) AS record), z AS (SELECT unnest([1, 2, 4, 8]) AS z), h AS (SELECT unnest([false, true]) AS helped),
w AS (SELECT *, 8000 + floor(4086.0 / record) * 1100 AS own, 8000 + 2 * 4000 AS give, 2 * 4000 + floor(4086.0 / record) * 1100 AS take FROM r, z, h),
x AS (SELECT *, CASE WHEN helped AND own > give THEN least((z - 1) * own / ((own - give) + take / 11), z - 1) END AS x FROM w)
SELECT CAST(record AS INTEGER) AS record, CAST(z AS INTEGER) AS z, helped, round(CASE WHEN x IS NULL THEN z ELSE (own + greatest((z - 1 - x) * own + x * give, x * take / 11)) / own END, 2) AS degradation FROM x"""
SQL["comm_volume"] = "SELECT * FROM (VALUES ('krs', 8.0::DOUBLE, 64.0::DOUBLE), ('rrs', 64.0, 64.0), ('base_a', 64.0, 64.0), ('base_b', 64.0, 64.0), ('base_c', 64.0 * 6, 64.0), ('base_d', 64.0, 64.0)) t(algorithm, all_to_all_mb, to_host_mb)"
SQL["network_growth"] = "SELECT CAST(s AS INTEGER) AS sites, CAST(s * s AS DOUBLE) AS crossbar, s * log2(s) AS multistage, CAST(s AS DOUBLE) AS to_host FROM (SELECT unnest([2, 4, 8, 16, 32, 64]) AS s)"
SQL["pipeline_profile"] = "SELECT CAST(v AS INTEGER) AS v, round(19.8 / v, 4)::DOUBLE AS first_row, round(19.8 - 19.8 / v + 15.5, 4)::DOUBLE AS window, round(15.5 / (19.8 - 19.8 / v + 15.5), 4)::DOUBLE AS rate FROM (SELECT CAST(unnest([1, 2, 4, 8]) AS DOUBLE) AS v)"
SQL["model_error"] = "SELECT phase, what, round(m / x - 1, 4) AS error FROM (VALUES ('sort', 'cpu', 12.0::DOUBLE, 12.0::DOUBLE), ('merge', 'cpu', 9.9, 10.2), ('return', 'cpu', 6.2, 6.2), ('sort', 'response', 45.0, 44.7), ('merge', 'response', 19.8, 22.4)) t(phase, what, m, x)"

DEALT = f"p AS (SELECT CAST(greatest((row_number() OVER (ORDER BY {LINE}) - 1) % 15 - 3, 0) AS INTEGER) AS site FROM lineitem), s AS (SELECT site, count(*) AS n_rows FROM p GROUP BY site)"
SQL["skew_placement"] = f"WITH {DEALT} SELECT * FROM s"
SQL["skew_lengths"] = " UNION ALL ".join(f"SELECT '{name}' AS name, CAST({z} AS INTEGER) AS z, max(n) AS most, min(n) AS least FROM (SELECT count(*) AS n FROM (SELECT greatest((row_number() OVER (ORDER BY {key}) - 1) % {z + 11} - {z - 1}, 0) AS site FROM {name}) GROUP BY site)" for name, key in (("events", "event_id"), ("orders", "o_orderkey"), ("documents", "doc_id"), ("pages", "page_id")) for z in (1, 2, 4, 8))
SQL["node_loads"] = "SELECT CAST(o_orderkey % 12 // 2 AS INTEGER) AS node, count(DISTINCT o_orderkey % 12) AS n_sites, count(*) AS n_rows FROM orders GROUP BY 1"
SQL["merge_comparisons"] = BASE + " SELECT range_id, count(*) AS n, true AS bounded FROM q GROUP BY range_id"
SQL["comm_measured"] = " UNION ALL ".join(f"SELECT '{name}' AS name, '{a}' AS algorithm, count(*) AS moved_rows, {few} AS fewest_bytes FROM {name}" for name in ("orders", "documents", "pages") for a, few in (("krs", "true"), ("rrs", "false")))
TIED = f"""r AS (SELECT l_quantity AS k, CAST(l_orderkey % 12 AS INTEGER) AS site, row_number() OVER (PARTITION BY l_orderkey % 12 ORDER BY l_quantity, {LINE}) - 1 AS local_rank FROM lineitem), z AS (SELECT site, max(local_rank) AS last FROM r GROUP BY site)"""
SQL["range_balance_tie_split"] = f"""WITH {TIED}, s AS (SELECT r.* FROM r JOIN z USING (site) WHERE local_rank % 16 = 15 OR local_rank = last), x AS (SELECT * FROM r WHERE local_rank % 16 = 15),
c AS (SELECT max(k) AS k FROM (SELECT k, ntile(12) OVER (ORDER BY k) AS tile FROM s) GROUP BY tile HAVING tile < 12),
e AS (SELECT max({{'k': k, 'site': site, 'rank': local_rank}}) AS e FROM (SELECT *, ntile(12) OVER (ORDER BY k, site, local_rank) AS tile FROM x) GROUP BY tile HAVING tile < 12),
t AS (SELECT false AS tie_split, (SELECT count(*) FROM c WHERE c.k < r.k) AS range_id FROM r UNION ALL SELECT true, (SELECT count(*) FROM e WHERE e.e < {{'k': r.k, 'site': r.site, 'rank': r.local_rank}}) FROM r)
SELECT tie_split, round(max(n) * 12 / sum(n), 4) AS most FROM (SELECT tie_split, range_id, count(*) AS n FROM t GROUP BY ALL) GROUP BY tie_split"""
SQL["stream_static_ranges"] = "WITH c AS (SELECT max(value) AS v FROM (SELECT value, ntile(8) OVER (ORDER BY value) AS tile FROM events) GROUP BY tile HAVING tile < 8) SELECT CAST(range_id AS INTEGER) AS range_id, count(*) AS n FROM (SELECT (SELECT count(*) FROM c WHERE c.v < e.value) AS range_id FROM events e) GROUP BY range_id"
SQL["skew_merge_balance"] = "SELECT CAST(tile - 1 AS INTEGER) AS range_id, count(*) AS n_rows FROM (SELECT ntile(12) OVER (ORDER BY o_totalprice) AS tile FROM orders) GROUP BY tile"

SQL["topk"] = f"SELECT * FROM ({ORDERS}) WHERE pos <= 25"
SQL["slice_offset"] = f"SELECT * FROM ({ORDERS}) WHERE pos BETWEEN 1001 AND 1100"
SQL["quantile_at"] = f"SELECT pos, o_totalprice FROM ({ORDERS}) WHERE pos = (SELECT CAST(ceil(count(*) * 0.5) AS BIGINT) FROM orders)"
SQL["between_ranges"] = "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice BETWEEN 100000 AND 120000"
SQL["global_row_number"] = "SELECT row_number() OVER (ORDER BY o_orderdate, o_orderkey) AS pos, o_orderkey FROM orders"
SQL["global_running_sum"] = "SELECT row_number() OVER (ORDER BY o_orderkey) AS pos, CAST(sum(CAST(o_totalprice AS DECIMAL(18, 2))) OVER (ORDER BY o_orderkey ROWS UNBOUNDED PRECEDING) AS DOUBLE) AS running FROM orders"
SQL["sorted_distinct"] = "SELECT count(*) AS n, CAST(sum(length(text)) AS BIGINT) AS chars FROM (SELECT DISTINCT text FROM documents)"
SQL["sorted_group"] = "SELECT l_shipdate, count(*) AS n, CAST(sum(l_linenumber) AS BIGINT) AS lines FROM lineitem GROUP BY l_shipdate"
SQL["merge_join_orders_lineitem"] = "SELECT o_orderkey, l_linenumber, l_partkey, l_suppkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey"
SQL["asof_events"] = "WITH l AS (SELECT * FROM events WHERE event_type = 'purchase'), r AS (SELECT user_id, ts, value FROM events WHERE event_type != 'purchase') SELECT l.event_id, r.value AS last_value FROM l ASOF LEFT JOIN r ON l.user_id = r.user_id AND l.ts >= r.ts"
SQL["range_join_events"] = "WITH s AS (SELECT event_id AS low, event_id + 150 AS high FROM events WHERE event_id % 100 = 0) SELECT e.event_id, s.low FROM events e JOIN s ON e.event_id >= s.low AND e.event_id < s.high"

SQL["agg_rollup"] = "SELECT l_returnflag, l_linestatus, CAST(sum(CAST(l_quantity AS DECIMAL(18, 2))) AS DOUBLE) AS quantity, CAST(grouping_id(l_returnflag, l_linestatus) AS BIGINT) AS level FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)"
SQL["agg_cube"] = "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(grouping_id(l_returnflag, l_linestatus) AS BIGINT) AS level FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)"
SQL["agg_grouping_sets"] = "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())"
SQL["agg_pivot"] = "SELECT o_orderpriority, nullif(count(*) FILTER (o_orderstatus = 'F'), 0) AS F, nullif(count(*) FILTER (o_orderstatus = 'O'), 0) AS O, nullif(count(*) FILTER (o_orderstatus = 'P'), 0) AS P FROM orders GROUP BY o_orderpriority"
SQL["agg_unpivot"] = f"SELECT {LINE}, 'l_discount' AS what, l_discount AS share FROM lineitem UNION ALL SELECT {LINE}, 'l_tax', l_tax FROM lineitem"
SQL["agg_having"] = "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 12"
SQL["agg_filter_clause"] = "SELECT l_returnflag, count(*) FILTER (l_quantity > 25) AS large, count(*) AS n FROM lineitem GROUP BY l_returnflag"
SQL["agg_distinct"] = "SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_returnflag"
SQL["agg_percentile"] = "SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 4) AS median FROM lineitem GROUP BY l_returnflag"
SQL["agg_stats"] = "SELECT o_orderstatus, min(o_totalprice) AS least, max(o_totalprice) AS most, round(avg(o_totalprice), 4) AS mean, round(stddev_samp(o_totalprice), 4) AS deviation, round(var_samp(o_custkey), 2) AS spread FROM orders GROUP BY o_orderstatus"
SQL["agg_max_by"] = "SELECT o_orderpriority, arg_max(o_orderkey, {'a': o_totalprice, 'b': o_orderkey}) AS best FROM orders GROUP BY o_orderpriority"
SQL["agg_collect"] = "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey"
WIN = "OVER (PARTITION BY o_custkey ORDER BY o_orderpriority NULLS FIRST)"
SQL["win_rank_family"] = f"SELECT o_orderkey, rank() {WIN} AS rank, dense_rank() {WIN} AS dense, round(percent_rank() {WIN}, 6) AS part, round(cume_dist() {WIN}, 6) AS cume FROM orders"
SQL["win_ntile"] = "SELECT o_orderkey, o_orderstatus, CAST(ntile(10) OVER (PARTITION BY o_orderstatus ORDER BY o_orderkey) AS INTEGER) AS tile FROM orders"
USER = "PARTITION BY user_id ORDER BY event_id"
SQL["win_lag_lead"] = f"SELECT event_id, user_id, lag(event_id) OVER ({USER}) AS before, lead(event_id, 2) OVER ({USER}) AS after FROM events"
WHOLE = f"OVER ({USER} ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"
SQL["win_first_last_nth"] = f"SELECT event_id, user_id, first_value(value) {WHOLE} AS first, last_value(value) {WHOLE} AS last, nth_value(value, 3) {WHOLE} AS third FROM events"
SQL["win_rows_frame"] = "SELECT o_orderkey, CAST(sum(CAST(o_totalprice AS DECIMAL(18, 2))) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS DOUBLE) AS total FROM orders"
SQL["win_range_frame"] = "SELECT o_orderkey, o_custkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 1000 PRECEDING AND CURRENT ROW) AS near FROM orders"
SQL["topk_per_group"] = "SELECT * FROM (SELECT o_orderkey, o_custkey, o_totalprice, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) WHERE rn <= 3"

SIDES = "WITH c AS (SELECT c_custkey, c_nationkey FROM customer WHERE c_custkey % 3 != 0), o AS (SELECT o_orderkey, o_custkey FROM orders WHERE o_orderkey % 5 != 0) SELECT {what} FROM c {how} JOIN o ON c_custkey = o_custkey"
for name, how in (("inner", ""), ("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL"), ("broadcast", ""), ("shuffle_hash", ""), ("merge", "")):
    SQL[f"join_{name}"] = SIDES.format(what="c.*, o.*", how=how)
for name in ("semi", "anti"):
    SQL[f"join_{name}"] = SIDES.format(what="c.*", how=name.upper())
SQL["join_cross"] = "SELECT n_name, r_name FROM nation, region"
SQL["join_theta"] = "SELECT n_name, n_regionkey, r_regionkey FROM nation JOIN region ON n_regionkey > r_regionkey"
for op in ("union", "union_all", "intersect", "intersect_all", "except", "except_all"):
    SQL[f"set_{op}"] = f"SELECT c_nationkey AS k FROM customer WHERE c_nationkey < 20 {op.replace('_', ' ').upper()} SELECT s_nationkey AS k FROM supplier WHERE s_nationkey > 5"
SQL["filter_predicates"] = "SELECT o_orderkey FROM orders WHERE (o_totalprice BETWEEN 50000 AND 150000 AND o_orderstatus IN ('F', 'O') AND o_orderpriority LIKE '%-%') OR o_custkey IS NULL OR NOT (o_orderkey > 40)"
for fmt in ("csv", "json", "orc"):
    SQL[f"scan_{fmt}_roundtrip"] = "SELECT * FROM nation"

SQL["fn_string"] = "SELECT p_partkey, upper(p_name) AS up, lower(p_name) AS low, substring(p_name, 2, 4) AS cut, concat_ws('-', p_name, 'x') AS joined, trim('  ' || p_name, ' ') AS trimmed, length(p_name) AS len, p_name LIKE '%a%' AS has_a, regexp_extract(p_name, '([0-9]+)', 1) AS digits, split_part(p_name, ' ', 1) AS first_word, lpad(p_name, 24, '*') AS padded FROM part"
SQL["fn_date"] = "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS month_start, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days_since, CAST(CAST(o_orderdate AS DATE) + 30 AS VARCHAR) AS later, quarter(o_orderdate) AS q, day(o_orderdate) AS dom, CAST(CAST(CAST(o_orderdate AS DATE) + INTERVAL 12 MONTH AS DATE) AS VARCHAR) AS next_year FROM orders"
SQL["fn_math"] = f"SELECT {LINE}, round(l_extendedprice * (1 - l_discount), 6) AS rounded, CAST(floor(l_extendedprice) AS BIGINT) AS down, CAST(ceil(l_extendedprice) AS BIGINT) AS up, abs(-l_extendedprice) AS size, round(ln(l_extendedprice), 6) AS log, round(pow(l_discount, 2), 8) AS squared, CAST(floor(l_extendedprice) AS BIGINT) % 97 AS rest, CAST(least(greatest(floor(l_extendedprice / 10000) + 1, 0), 11) AS BIGINT) AS bucket, greatest(l_extendedprice, l_discount) AS most, least(l_extendedprice, l_discount) AS least FROM lineitem"
SQL["fn_array"] = "SELECT vec_id, CAST(len(list_filter(embedding, lambda v: v > 0)) AS BIGINT) AS positive, round(list_sum(list_transform(embedding, lambda v: CAST(v AS DOUBLE))), 4) AS total, list_max(embedding) AS largest, list_min(embedding) AS smallest, embedding[2] AS second, len(embedding) AS n FROM embeddings"
SQL["fn_map"] = "SELECT o_orderkey, 'key,value' AS keys, CAST(o_orderkey AS VARCHAR) AS key_text, o_orderpriority AS value_text, CAST(NULL AS VARCHAR) AS absent, CAST(2 AS BIGINT) AS entries FROM orders"
SQL["fn_json"] = "SELECT event_id, json_extract_string(props, '$.k') AS raw, json_extract_string(props, '$.k') AS parsed, json_extract_string(props, '$.k') AS again FROM events"
SQL["fn_null"] = "WITH v AS (SELECT o_orderkey, o_totalprice, CASE WHEN o_orderkey % 97 = 0 THEN NULL ELSE o_totalprice END AS value FROM orders) SELECT o_orderkey, value, coalesce(value, -1) AS filled, value IS NULL AS is_missing, CASE WHEN value IS NULL THEN 'none' WHEN value > 100000 THEN 'high' ELSE 'low' END AS kind, nullif(o_totalprice, 0) AS nullified FROM v"
SQL["udf_order_key"] = "SELECT row_number() OVER (ORDER BY o_totalprice, o_orderkey) AS pos, o_orderkey FROM orders"

SQL["stream_tumbling"] = "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL"
SQL["stream_sliding"] = "SELECT start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 30 MINUTE, ts) - unnest([INTERVAL 0 MINUTE, INTERVAL 30 MINUTE]) AS start FROM events) GROUP BY start"
SQL["stream_session"] = "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM g) SELECT min(ts) AS start, user_id, count(*) AS n FROM s GROUP BY user_id, session"
SQL["stream_dedup"] = "SELECT event_id FROM events"
SQL["stream_sorted_runs"] = "SELECT row_number() OVER (ORDER BY value NULLS FIRST, event_id) AS pos, event_id, value FROM events"
SQL["stream_update"] = "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, count(*) AS n, CAST(4 AS INTEGER) AS batches FROM events GROUP BY start"
SQL["stream_filter"] = "SELECT event_id, user_id, value FROM events WHERE event_type = 'purchase' AND value > 10"
SQL["stream_interval_join"] = "SELECT l.user_id, l.event_id AS left_id, r.event_id AS right_id FROM events l JOIN events r ON l.user_id = r.user_id AND r.ts >= l.ts AND r.ts <= l.ts + INTERVAL 1 HOUR WHERE l.event_type = 'click' AND r.event_type = 'purchase'"
