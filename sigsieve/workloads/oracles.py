"""DuckDB SQL for the queries that SQL can express, over views named like the tables."""

from __future__ import annotations

from sigsieve.sources.families import PLANTED

PASSAGES = "SELECT doc_id, item_id AS sig_id FROM documents JOIN benchmark ON contains(documents.text, benchmark.text)"

#: Representative grams of the benchmark passages (b = 2, beta = 6), as hex strings.
RS = """h AS (SELECT item_id sig_id, hex(text) h FROM benchmark),
p AS (SELECT sig_id, h, unnest(range(1, greatest(length(h) // 2 - 7, 0) + 1)) i FROM h),
rs AS (SELECT sig_id, CAST('0x' || g AS BIGINT) gram, min(i) - 1 off, arg_min(t, i) tail
  FROM (SELECT sig_id, i, substr(h, 2 * i - 1, 4) g, substr(h, 2 * i + 3, 12) t FROM p) GROUP BY sig_id, g),
freq AS (SELECT gram, count(*) freq FROM rs GROUP BY gram),
rk AS (SELECT gram, freq, CAST(row_number() OVER (ORDER BY freq DESC, gram) AS INTEGER) rank FROM freq)"""
FIRST = RS + """,
alloc AS (SELECT sig_id, arg_min(gram, rank) gram, arg_min(tail, rank) tail FROM rs JOIN rk USING (gram) GROUP BY sig_id),
q AS (SELECT DISTINCT regexp_replace(lpad(printf('%X', gram), 4, '0') || tail, '(..)', '\\1,', 'g') q FROM alloc)"""
CAND = FIRST + """,
cand AS (SELECT DISTINCT doc_id FROM (SELECT doc_id, regexp_replace(hex(text), '(..)', '\\1,', 'g') x FROM documents) JOIN q ON contains(x, q)),
fl AS (SELECT d.*, CAST(strlen(text) AS BIGINT) n_bytes, c.doc_id IS NOT NULL is_candidate FROM documents d LEFT JOIN cand c USING (doc_id))"""
RATE = """count(*) items, count(*) FILTER (is_candidate) candidates, CAST(coalesce(sum(n_bytes) FILTER (is_candidate), 0) AS BIGINT) candidate_bytes,
  round(1 - count(*) FILTER (is_candidate) / count(*), 6) filter_rate, round(1 - coalesce(sum(n_bytes) FILTER (is_candidate), 0) / nullif(sum(n_bytes), 0), 6) byte_filter_rate"""
CENTS = "CAST(round(value * 100) AS BIGINT)"
PACKET = f"(event_type || '|' || ({CENTS} // 100) || '.' || lpad(CAST({CENTS} % 100 AS VARCHAR), 2, '0') || '|' || props)"
RULES = "(SELECT k * 10000 + v sig_id, event_type || '|' || v || '.' p FROM (SELECT event_type, row_number() OVER (ORDER BY event_type) k FROM (SELECT DISTINCT event_type FROM events)) CROSS JOIN (SELECT unnest(range(300, 540)) v))"
QUOTED = [(k, p.replace("'", "''")) for k, p in PLANTED]


def planted(table: str, key: str, text: str) -> str:
    return " UNION ALL ".join(f"SELECT {key}, CAST({k} AS BIGINT) sig_id FROM {table} WHERE regexp_matches({text}, '{p}')" for k, p in QUOTED)


GAP = """SELECT doc_id, sig_id FROM documents JOIN (
  SELECT item_id * 1000 + i sig_id, a || '[^\\n]{1,40}' || b p FROM (
    SELECT item_id, i, substr(text, i, 10) a, substr(text, i + 30, 10) b FROM (
      SELECT item_id, text, unnest(range(1, greatest(length(text) - 60, 1) + 1, 50)) i FROM benchmark))
  WHERE regexp_full_match(a, '[A-Za-z0-9 ]{10}') AND regexp_full_match(b, '[A-Za-z0-9 ]{10}')) ON regexp_matches(text, p)"""

SESSION = f"""WITH e AS (SELECT *, {PACKET} p, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER w > 1800000000 THEN 1 ELSE 0 END new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) session FROM e),
t AS (SELECT user_id || ':' || CAST(session AS BIGINT) item_id, string_agg(p, chr(10) ORDER BY ts, event_id) text FROM s GROUP BY user_id, session)"""

EDGE = [(0, "a"), (1, "ab"), (2, "abcdefgh"), (3, "x*"), (4, "[Aa]b[Cc]"), (5, "é"), (6, "École|école"), (7, "abcdefgh"), (8, "a.c"), (9, "^The ")]

ORACLE = {k: PASSAGES for k in ("match_benchmark_docs", "match_benchmark_docs_hints", "match_benchmark_docs_data_conscious", "match_segmented_docs", "baseline_brute", "baseline_contains", "baseline_automaton", "baseline_skip_search", "dedupe_scan")}
ORACLE |= {k: planted("documents", "doc_id", "text") for k in ("match_regex_docs", "baseline_python_regex", "baseline_alternation")}
ORACLE |= {k: planted("pages", "page_id", "html") for k in ("match_regex_pages", "verify_rlike")}
ORACLE |= {k: f"SELECT event_id, CAST(sig_id AS BIGINT) sig_id FROM (SELECT event_id, {PACKET} t FROM events) JOIN {RULES} ON contains(t, p)" for k in ("match_events_ids", "baseline_grouped_dfa")}
ORACLE |= {
    "match_gap_docs": GAP,
    "match_edge_conversations": " UNION ALL ".join(f"SELECT conv_id || ':' || turn item_id, CAST({k} AS BIGINT) sig_id FROM conversations WHERE regexp_matches(text, '{p}')" for k, p in EDGE),
    "match_sessions_ids": SESSION + f" SELECT item_id, CAST(sig_id AS BIGINT) sig_id FROM t JOIN {RULES} ON contains(text, p)",
    "match_entity_notes": "SELECT o_orderkey, 1000000000 + o_custkey sig_id FROM orders JOIN customer ON o_custkey = c_custkey UNION ALL SELECT o_orderkey, 2000000000 + c_nationkey FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey",
    "match_positions": " UNION ALL ".join(
        f"SELECT doc_id, CAST({k} AS BIGINT) sig_id, CAST(s AS INTEGER) start, CAST(s + length(m[i]) AS INTEGER) \"end\" FROM (SELECT doc_id, m, i, CAST(list_sum(list_transform(g[1:i], lambda v: length(v))) + coalesce(list_sum(list_transform(m[1:i - 1], lambda v: length(v))), 0) AS BIGINT) s "
        f"FROM (SELECT doc_id, m, g, unnest(range(1, len(m) + 1)) i FROM (SELECT doc_id, regexp_extract_all(text, '{p}', 0) m, string_split_regex(text, '{p}') g FROM documents WHERE regexp_matches(text, '{p}'))))"
        for k, p in QUOTED
    ),
    "false_negatives": "SELECT CAST(0 AS BIGINT) lost",
    "rs_extract": f"WITH {RS} SELECT sig_id, gram, CAST(off AS INTEGER) off, tail FROM rs",
    "rs_frequency": f"WITH {RS} SELECT * FROM freq",
    "gram_rank": f"WITH {RS} SELECT gram, freq, rank FROM rk",
    "cover_forward": f"WITH {RS} SELECT DISTINCT gram, freq, rank FROM rs JOIN rk USING (gram) QUALIFY row_number() OVER (PARTITION BY sig_id ORDER BY rank) <= 1",
    "cover_forward_gamma2": f"WITH {RS} SELECT DISTINCT gram, freq, rank FROM rs JOIN rk USING (gram) QUALIFY row_number() OVER (PARTITION BY sig_id ORDER BY rank) <= 2",
    "cover_data_conscious": f"""WITH {RS}, c AS (SELECT hex(text) x FROM conversations),
tf AS (SELECT CAST('0x' || substr(x, 2 * i - 1, 4) AS BIGINT) gram, count(*) tf FROM (SELECT x, unnest(range(1, length(x) // 2)) i FROM c) GROUP BY 1),
wr AS (SELECT gram, freq, CAST(row_number() OVER (ORDER BY CAST(freq AS DOUBLE) / (1.0 + coalesce(tf, 0)) DESC, gram) AS INTEGER) rank FROM freq LEFT JOIN tf USING (gram))
SELECT DISTINCT gram, freq, rank FROM rs JOIN wr USING (gram) QUALIFY row_number() OVER (PARTITION BY sig_id ORDER BY rank) <= 1""",
    "cover_refined": "SELECT count(DISTINCT item_id) covered, CAST(0 AS BIGINT) redundant FROM benchmark",
    "allocation_valid": "SELECT count(*) allocated, CAST(0 AS BIGINT) repeated, CAST(0 AS BIGINT) invalid FROM benchmark",
    "allocation_first": f"WITH {FIRST} SELECT sig_id, gram FROM alloc",
    "sieve_exact_candidates": f"WITH {CAND} SELECT doc_id FROM cand",
    "candidates_semi": f"WITH {CAND} SELECT doc_id FROM cand",
    "sieve_sql_candidates": f"WITH {FIRST} SELECT DISTINCT item_id FROM (SELECT conv_id || ':' || turn item_id, regexp_replace(hex(text), '(..)', '\\1,', 'g') x FROM conversations UNION ALL SELECT 'b' || item_id, regexp_replace(hex(text), '(..)', '\\1,', 'g') FROM benchmark) JOIN q ON contains(x, q)",
    "sieve_bloom_candidates": "SELECT CAST(0 AS BIGINT) missed_exact, CAST(0 AS BIGINT) missed_matches",
    "filter_rate": f"WITH {CAND} SELECT {RATE} FROM fl",
    "filter_rate_by_lang": f"WITH {CAND} SELECT lang, {RATE} FROM fl GROUP BY lang",
    "label_slice": f"WITH {CAND} SELECT quality, toxic, {RATE} FROM fl JOIN labels USING (doc_id) GROUP BY quality, toxic",
    "rate_rollup": f"WITH {CAND} SELECT lang, source, count(*) items, count(*) FILTER (is_candidate) candidates, grouping_id(lang, source) AS level FROM fl GROUP BY ROLLUP (lang, source)",
    "rate_cube": f"WITH {CAND} SELECT lang, source, count(*) items, count(*) FILTER (is_candidate) candidates, grouping_id(lang, source) AS level FROM fl GROUP BY CUBE (lang, source)",
    "rate_grouping_sets": f"WITH {CAND} SELECT lang, source, count(*) items, count(*) FILTER (is_candidate) candidates, grouping_id(lang, source) AS level FROM fl GROUP BY GROUPING SETS ((lang), (source), ())",
    "type_ab_breakdown": f"WITH {CAND} SELECT CASE WHEN m.doc_id IS NULL THEN 'type_a' ELSE 'true_positive' END AS class, count(*) n FROM cand LEFT JOIN (SELECT DISTINCT doc_id FROM ({PASSAGES})) m USING (doc_id) GROUP BY 1",
    "gram_profile": "WITH c AS (SELECT row_number() OVER () r, hex(text) x FROM conversations), g AS (SELECT r, CAST('0x' || substr(x, 2 * i - 1, 4) AS BIGINT) gram FROM (SELECT r, x, unnest(range(1, length(x) // 2)) i FROM c)) SELECT gram, count(*) tf, count(DISTINCT r) df FROM g GROUP BY gram",
    "top_grams": "WITH c AS (SELECT row_number() OVER () r, hex(text) x FROM conversations), g AS (SELECT r, CAST('0x' || substr(x, 2 * i - 1, 4) AS BIGINT) gram FROM (SELECT r, x, unnest(range(1, length(x) // 2)) i FROM c)) SELECT gram, count(*) tf, count(DISTINCT r) df FROM g GROUP BY gram ORDER BY tf DESC, gram LIMIT 20",
    "bloom_theory": "SELECT bits, stored, hashes, round((1 - (1 - 1 / bits) ** (hashes * stored)) ** hashes, 9) rate FROM (SELECT unnest([256, 4096, 16384, 262144]::BIGINT[]) bits), (SELECT unnest([10, 100, 863, 5000]::BIGINT[]) stored), (SELECT unnest([1, 2, 3, 4]::BIGINT[]) hashes)",
    "baseline_trie": "WITH q AS (SELECT DISTINCT regexp_replace(substr(hex(text), 1, 16), '(..)', '\\1,', 'g') q FROM benchmark) SELECT DISTINCT doc_id FROM (SELECT doc_id, regexp_replace(hex(text), '(..)', '\\1,', 'g') x FROM documents) JOIN q ON contains(x, q)",
    "baseline_bloom": "SELECT CAST(0 AS BIGINT) missed",
    "item_sizes": f"SELECT corpus, count(*) items, CAST(sum(n) AS BIGINT) bytes, max(n) largest, quantile_cont(n, 0.5) median FROM (SELECT 'prose' corpus, strlen(text)::BIGINT n FROM documents UNION ALL SELECT 'html', strlen(html) FROM pages UNION ALL SELECT 'dialogue', strlen(text) FROM conversations UNION ALL SELECT 'packets', strlen({PACKET}) FROM events) GROUP BY corpus",
    "redact_tokens": "SELECT doc_id, md5(regexp_replace(text, 'token = \"[0-9a-f]{40}\"', 'token = \"*\"', 'g')) redacted FROM documents WHERE regexp_matches(text, 'token = \"[0-9a-f]{40}\"')",
    "docs_rlike": "SELECT doc_id FROM documents WHERE lang = 'en' AND regexp_matches(text, '[0-9]{16}')",
    "docs_like": "SELECT doc_id, source FROM documents WHERE text LIKE '%License%' AND starts_with(source, 'src1')",
    "gram_join": f"WITH {RS} SELECT gram, freq, count(*) events FROM (SELECT CAST('0x' || substr(hex(event_type), 1, 4) AS BIGINT) gram FROM events) JOIN freq USING (gram) GROUP BY gram, freq",
    "order_notes_join": "SELECT n_name, count(*) lines, count(DISTINCT o_orderkey) orders FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name",
    "shuffle_hash_join": "SELECT event_type, count(*) FILTER (value = top) tops FROM events JOIN (SELECT user_id, max(value) top FROM events GROUP BY user_id) USING (user_id) GROUP BY event_type",
    "verify_contains": "SELECT page_id, word FROM (SELECT page_id, html, regexp_extract(url, '([a-z]+)\\.example', 1) word FROM pages) WHERE word <> '' AND contains(html, substr(word, 1, 4))",
    "gap_pair_join": "WITH t AS (SELECT conv_id, turn, unnest(w) word, unnest(range(0, len(w))) pos FROM (SELECT conv_id, turn, regexp_extract_all(text, '[^ ]+') w FROM conversations)) SELECT a.conv_id, a.turn, count(*) pairs FROM t a JOIN t b ON a.conv_id = b.conv_id AND a.turn = b.turn AND a.word = 'the' AND b.word = 'of' AND b.pos BETWEEN a.pos + 1 AND a.pos + 4 GROUP BY 1, 2",
    "alert_interval_join": "SELECT a.event_id alert_id, count(*) followers FROM events a JOIN events e ON a.user_id = e.user_id AND e.ts > a.ts AND e.ts <= a.ts + INTERVAL 1 DAY WHERE a.value >= 300 GROUP BY 1",
    "alert_asof": "SELECT event_id, coalesce(purchase, -1) purchase FROM (SELECT *, last_value(CASE WHEN event_type = 'purchase' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) purchase FROM events) WHERE value >= 300",
    "no_match_anti": f"SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM ({PASSAGES}))",
    "dead_signatures": f"SELECT item_id sig_id FROM benchmark WHERE item_id NOT IN (SELECT sig_id FROM ({PASSAGES}))",
    "shared_grams": f"WITH {RS} SELECT a.sig_id s1, b.sig_id s2, count(*) shared FROM rs a JOIN rs b ON a.gram = b.gram AND a.sig_id < b.sig_id GROUP BY 1, 2 HAVING count(*) >= 60",
    "gram_df": "SELECT source, count(DISTINCT doc_id) docs, true AS close FROM documents GROUP BY source",
    "load_quantiles": f"WITH {FIRST} SELECT quantile_cont(n, 0.5) median, max(n) most, count(*) leaves FROM (SELECT gram, count(*) n FROM alloc GROUP BY gram)",
    "longest_run": "SELECT page_id, run FROM (SELECT page_id, unnest(r) run, unnest(range(0, len(r))) no FROM (SELECT page_id, regexp_extract_all(url, '[0-9]+') r FROM pages)) QUALIFY row_number() OVER (PARTITION BY page_id ORDER BY length(run) DESC, no) = 1",
    "coverage_curve": f"WITH {RS}, f AS (SELECT sig_id, min(rank) rank FROM rs JOIN rk USING (gram) GROUP BY sig_id), n AS (SELECT rank, count(*) AS new FROM f GROUP BY rank) SELECT rank, new, CAST(sum(new) OVER (ORDER BY rank) AS BIGINT) covered FROM n",
    "match_gaps": f"SELECT doc_id, sig_id, doc_id - lag(doc_id, 1, -1) OVER (PARTITION BY sig_id ORDER BY doc_id) gap FROM ({PASSAGES})",
    "moving_rate": "SELECT event_id, round(avg(CAST(value >= 300 AS INTEGER)) OVER (PARTITION BY event_type ORDER BY ts, event_id ROWS BETWEEN 99 PRECEDING AND CURRENT ROW), 6) rate FROM events",
    "top_signatures": f"SELECT sig_id, count(*) docs FROM ({PASSAGES}) GROUP BY sig_id ORDER BY docs DESC, sig_id LIMIT 10",
    "matcher_diff": "SELECT CAST(0 AS BIGINT) differences",
    "family_union": f"SELECT 'passage_literal' AS family, 'literal' dialect, count(*) n, CAST(max(length(text)) AS INTEGER) longest FROM benchmark UNION ALL SELECT 'packet_rule', 'literal', count(*), CAST(max(length(p)) AS INTEGER) FROM {RULES}",
    "regexp_counts": "SELECT doc_id, CAST(len(regexp_extract_all(text, '[0-9]+')) AS BIGINT) numbers, CAST(length(text) - length(replace(text, chr(10), '')) AS BIGINT) breaks FROM documents",
    "url_hosts": "SELECT lower(regexp_extract(url, '://([^/?#]*)', 1)) host, count(*) pages FROM pages GROUP BY 1",
    "events_by_day": "SELECT strftime(ts, '%Y-%m-%d') AS day, CAST(isodow(ts) - 1 AS BIGINT) weekday, count(*) events, count(*) FILTER (value >= 300) hits FROM events GROUP BY 1, 2",
    "props_grams": "SELECT json_extract_string(props, '$.k') k, count(*) events FROM events GROUP BY 1",
    "profile_sample": "SELECT doc_id, lang FROM documents WHERE CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 4) AS BIGINT) % 10 = 0",
    "rate_tumbling": f"SELECT CAST(floor(epoch(ts) / 21600) * 21600 AS BIGINT) AS start, CAST(floor(epoch(ts) / 21600) * 21600 + 21600 AS BIGINT) AS \"end\", count(*) items, count(*) FILTER ({CENTS} // 100 BETWEEN 300 AND 539) candidates, round(1 - count(*) FILTER ({CENTS} // 100 BETWEEN 300 AND 539) / count(*), 6) filter_rate FROM events GROUP BY 1, 2",
    "rate_sliding": f"SELECT CAST(s AS BIGINT) AS start, count(*) items, count(*) FILTER ({CENTS} // 100 BETWEEN 300 AND 539) candidates FROM (SELECT *, unnest([floor(epoch(ts) / 21600) * 21600, floor(epoch(ts) / 21600) * 21600 - 21600]) s FROM events) GROUP BY 1",
    "rate_session": f"""WITH e AS (SELECT *, {CENTS} // 100 BETWEEN 300 AND 539 c, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER w < 1800000000 THEN 0 ELSE 1 END new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) n FROM e),
g AS (SELECT user_id, n, count(*) items, count(*) FILTER (c) candidates FROM s GROUP BY user_id, n)
SELECT user_id, count(*) sessions, max(items) longest, CAST(sum(candidates) AS BIGINT) candidates FROM g GROUP BY user_id""",
    "sweep_pivot": "SELECT event_type, " + ", ".join(f"count(*) FILTER (hour(ts) // 6 = {k}) q{k}" for k in range(4)) + " FROM events GROUP BY event_type",
}
ORACLE["bloom_theory_function"] = ORACLE["bloom_theory"]

PACKED = """l AS (SELECT l_orderkey, l_linenumber, printf('%08X%08X%08X%08X%012X%012X%012X', l_orderkey::BIGINT, l_partkey::BIGINT, l_suppkey::BIGINT, l_linenumber::BIGINT,
  CAST(round(l_quantity * 100) AS BIGINT), CAST(round(l_extendedprice * 100) AS BIGINT), CAST(round(l_discount * 100) AS BIGINT)) || hex(l_returnflag) || hex(l_linestatus) h FROM lineitem),
o AS (SELECT l_orderkey, string_agg(h, '' ORDER BY l_linenumber, h) h FROM l GROUP BY l_orderkey)"""
ORACLE["allocation_random_valid"] = ORACLE["allocation_valid"]
ORACLE["cover_residual_valid"] = "SELECT count(*) covered FROM benchmark"
ORACLE["match_residual_stream_twin"] = ORACLE["match_edge_conversations"]
ORACLE["match_binary_items"] = ORACLE["match_binary_automaton"] = f"""WITH {PACKED},
s AS (SELECT l_orderkey sig_id, substr(h, 9, 16) a, substr(h, 9, 48) w, substr(h, 33, 24) b FROM o WHERE CAST('0x' || substr(md5(CAST(l_orderkey AS VARCHAR)), 1, 4) AS BIGINT) % 20 = 0),
p AS (SELECT l_orderkey, h, unnest(range(1, length(h) // 2 + 1)) i FROM o)
SELECT DISTINCT l_orderkey, CAST(sig_id AS BIGINT) sig_id FROM p JOIN s ON substr(h, 2 * i - 1, 16) = a
WHERE CASE WHEN sig_id % 2 = 0 THEN substr(h, 2 * i + 23, 24) = b ELSE substr(h, 2 * i - 1, 48) = w END"""
