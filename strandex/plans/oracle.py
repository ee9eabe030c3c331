"""SQL that says, from the given tables alone, what the registered queries return."""

from __future__ import annotations

from strandex.functions.coders import CODERS

_LETTERS = "[a-zß-ÿ]+"
_ORDERS = {"original": "doc_id", "random": "md5('0:' || doc_id), doc_id", "lang_text": "lang, text, doc_id", "lang_source": "lang, source, doc_id", "lang_size": "lang, n_chars, doc_id"}
_BASE = f"""
tok AS (SELECT doc_id, unnest(regexp_extract_all(lower(text), '{_LETTERS}')) AS term FROM documents),
post AS (SELECT term, doc_id, CAST(count(*) AS INTEGER) AS tf FROM tok GROUP BY 1, 2),
voc AS (SELECT term, CAST(row_number() OVER (ORDER BY count(*) DESC, term) AS INTEGER) AS term_id, count(*) AS df,
               CAST(sum(tf) AS BIGINT) AS cf, max(tf) AS max_tf FROM post GROUP BY term)"""


def _order(name: str = "lang_text") -> str:
    return f"""
ord AS (SELECT doc_id AS old_id, row_number() OVER (ORDER BY {_ORDERS[name]}) AS new_id FROM documents)"""


def _lists(name: str = "lang_text", least: int = 32) -> str:
    return f"""{_BASE},{_order(name)},
named AS (SELECT term, new_id AS doc_id, tf FROM post JOIN ord ON doc_id = old_id),
lists AS (SELECT term_id, doc_id, tf, term FROM named JOIN voc USING (term) WHERE df >= {least})"""


def _gaps(name: str = "lang_text", least: int = 32) -> str:
    return _lists(name, least) + """,
gaps AS (SELECT term_id, doc_id, doc_id - coalesce(lag(doc_id) OVER (PARTITION BY term_id ORDER BY doc_id), 0) AS gap FROM lists)"""


def _runs(source: str = "lists", key: str = "term_id") -> str:
    return f"""
isl AS (SELECT {key}, doc_id, doc_id - row_number() OVER (PARTITION BY {key} ORDER BY doc_id) AS i FROM {source}),
runs AS (SELECT {key}, min(doc_id) AS start, max(doc_id) AS stop, count(*) AS n FROM isl GROUP BY {key}, i)"""


def _tokens(least: int) -> str:
    return _gaps() + f""",
one AS (SELECT *, gap = 1 AS o, row_number() OVER w - sum(CASE WHEN gap = 1 THEN 1 ELSE 0 END) OVER w AS i FROM gaps
        WINDOW w AS (PARTITION BY term_id ORDER BY doc_id)),
sized AS (SELECT *, o AND count(*) OVER (PARTITION BY term_id, i, o) >= {least} AS r FROM one),
both_ AS (SELECT term_id, 'run' AS kind, count(*) AS value, max(doc_id) AS last_doc, count(*) AS n_docs FROM sized WHERE r GROUP BY term_id, i
          UNION ALL SELECT term_id, 'gap', gap, doc_id, 1 FROM sized WHERE NOT r),
tokens AS (SELECT term_id, row_number() OVER (PARTITION BY term_id ORDER BY last_doc) AS seq, kind, value, last_doc, n_docs FROM both_)"""


_VBYTE = lambda x: "(1" + "".join(f" + CASE WHEN {x} >= {1 << 7 * k} THEN 1 ELSE 0 END" for k in range(1, 9)) + ")"
_LOG2 = lambda x: f"(length(bin({x})) - 1)"
_TURNS = f"""
t AS (SELECT conv_id * 1000 + turn AS query_id, 2 + (conv_id + turn) % 3 AS k, regexp_extract_all(lower(text), '{_LETTERS}') AS ts
      FROM conversations WHERE role = 'user'),
u AS (SELECT query_id, k, ts, unnest(range(1, len(ts) + 1)) AS i FROM t),
f AS (SELECT query_id, k, ts[i] AS term, min(i) AS p FROM u GROUP BY query_id, k, ts[i]),
g AS (SELECT query_id, k, term, row_number() OVER (PARTITION BY query_id ORDER BY p) AS pos FROM f JOIN voc USING (term) WHERE df >= 2),
log AS (SELECT query_id, CAST(pos AS INTEGER) AS pos, term FROM g WHERE pos <= k)"""
#: The queries of the searches: every conversation whose id is divisible by 100.
_SEARCHES = _TURNS.replace("role = 'user'", "role = 'user' AND conv_id % 100 = 0")
_PASSAGES = f"""
t AS (SELECT item_id, regexp_extract_all(lower(text), '{_LETTERS}') AS ts FROM benchmark),
u AS (SELECT item_id, ts, unnest(range(1, len(ts) + 1)) AS i FROM t),
f AS (SELECT item_id * 1000 + (i - 1) // 3 AS query_id, ts[i] AS term, min(i) AS p FROM u GROUP BY 1, 2),
log AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY p) AS INTEGER) AS pos, term FROM f JOIN voc USING (term) WHERE df >= 2)"""
_PLAN = """
asked AS (SELECT DISTINCT query_id, term FROM log),
size_ AS (SELECT query_id, CAST(count(*) AS INTEGER) AS n_terms FROM asked GROUP BY query_id),
plan AS (SELECT query_id, term, df, CAST(round(1000 * ln(1 + CAST((SELECT count(*) FROM documents) AS DOUBLE) / df)) AS BIGINT) AS idf,
                CAST(row_number() OVER (PARTITION BY query_id ORDER BY df, term) AS INTEGER) AS pos, n_terms,
                CAST(count(*) OVER (PARTITION BY query_id) AS INTEGER) AS n_known
         FROM asked JOIN voc USING (term) JOIN size_ USING (query_id))"""


def _plan(log: str = _TURNS) -> str:
    return f"{_lists()},{log},{_PLAN}"


def _and(log: str = _SEARCHES) -> str:
    return f"WITH {_plan(log)} SELECT query_id, doc_id FROM named JOIN plan USING (term) GROUP BY query_id, doc_id, n_terms HAVING count(*) = n_terms"


_UNION = "met AS (SELECT DISTINCT query_id, doc_id FROM named JOIN plan USING (term))"
_INTERVALS = """
isl AS (SELECT query_id, doc_id, doc_id - row_number() OVER (PARTITION BY query_id ORDER BY doc_id) AS i FROM met)
SELECT query_id, min(doc_id) AS start, max(doc_id) AS stop FROM isl GROUP BY query_id, i"""
_OR = f"WITH {_plan(_SEARCHES)}, {_UNION}, {_INTERVALS}"
_RANKED = f"""WITH {_plan(_SEARCHES)}, s AS (SELECT query_id, doc_id, CAST(sum(tf * idf) AS BIGINT) AS score FROM named JOIN plan USING (term) GROUP BY 1, 2),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, doc_id) AS INTEGER) AS rank FROM s)
SELECT query_id, rank, doc_id, score FROM r WHERE rank <= 10"""
_POP = "pop AS (SELECT term, count(*) AS n, row_number() OVER (ORDER BY count(*) DESC, term) AS rank FROM log GROUP BY term)"
_ROWS = """
r AS (SELECT *, row_number() OVER (ORDER BY l_returnflag, l_linestatus, l_shipdate, l_discount, l_quantity, l_tax, l_suppkey, l_orderkey,
             l_partkey, l_linenumber, l_extendedprice) AS doc_id FROM lineitem),
cols AS (SELECT doc_id, unnest(['flag=' || l_returnflag, 'status=' || l_linestatus, 'disc=' || printf('%.2f', l_discount), 'qty=' || printf('%.0f', l_quantity),
                'tax=' || printf('%.2f', l_tax), 'supp=' || l_suppkey, 'ship=' || strftime(l_shipdate, '%Y-%m')]) AS term FROM r)"""
_HIST = "SELECT CAST(length(bin(n)) - 1 AS INTEGER) AS bucket, count(*) AS runs, CAST(sum(n) AS BIGINT) AS docids FROM runs GROUP BY 1"
_SIZES = f"""{_tokens(3)},
plain AS (SELECT term_id, CAST(sum(8 * {_VBYTE('(gap - 1)')}) AS BIGINT) AS vbyte, CAST(sum(2 * {_LOG2('gap')} + 1) AS BIGINT) AS gamma,
                 CAST(sum({_LOG2('gap')} + 2 * {_LOG2(f'({_LOG2("gap")} + 1)')} + 1) AS BIGINT) AS delta, max(doc_id) AS last, count(*) AS n FROM gaps GROUP BY term_id),
hyb AS (SELECT term_id, CAST(sum(8 * ({_VBYTE('value')} + CASE WHEN kind = 'run' THEN 1 ELSE 0 END)) AS BIGINT) AS hybrid_vbyte FROM tokens GROUP BY term_id),
ks AS (SELECT term_id, CAST(floor(log2(greatest(1.0, 0.69 * CAST(last AS DOUBLE) / n))) AS INTEGER) AS k FROM plain),
ri AS (SELECT term_id, CAST(sum(((gap - 1) >> k) + 1 + k) AS BIGINT) AS rice FROM gaps JOIN ks USING (term_id) GROUP BY term_id),
sizes AS (SELECT term_id, vbyte, gamma, delta, n, hybrid_vbyte, rice FROM plain JOIN hyb USING (term_id) JOIN ri USING (term_id))"""
_POSTINGS_OUT = f"WITH {_lists()} SELECT term, doc_id, tf FROM lists"
_GRID = "grid AS (SELECT unnest([10, 20, 50, 100, 200, 500]) AS q)"

SQL: dict[str, str] = {
    "tokenize_counts": f"WITH {_BASE} SELECT doc_id, count(*) AS n_tokens, count(DISTINCT term) AS n_terms FROM tok GROUP BY doc_id",
    "postings": f"WITH {_BASE} SELECT term, doc_id, tf FROM post",
    "postings_without_shuffle": f"WITH {_BASE} SELECT term, doc_id, tf FROM post",
    "postings_positions": f"""WITH t AS (SELECT item_id, regexp_extract_all(lower(text), '{_LETTERS}') AS ts FROM benchmark),
        u AS (SELECT item_id, ts, unnest(range(1, len(ts) + 1)) AS i FROM t)
        SELECT ts[i] AS term, item_id, CAST(count(*) AS INTEGER) AS tf, string_agg(CAST(i - 1 AS VARCHAR), ',' ORDER BY i) AS positions FROM u GROUP BY 1, 2""",
    "vocab": f"WITH {_BASE} SELECT * FROM voc",
    "list_length_hist": f"WITH {_BASE} SELECT CAST(length(bin(df)) - 1 AS INTEGER) AS bucket, count(*) AS lists, CAST(sum(df) AS BIGINT) AS docids FROM voc GROUP BY 1",
    "lists_at_least": f"WITH {_BASE} SELECT term_id, count(*) AS df, CAST(sum(doc_id) AS BIGINT) AS sum_doc FROM post JOIN voc USING (term) WHERE df >= 32 GROUP BY term_id",
    "page_vocab": f"""WITH t AS (SELECT page_id, unnest(regexp_extract_all(lower(regexp_replace(html, '<[^>]*>', ' ', 'g')), '{_LETTERS}')) AS term FROM pages)
        SELECT term, count(DISTINCT page_id) AS df, count(*) AS cf FROM t GROUP BY term""",
    "order_url": "SELECT page_id AS old_id, row_number() OVER (ORDER BY url, page_id) AS new_id FROM pages",
    "order_url_host": "SELECT page_id AS old_id, row_number() OVER (ORDER BY regexp_replace(url, '^[a-z]+://(www\\.)?', ''), page_id) AS new_id FROM pages",
    "order_sequential_top50": f"""WITH {_BASE},{_order()},
        m AS (SELECT doc_id, min(term_id) AS r FROM post JOIN voc USING (term) WHERE term_id <= 50 GROUP BY doc_id)
        SELECT old_id, row_number() OVER (ORDER BY r ASC NULLS LAST, new_id) AS new_id FROM ord LEFT JOIN m ON old_id = doc_id""",
    "order_pair_first_top2": f"""WITH {_BASE},{_order()},
        m AS (SELECT doc_id, bool_or(term_id = 1) AS a, bool_or(term_id = 2) AS b FROM post JOIN voc USING (term) WHERE term_id <= 2 GROUP BY doc_id)
        SELECT old_id, row_number() OVER (ORDER BY CASE WHEN a AND b THEN 0 WHEN a THEN 1 WHEN b THEN 2 ELSE 3 END, new_id) AS new_id FROM ord LEFT JOIN m ON old_id = doc_id""",
    "rank_lists_pairs": f"""WITH {_BASE},{_TURNS},
        ids AS (SELECT DISTINCT query_id FROM log ORDER BY query_id LIMIT 10000), o AS (SELECT DISTINCT query_id, term FROM log SEMI JOIN ids USING (query_id)),
        pr AS (SELECT a.term AS t1, b.term AS t2, count(*) AS n FROM o a JOIN o b ON a.query_id = b.query_id AND a.term < b.term GROUP BY 1, 2 HAVING count(*) >= 2),
        k AS (SELECT t1, t2, row_number() OVER (ORDER BY n DESC, t1, t2) AS k FROM pr),
        e AS (SELECT term, min(p) AS p FROM (SELECT t1 AS term, 2 * k AS p FROM k UNION ALL SELECT t2, 2 * k + 1 FROM k) GROUP BY term)
        SELECT term, CAST(row_number() OVER (ORDER BY p ASC NULLS LAST, df DESC, term) AS INTEGER) AS rank, p IS NOT NULL AS from_pair FROM voc LEFT JOIN e USING (term) WHERE df >= 2""",
    "rank_lists_popularity": f"""WITH {_BASE},{_TURNS}, q AS (SELECT term, count(*) AS n FROM log GROUP BY term)
        SELECT term, CAST(row_number() OVER (ORDER BY coalesce(n, 0) DESC, df DESC, term) AS INTEGER) AS rank, FALSE AS from_pair FROM voc LEFT JOIN q USING (term) WHERE df >= 32""",
    "renumbered_postings": f"WITH {_lists()} SELECT term, doc_id, tf FROM named",
    "gaps_plain": f"WITH {_gaps()} SELECT * FROM gaps",
    "gaps_minus_one": f"WITH {_gaps()} SELECT term_id, doc_id, gap - 1 AS gap FROM gaps",
    "consecutive_share": " UNION ALL ".join(
        f"SELECT * FROM (WITH {_gaps(o)} SELECT CAST(sum(CASE WHEN gap = 1 THEN 1 ELSE 0 END) AS BIGINT) AS consecutive, count(*) AS gaps, round(sum(CASE WHEN gap = 1 THEN 1 ELSE 0 END) / count(*), 6) AS share, '{o}' AS doc_order FROM gaps)" for o in _ORDERS
    ),
    "run_policy_share": f"""WITH {_lists()},{_runs()}, g AS (SELECT unnest([3, 28, 32]) AS least)
        SELECT CAST(least AS BIGINT) AS least_run, CAST(coalesce(sum(n) FILTER (n >= least), 0) AS BIGINT) AS docids, round(coalesce(sum(n) FILTER (n >= least), 0) / sum(n), 6) AS share FROM runs, g GROUP BY least""",
    "list_runs": f"WITH {_lists()},{_runs()} SELECT * FROM runs WHERE n >= 2",
    "tokens_min3": f"WITH {_tokens(3)} SELECT * FROM tokens",
    "tokens_min32": f"WITH {_tokens(32)} SELECT * FROM tokens",
    "block_cut_tokens": f"WITH {_tokens(3)} SELECT term_id, CAST((seq - 1) // 128 AS INTEGER) AS block_no, max(last_doc) AS last_doc, count(*) AS n_tokens, CAST(sum(n_docs) AS BIGINT) AS n_docs FROM tokens GROUP BY 1, 2",
    "block_cut_docs": f"""WITH {_lists()}, n AS (SELECT term_id, doc_id, row_number() OVER (PARTITION BY term_id ORDER BY doc_id) AS k FROM lists)
        SELECT term_id, CAST((k - 1) // 128 AS INTEGER) AS block_no, max(doc_id) AS last_doc, count(*) AS n_tokens, count(*) AS n_docs FROM n GROUP BY 1, 2""",
    "block_counts_by_unit": " UNION ALL ".join(
        f"SELECT * FROM (WITH {_tokens(k)}, b AS (SELECT term_id, (seq - 1) // 128 AS b, count(*) AS t, sum(n_docs) AS d FROM tokens GROUP BY 1, 2) SELECT count(*) AS blocks, CAST(sum(t) AS BIGINT) AS tokens, CAST(sum(d) AS BIGINT) AS docids, '{n}' AS policy FROM b)"
        for n, k in (("docs", 1 << 30), ("min3", 3), ("min32", 32))
    ),
    "size_by_list": f"WITH {_SIZES} SELECT * FROM sizes",
    "size_totals": f"""WITH {_SIZES}, l AS (UNPIVOT (SELECT n, vbyte, hybrid_vbyte, gamma, delta, rice FROM sizes) ON vbyte, hybrid_vbyte, gamma, delta, rice INTO NAME codec VALUE b)
        SELECT codec, CAST(sum(b) AS BIGINT) AS bits, CAST(sum(n) AS BIGINT) AS docids, round(sum(b) / sum(n), 6) AS bits_per_docid FROM l GROUP BY codec""",
    "size_rle": f"""WITH {_gaps()}, m AS (SELECT *, coalesce(gap <> lag(gap) OVER w, TRUE) AS nw FROM gaps WINDOW w AS (PARTITION BY term_id ORDER BY doc_id)),
        i AS (SELECT *, sum(CASE WHEN nw THEN 1 ELSE 0 END) OVER (PARTITION BY term_id ORDER BY doc_id) AS i FROM m),
        p AS (SELECT term_id, i, min(gap) AS gap, count(*) AS n FROM i GROUP BY 1, 2)
        SELECT term_id, CAST(sum({_VBYTE('gap')} + {_VBYTE('n')}) AS BIGINT) AS bytes FROM p GROUP BY term_id""",
    "headers_vbyte": f"""WITH {_lists()}, n AS (SELECT term_id, doc_id, tf, row_number() OVER (PARTITION BY term_id ORDER BY doc_id) AS k FROM lists)
        SELECT term_id, (k - 1) // 128 AS block_no, min(doc_id) AS first_doc, max(doc_id) AS last_doc, count(*) AS n_docs, max(tf) AS max_tf FROM n GROUP BY 1, 2""",
    "index_space_vbyte": f"""WITH {_gaps()}, s AS (SELECT CAST(sum({_VBYTE('(gap - 1)')}) AS BIGINT) AS b, count(*) AS n FROM gaps),
        k AS (SELECT CAST(sum(c) AS BIGINT) AS k FROM (SELECT (count(*) + 127) // 128 AS c FROM lists GROUP BY term_id)),
        h AS (SELECT 'lang_text' AS doc_order, 'vbyte' AS codec, b + w.x * 16 * k AS bytes, n AS docids, k AS blocks, w.x = 1 AS with_headers FROM s, k, (VALUES (0), (1)) AS w(x))
        SELECT doc_order, codec, bytes, docids, blocks, round(8 * bytes / docids, 6) AS bits_per_docid, with_headers FROM h""",
    "next_geq_lookup": f"""WITH {_lists()}, n AS (SELECT term_id, doc_id, row_number() OVER (PARTITION BY term_id ORDER BY doc_id) AS k FROM lists)
        SELECT term_id, doc_id AS d, (k - 1) // 128 AS block FROM n""",
    "query_log_turns": f"WITH {_BASE},{_TURNS} SELECT * FROM log",
    "query_log_passages": f"WITH {_BASE},{_PASSAGES} SELECT * FROM log",
    "query_plan": f"WITH {_plan()} SELECT query_id, term, df, idf, pos, n_terms, n_known FROM plan",
    "and_passages": _and(_PASSAGES),
    "and_intervals": f"WITH {_plan(_SEARCHES)}, met AS (SELECT query_id, doc_id FROM named JOIN plan USING (term) GROUP BY query_id, doc_id, n_terms HAVING count(*) = n_terms), {_INTERVALS}",
    "or_docs": f"WITH {_plan(_SEARCHES)}, {_UNION} SELECT * FROM met",
    "or_intervals": _OR,
    "or_taat": f"WITH {_plan(_SEARCHES)} SELECT query_id, doc_id, CAST(sum(tf * idf) AS BIGINT) AS score FROM named JOIN plan USING (term) GROUP BY 1, 2",
    "ranked_exhaustive": _RANKED,
    "term_popularity": f"WITH {_BASE},{_TURNS}, {_POP} SELECT term, n, rank FROM pop",
    "top_q_lists": f"WITH {_BASE},{_TURNS}, {_POP}, few AS (SELECT unnest([10, 20, 50]) AS q) SELECT CAST(q AS BIGINT) AS q, term, rank FROM pop, few WHERE rank <= q",
    "hit_ratio_term": f"""WITH {_BASE},{_TURNS}, {_POP}, {_GRID}
        SELECT CAST(q AS BIGINT) AS q, CAST(sum(CASE WHEN rank <= q THEN 1 ELSE 0 END) AS BIGINT) AS hits, count(*) AS total, round(sum(CASE WHEN rank <= q THEN 1 ELSE 0 END) / count(*), 6) AS hit_ratio FROM log JOIN pop USING (term), grid GROUP BY q""",
    "hit_ratio_query": f"""WITH {_BASE},{_TURNS}, {_POP}, {_GRID}, x AS (SELECT q, query_id, CASE WHEN max(rank) <= q THEN 1 ELSE 0 END AS h FROM log JOIN pop USING (term), grid GROUP BY q, query_id)
        SELECT CAST(q AS BIGINT) AS q, CAST(sum(h) AS BIGINT) AS hits, count(*) AS total, round(sum(h) / count(*), 6) AS hit_ratio FROM x GROUP BY q""",
    "bitmap_lineitem_runs": f"WITH {_ROWS},{_runs('cols', 'term')} {_HIST}",
    "bitmap_lineitem_and": f"WITH {_ROWS} SELECT doc_id FROM cols WHERE term IN ('flag=R', 'disc=0.05') GROUP BY doc_id HAVING count(*) = 2",
    "bitmap_lineitem_or": f"""WITH {_ROWS}, m AS (SELECT DISTINCT doc_id FROM cols WHERE term IN ('flag=R', 'disc=0.05')),
        i AS (SELECT doc_id, doc_id - row_number() OVER (ORDER BY doc_id) AS i FROM m) SELECT min(doc_id) AS start, max(doc_id) AS stop FROM i GROUP BY i""",
    "bitmap_counts_builtin": f"WITH {_ROWS} SELECT term, count(*) AS n FROM cols GROUP BY term",
    "graph_runs": f"WITH e AS (SELECT DISTINCT CAST(l_suppkey AS VARCHAR) AS term, l_partkey AS doc_id FROM lineitem),{_runs('e', 'term')} SELECT * FROM runs WHERE n >= 2",
    "versioned_copies_runs": f"WITH{_order()}, v AS (SELECT text AS term, new_id AS doc_id FROM documents JOIN ord ON doc_id = old_id),{_runs('v', 'term')} {_HIST}",
    "op_join_semi": "SELECT doc_id, lang FROM documents SEMI JOIN (SELECT doc_id FROM labels WHERE quality = 1) l USING (doc_id)",
    "op_join_anti": "SELECT doc_id, lang FROM documents ANTI JOIN labels USING (doc_id)",
    "op_join_full": f"""WITH{_order()}, a AS (SELECT doc_id AS old_id, row_number() OVER (ORDER BY doc_id) AS a FROM documents), b AS (SELECT old_id, new_id AS b FROM ord WHERE new_id % 2 = 0)
        SELECT coalesce(a.old_id, b.old_id) AS old_id, a, b FROM a FULL JOIN b ON a.old_id = b.old_id""",
    "op_join_range": f"""WITH {_lists()},{_runs()}
        SELECT DISTINCT greatest(a.start, b.start) AS start, least(a.stop, b.stop) AS stop FROM runs a JOIN runs b ON a.term_id = 1 AND b.term_id = 2 AND a.start <= b.stop AND b.start <= a.stop""",
    "op_join_theta": f"WITH {_BASE},{_TURNS} SELECT a.term AS t1, b.term AS t2, count(*) AS n FROM log a JOIN log b ON a.query_id = b.query_id AND a.term < b.term GROUP BY 1, 2",
    "op_cube": "SELECT lang, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY CUBE (lang, source)",
    "op_rollup": "SELECT lang, source, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)",
    "op_grouping_sets": "SELECT lang, source, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY GROUPING SETS ((lang), (source))",
    "op_pivot": "SELECT source, count(*) FILTER (lang = 'de') AS de, count(*) FILTER (lang = 'en') AS en, count(*) FILTER (lang = 'es') AS es, count(*) FILTER (lang = 'fr') AS fr FROM documents GROUP BY source",
    "op_window_ntile": f"WITH{_order()} SELECT old_id, CAST((new_id - 1) * 8 // (SELECT count(*) FROM documents) + 1 AS INTEGER) AS slice FROM ord",
    "op_window_running_max": "SELECT event_id, max(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS top FROM events",
    "op_set_except": f"WITH {_BASE} SELECT doc_id FROM post WHERE term = 'the' EXCEPT SELECT doc_id FROM post WHERE term = 'of'",
    "op_set_intersect": f"WITH {_BASE} SELECT doc_id FROM post WHERE term = 'the' INTERSECT SELECT doc_id FROM post WHERE term = 'of'",
    "op_scalar_text": f"SELECT page_id, lower(url) AS u, split_part(url, '/', 3) AS host, CAST(length(html) AS INTEGER) AS n, CAST(len(regexp_extract_all(lower(url), '{_LETTERS}')) AS INTEGER) AS terms FROM pages",
    "op_json_events": "SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS k, count(json_extract(props, '$.k')) AS n FROM events GROUP BY event_type",
    "op_aggregate_filter": "SELECT source, count(*) FILTER (lang = 'en') AS english, count(DISTINCT lang) AS langs, arg_max(doc_id, n_chars * 1000000000 + doc_id) AS longest FROM documents GROUP BY source",
    "op_topk": "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 20",
    "op_prefix_terms": f"WITH {_BASE} SELECT term, count(*) AS df FROM post WHERE term LIKE 'the%' GROUP BY term",
}
SQL["order_intersection_no_chain"] = SQL["order_sequential_top50"]
for _n in _ORDERS:
    SQL[f"order_{_n}"] = f"WITH{_order(_n)} SELECT * FROM ord"
for _n in ("original", "random", "lang_text", "lang_size"):
    SQL[f"gap_distribution_{_n}"] = f"WITH {_gaps(_n)} SELECT least(gap, 16) AS gap, count(*) AS n, round(count(*) / (SELECT count(*) FROM gaps), 6) AS share FROM gaps GROUP BY 1"
    SQL[f"run_distribution_{_n}"] = f"WITH {_lists(_n)},{_runs()} {_HIST}"
for _n in CODERS:
    SQL[f"roundtrip_{_n}"] = _POSTINGS_OUT
for _n in ("hybrid_vbyte", "hybrid_word", "hybrid_frame"):
    SQL[f"implicit_{_n}"] = f"WITH {_lists()} SELECT term, doc_id FROM lists"
    SQL[f"or_cursor_{_n}"] = _OR
SQL["or_cursor_vbyte"] = _OR
for _n in ("plain", "blockwise", "taat", *(f"cursor_{x}" for x in ("vbyte", "word9", "optpfd", "pef", "hybrid_vbyte", "hybrid_word", "hybrid_frame"))):
    SQL[f"and_{_n}"] = _and()
SQL |= {"stepwise_and": _and(), "stepwise_or": _OR, "stepwise_wand": _RANKED, "stepwise_block_max": _RANKED}
for _n in ("wand_top10_vbyte", "wand_top10_word9", "wand_top10_hybrid_word", "wand_top10_hybrid_frame", "block_max_top10_hybrid_word"):
    SQL[_n] = _RANKED
_RANKED_SIZES = f"""{_gaps("lang_text", 0)},{_TURNS}, {_POP},
sz AS (SELECT term_id, CAST(sum({_VBYTE('(gap - 1)')}) AS BIGINT) AS bytes FROM gaps GROUP BY term_id),
sizes AS (SELECT term, rank, bytes FROM sz JOIN voc USING (term_id) JOIN pop USING (term))"""
SQL["fit_budget"] = f"WITH {_RANKED_SIZES}, x AS (SELECT term, rank, bytes, CAST(sum(bytes) OVER (ORDER BY rank) AS BIGINT) AS used FROM sizes) SELECT * FROM x WHERE used <= 20000"
SQL["cache_space_vbyte"] = f"WITH {_RANKED_SIZES}, {_GRID} SELECT CAST(q AS BIGINT) AS q, CAST(sum(bytes) AS BIGINT) AS bytes, count(*) AS lists FROM sizes, grid WHERE rank <= q GROUP BY q"

_RANKS = f"""{_BASE},{_order()},{_TURNS},
ids AS (SELECT DISTINCT query_id FROM log ORDER BY query_id LIMIT 10000), o AS (SELECT DISTINCT query_id, term FROM log SEMI JOIN ids USING (query_id)),
pr AS (SELECT a.term AS t1, b.term AS t2, count(*) AS n FROM o a JOIN o b ON a.query_id = b.query_id AND a.term < b.term GROUP BY 1, 2 HAVING count(*) >= 2),
k AS (SELECT t1, t2, row_number() OVER (ORDER BY n DESC, t1, t2) AS k FROM pr),
e AS (SELECT term, min(p) AS p FROM (SELECT t1 AS term, 2 * k AS p FROM k UNION ALL SELECT t2, 2 * k + 1 FROM k) GROUP BY term),
ranked AS (SELECT term, row_number() OVER (ORDER BY p ASC NULLS LAST, df DESC, term) AS rank FROM voc LEFT JOIN e USING (term))"""
# The numbers of documents that the first d lists share: they are the first of the order, for every d with 8 of them or more.
_PREFIXES = f"""WITH {_RANKS},
placed AS (SELECT doc_id, rank, row_number() OVER (PARTITION BY doc_id ORDER BY rank) AS i FROM post JOIN ranked USING (term) WHERE rank <= 100),
deep AS (SELECT doc_id, max(rank) AS depth FROM placed WHERE rank = i GROUP BY doc_id),
d AS (SELECT unnest(range(2, depth + 1)) AS depth FROM deep)
SELECT CAST(depth AS INTEGER) AS depth, count(*) AS n, CAST(1 AS BIGINT) AS first, count(*) AS last FROM d GROUP BY depth HAVING count(*) >= 8"""
for _n in ("local", "global"):
    SQL[f"order_intersection_prefixes_{_n}"] = _PREFIXES
# Two lists: what they share first if that is 8 documents or more, then the longer rest; else one after the other.
SQL["order_intersection_two_lists"] = f"""WITH {_BASE},{_order()},
m AS (SELECT doc_id, bool_or(term_id = 1) AS a, bool_or(term_id = 2) AS b FROM post JOIN voc USING (term) WHERE term_id <= 2 GROUP BY doc_id),
n AS (SELECT count(*) FILTER (a AND b) AS ab, count(*) FILTER (a AND NOT b) AS a_, count(*) FILTER (b AND NOT a) AS b_ FROM m)
SELECT old_id, row_number() OVER (ORDER BY CASE WHEN a AND b THEN 0 WHEN a THEN CASE WHEN ab >= 8 AND b_ > a_ THEN 2 WHEN ab >= 8 THEN 1 ELSE 0 END
    WHEN b THEN CASE WHEN ab >= 8 AND b_ > a_ THEN 1 ELSE 2 END ELSE 3 END, new_id) AS new_id FROM ord CROSS JOIN n LEFT JOIN m ON old_id = doc_id"""

# Space by order. The byte coders are sums over gaps and tokens; blocks do not touch them.
_SPACE_ORDERS = ("original", "random", "lang_text", "lang_size")


def _space(order: str) -> str:
    return f"""WITH {_tokens(3).replace(_gaps(), _gaps(order))},
        v AS (SELECT 'vbyte' AS codec, CAST(sum({_VBYTE('(gap - 1)')}) AS BIGINT) AS bytes, count(*) AS docids FROM gaps),
        h AS (SELECT 'hybrid_vbyte' AS codec, CAST(sum({_VBYTE('value')} + CASE WHEN kind = 'run' THEN 1 ELSE 0 END) AS BIGINT) AS bytes, CAST(sum(n_docs) AS BIGINT) AS docids FROM tokens)
        SELECT '{order}' AS doc_order, codec, bytes, docids, round(8 * bytes / docids, 6) AS bits_per_docid FROM (SELECT * FROM v UNION ALL SELECT * FROM h)"""


_ALL_SPACE = " UNION ALL ".join(f"SELECT * FROM ({_space(o)})" for o in _SPACE_ORDERS)
SQL["space_by_order"] = _ALL_SPACE
SQL["space_savings"] = f"""WITH cells AS ({_ALL_SPACE}), b AS (SELECT bytes AS base FROM cells WHERE doc_order = 'original' AND codec = 'vbyte')
    SELECT doc_order, codec, bytes, docids, bits_per_docid, round(1 - bytes / base, 6) AS saving FROM cells, b"""

# Pages, in the order of their addresses.
_PAGES = f"""
pt AS (SELECT page_id, unnest(regexp_extract_all(lower(regexp_replace(html, '<[^>]*>', ' ', 'g')), '{_LETTERS}')) AS term FROM pages),
pp AS (SELECT term, page_id, CAST(count(*) AS INTEGER) AS tf FROM pt GROUP BY 1, 2),
pv AS (SELECT term, row_number() OVER (ORDER BY count(*) DESC, term) AS term_id, count(*) AS df FROM pp GROUP BY term),
po AS (SELECT page_id, row_number() OVER (ORDER BY url, page_id) AS doc_id FROM pages),
lists AS (SELECT term_id, term, doc_id, tf FROM pp JOIN po USING (page_id) JOIN pv USING (term) WHERE df >= 8)"""
SQL["pages_postings"] = SQL["pages_roundtrip_hybrid_word"] = f"WITH {_PAGES} SELECT term, doc_id, tf FROM lists"
SQL["pages_consecutive_share"] = f"""WITH {_PAGES}, g AS (SELECT doc_id - coalesce(lag(doc_id) OVER (PARTITION BY term_id ORDER BY doc_id), 0) AS gap FROM lists)
    SELECT CAST(sum(CASE WHEN gap = 1 THEN 1 ELSE 0 END) AS BIGINT) AS consecutive, count(*) AS gaps, round(sum(CASE WHEN gap = 1 THEN 1 ELSE 0 END) / count(*), 6) AS share FROM g"""
SQL["pages_runs"] = f"WITH {_PAGES},{_runs()} {_HIST}"
_PAGE_LOG = """
plan AS (SELECT a.term_id AS query_id, x.term_id FROM (SELECT term_id FROM pv WHERE term_id <= 40) a, LATERAL (SELECT unnest([a.term_id, a.term_id + 7, 2 * a.term_id + 1]) AS term_id) x),
met AS (SELECT query_id, doc_id, count(*) AS n FROM lists JOIN plan USING (term_id) GROUP BY 1, 2)"""
SQL["pages_and"] = f"WITH {_PAGES},{_PAGE_LOG} SELECT query_id, doc_id FROM met WHERE n = 3"
SQL["pages_or"] = f"""WITH {_PAGES},{_PAGE_LOG}, i AS (SELECT query_id, doc_id, doc_id - row_number() OVER (PARTITION BY query_id ORDER BY doc_id) AS i FROM met)
    SELECT query_id, min(doc_id) AS start, max(doc_id) AS stop FROM i GROUP BY query_id, i"""

# Column lists over sorted rows, and the operators around the methods.
SQL["lineitem_consecutive_share"] = f"""WITH {_ROWS}, g AS (SELECT doc_id - coalesce(lag(doc_id) OVER (PARTITION BY term ORDER BY doc_id), 0) AS gap FROM cols)
    SELECT CAST(sum(CASE WHEN gap = 1 THEN 1 ELSE 0 END) AS BIGINT) AS consecutive, count(*) AS gaps, round(sum(CASE WHEN gap = 1 THEN 1 ELSE 0 END) / count(*), 6) AS share FROM g"""
SQL["lineitem_space"] = f"""WITH {_ROWS}, g AS (SELECT term, doc_id, doc_id - coalesce(lag(doc_id) OVER (PARTITION BY term ORDER BY doc_id), 0) AS gap FROM cols),
    one AS (SELECT *, gap = 1 AS o, row_number() OVER w - sum(CASE WHEN gap = 1 THEN 1 ELSE 0 END) OVER w AS i FROM g WINDOW w AS (PARTITION BY term ORDER BY doc_id)),
    sized AS (SELECT *, o AND count(*) OVER (PARTITION BY term, i, o) >= 3 AS r FROM one),
    tokens AS (SELECT count(*) AS value, 1 AS run FROM sized WHERE r GROUP BY term, i UNION ALL SELECT gap, 0 FROM sized WHERE NOT r)
    SELECT 'vbyte' AS codec, CAST(sum({_VBYTE('(gap - 1)')}) AS BIGINT) AS bytes, count(*) AS docids FROM g
    UNION ALL SELECT 'hybrid_vbyte', CAST(sum({_VBYTE('value')} + run) AS BIGINT), (SELECT count(*) FROM g) FROM tokens"""
SQL["op_quantiles"] = f"""WITH {_BASE}, l AS (SELECT CAST(df AS DOUBLE) AS df FROM voc)
    SELECT quantile_cont(df, 0.5) AS median, quantile_cont(df, 0.9) AS p90, quantile_cont(df, 0.99) AS p99, max(df) AS longest FROM l"""
SQL["op_salted_counts"] = "SELECT source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, count(DISTINCT lang) AS langs FROM documents GROUP BY source"
SQL["op_sample"] = "SELECT doc_id, lang FROM documents WHERE substr(md5('7:' || doc_id), 1, 2) < '40'"
SQL["op_dates"] = """SELECT strftime(l_shipdate, '%Y-%m') AS month, CAST(min(date_diff('day', DATE '1990-01-01', CAST(l_shipdate AS DATE))) AS INTEGER) AS first_day,
    count(DISTINCT dayofweek(l_shipdate)) AS weekdays, count(*) AS n FROM lineitem GROUP BY 1"""
SQL["op_maps"] = "SELECT lang, CAST(count(*) FILTER (source = 'src0') AS BIGINT) AS src0, CAST(count(DISTINCT source) AS INTEGER) AS sources FROM documents GROUP BY lang"
SQL["index_written_and_opened"] = _POSTINGS_OUT
SQL["index_source"] = f"WITH {_lists()} SELECT term_id, doc_id FROM lists WHERE term_id IN (3, 17)"
SQL["sql_functions"] = f"""WITH {_gaps()} SELECT term_id, CAST(sum(8 * {_VBYTE('(gap - 1)')}) AS BIGINT) AS bits, CAST(sum(doc_id) AS BIGINT) AS sum_doc, count(*) AS n
    FROM gaps WHERE term_id BETWEEN 100 AND 300 GROUP BY term_id"""
SQL["pinned_lists"] = f"""WITH {_BASE},{_order()},{_TURNS}, {_POP} SELECT term, new_id AS doc_id, tf FROM post JOIN ord ON doc_id = old_id JOIN pop USING (term) WHERE rank <= 10"""
SQL["op_origin"] = "SELECT 'nation' AS file, count(*) AS n FROM nation"
SQL["op_written_results"] = "SELECT lang, count(*) AS n, fmt FROM documents, (VALUES ('parquet'), ('orc'), ('json'), ('csv')) AS f(fmt) GROUP BY lang, fmt"
