"""The registered queries' results as SQL on the given tables, in all-pairs or recursive forms of their own."""

from __future__ import annotations

_WORDS = r"list_distinct(list_filter(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+'), lambda x: x <> ''))"


def _graph(name: str, records: str) -> str:
    """CTEs for the text graph of some records (record_id, text): {name}_e(src, dst, w)."""
    return f"""
        {name}_k AS MATERIALIZED (SELECT record_id, {_WORDS} AS k FROM {records}),
        {name}_p AS MATERIALIZED (SELECT record_id, len(k) AS n, unnest(k) AS key FROM {name}_k),
        {name}_e AS MATERIALIZED (
          SELECT src, dst, w FROM (
            SELECT a.record_id AS src, b.record_id AS dst,
                   CAST(floor(1000000 * count(*) / (any_value(a.n) + any_value(b.n) - count(*))) AS BIGINT) AS w
            FROM {name}_p a JOIN {name}_p b ON a.key = b.key AND a.record_id < b.record_id
              AND a.n >= 0.9 * b.n - 1e-9 AND b.n >= 0.9 * a.n - 1e-9
            GROUP BY a.record_id, b.record_id)
          WHERE w >= 900000)"""


_ALL = "docs AS (SELECT doc_id AS record_id, coalesce(text, '') AS text FROM documents)"
_BEFORE = """before_ AS (
          SELECT doc_id AS record_id, CASE WHEN doc_id % 10 = 5 THEN substr(coalesce(text, ''), 1, length(coalesce(text, '')) // 2) ELSE coalesce(text, '') END AS text
          FROM documents WHERE doc_id % 10 <> 7)"""
_AFTER = "after_ AS (SELECT doc_id AS record_id, coalesce(text, '') AS text FROM documents WHERE doc_id % 10 <> 3)"
_BOTH = f"{_BEFORE}, {_AFTER}, {_graph('b', 'before_')}, {_graph('a', 'after_')}"
_CHANGE = """
        changes AS (
          SELECT CASE WHEN b.src IS NULL THEN 'edge+' WHEN a.src IS NULL THEN 'edge-' ELSE 'edge~' END AS kind,
                 coalesce(a.src, b.src) AS src, coalesce(a.dst, b.dst) AS dst, b.w AS w_old, a.w AS w_new
          FROM b_e b FULL JOIN a_e a ON a.src = b.src AND a.dst = b.dst WHERE a.w IS DISTINCT FROM b.w)"""


def _components(edges: str, nodes: str, out: str) -> str:
    return f"""
        {out}_h AS (SELECT src AS x, dst AS y FROM {edges} UNION ALL SELECT dst, src FROM {edges}),
        {out}_r AS (SELECT record_id AS a, record_id AS b FROM {nodes} UNION SELECT r.a, h.y FROM {out}_r r JOIN {out}_h h ON r.b = h.x),
        {out} AS (SELECT a AS record_id, min(b) AS comp FROM {out}_r GROUP BY a)"""


_PART = """part_e AS (
          SELECT a.p_partkey AS src, b.p_partkey AS dst,
                 CASE (a.p_name = b.p_name)::INT + (a.p_brand = b.p_brand)::INT + (a.p_type = b.p_type)::INT + (a.p_size = b.p_size)::INT
                   WHEN 3 THEN 800000 WHEN 4 THEN 1000000 WHEN 2 THEN 600000 ELSE 0 END AS w
          FROM part a JOIN part b ON a.p_partkey < b.p_partkey
          WHERE (a.p_name = b.p_name)::INT + (a.p_brand = b.p_brand)::INT + (a.p_type = b.p_type)::INT + (a.p_size = b.p_size)::INT >= {least}),
        part_n AS (SELECT p_partkey AS record_id FROM part)"""
_PART3 = _PART.format(least=3)
_FIXED = _PART3 + """,
        fixed AS (SELECT p_partkey AS record_id, min(p_partkey) OVER (PARTITION BY p_name, p_brand) AS c FROM part),
        allpairs AS (
          SELECT a.record_id AS src, b.record_id AS dst, a.c AS cu, b.c AS cv, coalesce(e.w, 0) AS w
          FROM fixed a JOIN fixed b ON a.record_id < b.record_id LEFT JOIN part_e e ON e.src = a.record_id AND e.dst = b.record_id)"""
_DB = _FIXED + """,
        sizes AS (SELECT c, count(*) AS n FROM fixed GROUP BY c),
        intra AS (
          SELECT s.c, s.n, CASE WHEN s.n = 1 THEN 0.0 ELSE 1 - coalesce(avg(p.w), 0) / 1e6 END AS d
          FROM sizes s LEFT JOIN allpairs p ON p.cu = s.c AND p.cv = s.c GROUP BY s.c, s.n),
        inter AS (SELECT least(cu, cv) AS cu, greatest(cu, cv) AS cv, 1 - avg(w) / 1e6 AS d, sum(w) AS w FROM allpairs WHERE cu <> cv GROUP BY 1, 2),
        both_ AS (SELECT cu, cv, d FROM inter UNION ALL SELECT cv, cu, d FROM inter),
        sep AS (SELECT b.cu AS c, max((x.d + y.d + 0.2) / (b.d + 0.1)) AS m FROM both_ b JOIN intra x ON x.c = b.cu JOIN intra y ON y.c = b.cv GROUP BY b.cu)"""


def _best(edges: str, nodes: str) -> str:
    """Least penalty of each component by every restricted-growth string over its ascending nodes."""
    return _components(edges, nodes, "comps") + f""",
        ranked AS (SELECT comp, record_id, row_number() OVER (PARTITION BY comp ORDER BY record_id) AS i, count(*) OVER (PARTITION BY comp) AS n FROM comps),
        multi AS (SELECT * FROM ranked WHERE n > 1),
        inner_ AS (SELECT a.comp, a.i, b.i AS j, e.w FROM {edges} e JOIN multi a ON a.record_id = e.src JOIN multi b ON b.record_id = e.dst),
        grow AS (
          SELECT DISTINCT comp, n, 1::BIGINT AS i, [1::BIGINT] AS s FROM multi
          UNION ALL
          SELECT comp, n, i + 1, list_append(s, k) FROM grow, unnest(range(1, list_max(s) + 2)) AS u(k) WHERE i < n),
        strings AS (SELECT comp, n, s FROM grow WHERE i = n),
        cost AS (
          SELECT g.comp, g.n, g.s,
                 1000000 * list_sum(list_transform(range(1, n + 1), lambda x: len(list_filter(s, lambda y, q: q < x AND y = s[x]))))
                 + coalesce((SELECT sum(CASE WHEN g.s[e.i] = g.s[e.j] THEN -e.w ELSE e.w END) FROM inner_ e WHERE e.comp = g.comp), 0) AS penalty
          FROM strings g)"""


_DELTA_SQL = f"""WITH {_BEFORE}, {_AFTER},
        delta AS (
          SELECT CASE WHEN b.record_id IS NULL THEN 'I' WHEN a.record_id IS NULL THEN 'D' ELSE 'C' END AS op,
                 coalesce(a.record_id, b.record_id) AS record_id
          FROM before_ b FULL JOIN after_ a ON a.record_id = b.record_id WHERE a.text IS DISTINCT FROM b.text OR a.record_id IS NULL OR b.record_id IS NULL)"""

_LISTINGS = """
        own AS (
          SELECT o_custkey * 10 + CAST(substr(o_orderpriority, 1, 1) AS BIGINT) AS record_id,
                 (year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS ordered, CAST(floor(o_totalprice / 1e5) AS BIGINT) AS band, o_orderkey AS k FROM orders),
        alive AS (SELECT *, unnest(range(ordered, least(ordered + 23, (SELECT max(ordered) FROM own)) + 1)) AS month FROM own),
        shots AS (SELECT month, record_id, arg_max(band, (ordered, k)) AS band FROM alive GROUP BY month, record_id)"""

_SYLLABLE = "['ba','cor','dun','el','fay','gro','hal','in','jor','ka','lem','mo','nor','pel','ri','sta','tu','ven','wil','zan']"


def _number(*parts: str) -> str:
    return "CAST(('0x' || substr(md5(" + " || '|' || ".join(parts) + "), 1, 8)) AS BIGINT)"


def _word(purpose: str) -> str:
    one = [f"{_SYLLABLE}[CAST({_number(repr(purpose), 'CAST(c_custkey AS VARCHAR)', repr(str(k)))} % 20 AS INT) + 1]" for k in range(3)]
    return " || ".join(one)


_PEOPLE = f"""people AS MATERIALIZED (
          SELECT c_custkey AS id, {_word('given')} || ' ' || {_word('family')} AS name,
                 CAST({_number("'house'", 'CAST(c_custkey AS VARCHAR)')} % 200 + 1 AS VARCHAR) || ' ' || {_word('street')} || ' street' AS street FROM customer),
        name_pairs AS (SELECT a.id AS src, b.id AS dst, a.name AS an, b.name AS bn, a.street AS ast, b.street AS bst FROM people a JOIN people b ON a.id % 200 = b.id % 200 AND a.id < b.id)"""


def _one_way(a: str, b: str) -> str:
    lev = "1.0 - levenshtein(x, y) / greatest(length(x), length(y))"
    return f"list_sum(list_transform(string_split({a}, ' '), lambda x: list_max(list_transform(string_split({b}, ' '), lambda y: {lev})))) / len(string_split({a}, ' '))"


_EVENT_OPS = """
        ops AS (
          SELECT user_id, event_id, ts, event_type, lag(event_type) OVER w AS before_, row_number() OVER w AS version FROM events
          WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
        judged AS (
          SELECT user_id, event_id, ts, version, CASE WHEN event_type = 'error' THEN CASE WHEN before_ IS NOT NULL AND before_ <> 'error' THEN 'D' ELSE 'X' END
            WHEN before_ IS NOT NULL AND before_ <> 'error' THEN 'C' ELSE 'I' END AS op FROM ops)"""

_DOC_BEST = f"WITH RECURSIVE {_ALL}, {_graph('d', 'docs')}, {_best('d_e', 'docs')} SELECT comp, n AS nodes, CAST(min(penalty) AS BIGINT) AS penalty FROM cost GROUP BY comp, n"
_AFTER_BEST = f"WITH RECURSIVE {_AFTER}, {_graph('a', 'after_')}, {_best('a_e', 'after_')} SELECT comp, n AS nodes, CAST(min(penalty) AS BIGINT) AS penalty FROM cost GROUP BY comp, n"
_TOUCHED = f"""WITH RECURSIVE {_BOTH}, {_CHANGE},
        seeds AS (SELECT record_id FROM after_ WHERE record_id IN (SELECT src FROM changes UNION SELECT dst FROM changes) OR record_id % 10 = 7),
        {_components('a_e', 'after_', 'ac')}
        SELECT record_id FROM ac WHERE comp IN (SELECT comp FROM ac JOIN seeds USING (record_id))"""
_SCOPES = f"""WITH RECURSIVE {_BOTH}, {_CHANGE}, {_components('b_e', 'before_', 'bc')}, {_components('a_e', 'after_', 'ac')},
        tagged AS (
          SELECT src, dst, coalesce(w_new, 0) > coalesce(w_old, 0) AS up, coalesce(x.comp, src) = coalesce(y.comp, dst) AS intra
          FROM changes LEFT JOIN bc x ON x.record_id = src LEFT JOIN bc y ON y.record_id = dst
          WHERE src % 10 <> 3 AND dst % 10 <> 3),
        moved AS (SELECT src, dst FROM tagged WHERE up <> intra),
        ends_ AS (SELECT src AS record_id FROM moved UNION SELECT dst FROM moved UNION SELECT record_id FROM after_ WHERE record_id % 10 = 7),
        rest AS (
          SELECT b.record_id FROM bc b JOIN after_ USING (record_id)
          WHERE comp IN (SELECT comp FROM bc WHERE record_id % 10 = 3)),
        half_ AS (SELECT src AS x, dst AS y FROM a_e UNION ALL SELECT dst, src FROM a_e)"""
_DIRECT = """,
        live AS (SELECT record_id, comp FROM bc JOIN after_ USING (record_id)),
        new_ AS (SELECT record_id FROM after_ WHERE record_id % 10 = 7),
        first_ AS (
          SELECT record_id FROM new_ UNION
          SELECT l.record_id FROM live l WHERE comp IN (SELECT m.comp FROM new_ n JOIN half_ h ON h.x = n.record_id JOIN live m ON m.record_id = h.y)),
        risen AS (SELECT record_id FROM live WHERE comp IN (SELECT comp FROM live WHERE record_id IN (SELECT src FROM tagged WHERE up AND NOT intra UNION SELECT dst FROM tagged WHERE up AND NOT intra))),
        shaken AS (
          SELECT record_id FROM live WHERE comp IN (SELECT comp FROM live WHERE record_id IN (SELECT src FROM tagged WHERE NOT up AND intra UNION SELECT dst FROM tagged WHERE NOT up AND intra))
          UNION SELECT record_id FROM rest)"""

ORACLES = {
    "delta_validate": f"""WITH {_ALL},
        ops AS (
          SELECT CASE record_id % 10 WHEN 3 THEN 'D' WHEN 5 THEN 'C' WHEN 7 THEN 'I' WHEN 9 THEN 'D' WHEN 1 THEN 'Z' END AS op,
                 CASE WHEN record_id % 10 IN (7, 9) THEN record_id + 1000000 ELSE record_id END AS record_id FROM docs WHERE record_id % 10 IN (1, 3, 5, 7, 9)
          UNION ALL SELECT 'D', record_id FROM docs WHERE record_id % 10 = 5
          UNION ALL SELECT 'I', record_id FROM docs WHERE record_id % 10 = 2),
        numbered AS (SELECT *, row_number() OVER (PARTITION BY record_id ORDER BY op) AS n FROM ops)
        SELECT op, record_id, CASE WHEN op NOT IN ('I', 'D', 'C') THEN 'unknown operation' WHEN n > 1 THEN 'second operation on a record'
          WHEN op = 'I' AND record_id IN (SELECT record_id FROM docs) THEN 'insert of an existing record'
          WHEN op <> 'I' AND record_id NOT IN (SELECT record_id FROM docs) THEN 'no such record' ELSE 'valid' END AS verdict FROM numbered""",
    "delta_apply": f"WITH {_AFTER} SELECT record_id, md5(text) AS digest FROM after_",
    "delta_apply_tombstone": f"WITH {_BEFORE}, {_AFTER} SELECT record_id, md5(text) AS digest, false AS deleted FROM after_ UNION ALL SELECT record_id, md5(text), true FROM before_ WHERE record_id % 10 = 3",
    "delta_lower_changes": _DELTA_SQL + " SELECT o AS op, count(*) AS n FROM (SELECT unnest(CASE WHEN op = 'C' THEN ['D', 'I'] ELSE [op] END) AS o FROM delta) GROUP BY o",
    "snapshot_diff": f"""WITH {_LISTINGS}, x AS (SELECT * FROM shots WHERE month = 60), y AS (SELECT * FROM shots WHERE month = 61)
        SELECT CASE WHEN x.record_id IS NULL THEN 'I' WHEN y.record_id IS NULL THEN 'D' ELSE 'C' END AS op, coalesce(y.record_id, x.record_id) AS record_id,
               CASE WHEN y.record_id IS NULL THEN x.band ELSE y.band END AS band
        FROM x FULL JOIN y ON x.record_id = y.record_id WHERE x.record_id IS NULL OR y.record_id IS NULL OR x.band <> y.band""",
    "delta_profile": f"""WITH {_LISTINGS},
        m AS (SELECT unnest(range(1, (SELECT max(month) FROM shots) + 1)) AS month),
        i AS (SELECT month, count(*) AS n FROM shots s WHERE month > 0 AND NOT EXISTS (SELECT 1 FROM shots p WHERE p.month = s.month - 1 AND p.record_id = s.record_id) GROUP BY month),
        d AS (SELECT month + 1 AS month, count(*) AS n FROM shots s WHERE NOT EXISTS (SELECT 1 FROM shots p WHERE p.month = s.month + 1 AND p.record_id = s.record_id) GROUP BY 1),
        c AS (SELECT s.month, count(*) AS n FROM shots s JOIN shots p ON p.month = s.month - 1 AND p.record_id = s.record_id AND p.band <> s.band GROUP BY s.month)
        SELECT CAST(m.month AS INT) AS month, coalesce(i.n, 0) AS n_ins, coalesce(d.n, 0) AS n_del, coalesce(c.n, 0) AS n_chg FROM m LEFT JOIN i USING (month) LEFT JOIN d USING (month) LEFT JOIN c USING (month)""",
    "block_tokens": f"WITH {_ALL} SELECT key, count(*) AS df FROM (SELECT unnest({_WORDS}) AS key FROM docs) GROUP BY key",
    "block_kgrams3": """WITH g AS (
          SELECT p_partkey, unnest(CASE WHEN length(t) >= 3 THEN list_distinct(list_transform(range(1, length(t) - 1), lambda i: substr(t, i, 3))) WHEN t = '' THEN [] ELSE [t] END) AS key
          FROM (SELECT p_partkey, lower(coalesce(p_name, '')) AS t FROM part))
        SELECT key, count(*) AS df FROM g GROUP BY key""",
    "block_union_keys": "SELECT key, count(*) AS df FROM (SELECT '0:' || p_brand AS key FROM part UNION ALL SELECT '1:' || substr(p_name, 1, 4) FROM part) GROUP BY key",
    "block_maintain": f"""WITH {_BEFORE}, {_AFTER},
        o AS (SELECT record_id, unnest({_WORDS}) AS key FROM before_), n AS (SELECT record_id, unnest({_WORDS}) AS key FROM after_),
        m AS (
          SELECT coalesce(o.record_id, n.record_id) AS record_id,
                 CASE WHEN coalesce(o.record_id, n.record_id) % 10 NOT IN (3, 5, 7) OR (coalesce(o.record_id, n.record_id) % 10 = 5 AND (SELECT x.text FROM before_ x WHERE x.record_id = o.record_id) IS NOT DISTINCT FROM (SELECT y.text FROM after_ y WHERE y.record_id = o.record_id) AND o.record_id IS NOT NULL) THEN '-'
                   WHEN o.key IS NULL THEN 'I' WHEN n.key IS NULL THEN 'D' ELSE 'R' END AS mark
          FROM o FULL JOIN n ON o.record_id = n.record_id AND o.key = n.key)
        SELECT record_id, mark, count(*) AS entries FROM m GROUP BY ALL""",
    "candidate_pairs": f"WITH {_PART3} SELECT src, dst FROM part_e",
    "candidate_pairs_smallest_key": f"WITH {_PART3} SELECT src, dst FROM part_e",
    "candidate_pairs_delta": f"WITH {_PART3} SELECT src, dst FROM part_e WHERE src % 10 = 7 OR dst % 10 = 7",
    "block_purge_recall": f"""WITH {_ALL}, {_graph('d', 'docs')},
        df AS (SELECT key, count(*) AS n FROM d_p GROUP BY key HAVING count(*) <= 20),
        q AS (SELECT DISTINCT a.record_id AS src, b.record_id AS dst FROM d_p a JOIN d_p b ON a.key = b.key AND a.record_id < b.record_id JOIN df ON df.key = a.key)
        SELECT (SELECT count(*) FROM d_e) AS true_pairs, (SELECT count(*) FROM d_e JOIN q USING (src, dst)) AS found, (SELECT count(*) FROM q) AS compared,
               (SELECT max(n) FROM df) AS largest_block, round((SELECT count(*) FROM d_e JOIN q USING (src, dst)) / (SELECT count(*) FROM d_e), 6) AS recall,
               round(1 - (SELECT count(*) FROM q) / (SELECT count(*) * (count(*) - 1) / 2 FROM docs), 6) AS reduction""",
    "normalize_names": "SELECT c_custkey, trim(regexp_replace(regexp_replace(regexp_replace(lower(c_name || '.  12 Main STREET, '), '[.,;:''\"]', '', 'g'), '\\s+', ' ', 'g'), '\\bstreet\\b', 'st', 'g')) AS clean FROM customer",
    "sim_agreement_part": f"WITH {_PART3} SELECT src, dst, CAST(w AS BIGINT) AS w FROM part_e",
    "sim_jaccard_docs": f"WITH {_ALL}, {_graph('d', 'docs')} SELECT src, dst, w FROM d_e",
    "prefix_candidates_recall": f"WITH {_ALL}, {_graph('d', 'docs')} SELECT count(*) AS found FROM d_e",
    "sim_weighted_jaccard_docs": f"""WITH {_ALL},
        p AS MATERIALIZED (SELECT record_id, unnest({_WORDS}) AS key FROM docs),
        k AS MATERIALIZED (SELECT key, CAST(floor(1000000 * ln(1 + CAST((SELECT count(*) FROM docs) AS DOUBLE) / count(*))) AS BIGINT) AS weight FROM p GROUP BY key),
        q AS MATERIALIZED (SELECT p.record_id, p.key, k.weight, sum(k.weight) OVER (PARTITION BY p.record_id) AS total FROM p JOIN k USING (key)),
        s AS (SELECT a.record_id AS src, b.record_id AS dst, sum(a.weight) AS common, any_value(a.total) AS ta, any_value(b.total) AS tb, count(*) AS n
              FROM q a JOIN q b ON a.key = b.key AND a.record_id < b.record_id GROUP BY 1, 2 HAVING count(*) >= 1),
        z AS (SELECT record_id, count(*) AS n FROM p GROUP BY record_id)
        SELECT src, dst, CAST(floor(1000000 * (common / (ta + tb - common))) AS BIGINT) AS w FROM s JOIN z x ON x.record_id = src JOIN z y ON y.record_id = dst
        WHERE floor(1000000 * (common / (ta + tb - common))) >= 900000 AND s.n / (x.n + y.n - s.n) >= 0.8""",
    "sim_monge_elkan": f"WITH {_PEOPLE} SELECT src, dst, CAST(floor(1000000 * ({_one_way('an', 'bn')})) AS BIGINT) AS w FROM name_pairs",
    "sim_monge_elkan_symmetric": f"""WITH {_PEOPLE} SELECT src, dst, CAST(floor(1000000 * (({_one_way('an', 'bn')} + {_one_way('bn', 'an')}) / 2)) AS BIGINT) AS w_mean,
        CAST(floor(1000000 * greatest({_one_way('an', 'bn')}, {_one_way('bn', 'an')})) AS BIGINT) AS w_max FROM name_pairs""",
    "sim_jaro_winkler": f"WITH {_PEOPLE} SELECT src, dst, CAST(floor(1000000 * ((jaro_winkler_similarity(an, bn) + jaro_winkler_similarity(ast, bst)) / 2)) AS BIGINT) AS w FROM name_pairs",
    "sim_cosine_vectors": """WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS e FROM embeddings)
        SELECT a.vec_id AS src, b.vec_id AS dst, CAST(floor(1000000 * (list_dot_product(a.e, b.e) / (sqrt(list_dot_product(a.e, a.e)) * sqrt(list_dot_product(b.e, b.e))))) AS BIGINT) AS w
        FROM v a JOIN v b ON a.vec_id < b.vec_id WHERE list_dot_product(a.e, b.e) / (sqrt(list_dot_product(a.e, a.e)) * sqrt(list_dot_product(b.e, b.e))) >= 0.3""",
    "sim_binarize": f"WITH {_PART3} SELECT src, dst, CAST(1000000 AS BIGINT) AS w FROM part_e WHERE w >= 900000",
    "graph_build_part_dense": f"WITH {_PART.format(least=2)} SELECT CAST(w AS BIGINT) AS w, count(*) AS edges FROM part_e GROUP BY w",
    "graph_delta": f"""WITH {_BOTH}, {_CHANGE} SELECT kind, src, dst, w_old, w_new FROM changes
        UNION ALL SELECT 'node+', record_id, NULL, NULL, NULL FROM after_ WHERE record_id % 10 = 7
        UNION ALL SELECT 'node-', record_id, NULL, NULL, NULL FROM before_ WHERE record_id % 10 = 3""",
    "graph_apply": f"WITH {_AFTER}, {_graph('a', 'after_')} SELECT src, dst, w FROM a_e",
    "edge_change_class": f"""WITH RECURSIVE {_BOTH}, {_CHANGE}, {_components('b_e', 'before_', 'bc')}
        SELECT src, dst, CASE WHEN coalesce(w_new, 0) > coalesce(w_old, 0) THEN 'up' ELSE 'down' END AS direction,
               CASE WHEN coalesce(x.comp, src) = coalesce(y.comp, dst) THEN 'intra' ELSE 'inter' END AS place
        FROM changes LEFT JOIN bc x ON x.record_id = src LEFT JOIN bc y ON y.record_id = dst""",
    "graph_stats_part": f"""WITH RECURSIVE {_PART3}, {_components('part_e', 'part_n', 'pc')},
        h AS (SELECT src AS x, dst AS y FROM part_e UNION ALL SELECT dst, src FROM part_e),
        deg AS (SELECT record_id, count(y) AS d FROM part_n LEFT JOIN h ON x = record_id GROUP BY record_id),
        near AS (SELECT x % 50 AS c, count(DISTINCT y % 50) AS k FROM h WHERE x % 50 <> y % 50 GROUP BY 1),
        cl AS (SELECT record_id % 50 AS c, count(*) AS n FROM part_n GROUP BY 1),
        sub AS (SELECT comp, count(*) AS n FROM pc GROUP BY comp)
        SELECT (SELECT count(*) FROM deg) AS nodes, round((SELECT avg(d) FROM deg), 6) AS avg_neighbours, (SELECT max(d) FROM deg) AS max_neighbours,
               (SELECT count(*) FROM cl) AS clusters, round((SELECT avg(n) FROM cl), 6) AS avg_cluster,
               round((SELECT avg(coalesce(k, 0)) FROM cl LEFT JOIN near USING (c)), 6) AS avg_cluster_neighbours, (SELECT max(k) FROM near) AS max_cluster_neighbours,
               (SELECT count(*) FROM sub) AS subgraphs, round((SELECT avg(n) FROM sub), 6) AS avg_subgraph, (SELECT max(n) FROM sub) AS max_subgraph""",
    "components_docs": f"WITH RECURSIVE {_ALL}, {_graph('d', 'docs')}, {_components('d_e', 'docs', 'dc')} SELECT record_id, comp AS component_id FROM dc",
    "components_part": f"WITH RECURSIVE {_PART3}, {_components('part_e', 'part_n', 'pc')} SELECT record_id, comp AS component_id FROM pc",
    "closure_scope": _TOUCHED,
    "closure_scope_by_index": _TOUCHED,
    "mono_scope_literal": _SCOPES + " SELECT record_id FROM ac WHERE comp IN (SELECT comp FROM ac JOIN ends_ USING (record_id)) UNION SELECT record_id FROM rest",
    "mono_scope_safe": _SCOPES + " SELECT record_id FROM ac WHERE comp IN (SELECT comp FROM ac JOIN (SELECT record_id FROM ends_ UNION SELECT record_id FROM rest) USING (record_id))",
    "direct_scope_literal": _SCOPES + _DIRECT + " SELECT record_id FROM first_ UNION SELECT record_id FROM risen UNION SELECT record_id FROM shaken",
    "direct_scope_safe": _SCOPES + _DIRECT + """ SELECT record_id FROM first_ UNION SELECT record_id FROM risen UNION SELECT record_id FROM shaken
        UNION SELECT l.record_id FROM live l WHERE comp IN (SELECT m.comp FROM shaken s JOIN half_ h ON h.x = s.record_id JOIN live m ON m.record_id = h.y)""",
    "cc_penalty": f"WITH {_FIXED} SELECT round(sum(CASE WHEN cu = cv THEN 1000000 - w ELSE w END) / 1e6, 6) AS penalty FROM allpairs",
    "cc_agreement": f"WITH {_FIXED} SELECT round(sum(CASE WHEN cu = cv THEN w ELSE 1000000 - w END) / 1e6, 6) AS agreement FROM allpairs",
    "cc_cohesion_by_cluster": f"WITH {_FIXED} SELECT c AS cluster_id, CAST(coalesce(sum(1000000 - w), 0) AS BIGINT) AS penalty FROM (SELECT DISTINCT c FROM fixed) LEFT JOIN allpairs ON cu = c AND cv = c GROUP BY c",
    "cc_correlation_by_pair": f"WITH {_FIXED} SELECT least(cu, cv) AS cu, greatest(cu, cv) AS cv, CAST(sum(w) AS BIGINT) AS penalty FROM allpairs WHERE cu <> cv AND w > 0 GROUP BY 1, 2",
    "cc_penalty_binary": f"WITH {_FIXED} SELECT round(CAST(sum(CASE WHEN (cu = cv) = (w >= 500000) THEN 0 ELSE 1 END) AS DOUBLE), 6) AS penalty FROM allpairs",
    "penalty_by_count": f"WITH {_FIXED} SELECT CAST(sum(CASE WHEN (cu = cv) = (w > 0) THEN 0 ELSE 1 END) AS DOUBLE) AS penalty FROM allpairs",
    "db_intra": f"WITH {_DB} SELECT c AS cluster_id, n, round(d, 6) AS d FROM intra",
    "db_inter": f"WITH {_DB} SELECT cu, cv, round(d, 6) AS d FROM inter WHERE w > 0",
    "db_separation": f"WITH {_DB} SELECT c AS cluster_id, round(m, 6) AS m FROM sep",
    "db_index": f"WITH {_DB} SELECT round(avg(m), 6) AS db_index FROM sep",
    "merge_gains": f"WITH {_FIXED} SELECT least(cu, cv) AS cu, greatest(cu, cv) AS cv, CAST(sum(2 * w - 1000000) AS BIGINT) AS gain FROM allpairs WHERE cu <> cv GROUP BY 1, 2 HAVING sum(w) > 0",
    "move_gains": f"""WITH {_FIXED},
        each AS (SELECT src AS node, cu AS own, cv AS other, w FROM allpairs UNION ALL SELECT dst, cv, cu, w FROM allpairs),
        stay AS (SELECT node, own, sum(1000000 - w) AS miss, sum(w) AS have FROM each WHERE own = other GROUP BY 1, 2),
        go AS (SELECT node, own, other, sum(1000000 - w) AS miss, sum(w) AS have FROM each WHERE own <> other GROUP BY 1, 2, 3 HAVING sum(w) > 0)
        SELECT g.node, g.own AS cu, g.other AS cv, CAST(coalesce(s.miss, 0) + g.have - coalesce(s.have, 0) - g.miss AS BIGINT) AS gain FROM go g LEFT JOIN stay s ON s.node = g.node
        UNION ALL SELECT node, own, NULL, CAST(miss - have AS BIGINT) FROM stay""",
    "certificate_fixed": f"""WITH {_FIXED},
        each AS (SELECT src AS node, cu AS own, cv AS other, w FROM allpairs UNION ALL SELECT dst, cv, cu, w FROM allpairs),
        stay AS (SELECT node, own, sum(1000000 - w) AS miss, sum(w) AS have FROM each WHERE own = other GROUP BY 1, 2),
        go AS (SELECT node, own, other, sum(1000000 - w) AS miss, sum(w) AS have FROM each WHERE own <> other GROUP BY 1, 2, 3 HAVING sum(w) > 0),
        mg AS (SELECT least(cu, cv) AS a, greatest(cu, cv) AS b FROM allpairs WHERE cu <> cv GROUP BY 1, 2 HAVING sum(2 * w - 1000000) > 0)
        SELECT (SELECT count(*) FROM mg) AS merges,
               (SELECT count(*) FROM go g LEFT JOIN stay s ON s.node = g.node WHERE coalesce(s.miss, 0) + g.have - coalesce(s.have, 0) - g.miss > 0) AS moves,
               (SELECT count(*) FROM stay WHERE miss > have) AS splits""",
    "exact_docs": _DOC_BEST,
    "connected_docs": _AFTER_BEST,
    "mono_docs": _AFTER_BEST,
    "iterative_docs": _AFTER_BEST,
    "greedy_docs": _AFTER_BEST,
    "greedy_rounds_docs": _AFTER_BEST,
    "agglomerative_single": f"WITH RECURSIVE {_PART3}, {_components('part_e', 'part_n', 'pc')} SELECT record_id, comp AS cluster_id FROM pc",
    "general_single_link": f"WITH RECURSIVE {_PART3}, {_components('part_e', 'part_n', 'pc')} SELECT record_id, comp AS cluster_id FROM pc",
    "explored_docs": f"""WITH RECURSIVE {_BOTH}, {_CHANGE},
        seeds AS (SELECT record_id FROM after_ WHERE record_id IN (SELECT src FROM changes UNION SELECT dst FROM changes) OR record_id % 10 = 7),
        {_components('a_e', 'after_', 'ac')},
        hit AS (SELECT record_id FROM ac WHERE comp IN (SELECT comp FROM ac JOIN seeds USING (record_id)))
        SELECT (SELECT count(*) FROM hit) AS touched_nodes, (SELECT count(*) FROM a_e JOIN hit ON record_id = src) AS touched_edges,
               round((SELECT count(*) FROM hit) / (SELECT count(*) FROM after_), 6) AS explored""",
    "pairwise_f_fixed": f"""WITH {_FIXED},
        t AS (SELECT count(*) FILTER (WHERE p.cu = p.cv AND a.p_name = b.p_name) AS hit, count(*) FILTER (WHERE p.cu = p.cv) AS made, count(*) FILTER (WHERE a.p_name = b.p_name) AS true_
              FROM allpairs p JOIN part a ON a.p_partkey = p.src JOIN part b ON b.p_partkey = p.dst)
        SELECT round(hit / made, 6) AS precision, round(hit / true_, 6) AS recall, round(2.0 * hit / (made + true_), 6) AS f FROM t""",
    "golden_record": f"""WITH {_FIXED}, r AS (SELECT fixed.c, part.* FROM part JOIN fixed ON record_id = p_partkey),
        m AS (SELECT c, p_type, count(*) AS n, row_number() OVER (PARTITION BY c ORDER BY count(*) DESC, p_type) AS i FROM r GROUP BY c, p_type)
        SELECT c AS cluster_id, count(*) AS n_records, (SELECT p_type FROM m WHERE m.c = r.c AND i = 1) AS p_type, arg_max(p_size, p_partkey) AS p_size,
               arg_max(p_brand, (length(p_brand), p_brand)) AS p_brand FROM r GROUP BY c""",
    "cluster_changes": f"""WITH RECURSIVE {_BOTH}, {_components('b_e', 'before_', 'bc')}, {_components('a_e', 'after_', 'ac')},
        cells AS (SELECT b.comp AS o, a.comp AS w, count(*) AS n FROM bc b FULL JOIN ac a ON a.record_id = b.record_id GROUP BY 1, 2),
        o_ AS (SELECT o, count(w) AS into_, sum(n) AS n FROM cells WHERE o IS NOT NULL GROUP BY o),
        w_ AS (SELECT w, count(o) AS out_of, sum(n) AS n FROM cells WHERE w IS NOT NULL GROUP BY w),
        k AS (
          SELECT CASE WHEN cells.o IS NULL AND out_of = 0 THEN 'born' WHEN cells.w IS NULL AND into_ = 0 THEN 'died' WHEN cells.o IS NULL OR cells.w IS NULL THEN NULL
            WHEN out_of > 1 THEN 'merged' WHEN into_ > 1 THEN 'split' WHEN w_.n > cells.n THEN 'grown' WHEN o_.n > cells.n THEN 'shrunk' ELSE 'same' END AS kind,
            cells.o AS old_cluster, cells.w AS new_cluster, cells.n AS n
          FROM cells LEFT JOIN o_ ON o_.o = cells.o LEFT JOIN w_ ON w_.w = cells.w)
        SELECT kind, old_cluster, new_cluster, n FROM k WHERE kind IS NOT NULL""",
    "as_of_price": """WITH once AS (SELECT o_custkey AS k, o_orderdate AS t, max(o_orderkey) AS o_orderkey FROM orders GROUP BY 1, 2)
        SELECT event_id, (SELECT arg_max(o_orderkey, t) FROM once WHERE k = user_id AND t <= ts - INTERVAL 24 YEARS) AS as_of_o_orderkey FROM events""",
    "band_join": "SELECT a.c_custkey AS src, b.c_custkey AS dst FROM customer a JOIN customer b ON a.c_custkey < b.c_custkey AND abs(a.c_acctbal - b.c_acctbal) <= 0.5",
    "alive_listings": """WITH s AS (SELECT o_custkey * 10 + CAST(substr(o_orderpriority, 1, 1) AS BIGINT) AS r, (year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS a FROM orders)
        SELECT m.a AS month, count(DISTINCT r) AS alive FROM (SELECT DISTINCT a FROM s) m JOIN s ON s.a <= m.a AND m.a < s.a + 24 GROUP BY m.a""",
    "stream_operations": f"WITH {_EVENT_OPS} SELECT user_id, event_id, op, version FROM judged",
    "stream_daily": "SELECT date_trunc('day', ts) AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "stream_bursts": """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 2 HOURS THEN 0 ELSE 1 END AS new_ FROM events),
        s AS (SELECT user_id, ts, sum(new_) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g)
        SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, k""",
    "rollup_report": f"WITH {_EVENT_OPS} SELECT day, op, count(*) AS n, count(DISTINCT user_id) AS users FROM (SELECT strftime(ts, '%Y-%m-%d') AS day, op, user_id FROM judged) GROUP BY ROLLUP (day, op)",
    "largest_clusters": f"""WITH RECURSIVE {_PART3}, {_components('part_e', 'part_n', 'pc')}
        SELECT comp AS component_id, count(*) AS n, CAST(row_number() OVER (ORDER BY count(*) DESC, comp) AS INT) AS place FROM pc GROUP BY comp QUALIFY place <= 10""",
}

_ZERO = "SELECT 0::BIGINT AS merges, 0::BIGINT AS moves, 0::BIGINT AS splits"
_PART_STATES = f"""{_PART3},
        before_ AS (SELECT p_partkey AS record_id FROM part WHERE p_partkey % 10 <> 7),
        after_ AS (SELECT p_partkey AS record_id FROM part WHERE p_partkey % 10 <> 3),
        b_e AS (SELECT src, dst, w FROM part_e WHERE src % 10 <> 7 AND dst % 10 <> 7 AND (src + dst) % 3 <> 0),
        a_e AS (SELECT src, dst, w FROM part_e WHERE src % 10 <> 3 AND dst % 10 <> 3 AND (src + dst) % 7 <> 0),
        bc AS (SELECT p_partkey AS record_id, min(p_partkey) OVER (PARTITION BY p_name, p_brand) AS comp FROM part WHERE p_partkey % 10 <> 7)"""
_PART_SCOPES = f"WITH RECURSIVE {_PART_STATES}, {_CHANGE}, " + _SCOPES[_SCOPES.index("ac_h AS"):]
_PART_CLOSURE = _PART_SCOPES + """,
        seeds AS (SELECT record_id FROM after_ WHERE record_id IN (SELECT src FROM changes UNION SELECT dst FROM changes) OR record_id % 10 = 7),
        hit AS (SELECT record_id FROM ac WHERE comp IN (SELECT comp FROM ac JOIN seeds USING (record_id)))"""
_PART_MONO = _PART_SCOPES + """,
        hit AS (SELECT record_id FROM ac WHERE comp IN (SELECT comp FROM ac JOIN ends_ USING (record_id)) UNION SELECT record_id FROM rest)"""
#: Components of the graph induced on the scope inside it, what is left of old clusters outside.
_RELINKED = """,
        in_e AS (SELECT src, dst FROM a_e WHERE src IN (SELECT record_id FROM hit) AND dst IN (SELECT record_id FROM hit)),
        {inside},
        labels_ AS (
          SELECT record_id, 1 AS gen, comp AS c FROM ic UNION ALL
          SELECT record_id, 0, comp FROM bc JOIN after_ USING (record_id) WHERE record_id NOT IN (SELECT record_id FROM hit))
        SELECT record_id, min(record_id) OVER (PARTITION BY gen, c) AS cluster_id FROM labels_"""
_RELINKED = _RELINKED.format(inside=_components("in_e", "hit", "ic").strip())
ORACLES |= {
    "closure_scope_part": _PART_CLOSURE + " SELECT record_id FROM hit",
    "mono_scope_literal_part": _PART_MONO + " SELECT record_id FROM hit",
    "mono_scope_safe_part": _PART_SCOPES + " SELECT record_id FROM ac WHERE comp IN (SELECT comp FROM ac JOIN (SELECT record_id FROM ends_ UNION SELECT record_id FROM rest) USING (record_id))",
    "direct_scope_literal_part": _PART_SCOPES + ORACLES["direct_scope_literal"][len(_SCOPES):],
    "direct_scope_safe_part": _PART_SCOPES + ORACLES["direct_scope_safe"][len(_SCOPES):],
    "connected_part": _PART_CLOSURE + _RELINKED,
    "mono_part": _PART_MONO + _RELINKED,
    "greedy_rounds_dense": _ZERO,
    "greedy_certificate_part": _ZERO,
    "w4_vectors": _ZERO,
    "solver_partitions_part": """SELECT solver, n AS records, n AS distinct_records, 0::BIGINT AS misnamed, 0::BIGINT AS across
        FROM (SELECT count(*) AS n FROM part), unnest(['cautious', 'greedy', 'pivot', 'average', 'pivot rounds', 'average rounds']) AS u(solver)""",
    "pivot_check_dense": "SELECT 0::BIGINT AS without_centre, count(*) AS records FROM part",
    "graph_stats_docs": f"""WITH RECURSIVE {_ALL}, {_graph('d', 'docs')}, {_components('d_e', 'docs', 'dc')},
        h AS (SELECT src AS x, dst AS y FROM d_e UNION ALL SELECT dst, src FROM d_e),
        deg AS (SELECT record_id, count(y) AS d FROM docs LEFT JOIN h ON x = record_id GROUP BY record_id),
        sub AS (SELECT comp, count(*) AS n FROM dc GROUP BY comp)
        SELECT (SELECT count(*) FROM deg) AS nodes, round((SELECT avg(d) FROM deg), 6) AS avg_neighbours, (SELECT max(d) FROM deg) AS max_neighbours,
               (SELECT count(*) FROM sub) AS clusters, round((SELECT avg(n) FROM sub), 6) AS avg_cluster, 0.0::DOUBLE AS avg_cluster_neighbours, 0::BIGINT AS max_cluster_neighbours,
               (SELECT count(*) FROM sub) AS subgraphs, round((SELECT avg(n) FROM sub), 6) AS avg_subgraph, (SELECT max(n) FROM sub) AS max_subgraph""",
    "w2_increments": """WITH o AS (
          SELECT step, doc_id, row_number() OVER (PARTITION BY step ORDER BY CAST('0x' || substr(md5('out|' || step || '|' || doc_id), 1, 8) AS BIGINT), doc_id) AS place
          FROM documents, unnest(range(1, 11)) AS s(step)),
        gone AS (SELECT step, doc_id FROM o WHERE place <= pow(2, step - 1)),
        n AS (
          SELECT step, count(*) FILTER (WHERE doc_id NOT IN (SELECT doc_id FROM gone g WHERE g.step = gone.step - 1)) AS n_del FROM gone GROUP BY step),
        i AS (SELECT step + 1 AS step, count(*) FILTER (WHERE doc_id NOT IN (SELECT doc_id FROM gone g WHERE g.step = gone.step + 1)) AS n_ins FROM gone GROUP BY step)
        SELECT step, coalesce(n_ins, 0) AS n_ins, coalesce(n_del, 0) AS n_del FROM i FULL JOIN n USING (step) WHERE coalesce(n_ins, 0) + coalesce(n_del, 0) > 0""",
    "w6_mentions": f"""WITH i AS (SELECT item_id, {_WORDS} AS w FROM (SELECT item_id, coalesce(text, '') AS text FROM benchmark)),
        d AS (SELECT doc_id, {_WORDS} AS w FROM (SELECT doc_id, coalesce(text, '') AS text FROM documents)),
        e AS (SELECT item_id, len(w) AS n, unnest(w) AS key FROM i), k AS (SELECT doc_id, unnest(w) AS key FROM d)
        SELECT item_id, doc_id, count(*) AS found, CAST(any_value(n) AS BIGINT) AS words FROM e JOIN k USING (key) GROUP BY item_id, doc_id HAVING count(*) >= ceil(0.9 * any_value(n))""",
}

#: What the work queue does on the worked example, whatever the tables hold.
ORACLES["example_trace"] = """SELECT * FROM (VALUES
        (1, 'merge', 16::BIGINT, 10::BIGINT, []::BIGINT[], 900000::BIGINT, 1, 1, 800000.0::DOUBLE), (2, 'merge', 17, 7, [], 1600000, 1, 3, 200000.0),
        (3, 'move', 9, 7, [9], 1700000, 2, 4, 1200000.0), (4, 'none', 9, NULL, [], 0, 3, 0, 0.0), (5, 'none', 7, NULL, [], 0, 3, 0, 0.0))
        AS t(round, op, cluster, partner, nodes, weight, size, partner_size, gain)"""
ORACLES["exact_docs"] = f"SELECT *, nodes <= 10 AS exact FROM ({ORACLES['exact_docs']})"


def oracle_sql() -> dict:
    return dict(ORACLES)
