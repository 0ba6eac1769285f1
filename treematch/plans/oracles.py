"""SQL for the registered queries, on keys and texts only (pages: a tag stack in a recursive CTE), never on our own intervals."""

from __future__ import annotations

from treematch.plans.workloads import MOVE_QUERIES, NOT_DOMINATED
from treematch.sources.corpora import ITEM_ORDER
from treematch.sources.markup import DROPPED, TAG, VOID

_ITEMS = f"""
items AS (SELECT l.*, o_custkey AS custkey, row_number() OVER (PARTITION BY l_orderkey ORDER BY {", ".join(ITEM_ORDER[1:])})::BIGINT AS item_no
  FROM lineitem l JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey)"""

_ATTRIBUTE = r"""([A-Za-z_:][-\w:.]*)\s*=\s*("[^"]*"|''[^'']*''|[^\s"''>]+)"""
_VOIDS = ", ".join(f"'{v}'" for v in VOID)
_SQL_DROPPED = DROPPED.replace("|$)", r"|\z)")

#: nodes(page_id, tag, b, e, level, parent) and words(page_id, w, pos): the page rule and numbering, tag by tag.
_PAGES = f"""
c AS (SELECT page_id, regexp_replace(coalesce(html, ''), '{_SQL_DROPPED}', '\\1\\2\\3\\4', 'g') AS h FROM pages),
t AS (SELECT page_id, regexp_extract_all(h, '{TAG}|[A-Za-z]+') AS toks FROM c),
u AS (SELECT page_id, unnest(toks) AS tok, generate_subscripts(toks, 1) AS i FROM t),
g AS (SELECT page_id, i, tok, tok[1] = '<' AS is_tag, count(*) FILTER (WHERE tok[1] = '<') OVER (PARTITION BY page_id ORDER BY i) AS k FROM u),
gaps AS (SELECT page_id, k, count(*) AS n FROM g WHERE NOT is_tag GROUP BY ALL),
tags AS (SELECT page_id, k, lower(regexp_extract(tok, '^</?([A-Za-z][A-Za-z0-9]*)', 1)) AS tag, tok[2] = '/' AS ending,
  lower(regexp_extract(tok, '^</?([A-Za-z][A-Za-z0-9]*)', 1)) IN ({_VOIDS}) OR tok LIKE '%/>' AS void, len(regexp_extract_all(tok, '{_ATTRIBUTE}')) AS attrs FROM g WHERE is_tag),
steps AS (SELECT tags.*, coalesce(n, 0) AS words FROM tags LEFT JOIN gaps USING (page_id, k)),
walk AS (
  SELECT pages.page_id, 0::BIGINT AS k, 0::BIGINT AS base, coalesce(n, 0)::BIGINT AS p0, []::STRUCT(tag VARCHAR, b BIGINT)[] AS stack,
    []::STRUCT(tag VARCHAR, b BIGINT, e BIGINT, level BIGINT, parent BIGINT)[] AS closed FROM pages LEFT JOIN gaps ON gaps.page_id = pages.page_id AND gaps.k = 0
  UNION ALL
  SELECT page_id, k, p2 AS base, p2 + words AS p0,
    CASE WHEN ending THEN stack[1:len(stack) - pops] WHEN void THEN stack ELSE list_append(stack, {{'tag': tag, 'b': p0 + 1}}) END AS stack,
    CASE WHEN ending THEN list_transform(range(1, pops + 1), lambda j: {{'tag': stack[len(stack) - j + 1].tag, 'b': stack[len(stack) - j + 1].b, 'e': p0 + j, 'level': len(stack) - j + 1, 'parent': coalesce(stack[len(stack) - j].b, 0)}})
      WHEN void THEN [{{'tag': tag, 'b': p0 + 1, 'e': p2, 'level': len(stack) + 1, 'parent': coalesce(stack[-1].b, 0)}}]
      ELSE []::STRUCT(tag VARCHAR, b BIGINT, e BIGINT, level BIGINT, parent BIGINT)[] END AS closed
  FROM (SELECT *, p0 + CASE WHEN ending THEN pops WHEN void THEN attrs + 2 ELSE attrs + 1 END AS p2
    FROM (SELECT s.page_id, s.k, s.tag, s.ending, s.void AND NOT s.ending AS void, s.attrs, s.words, w.p0, w.stack,
      CASE WHEN s.ending THEN coalesce(list_position(list_reverse(list_transform(w.stack, lambda x: x.tag)), s.tag), 0) ELSE 0 END AS pops
      FROM walk w JOIN steps s ON s.page_id = w.page_id AND s.k = w.k + 1))),
ends AS (SELECT page_id, p0, stack FROM walk QUALIFY row_number() OVER (PARTITION BY page_id ORDER BY k DESC) = 1),
all_closed AS (SELECT page_id, unnest(closed) AS n FROM walk UNION ALL
  SELECT page_id, unnest(list_transform(range(1, len(stack) + 1), lambda j: {{'tag': stack[len(stack) - j + 1].tag, 'b': stack[len(stack) - j + 1].b, 'e': p0 + j, 'level': len(stack) - j + 1, 'parent': coalesce(stack[len(stack) - j].b, 0)}})) FROM ends),
nodes AS (SELECT page_id, n.tag AS tag, n.b AS b, n.e AS e, n.level AS level, n.parent AS parent FROM all_closed),
words AS (SELECT g.page_id, lower(g.tok) AS w, walk.base + row_number() OVER (PARTITION BY g.page_id, g.k ORDER BY g.i) AS pos FROM g JOIN walk ON walk.page_id = g.page_id AND walk.k = g.k WHERE NOT g.is_tag)"""


def _pages(select: str) -> str:
    return f"WITH RECURSIVE {_PAGES}\n{select}"


def _has(alias: str, *words: str) -> str:
    return " AND ".join(f"EXISTS (SELECT 1 FROM words w WHERE w.page_id = {alias}.page_id AND w.w = '{x}' AND w.pos BETWEEN {alias}.b AND {alias}.e)" for x in words)


_IN = "{1}.page_id = {0}.page_id AND {0}.b < {1}.b AND {1}.e <= {0}.e"


def _inside(a: str, d: str) -> str:
    return _IN.format(a, d)


_PROSE = """
l AS (SELECT doc_id, lang, source, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1)::BIGINT AS line_no FROM documents),
p AS (SELECT *, list_transform(regexp_extract_all(line, '[A-Za-z]+'), lambda w: lower(w)) AS ws FROM l)"""
_DIALOG = """
l AS (SELECT conv_id, turn::BIGINT AS turn, role, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1)::BIGINT AS line_no FROM conversations),
p AS (SELECT *, list_transform(regexp_extract_all(line, '[A-Za-z]+'), lambda w: lower(w)) AS ws FROM l)"""
_FIVE = "list_has_all(ws, ['the', 'of', 'and', 'to', 'in'])"
_FOUR_KEYS = f"WITH {_ITEMS} SELECT {{distinct}}c_nationkey::BIGINT AS nationkey{{cols}} FROM items JOIN customer ON c_custkey = custkey"
_CLICKS = "SELECT user_id, (CAST(ts AS DATE) - DATE '1970-01-01')::BIGINT AS day, event_id FROM events WHERE event_type = 'click'"
_PURCHASE = "event_type = 'purchase' AND json_extract_string(props, '$.k') = '69'"

ORACLES: dict[str, str] = {
    "w01_or_doc_line": f"WITH {_PROSE} SELECT doc_id, line_no FROM p WHERE (lang = 'en' OR source = 'src3') AND list_contains(ws, 'the')",
    "w01_or_trade": f"""WITH {_ITEMS} SELECT custkey, l_orderkey AS orderkey, item_no FROM items JOIN customer ON c_custkey = custkey
        WHERE c_mktsegment = 'BUILDING' OR EXISTS (SELECT 1 FROM orders WHERE o_custkey = custkey AND o_orderpriority = '1-URGENT')""",
    "w02_twig_trade": f"WITH {_ITEMS} SELECT r.l_orderkey AS orderkey, r.item_no AS item_r, a.item_no AS item_a FROM items r JOIN items a USING (l_orderkey) WHERE r.l_returnflag = 'R' AND a.l_returnflag = 'A'",
    "w03_chain_trade": f"""WITH {_ITEMS} SELECT c_nationkey::BIGINT AS nationkey, custkey, l_orderkey AS orderkey, item_no FROM items JOIN customer ON c_custkey = custkey JOIN orders ON o_orderkey = l_orderkey
        WHERE c_mktsegment = 'AUTOMOBILE' AND o_orderpriority = '1-URGENT' AND l_returnflag = 'R'""",
    "w04_levels2": f"WITH {_ITEMS} SELECT l_orderkey AS orderkey, item_no FROM items",
    "w04_levels3": f"WITH {_ITEMS} SELECT custkey, l_orderkey AS orderkey, item_no FROM items",
    "w04_levels4": _FOUR_KEYS.format(distinct="", cols=", custkey, l_orderkey AS orderkey, item_no"),
    "w05_keywords2_prose": f"WITH {_PROSE} SELECT doc_id, line_no FROM p WHERE list_has_all(ws, ['the', 'of'])",
    "w05_keywords2_pages": _pages(f"SELECT DISTINCT p.page_id, p.b AS p_begin FROM nodes a JOIN nodes p ON {_inside('a', 'p')} WHERE a.tag = 'article' AND p.tag = 'p' AND {_has('p', 'the', 'of')}"),
    "w06_keywords5_pages": _pages(
        f"""SELECT DISTINCT x.page_id, x.b AS b_begin FROM nodes x JOIN nodes p ON {_inside("p", "x")} JOIN nodes a ON {_inside("a", "p")} JOIN nodes y ON {_inside("y", "a")} JOIN nodes h ON {_inside("h", "y")}
        WHERE h.tag = 'html' AND y.tag = 'body' AND a.tag = 'article' AND p.tag = 'p' AND x.tag = 'b' AND {_has("x", "the", "of", "and", "to", "in")}"""
    ),
    "w06_keywords5_dialog": f"WITH {_DIALOG} SELECT conv_id, turn, line_no FROM p WHERE {_FIVE}",
    "w07_extract4": _FOUR_KEYS.format(distinct="", cols=", custkey, l_orderkey AS orderkey, item_no"),
    "w07_extract3": _FOUR_KEYS.format(distinct="DISTINCT ", cols=", custkey, l_orderkey AS orderkey"),
    "w07_extract2": _FOUR_KEYS.format(distinct="DISTINCT ", cols=", custkey"),
    "w07_extract1": _FOUR_KEYS.format(distinct="DISTINCT ", cols=""),
    "w08_pair_pages": _pages(f"SELECT a.page_id, a.b AS article_begin, p.b AS p_begin FROM nodes a JOIN nodes p ON {_inside('a', 'p')} WHERE a.tag = 'article' AND p.tag = 'p'"),
    "w08_exists_pages": _pages(f"SELECT a.page_id, a.b AS article_begin FROM nodes a WHERE a.tag = 'article' AND EXISTS (SELECT 1 FROM nodes p WHERE p.tag = 'p' AND {_inside('a', 'p')})"),
    "w08_pair_trade": f"WITH {_ITEMS} SELECT l_orderkey AS orderkey, item_no FROM items",
    "w08_exists_trade": "SELECT o_orderkey AS orderkey FROM orders WHERE EXISTS (SELECT 1 FROM customer WHERE c_custkey = o_custkey) AND EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)",
    "w08_pair_events": f"SELECT user_id, event_id FROM events WHERE {_PURCHASE}",
    "w08_exists_events": f"SELECT DISTINCT user_id FROM events WHERE {_PURCHASE}",
    "w09_and_or_dialog": f"""WITH {_DIALOG} SELECT conv_id FROM p GROUP BY conv_id
        HAVING (bool_or(role = 'user' AND list_contains(ws, 'the')) OR bool_or(role = 'assistant' AND list_contains(ws, 'of'))) AND bool_or(role = 'system')""",
    "w10_recursive_pages": _pages(
        f"""SELECT 'p//p' AS pattern, o.page_id, o.b AS outer_begin, i.b AS inner_begin FROM nodes o JOIN nodes i ON {_inside("o", "i")} WHERE o.tag = 'p' AND i.tag = 'p'
        UNION ALL SELECT DISTINCT 'b//p//b', o.page_id, o.b, i.b FROM nodes o JOIN nodes p ON {_inside("o", "p")} JOIN nodes i ON {_inside("p", "i")} WHERE o.tag = 'b' AND p.tag = 'p' AND i.tag = 'b'"""
    ),
    "v02_boolean_exists": f"WITH {_DIALOG} SELECT DISTINCT conv_id FROM p WHERE {_FIVE}",
    # operators
    "m04_encode_trade": f"""WITH {_ITEMS},
        n AS (SELECT c_custkey AS custkey, NULL::BIGINT AS o, NULL::BIGINT AS i, 1 AS level, 3 AS take FROM customer
          UNION ALL SELECT o_custkey, o_orderkey, NULL, 2, 4 FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer) UNION ALL SELECT custkey, l_orderkey, item_no, 3, 4 FROM items),
        s AS (SELECT *, coalesce(sum(take) OVER (PARTITION BY custkey ORDER BY o NULLS FIRST, i NULLS FIRST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before,
          CASE level WHEN 1 THEN sum(take) OVER (PARTITION BY custkey) WHEN 2 THEN sum(take) OVER (PARTITION BY custkey, o) ELSE take END AS span FROM n)
        SELECT custkey, level::INTEGER AS level, (before + 2 - level)::BIGINT AS "begin", (before + 2 - level + span - 1)::BIGINT AS "end" FROM s""",
    "m04_encode_pages": _pages('SELECT page_id, tag, b AS "begin", e AS "end", level::INTEGER AS level, parent AS parent_begin FROM nodes'),
    "m04_encode_prose": f"""WITH {_PROSE}, s AS (SELECT doc_id, line_no, len(ws) AS n, coalesce(sum(len(ws) + 2) OVER (PARTITION BY doc_id ORDER BY line_no ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before FROM p)
        SELECT doc_id, line_no, (before + 4)::BIGINT AS "begin", (before + 4 + n + 1)::BIGINT AS "end" FROM s""",
    "m05_token_stats": f"""WITH {_DIALOG}, w AS (SELECT conv_id, unnest(ws) AS w FROM p) SELECT 'word:' || w AS token, count(*)::BIGINT AS n_postings, count(DISTINCT conv_id)::BIGINT AS n_docs FROM w GROUP BY w""",
    "m05_postings": """SELECT 'elem:event' AS token, count(*)::BIGINT AS n FROM events UNION ALL SELECT 'elem:user', count(DISTINCT user_id) FROM events
        UNION ALL SELECT 'elem:day', count(DISTINCT (user_id, CAST(ts AS DATE))) FROM events UNION ALL SELECT 'elem:event_type', count(*) FROM events UNION ALL SELECT 'elem:k', count(*) FROM events
        UNION ALL SELECT 'pair:event_type=' || event_type, count(*) FROM events GROUP BY event_type UNION ALL SELECT 'pair:k=' || coalesce(json_extract_string(props, '$.k'), ''), count(*) FROM events GROUP BY 1""",
    "m08_ancestor_pairs": _pages(f"SELECT a.page_id, a.b AS a_begin, d.b AS d_begin FROM nodes a JOIN nodes d ON {_inside('a', 'd')} WHERE a.tag = 'p' AND d.tag = 'b'"),
    "m08_parent_pairs": _pages("SELECT a.page_id, a.b AS a_begin, d.b AS d_begin FROM nodes a JOIN nodes d ON d.page_id = a.page_id AND d.parent = a.b WHERE a.tag = 'ul' AND d.tag = 'li'"),
    "m20_reduce_up": f"WITH {_ITEMS} SELECT DISTINCT r.l_orderkey AS orderkey FROM items r JOIN items a USING (l_orderkey) WHERE r.l_returnflag = 'R' AND a.l_returnflag = 'A'",
    "m21_reduce_down": f"WITH {_ITEMS} SELECT i.l_orderkey AS orderkey, i.item_no FROM items i WHERE i.l_returnflag = 'R' AND EXISTS (SELECT 1 FROM items a WHERE a.l_orderkey = i.l_orderkey AND a.l_returnflag = 'A')",
    "m22_doc_prefilter": f"WITH {_DIALOG} SELECT conv_id FROM (SELECT conv_id, unnest(ws) AS w FROM p) GROUP BY conv_id HAVING bool_or(w = 'the') AND bool_or(w = 'of') AND bool_or(w = 'and') AND bool_or(w = 'to') AND bool_or(w = 'in')",
    "m23_segments": _pages(
        f"""SELECT t.page_id, t.b AS island_begin, (SELECT count(*) FROM nodes x WHERE x.tag = 'p' AND (x.b = t.b AND x.page_id = t.page_id OR {_inside("t", "x")}))::BIGINT AS n_roots
        FROM nodes t WHERE t.tag = 'p' AND NOT EXISTS (SELECT 1 FROM nodes o WHERE o.tag = 'p' AND {_inside("o", "t")})"""
    ),
    "v03_or_nested": f"""WITH {_DIALOG} SELECT DISTINCT conv_id, turn FROM p WHERE (role = 'user' AND list_contains(ws, 'the')) OR (role = 'assistant' AND list_contains(ws, 'of') AND (list_contains(ws, 'and') OR list_contains(ws, 'in')))""",
    "v04_recursive": _pages(f"SELECT x.page_id, x.b AS x_begin, y.b AS y_begin, z.b AS z_begin FROM nodes x JOIN nodes y ON {_inside('x', 'y')} JOIN nodes z ON {_inside('y', 'z')} WHERE x.tag = 'p' AND y.tag = 'p' AND z.tag = 'b'"),
    "v05_lean_stacks": f"WITH {_ITEMS} SELECT DISTINCT l_orderkey AS orderkey FROM items",
    "v06_path_by_leaf": _pages(f"SELECT DISTINCT x.page_id, x.b AS b_begin FROM nodes x JOIN nodes p ON {_inside('p', 'x')} JOIN nodes a ON {_inside('a', 'p')} WHERE a.tag = 'article' AND p.tag = 'p' AND x.tag = 'b'"),
    "v07_lazy_or": "SELECT o_orderkey AS orderkey FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer) AND (o_orderpriority = '1-URGENT' OR o_orderstatus = 'F')",
    "b01_structural_join": f"WITH {_ITEMS} SELECT custkey, l_orderkey AS orderkey, item_no FROM items",
    "b02_structural_pair": _pages(f"SELECT a.page_id, a.b AS a_begin, d.b AS d_begin FROM nodes a JOIN nodes d ON {_inside('a', 'd')} WHERE a.tag = 'p' AND d.tag = 'p'"),
    "b03_local_step": f"WITH {_ITEMS} SELECT custkey, l_orderkey AS orderkey, item_no FROM items",
    "b04_local_seek": f"WITH {_ITEMS} SELECT custkey, l_orderkey AS orderkey, item_no FROM items",
    "b05_edge_repair": f"WITH {_ITEMS} SELECT r.l_orderkey AS orderkey, r.item_no AS item_r, a.item_no AS item_a FROM items r JOIN items a USING (l_orderkey) WHERE r.l_returnflag = 'R' AND a.l_returnflag = 'A'",
    "b06_edge_repair_or": f"""WITH {_ITEMS} SELECT custkey, l_orderkey AS orderkey, item_no FROM items JOIN customer ON c_custkey = custkey
        WHERE c_mktsegment = 'BUILDING' OR EXISTS (SELECT 1 FROM orders WHERE o_custkey = custkey AND o_orderpriority = '1-URGENT')""",
    "m19_ancestor_seek": _pages(f"SELECT DISTINCT p.page_id, p.b AS p_begin FROM nodes a JOIN nodes p ON {_inside('a', 'p')} WHERE a.tag = 'article' AND p.tag = 'p' AND {_has('p', 'the', 'of')}"),
    "o08_index_roundtrip": f"WITH {_ITEMS} SELECT custkey, l_orderkey AS orderkey, item_no FROM items",
    "o14_range_join": _pages(f"SELECT a.page_id, a.b AS a_begin, d.b AS d_begin FROM nodes a JOIN nodes d ON {_inside('a', 'd')} WHERE a.tag = 'ul' AND d.tag = 'a'"),
    "o15_asof_enclosing": f"WITH {_ITEMS} SELECT l_orderkey AS orderkey, item_no FROM items",
    "o16_ancestor_explode": _pages(f"SELECT a.page_id, a.b AS a_begin, d.b AS d_begin FROM nodes a JOIN nodes d ON {_inside('a', 'd')} WHERE a.tag = 'p' AND d.tag = 'b'"),
    "o17_twig_anti": "SELECT o_orderkey AS orderkey FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer) AND NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)",
    "o19_tag_counts": _pages("SELECT tag, count(*)::BIGINT AS n, count(DISTINCT page_id)::BIGINT AS n_pages FROM nodes GROUP BY tag"),
    "o21_rollup_tags": _pages("SELECT coalesce(tag, '(all)') AS tag, coalesce(level, 0)::INTEGER AS level, count(*)::BIGINT AS n FROM nodes WHERE tag IN ('p', 'b', 'li') GROUP BY ROLLUP (tag, nodes.level)"),
    "o23_sibling_rank": _pages("SELECT page_id, b AS li_begin, row_number() OVER (PARTITION BY page_id, parent ORDER BY b)::INTEGER AS ordinal FROM nodes WHERE tag = 'li'"),
    "o24_gap_stats": _pages("SELECT page_id, b AS p_begin, b - lag(b, 1, 0) OVER (PARTITION BY page_id ORDER BY b) AS gap FROM nodes WHERE tag = 'p'"),
    "o26_topk_docs": f"WITH {_PROSE}, n AS (SELECT doc_id, count(*)::BIGINT AS matches FROM p WHERE list_has_all(ws, ['the', 'of']) GROUP BY doc_id) SELECT doc_id, matches FROM n ORDER BY matches DESC, doc_id LIMIT 10",
    "o27_or_as_union": """SELECT o_orderkey AS orderkey, 'priority' AS side FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer) AND o_orderpriority = '1-URGENT'
        UNION ALL SELECT o_orderkey, 'status' FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer) AND o_orderstatus = 'F'""",
    "o33_dewey_prefix": _pages("SELECT n.page_id, n.b AS \"begin\", n.level::INTEGER AS depth, (n.level - 1)::INTEGER AS ancestors FROM nodes n WHERE n.tag = 'b'"),
    "o35_props_tokens": "SELECT event_id, 'pair:k=' || json_extract_string(props, '$.k') AS token FROM events",
    "o07_label_join": f"WITH {_PROSE}, m AS (SELECT DISTINCT doc_id FROM p WHERE list_has_all(ws, ['the', 'of'])) SELECT doc_id, quality, toxic FROM m JOIN labels USING (doc_id) WHERE quality = 1",
    "o09_fragments": f"WITH {_ITEMS} SELECT o_orderkey AS orderkey, count(*)::BIGINT AS n_items FROM items JOIN orders ON o_orderkey = l_orderkey WHERE o_orderpriority = '1-URGENT' GROUP BY o_orderkey",
    "o29_first_witness": f"WITH {_ITEMS} SELECT l_orderkey AS orderkey, min(item_no)::BIGINT AS item_no FROM items WHERE l_returnflag = 'R' GROUP BY l_orderkey",
    "o18_interval_overlap": _pages(
        """SELECT p.page_id, p.b AS p_begin, s.s AS stretch FROM nodes p
        JOIN (SELECT page_id, unnest(generate_series(0, max(e), 100)) AS s FROM nodes WHERE tag = 'p' GROUP BY page_id) s ON s.page_id = p.page_id AND p.b <= s.s + 99 AND s.s <= p.e WHERE p.tag = 'p'"""
    ),
    "o22_approx_tokens": f"WITH {_DIALOG} SELECT count(DISTINCT w)::BIGINT AS exact, true AS close FROM (SELECT unnest(ws) AS w FROM p)",
    "o22_sketches": f"WITH {_DIALOG} SELECT count(DISTINCT w)::BIGINT AS exact, true AS close FROM (SELECT unnest(ws) AS w FROM p)",
    "o42_incremental_encoding": """SELECT user_id, CAST(CAST(ts AS DATE) AS VARCHAR) AS day, event_id,
        (2 + 4 * (row_number() OVER (PARTITION BY user_id, CAST(ts AS DATE) ORDER BY ts, event_id) - 1))::BIGINT AS "begin" FROM events""",
    "o41_session_docs": "WITH x AS (SELECT max(ts) AS latest FROM events) SELECT user_id, CAST(CAST(ts AS DATE) AS VARCHAR) AS day, count(*)::BIGINT AS n_events, (2 + 4 * count(*))::BIGINT AS \"end\" FROM events, x GROUP BY user_id, CAST(ts AS DATE), latest HAVING CAST(CAST(ts AS DATE) AS TIMESTAMP) + INTERVAL 1 DAY <= latest - INTERVAL 1 HOUR",
    "w05_mid2_pages": _pages(f"SELECT DISTINCT p.page_id, p.b AS p_begin FROM nodes a JOIN nodes p ON {_inside('a', 'p')} WHERE a.tag = 'article' AND p.tag = 'p' AND {_has('p', 'is', 'for')}"),
    "w06_mid5_pages": _pages(
        f"""SELECT DISTINCT x.page_id, x.b AS b_begin FROM nodes x JOIN nodes p ON {_inside("p", "x")} JOIN nodes a ON {_inside("a", "p")} JOIN nodes y ON {_inside("y", "a")} JOIN nodes h ON {_inside("h", "y")}
        WHERE h.tag = 'html' AND y.tag = 'body' AND a.tag = 'article' AND p.tag = 'p' AND x.tag = 'b' AND {_has("x", "is", "for", "with", "by", "he")}"""
    ),
    "w12_child_trade": f"WITH {_ITEMS} SELECT DISTINCT o_orderkey AS orderkey FROM items JOIN orders ON o_orderkey = l_orderkey WHERE o_orderpriority = '1-URGENT' AND l_returnflag = 'R'",
    "w12_child_prose": f"WITH {_PROSE} SELECT doc_id, line_no FROM p WHERE lang = 'en' AND list_contains(ws, 'the')",
    "w12_child_dialog": f"WITH {_DIALOG} SELECT DISTINCT conv_id, turn FROM p WHERE role = 'user' AND list_contains(ws, 'of')",
    "w12_child_session": _CLICKS,
    "w12_child_pages": _pages("SELECT u.page_id, u.b AS ul_begin, a.b AS a_begin FROM nodes u JOIN nodes l ON l.page_id = u.page_id AND l.parent = u.b JOIN nodes a ON a.page_id = l.page_id AND a.parent = l.b WHERE u.tag = 'ul' AND l.tag = 'li' AND a.tag = 'a'"),
    "v08_kernel_child": _CLICKS,
    "v08_relational_child": _CLICKS,
    "m03_for_return": f"""WITH {_ITEMS} SELECT custkey, l_orderkey AS orderkey, item_no FROM items JOIN customer ON c_custkey = custkey JOIN orders ON o_orderkey = l_orderkey
        WHERE c_mktsegment = 'BUILDING' AND (o_orderpriority = '1-URGENT' OR o_orderstatus = 'F')""",
    "v06_dewey_twig": _pages(
        f"""SELECT DISTINCT y.page_id, y.b AS body_begin, l.b AS li_begin, p.b AS p_begin FROM nodes y JOIN nodes u ON {_inside("y", "u")} JOIN nodes l ON l.page_id = u.page_id AND l.parent = u.b
        JOIN nodes a ON a.page_id = l.page_id AND a.parent = l.b JOIN nodes p ON {_inside("y", "p")} JOIN nodes x ON {_inside("p", "x")}
        WHERE y.tag = 'body' AND u.tag = 'ul' AND l.tag = 'li' AND a.tag = 'a' AND p.tag = 'p' AND x.tag = 'b'"""
    ),
    "b05_pair_repair": f"WITH {_ITEMS} SELECT r.l_orderkey AS orderkey, r.item_no AS item_r, a.item_no AS item_a FROM items r JOIN items a USING (l_orderkey) WHERE r.l_returnflag = 'R' AND a.l_returnflag = 'A'",
    "b08_outer_links": _pages(f"SELECT p.page_id, p.b AS p_begin, coalesce((SELECT max(o.b) FROM nodes o WHERE o.tag = 'p' AND {_inside('o', 'p')}), -1)::BIGINT AS outer FROM nodes p WHERE p.tag = 'p'").replace("AS outer", 'AS "outer"'),
    "c04_claims": """SELECT claim, true AS holds FROM (VALUES ('two levels cost the same'), ('never more than repair by pairs'),
        ('ten nodes save a third and more'), ('a sparse chain saves a half and more')) t(claim)""",
    "c05_claims": "SELECT family, true AS falls FROM (VALUES ('w07'), ('generated'), ('w08_pages'), ('w08_trade')) t(family)",
    "c09_dominance": f"SELECT query, 0::BIGINT AS worse FROM (VALUES {', '.join(f'({n!r})' for n in MOVE_QUERIES if n not in NOT_DOMINATED)}) t(query)",
    "o03_xml_orders": """SELECT l_orderkey AS orderkey, 'elem:item' AS token, count(*)::BIGINT AS n FROM lineitem GROUP BY 1
        UNION ALL SELECT l_orderkey, 'pair:@flag=R', count(*) FROM lineitem WHERE l_returnflag = 'R' GROUP BY 1 UNION ALL SELECT l_orderkey, 'pair:line=1', count(*) FROM lineitem WHERE l_linenumber = 1 GROUP BY 1""",
    "o05_text_nodes": """WITH l AS (SELECT item_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS i FROM benchmark),
        n AS (SELECT *, len(regexp_extract_all(line, '[A-Za-z]+')) + 2 AS take FROM l),
        s AS (SELECT *, coalesce(sum(take) OVER (PARTITION BY item_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before FROM n)
        SELECT item_id, 'line' AS tag, (before + 2)::BIGINT AS "begin", (before + take + 1)::BIGINT AS "end", 2 AS level FROM s
        UNION ALL SELECT item_id, 'text', 1, (sum(take) + 2)::BIGINT, 1 FROM n GROUP BY item_id""",
    "o09_sinks": f"""WITH {_ITEMS}, m AS (SELECT * FROM items JOIN orders ON o_orderkey = l_orderkey WHERE o_orderpriority = '1-URGENT' AND l_returnflag = 'R')
        SELECT form, count(*)::BIGINT AS n, (CASE WHEN form = 'xml' THEN 0 ELSE count(*) END)::BIGINT AS n_items FROM m, (VALUES ('parquet'), ('orc'), ('json'), ('csv'), ('xml')) f(form) GROUP BY form""",
    "o21_cube_tags": _pages("SELECT coalesce(tag, '(all)') AS tag, coalesce(level, 0)::INTEGER AS level, grouping_id(tag, nodes.level)::BIGINT AS grouping, count(*)::BIGINT AS n FROM nodes WHERE tag IN ('p', 'b', 'li') GROUP BY CUBE (tag, nodes.level)"),
    "o21_grouping_sets": """WITH t AS (SELECT user_id, 'pair:event_type=' || event_type AS token FROM events UNION ALL SELECT user_id, 'pair:k=' || coalesce(json_extract_string(props, '$.k'), '') FROM events)
        SELECT coalesce(token, '(all)') AS token, coalesce(user_id, -1)::BIGINT AS user_id, count(*)::BIGINT AS n FROM t GROUP BY GROUPING SETS ((token), (user_id), ())""",
    "o22_quantiles": _pages("SELECT count(DISTINCT e - b + 1)::BIGINT AS \"distinct\", true AS near, true AS close FROM nodes WHERE tag = 'p'"),
    "o27_set_ops": f"""WITH {_DIALOG}, w AS (SELECT conv_id, unnest(ws) AS w FROM p), a AS (SELECT conv_id FROM w WHERE w = 'the'), b AS (SELECT conv_id FROM w WHERE w = 'of')
        SELECT 'intersect' AS op, conv_id FROM (SELECT conv_id FROM a INTERSECT SELECT conv_id FROM b) UNION ALL SELECT 'subtract', conv_id FROM (SELECT conv_id FROM a EXCEPT SELECT conv_id FROM b)
        UNION ALL SELECT 'except_all', conv_id FROM (SELECT conv_id FROM a EXCEPT ALL SELECT conv_id FROM b) UNION ALL SELECT 'intersect_all', conv_id FROM (SELECT conv_id FROM a INTERSECT ALL SELECT conv_id FROM b)""",
    "o29_lateral": _pages(
        f"""SELECT page_id, ul_begin, li_begin FROM (SELECT u.page_id, u.b AS ul_begin, l.b AS li_begin, row_number() OVER (PARTITION BY u.page_id, u.b ORDER BY l.b) AS i
        FROM nodes u JOIN nodes l ON l.page_id = u.page_id AND l.parent = u.b WHERE u.tag = 'ul' AND l.tag = 'li' AND EXISTS (SELECT 1 FROM nodes a WHERE a.tag = 'a' AND {_inside("u", "a")})) WHERE i <= 2"""
    ),
    "o31_date_tokens": """SELECT 'pair:year=' || year(o_orderdate) AS token, count(*)::BIGINT AS n FROM orders GROUP BY 1
        UNION ALL SELECT 'pair:month=' || strftime(o_orderdate, '%Y-%m'), count(*) FROM orders GROUP BY 1""",
    "o32_density": _pages("SELECT ceil(log2(e - b + 1))::BIGINT AS magnitude, count(*)::BIGINT AS n, sum(e - b)::BIGINT AS inner FROM nodes WHERE tag = 'p' GROUP BY 1").replace("AS inner", 'AS "inner"'),
    "o34_attribute_maps": "SELECT doc_id, coalesce(lang, '') AS lang, 2 AS n, coalesce(source, '') AS source FROM documents",
    "o37_predicates": _pages(f"SELECT a.page_id, a.b AS a_begin, d.b AS d_begin FROM nodes a JOIN nodes d ON {_inside('a', 'd')} AND d.level = a.level + 1 WHERE a.tag = 'ul' AND d.tag = 'li'"),
    "o41_sliding": """SELECT user_id, strftime(s, '%Y-%m-%d') AS start, count(*)::BIGINT AS n
        FROM (SELECT user_id, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS s FROM events) GROUP BY ALL""",
    "o41_session_windows": """WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 1 DAY THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
        s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g)
        SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*)::BIGINT AS n FROM s GROUP BY user_id, k""",
    "o44_stream_static": "SELECT event_id, user_id, c_mktsegment AS segment FROM events JOIN customer ON c_custkey = user_id",
    # a nation stands once for each customer, its segments; a customer, an order and an item each keep themselves and their value
    "c11_reduction": f"""WITH {_ITEMS}, o AS (SELECT * FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer)),
        m AS (SELECT custkey, l_orderkey FROM items JOIN customer ON c_custkey = custkey JOIN orders ON o_orderkey = l_orderkey WHERE c_mktsegment = 'AUTOMOBILE' AND o_orderpriority = '1-URGENT' AND l_returnflag = 'R')
        SELECT ((SELECT 2 * count(*) + count(*) FILTER (WHERE c_mktsegment = 'AUTOMOBILE') FROM customer) + (SELECT count(*) + count(*) FILTER (WHERE o_orderpriority = '1-URGENT') FROM o)
          + (SELECT count(*) + count(*) FILTER (WHERE l_returnflag = 'R') FROM items))::BIGINT AS scanned, (SELECT 3 * count(DISTINCT custkey) + 2 * count(DISTINCT l_orderkey) + 2 * count(*) FROM m)::BIGINT AS kept""",
    "o10_sql_twig": _pages(f"SELECT a.page_id, a.b AS a_begin, d.b AS d_begin FROM nodes a JOIN nodes d ON {_inside('a', 'd')} WHERE a.tag = 'p' AND d.tag = 'b'"),
    # a stack holds what lies in one outermost node of its solutions
    "c10_peak_stacks": _pages(
        f"""SELECT page_id, node, max(n)::BIGINT AS peak FROM (SELECT t.page_id, t.b, x.tag AS node, count(DISTINCT x.b) AS n
        FROM (SELECT * FROM nodes p WHERE p.tag = 'p' AND EXISTS (SELECT 1 FROM nodes c WHERE c.tag = 'b' AND {_inside("p", "c")})) t
        JOIN nodes x ON x.page_id = t.page_id AND (x.b = t.b OR {_inside("t", "x")})
        WHERE (x.tag = 'b' OR (x.tag = 'p' AND EXISTS (SELECT 1 FROM nodes c WHERE c.tag = 'b' AND {_inside("x", "c")})))
          AND NOT EXISTS (SELECT 1 FROM nodes o JOIN nodes c ON {_inside("o", "c")} WHERE o.tag = 'p' AND c.tag = 'b' AND {_inside("o", "t")}) GROUP BY ALL) GROUP BY page_id, node"""
    ),
}
