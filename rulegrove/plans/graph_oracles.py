"""DuckDB SQL for the graph queries, written on the raw tables so that nothing is shared with the engine."""

from __future__ import annotations

from ..operators.identify import METHODS
from ..sources.examples import BRAND

BUYS = "bl AS (SELECT o_custkey, l_partkey, l_suppkey, l_linenumber, l_returnflag, o_orderkey, o_orderdate, o_orderpriority FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"
FOLLOWS = BUYS + """,
follows AS (SELECT DISTINCT x, px FROM (SELECT o_custkey AS x, o_orderdate AS t,
  lag(o_custkey) OVER w AS px, lag(o_orderdate) OVER w AS b FROM bl
  WINDOW w AS (PARTITION BY l_partkey ORDER BY o_orderdate, o_orderkey, l_linenumber, o_custkey, l_suppkey)) WHERE px <> x AND t <= b + INTERVAL 30 DAY)"""
PREFERS = "prefers AS (SELECT DISTINCT o_custkey AS x, p_brand AS b FROM bl JOIN part ON l_partkey = p_partkey WHERE o_orderpriority = '1-URGENT')"
CORE = f"{FOLLOWS},\n{PREFERS},\nbuys AS (SELECT DISTINCT o_custkey AS x, l_partkey AS p FROM bl),\nreturned AS (SELECT DISTINCT o_custkey AS x, l_partkey AS p FROM bl WHERE l_returnflag = 'R')"
SEG = "seg AS (SELECT c_custkey AS x, c_mktsegment AS s, c_nationkey AS n FROM customer)"
LCWA = f"""lcwa AS (SELECT c_custkey AS x, CASE WHEN c_custkey IN (SELECT x FROM prefers WHERE b = '{BRAND}') THEN 'P'
  WHEN c_custkey IN (SELECT x FROM prefers) THEN 'N' ELSE 'U' END AS cls FROM customer)"""
FP = f"fp AS (SELECT f.x, f.px FROM follows f JOIN prefers p ON p.x = f.px AND p.b = '{BRAND}')"
#: Match sets of the antecedents of the eight retail rules.
RULE_Q = f"""rq AS (
SELECT DISTINCT 'segment' AS rule, x FROM seg WHERE s = 'BUILDING'
UNION SELECT 'brand2', x FROM prefers WHERE b = 'Brand#2'
UNION SELECT 'follows', x FROM fp
UNION SELECT 'follows_segment', fp.x FROM fp JOIN seg a ON a.x = fp.x JOIN seg b ON b.x = fp.px WHERE a.s = b.s
UNION SELECT 'follows_nation', fp.x FROM fp JOIN seg a ON a.x = fp.x JOIN seg b ON b.x = fp.px WHERE a.n = b.n
UNION SELECT 'follows_twins', x FROM (SELECT fp.x, fp.px FROM fp JOIN buys a ON a.x = fp.x JOIN buys b ON b.x = fp.px AND b.p = a.p GROUP BY fp.x, fp.px HAVING count(*) >= 2)
UNION SELECT 'two_followees', x FROM (SELECT x FROM fp GROUP BY x HAVING count(DISTINCT px) >= 2)
UNION SELECT 'mutual', fp.x FROM fp JOIN follows r ON r.x = fp.px AND r.px = fp.x)"""
BASE = f"WITH {CORE},\n{SEG},\n{LCWA},\n{FP},\n{RULE_Q}"
TOTALS = "tot AS (SELECT count(*) FILTER (cls = 'P') AS pos, count(*) FILTER (cls = 'N') AS neg FROM lcwa)"


def stats(source: str) -> str:
    """Figures of rules from match sets (rule, x); with a value-bound consequent a rule's matches are the positives among them."""
    return f"""st AS (SELECT rule, count(*) FILTER (cls = 'P') AS supp_r, count(*) AS supp_q, count(*) FILTER (cls = 'N') AS supp_qn, any_value(pos) AS pos, any_value(neg) AS neg
FROM {source} JOIN lcwa USING (x), tot GROUP BY rule)"""


CONF = "round(CASE WHEN supp_qn * pos <> 0 THEN supp_r * neg::DOUBLE / (supp_qn * pos) END, 6)"
FIGURES = f"{CONF} AS conf, round(CASE WHEN supp_qn <> 0 THEN supp_r::DOUBLE / supp_qn END, 6) AS pca, round(CASE WHEN supp_q <> 0 THEN supp_r::DOUBLE / supp_q END, 6) AS std"
STATS = f"{BASE},\n{TOTALS},\n{stats('rq')}"

DOCS = """ln AS (SELECT DISTINCT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents),
lines AS (SELECT doc_id, line FROM ln WHERE length(line) >= 40 AND line IN (SELECT line FROM ln WHERE length(line) >= 40 GROUP BY line HAVING count(*) BETWEEN 2 AND 50)),
twins AS (SELECT a.doc_id AS x, b.doc_id AS p, count(*) AS n FROM lines a JOIN lines b ON a.line = b.line AND a.doc_id <> b.doc_id GROUP BY 1, 2),
cls AS (SELECT d.doc_id AS x, CASE WHEN q = 0 THEN 'P' WHEN q IS NOT NULL THEN 'N' ELSE 'U' END AS cls FROM documents d LEFT JOIN (SELECT doc_id, min(quality) AS q FROM labels GROUP BY doc_id) l USING (doc_id))"""

FAR = """u AS (SELECT x AS a, px AS b, 'cust' AS la, 'cust' AS lb FROM follows),
nodes AS (SELECT 'c' || c_custkey AS id, 'cust' AS label FROM customer UNION ALL SELECT DISTINCT 'b' || p_brand, 'brand' FROM part UNION ALL SELECT DISTINCT 's' || c_mktsegment, 'segment' FROM customer),
ed AS (SELECT 'c' || x AS a, 'c' || px AS b FROM follows UNION ALL SELECT 'c' || x, 'b' || b FROM prefers UNION ALL SELECT 'c' || x, 's' || s FROM seg),
both_ AS (SELECT DISTINCT a, b FROM (SELECT a, b FROM ed UNION ALL SELECT b, a FROM ed)),
h1 AS (SELECT DISTINCT 'c' || c_custkey AS center, b AS id FROM customer JOIN both_ ON a = 'c' || c_custkey WHERE c_custkey % 50 = 0),
h2 AS (SELECT DISTINCT center, id FROM (SELECT * FROM h1 UNION ALL SELECT center, b FROM h1 JOIN both_ ON a = id) WHERE id <> center)"""
NEAR = f"WITH {CORE},\n{SEG},\n{FAR}"
#: The same around every customer.
NEAR_ALL = NEAR.replace(" WHERE c_custkey % 50 = 0", "")
SUM_NEAR = "SELECT substr(center, 2)::BIGINT AS x, label, count(*) AS n FROM {h} JOIN nodes USING (id) GROUP BY 1, 2"
SURPLUS = """need(hop, label, need) AS (VALUES (1, 'brand', 1), (1, 'cust', 2), (1, 'segment', 1)),
grid AS (SELECT 'c' || c_custkey AS center, label, need FROM customer, need WHERE c_custkey % 50 = 0),
have AS (SELECT center, label, count(*) AS n FROM h1 JOIN nodes USING (id) GROUP BY 1, 2),
sc AS (SELECT substr(center, 2)::BIGINT AS x, bool_and(coalesce(n, 0) >= need) AS keep, sum(coalesce(n, 0) - need) AS score FROM grid LEFT JOIN have USING (center, label) GROUP BY 1)"""

ENDS = f"""ends AS (
SELECT x, 'follows:cust' AS rule FROM follows
UNION SELECT x, unnest(['in_segment:segment', 'in_segment:segment=' || s]) FROM seg
UNION SELECT x, unnest(['lives_in:nation', 'lives_in:nation=' || n_name]) FROM seg JOIN nation ON n = n_nationkey
UNION SELECT x, unnest(['prefers:brand', 'prefers:brand=' || b]) FROM prefers WHERE b <> '{BRAND}'
UNION SELECT x, 'buys:part' FROM buys
UNION SELECT x, 'returned:part' FROM returned)"""
ONE = f"WITH {CORE},\n{SEG},\n{LCWA},\n{TOTALS},\n{ENDS},\n{stats('ends')}"

#: First edges at x (x, end, text, kind) that the miner may add; y is one brand node, which no other node may be.
MINED = f"""WITH {CORE}, {SEG}, {LCWA}, {TOTALS}, {FP}, p1 AS (
SELECT x, 'c' || px AS n, 'x>follows>cust@1' AS t, 1 AS k FROM follows UNION ALL SELECT px, 'c' || x, 'cust@1>follows>x', 1 FROM follows
UNION ALL SELECT x, 'b' || b, 'x>prefers>brand@1', 2 FROM prefers WHERE b <> '{BRAND}'
UNION ALL SELECT x, 's' || s, unnest(['x>in_segment>segment@1', 'x>in_segment>segment=' || s || '@1']), 3 FROM seg)"""
MINED_STATS = f"""st AS (SELECT rule, count(*) FILTER (cls = 'P') AS supp_r, count(*) FILTER (cls = 'N') AS supp_qn, any_value(pos) AS pos, any_value(neg) AS neg FROM {{source}} JOIN lcwa USING (x), tot GROUP BY rule),
sg AS (SELECT greatest(2, floor(0.01 * count(*))) AS sigma FROM customer)
SELECT rule, supp_r, supp_qn, round(supp_r * neg::DOUBLE / (supp_qn * pos), 6) AS conf FROM st, sg WHERE supp_r >= sigma AND supp_qn > 0"""

DIFF = """mr AS (SELECT rule, x FROM rq JOIN lcwa USING (x) WHERE cls = 'P'),
sz AS (SELECT rule, count(*) AS n FROM mr GROUP BY rule),
ic AS (SELECT a.rule AS rule_i, b.rule AS rule_j, count(*) AS k FROM mr a JOIN mr b ON a.x = b.x AND a.rule < b.rule GROUP BY 1, 2),
df AS (SELECT a.rule AS rule_i, b.rule AS rule_j, coalesce(k, 0) AS inter, a.n + b.n - coalesce(k, 0) AS uni FROM sz a JOIN sz b ON a.rule < b.rule LEFT JOIN ic ON ic.rule_i = a.rule AND ic.rule_j = b.rule)"""
RAW = "cf AS (SELECT rule, supp_r * neg::DOUBLE / (supp_qn * pos) AS c, pos::DOUBLE * neg AS n FROM st)"


def pair_scores(k: int, lam: float = 0.5) -> str:
    return f"""{STATS},\n{DIFF},\n{RAW},
ps AS (SELECT rule_i, rule_j, {1 - lam} / (a.n * {k - 1}) * (a.c + b.c) + {2 * lam / (k - 1)} * (1 - inter::DOUBLE / uni) AS score
FROM df JOIN cf a ON a.rule = rule_i JOIN cf b ON b.rule = rule_j)"""


MNI = f"""f0 AS (SELECT x, px, NULL AS s FROM fp), f1 AS (SELECT fp.x, fp.px, a.s FROM fp JOIN seg a ON a.x = fp.x JOIN seg b ON b.x = fp.px WHERE a.s = b.s),
m AS (SELECT 'follows' AS rule, least(count(DISTINCT x), count(DISTINCT px), 1) AS mni_q,
  least(count(DISTINCT x) FILTER (cls = 'P'), count(DISTINCT px) FILTER (cls = 'P'), count(DISTINCT CASE WHEN cls = 'P' THEN 1 END)) AS mni_r,
  least(count(DISTINCT x) FILTER (cls = 'N'), count(DISTINCT px) FILTER (cls = 'N'), count(DISTINCT CASE WHEN cls = 'N' THEN 1 END)) AS mni_qn FROM f0 JOIN lcwa USING (x)
UNION ALL SELECT 'follows_segment', least(count(DISTINCT x), count(DISTINCT px), 1, count(DISTINCT s)),
  least(count(DISTINCT x) FILTER (cls = 'P'), count(DISTINCT px) FILTER (cls = 'P'), count(DISTINCT CASE WHEN cls = 'P' THEN 1 END), count(DISTINCT s) FILTER (cls = 'P')),
  least(count(DISTINCT x) FILTER (cls = 'N'), count(DISTINCT px) FILTER (cls = 'N'), count(DISTINCT CASE WHEN cls = 'N' THEN 1 END), count(DISTINCT s) FILTER (cls = 'N')) FROM f1 JOIN lcwa USING (x))"""

EDGE_COUNTS = """SELECT 'lives_in' AS elabel, count(*) AS n FROM customer UNION ALL SELECT 'part_of', count(*) FROM nation UNION ALL SELECT 'in_segment', count(*) FROM customer
UNION ALL SELECT 'buys', count(*) FROM buys UNION ALL SELECT 'prefers', count(*) FROM prefers UNION ALL SELECT 'returned', count(*) FROM returned
UNION ALL SELECT 'made_by', count(*) FROM part UNION ALL SELECT 'typed', count(*) FROM part
UNION ALL SELECT 'stocked_by', count(*) FROM (SELECT DISTINCT l_partkey, l_suppkey FROM lineitem) UNION ALL SELECT 'based_in', count(*) FROM supplier UNION ALL SELECT 'follows', count(*) FROM follows"""
ENDS_OF = {"lives_in": ("cust", "nation"), "part_of": ("nation", "region"), "in_segment": ("cust", "segment"), "buys": ("cust", "part"), "prefers": ("cust", "brand"), "returned": ("cust", "part"), "made_by": ("part", "brand"), "typed": ("part", "ptype"), "stocked_by": ("part", "supplier"), "based_in": ("supplier", "nation"), "follows": ("cust", "cust")}
KINDS = ", ".join(f"('{a}', '{e}', '{b}')" for e, (a, b) in ENDS_OF.items())

IDENTIFY = f"""{STATS}, tr AS (SELECT rule, supp_r * neg::DOUBLE / (supp_qn * pos) AS c FROM st WHERE supp_r * neg::DOUBLE / (supp_qn * pos) >= 1.0)
SELECT x, count(*) AS n_rules, round(max(c), 6) AS best_conf FROM rq JOIN tr USING (rule) {{where}} GROUP BY x"""

ORACLES: dict[str, str] = {
    "g_nodes_by_label": """SELECT 'cust' AS label, count(*) AS n FROM customer UNION ALL SELECT 'nation', count(*) FROM nation UNION ALL SELECT 'region', count(*) FROM region
UNION ALL SELECT 'segment', count(DISTINCT c_mktsegment) FROM customer UNION ALL SELECT 'part', count(*) FROM part UNION ALL SELECT 'brand', count(DISTINCT p_brand) FROM part
UNION ALL SELECT 'ptype', count(DISTINCT p_type) FROM part UNION ALL SELECT 'supplier', count(*) FROM supplier""",
    "g_edges_by_label": f"WITH {CORE} {EDGE_COUNTS}",
    "g_follows": f"WITH {FOLLOWS} SELECT x, px FROM follows",
    "g_degree_hist": f"""WITH {CORE}, e AS (SELECT 'follows' AS elabel, x::VARCHAR AS a, px::VARCHAR AS b FROM follows UNION ALL SELECT 'prefers', x::VARCHAR, b FROM prefers)
SELECT elabel, 'out' AS dir, degree, count(*) AS n FROM (SELECT elabel, a, count(*) AS degree FROM e GROUP BY 1, 2) GROUP BY 1, 3
UNION ALL SELECT elabel, 'in', degree, count(*) FROM (SELECT elabel, b, count(*) AS degree FROM e GROUP BY 1, 2) GROUP BY 1, 3""",
    "g_top_edge_patterns": f"""WITH {CORE}, k(src_label, elabel, dst_label) AS (VALUES {KINDS}), c AS ({EDGE_COUNTS})
SELECT src_label, elabel, dst_label, n, row_number() OVER (ORDER BY n DESC, src_label, elabel, dst_label)::INTEGER AS rk FROM k JOIN c USING (elabel) WHERE n > 0 ORDER BY rk LIMIT 20""",
    "g_induced_nation": f"""WITH {FOLLOWS}, c AS (SELECT c_custkey AS k FROM customer JOIN nation ON c_nationkey = n_nationkey WHERE n_name IN ('NATION_1', 'NATION_2', 'NATION_3'))
SELECT x, px FROM follows WHERE x IN (SELECT k FROM c) AND px IN (SELECT k FROM c)""",
    "g_hop1": f"{NEAR} " + SUM_NEAR.format(h="h1"),
    "g_hop2": f"{NEAR_ALL} " + SUM_NEAR.format(h="h2"),
    "g_descendants": f"""WITH RECURSIVE {FOLLOWS}, {SEG}, s AS (SELECT f.x, f.px FROM follows f JOIN seg a ON a.x = f.x JOIN seg b ON b.x = f.px WHERE a.s = b.s),
r(x, y, hops) AS (SELECT x, px, 1 FROM s WHERE x % 50 = 0 UNION SELECT r.x, s.px, hops + 1 FROM r JOIN s ON s.x = r.y WHERE hops < 3)
SELECT x, y, min(hops)::BIGINT AS hops FROM r GROUP BY x, y""",
    "g_synthetic": "SELECT coalesce(o_orderstatus, '?') AS elabel, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderkey IS NOT NULL GROUP BY 1",
    "g_fragment_balance": f"""WITH {CORE}, {SEG}, nodes AS (SELECT 1), ed AS (SELECT 'c' || x AS a, 'c' || px AS b, 'f' AS e FROM follows UNION ALL SELECT 'c' || x, 'b' || b, 'p' FROM prefers UNION ALL SELECT 'c' || x, 's' || s, 's' FROM seg),
both_ AS (SELECT DISTINCT a, b FROM (SELECT a, b FROM ed UNION ALL SELECT b, a FROM ed)),
h AS (SELECT DISTINCT center, id FROM (SELECT 'c' || c_custkey AS center, b AS id FROM customer JOIN both_ ON a = 'c' || c_custkey UNION ALL SELECT 'c' || c_custkey, 'c' || c_custkey FROM customer)),
n AS (SELECT p.center, count(*) AS m FROM h p JOIN ed ON ed.a = p.id JOIN h q ON q.center = p.center AND q.id = ed.b GROUP BY 1)
SELECT substr(center, 2)::BIGINT % 2 AS frag, count(*) AS n_centers, sum(m)::BIGINT AS n_edges FROM n GROUP BY 1""",
    "g_neighbour_edges": f"""WITH {FOLLOWS}, h AS (SELECT DISTINCT center, id FROM (SELECT c_custkey AS center, c_custkey AS id FROM customer UNION ALL SELECT x, px FROM follows UNION ALL SELECT px, x FROM follows) WHERE center % 50 = 0)
SELECT p.center AS x, count(*) AS n_edges FROM h p JOIN follows f ON f.x = p.id JOIN h q ON q.center = p.center AND q.id = f.px GROUP BY 1""",
    "p_match_count": f"WITH {CORE} SELECT 'brand' AS label, (SELECT count(*) FROM prefers) AS n_matches, (SELECT count(*) FROM customer) AS n_nodes UNION ALL SELECT 'cust', (SELECT count(*) FROM follows), (SELECT count(*) FROM customer)",
    "p_support_edge": f"WITH {CORE} SELECT 'follows' AS elabel, count(DISTINCT x) AS supp FROM follows UNION ALL SELECT 'prefers', count(DISTINCT x) FROM prefers UNION ALL SELECT 'buys', count(DISTINCT x) FROM buys UNION ALL SELECT 'returned', count(DISTINCT x) FROM returned UNION ALL SELECT 'in_segment', count(*) FROM customer UNION ALL SELECT 'lives_in', count(*) FROM customer",
    "p_support_triangle": f"WITH {FOLLOWS} SELECT DISTINCT a.x FROM follows a JOIN follows b ON b.x = a.px JOIN follows c ON c.x = b.px AND c.px = a.x WHERE b.px <> a.x AND a.px <> a.x",
    "p_support_square": f"WITH {FOLLOWS} SELECT DISTINCT a.x FROM follows a JOIN follows b ON b.x = a.x AND b.px <> a.px JOIN follows c ON c.x = a.px JOIN follows d ON d.x = b.px AND d.px = c.px WHERE c.px NOT IN (a.x, a.px, b.px)",
    "p_support_path3": f"WITH {FOLLOWS} SELECT count(DISTINCT a.x) AS supp FROM follows a JOIN follows b ON b.x = a.px AND b.px <> a.x JOIN follows c ON c.x = b.px AND c.px NOT IN (a.x, a.px)",
    "p_exists_match": f"WITH {CORE} SELECT DISTINCT f.x FROM follows f JOIN prefers p ON p.x = f.px AND p.b = 'Brand#2' WHERE f.x IN (SELECT x FROM returned)",
    "p_twins_parts": f"WITH {CORE} SELECT f.x, f.px, count(*) AS n_shared FROM follows f JOIN buys a ON a.x = f.x JOIN buys b ON b.x = f.px AND b.p = a.p GROUP BY 1, 2 HAVING count(*) >= 2",
    "p_twins_lines": f"WITH {DOCS} SELECT x AS doc_id, max(n) AS n_shared FROM twins WHERE n >= 2 GROUP BY x",
    "p_isolated_y": f"WITH {CORE} SELECT count(DISTINCT x) AS supp FROM prefers WHERE b = 'Brand#2' AND (SELECT count(DISTINCT p_brand) FROM part) >= 2",
    "p_unbound_y": f"""WITH {CORE}, q AS (SELECT DISTINCT f.x, r.p FROM follows f JOIN returned r ON r.x = f.px)
SELECT (SELECT count(DISTINCT x) FROM q) AS supp_q, (SELECT count(DISTINCT q.x) FROM q JOIN returned r ON r.x = q.x AND r.p = q.p) AS supp_r, (SELECT count(DISTINCT x) FROM q WHERE x IN (SELECT x FROM returned)) AS wrong_r""",
    "p_similarity_node": "SELECT a.c_custkey AS x, b.c_custkey AS px FROM customer a JOIN customer b ON a.c_nationkey = b.c_nationkey AND a.c_custkey <> b.c_custkey AND abs(a.c_acctbal - b.c_acctbal) <= 100",
    "p_predicate_node": f"WITH {CORE} SELECT DISTINCT x FROM returned JOIN part ON p = p_partkey WHERE p_size >= 40",
    "p_subsumption_chain": f"""WITH {CORE}, {SEG}, {FP} SELECT 1::BIGINT AS step, count(DISTINCT x) AS supp FROM follows UNION ALL SELECT 2, count(DISTINCT x) FROM fp UNION ALL SELECT 3, count(DISTINCT x) FROM fp
UNION ALL SELECT 4, count(DISTINCT fp.x) FROM fp JOIN seg a ON a.x = fp.x JOIN seg b ON b.x = fp.px WHERE a.s = b.s""",
    "s_lcwa_retail": f"WITH {CORE}, {LCWA} SELECT x, cls FROM lcwa",
    "s_lcwa_docs": f"WITH {DOCS} SELECT x AS doc_id, cls FROM cls",
    "s_rule_table_retail": f"{STATS} SELECT rule, supp_r, supp_q, supp_qn, {FIGURES} FROM st",
    "s_rule_table_docs": f"""WITH {DOCS}, lcwa AS (SELECT * FROM cls), {TOTALS}, low AS (SELECT DISTINCT t.x, t.p FROM twins t JOIN cls c ON c.x = t.p WHERE c.cls = 'P'),
rq AS (SELECT DISTINCT 'shares' AS rule, x FROM low UNION SELECT 'shares_source', low.x FROM low JOIN documents a ON a.doc_id = low.x JOIN documents b ON b.doc_id = low.p WHERE a.source = b.source), {stats('rq')}
SELECT rule, supp_r, supp_q, supp_qn, {FIGURES} FROM st""",
    "s_image_mni": f"{BASE},\n{MNI} SELECT rule, mni_q, mni_r FROM m",
    "s_iconf": f"{BASE},\n{MNI}, {TOTALS} SELECT rule, round(CASE WHEN mni_qn <> 0 THEN mni_r * neg::DOUBLE / (mni_qn * least(pos, 1)) END, 6) AS iconf FROM m, tot",
    "s_trivial": f"""{STATS} SELECT 'void' AS rule, CASE WHEN NOT EXISTS (SELECT 1 FROM prefers WHERE b = 'no such brand') THEN 'void_consequent' ELSE 'none' END AS kind
UNION ALL SELECT 'rare', CASE WHEN NOT EXISTS (SELECT 1 FROM seg WHERE s = 'no such segment') THEN 'logic_rule' ELSE 'none' END
UNION ALL SELECT 'segment', CASE WHEN (SELECT supp_qn FROM st WHERE rule = 'segment') = 0 THEN 'logic_rule' ELSE 'none' END""",
    "s_uconf": f"""WITH {CORE}, {SEG}, {LCWA}, {FP}, {TOTALS}, deg AS (SELECT id, count(*) AS n FROM (SELECT 'c' || x AS id FROM follows UNION ALL SELECT 'c' || px FROM follows UNION ALL SELECT 'c' || x FROM prefers UNION ALL SELECT 'b' || b FROM prefers UNION ALL SELECT 'c' || x FROM seg UNION ALL SELECT 's' || s FROM seg) GROUP BY id),
u AS (SELECT DISTINCT fp.x FROM fp JOIN lcwa USING (x) WHERE cls = 'P' AND (
  (SELECT n FROM deg WHERE id = 'b{BRAND}') > 2 OR EXISTS (SELECT 1 FROM deg WHERE id = 'c' || fp.px AND n > 2)))
SELECT 'follows' AS rule, (SELECT count(*) FROM u) AS usupp, round((SELECT count(*) FROM u) * neg::DOUBLE / pos, 6) AS uconf FROM tot""",
    "s_multi_predicates": f"WITH {CORE} SELECT b AS brand, count(DISTINCT x) AS supp_pos, (SELECT count(DISTINCT x) FROM prefers) - count(DISTINCT x) AS supp_neg FROM prefers GROUP BY b",
    "d_grow_radius1": f"{ONE} SELECT rule, supp_r, supp_q, supp_qn, {CONF} AS conf FROM st WHERE supp_r > 0",
    "d_grow_radius2": f"""WITH {CORE}, {SEG}, {LCWA}, {TOTALS}, k AS (SELECT DISTINCT f.x, 'follows>in_segment:segment=' || s AS rule FROM follows f JOIN seg ON seg.x = f.px UNION SELECT f.x, 'follows>prefers:brand=' || b FROM follows f JOIN prefers p ON p.x = f.px),
{stats('k')} SELECT rule, supp_r, supp_q, supp_qn, {CONF} AS conf FROM st""",
    "d_mine_topk_r1": f"{ONE}, o AS (SELECT rule, {CONF} AS conf FROM st WHERE supp_r > 0 AND supp_qn > 0) SELECT row_number() OVER (ORDER BY conf DESC, rule) AS rk, rule, conf FROM o ORDER BY rk LIMIT 10",
    "d_mine_rules_r1": f"""{MINED}, nf AS (SELECT x, count(*) AS n FROM follows GROUP BY x), ni AS (SELECT px AS x, count(*) AS n FROM follows GROUP BY px), nb AS (SELECT x, count(*) AS n FROM p1 WHERE t = 'x>prefers>brand@1' GROUP BY x),
one AS (SELECT DISTINCT x, t, k FROM p1),
pairs AS (SELECT DISTINCT x, t || ' [3]' AS rule FROM one
UNION SELECT a.x, least(a.t, b.t) || ', ' || greatest(a.t, b.t) || ' [4]' FROM one a JOIN one b ON a.x = b.x AND a.k < b.k
UNION SELECT x, 'x>follows>cust@1, x>follows>cust@1 [4]' FROM nf WHERE n >= 2
UNION SELECT x, 'cust@1>follows>x, cust@1>follows>x [4]' FROM ni WHERE n >= 2
UNION SELECT x, 'x>prefers>brand@1, x>prefers>brand@1 [4]' FROM nb WHERE n >= 2
UNION SELECT a.x, 'cust@1>follows>x, x>follows>cust@1 [4]' FROM follows a JOIN follows b ON b.px = a.x WHERE b.x <> a.px
UNION SELECT a.x, 'cust@1>follows>x, x>follows>cust@1 [3]' FROM follows a JOIN follows b ON b.px = a.x AND b.x = a.px
UNION SELECT x, 'cust@1>prefers>y, x>follows>cust@1 [3]' FROM fp
UNION SELECT f.px, 'cust@1>follows>x, cust@1>prefers>y [3]' FROM follows f JOIN prefers p ON p.x = f.x AND p.b = '{BRAND}'), {MINED_STATS.format(source='pairs')}""",
    "d_mine_rules_r2": f"""{MINED}, e2 AS (
SELECT 'c' || x AS n, 'c' || px AS m, 'cust@1>follows>cust@2' AS t FROM follows UNION ALL SELECT 'c' || px, 'c' || x, 'cust@2>follows>cust@1' FROM follows
UNION ALL SELECT 'c' || x, 'b' || b, 'cust@1>prefers>brand@2' FROM prefers WHERE b <> '{BRAND}' UNION ALL SELECT 'b' || b, 'c' || x, 'cust@2>prefers>brand@1' FROM prefers WHERE b <> '{BRAND}'
UNION ALL SELECT 'c' || x, 's' || s, unnest(['cust@1>in_segment>segment@2', 'cust@1>in_segment>segment=' || s || '@2']) FROM seg
UNION ALL SELECT 's' || s, 'c' || x, 'cust@2>in_segment>segment' FROM seg),
py AS (SELECT x, count(*) OVER () AS n FROM prefers WHERE b = '{BRAND}'),
grown AS (SELECT DISTINCT x, t || ' [3]' AS rule FROM p1
UNION SELECT p1.x, CASE WHEN e2.t = 'cust@2>in_segment>segment' THEN 'cust@2>in_segment>' || split_part(p1.t, '>', 3) || ', ' || p1.t ELSE least(p1.t, e2.t) || ', ' || greatest(p1.t, e2.t) END || ' [4]' FROM p1 JOIN e2 USING (n) WHERE e2.m <> 'c' || p1.x
UNION SELECT p1.x, least(p1.t, 'cust@2>prefers>y') || ', ' || greatest(p1.t, 'cust@2>prefers>y') || ' [4]' FROM p1 JOIN py ON py.x <> p1.x AND 'c' || py.x <> p1.n), {MINED_STATS.format(source='grown')}""",
    "d_estimate_params": f"""{ONE}, v AS (SELECT supp_r, supp_r * neg::DOUBLE / nullif(supp_qn * pos, 0) AS conf FROM st WHERE supp_r > 0), p(percentile) AS (VALUES (10::BIGINT), (50), (90)),
s AS (SELECT percentile, min(supp_r) AS supp_r FROM (SELECT supp_r, row_number() OVER (ORDER BY supp_r) AS k, count(*) OVER () AS n FROM v), p WHERE 100 * k >= percentile * n GROUP BY 1),
c AS (SELECT percentile, min(conf) AS conf FROM (SELECT conf, row_number() OVER (ORDER BY conf) AS k, count(*) OVER () AS n FROM v WHERE conf IS NOT NULL), p WHERE 100 * k >= percentile * n GROUP BY 1)
SELECT percentile, supp_r, round(conf, 6) AS conf FROM s JOIN c USING (percentile)""",
    "d_diff_pairs": f"{STATS},\n{DIFF} SELECT rule_i, rule_j, inter, uni, round(1 - inter::DOUBLE / uni, 6) AS diff FROM df",
    "d_pair_scores": f"{pair_scores(2)} SELECT rule_i, rule_j, round(score, 6) AS score FROM ps",
    "d_objective": f"{pair_scores(8)} SELECT round(sum(score), 6) AS objective, count(*) AS n_pairs FROM ps",
    "d_best_pair": f"{pair_scores(2)} SELECT rule_i, rule_j, round(score, 6) AS score FROM ps ORDER BY round(score, 6) DESC, rule_i, rule_j LIMIT 1",
    "d_frequent_edges": f"""WITH {CORE}, e AS (SELECT 'cust-follows-cust' AS pattern, x::VARCHAR AS a, px::VARCHAR AS b FROM follows UNION ALL SELECT 'cust-prefers-brand', x::VARCHAR, b FROM prefers UNION ALL SELECT 'cust-buys-part', x::VARCHAR, p::VARCHAR FROM buys
UNION ALL SELECT 'cust-returned-part', x::VARCHAR, p::VARCHAR FROM returned UNION ALL SELECT 'cust-in_segment-segment', c_custkey::VARCHAR, c_mktsegment FROM customer UNION ALL SELECT 'cust-lives_in-nation', c_custkey::VARCHAR, c_nationkey::VARCHAR FROM customer
UNION ALL SELECT 'nation-part_of-region', n_nationkey::VARCHAR, n_regionkey::VARCHAR FROM nation UNION ALL SELECT 'part-made_by-brand', p_partkey::VARCHAR, p_brand FROM part UNION ALL SELECT 'part-typed-ptype', p_partkey::VARCHAR, p_type FROM part
UNION ALL SELECT 'part-stocked_by-supplier', l_partkey::VARCHAR, l_suppkey::VARCHAR FROM lineitem UNION ALL SELECT 'supplier-based_in-nation', s_suppkey::VARCHAR, s_nationkey::VARCHAR FROM supplier)
SELECT pattern, least(count(DISTINCT a), count(DISTINCT b)) AS mni FROM e GROUP BY pattern HAVING least(count(DISTINCT a), count(DISTINCT b)) >= 10""",
    **{f"i_{m}": IDENTIFY.format(where="") for m in METHODS},
    "i_join_rule_output": IDENTIFY.format(where="JOIN lcwa USING (x) WHERE cls = 'P'"),
    "i_decide": f"{STATS} SELECT EXISTS (SELECT 1 FROM st JOIN rq USING (rule) WHERE supp_qn > 0 AND supp_r * neg::DOUBLE / (supp_qn * pos) >= 1.0) AS answer",
    "i_recommend": f"""{STATS}, cand AS (SELECT DISTINCT 'follows_any' AS rule, f.x, p.b AS item FROM follows f JOIN prefers p ON p.x = f.px
UNION SELECT 'segment_any', f.x, p.b FROM follows f JOIN prefers p ON p.x = f.px JOIN seg a ON a.x = f.x JOIN seg b ON b.x = f.px WHERE a.s = b.s),
tr AS (SELECT CASE rule WHEN 'follows' THEN 'follows_any' ELSE 'segment_any' END AS rule, supp_r * neg::DOUBLE / (supp_qn * pos) AS c FROM st WHERE rule IN ('follows', 'follows_segment') AND supp_r * neg::DOUBLE / (supp_qn * pos) >= 1.0),
o AS (SELECT x, item, max(c) AS c, arg_max(rule, {{'c': c, 'r': rule}}) AS rule FROM cand JOIN tr USING (rule) WHERE NOT EXISTS (SELECT 1 FROM prefers p WHERE p.x = cand.x AND p.b = cand.item) GROUP BY x, item)
SELECT x, item, rule, round(c, 6) AS conf, row_number() OVER (PARTITION BY x ORDER BY round(c, 6) DESC, item) AS rk FROM o QUALIFY rk <= 3""",
    "i_cfd_like": f"WITH {CORE}, {SEG}, {FP} SELECT DISTINCT fp.x FROM fp JOIN seg a ON a.x = fp.x JOIN seg b ON b.x = fp.px WHERE a.s = b.s AND a.n = b.n",
    "i_itemset": f"""WITH {CORE}, {LCWA}, {TOTALS}, it AS (SELECT 'Brand#2+Brand#3' AS rule, a.x FROM prefers a JOIN prefers b USING (x) WHERE a.b = 'Brand#2' AND b.b = 'Brand#3' UNION ALL SELECT 'Brand#4+Brand#5', a.x FROM prefers a JOIN prefers b USING (x) WHERE a.b = 'Brand#4' AND b.b = 'Brand#5'),
{stats('it')}, nm(rule) AS (VALUES ('Brand#2+Brand#3'), ('Brand#4+Brand#5')) SELECT rule, coalesce(supp_r, 0) AS supp_r, coalesce(supp_qn, 0) AS supp_qn, {CONF} AS conf FROM nm LEFT JOIN st USING (rule)""",
    "i_fraud_like": f"WITH {DOCS} SELECT DISTINCT t.x AS doc_id FROM twins t JOIN cls c ON c.x = t.p WHERE n >= 2 AND c.cls = 'P'",
    "i_multi_consequent": f"""WITH {CORE}, {FP}, m AS (SELECT DISTINCT r.x FROM returned r JOIN part ON r.p = p_partkey JOIN prefers USING (x) WHERE p_brand = '{BRAND}' AND prefers.b = '{BRAND}'),
lcwa AS (SELECT c_custkey AS x, CASE WHEN c_custkey IN (SELECT x FROM m) THEN 'P' WHEN c_custkey IN (SELECT x FROM prefers UNION SELECT x FROM returned) THEN 'N' ELSE 'U' END AS cls FROM customer),
{TOTALS}, rq AS (SELECT DISTINCT 'follows_returns' AS rule, x FROM fp), {stats('rq')} SELECT rule, supp_r, supp_qn, {CONF} AS conf FROM st""",
    "k_sketch1": f"{NEAR} SELECT substr(center, 2)::BIGINT AS x, 1::BIGINT AS hop, label, count(*) AS n FROM h1 JOIN nodes USING (id) GROUP BY 1, 3",
    "k_sketch2": f"{NEAR} SELECT substr(center, 2)::BIGINT AS x, 1::BIGINT AS hop, label, count(*) AS n FROM h1 JOIN nodes USING (id) GROUP BY 1, 3 UNION ALL SELECT substr(center, 2)::BIGINT, 2, label, count(*) FROM h2 JOIN nodes USING (id) GROUP BY 1, 3",
    "k_sketch_upper": f"""{NEAR}, e2 AS (SELECT DISTINCT a, b FROM both_ WHERE a <> b) SELECT substr(a, 2)::BIGINT AS x, label, count(*) AS n FROM e2 JOIN nodes ON id = b WHERE a LIKE 'c%' AND substr(a, 2)::BIGINT % 50 = 0 GROUP BY 1, 2""",
    "k_filter": f"{NEAR}, {SURPLUS} SELECT x, keep FROM sc",
    "k_rank": f"{NEAR}, {SURPLUS} SELECT x, score::BIGINT AS score, rank() OVER (ORDER BY score DESC) AS rk FROM sc WHERE keep",
    "m_simulation": f"""WITH {CORE}, px AS (SELECT DISTINCT f.x, f.px FROM follows f JOIN prefers p ON p.x = f.px AND p.b = 'Brand#2')
SELECT DISTINCT 'x' AS u, x FROM px UNION ALL SELECT DISTINCT 'p', px FROM px""",
    "c_precision_top": f"""WITH {CORE}, {SEG}, {ENDS.replace('FROM follows', 'FROM follows WHERE x % 2 = px % 2')}, cu AS (SELECT c_custkey AS x, c_custkey % 2 AS h, CASE WHEN c_custkey IN (SELECT x FROM prefers WHERE b = '{BRAND}') THEN 'P' WHEN c_custkey IN (SELECT x FROM prefers) THEN 'N' ELSE 'U' END AS cls FROM customer),
t AS (SELECT h, count(*) FILTER (cls = 'P') AS pos, count(*) FILTER (cls = 'N') AS neg FROM cu GROUP BY h),
s AS (SELECT h, rule, count(*) FILTER (cls = 'P') AS r, count(*) AS q, count(*) FILTER (cls = 'N') AS qn, any_value(pos) AS pos, any_value(neg) AS neg FROM ends JOIN cu USING (x) JOIN t USING (h) GROUP BY h, rule),
a AS (SELECT rule, r * neg::DOUBLE / (qn * pos) AS conf, r::DOUBLE / qn AS pca FROM s WHERE h = 0 AND r > 0 AND qn > 0),
b AS (SELECT rule, r::DOUBLE / q AS prec FROM s WHERE h = 1),
k AS (SELECT 'conf' AS metric, rule, row_number() OVER (ORDER BY round(conf, 6) DESC, rule) AS rk FROM a UNION ALL SELECT 'pca', rule, row_number() OVER (ORDER BY round(pca, 6) DESC, rule) FROM a)
SELECT metric, top, round(avg(coalesce(prec, 0)), 6) AS prec FROM k LEFT JOIN b USING (rule), (VALUES (10::BIGINT), (30::BIGINT)) v(top) WHERE rk <= top GROUP BY 1, 2""",
    "c_candidates": f"""{ONE}, g AS (SELECT greatest(2, floor(0.01 * count(*))) AS sigma FROM customer)
SELECT 'generated' AS step, count(*) AS n FROM st UNION ALL SELECT 'kept', count(*) FROM st, g WHERE supp_r >= sigma UNION ALL SELECT 'logic', count(*) FROM st, g WHERE supp_r >= sigma AND supp_qn = 0""",
    "x_activity_edges": """WITH e AS (SELECT DISTINCT user_id, event_type, json_extract_string(props, '$.k') AS item FROM events WHERE json_extract_string(props, '$.k') IS NOT NULL)
SELECT event_type AS elabel, count(*) AS n FROM e GROUP BY 1 UNION ALL SELECT 'same_as', count(DISTINCT user_id) FROM events WHERE user_id IN (SELECT c_custkey FROM customer)""",
    "x_web_links": r"""WITH p AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:]+)', 1) AS host, unnest(list_distinct(regexp_extract_all(html, 'href="([^"]*)"', 1))) AS href FROM pages)
SELECT host, count(*) AS n_links FROM p GROUP BY host""",
    "x_dialogue_chain": "WITH t AS (SELECT conv_id, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS k, count(*) OVER (PARTITION BY conv_id) AS m FROM conversations) " + " UNION ALL ".join(f"SELECT {d}::BIGINT AS d, count(*) FILTER (k + {d} <= m) AS supp FROM t" for d in range(1, 6)),
    "x_vectors_near": """WITH q AS (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings WHERE vec_id % 50 = 0), v AS (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings),
c AS (SELECT q.vec_id, v.vec_id AS near_id, list_dot_product(q.e, v.e) / (sqrt(list_dot_product(q.e, q.e)) * sqrt(list_dot_product(v.e, v.e))) AS s FROM q JOIN v ON q.vec_id <> v.vec_id)
SELECT vec_id, near_id FROM c QUALIFY row_number() OVER (PARTITION BY vec_id ORDER BY s DESC, near_id) <= 10""",
    "x_docs_twins": f"WITH {DOCS} SELECT x AS doc_id, count(*) AS n_docs FROM twins GROUP BY x",
    "w_case_studies": f"""WITH {CORE}, {SEG}, {LCWA}, {TOTALS}, {FP}, rq AS (
SELECT DISTINCT 'triangle' AS rule, a.x FROM fp a JOIN follows b ON b.x = a.px JOIN follows c ON c.x = b.px AND c.px = a.x JOIN prefers r ON r.x = b.px AND r.b = '{BRAND}' WHERE b.px <> a.x
UNION SELECT 'mutual_segment', fp.x FROM fp JOIN follows r ON r.x = fp.px AND r.px = fp.x JOIN seg a ON a.x = fp.x JOIN seg b ON b.x = fp.px WHERE a.s = b.s
UNION SELECT 'nation_segment', fp.x FROM fp JOIN seg a ON a.x = fp.x JOIN seg b ON b.x = fp.px WHERE a.s = b.s AND a.n = b.n), {stats('rq')},
nm(rule) AS (VALUES ('triangle'), ('mutual_segment'), ('nation_segment'))
SELECT rule, coalesce(supp_r, 0) AS supp_r, coalesce(supp_q, 0) AS supp_q, coalesce(supp_qn, 0) AS supp_qn, {FIGURES} FROM nm LEFT JOIN st USING (rule)""",
}
