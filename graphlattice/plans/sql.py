"""SQL for the registered queries: brute-force definitions that share nothing with the engine's algorithms.

A database is given as common table expressions: ``e(g, a, b)`` directed edges between leaf names, ``par(child,
parent)`` the taxonomy, ``size(n)`` the number of graphs.  Undirected edges are listed both ways.
"""

from __future__ import annotations

_UP = """
lab AS (SELECT child AS l FROM par UNION SELECT parent FROM par),
anc(l, x) AS (SELECT l, l FROM lab UNION SELECT anc.l, par.parent FROM anc JOIN par ON par.child = anc.x)"""

NATION_PAR = """par AS (
  SELECT 'N' || n_nationkey AS child, 'R' || n_regionkey AS parent FROM nation
  UNION SELECT DISTINCT 'R' || n_regionkey, 'world' FROM nation)"""

HISTORY_LEAVES = "SELECT DISTINCT o_orderstatus AS s, o_orderpriority AS p FROM orders"
HISTORY_PAR = f"""lv AS ({HISTORY_LEAVES}),
par AS (SELECT s || '|' || p AS child, s AS parent FROM lv UNION SELECT s || '|' || p, p FROM lv
        UNION SELECT s, 'any' FROM lv UNION SELECT p, 'any' FROM lv)"""

PART_PAR = """par AS (
  SELECT 'P' || p_partkey AS child, p_type || '|' || p_brand AS parent FROM part
  UNION SELECT p_type || '|' || p_brand, p_type FROM part UNION SELECT p_type || '|' || p_brand, p_brand FROM part
  UNION SELECT p_type, 'any' FROM part UNION SELECT p_brand, 'any' FROM part)"""

_KINDS = "(VALUES ('view', 'engage'), ('click', 'engage'), ('purchase', 'convert'), ('signup', 'convert'), ('error', 'fault'))"
SESSION_PAR = f"""kinds(k, f) AS {_KINDS},
par AS (SELECT k || '|' || b AS child, k AS parent FROM kinds, (VALUES ('0'), ('1'), ('2'), ('3')) t(b)
        UNION SELECT k, f FROM kinds UNION SELECT f, 'any' FROM kinds)"""

_TAGS = """(VALUES ('head', 'metadata'), ('meta', 'metadata'), ('title', 'metadata'), ('style', 'metadata'), ('script', 'metadata'),
  ('html', 'sectioning'), ('body', 'sectioning'), ('nav', 'sectioning'), ('article', 'sectioning'), ('footer', 'sectioning'), ('h1', 'sectioning'),
  ('p', 'flow'), ('ul', 'flow'), ('li', 'flow'), ('div', 'flow'), ('b', 'phrasing'), ('br', 'phrasing'), ('a', 'phrasing'), ('a', 'interactive'))"""
TAG_PAR = f"""fam(t, f) AS {_TAGS},
par AS (SELECT t AS child, f AS parent FROM fam UNION SELECT f, 'element' FROM fam)"""

DIALOGUE_PAR = """roles(r, f) AS (VALUES ('user', 'human'), ('assistant', 'machine'), ('system', 'machine')),
par AS (SELECT r || '|' || b AS child, r AS parent FROM roles, (VALUES ('0'), ('1'), ('2'), ('3')) t(b)
        UNION SELECT r, f FROM roles UNION SELECT f, 'speaker' FROM roles)"""

TRADE = f"""{NATION_PAR},
e AS (SELECT DISTINCT l_orderkey AS g, l_suppkey AS v, 'N' || c_nationkey AS a, 'N' || s_nationkey AS b
      FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey),
size AS (SELECT count(DISTINCT g) AS n FROM e)"""


def _history(where: str = "true") -> str:
    return f"""{HISTORY_PAR},
rows_ AS (SELECT o_custkey AS g, o_orderstatus || '|' || o_orderpriority AS a, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS k FROM orders WHERE {where}),
e AS (SELECT x.g, x.k AS v, x.a, y.a AS b FROM rows_ x JOIN rows_ y ON x.g = y.g AND y.k = x.k + 1),
size AS (SELECT count(DISTINCT g) AS n FROM rows_)"""


HISTORY = _history()


def cohort(nation: int, size: int = 30) -> str:
    return _history(f"o_custkey IN (SELECT c_custkey FROM customer WHERE c_nationkey = {nation} AND c_custkey IN (SELECT o_custkey FROM orders) ORDER BY c_custkey LIMIT {size})")


def basket(graph: str = "l_orderkey", join: str = "", window: int = 1) -> str:
    return f"""{PART_PAR},
rows_ AS (SELECT {graph} AS g, 'P' || l_partkey AS a, row_number() OVER (PARTITION BY {graph} ORDER BY l_shipdate, l_linenumber, l_partkey, l_suppkey, l_orderkey) - 1 AS k FROM lineitem {join}),
one AS (SELECT x.g, x.k AS v, x.a, y.a AS b FROM rows_ x JOIN rows_ y ON x.g = y.g AND y.k > x.k AND y.k <= x.k + {window}),
e AS (SELECT * FROM one UNION SELECT g, v, b, a FROM one),
size AS (SELECT count(DISTINCT g) AS n FROM rows_)"""


SESSIONS = """s0 AS (SELECT *, coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) > INTERVAL 12 HOUR, true) AS fresh FROM events),
s1 AS (SELECT *, last_value(CASE WHEN fresh THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM s0)"""
_BAND = "CASE WHEN value < 15 THEN '0' WHEN value < 35 THEN '1' WHEN value < 70 THEN '2' ELSE '3' END"
SESSION = f"""{SESSION_PAR}, {SESSIONS},
rows_ AS (SELECT session AS g, event_type || '|' || {_BAND} AS a, row_number() OVER (PARTITION BY session ORDER BY ts, event_id) AS k FROM s1),
e AS (SELECT x.g, x.k AS v, x.a, y.a AS b FROM rows_ x JOIN rows_ y ON x.g = y.g AND y.k = x.k + 1),
size AS (SELECT count(DISTINCT g) AS n FROM rows_)"""

TAGS = f"""{TAG_PAR},
rows_ AS (SELECT page_id AS g, unnest(regexp_extract_all(html, '<([a-z][a-z0-9]*)', 1)) AS a, unnest(range(len(regexp_extract_all(html, '<([a-z][a-z0-9]*)', 1)))) AS k FROM pages),
e AS (SELECT x.g, x.k AS v, x.a, y.a AS b FROM rows_ x JOIN rows_ y ON x.g = y.g AND y.k = x.k + 1),
size AS (SELECT count(DISTINCT g) AS n FROM rows_)"""

DIALOGUE = f"""{DIALOGUE_PAR},
rows_ AS (SELECT conv_id AS g, role || '|' || least(length(text) // 200, 3) AS a, row_number() OVER (PARTITION BY conv_id ORDER BY turn, role || '|' || least(length(text) // 200, 3)) AS k FROM conversations),
e AS (SELECT x.g, x.k AS v, x.a, y.a AS b FROM rows_ x JOIN rows_ y ON x.g = y.g AND y.k = x.k + 1),
size AS (SELECT count(DISTINCT g) AS n FROM rows_)"""


LINES = """docs AS (SELECT doc_id, coalesce(source, chr(0)) AS g, text, concat_ws('|', lang, CASE WHEN q IS NULL THEN 'unrated' WHEN q > 0 THEN 'good' ELSE 'poor' END) AS a, lang
         FROM documents LEFT JOIN (SELECT doc_id, max(quality) AS q FROM labels GROUP BY doc_id) USING (doc_id)),
langs AS (SELECT DISTINCT lang FROM documents WHERE lang IS NOT NULL), ratings(r) AS (VALUES ('good'), ('poor'), ('unrated')),
par AS (SELECT lang || '|' || r AS child, lang AS parent FROM langs, ratings UNION SELECT lang || '|' || r, r FROM langs, ratings UNION SELECT lang, 'any' FROM langs UNION SELECT r, 'any' FROM ratings),
marks AS (SELECT DISTINCT g, doc_id, a, line FROM (SELECT g, doc_id, a, unnest(string_split(text, chr(10))) AS line FROM docs) WHERE length(line) > 20),
chained AS (SELECT g, lag(doc_id) OVER w AS v, doc_id AS w, lag(a) OVER w AS a, a AS b FROM marks WINDOW w AS (PARTITION BY g, line ORDER BY doc_id)),
one AS (SELECT DISTINCT * FROM chained WHERE v IS NOT NULL),
e AS (SELECT g, v, a, b FROM one UNION SELECT g, w, b, a FROM one),
size AS (SELECT count(DISTINCT g) AS n FROM docs)"""

VECTORS = """s AS (SELECT label AS g, vec_id AS v, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) AS x FROM embeddings WHERE embedding IS NOT NULL),
rows_ AS (SELECT *, CASE WHEN x[1] >= 0 THEN '+' ELSE '-' END || CASE WHEN x[2] >= 0 THEN '+' ELSE '-' END || CASE WHEN x[3] >= 0 THEN '+' ELSE '-' END AS a,
          list_transform(x[1:6], lambda y: y >= 0) AS cell, sqrt(list_sum(list_transform(x, lambda y: y * y))) AS norm FROM s),
signs(c) AS (VALUES ('+'), ('-')),
par AS (SELECT p.c || q.c || r.c AS child, p.c || q.c || '*' AS parent FROM signs p, signs q, signs r UNION SELECT p.c || q.c || '*', p.c || '**' FROM signs p, signs q UNION SELECT c || '**', '***' FROM signs),
one AS (SELECT p.g, p.v, q.v AS w, p.a, q.a AS b FROM rows_ p JOIN rows_ q ON p.g = q.g AND p.cell = q.cell AND p.v < q.v
        WHERE list_dot_product(p.x, q.x) >= 0.3 * p.norm * q.norm),
e AS (SELECT g, v, a, b FROM one UNION SELECT g, w, b, a FROM one),
size AS (SELECT count(DISTINCT g) AS n FROM rows_)"""


def _least(eps: float) -> str:
    return f"(SELECT CAST(ceil({eps} * n - 1e-9) AS BIGINT) FROM size)"


def frequent_pairs(base: str, eps: float) -> str:
    """CTEs up to f(a, b, n): generalised one-edge patterns that are frequent."""
    return f"""WITH RECURSIVE {base}, {_UP},
up AS (SELECT DISTINCT e.g, x.x AS a, y.x AS b FROM e JOIN anc x ON e.a = x.l JOIN anc y ON e.b = y.l),
f AS (SELECT a, b, count(*) AS n FROM up GROUP BY a, b HAVING count(*) >= {_least(eps)}),
over_ AS (SELECT DISTINCT p.x AS a, q.x AS b, s.n FROM f s JOIN anc p ON p.l = s.a JOIN anc q ON q.l = s.b WHERE (p.x, q.x) <> (s.a, s.b)),
kept AS (SELECT f.* FROM f LEFT JOIN over_ o ON f.a = o.a AND f.b = o.b AND f.n = o.n WHERE o.a IS NULL)"""


def mined_1edge(base: str, eps: float, directed: bool = True) -> str:
    pattern = "a || ' > ' || b" if directed else "least(a, b) || ' - ' || greatest(a, b)"
    return f"{frequent_pairs(base, eps)} SELECT DISTINCT {pattern} AS pattern, n AS support_cnt FROM kept"


def overgeneral_1edge(base: str, eps: float) -> str:
    return f"{frequent_pairs(base, eps)} SELECT (SELECT count(*) FROM f) AS n_frequent, (SELECT count(*) FROM kept) AS n_kept"


def exact_1edge(base: str, eps: float) -> str:
    return f"WITH RECURSIVE {base} SELECT a || ' > ' || b AS pattern, count(DISTINCT g) AS support_cnt FROM e GROUP BY a, b HAVING count(DISTINCT g) >= {_least(eps)}"


def chains(base: str, eps: float) -> str:
    """CTEs up to kept2: two-edge chains of a path database (the only two-edge patterns it has)."""
    return f"""WITH RECURSIVE {base}, {_UP},
c AS (SELECT x.g, x.a, x.b, y.b AS c FROM e x JOIN e y ON x.g = y.g AND y.v = x.v + 1),
up2 AS (SELECT DISTINCT c.g, x.x AS a, y.x AS b, z.x AS c FROM c JOIN anc x ON c.a = x.l JOIN anc y ON c.b = y.l JOIN anc z ON c.c = z.l),
f2 AS (SELECT a, b, c, count(*) AS n FROM up2 GROUP BY a, b, c HAVING count(*) >= {_least(eps)}),
over2 AS (SELECT DISTINCT p.x AS a, q.x AS b, r.x AS c, s.n FROM f2 s JOIN anc p ON p.l = s.a JOIN anc q ON q.l = s.b JOIN anc r ON r.l = s.c WHERE (p.x, q.x, r.x) <> (s.a, s.b, s.c)),
kept2 AS (SELECT f2.* FROM f2 LEFT JOIN over2 o ON f2.a = o.a AND f2.b = o.b AND f2.c = o.c AND f2.n = o.n WHERE o.a IS NULL)"""


def mined_2edge(base: str, eps: float) -> str:
    one = mined_1edge(base, eps)
    two = f"{chains(base, eps)} SELECT a || ' > ' || b || ' > ' || c AS pattern, n AS support_cnt FROM kept2"
    return f"SELECT * FROM ({one}) UNION ALL SELECT * FROM ({two})"


def mined_3edge(base: str, eps: float) -> str:
    """Directed chains of one to three edges of a path database, which has no other patterns of these sizes."""
    three = f"""WITH RECURSIVE {base}, {_UP},
c AS (SELECT x.g, x.a, x.b, y.b AS c, z.b AS d FROM e x JOIN e y ON x.g = y.g AND y.v = x.v + 1 JOIN e z ON z.g = x.g AND z.v = x.v + 2),
often AS (SELECT x FROM e JOIN anc ON l = a OR l = b GROUP BY x HAVING count(DISTINCT g) >= {_least(eps)}),
up AS (SELECT l, x FROM anc SEMI JOIN often USING (x)),
up3 AS (SELECT DISTINCT c.g, p.x AS a, q.x AS b, r.x AS c, s.x AS d FROM c JOIN up p ON c.a = p.l JOIN up q ON c.b = q.l JOIN up r ON c.c = r.l JOIN up s ON c.d = s.l),
f3 AS (SELECT a, b, c, d, count(*) AS n FROM up3 GROUP BY ALL HAVING count(*) >= {_least(eps)}),
over3 AS (SELECT DISTINCT p.x AS a, q.x AS b, r.x AS c, s.x AS d, f.n FROM f3 f JOIN up p ON p.l = f.a JOIN up q ON q.l = f.b JOIN up r ON r.l = f.c JOIN up s ON s.l = f.d WHERE (p.x, q.x, r.x, s.x) <> (f.a, f.b, f.c, f.d))
SELECT a || ' > ' || b || ' > ' || c || ' > ' || d AS pattern, n AS support_cnt FROM f3 ANTI JOIN over3 USING (a, b, c, d, n)"""
    return f"SELECT * FROM ({mined_2edge(base, eps)}) UNION ALL SELECT * FROM ({three})"


def mined_2edge_star(base: str, eps: float) -> str:
    """One edge, and two arms out of the centre, of a star database."""
    two = f"""WITH RECURSIVE {base}, {_UP},
c AS (SELECT x.g, x.a, x.b, y.b AS c FROM e x JOIN e y ON x.g = y.g AND x.v <> y.v),
up2 AS (SELECT DISTINCT c.g, p.x AS a, q.x AS b, r.x AS c FROM c JOIN anc p ON c.a = p.l JOIN anc q ON c.b = q.l JOIN anc r ON c.c = r.l),
f2 AS (SELECT a, b, c, count(*) AS n FROM up2 GROUP BY ALL HAVING count(*) >= {_least(eps)}),
over2 AS (SELECT DISTINCT p.x AS a, q.x AS b, r.x AS c, f.n FROM f2 f JOIN anc p ON p.l = f.a JOIN anc q ON q.l = f.b JOIN anc r ON r.l = f.c WHERE (p.x, q.x, r.x) <> (f.a, f.b, f.c))
SELECT b || ' < ' || a || ' > ' || c AS pattern, n AS support_cnt FROM f2 ANTI JOIN over2 USING (a, b, c, n) WHERE b <= c"""
    return f"SELECT * FROM ({mined_1edge(base, eps)}) UNION ALL SELECT * FROM ({two})"


def closure(par: str) -> str:
    return f"""WITH RECURSIVE {par}, lab AS (SELECT child AS l FROM par UNION SELECT parent FROM par),
d(l, x, k) AS (SELECT l, l, 0 FROM lab UNION SELECT d.l, par.parent, d.k + 1 FROM d JOIN par ON par.child = d.x)
SELECT l AS label, x AS anc, CAST(max(k) AS INTEGER) AS dist FROM d GROUP BY l, x"""


def levels(par: str) -> str:
    return f"SELECT label, CAST(max(dist) + 1 AS INTEGER) AS level FROM ({closure(par)}) GROUP BY label"


def label_support(base: str) -> str:
    return f"""WITH RECURSIVE {base}, {_UP},
v AS (SELECT g, a AS l FROM e UNION SELECT g, b FROM e)
SELECT x AS label, count(DISTINCT g) AS n_graphs FROM v JOIN anc ON v.l = anc.l GROUP BY x"""


def two_edge_classes_star(base: str, eps: float) -> str:
    """Two-edge skeletons on the single root of a star database, whose centre has the outgoing edges."""
    return f"""WITH RECURSIVE {base}
SELECT 'out' AS shape, count(*) AS support_cnt FROM (SELECT g FROM e GROUP BY g HAVING count(DISTINCT v) >= 2) HAVING count(*) >= {_least(eps)}"""


def two_edge_classes_path(base: str, eps: float) -> str:
    return f"""WITH RECURSIVE {base}
SELECT 'chain' AS shape, count(DISTINCT x.g) AS support_cnt FROM e x JOIN e y ON x.g = y.g AND y.v = x.v + 1 HAVING count(DISTINCT x.g) >= {_least(eps)}"""


def occurrence_index(base: str, eps: float) -> str:
    return f"""WITH RECURSIVE {base}, {_UP},
o AS (SELECT g, v, a AS l, 0 AS pos FROM e UNION ALL SELECT g, v, b, 1 FROM e),
u AS (SELECT DISTINCT o.g, o.v, o.pos, anc.x FROM o JOIN anc ON o.l = anc.l)
SELECT CAST(pos AS INTEGER) AS pos, x AS label, count(*) AS n_occ, count(DISTINCT g) AS n_graphs FROM u GROUP BY pos, x HAVING count(DISTINCT g) >= {_least(eps)}"""


def iso_tests(base: str, eps: float) -> str:
    """Occurrences of the one-edge class, and the sum of the occurrences of every frequent generalised pattern."""
    return f"""{frequent_pairs(base, eps)},
occ AS (SELECT DISTINCT e.g, e.v, x.x AS a, y.x AS b FROM e JOIN anc x ON e.a = x.l JOIN anc y ON e.b = y.l)
SELECT (SELECT count(*) FROM (SELECT DISTINCT g, v FROM e)) AS class_tests, (SELECT count(*) FROM occ JOIN f USING (a, b)) AS pattern_tests"""


def profile(base: str) -> str:
    return f"""WITH RECURSIVE {base},
v AS (SELECT g, count(*) AS v FROM rows_ GROUP BY g), x AS (SELECT g, count(*) AS e FROM e GROUP BY g)
SELECT count(*) AS n_graphs, round(avg(v), 6) AS avg_nodes, round(avg(coalesce(e, 0)), 6) AS avg_edges,
       (SELECT count(DISTINCT a) FROM rows_) AS distinct_labels, round(avg(2 * coalesce(e, 0) / CAST(v * v AS DOUBLE)), 6) AS avg_density
FROM v LEFT JOIN x USING (g)"""


# -- generated databases ------------------------------------------------------------------------------------------


def _h(*parts: str) -> str:
    return f"CAST('0x' || substr(md5(concat_ws(':', {', '.join(parts)})), 1, 8) AS BIGINT)"


def synthetic(n: int, max_edges: int | None, max_nodes: int | None, density: float, sizes: list[int], n_links: int, n_elabels: int = 10) -> str:
    """A generated database, by the same arithmetic: par, lab, anc, vert(g, v, l), one(g, id, a, b, va, vb, el), size."""
    levels = ", ".join(f"({lv}, {sum(sizes[:lv])}, {k})" for lv, k in enumerate(sizes))
    name = lambda x: f"'C' || lpad(CAST({x} AS VARCHAR), 5, '0')"
    if max_edges is not None:
        drawn = f"SELECT g, e, greatest(2, CAST(round(sqrt(2 * e / CAST({density} AS DOUBLE))) AS BIGINT)) AS v FROM (SELECT g, 1 + {_h('1', chr(39) + 'e' + chr(39), 'g')} % {max_edges} AS e FROM range(1, {n + 1}) t(g))"
    else:
        drawn = f"SELECT g, v, greatest(1, CAST(round(v * v * CAST({density / 2} AS DOUBLE)) AS BIGINT)) AS e FROM (SELECT g, 2 + {_h('1', chr(39) + 'v' + chr(39), 'g')} % {max_nodes - 1} AS v FROM range(1, {n + 1}) t(g))"
    total = sum(sizes)
    return f"""lv(level, first, size_) AS (VALUES {levels}),
concept AS (SELECT first + i AS k, level FROM lv, range(size_) t(i)),
main_ AS (SELECT k AS c, first + (k * 7 + 1) % size_ AS p FROM concept JOIN lv ON lv.level = concept.level - 1),
tried AS (SELECT step, k AS c, first + (step * 11 + k) % size_ AS p
          FROM (SELECT step, 1 + (step * 31 + 17) % {total - 1} AS k FROM range({20 * n_links}) t(step)) s JOIN concept USING (k) JOIN lv ON lv.level = (step * 13 + 1) % concept.level),
more_ AS (SELECT c, p FROM (SELECT c, p, min(step) AS step FROM tried GROUP BY c, p) t ANTI JOIN main_ USING (c, p) ORDER BY step LIMIT {n_links - total + 1}),
par AS MATERIALIZED (SELECT {name('c')} AS child, {name('p')} AS parent FROM (SELECT c, p FROM main_ UNION ALL SELECT c, p FROM more_)),
{_UP.strip()},
graph_ AS MATERIALIZED (SELECT g, v, least(e, v * (v - 1) // 2) AS e FROM ({drawn})),
vert AS MATERIALIZED (SELECT g, vid, {name(f"first + {_h('1', chr(39) + 'label' + chr(39), 'g', 'vid')} % size_")} AS l
         FROM (SELECT g, vid, {_h('1', chr(39) + 'level' + chr(39), 'g', 'vid')} % {len(sizes)} AS level FROM graph_, range(v) t(vid)) JOIN lv USING (level)),
ends AS MATERIALIZED (SELECT g, v, e, dst, {_h('1', chr(39) + 'tree' + chr(39), 'g', 'dst')} % dst AS up FROM graph_, range(1, v) t(dst)),
pairs AS (SELECT g, src, dst, e - v + 1 AS wanted, row_number() OVER (PARTITION BY g ORDER BY {_h('1', chr(39) + 'pair' + chr(39), 'g', 'src', 'dst')}, src, dst) AS r FROM ends, range(dst) t(src) WHERE e >= v AND src <> up),
link_ AS (SELECT g, up AS src, dst FROM ends WHERE dst <= e UNION ALL SELECT g, src, dst FROM pairs WHERE r <= wanted),
one AS MATERIALIZED (SELECT g, src AS va, dst AS vb, x.l AS a, y.l AS b, {_h('1', chr(39) + 'edge' + chr(39), 'g', 'src', 'dst')} % {n_elabels} AS el
        FROM link_ JOIN vert x USING (g) JOIN vert y USING (g) WHERE x.vid = src AND y.vid = dst),
size AS (SELECT {n} AS n)"""


def undirected_counts(base: str, eps: float) -> str:
    """Numbers of one-edge and two-edge patterns of an undirected database with edge labels, as one row per size.

    A two-edge pattern is a middle with two arms.  Labels that are infrequent by themselves, and arms that are infrequent
    one-edge patterns, occur in no frequent pattern, and are left out first.
    """
    return f"""WITH RECURSIVE {base},
often AS MATERIALIZED (SELECT x FROM vert JOIN anc USING (l) GROUP BY x HAVING count(DISTINCT g) >= {_least(eps)}),
up AS MATERIALIZED (SELECT l, x FROM anc SEMI JOIN often USING (x)),
half AS MATERIALIZED (SELECT g, va AS v, vb AS w, a, b, el FROM one UNION ALL SELECT g, vb, va, b, a, el FROM one),
f1 AS MATERIALIZED (SELECT el, p, q, count(*) AS n FROM (SELECT DISTINCT g, el, s.x AS p, t.x AS q FROM half JOIN up s ON s.l = a JOIN up t ON t.l = b) GROUP BY el, p, q HAVING count(*) >= {_least(eps)}),
o1 AS (SELECT DISTINCT f.el, s.x AS p, t.x AS q, f.n FROM f1 f JOIN up s ON s.l = f.p JOIN up t ON t.l = f.q WHERE (s.x, t.x) <> (f.p, f.q)),
k1 AS (SELECT DISTINCT el, least(p, q), greatest(p, q) FROM f1 ANTI JOIN o1 USING (el, p, q, n)),
arms AS MATERIALIZED (SELECT DISTINCT g, v, w, el, s.x AS c, t.x AS q FROM half JOIN up s ON s.l = a JOIN up t ON t.l = b SEMI JOIN f1 ON f1.el = half.el AND f1.p = s.x AND f1.q = t.x),
f2 AS MATERIALIZED (SELECT c, e1, q1, e2, q2, count(*) AS n FROM (
        SELECT DISTINCT x.g, x.c, x.el AS e1, x.q AS q1, y.el AS e2, y.q AS q2 FROM arms x JOIN arms y ON x.g = y.g AND x.v = y.v AND x.c = y.c AND x.w <> y.w AND (x.el, x.q) <= (y.el, y.q))
       GROUP BY ALL HAVING count(*) >= {_least(eps)}),
o2 AS (SELECT DISTINCT r.x AS c, f.e1, s.x AS q1, f.e2, t.x AS q2, f.n FROM f2 f JOIN up r ON r.l = f.c JOIN up s ON s.l = f.q1 JOIN up t ON t.l = f.q2 WHERE (r.x, s.x, t.x) <> (f.c, f.q1, f.q2)),
g2 AS (SELECT DISTINCT c, least((e1, q1), (e2, q2)) AS x, greatest((e1, q1), (e2, q2)) AS y, n FROM o2),
k2 AS (SELECT c, (e1, q1) AS x, (e2, q2) AS y, n FROM f2 ANTI JOIN g2 ON f2.c = g2.c AND (e1, q1) = g2.x AND (e2, q2) = g2.y AND f2.n = g2.n)
SELECT * FROM (SELECT 1 AS n_edges, count(*) AS pattern_count FROM k1 UNION ALL SELECT 2, count(*) FROM k2) WHERE pattern_count > 0"""
