"""The worlds again as DuckDB text: N(t, k), E(pt, pk, ct, ck), A(t, k, label, v), SRC(pt, pk, ct, ck, tbl, key)."""

from __future__ import annotations

DEPT = "Brand#1"

REGISTRAR = f"""
course AS (SELECT p_partkey AS cno, p_name AS title, p_brand AS dept FROM part),
enroll AS (SELECT DISTINCT o_custkey AS ssn, l_partkey AS cno FROM orders JOIN lineitem ON o_orderkey = l_orderkey),
held AS (SELECT DISTINCT l_orderkey, l_partkey, p_brand FROM lineitem JOIN part ON p_partkey = l_partkey),
pre AS (SELECT DISTINCT a.l_partkey AS cno1, b.l_partkey AS cno2 FROM held a JOIN held b ON a.l_orderkey = b.l_orderkey AND a.p_brand = b.p_brand WHERE a.l_partkey < b.l_partkey),
mine AS (SELECT cno, title FROM course WHERE dept = '{DEPT}'),
E AS (SELECT 'db' AS pt, CAST(0 AS BIGINT) AS pk, 'course' AS ct, cno AS ck FROM mine
  UNION ALL SELECT 'course', cno, 'prereq', cno FROM mine UNION ALL SELECT 'course', cno, 'takenBy', cno FROM mine
  UNION ALL SELECT 'prereq', cno1, 'course', cno2 FROM pre WHERE cno1 IN (SELECT cno FROM mine)
  UNION ALL SELECT 'takenBy', cno, 'student', ssn FROM enroll WHERE cno IN (SELECT cno FROM mine)),
N AS (SELECT 'db' AS t, CAST(0 AS BIGINT) AS k UNION SELECT ct, ck FROM E),
A AS (SELECT 'course' AS t, cno AS k, 'cno' AS label, CAST(cno AS VARCHAR) AS v FROM mine UNION ALL SELECT 'course', cno, 'title', title FROM mine
  UNION ALL SELECT 'student', c_custkey, 'ssn', CAST(c_custkey AS VARCHAR) FROM customer WHERE ('student', c_custkey) IN (SELECT (t, k) FROM N)
  UNION ALL SELECT 'student', c_custkey, 'name', c_name FROM customer WHERE ('student', c_custkey) IN (SELECT (t, k) FROM N)),
SRC AS (SELECT pt, pk, ct, ck, 'course' AS tbl, CAST(ck AS VARCHAR) AS key FROM E WHERE ct = 'course'
  UNION ALL SELECT pt, pk, ct, ck, 'prereq', pk || '|' || ck FROM E WHERE pt = 'prereq'
  UNION ALL SELECT pt, pk, ct, ck, 'enroll', ck || '|' || pk FROM E WHERE pt = 'takenBy'
  UNION ALL SELECT pt, pk, ct, ck, 'student', CAST(ck AS VARCHAR) FROM E WHERE pt = 'takenBy')
"""

ORDER_BASE = """
CU AS (SELECT o_orderkey AS c1, o_custkey % 8 AS c2, CAST(substr(o_orderpriority, 1, 1) AS INTEGER) AS c3, CAST(year(o_orderdate) AS INTEGER) AS c4 FROM orders),
ahead AS (SELECT o_orderkey AS h1, unnest([lead(o_orderkey, 1) OVER w, lead(o_orderkey, 2) OVER w, lead(o_orderkey, 3) OVER w, lead(o_orderkey, 4) OVER w]) AS h2 FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)),
H AS (SELECT h1, h2 FROM ahead WHERE h2 IS NOT NULL)
"""
ORDER = (
    ORDER_BASE
    + """,
E AS (SELECT 'db' AS pt, CAST(0 AS BIGINT) AS pk, 'c' AS ct, c1 AS ck FROM CU UNION ALL SELECT 'c', c1, 'sub', c1 FROM CU
  UNION ALL SELECT 'sub', h1, 'c', h2 FROM H JOIN CU ON c1 = h1 WHERE c2 = c1 % 8),
N AS (SELECT 'db' AS t, CAST(0 AS BIGINT) AS k UNION SELECT ct, ck FROM E),
A AS (SELECT 'c' AS t, c1 AS k, 'c1' AS label, CAST(c1 AS VARCHAR) AS v FROM CU UNION ALL SELECT 'c', c1, 'c3', CAST(c3 AS VARCHAR) FROM CU UNION ALL SELECT 'c', c1, 'c4', CAST(c4 AS VARCHAR) FROM CU),
SRC AS (SELECT pt, pk, ct, ck, 'C' AS tbl, CAST(ck AS VARCHAR) AS key FROM E WHERE pt = 'db'
  UNION ALL SELECT pt, pk, ct, ck, 'H', pk || '|' || ck FROM E WHERE pt = 'sub' UNION ALL SELECT pt, pk, ct, ck, 'F', CAST(pk AS VARCHAR) FROM E WHERE pt = 'sub'
  UNION ALL SELECT pt, pk, ct, ck, 'CU', CAST(pk AS VARCHAR) FROM E WHERE pt = 'sub' UNION ALL SELECT pt, pk, ct, ck, 'CU', CAST(ck AS VARCHAR) FROM E WHERE pt = 'sub')
"""
)
GEO = """
E AS (SELECT 'db' AS pt, CAST(0 AS BIGINT) AS pk, 'region' AS ct, CAST(r_regionkey AS BIGINT) AS ck FROM region UNION ALL SELECT 'region', r_regionkey, 'nations', r_regionkey FROM region
  UNION ALL SELECT 'nations', n_regionkey, 'nation', n_nationkey FROM nation UNION ALL SELECT 'nation', n_nationkey, 'customers', n_nationkey FROM nation
  UNION ALL SELECT 'customers', c_nationkey, 'customer', c_custkey FROM customer),
N AS (SELECT 'db' AS t, CAST(0 AS BIGINT) AS k UNION SELECT ct, ck FROM E),
A AS (SELECT 'region' AS t, CAST(r_regionkey AS BIGINT) AS k, 'rname' AS label, r_name AS v FROM region UNION ALL SELECT 'nation', n_nationkey, 'nname', n_name FROM nation UNION ALL SELECT 'customer', c_custkey, 'cname', c_name FROM customer)
"""
SUPPLY = """
sup AS (SELECT DISTINCT l_suppkey AS s, l_partkey AS p FROM lineitem),
E AS (SELECT 'db' AS pt, CAST(0 AS BIGINT) AS pk, 'supplier' AS ct, s_suppkey AS ck FROM supplier UNION ALL SELECT 'supplier', s_suppkey, 'parts', s_suppkey FROM supplier
  UNION ALL SELECT 'parts', s, 'part', p FROM sup),
N AS (SELECT 'db' AS t, CAST(0 AS BIGINT) AS k UNION SELECT ct, ck FROM E)
"""
CHAT = """
E AS (SELECT DISTINCT 'db' AS pt, CAST(0 AS BIGINT) AS pk, 'conv' AS ct, conv_id AS ck FROM conversations UNION ALL SELECT DISTINCT 'conv', conv_id, 'turn', conv_id * 4294967296 + turn FROM conversations),
N AS (SELECT 'db' AS t, CAST(0 AS BIGINT) AS k UNION SELECT ct, ck FROM E),
A AS (SELECT DISTINCT 'turn' AS t, conv_id * 4294967296 + turn AS k, 'role' AS label, role AS v FROM conversations)
"""
STATUS = """
E AS (SELECT 'db' AS pt, CAST(0 AS BIGINT) AS pk, 'order' AS ct, o_orderkey AS ck FROM orders
  UNION ALL SELECT 'order', o_orderkey, CASE o_orderstatus WHEN 'O' THEN 'open' WHEN 'F' THEN 'closed' ELSE 'pending' END, o_orderkey FROM orders WHERE o_orderstatus IN ('O', 'F', 'P')),
N AS (SELECT 'db' AS t, CAST(0 AS BIGINT) AS k UNION SELECT ct, ck FROM E)
"""
VEC = """
E AS (SELECT DISTINCT 'db' AS pt, CAST(0 AS BIGINT) AS pk, 'label' AS ct, CAST(label AS BIGINT) AS ck FROM embeddings UNION ALL SELECT 'label', CAST(label AS BIGINT), 'vec', vec_id FROM embeddings),
N AS (SELECT 'db' AS t, CAST(0 AS BIGINT) AS k UNION SELECT ct, ck FROM E)
"""
WORLDS = {"vec": VEC, "registrar": REGISTRAR, "order": ORDER, "geo": GEO, "supply": SUPPLY, "chat": CHAT, "status": STATUS}
TEXTS = {"vec": set(), "registrar": {"cno", "title", "ssn", "name"}, "order": {"c1", "c3", "c4"}, "geo": {"rname", "nname", "cname"}, "supply": {"sname", "pname"}, "chat": {"role", "words"}, "status": set()}
