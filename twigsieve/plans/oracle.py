"""DuckDB SQL for the same trees, profiles and matches, made without trees of any kind: paths are written down as
strings where rows are selected, and profiles are regular expressions over them."""

from __future__ import annotations

LINES = """
lines AS (
  SELECT l_orderkey, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_shipdate, l_discount, l_tax, l_linestatus) - 1 AS j,
    lower(l_returnflag) AS flag, 'line#qty=' || cast(cast(l_quantity AS int) AS varchar) AS vline, replace(lower(p_brand), '#', '_') AS brand, lower(p_type) AS type, lower(n_name) AS snation
  FROM lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey
)"""


def orders(doc_sel: int) -> str:
    return f"""
docs AS (
  SELECT o_orderkey AS doc_id, o_orderkey % 20 AS family, (o_orderkey % 20) // 4 AS style,
    '/' || ['order', 'invoice', 'shipment', 'ticket'][o_orderkey % 4 + 1] AS root,
    CASE WHEN (o_orderkey % 100 + 7 * (o_orderkey // 100)) % 100 < {doc_sel} THEN '/deal' ELSE '/plain' END AS wrap,
    'pri_' || left(o_orderpriority, 1) AS pri, 'st_' || lower(o_orderstatus) AS status,
    lower(c_mktsegment) AS segment, lower(n_name) AS nation, replace(lower(r_name), ' ', '_') AS region,
    EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey) AS has_lines
  FROM orders LEFT JOIN customer ON o_custkey = c_custkey LEFT JOIN nation ON c_nationkey = n_nationkey LEFT JOIN region ON n_regionkey = r_regionkey
), withlines AS (SELECT * FROM docs JOIN lines ON doc_id = l_orderkey)"""


def _select(key: str, path: str, where: str, of: str = "docs") -> str:
    return f"SELECT doc_id, family, {key} AS key, root || wrap || {path} AS vpath FROM {of} WHERE {where}"


def nodes(doc_sel: int = 50) -> str:
    """CTEs up to nodes(doc_id, family, key, vpath, label, depth); key sorts in document order."""
    w, two = "'0001.0001", "'0001.0001.0002"
    pad = "lpad(cast(j AS varchar), 4, '0')"
    rows = [
        "SELECT doc_id, family, '0001' AS key, root AS vpath FROM docs",
        "SELECT doc_id, family, '0001.0001' AS key, root || wrap AS vpath FROM docs",
        _select(f"{w}.0001'", "'/head'", "true"),
        _select(f"{w}.0001.0001'", "'/head/' || pri", "true"),
        _select(f"{two}'", "'/customer'", "style = 0"), _select(f"{two}.0001'", "'/customer/' || segment", "style = 0"), _select(f"{two}.0001.0001'", "'/customer/' || segment || '/' || nation", "style = 0"),
        _select(f"{w}.0003'", "'/items'", "style = 0 AND has_lines"),
    ]
    lines = [
        (0, f"{w}.0003.' || {pad}", "'/items/' || vline", [("", ""), (".0001", "/part"), (".0001.0001", "/part/' || brand || '")]),
        (1, f"{w}.' || lpad(cast(j + 2 AS varchar), 4, '0')", "'/' || vline", [("", ""), (".0001", "/' || type || '"), (".0001.0001", "/' || type || '/' || brand || '"), (".0001.0001.0001", "/' || type || '/' || brand || '/supplier"), (".0001.0001.0001.0001", "/' || type || '/' || brand || '/supplier/' || snation || '")]),
        (2, f"{w}.' || CASE flag WHEN 'a' THEN '0003' WHEN 'n' THEN '0004' ELSE '0005' END || '.' || {pad}", "'/flag_' || flag || '/' || vline", [("", ""), (".0001", "/' || brand || '")]),
        (3, f"{two}.0001.0001.0001.0001.0001.' || {pad}", "'/' || region || '/' || nation || '/customer/' || segment || '/' || pri || '/items/' || vline", [("", ""), (".0001", "/part"), (".0001.0001", "/part/' || type || '"), (".0001.0001.0001", "/part/' || type || '/' || brand || '")]),
        (4, f"{w}.' || lpad(cast(2 + j // 6 AS varchar), 4, '0') || repeat('.0002', cast(j % 6 AS int))", "repeat('/part', cast(1 + j % 6 AS int))", [("", ""), (".0001", "/' || brand || '")]),
    ]
    for style, key, path, below in lines:
        rows += [_select(f"{key} || '{k}'", f"{path} || '{p}'", f"style = {style}", "withlines") for k, p in below]
    rows += [_select(f"{two}{k}'", p, "style = 2") for k, p in (("", "'/' || status"), (".0001", "'/' || status || '/customer'"), (".0001.0001", "'/' || status || '/customer/' || nation"), (".0001.0001.0001", "'/' || status || '/customer/' || nation || '/' || region"))]
    rows.append("SELECT DISTINCT doc_id, family, '0001.0001.' || CASE flag WHEN 'a' THEN '0003' WHEN 'n' THEN '0004' ELSE '0005' END AS key, root || wrap || '/flag_' || flag AS vpath FROM withlines WHERE style = 2")
    trunk = ["'/' || region", "'/' || nation", "'/customer'", "'/' || segment", "'/' || pri", "'/items'"]
    for k in range(6):
        rows.append(_select(f"{two}{'.0001' * k}'", " || ".join(trunk[: k + 1]), "style = 3" + (" AND has_lines" if k == 5 else "")))
    union = "\n  UNION ALL ".join(rows)
    return f"""WITH {LINES.strip()}, {orders(doc_sel).strip()}, raw AS (
  {union}
), nodes AS MATERIALIZED (
  SELECT *, split_part(regexp_extract(vpath, '[^/]+$'), '#', 1) AS label, length(key) - length(replace(key, '.', '')) AS depth FROM raw
)"""


RANKED = """, ranked AS (
  SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY key) - 1 AS pre, row_number() OVER (PARTITION BY doc_id ORDER BY key || '~') - 1 AS post,
    coalesce(lead(depth) OVER (PARTITION BY doc_id ORDER BY key), -1) <= depth AS leaf FROM nodes
), linked AS (
  SELECT n.*, p.pre AS parent_pre, p.label AS parent_label FROM ranked n LEFT JOIN ranked p ON p.doc_id = n.doc_id AND n.depth > 0 AND p.key = left(n.key, length(n.key) - 5)
)"""

SEQUENCES = (
    RANKED
    + """, parts AS (
  SELECT doc_id, key, 0 AS k, label AS x, pre AS num FROM linked WHERE leaf
  UNION ALL SELECT doc_id, key, 1, parent_label, parent_pre FROM linked WHERE depth > 0
), seqs AS (
  SELECT doc_id, string_agg(x, ' ' ORDER BY key || '~', k) AS seq, string_agg(num::varchar, ' ' ORDER BY key || '~', k) AS nums, count(*) AS n FROM parts GROUP BY doc_id
)"""
)


def profiles(n_profiles: int, doc_sel: int = 50, hit: float = 0.25) -> str:
    """Further CTEs: profiles(profile_id, xpath, destination, pattern, last_label, want_pri)."""
    label = "split_part(y, '#', 1)"
    sep = "CASE WHEN k = 1 THEN '' WHEN (i + k - 1) % 3 = 0 THEN '//' ELSE '/' END"
    valued = f"(sat AND i % 5 = 3 AND {label} = 'line' AND y LIKE '%#qty=%')"
    return f""", leafs AS (
  SELECT doc_id, row_number() OVER (PARTITION BY doc_id ORDER BY key) - 1 AS num, string_split(vpath, '/')[4:] AS elems
  FROM (SELECT *, coalesce(lead(depth) OVER (PARTITION BY doc_id ORDER BY key), -1) <= depth AS leaf FROM nodes) WHERE leaf
), base AS (
  SELECT i, i >= 4 AND i % 100 < {int(100 * hit)} AS sat, ((i * 7919) % (SELECT count(*) FROM orders)) // 100 AS b FROM range({n_profiles}) t(i)
), aimed AS (
  SELECT i, sat, 100 * b + ((i % {doc_sel} - 7 * b) % 100 + 100) % 100 AS t0 FROM base
), target AS (
  SELECT *, CASE WHEN i >= 4 AND NOT sat AND i % 4 = 1 THEN 20 * (t0 // 20) + 4 + t0 % 4 ELSE t0 END AS t FROM aimed
), counted AS (SELECT doc_id, count(*) AS n, max(elems[2]) FILTER (num = 0) AS pri FROM leafs GROUP BY doc_id
), picked AS (
  SELECT i, sat, pri, elems, row_number() OVER (PARTITION BY i ORDER BY CASE WHEN (i // 2) % 2 = 0 THEN -len(elems) WHEN num = (i // 4) % n THEN 0 ELSE 1 END, num) AS r
  FROM target JOIN leafs ON leafs.doc_id = t JOIN counted ON counted.doc_id = t
), cut AS (
  SELECT i, sat, pri, elems[greatest(1, len(elems) - (1 + i % 8)):] AS kept0 FROM picked WHERE r = 1
), kept AS (
  SELECT i, sat, pri, CASE WHEN sat THEN kept0 WHEN i % 4 = 0 THEN list_append(kept0[:-2], 'zz_' || (i % 50)::varchar) ELSE list_reverse(kept0) END AS kept FROM cut
), written AS (
  SELECT *, array_to_string(list_transform(kept, lambda y, k: {sep} || {label} || CASE WHEN {valued} THEN '[@qty=' || split_part(y, '#qty=', 2) || ']' ELSE '' END), '') AS body,
    array_to_string(list_transform(kept, lambda y, k: CASE WHEN {sep} = '/' THEN '/' ELSE '(/[^/]+)*/' END || CASE WHEN {valued} THEN y || '(#[^/]*)?' ELSE {label} || '(#[^/]*)?' END), '') AS rx,
    sat AND i % 5 = 2 AS twig
  FROM kept
), profiles AS MATERIALIZED (
  SELECT i AS profile_id, 'sub_' || (i % 97)::varchar AS destination,
    CASE WHEN i < 4 THEN '/' || ['order', 'invoice', 'shipment', 'ticket'][i + 1] || '/deal/head' WHEN NOT sat AND i % 4 = 2 THEN '//deal//head//brand_' || (i % 25)::varchar
      WHEN NOT sat AND i % 4 = 3 THEN '//deal//line//pri_' || (1 + i % 5)::varchar ELSE '//deal' || CASE WHEN twig THEN '[head/' || pri || ']' ELSE '' END || '//' || body END AS xpath,
    CASE WHEN i < 4 THEN '^/' || ['order', 'invoice', 'shipment', 'ticket'][i + 1] || '/deal/head$' WHEN NOT sat AND i % 4 = 2 THEN '^(/[^/]+)*/deal(/[^/]+)*/head(/[^/]+)*/brand_' || (i % 25)::varchar || '$'
      WHEN NOT sat AND i % 4 = 3 THEN '^(/[^/]+)*/deal(/[^/]+)*/line(#[^/]*)?(/[^/]+)*/pri_' || (1 + i % 5)::varchar || '$' ELSE '^(/[^/]+)*/deal' || rx || '$' END AS pattern,
    CASE WHEN i < 4 THEN 'head' WHEN NOT sat AND i % 4 = 2 THEN 'brand_' || (i % 25)::varchar WHEN NOT sat AND i % 4 = 3 THEN 'pri_' || (1 + i % 5)::varchar ELSE split_part(kept[-1], '#', 1) END AS last_label,
    CASE WHEN i >= 4 AND twig THEN pri END AS want_pri
  FROM written
)"""


def matches(where: str = "true") -> str:
    """Further CTE: matches(doc_id, profile_id); `where` picks profiles.

    A pattern without a value is held against the distinct paths of labels, one with a value against the paths that
    have this value; each distinct pattern once.
    """
    return f""", shapes AS MATERIALIZED (SELECT DISTINCT label, vpath, regexp_replace(vpath, '#[^/]*', '', 'g') AS lpath FROM nodes), asked AS MATERIALIZED (
  SELECT *, regexp_extract(xpath, '@qty=([0-9]+)', 1) AS want_qty FROM profiles WHERE {where}
), plain_hits AS MATERIALIZED (
  SELECT lpath, pattern FROM (SELECT DISTINCT label, lpath FROM shapes) JOIN (SELECT DISTINCT last_label, pattern FROM asked WHERE want_qty = '') ON label = last_label AND regexp_matches(lpath, pattern)
), valued_hits AS MATERIALIZED (
  SELECT vpath, pattern FROM (SELECT *, unnest(list_distinct(regexp_extract_all(vpath, '#qty=([0-9]+)', 1))) AS qty FROM shapes)
  JOIN (SELECT DISTINCT last_label, pattern, want_qty FROM asked WHERE want_qty <> '') ON label = last_label AND qty = want_qty AND regexp_matches(vpath, pattern)
), hits AS (
  SELECT vpath, profile_id, want_pri FROM plain_hits JOIN shapes USING (lpath) JOIN asked USING (pattern) UNION ALL SELECT vpath, profile_id, want_pri FROM valued_hits JOIN asked USING (pattern)
), matches AS MATERIALIZED (
  SELECT DISTINCT n.doc_id, profile_id FROM nodes n JOIN hits USING (vpath) JOIN docs d ON d.doc_id = n.doc_id WHERE want_pri IS NULL OR want_pri = d.pri
)"""
