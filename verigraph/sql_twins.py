"""DuckDB statements for graphs and rules, written from the rule text and not from the plans."""

from __future__ import annotations

from verigraph.model import WILD, GraphRule, Literal

LID = "'l:' || l_orderkey || ':' || l_linenumber || ':' || l_partkey || ':' || l_suppkey || ':' || CAST(round(l_extendedprice * 100) AS BIGINT)"

NODES = {
    "commerce": f"""SELECT 'r:' || r_regionkey AS nid, 'region' AS label FROM region UNION ALL SELECT 'n:' || n_nationkey, 'nation' FROM nation
 UNION ALL SELECT 'c:' || c_custkey, 'customer' FROM customer UNION ALL SELECT 's:' || s_suppkey, 'supplier' FROM supplier
 UNION ALL SELECT DISTINCT 'b:' || p_brand, 'brand' FROM part UNION ALL SELECT 'p:' || p_partkey, 'part' FROM part
 UNION ALL SELECT 'o:' || o_orderkey, 'order' FROM orders UNION ALL SELECT {LID}, 'line' FROM lineitem UNION ALL SELECT 'nm:' || s_name, 'namecard' FROM supplier""",
    "activity": "SELECT 'e:' || event_id AS nid, 'event' AS label FROM events UNION ALL SELECT 'c:' || c_custkey, 'customer' FROM customer",
    "corpus": "SELECT 'd:' || doc_id AS nid, 'document' AS label FROM documents UNION ALL SELECT DISTINCT 'src:' || source, 'source' FROM documents UNION ALL SELECT DISTINCT 'lang:' || lang, 'lang' FROM documents",
    "web": r"SELECT 'w:' || page_id AS nid, 'page' AS label FROM pages UNION ALL SELECT DISTINCT 'h:' || regexp_extract(url, '^https?://(?:www\.|m\.|blog\.)?([^/]+)', 1), 'host' FROM pages",
    "dialogue": "SELECT 't:' || conv_id || ':' || turn AS nid, 'turn' AS label FROM conversations UNION ALL SELECT DISTINCT 'cv:' || conv_id, 'conv' FROM conversations",
}
EDGES = {
    "commerce": f"""SELECT 'n:' || n_nationkey AS src, 'part_of' AS elabel, 'r:' || n_regionkey AS dst FROM nation UNION ALL SELECT 'c:' || c_custkey, 'in', 'n:' || c_nationkey FROM customer
 UNION ALL SELECT 's:' || s_suppkey, 'in', 'n:' || s_nationkey FROM supplier UNION ALL SELECT 'p:' || p_partkey, 'of_brand', 'b:' || p_brand FROM part
 UNION ALL SELECT 'o:' || o_orderkey, 'placed_by', 'c:' || o_custkey FROM orders UNION ALL SELECT {LID}, 'of_order', 'o:' || l_orderkey FROM lineitem
 UNION ALL SELECT {LID}, 'of_part', 'p:' || l_partkey FROM lineitem UNION ALL SELECT {LID}, 'from', 's:' || l_suppkey FROM lineitem
 UNION ALL SELECT {LID}, 'sold_as', 'b:' || p_brand FROM lineitem JOIN part ON l_partkey = p_partkey UNION ALL SELECT 's:' || s_suppkey, 'named', 'nm:' || s_name FROM supplier""",
    "activity": """SELECT 'e:' || event_id AS src, 'by' AS elabel, 'c:' || user_id AS dst FROM events
 UNION ALL SELECT 'e:' || event_id, 'next', 'e:' || nx FROM (SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nx FROM events) WHERE nx IS NOT NULL""",
    "corpus": "SELECT 'd:' || doc_id AS src, 'from' AS elabel, 'src:' || source AS dst FROM documents UNION ALL SELECT 'd:' || doc_id, 'written_in', 'lang:' || lang FROM documents",
    "web": r"SELECT 'w:' || page_id AS src, 'on' AS elabel, 'h:' || regexp_extract(url, '^https?://(?:www\.|m\.|blog\.)?([^/]+)', 1) AS dst FROM pages",
    "dialogue": """SELECT 't:' || conv_id || ':' || turn AS src, 'next' AS elabel, 't:' || conv_id || ':' || nx AS dst FROM (SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nx FROM conversations) WHERE nx IS NOT NULL
 UNION ALL SELECT 't:' || conv_id || ':' || turn, 'in', 'cv:' || conv_id FROM conversations""",
}


def _cells(nid: str, source: str, **cols: str) -> str:
    return " UNION ALL ".join(f"SELECT {nid} AS nid, '{a}' AS attr, CAST({e} AS VARCHAR) AS value FROM {source}" for a, e in cols.items())


_TS = "strftime(o_orderdate, '%Y-%m-%d %H:%M:%S.%f')"
ATTRS = {
    "commerce": " UNION ALL ".join([
        _cells("'r:' || r_regionkey", "region", name="r_name"), _cells("'n:' || n_nationkey", "nation JOIN region ON n_regionkey = r_regionkey", name="n_name", region_name="r_name"),
        _cells("'c:' || c_custkey", "customer JOIN nation ON c_nationkey = n_nationkey", name="c_name", segment="c_mktsegment", bal="CAST(c_acctbal AS DECIMAL(18,2))", nation_name="n_name"),
        _cells("'s:' || s_suppkey", "supplier JOIN nation ON s_nationkey = n_nationkey", name="s_name", bal="CAST(s_acctbal AS DECIMAL(18,2))", nation_name="n_name"),
        _cells("'b:' || p_brand", "(SELECT DISTINCT p_brand FROM part)", name="p_brand"),
        _cells("'p:' || p_partkey", "part", no="p_partkey", name="p_name", type="p_type", size="p_size", price="CAST(p_retailprice AS DECIMAL(18,2))", brand_name="p_brand"),
        _cells("'o:' || o_orderkey", "orders JOIN customer ON o_custkey = c_custkey", order_no="o_orderkey", status="o_orderstatus", priority="o_orderpriority", total="CAST(o_totalprice AS DECIMAL(18,2))", date=_TS, cust_name="c_name", cust_segment="c_mktsegment"),
        _cells(LID, "lineitem JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey", qty="CAST(l_quantity AS BIGINT)", returnflag="l_returnflag", linestatus="l_linestatus", item_no="l_partkey", brand_name="p_brand", supp_name="s_name"),
        _cells("'nm:' || s_name", "supplier", name="s_name"),
    ]),
    "activity": "SELECT * FROM (" + _cells("'e:' || event_id", "events LEFT JOIN customer ON user_id = c_custkey", type="event_type", k="json_extract_string(props, '$.k')", user_name="c_name") + " UNION ALL " + _cells("'c:' || c_custkey", "customer", name="c_name") + ") WHERE value IS NOT NULL",
    "corpus": "SELECT * FROM (" + _cells("'d:' || documents.doc_id", "documents LEFT JOIN labels ON documents.doc_id = labels.doc_id", fingerprint="md5(text)", lang="lang", n_chars="n_chars", quality="quality", toxic="toxic") + ") WHERE value IS NOT NULL",
    "web": _cells("'w:' || page_id", "pages", html_lang="regexp_extract(html, '<html lang=\"([a-z]+)\"', 1)", url_lang="regexp_extract(url, '^https?://[^/]+/([a-z]+)/', 1)", path="regexp_extract(url, '^https?://[^/]+(/[a-z]+/[0-9]+)', 1)", title="regexp_extract(html, '(?s)<title>(.*?)</title>', 1)"),
    "dialogue": _cells("'t:' || conv_id || ':' || turn", "conversations", role="role", conv_no="conv_id", text_len="length(text)"),
}


def graph_ctes(name: str, noise: str = "") -> str:
    """nodes, edges, attrs; with noise, attrs are those of the dirty graph and clean_attrs are the clean ones."""
    base = f"nodes AS MATERIALIZED ({NODES[name]}), edges AS MATERIALIZED ({EDGES[name]})"
    if not noise:
        return f"{base}, attrs AS MATERIALIZED ({ATTRS[name]})"
    return f"{base}, clean_attrs AS MATERIALIZED ({ATTRS[name]}), {noise}"


def noise_ctes(err: float, seed: int, copies: dict[str, tuple[str, ...]]) -> str:
    pairs = " OR ".join(f"(label = '{l}' AND attr = '{a}')" for l, at in copies.items() for a in at)
    h = lambda s: f"('0x' || substr(md5({s} || '|{seed}'), 1, 8))::BIGINT % 10000"
    return f"""hit AS (SELECT a.nid, attr, value, label FROM clean_attrs a JOIN nodes n ON a.nid = n.nid WHERE ({pairs}) AND {h("a.nid || '|' || attr")} < {int(err * 10000)}),
noisy AS (SELECT nid, attr, value AS old, coalesce(lead(value) OVER w, first_value(value) OVER w) AS new FROM hit WINDOW w AS (PARTITION BY label, attr ORDER BY md5(nid || '|{seed}'), nid)),
error_log AS MATERIALIZED (SELECT * FROM noisy WHERE new <> old),
attrs AS MATERIALIZED (SELECT a.nid, a.attr, coalesce(e.new, a.value) AS value FROM clean_attrs a LEFT JOIN error_log e ON a.nid = e.nid AND a.attr = e.attr)"""


def _value(v: str, attr: str) -> str:
    return f"(SELECT max(value) FROM attrs WHERE nid = {v} AND attr = '{attr}')"


def _holds(lit: Literal) -> str:
    op = "=" if lit.op == "=" else "<>"
    if lit.kind == "id":
        return f"{lit.x} {op} {lit.y}"
    right = f"'{lit.const}'" if lit.kind == "const" else f"{lit.y}_{lit.attr2}"
    return f"coalesce({lit.x}_{lit.attr} {op} {right}, false)"


def matches_sql(rule: GraphRule) -> str:
    """One row per match, a column per variable."""
    labels, froms, conds, where = rule.pattern.labels, [], [], {}
    for i, (s, e, d) in enumerate(rule.pattern.edges):
        froms.append(f"edges e{i}")
        if e != WILD:
            conds.append(f"e{i}.elabel = '{e}'")
        for v, col in ((s, f"e{i}.src"), (d, f"e{i}.dst")):
            if v in where:
                conds.append(f"{where[v]} = {col}")
            else:
                where[v] = col
    for v, label in rule.pattern.nodes:
        froms.append(f"nodes n_{v}")
        if v in where:
            conds.append(f"n_{v}.nid = {where[v]}")
        where[v] = f"n_{v}.nid"
        if label != WILD:
            conds.append(f"n_{v}.label = '{label}'")
    cols = ", ".join(f"n_{v}.nid AS {v}" for v, _ in rule.pattern.nodes)
    return f"SELECT DISTINCT {cols} FROM {', '.join(froms)}" + (f" WHERE {' AND '.join(conds)}" if conds else "")


def attached_sql(rule: GraphRule, literals: tuple[Literal, ...]) -> str:
    terms = sorted({t for x in literals for t in x.terms()})
    joins = "".join(f" LEFT JOIN attrs t{i} ON t{i}.nid = m.{v} AND t{i}.attr = '{a}'" for i, (v, a) in enumerate(terms))
    cols = "".join(f", t{i}.value AS {v}_{a}" for i, (v, a) in enumerate(terms))
    return f"SELECT m.*{cols} FROM ({matches_sql(rule)}) m{joins}"


def violations_sql(graph: str, rule: GraphRule, ctes: str | None = None) -> str:
    x = " AND ".join(_holds(p) for p in rule.premise) or "true"
    y = " AND ".join(_holds(p) for p in rule.consequence) or "false"
    shown = " || ';' || ".join(f"'{v}=' || {v}" for v, _ in sorted(rule.pattern.nodes))
    return f"WITH {ctes or graph_ctes(graph)}, a AS ({attached_sql(rule, rule.premise + rule.consequence)}) SELECT '{rule.name}' AS rule, {shown} AS match FROM a WHERE {x} AND NOT ({y})"


def duplicate_ctes(rate: float, seed: int, labels: tuple[str, ...]) -> str:
    """chosen (nid, copy), and all_nodes, all_attrs, all_edges of the graph with copies, after graph_ctes."""
    h = lambda x: f"('0x' || substr(md5({x} || '|{seed}'), 1, 8))::BIGINT"
    return f"""o AS (SELECT nid, label, {h('nid')} % 10000 AS d FROM nodes WHERE label IN ({', '.join(f"'{x}'" for x in labels)})),
chosen AS MATERIALIZED (SELECT nid, nid || '#dup' AS copy FROM (SELECT *, row_number() OVER (PARTITION BY label ORDER BY d, nid) AS r FROM o) WHERE d < {int(rate * 10000)} OR r = 1),
all_nodes AS (SELECT nid, label FROM nodes UNION ALL SELECT copy, label FROM nodes JOIN chosen USING (nid)),
all_attrs AS (SELECT nid, attr, value FROM attrs UNION ALL SELECT copy, attr, value FROM attrs JOIN chosen USING (nid)),
led AS (SELECT src, elabel, CASE WHEN copy IS NOT NULL AND {h("src || '|' || elabel || '|' || dst")} % 2 = 1 THEN copy ELSE dst END AS dst FROM edges LEFT JOIN chosen ON nid = dst),
all_edges AS (SELECT src, elabel, dst FROM led UNION ALL SELECT copy, elabel, dst FROM led JOIN chosen ON nid = src)"""


def clusters_sql(ctes: str, label: str, attr: str, threshold: float) -> str:
    """(node, rep) of nodes that scored pairs connect, with every pair that shares a word compared."""
    return f"""WITH RECURSIVE {ctes}, of_label AS (SELECT nid FROM all_nodes WHERE label = '{label}'),
bag AS MATERIALIZED (SELECT DISTINCT nid, attr || '=' || value AS x FROM all_attrs JOIN of_label USING (nid) UNION SELECT src, elabel || '->' || dst FROM all_edges JOIN of_label ON nid = src),
size AS (SELECT nid, count(*) AS n FROM bag GROUP BY nid),
word AS (SELECT DISTINCT nid, w FROM (SELECT nid, unnest(regexp_split_to_array(lower(value), '[^a-z0-9]+')) AS w FROM all_attrs JOIN of_label USING (nid) WHERE attr = '{attr}') WHERE w <> ''),
shared AS (SELECT p.nid AS a, q.nid AS b, count(*) AS k FROM bag p JOIN bag q ON p.x = q.x AND p.nid < q.nid GROUP BY ALL),
link AS MATERIALIZED (SELECT a, b FROM shared JOIN size x ON x.nid = a JOIN size y ON y.nid = b WHERE k::DOUBLE / (x.n + y.n - k) >= {threshold} AND EXISTS (SELECT 1 FROM word u JOIN word v ON u.w = v.w WHERE u.nid = a AND v.nid = b)),
both_ways AS (SELECT a, b FROM link UNION SELECT b, a FROM link),
reach AS (SELECT a, a AS b FROM both_ways UNION SELECT r.a, l.b FROM reach r JOIN both_ways l ON r.b = l.a)
SELECT a AS node, min(b) AS rep FROM reach GROUP BY a"""
