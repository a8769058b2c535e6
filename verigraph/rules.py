"""Catalogue of rules over the given graphs. All hold on the clean tables unless said."""

from __future__ import annotations

from verigraph.model import GraphRule, parse_rule

TEXTS = [
    "C01: (l:line)-[of_part]->(p:part) | -> l.item_no = p.no",
    "C02: (o:order)-[placed_by]->(c:customer), (q:order)-[placed_by]->(c) | o.order_no = q.order_no -> o.id = q.id",
    "C03: (o:order)-[placed_by]->(c:customer) | -> o.cust_name = c.name",
    "C04: (c:customer)-[in]->(n:nation), (d:customer)-[in]->(m:nation) | n.id = m.id, c.name = d.name -> c.id = d.id",
    "C05: (l:line)-[of_order]->(o:order), (o)-[placed_by]->(c:customer), (c)-[in]->(n:nation), (s:supplier)-[in]->(n), (l)-[from]->(s) | -> l.domestic = \"true\"",
    "C06: (c:customer), (d:customer) | c.segment = \"BUILDING\", d.segment = \"MACHINERY\" -> c.id != d.id",
    "C07: (r:region), (s:region) | r.name = s.name -> r.id = s.id",
    "C08: (n:nation)-[part_of]->(r:region), (m:nation)-[part_of]->(s:region) | r.id = s.id, n.name = m.name -> n.id = m.id",
    "C09: (s:supplier)-[in]->(n:nation), (t:supplier)-[in]->(m:nation) | n.id = m.id, s.name = t.name -> s.id = t.id",
    "C10: (p:part)-[of_brand]->(b:brand), (q:part)-[of_brand]->(b) | p.no = q.no, p.type = q.type, p.size = q.size -> p.id = q.id",
    "C11: (l:line)-[of_part]->(p:part), (p)-[of_brand]->(b:brand), (l)-[sold_as]->(b) | -> l.brand_name = p.brand_name",
    "C12: (s:supplier)-[named]->(k:namecard), (t:supplier)-[named]->(k) | -> s.id = t.id",
    "C13: (p:part)-[of_brand]->(b:brand) | -> p.brand_name = b.name",
    "C14: (c:customer)-[in]->(n:nation) | -> c.nation_name = n.name",
    "C15: (s:supplier)-[in]->(n:nation) | -> s.nation_name = n.name",
    "C16: (n:nation)-[part_of]->(r:region) | -> n.region_name = r.name",
    "C17: (x:_)-[in]->(n:nation) | -> x.nation_name = n.name",
    "C18: (l:line)-[_]->(s:supplier) | -> l.supp_name = s.name",
    "C19a: (o:order) | o.status = \"F\" -> o.closed = \"true\"",
    "C19b: (o:order) | o.status = \"O\" -> o.closed != \"true\"",
    "C20: (o:order)-[placed_by]->(c:customer) | o.cust_segment != \"BUILDING\" -> o.channel != \"site\"",
    "C21: (c:customer), (d:customer) | c.id != d.id, c.name = d.name -> c.homonym != d.homonym",
    "C22: (o:order)-[placed_by]->(c:customer) | -> o.cust_segment = c.segment",
    "E01: (e:event)-[by]->(c:customer) | -> e.user_name = c.name",
    "E02: (e:event)-[next]->(f:event), (e)-[by]->(c:customer), (f)-[by]->(c) | e.user_name = f.user_name -> e.actor = f.actor",
    "D01: (d:document), (e:document) | d.fingerprint = e.fingerprint -> d.id = e.id",
    "D02: (d:document)-[written_in]->(g:lang), (e:document)-[written_in]->(g) | d.fingerprint = e.fingerprint -> d.quality = e.quality, d.toxic = e.toxic",
    "D03a: (d:document) | d.quality = \"1\" -> d.trainable = \"true\"",
    "D03b: (d:document) | d.toxic = \"1\" -> d.trainable != \"true\"",
    "P01: (p:page) | -> p.html_lang = p.url_lang",
    "P02: (p:page)-[on]->(h:host), (q:page)-[on]->(h) | p.path = q.path -> p.id = q.id",
    "T01: (t:turn)-[next]->(u:turn) | t.role = \"user\" -> u.role = \"assistant\"",
    "T02: (t:turn)-[next]->(u:turn) | t.role = \"assistant\" -> u.role = \"user\"",
    "T03: (t:turn)-[next]->(u:turn) | t.role = \"system\" -> u.role = \"user\"",
]
RULES: dict[str, GraphRule] = {r.name: r for r in map(parse_rule, TEXTS)}


def pick(*names: str) -> list[GraphRule]:
    return [RULES[n] for n in names]


#: The rule set of the commerce experiments: values and recursive keys that interact.
COMMERCE = pick("C01", "C02", "C03", "C04", "C07", "C08", "C09", "C10", "C11", "C13", "C14", "C15", "C16", "C18", "C22")
