"""DuckDB SQL builders: corpora and literal definitions, independent of the engine's closed form."""

from __future__ import annotations

K = 10**13
TEXT = f"""
pt AS (SELECT {5 * K} + doc_id AS doc_id, text AS body FROM documents UNION ALL SELECT {6 * K} + item_id, text FROM benchmark),
pl AS (SELECT doc_id, list_filter(string_split(coalesce(body,''), chr(10)), lambda x: trim(x) <> '') AS l FROM pt),
pp AS (SELECT doc_id, unnest(l) AS line, generate_subscripts(l,1)-1 AS k FROM pl),
ps AS (SELECT doc_id, k, list_filter(string_split_regex(line,'[.]+'), lambda x: trim(x) <> '') AS l FROM pp),
pq AS (SELECT doc_id, k, unnest(l) AS s, generate_subscripts(l,1)-1 AS j FROM ps),
el AS (SELECT doc_id, [0] AS path, 'doc' AS tag, NULL::VARCHAR AS s FROM pt UNION ALL SELECT doc_id, [0,k], 'para', NULL FROM pp UNION ALL SELECT doc_id, [0,k,j], 'sent', s FROM pq),
li AS (SELECT DISTINCT a.doc_id || '.' || array_to_string([0,a.k,a.j],'.') AS src, b.doc_id || '.0' AS dst, a.doc_id AS sd, b.doc_id AS dd FROM pq a JOIN pq b ON trim(a.s)=trim(b.s) WHERE a.doc_id < {6 * K} AND b.doc_id >= {6 * K} AND length(trim(a.s)) > 20)"""
SHALLOW = f"""
it AS (SELECT l_orderkey, l_partkey, l_suppkey, l_returnflag, l_shipdate, p_name, p_brand, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) + 2 AS n FROM lineitem JOIN part ON l_partkey = p_partkey),
el AS (SELECT {K} + o_orderkey AS doc_id, [0]::INT[] AS path, 'order' AS tag, NULL::VARCHAR AS s FROM orders UNION ALL SELECT {K} + o_orderkey, [0,0], 'status', o_orderstatus FROM orders UNION ALL SELECT {K} + o_orderkey, [0,1], 'priority', o_orderpriority FROM orders UNION ALL SELECT {K} + o_orderkey, [0,2], 'date', strftime(o_orderdate,'%Y-%m-%d') FROM orders
 UNION ALL SELECT {K} + l_orderkey, [0,n], 'item', NULL FROM it UNION ALL SELECT {K} + l_orderkey, [0,n,0], 'name', p_name FROM it UNION ALL SELECT {K} + l_orderkey, [0,n,1], 'brand', p_brand FROM it UNION ALL SELECT {K} + l_orderkey, [0,n,2], 'flag', l_returnflag FROM it UNION ALL SELECT {K} + l_orderkey, [0,n,3], 'ship', strftime(l_shipdate,'%Y-%m-%d') FROM it
 UNION ALL SELECT {2 * K} + p_partkey, [0], 'part', NULL FROM part UNION ALL SELECT {2 * K} + p_partkey, [0,0], 'name', p_name FROM part UNION ALL SELECT {2 * K} + p_partkey, [0,1], 'brand', p_brand FROM part UNION ALL SELECT {2 * K} + p_partkey, [0,2], 'type', p_type FROM part
 UNION ALL SELECT {3 * K} + s_suppkey, [0], 'supplier', NULL FROM supplier UNION ALL SELECT {3 * K} + s_suppkey, [0,0], 'name', s_name FROM supplier
 UNION ALL SELECT {4 * K} + c_custkey, [0], 'customer', NULL FROM customer UNION ALL SELECT {4 * K} + c_custkey, [0,0], 'name', c_name FROM customer UNION ALL SELECT {4 * K} + c_custkey, [0,1], 'segment', c_mktsegment FROM customer),
li AS (SELECT DISTINCT ({K} + l_orderkey) || '.0.' || n AS src, ({2 * K} + l_partkey) || '.0' AS dst FROM it UNION SELECT ({K} + l_orderkey) || '.0.' || n, ({3 * K} + l_suppkey) || '.0' FROM it UNION SELECT ({K} + o_orderkey) || '.0', ({4 * K} + o_custkey) || '.0' FROM orders)"""
_DEEP_NO = lambda by, order: f"CAST(row_number() OVER (PARTITION BY {by} ORDER BY {order}) - 1 AS INT)"
DEEP = f"""
re AS (SELECT r_regionkey, [0,0,r_regionkey]::INT[] AS path FROM region),
na AS (SELECT n_nationkey, list_concat(re.path, [{_DEEP_NO('n_regionkey', 'n_nationkey')}]) AS path FROM nation JOIN re ON n_regionkey = r_regionkey),
cu AS (SELECT c_custkey, list_concat(na.path, [0, {_DEEP_NO('c_nationkey', 'c_custkey')}]) AS path FROM customer JOIN na ON c_nationkey = n_nationkey),
su AS (SELECT s_suppkey, s_name, list_concat(na.path, [1, {_DEEP_NO('s_nationkey', 's_suppkey')}]) AS path FROM supplier JOIN na ON s_nationkey = n_nationkey),
od AS (SELECT o_orderkey, list_concat(cu.path, [0, {_DEEP_NO('o_custkey', 'o_orderkey')}]) AS path FROM orders JOIN cu ON o_custkey = c_custkey),
pa AS (SELECT p_partkey, p_name, p_brand, [0,1,p_partkey]::INT[] AS path FROM part),
it AS (SELECT l_partkey, l_suppkey, list_concat(od.path, [i]) AS path FROM (SELECT *, {_DEEP_NO('l_orderkey', 'l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice')} AS i FROM lineitem) JOIN od ON l_orderkey = o_orderkey),
pe AS (SELECT [0]::INT[] AS path, 'site' AS tag, NULL::VARCHAR AS s UNION ALL SELECT [0,0]::INT[], 'regions', NULL UNION ALL SELECT [0,1]::INT[], 'catalog', NULL UNION ALL SELECT path, 'region', NULL FROM re
 UNION ALL SELECT path, 'nation', NULL FROM na UNION ALL SELECT list_concat(path,[0]), 'customers', NULL FROM na UNION ALL SELECT list_concat(path,[1]), 'suppliers', NULL FROM na UNION ALL SELECT path, 'customer', NULL FROM cu UNION ALL SELECT list_concat(path,[0]), 'orders', NULL FROM cu
 UNION ALL SELECT path, 'supplier', s_name FROM su UNION ALL SELECT path, 'order', NULL FROM od UNION ALL SELECT path, 'item', NULL FROM it UNION ALL SELECT list_concat(it.path,[0]), 'name', p_name FROM it JOIN part ON l_partkey = p_partkey
 UNION ALL SELECT path, 'part', NULL FROM pa UNION ALL SELECT list_concat(path,[0]), 'name', p_name FROM pa UNION ALL SELECT list_concat(path,[1]), 'brand', p_brand FROM pa),
el AS (SELECT {9 * K} AS doc_id, path, tag, s FROM pe),
li AS (SELECT DISTINCT '{9 * K}.' || array_to_string(it.path,'.') AS src, '{9 * K}.' || array_to_string(x.path,'.') AS dst FROM it JOIN (SELECT p_partkey AS k, 0 AS t, path FROM pa UNION ALL SELECT s_suppkey, 1, path FROM su) x ON x.k = CASE WHEN t = 0 THEN l_partkey ELSE l_suppkey END)"""
_HTML = r"regexp_replace(regexp_replace(coalesce(html,''), '(?s)<script\b.*?</script>|<style\b.*?</style>|<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g')"
#: Pages as whole elements beside the text documents; documents as whole elements.
MIXED = TEXT.replace("'sent', s FROM pq)", f"'sent', s FROM pq UNION ALL SELECT {10 * K} + page_id, [0], 'html', {_HTML} FROM pages)")
WHOLE = TEXT[: TEXT.index("pl AS")] + "el AS (SELECT doc_id, [0] AS path, 'doc' AS tag, body AS s FROM pt)"
CORPUS = {"text": TEXT, "shallow": SHALLOW, "deep": DEEP, "mixed": MIXED, "whole": WHOLE}
#: Tokens with document-wide positions.
OCC = r"""
tk AS (SELECT doc_id, path, tag, regexp_extract_all(lower(coalesce(s,'')), '[\pL\pN]+') AS t FROM el),
tb AS (SELECT doc_id, path, tag, t, coalesce(sum(len(t)) OVER (PARTITION BY doc_id ORDER BY path ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS b FROM tk WHERE len(t) > 0),
oc AS (SELECT doc_id, path, unnest(t) AS term, b + generate_subscripts(t,1) - 1 AS pos FROM tb)"""


def corpus(name: str, rest: str, select: str) -> str:
    return f"WITH RECURSIVE {CORPUS[name]},{OCC}{',' if rest else ''}{rest}\n{select}"


def listed(terms) -> str:
    return ", ".join(f"'{t}'" for t in terms)


def conjunctive(terms, answers: str = "") -> str:
    """en: entries; r0: all-containing; rel: occurrences not hidden by an all-containing element below (literal definition)."""
    return f"""
en AS MATERIALIZED (SELECT doc_id, path, term, 1.0/(len(path)+1) AS a, list(pos) AS ps FROM oc WHERE term IN ({listed(terms)}) GROUP BY doc_id, path, term),
an AS (SELECT DISTINCT doc_id, term, path[1:k] AS v FROM (SELECT doc_id, term, path, unnest(range(1, len(path)+1)) AS k FROM en)),
r0 AS MATERIALIZED (SELECT doc_id, v FROM an {answers} GROUP BY doc_id, v HAVING count(DISTINCT term) = {len(terms)}),
rel AS MATERIALIZED (SELECT e.doc_id, e.path, e.term, e.a, e.ps, r.v FROM en e JOIN r0 r ON r.doc_id = e.doc_id AND e.path[1:len(r.v)] = r.v
  WHERE NOT EXISTS (SELECT 1 FROM r0 u WHERE u.doc_id = e.doc_id AND len(u.v) > len(r.v) AND e.path[1:len(u.v)] = u.v))"""


def ranking(terms, combine="max", weights=None, decay=0.9, proximity="window", term_combine="sum") -> str:
    n = len(terms)
    value = f"a*pow({decay}::DOUBLE, len(path)-len(v))" + ("*len(ps)" if combine == "sum" else "")
    w = "CASE " + " ".join(f"WHEN term='{t}' THEN {float((weights or {}).get(t, 1.0))}::DOUBLE" for t in terms) + " END"
    last = [f"max(CASE WHEN term='{t}' THEN pos END) OVER (PARTITION BY doc_id, v ORDER BY pos)" for t in terms]
    whole = " AND ".join(f"l{k} IS NOT NULL" for k in range(n))
    low = f"least({', '.join(f'l{k}' for k in range(n))})"
    spans = f"""
tr AS (SELECT doc_id, v, term, {combine}({value}) AS r FROM rel GROUP BY doc_id, v, term),
ff AS (SELECT doc_id, v, {term_combine}({w}*r) AS f FROM tr GROUP BY doc_id, v HAVING count(*) = {n}),
po AS (SELECT doc_id, v, term, unnest(ps) AS pos FROM rel),
sw AS (SELECT doc_id, v, pos, {', '.join(f'{x} AS l{k}' for k, x in enumerate(last))} FROM po),
wi AS (SELECT doc_id, v, min(pos - {low} + 1) AS w FROM sw WHERE {whole} GROUP BY doc_id, v),"""
    p = f"{n}.0::DOUBLE/wi.w" if proximity == "window" else "1.0::DOUBLE/wi.w" if proximity == "inverse" else "1.0::DOUBLE"
    return spans + f"""
sc AS (SELECT ff.doc_id, ff.v, f, {'NULL' if proximity == 'one' else 'wi.w'} AS w, f*{p} AS score FROM ff JOIN wi ON wi.doc_id = ff.doc_id AND wi.v = ff.v)"""


SHOW = "SELECT doc_id || '.' || array_to_string(v,'.') AS dewey, round(f,9) AS first_factor, CAST(w AS BIGINT) AS \"window\", round(score,9) AS score FROM sc"


def search(name: str, terms, m: int | None = None, answers: str = "", **how) -> str:
    cut = f" ORDER BY sc.score DESC, doc_id, v LIMIT {m}" if m else ""
    return corpus(name, conjunctive(terms, answers) + "," + ranking(terms, **how), SHOW + cut)


def naive(name: str, terms, m: int | None = None) -> str:
    n = len(terms)
    last = [f"max(CASE WHEN term='{t}' THEN pos END) OVER (PARTITION BY doc_id, v ORDER BY pos)" for t in terms]
    rest = f"""
ex AS (SELECT doc_id, path[1:k] AS v, term, pos FROM (SELECT doc_id, path, term, pos, unnest(range(1,len(path)+1)) AS k FROM oc WHERE term IN ({listed(terms)}))),
r0 AS (SELECT doc_id, v FROM ex GROUP BY doc_id, v HAVING count(DISTINCT term) = {n}),
sw AS (SELECT doc_id, v, pos, {', '.join(f'{x} AS l{k}' for k, x in enumerate(last))} FROM ex),
wi AS (SELECT doc_id, v, min(pos - least({', '.join(f'l{k}' for k in range(n))}) + 1) AS w FROM sw WHERE {' AND '.join(f'l{k} IS NOT NULL' for k in range(n))} GROUP BY doc_id, v),
sc AS (SELECT r0.doc_id, r0.v, {n}.0::DOUBLE/(len(r0.v)+1) AS f, wi.w, {n}.0::DOUBLE/(len(r0.v)+1)*{n}.0/wi.w AS score FROM r0 JOIN wi ON wi.doc_id = r0.doc_id AND wi.v = r0.v)"""
    cut = f" ORDER BY sc.score DESC, doc_id, v LIMIT {m}" if m else ""
    return corpus(name, rest, SHOW + cut)


def authority(name: str, variant: str, d, steps: int, leak: bool = False) -> str:
    """The update rule unrolled for a fixed number of steps."""
    total = sum(d)
    base = """
nd AS MATERIALIZED (SELECT e.doc_id || '.' || array_to_string(e.path,'.') AS id, CASE WHEN len(e.path) > 1 THEN e.doc_id || '.' || array_to_string(e.path[1:len(e.path)-1],'.') END AS above, count(*) OVER (PARTITION BY doc_id) AS sz FROM el e),
kd AS (SELECT above AS id, count(*) AS kids FROM nd WHERE above IS NOT NULL GROUP BY above),
ou AS (SELECT src AS id, count(*) AS outs FROM li GROUP BY src),
no AS MATERIALIZED (SELECT nd.id, above, sz, coalesce(kids,0) AS kids, coalesce(outs,0) AS outs FROM nd LEFT JOIN kd ON kd.id = nd.id LEFT JOIN ou ON ou.id = nd.id),
ct AS (SELECT count(*) AS n, (SELECT count(DISTINCT doc_id) FROM el) AS nd FROM no)"""
    up, down, link = "SELECT c.id AS src, c.above AS dst, {} AS share FROM no c WHERE c.above IS NOT NULL", "SELECT c.above AS src, c.id AS dst, {} AS share FROM no c JOIN no p ON p.id = c.above", "SELECT li.src, li.dst, {} AS share FROM li JOIN no s ON s.id = li.src"
    if variant == "flat":
        edges = link.format(f"{d[0]}::DOUBLE/(s.outs+s.kids)") + " UNION ALL " + down.format(f"{d[0]}::DOUBLE/(p.outs+p.kids)")
        jump, start, lost = f"{1 - d[0]}::DOUBLE/n", "1.0::DOUBLE/n", "0"
    elif variant == "bidirectional":
        edges = link.format(f"{d[0]}::DOUBLE/(s.outs+s.kids+1)") + " UNION ALL " + down.format(f"{d[0]}::DOUBLE/(p.outs+p.kids+1)") + " UNION ALL " + up.format(f"{d[0]}::DOUBLE/(c.outs+c.kids+1)")
        jump, start, lost = f"{1 - d[0]}::DOUBLE/n", "1.0::DOUBLE/n", "0"
    elif variant == "discriminating":
        edges = link.format(f"{d[0]}::DOUBLE/s.outs") + " UNION ALL " + down.format(f"{d[1]}::DOUBLE/(p.kids+1)") + " UNION ALL " + up.format(f"{d[1]}::DOUBLE/(c.kids+1)")
        jump, start, lost = f"{1 - d[0] - d[1]}::DOUBLE/n", "1.0::DOUBLE/n", "0"
    else:
        live = lambda a: f"(CASE WHEN {a}.outs>0 THEN {d[0]}::DOUBLE ELSE 0 END + CASE WHEN {a}.kids>0 THEN {d[1]}::DOUBLE ELSE 0 END + CASE WHEN {a}.above IS NOT NULL THEN {d[2]}::DOUBLE ELSE 0 END)"
        edges = link.format(f"{total}::DOUBLE*{d[0]}/({live('s')}*s.outs)") + " UNION ALL " + down.format(f"{total}::DOUBLE*{d[1]}/({live('p')}*p.kids)") + " UNION ALL " + up.format(f"{total}::DOUBLE*{d[2]}/{live('c')}")
        jump, start = f"{1 - total}::DOUBLE/(ct.nd*sz)", "1.0::DOUBLE/(ct.nd*sz)"
        lost = "0" if leak else f"{total}::DOUBLE/(ct.nd*sz)*(SELECT coalesce(sum(score),0) FROM {{prev}} q JOIN no z ON z.id = q.id WHERE z.outs=0 AND z.kids=0 AND z.above IS NULL)"
    out = base + f",\ned AS MATERIALIZED ({edges}),\ns0 AS MATERIALIZED (SELECT id, {start} AS score FROM no, ct)"
    for k in range(1, steps + 1):
        out += f",\ng{k} AS (SELECT dst AS id, sum(share*score) AS got FROM ed JOIN s{k - 1} ON s{k - 1}.id = ed.src GROUP BY dst),\ns{k} AS MATERIALIZED (SELECT no.id, {jump} + coalesce(got,0) + {lost.format(prev=f's{k - 1}')} AS score FROM ct, no LEFT JOIN g{k} ON g{k}.id = no.id)"
    return f"WITH {CORPUS[name]},{out}\nSELECT id, round(score, 12) AS score FROM s{steps}"


def with_importance(name: str, terms, m: int | None, steps: int, d, expanded: bool = False) -> str:
    """search() (expanded: naive()) with the unrolled importance in place of the fixed one."""
    scores = authority(name, "aggregate", d, steps)
    scores = scores[: scores.rindex("\nSELECT")].replace("WITH ", "WITH RECURSIVE ", 1)
    of = lambda doc, path: f"JOIN s{steps} im ON im.id = {doc} || '.' || array_to_string({path},'.')"
    plain, fixed = (naive(name, terms, m), f"{len(terms)}.0::DOUBLE/(len(r0.v)+1)") if expanded else (search(name, terms, m), "1.0/(len(path)+1) AS a, list(pos) AS ps FROM oc")
    own = f"{len(terms)}.0::DOUBLE*im.score" if expanded else f"any_value(im.score) AS a, list(pos) AS ps FROM oc {of('oc.doc_id', 'oc.path')}"
    rest = plain[plain.index(CORPUS[name]) + len(CORPUS[name]) :].replace(fixed, own)
    return scores + (rest.replace("FROM r0 JOIN wi", f"FROM r0 {of('r0.doc_id', 'r0.v')} JOIN wi") if expanded else rest)
