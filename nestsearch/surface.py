"""Queries of the operators around the methods, and of the methods that catalog.py does not hold, with their SQL."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from nestsearch import functions as N
from nestsearch import oracles as O
from nestsearch import plans as P
from nestsearch import sources as X
from nestsearch import streaming as T
from nestsearch.catalog import D3, HOT, LOW, ORACLES, RED, STEPS, THE, corpus, dotted, lists, query
from nestsearch.operators import authority as A
from nestsearch.operators import index as I
from nestsearch.operators import maintenance as M
from nestsearch.operators import search as S
from nestsearch.sources.collection import KIND, Collection, no_links, union, with_occurrences
from nestsearch.sources.relational import ints

DEWEY = "doc_id || '.' || array_to_string(path,'.')"
ABOVE = "SELECT doc_id, term, path, path[1:k] AS v, pos FROM (SELECT doc_id, term, path, pos, unnest(range(1, len(path)+1)) AS k FROM oc WHERE term IN ({}))"


def table(spark, d, name) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def text_id(col):
    return F.lit(5 * KIND) + col


# scans, projections and filters
@query("scan_pages_project", "SELECT page_id, CAST(length(url) AS INT) AS url_length FROM pages")
def _(spark, d):
    return table(spark, d, "pages").select("page_id", F.length("url").alias("url_length"))


@query("elements_depth_flag", "WITH " + O.TEXT + f" SELECT {DEWEY} AS dewey, CASE WHEN len(path)=1 THEN 'root' WHEN tag='sent' THEN 'leaf' ELSE 'inner' END AS flag, CAST(length(coalesce(s,'')) AS INT) AS n FROM el")
def _(spark, d):
    flag = F.when(F.size("path") == 1, "root").when(F.col("tag") == "sent", "leaf").otherwise("inner")
    return dotted(corpus(spark, d, "text").elements, flag.alias("flag"), F.length(F.coalesce("text", F.lit(""))).alias("n"))


@query("postings_for_terms", O.corpus("text", "", f"SELECT term, {DEWEY} AS dewey, CAST(count(*) AS INT) AS n FROM oc WHERE term IN ({O.listed(LOW)}) GROUP BY term, doc_id, path"))
def _(spark, d):
    return S.entries(lists(spark, d), LOW).select("term", N.dewey_str(F.col("doc_id"), F.col("path")).alias("dewey"), F.size("positions").alias("n"))


@query("subtree_scan", "WITH " + O.TEXT + " SELECT doc_id, count(*) AS n FROM el WHERE path[1:2] = [0,0] GROUP BY doc_id")
def _(spark, d):
    """First paragraphs and all below them, as a range of the path key."""
    e = corpus(spark, d, "text").elements.withColumn("pkey", N.encode_pkey(F.col("path")))
    lo = N.encode_pkey(ints(0, 0))
    return e.filter((F.col("pkey") >= lo) & (F.col("pkey") < F.concat(lo, F.unhex(F.lit("FF"))))).groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))


@query("search_within_tag", O.search("text", THE, answers="WHERE len(v) = 3"))
def _(spark, d):
    c = corpus(spark, d, "text")
    return S.shown(S.scored(I.postings(c), THE, answers=c.elements.filter("tag = 'sent'")))


@query("filter_text_rlike", "SELECT doc_id, text LIKE '%License%' AS capital FROM documents WHERE regexp_matches(text, '(?i)license') AND lang IS NOT DISTINCT FROM 'en'")
def _(spark, d):
    t = table(spark, d, "documents")
    return t.filter(F.col("text").rlike("(?i)license") & F.col("lang").eqNullSafe("en")).select("doc_id", F.col("text").like("%License%").alias("capital"))


@query("hash_sample_docs", "SELECT doc_id, lang FROM documents WHERE doc_id % 10 = 3")
def _(spark, d):
    """A deterministic sample by id: the sampling operator."""
    return table(spark, d, "documents").filter(F.pmod("doc_id", F.lit(10)) == 3).select("doc_id", "lang")


@query("decay_table", "SELECT k AS levels, round(pow(0.9::DOUBLE, k), 9) AS decay, round(greatest(ln(k+1.0::DOUBLE), sqrt(k::DOUBLE)), 9) AS growth FROM range(10) t(k)")
def _(spark, d):
    k = F.col("id").cast("double")
    return spark.range(10).select(F.col("id").alias("levels"), F.round(F.pow(F.lit(0.9), k), 9).alias("decay"), F.round(F.greatest(F.log(k + 1), F.sqrt(k)), 9).alias("growth"))


@query("orders_date_tokens", "SELECT o_orderkey, strftime(o_orderdate,'%Y') AS year, strftime(o_orderdate,'%m') AS month, strftime(date_trunc('month', o_orderdate),'%Y-%m-%d') AS first, CAST(date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS INT) AS days FROM orders")
def _(spark, d):
    o, t = table(spark, d, "orders"), F.split(F.date_format("o_orderdate", "yyyy-MM-dd"), "-")
    return o.select("o_orderkey", t[0].alias("year"), t[1].alias("month"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM-dd").alias("first"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).alias("days"))


@query("similar_terms", O.corpus("text", "", "SELECT DISTINCT term, CAST(levenshtein('license', term) AS INT) AS distance FROM oc WHERE regexp_matches(term, '^[a-z]+$') AND levenshtein('license', term) <= 4"))
def _(spark, d):
    """ASCII terms near a given one (engines count others by bytes or by characters)."""
    far = F.levenshtein(F.lit("license"), F.col("term"))
    return corpus(spark, d, "text").occurrences.select("term").filter(F.col("term").rlike("^[a-z]+$")).distinct().select("term", far.alias("distance")).filter("distance <= 4")


@query("attrs_map", "SELECT doc_id, lang, (lang IS NOT NULL)::INT + (source IS NOT NULL)::INT AS n, concat_ws(',', CASE WHEN lang IS NOT NULL THEN 'lang' END, CASE WHEN source IS NOT NULL THEN 'source' END) AS keys FROM documents")
def _(spark, d):
    t = table(spark, d, "documents").withColumn("attrs", F.map_filter(F.map_from_entries(F.array(*[F.struct(F.lit(c).alias("k"), F.col(c).alias("v")) for c in ("lang", "source")])), lambda _, v: v.isNotNull()))
    return t.select("doc_id", F.try_element_at("attrs", F.lit("lang")).alias("lang"), F.size("attrs").alias("n"), F.array_join(F.array_sort(F.map_keys("attrs")), ",").alias("keys"))


# joins
@query("ancestor_theta_join", O.corpus("text", "", f"SELECT DISTINCT a.doc_id || '.' || array_to_string(a.path,'.') AS dewey, a.tag FROM el a JOIN oc b ON a.doc_id=b.doc_id AND b.path[1:len(a.path)]=a.path WHERE b.term='license'"))
def _(spark, d):
    c = corpus(spark, d, "text")
    hold = c.occurrences.filter("term = 'license'").select(F.col("doc_id").alias("at"), F.col("path").alias("below")).distinct()
    e = c.elements.join(hold, (F.col("doc_id") == F.col("at")) & N.is_ancestor(F.col("path"), F.col("below")), "left_semi")
    return dotted(e, "tag")


@query("join_elements_authority", O.authority("text", "aggregate", D3, 1).replace("SELECT id, round(score, 12) AS score FROM s1", f"SELECT tag, count(*) AS n, round(max(score), 9) AS most FROM s1 JOIN el ON s1.id = {DEWEY} GROUP BY tag"))
def _(spark, d):
    c = corpus(spark, d, "text")
    s, _ = A.authority(c, "aggregate", D3, tol=0, max_iter=1)
    e = c.elements.select("tag", N.dewey_str(F.col("doc_id"), F.col("path")).alias("id"))
    return e.join(s, "id").groupBy("tag").agg(F.count(F.lit(1)).alias("n"), F.round(F.max("score"), 9).alias("most"))


@query("naive_merge_join", O.corpus("text", f"ex AS ({ABOVE.format(O.listed(LOW))}), a AS (SELECT doc_id, v, term, count(*) AS n FROM ex GROUP BY doc_id, v, term)", "SELECT a.doc_id || '.' || array_to_string(a.v,'.') AS dewey, CAST(a.n AS INT) AS n_the, CAST(b.n AS INT) AS n_der FROM a JOIN a b ON a.doc_id=b.doc_id AND a.v=b.v WHERE a.term='the' AND b.term='der'"))
def _(spark, d):
    """Two id-ordered expanded lists met by a sort-merge join."""
    x = I.naive(corpus(spark, d, "text"))
    side = lambda t: x.filter(F.col("term") == t).select("doc_id", "path", F.size("positions").alias(f"n_{t}"))
    return dotted(side("the").hint("merge").join(side("der"), ["doc_id", "path"]), "n_the", "n_der")


_RANKED10 = "SELECT * FROM sc ORDER BY score DESC, doc_id, v LIMIT 10"


@query("context_broadcast", O.corpus("text", O.conjunctive(THE) + "," + O.ranking(THE), f"SELECT t.doc_id || '.' || array_to_string(t.v,'.') AS dewey, array_to_string(el.path,'.') AS above, el.tag FROM ({_RANKED10}) t JOIN el ON el.doc_id=t.doc_id AND t.v[1:len(el.path)]=el.path AND len(el.path) >= len(t.v)-1"))
def _(spark, d):
    """The best results with the element above each (upward navigation)."""
    c = corpus(spark, d, "text")
    return dotted(S.context(S.top(S.scored(I.postings(c), THE), 10), c.elements), N.path_str(F.col("above")).alias("above"), "tag")


@query("result_fragments", O.corpus("text", O.conjunctive(THE) + "," + O.ranking(THE), f"SELECT t.doc_id || '.' || array_to_string(t.v,'.') AS dewey, string_agg(oc.term, ' ' ORDER BY oc.pos) AS words FROM ({_RANKED10}) t JOIN oc ON oc.doc_id=t.doc_id AND oc.path[1:len(t.v)]=t.v GROUP BY t.doc_id, t.v"))
def _(spark, d):
    c = corpus(spark, d, "text")
    return dotted(S.fragment(S.top(S.scored(I.postings(c), THE), 10), c.occurrences), "words")


@query("subtree_range_join", O.corpus("text", "pa AS (SELECT doc_id, path FROM el WHERE tag='para'), en AS (SELECT DISTINCT doc_id, path FROM oc WHERE term='the')", "SELECT pa.doc_id || '.' || array_to_string(pa.path,'.') AS dewey, count(*) AS n FROM pa JOIN en ON en.doc_id=pa.doc_id AND en.path[1:2]=pa.path GROUP BY pa.doc_id, pa.path"))
def _(spark, d):
    """Entries in each paragraph's key range; the document is the coarse key."""
    c = corpus(spark, d, "text")
    key = N.encode_pkey(F.col("path"))
    para = c.elements.filter("tag = 'para'").select("doc_id", "path", key.alias("lo"))
    e = I.postings(c).filter("term = 'the'").select("doc_id", key.alias("k"))
    inside = para.join(e, (para["doc_id"] == e["doc_id"]) & (F.col("k") >= F.col("lo")) & (F.col("k") < F.concat("lo", F.unhex(F.lit("FF"))))).drop(e["doc_id"])
    return dotted(inside.groupBy("doc_id", "path").agg(F.count(F.lit(1)).alias("n")), "n")


@query("page_lookup_join", O.corpus("text", """
a AS (SELECT DISTINCT doc_id, path FROM oc WHERE term='the'), b AS (SELECT DISTINCT doc_id, path FROM oc WHERE term='der'),
nu AS (SELECT doc_id, path, (row_number() OVER (ORDER BY doc_id, path)-1)//64 AS page_no FROM a),
fi AS (SELECT page_no, doc_id AS fd, path AS fp FROM (SELECT *, row_number() OVER (PARTITION BY page_no ORDER BY doc_id, path) AS r FROM nu) WHERE r = 1)""",
    "SELECT b.doc_id || '.' || array_to_string(b.path,'.') AS dewey, max(fi.page_no) AS page_no FROM b JOIN fi ON b.doc_id > fi.fd OR (b.doc_id = fi.fd AND b.path >= fi.fp) GROUP BY b.doc_id, b.path"))
def _(spark, d):
    """The page of a list that covers a key: an as-of sweep over page starts and probes."""
    p = lists(spark, d)
    pages = I.page_index(p.filter("term = 'the'"), 64).select("term", F.col("first_doc").alias("doc_id"), F.col("first_path").alias("path"), "page_no", F.lit(0).alias("probe"))
    probes = p.filter("term = 'der'").select(F.lit("the").alias("term"), "doc_id", "path", F.lit(None).cast("long").alias("page_no"), F.lit(1).alias("probe"))
    w = Window.partitionBy("term").orderBy("doc_id", "path", "probe").rowsBetween(Window.unboundedPreceding, 0)
    both = pages.unionByName(probes).withColumn("page_no", F.last("page_no", True).over(w))
    return dotted(both.filter("probe = 1 AND page_no IS NOT NULL"), "page_no")


@query("link_full_outer", "WITH " + O.TEXT + ", a AS (SELECT sd AS doc_id, count(*) AS outs FROM li GROUP BY sd), b AS (SELECT dd AS doc_id, count(*) AS ins FROM li GROUP BY dd) SELECT coalesce(a.doc_id, b.doc_id) AS doc_id, coalesce(outs, 0) AS outs, coalesce(ins, 0) AS ins FROM a FULL JOIN b ON a.doc_id = b.doc_id")
def _(spark, d):
    li = corpus(spark, d, "text").links.distinct()
    a = li.groupBy(F.col("src_doc").alias("doc_id")).agg(F.count(F.lit(1)).alias("outs"))
    b = li.groupBy(F.col("dst_doc").alias("doc_id")).agg(F.count(F.lit(1)).alias("ins"))
    return a.join(b, "doc_id", "full").select("doc_id", F.coalesce("outs", F.lit(0)).alias("outs"), F.coalesce("ins", F.lit(0)).alias("ins"))


@query("docs_with_all_terms", O.corpus("text", "", f"SELECT doc_id FROM oc WHERE term IN ({O.listed(HOT)}) GROUP BY doc_id HAVING count(DISTINCT term) = 3"))
def _(spark, d):
    o = corpus(spark, d, "text").occurrences
    of = lambda t: o.filter(F.col("term") == t).select("doc_id").distinct()
    return of("and").join(of("of"), "doc_id", "left_semi").join(of("the"), "doc_id", "left_semi")


@query("delete_documents", O.corpus("text", "", f"SELECT term, count(*) AS n FROM oc WHERE doc_id NOT IN (SELECT {5 * O.K} + doc_id FROM labels WHERE toxic = 1) GROUP BY term"))
def _(spark, d):
    gone = table(spark, d, "labels").filter("toxic = 1").select(text_id(F.col("doc_id")).alias("doc_id"))
    live = M.live(M.segment(lists(spark, d), 0), M.tombstones(gone, 0))
    return live.groupBy("term").agg(F.sum(F.size("positions")).alias("n"))


@query("sweep_grid", "SELECT a.i AS setting, b.i AS m FROM range(5) a(i), range(7) b(i)")
def _(spark, d):
    """Settings of a sweep times result sizes: two tiny fixed tables."""
    return spark.range(5).select(F.col("id").alias("setting")).crossJoin(F.broadcast(spark.range(7).select(F.col("id").alias("m"))))


@query("lateral_ancestors", O.corpus("text", "", f"SELECT {DEWEY} AS dewey, unnest(range(1, len(path)+1)) AS depth FROM (SELECT DISTINCT doc_id, path FROM oc WHERE term='license')"))
def _(spark, d):
    e = lists(spark, d).filter("term = 'license'")
    up = spark.tvf.explode(F.sequence(F.lit(1), F.size(F.col("path").outer())))
    return dotted(e.lateralJoin(up), F.col("col").cast("long").alias("depth"))


# aggregates
@query("all_containing_mask", O.corpus("text", f"ex AS ({ABOVE.format(O.listed(HOT))})", "SELECT doc_id || '.' || array_to_string(v,'.') AS dewey, bit_or(CASE term WHEN 'the' THEN 1 WHEN 'of' THEN 2 ELSE 4 END)::BIGINT AS mask FROM ex GROUP BY doc_id, v"))
def _(spark, d):
    return dotted(S.masks(lists(spark, d), HOT), "mask")


@query("df_exact", O.corpus("text", "", "SELECT term, count(DISTINCT doc_id) AS df FROM oc GROUP BY term"))
def _(spark, d):
    return lists(spark, d).groupBy("term").agg(F.count_distinct("doc_id").alias("df"))


@query("authority_step", O.authority("text", "aggregate", D3, 1))
def _(spark, d):
    s, _ = A.authority(corpus(spark, d, "text"), "aggregate", D3, tol=0, max_iter=1)
    return s.select("id", F.round("score", 12).alias("score"))


@query("authority_profile", O.authority("text", "aggregate", D3, 2).replace("SELECT id, round(score, 12) AS score FROM s2", "SELECT count(*) AS n, round(max(score), 9) AS most, round(min(score), 9) AS least, round(quantile_cont(score, 0.5), 9) AS middle, round(stddev_samp(score), 7) AS spread, round(corr(score, length(id)-length(replace(id,'.',''))), 4) AS depth_correlation, max_by(length(id)-length(replace(id,'.','')), score*1e6) AS depth_of_most FROM s2"))
def _(spark, d):
    s, _ = A.authority(corpus(spark, d, "text"), "aggregate", D3, tol=0, max_iter=2)
    depth = (F.size(F.split("id", "[.]")) - 1).cast("long")
    return s.agg(F.count(F.lit(1)).alias("n"), F.round(F.max("score"), 9).alias("most"), F.round(F.min("score"), 9).alias("least"), F.round(F.percentile("score", 0.5), 9).alias("middle"), F.round(F.stddev("score"), 7).alias("spread"), F.round(F.corr("score", depth.cast("double")), 4).alias("depth_correlation"), F.max_by(depth, F.col("score")).alias("depth_of_most"))


@query("links_by_kind", "WITH " + O.SHALLOW + f" SELECT count(*) FILTER (WHERE CAST(split_part(dst,'.',1) AS BIGINT)//{O.K} = 2) AS to_part, count(*) FILTER (WHERE CAST(split_part(dst,'.',1) AS BIGINT)//{O.K} = 3) AS to_supplier, count(*) FILTER (WHERE CAST(split_part(dst,'.',1) AS BIGINT)//{O.K} = 4) AS to_customer FROM li")
def _(spark, d):
    corpus(spark, d, "shallow").links.distinct().createOrReplaceTempView("shallow_links")
    part = lambda k, n: f"count(*) FILTER (WHERE dst_doc div {KIND} = {k}) AS {n}"
    return spark.sql(f"SELECT {part(2, 'to_part')}, {part(3, 'to_supplier')}, {part(4, 'to_customer')} FROM shallow_links")


_KIND_TAG = "WITH " + O.SHALLOW + f", k AS (SELECT doc_id//{O.K} AS kind, tag, CAST(len(path) AS INT) AS depth FROM el) SELECT kind, tag, {{}}count(*) AS n FROM k GROUP BY "


def kinds(spark, d) -> DataFrame:
    return corpus(spark, d, "shallow").elements.select(F.expr(f"doc_id div {KIND}").alias("kind"), "tag", F.size("path").alias("depth"))


@query("entries_cube", _KIND_TAG.format("") + "CUBE(kind, tag)")
def _(spark, d):
    return kinds(spark, d).cube("kind", "tag").agg(F.count(F.lit(1)).alias("n"))


@query("entries_grouping_sets", _KIND_TAG.format("depth, ") + "GROUPING SETS ((kind, tag), (depth), ())")
def _(spark, d):
    k = kinds(spark, d)
    return k.groupingSets([["kind", "tag"], ["depth"], []], "kind", "tag", "depth").agg(F.count(F.lit(1)).alias("n"))


@query("space_pivot", "WITH " + O.SHALLOW + f", k AS (SELECT doc_id//{O.K} AS kind, tag FROM el), p AS (SELECT kind, count(*) FILTER (WHERE tag='name') AS a, count(*) FILTER (WHERE tag='brand') AS b, count(*) FILTER (WHERE tag='item') AS c FROM k GROUP BY kind) SELECT kind, 'name' AS tag, a AS n FROM p WHERE a>0 UNION ALL SELECT kind, 'brand', b FROM p WHERE b>0 UNION ALL SELECT kind, 'item', c FROM p WHERE c>0")
def _(spark, d):
    wide = kinds(spark, d).groupBy("kind").pivot("tag", ["name", "brand", "item"]).count()
    return wide.unpivot("kind", ["name", "brand", "item"], "tag", "n").filter("n IS NOT NULL")


# windows
@query("ntile_postings", O.corpus("text", "en AS (SELECT DISTINCT doc_id, path FROM oc WHERE term='license')", f"SELECT {DEWEY} AS dewey, CAST(ntile(4) OVER w AS INT) AS quarter, round(percent_rank() OVER w, 9) AS share, round(cume_dist() OVER w, 9) AS upto FROM en WINDOW w AS (ORDER BY doc_id, path)"))
def _(spark, d):
    w = Window.partitionBy("term").orderBy("doc_id", "path")
    return dotted(lists(spark, d).filter("term = 'license'").withColumns({"quarter": F.ntile(4).over(w), "share": F.round(F.percent_rank().over(w), 9), "upto": F.round(F.cume_dist().over(w), 9)}), "quarter", "share", "upto")


@query("gap_between_positions", O.corpus("text", "", "SELECT doc_id, pos::BIGINT AS pos, (pos - lag(pos) OVER w)::BIGINT AS gap, (nth_value(pos, 2) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING))::BIGINT AS second FROM oc WHERE term='der' WINDOW w AS (PARTITION BY doc_id ORDER BY pos)"))
def _(spark, d):
    w = Window.partitionBy("doc_id").orderBy("pos")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    o = corpus(spark, d, "text").occurrences.filter("term = 'der'").withColumn("pos", F.col("pos").cast("long"))
    return o.select("doc_id", "pos", (F.col("pos") - F.lag("pos").over(w)).alias("gap"), F.nth_value("pos", 2).over(whole).alias("second"))


@query("doc_positions", O.corpus("text", "", "SELECT doc_id, count(*) AS n, max(pos)::BIGINT AS last, sum(pos)::BIGINT AS total FROM oc GROUP BY doc_id"))
def _(spark, d):
    return corpus(spark, d, "text").occurrences.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"), F.max("pos").cast("long").alias("last"), F.sum("pos").alias("total"))


@query("smallest_window", O.corpus("text", "", "SELECT a.doc_id, CAST(min(abs(a.pos-b.pos)+1) AS INT) AS \"window\" FROM oc a JOIN oc b ON a.doc_id=b.doc_id WHERE a.term='the' AND b.term='der' GROUP BY a.doc_id"))
def _(spark, d):
    """Whole documents: the least span of both terms."""
    e = S.entries(lists(spark, d), LOW).select("doc_id", "no", F.explode("positions").alias("pos"))
    return S.smallest_window(e, ["doc_id"], 2).filter("window IS NOT NULL")


@query("lcp_pairs", O.corpus("text", "en AS (SELECT DISTINCT doc_id, path FROM oc WHERE term='the'), l AS (SELECT doc_id, path, lag(path) OVER (PARTITION BY doc_id ORDER BY path) AS b FROM en)", f"SELECT {DEWEY} AS dewey, CAST(len(list_filter(range(1, least(len(path), len(b))+1), lambda k: path[1:k]=b[1:k])) AS INT) AS shared FROM l WHERE b IS NOT NULL"))
def _(spark, d):
    w = Window.partitionBy("doc_id").orderBy("path")
    e = lists(spark, d).filter("term = 'the'").withColumn("b", F.lag("path").over(w)).filter("b IS NOT NULL")
    return dotted(e, F.size(N.lcp(F.col("path"), F.col("b"))).alias("shared"))


@query("top_per_document", O.corpus("text", "en AS (SELECT doc_id, path, count(*) AS n FROM oc WHERE term='the' GROUP BY doc_id, path), r AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY n DESC, path) AS k FROM en)", f"SELECT {DEWEY} AS dewey, CAST(n AS INT) AS n, CAST(k AS INT) AS k FROM r WHERE k <= 2"))
def _(spark, d):
    w = Window.partitionBy("doc_id").orderBy(F.col("n").desc(), "path")
    return dotted(lists(spark, d).filter("term = 'the'").withColumn("n", F.size("positions")).withColumn("k", F.row_number().over(w)).filter("k <= 2"), "n", "k")


# sets and subqueries
@query("intersect_docs", O.corpus("text", "", "SELECT doc_id FROM oc WHERE term='the' INTERSECT SELECT doc_id FROM oc WHERE term='der'"))
def _(spark, d):
    o = corpus(spark, d, "text").occurrences
    return o.filter("term = 'the'").select("doc_id").intersect(o.filter("term = 'der'").select("doc_id"))


@query("index_diff", O.corpus("text", "", f"SELECT term, {DEWEY} AS dewey, pos::BIGINT AS pos FROM oc WHERE doc_id IN (SELECT {5 * O.K} + doc_id FROM labels WHERE toxic = 1)"))
def _(spark, d):
    """What a delete takes from an index: the old one except the new one."""
    p = lists(spark, d)
    gone = table(spark, d, "labels").filter("toxic = 1").select(text_id(F.col("doc_id")).alias("doc_id"))
    flat = lambda x: x.select("term", N.dewey_str(F.col("doc_id"), F.col("path")).alias("dewey"), F.explode(F.col("positions").cast("array<long>")).alias("pos"))
    return flat(p).exceptAll(flat(M.live(M.segment(p, 0), M.tombstones(gone, 0))))


_ALL_SQL = "SELECT doc_id || '.' || array_to_string(v,'.') AS dewey FROM r0"


@query("sql_view_search", O.corpus("text", O.conjunctive(LOW), _ALL_SQL))
def _(spark, d):
    """Views and SQL functions for users of plain SQL."""
    lists(spark, d).createOrReplaceTempView("postings")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION dewey_text(doc BIGINT, path ARRAY<INT>) RETURNS STRING RETURN concat_ws('.', CAST(doc AS STRING), array_join(transform(path, x -> CAST(x AS STRING)), '.'))")
    return spark.sql("SELECT dewey_text(doc_id, v) AS dewey FROM (SELECT doc_id, term, explode(transform(sequence(1, size(path)), k -> slice(path, 1, k))) AS v FROM postings WHERE term IN ('the', 'der')) GROUP BY doc_id, v HAVING count(DISTINCT term) = 2")


@query("most_specific_sql", O.corpus("text", O.conjunctive(LOW), "SELECT doc_id || '.' || array_to_string(v,'.') AS dewey FROM rel GROUP BY doc_id, v HAVING count(DISTINCT term) = 2"))
def _(spark, d):
    """The literal definition with a correlated NOT EXISTS."""
    S.all_containing(lists(spark, d), LOW).createOrReplaceTempView("all_holding")
    S.entries(lists(spark, d), LOW).createOrReplaceTempView("asked_entries")
    got = spark.sql("""SELECT r.doc_id, r.path FROM asked_entries e JOIN all_holding r ON r.doc_id = e.doc_id AND slice(e.path, 1, size(r.path)) = r.path
      WHERE NOT EXISTS (SELECT 1 FROM all_holding u WHERE u.doc_id = e.doc_id AND size(u.path) > size(r.path) AND slice(e.path, 1, size(u.path)) = u.path)
      GROUP BY r.doc_id, r.path HAVING count(DISTINCT e.term) = 2""")
    return dotted(got)


@query("descend_recursive", "WITH " + O.SHALLOW + " SELECT CAST(len(path) AS INT) AS level, count(*) AS n FROM el GROUP BY len(path)")
def _(spark, d):
    """From the roots down, a level a round; a round keeps only its own level, so neither rows nor depth have a bound."""
    e = corpus(spark, d, "shallow").elements
    tree = A.Kept(e.select("doc_id", N.path_str(F.col("path")).alias("id"), N.path_str(N.parent(F.col("path"))).alias("above")))
    level, counts = A.Kept(tree.df.filter("above IS NULL").select("doc_id", "id")), []
    while n := level.df.count():
        counts.append((len(counts) + 1, n))
        below = A.Kept(tree.df.join(level.df.select("doc_id", F.col("id").alias("above")).hint("merge"), ["doc_id", "above"]).select("doc_id", "id"))
        level.drop()
        level = below
        A.tidy(spark)
    level.drop()
    tree.drop()
    return spark.createDataFrame(counts, "level int, n long")


# streams
def events(spark, d):
    return T.events(spark, f"{d}/[e]vents.parquet")  # a pattern: a single file is no folder to stream from


_AT = "strftime({}, '%Y-%m-%d %H:%M:%S')"


@query("stream_tumbling", f"SELECT {_AT.format('date_trunc(' + chr(39) + 'day' + chr(39) + ', ts)')} AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def _(spark, d):
    return T.drained(T.tumbling(events(spark, d)), "complete")


@query("stream_sliding", f"SELECT {_AT.format('w')} AS start, count(*) AS n FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS w FROM events) GROUP BY 1")
def _(spark, d):
    return T.drained(T.sliding(events(spark, d)), "complete")


@query("stream_session", f"SELECT user_id, {_AT.format('min(ts)')} AS start, count(*) AS n FROM (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, s")
def _(spark, d):
    return T.drained(T.sessions(events(spark, d)), "complete")


@query("stream_ingest_events", "SELECT event_id, event_type, strftime(ts, '%Y-%m-%d') AS day FROM events")
def _(spark, d):
    return T.drained(T.arrivals(events(spark, d)), "append")


# sources and corpora
@query("xml_roundtrip_orders", f"SELECT o_orderkey AS doc_id, p AS path, t AS tag, s AS text FROM (SELECT o_orderkey, unnest([{{'p':'0','t':'order','s':NULL}}, {{'p':'0.0','t':'status','s':o_orderstatus}}, {{'p':'0.1','t':'priority','s':o_orderpriority}}, {{'p':'0.2','t':'date','s':strftime(o_orderdate,'%Y-%m-%d')}}], recursive := true) FROM orders)")
def _(spark, d):
    """Orders written as XML and shredded again: the same elements."""
    row = F.struct(F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"), F.date_format("o_orderdate", "yyyy-MM-dd").alias("date"))
    xml = table(spark, d, "orders").select("o_orderkey", F.to_xml(row, {"rowTag": "order"}).alias("xml"))
    return X.shred_xml(xml, "o_orderkey", "xml").elements.select("doc_id", N.path_str(F.col("path")).alias("path"), "tag", "text")


def pages(spark, d) -> Collection:
    p = table(spark, d, "pages").select((F.lit(10 * KIND) + F.col("page_id")).alias("page_id"), "html")
    return X.shred_html(p, granularity="document")


@query("search_mixed", O.search("mixed", ["the", "and"]))
def _(spark, d):
    """Pages as single elements and nested documents in one index."""
    return S.shown(S.scored(I.postings(union(corpus(spark, d, "text"), pages(spark, d))), ["the", "and"]))


@query("pages_document_mode", O.corpus("mixed", "", f"SELECT doc_id, count(*) AS n FROM oc WHERE doc_id >= {10 * O.K} GROUP BY doc_id"))
def _(spark, d):
    return pages(spark, d).occurrences.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))


def whole_documents(spark, d) -> Collection:
    one = lambda t, k, kind: table(spark, d, t).select((F.lit(kind * KIND) + F.col(k)).alias("doc_id"), ints(0).alias("path"), F.lit("doc").alias("tag"), "text")
    return with_occurrences(one("documents", "doc_id", 5).unionByName(one("benchmark", "item_id", 6)), no_links(spark))


@query("document_search", O.search("whole", THE))
def _(spark, d):
    """The baseline of whole documents: every document is one element."""
    return S.shown(S.scored(I.postings(whole_documents(spark, d)), THE))


@query("authority_html_collapse", ORACLES["pages_link_rank_k10"])
def _(spark, d):
    """Documents of one element each: the aggregate variant with leak is the link rank with the sum of its d."""
    c = corpus(spark, d, "text")
    links = c.links.select("src_doc", ints(0).alias("src_path"), "dst_doc", "dst_path").distinct()
    s, _ = A.authority(Collection(c.elements.filter(F.size("path") == 1), c.occurrences, links), "aggregate", D3, tol=0, max_iter=STEPS, dangling="leak")
    return s.select(F.split("id", "[.]")[0].cast("long").alias("doc_id"), F.round("score", 12).alias("score"))


@query("authority_aggregate_deep_k10", O.authority("deep", "aggregate", D3, STEPS))
def _(spark, d):
    s, _ = A.authority(X.shred_deep(spark, d, texts=False), "aggregate", D3, tol=0, max_iter=STEPS)
    return s.select("id", F.round("score", 12).alias("score"))


_DEEP_R0 = f"""
en AS MATERIALIZED (SELECT DISTINCT doc_id, path, term FROM oc WHERE term IN ({O.listed(RED)})),
an AS MATERIALIZED (SELECT path, term, path[1:k] AS v, k FROM (SELECT path, term, unnest(range(1, len(path)+1)) AS k FROM en)),
r0 AS MATERIALIZED (SELECT v FROM an GROUP BY v HAVING count(DISTINCT term) = 2),
he AS MATERIALIZED (SELECT an.* FROM an JOIN r0 ON r0.v = an.v),
rel AS (SELECT a.* FROM he a WHERE NOT EXISTS (SELECT 1 FROM he u WHERE u.path = a.path AND u.term = a.term AND u.k > a.k))"""


@query("most_specific_deep_results", O.corpus("deep", _DEEP_R0, "SELECT array_to_string(v,'.') AS path FROM rel GROUP BY v HAVING count(DISTINCT term) = 2"))
def _(spark, d):
    p = I.postings(X.shred_deep(spark, d))
    return S.most_specific(p, RED, form="aggregate").select(N.path_str(F.col("path")).alias("path"))


@query("deep_profile", "WITH " + O.DEEP + " SELECT tag, count(*) AS elements, CAST(max(len(path)) AS INT) AS depth FROM el GROUP BY tag")
def _(spark, d):
    return X.shred_deep(spark, d).elements.groupBy("tag").agg(F.count(F.lit(1)).alias("elements"), F.max(F.size("path")).alias("depth"))


# scoring variants and measures
for _key, _how, _sql in (("scan_merge_min", {"term_combine": "min"}, {"term_combine": "min"}), ("scan_merge_custom_proximity", {"proximity": lambda w, n: F.lit(1.0) / w}, {"proximity": "inverse"})):

    def _run(spark, d, how=_how):
        return S.shown(S.scored(lists(spark, d), THE, **how))

    query(_key, O.search("text", THE, **_sql))(_run)


@query("space_entries", f"SELECT layout, entries FROM ({ORACLES['space_text']})")
def _(spark, d):
    c = corpus(spark, d, "text")
    return I.space(I.postings(c), I.naive(c)).select("layout", "entries")


@query("space_model_bytes", f"SELECT layout, list_bytes, index_bytes, list_bytes + index_bytes AS bytes FROM ({ORACLES['space_shallow']})")
def _(spark, d):
    c = corpus(spark, d, "shallow")
    return I.space(I.postings(c), I.naive(c)).select("layout", "list_bytes", "index_bytes", (F.col("list_bytes") + F.col("index_bytes")).alias("bytes"))


def stored(spark, d) -> str:
    """The text corpus's index, written to the shared folder."""
    at = f"{A.shared_folder(spark)}/index-{uuid.uuid4().hex}"
    I.save(lists(spark, d), at)
    return at


@query("stored_index_search", O.search("text", THE))
def _(spark, d):
    """Build once, read two lists: other buckets are not opened."""
    return S.shown(S.scored(I.load(spark, stored(spark, d), THE), THE))


@query("space_real_bytes")
def _(spark, d):
    """Entries and file bytes of the saved index by bucket."""
    return I.stored_bytes(spark, stored(spark, d))


@query("update_replace", O.corpus("text", "", f"SELECT term, {DEWEY} AS dewey, array_to_string(list_sort(list(CAST(pos AS INT))),',') AS positions FROM oc GROUP BY term, doc_id, path"))
def _(spark, d):
    """An index of old versions (without their stop words), then every third document replaced, the rest re-added: as if built anew."""
    p = lists(spark, d)
    old = M.segment(p.filter(~F.col("term").isin(HOT)), 0)
    third = F.col("doc_id") % 3 == 0
    s, gone = M.replace(old, spark.createDataFrame([], "doc_id long, segment_id int"), p.filter(third), 1)
    s, gone = M.replace(s, gone, p.filter(~third), 2)
    return M.listed(M.compact(s, gone))


@query("delete_elements", O.corpus("text", "", f"SELECT term, {DEWEY} AS dewey, array_to_string(list_sort(list(CAST(pos AS INT))),',') AS positions FROM oc WHERE NOT (len(path) > 1 AND path[2] = 1) GROUP BY term, doc_id, path"))
def _(spark, d):
    """Every second paragraph of the first two goes, with all below it; nothing is renumbered."""
    c = corpus(spark, d, "text")
    return M.listed(M.delete_elements(I.postings(c), c.elements.filter(F.col("path") == ints(0, 1)).select("doc_id", "path")))


@query("insert_element", O.corpus("text", "", "SELECT term, doc_id || '.' || array_to_string(CASE WHEN len(path)>1 AND path[2]>=1 THEN list_concat([path[1], path[2]+1], path[3:]) ELSE path END,'.') AS dewey, array_to_string(list_sort(list(CAST(pos AS INT))),',') AS positions FROM oc GROUP BY term, doc_id, path"))
def _(spark, d):
    """Room for a new second paragraph in every document's postings."""
    c = corpus(spark, d, "text")
    return M.listed(M.insert_element(I.postings(c), c.elements.filter(F.size("path") == 1).select("doc_id", ints(0, 1).alias("path"))))


def traced(spark, trace) -> DataFrame:
    rows = [(t["round"], t["read"], float(t["bound"] or 0), t["above"], float(t["spent"]), float(t["scan"]), bool(t.get("switched", False))) for t in trace]
    return spark.createDataFrame(rows, "round int, read long, bound double, above long, spent double, scan double, switched boolean")


@query("ranked_probe_trace")
def _(spark, d):
    return traced(spark, P.ranked_probe(lists(spark, d, "shallow"), RED, 10).trace)


@query("adaptive_trace")
def _(spark, d):
    return traced(spark, P.ranked_probe(lists(spark, d), LOW, 10, adaptive=True).trace)


SWEEP = ((0.35, 0.25, 0.25), (0.5, 0.2, 0.15), (0.2, 0.4, 0.25), (0.2, 0.25, 0.4), (0.7, 0.1, 0.05))


@query("authority_convergence")
def _(spark, d):
    """The change of each step down to the published threshold."""
    deltas = A.changes_to(corpus(spark, d, "text"), [D3])[0]
    return spark.createDataFrame([(i + 1, float(x)) for i, x in enumerate(deltas)], "step int, delta double")


@query("authority_parameter_sweep")
def _(spark, d):
    """Steps to the threshold for five settings of the three probabilities."""
    c = corpus(spark, d, "text")
    rows = [(*dd, steps) for dd, steps in zip(SWEEP, A.steps_to(c, list(SWEEP)), strict=True)]
    return spark.createDataFrame(rows, "links double, down double, up double, steps int")


@query("walk_estimate")
def _(spark, d):
    return A.walked(corpus(spark, d, "text"))


@query("hubs_authorities")
def _(spark, d):
    """The neighbourhood of all elements that hold both terms."""
    c = corpus(spark, d, "text")
    root = S.all_containing(I.postings(c), LOW).select(N.dewey_str(F.col("doc_id"), F.col("path")).alias("id"))
    return A.hubs_authorities(c, root, 10)
