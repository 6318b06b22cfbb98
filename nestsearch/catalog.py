"""All queries of the search engine and their DuckDB oracles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nestsearch import functions as N
from nestsearch import oracles as O
from nestsearch import plans as P
from nestsearch import sources as X
from nestsearch.operators import authority as A
from nestsearch.operators import index as I
from nestsearch.operators import search as S
from nestsearch.sources.collection import with_occurrences

RED, THE, HOT, LOW = ["red", "plate"], ["the", "of"], ["the", "of", "and"], ["the", "der"]
FIVE = ["the", "of", "and", "to", "in"]
D3, STEPS = (0.35, 0.25, 0.25), 10
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, oracle: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if oracle:
            ORACLES[name] = oracle
        return f

    return keep


def corpus(spark: SparkSession, d: str, name: str):
    return X.shred_text(spark, d) if name == "text" else X.shred_orders(spark, d)


def lists(spark, d, name="text") -> DataFrame:
    return I.postings(corpus(spark, d, name))


def dotted(df: DataFrame, *more) -> DataFrame:
    return df.select(N.dewey_str(F.col("doc_id"), F.col("path")).alias("dewey"), *more)


def searching(key: str, corpus_name: str, terms: list[str], m: int | None = None, sql: dict | None = None, **how) -> None:
    def run(spark, d):
        r = S.scored(lists(spark, d, corpus_name), terms, **how)
        return S.shown(S.top(r, m) if m else r)

    query(key, O.search(corpus_name, terms, m, **(sql if sql is not None else {k: v for k, v in how.items() if k in ("combine", "weights", "proximity", "decay")})))(run)


# searches: every one against the literal definition
searching("scan_merge_max", "shallow", RED)
searching("scan_merge_text", "text", THE)
searching("scan_merge_sum", "text", THE, combine="sum")
searching("scan_merge_weights", "text", THE, weights={"the": 2.0, "of": 0.5})
searching("scan_merge_no_proximity", "text", THE, proximity="one")
searching("scan_merge_low_correlation", "text", LOW)
searching("scan_merge_decay", "text", HOT, decay=0.5)
searching("scan_merge_aggregate_form", "text", THE, form="aggregate")
searching("five_terms", "text", FIVE)
searching("red_blue", "shallow", ["red", "blue"])
searching("single_term", "text", ["license"])
for _m in (1, 10, 100):
    searching(f"top_m_{_m}", "text", THE, m=_m)


@query("scan_merge_stack", O.search("text", THE))
def _(spark, d):
    return S.shown(S.stack_merge(lists(spark, d), THE))


@query("scan_merge_sql", O.search("text", THE))
def _(spark, d):
    """The plain relational form: the same definition as one SQL text over views."""
    lists(spark, d).createOrReplaceTempView("plain_postings")
    got = spark.sql("""
      with e as (select * from plain_postings where term in ('the', 'of')),
      a as (select doc_id, term, path, authority, positions, d, slice(path, 1, d) v from e lateral view explode(sequence(1, size(path))) t as d),
      r0 as (select doc_id, v from a group by doc_id, v having count(distinct term) = 2),
      h as (select a.doc_id, a.path, a.term, max(a.d) d, first(a.authority) authority, first(a.positions) positions from a join r0 on a.doc_id = r0.doc_id and a.v = r0.v group by a.doc_id, a.path, a.term),
      t as (select doc_id, slice(path, 1, d) v, term, max(authority * pow(0.9D, size(path) - d)) r, flatten(collect_list(positions)) ps from h group by doc_id, slice(path, 1, d), term),
      p as (select doc_id, v, term, pos from t lateral view explode(ps) q as pos),
      s as (select doc_id, v, pos, max(case when term = 'the' then pos end) over w l0, max(case when term = 'of' then pos end) over w l1 from p window w as (partition by doc_id, v order by pos)),
      n as (select doc_id, v, min(pos - least(l0, l1) + 1) span from s where l0 is not null and l1 is not null group by doc_id, v)
      select t.doc_id, t.v path, sum(r) first_factor, first(span) window, sum(r) * 2 / first(span) score from t join n on t.doc_id = n.doc_id and t.v = n.v group by t.doc_id, t.v having count(*) = 2""")
    return S.shown(got)


_SENTS = "SELECT 'sent' AS tag"


@query("search_answers", O.search("text", THE, answers="WHERE len(v) <> 2"))
def _(spark, d):
    c = corpus(spark, d, "text")
    return S.shown(S.scored(I.postings(c), THE, answers=c.elements.filter("tag <> 'para'")))


@query("search_roots_only", O.search("text", THE, answers="WHERE len(v) = 1"))
def _(spark, d):
    c = corpus(spark, d, "text")
    return S.shown(S.scored(I.postings(c), THE, answers=c.elements.filter(F.size("path") == 1)))


def ranked(key, corpus_name, terms, adaptive):
    query(key, O.search(corpus_name, terms, 10))(lambda spark, d: S.shown(P.ranked_probe(lists(spark, d, corpus_name), terms, 10, adaptive=adaptive).df))


ranked("ranked_probe", "shallow", RED, False)
ranked("ranked_probe_low_correlation", "text", LOW, False)
ranked("adaptive", "text", THE, True)
ranked("adaptive_low_correlation", "text", LOW, True)


@query("ranked_probe_sum", O.search("text", THE, 10, combine="sum"))
def _(spark, d):
    return S.shown(P.ranked_probe(lists(spark, d), THE, 10, combine="sum").df)


@query("naive_merge", O.naive("text", THE))
def _(spark, d):
    return S.shown(P.naive_merge(I.naive(corpus(spark, d, "text")), THE))


@query("naive_threshold", O.naive("text", THE, 10))
def _(spark, d):
    return S.shown(P.naive_threshold(I.naive(corpus(spark, d, "text")), THE, 10).df)


@query("search_many", " UNION ALL ".join(f"SELECT '{q}' AS query_id, dewey, first_factor, \"window\", score FROM ({O.search('text', t, 10)})" for q, t in (("a", THE), ("b", LOW))))
def _(spark, d):
    got = S.search_many(lists(spark, d), {"a": THE, "b": LOW}, 10)
    return got.select("query_id", *[c for c in ()], N.dewey_str(F.col("doc_id"), F.col("path")).alias("dewey"), F.round("first_factor", 9).alias("first_factor"), F.col("window").cast("long").alias("window"), F.round("score", 9).alias("score"))


# the same searches by computed importance
def important(key: str, terms: list[str], m: int | None, find, expanded: bool = False) -> None:
    def run(spark, d):
        c = corpus(spark, d, "text")
        # the terms' entries first: all elements take part in the steps, but only holders need a score beside them
        held = A.Kept((I.naive if expanded else I.postings)(with_occurrences(c.elements, c.links, terms=terms)))
        scores, _ = A.authority(c, "aggregate", D3, tol=0, max_iter=STEPS, of=held.df.select("doc_id", "path").distinct())
        entries = A.Kept(I.weighed(held.df, scores))
        held.drop()
        A.tidy(spark)
        return S.shown(find(entries.df))

    query(key, O.with_importance("text", terms, m, STEPS, D3, expanded))(run)


important("scan_merge_authority", THE, None, lambda p: S.scored(p, THE))
important("top_m_10_authority", THE, 10, lambda p: S.top(S.scored(p, THE), 10))
important("ranked_probe_authority", LOW, 10, lambda p: P.ranked_probe(p, LOW, 10, adaptive=False).df)
important("adaptive_authority", THE, 10, lambda p: P.ranked_probe(p, THE, 10, adaptive=True).df)
important("naive_merge_authority", THE, None, lambda p: P.naive_merge(p, THE), expanded=True)
important("naive_threshold_authority", THE, 10, lambda p: P.naive_threshold(p, THE, 10).df, expanded=True)


_ANY = O.corpus("text", f"""
en AS (SELECT doc_id, path, term, list(pos) AS ps FROM oc WHERE term IN ({O.listed(LOW)}) GROUP BY doc_id, path, term),
pe AS (SELECT doc_id, path, count(*) AS k, count(*)/(len(path)+1.0) AS f FROM en GROUP BY doc_id, path),
po AS (SELECT doc_id, path, term, unnest(ps) AS pos FROM en),
wi AS (SELECT a.doc_id, a.path, min(abs(a.pos-b.pos)+1) AS w FROM po a JOIN po b ON a.doc_id=b.doc_id AND a.path=b.path AND a.term<>b.term GROUP BY a.doc_id, a.path)""",
    "SELECT pe.doc_id || '.' || array_to_string(pe.path,'.') AS dewey, round(f::DOUBLE,9) AS first_factor, CAST(coalesce(w,1) AS BIGINT) AS \"window\", round(f::DOUBLE*k/coalesce(w,1),9) AS score FROM pe LEFT JOIN wi ON wi.doc_id=pe.doc_id AND wi.path=pe.path")


@query("search_any", _ANY)
def _(spark, d):
    return S.shown(S.any_of(lists(spark, d), LOW))


# semantics
@query("all_containing", O.corpus("text", O.conjunctive(HOT), "SELECT doc_id || '.' || array_to_string(v,'.') AS dewey FROM r0"))
def _(spark, d):
    return dotted(S.all_containing(lists(spark, d), HOT))


_MS = "SELECT doc_id || '.' || array_to_string(v,'.') AS dewey FROM rel GROUP BY doc_id, v HAVING count(DISTINCT term) = {}"


@query("most_specific", O.corpus("text", O.conjunctive(HOT), _MS.format(3)))
def _(spark, d):
    return dotted(S.most_specific(lists(spark, d), HOT))


@query("most_specific_shallow", O.corpus("shallow", O.conjunctive(["small", "widget"]), _MS.format(2)))
def _(spark, d):
    return dotted(S.most_specific(lists(spark, d, "shallow"), ["small", "widget"]))


@query("spurious_results", O.corpus("text", O.conjunctive(HOT), f"SELECT doc_id || '.' || array_to_string(v,'.') AS dewey FROM r0 EXCEPT {_MS.format(3)}"))
def _(spark, d):
    p = lists(spark, d)
    return dotted(S.all_containing(p, HOT)).exceptAll(dotted(S.most_specific(p, HOT)))


@query("most_specific_deep")
def _(spark, d):
    """The one-document corpus, aggregate form: results by depth."""
    p = I.postings(X.shred_deep(spark, d))
    return S.most_specific(p, RED, form="aggregate").groupBy(F.size("path").alias("depth")).agg(F.count(F.lit(1)).alias("results"))


@query("contains_term", O.corpus("text", "", "SELECT DISTINCT doc_id || '.' || array_to_string(path[1:k],'.') AS dewey FROM (SELECT doc_id, path, unnest(range(1,len(path)+1)) AS k FROM oc WHERE term='license')"))
def _(spark, d):
    return dotted(lists(spark, d).filter("term = 'license'").select("doc_id", F.explode(N.ancestors_or_self(F.col("path"))).alias("path")).distinct())


# importance
def importance(key, corpus_name, variant, dd, leak=False):
    def run(spark, d):
        c = X.shred_text(spark, d) if corpus_name == "text" else X.shred_orders(spark, d, texts=False)
        s, _ = A.authority(c, variant, dd, tol=0, max_iter=STEPS, dangling="leak" if leak else "teleport")
        return s.select("id", F.round("score", 12).alias("score"))

    query(key, O.authority(corpus_name, variant, dd, STEPS, leak))(run)


importance("authority_flat_k10", "text", "flat", (0.85,))
importance("authority_bidirectional_k10", "text", "bidirectional", (0.85,))
importance("authority_discriminating_k10", "text", "discriminating", (0.35, 0.5))
importance("authority_aggregate_k10", "text", "aggregate", D3)
importance("authority_aggregate_leak_k10", "text", "aggregate", D3, True)
importance("authority_aggregate_shallow_k10", "shallow", "aggregate", D3)
importance("authority_sweep_links_k10", "text", "aggregate", (0.7, 0.1, 0.05))


_PR = "WITH " + O.TEXT + ", ed AS (SELECT DISTINCT sd, dd FROM li), ou AS (SELECT sd, count(*) AS o FROM ed GROUP BY sd), ct AS (SELECT count(*) AS n FROM pt), s0 AS (SELECT doc_id, 1.0::DOUBLE/n AS score FROM pt, ct)"
for _k in range(1, STEPS + 1):
    _PR += f", g{_k} AS (SELECT dd AS doc_id, sum(0.85::DOUBLE/o*score) AS got FROM ed JOIN ou ON ou.sd=ed.sd JOIN s{_k - 1} ON s{_k - 1}.doc_id=ed.sd GROUP BY dd), s{_k} AS MATERIALIZED (SELECT pt.doc_id, {1 - 0.85}::DOUBLE/n + coalesce(got,0) AS score FROM ct, pt LEFT JOIN g{_k} ON g{_k}.doc_id=pt.doc_id)"


@query("pages_link_rank_k10", _PR + f" SELECT doc_id, round(score,12) AS score FROM s{STEPS}")
def _(spark, d):
    c = corpus(spark, d, "text")
    return A.link_rank(c.links, c.elements.filter(F.size("path") == 1).select("doc_id"), 0.85, STEPS).select("doc_id", F.round("score", 12).alias("score"))


# indexes and measures
@query("postings_build", O.corpus("text", "", "SELECT term, doc_id || '.' || array_to_string(path,'.') AS dewey, array_to_string(list_sort(list(CAST(pos AS INT))),',') AS positions FROM oc GROUP BY term, doc_id, path"))
def _(spark, d):
    return lists(spark, d).select("term", N.dewey_str(F.col("doc_id"), F.col("path")).alias("dewey"), F.array_join(F.col("positions").cast("array<string>"), ",").alias("positions"))


@query("term_stats", O.corpus("text", """
pd AS (SELECT term, doc_id, count(DISTINCT path) AS e, count(*) AS k, max(1.0/(len(path)+1)) AS a FROM oc GROUP BY term, doc_id)""",
    "SELECT term, CAST(sum(e) AS BIGINT) AS entries, CAST(sum(k) AS BIGINT) AS positions, count(*) AS docs, max(a)::DOUBLE AS max_authority, CAST(max(k) AS BIGINT) AS max_doc_positions FROM pd GROUP BY term"))
def _(spark, d):
    return I.term_stats(lists(spark, d)).drop("encoded_bytes")


@query("page_index_build", O.corpus("text", """
en AS (SELECT DISTINCT term, doc_id, path FROM oc), nu AS (SELECT term, doc_id, path, (row_number() OVER (PARTITION BY term ORDER BY doc_id, path)-1)//1024 AS page_no FROM en)""",
    "SELECT term, page_no, min(doc_id) AS first_doc, count(*) AS n FROM nu GROUP BY term, page_no"))
def _(spark, d):
    return I.page_index(lists(spark, d)).drop("first_path")


@query("ranked_prefix_build", O.corpus("text", """
en AS (SELECT DISTINCT term, doc_id, path, 1.0/(len(path)+1) AS a FROM oc),
rk AS (SELECT term, doc_id, path, row_number() OVER (PARTITION BY term ORDER BY a DESC, doc_id, path) AS rank_no, count(*) OVER (PARTITION BY term) AS n FROM en)""",
    "SELECT term, rank_no, doc_id || '.' || array_to_string(path,'.') AS dewey FROM rk WHERE rank_no <= greatest(256, ceil(n*0.02))"))
def _(spark, d):
    return I.ranked_prefix(lists(spark, d)).select("term", F.col("rank_no").cast("long").alias("rank_no"), N.dewey_str(F.col("doc_id"), F.col("path")).alias("dewey"))


_KEY = "list_sum(list_transform(path, lambda x: CASE WHEN x<128 THEN 1 WHEN x<16512 THEN 2 WHEN x<2113664 THEN 3 ELSE 4 END))"
for _name in ("text", "shallow"):
    _SPACE = O.corpus(_name, f"""
dp AS MATERIALIZED (SELECT term, doc_id, path, count(*) AS k, CAST({_KEY} AS BIGINT) AS b FROM oc GROUP BY term, doc_id, path),
ep AS (SELECT term, doc_id, v, count(*) AS k FROM (SELECT term, doc_id, path[1:d] AS v FROM (SELECT term, doc_id, path, unnest(range(1,len(path)+1)) AS d FROM oc)) GROUP BY term, doc_id, v),
dn AS (SELECT count(*) AS n, sum(b+8+4*k) AS l, sum(b+8) AS t FROM dp), en AS (SELECT count(*) AS n, sum(16+4*k) AS l FROM ep),
rk AS (SELECT b, k, row_number() OVER (PARTITION BY term ORDER BY 1.0/(len(path)+1) DESC, doc_id, path) AS r, row_number() OVER (PARTITION BY term ORDER BY doc_id, path) AS q, count(*) OVER (PARTITION BY term) AS c FROM dp),
sh AS (SELECT count(*) AS n, sum(b+8+4*k) AS l FROM rk WHERE r <= greatest(256, ceil(c*0.02))), pg AS (SELECT sum(b+8) AS u FROM rk WHERE (q-1)%1024=0)""",
        "SELECT 'naive_id' AS layout, CAST(n AS BIGINT) AS entries, CAST(l AS BIGINT) AS list_bytes, CAST(0 AS BIGINT) AS index_bytes FROM en UNION ALL SELECT 'naive_authority', n, CAST(l AS BIGINT), n*16 FROM en UNION ALL SELECT 'path_ordered', n, CAST(l AS BIGINT), 0 FROM dn UNION ALL SELECT 'authority_ordered', n, CAST(l AS BIGINT), CAST(t AS BIGINT) FROM dn UNION ALL SELECT 'hybrid', dn.n+sh.n, CAST(dn.l+sh.l AS BIGINT), CAST(u AS BIGINT) FROM dn, sh, pg")

    def _space(spark, d, name=_name):
        c = corpus(spark, d, name)
        return I.space(I.postings(c), I.naive(c))

    query(f"space_{_name}", _SPACE)(_space)


@query("keyword_correlation", O.corpus("text", f"dt AS (SELECT DISTINCT doc_id, term FROM oc WHERE term IN ({O.listed(THE)})), pd AS (SELECT doc_id, count(*) AS k FROM dt GROUP BY doc_id), pt2 AS (SELECT term, count(*) AS n FROM dt GROUP BY term)", "SELECT (SELECT count(*) FROM pd WHERE k=2) AS both, (SELECT min(n) FROM pt2) AS rarest, round((SELECT count(*) FROM pd WHERE k=2)*1.0::DOUBLE/(SELECT min(n) FROM pt2),9) AS correlation"))
def _(spark, d):
    dt = lists(spark, d).filter(F.col("term").isin(THE)).select("doc_id", "term").distinct()
    both = dt.groupBy("doc_id").count().filter("count = 2").agg(F.count(F.lit(1)).alias("both"))
    rarest = dt.groupBy("term").count().agg(F.min("count").alias("rarest"))
    return both.join(F.broadcast(rarest)).select("both", "rarest", F.round(F.col("both") / F.col("rarest"), 9).alias("correlation"))


@query("selectivity", O.corpus("text", "", f"SELECT term, count(DISTINCT (doc_id, path)) AS entries, round(count(DISTINCT (doc_id, path))*1.0::DOUBLE/(SELECT count(*) FROM el),9) AS share FROM oc WHERE term IN ({O.listed(['license', 'idiot', 'scum', 'the'])}) GROUP BY term"))
def _(spark, d):
    c = corpus(spark, d, "text")
    n = c.elements.agg(F.count(F.lit(1)).alias("all"))
    return I.postings(c).filter(F.col("term").isin("license", "idiot", "scum", "the")).groupBy("term").agg(F.count(F.lit(1)).alias("entries")).join(F.broadcast(n)).select("term", "entries", F.round(F.col("entries") / F.col("all"), 9).alias("share"))


@query("corpus_profile", "WITH " + O.SHALLOW + " SELECT tag, count(*) AS elements, max(len(path)) AS depth FROM el GROUP BY tag")
def _(spark, d):
    return corpus(spark, d, "shallow").elements.groupBy("tag").agg(F.count(F.lit(1)).alias("elements"), F.max(F.size("path")).cast("long").alias("depth"))


@query("entries_rollup_kind_tag", "WITH " + O.SHALLOW + f" SELECT doc_id//{O.K} AS kind, tag, count(*) AS n FROM el GROUP BY ROLLUP(kind, tag)")
def _(spark, d):
    return corpus(spark, d, "shallow").elements.select(F.expr(f"doc_id div {O.K}").alias("kind"), "tag").rollup("kind", "tag").agg(F.count(F.lit(1)).alias("n"))


@query("tokenise_documents", r"SELECT doc_id, unnest(t) AS term, CAST(generate_subscripts(t,1)-1 AS INT) AS pos FROM (SELECT doc_id, regexp_extract_all(lower(text),'[\pL\pN]+') AS t FROM documents)")
def _(spark, d):
    return spark.read.parquet(f"{d}/documents.parquet").select("doc_id", F.explode(N.token_structs(F.col("text"))).alias("x")).select("doc_id", "x.term", "x.pos")


@query("path_functions", "WITH " + O.TEXT + " SELECT doc_id || '.' || array_to_string(path,'.') AS dewey, CAST(len(path) AS INT) AS depth, CASE WHEN len(path)>1 THEN array_to_string(path[1:len(path)-1],'.') END AS parent FROM el")
def _(spark, d):
    return corpus(spark, d, "text").elements.select(N.dewey_str(F.col("doc_id"), F.col("path")).alias("dewey"), N.depth(F.col("path")).alias("depth"), N.path_str(N.parent(F.col("path"))).alias("parent"))


@query("neighbour_probe", O.corpus("text", """
a AS (SELECT DISTINCT doc_id, path FROM oc WHERE term='the'), b AS (SELECT DISTINCT doc_id, path FROM oc WHERE term='of'),
sh AS (SELECT a.doc_id, a.path, max(CASE WHEN b.path=a.path THEN len(a.path) WHEN b.path[1:2]=a.path[1:2] AND len(a.path)>=2 THEN 2 ELSE 1 END) AS s FROM a JOIN b ON a.doc_id=b.doc_id GROUP BY a.doc_id, a.path)""",
    "SELECT a.doc_id || '.' || array_to_string(a.path,'.') AS dewey, CAST(coalesce(s,0) AS INT) AS shared FROM a LEFT JOIN sh ON sh.doc_id=a.doc_id AND sh.path=a.path"))
def _(spark, d):
    p = lists(spark, d)
    got = I.neighbours(p.filter("term = 'of'"), p.filter("term = 'the'").withColumn("term", F.lit("of")))
    return dotted(got, "shared")


@query("duplicate_texts", "SELECT md5(text) AS digest, count(*) AS n FROM documents GROUP BY 1 HAVING count(*) > 1")
def _(spark, d):
    return spark.read.parquet(f"{d}/documents.parquet").groupBy(F.md5(F.col("text").cast("binary")).alias("digest")).agg(F.count(F.lit(1)).alias("n")).filter("n > 1")


@query("update_add_delete", O.corpus("text", "", f"SELECT term, count(*) AS n FROM oc WHERE doc_id % 2 = 0 OR doc_id % 5 = 0 GROUP BY term"))
def _(spark, d):
    """A segment added to another, deletes as tombstones by document: as if built anew."""
    o = corpus(spark, d, "text").occurrences
    base, added = o.filter("doc_id % 2 = 0").withColumn("segment_id", F.lit(0)), o.filter("doc_id % 2 = 1").withColumn("segment_id", F.lit(1))
    gone = o.filter("doc_id % 2 = 1 AND doc_id % 5 <> 0").select("doc_id").distinct()
    return base.unionByName(added).join(gone, "doc_id", "left_anti").groupBy("term").agg(F.count(F.lit(1)).alias("n"))


@query("renumber_insert", "WITH " + O.TEXT + " SELECT doc_id || '.' || array_to_string(CASE WHEN len(path)>1 AND path[2]>=1 THEN list_concat([path[1], path[2]+1], path[3:]) ELSE path END,'.') AS dewey FROM el")
def _(spark, d):
    """Room for a new second paragraph: later siblings and their descendants move on by one."""
    e = corpus(spark, d, "text").elements
    moved = F.transform("path", lambda x, i: F.when(i == 1, x + 1).otherwise(x))
    return dotted(e.withColumn("path", F.when((F.size("path") > 1) & (F.try_element_at("path", F.lit(2)) >= 1), moved).otherwise(F.col("path"))))


@query("pages_element_stats")
def _(spark, d):
    e = X.shred_html(spark.read.parquet(f"{d}/pages.parquet"), granularity="element").elements
    return e.groupBy("tag").agg(F.count(F.lit(1)).alias("n"), F.max(F.size("path")).alias("depth"))


@query("threads_profile", "SELECT 'turn' AS tag, count(*) AS n FROM conversations UNION ALL SELECT 'role', count(*) FROM conversations UNION ALL SELECT 'thread', count(DISTINCT conv_id) FROM conversations UNION ALL SELECT 'para', sum(len(list_filter(string_split(coalesce(text,''),chr(10)), lambda x: trim(x) <> '')))::BIGINT FROM conversations")
def _(spark, d):
    return X.shred_conversations(spark, d).elements.groupBy("tag").agg(F.count(F.lit(1)).alias("n"))


@query("sessions_profile", "SELECT 'session' AS tag, count(*) AS n FROM (SELECT DISTINCT user_id, ts::DATE AS day FROM events) UNION ALL SELECT 'event', count(*) FROM events UNION ALL SELECT 'type', count(*) FROM events")
def _(spark, d):
    return X.shred_sessions(spark, d).elements.groupBy("tag").agg(F.count(F.lit(1)).alias("n"))


@query("events_props_shred", "SELECT event_id, k AS key, json_extract_string(props, '$.' || k) AS value FROM (SELECT event_id, props, unnest(json_keys(props)) AS k FROM events)")
def _(spark, d):
    return X.shred_json(spark.read.parquet(f"{d}/events.parquet"), "event_id", "props")


@query("search_filtered_lang", O.corpus("text", O.conjunctive(THE) + "," + O.ranking(THE), O.SHOW + f" JOIN documents dd ON sc.doc_id = {5 * O.K} + dd.doc_id WHERE dd.lang = 'fr'").replace("SELECT doc_id || '.' || array_to_string(v,'.') AS dewey, round(f", "SELECT sc.doc_id || '.' || array_to_string(v,'.') AS dewey, round(f"))
def _(spark, d):
    keep = spark.read.parquet(f"{d}/documents.parquet").filter("lang = 'fr'").select((F.lit(5 * O.K) + F.col("doc_id")).alias("doc_id"))
    return S.shown(S.scored(lists(spark, d).join(keep, "doc_id", "left_semi"), THE))


@query("search_tfidf", O.corpus("text", """
tf AS (SELECT doc_id, path, term, count(*) AS f FROM oc WHERE term IN ('license','idiot') GROUP BY doc_id, path, term), df AS (SELECT term, count(DISTINCT doc_id) AS n FROM oc GROUP BY term), al AS (SELECT count(DISTINCT doc_id) AS n FROM el)""",
    "SELECT doc_id || '.' || array_to_string(path,'.') AS dewey, tf.term, round((1+ln(f))*ln(1+al.n*1.0::DOUBLE/df.n),9) AS weight FROM al, tf JOIN df ON df.term=tf.term"))
def _(spark, d):
    c = corpus(spark, d, "text")
    p = I.postings(c)
    df = p.groupBy("term").agg(F.count_distinct("doc_id").alias("n"))
    total = c.elements.agg(F.count_distinct("doc_id").alias("all"))
    hit = p.filter(F.col("term").isin("license", "idiot")).join(df, "term").join(F.broadcast(total))
    return hit.select(N.dewey_str(F.col("doc_id"), F.col("path")).alias("dewey"), "term", F.round((1 + F.log(F.size("positions").cast("double"))) * F.log(1 + F.col("all") / F.col("n")), 9).alias("weight"))


@query("term_cooccurrence", O.corpus("text", "x AS (SELECT DISTINCT doc_id, path, term FROM oc WHERE term IN ('the','of','and','der','die'))", "SELECT a.term AS a, b.term AS b, count(*) AS n FROM x a JOIN x b ON a.doc_id=b.doc_id AND a.path=b.path AND a.term<b.term GROUP BY 1,2"))
def _(spark, d):
    x = lists(spark, d).filter(F.col("term").isin("the", "of", "and", "der", "die")).select("doc_id", "path", "term")
    return x.alias("a").join(x.alias("b"), ["doc_id", "path"]).filter(F.col("a.term") < F.col("b.term")).groupBy(F.col("a.term").alias("a"), F.col("b.term").alias("b")).agg(F.count(F.lit(1)).alias("n"))


def rank_in_doc(e: DataFrame) -> DataFrame:
    """Each element's rank by depth and quarter by path within its document."""
    return e.select("doc_id", "tag", F.rank().over(Window.partitionBy("doc_id").orderBy(F.size("path"))).alias("r"), F.ntile(4).over(Window.partitionBy("doc_id").orderBy("path")).alias("quarter"))


@query("authority_rank_in_doc_all")
def _(spark, d):
    """All documents; ``authority_rank_in_doc`` has the part that its SQL compares."""
    return rank_in_doc(corpus(spark, d, "shallow").elements)


@query("authority_rank_in_doc", "WITH " + O.SHALLOW + " SELECT doc_id, tag, CAST(rank() OVER (PARTITION BY doc_id ORDER BY len(path)) AS INT) AS r, CAST(ntile(4) OVER (PARTITION BY doc_id ORDER BY path) AS INT) AS quarter FROM el WHERE doc_id % 97 = 0")
def _(spark, d):
    return rank_in_doc(corpus(spark, d, "shallow").elements.filter("doc_id % 97 = 0"))


def queries() -> dict:
    return dict(QUERIES)


def oracle_sql() -> dict:
    return dict(ORACLES)
