"""HTML and XML shredders: standard-library parsers in mapInPandas, one document at a time."""

from __future__ import annotations

import re
from html.parser import HTMLParser
from xml.parsers import expat

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from nestsearch.sources.collection import Collection, no_links, with_occurrences

#: Tags without an end, and block tags that close an open paragraph.
VOID = {"meta", "br", "img", "hr", "input", "link"}
BLOCK = {"p", "div", "article", "ul", "ol", "table", "h1", "h2", "h3", "h4", "footer", "header", "nav", "section"}
SCHEMA = "doc_id long, path array<int>, tag string, text string"


class _Tree(HTMLParser):
    def __init__(self):
        super().__init__(convert_charrefs=True)
        self.rows, self.open, self.counts, self.at, self.skip = [], [], {(): 0}, {}, None

    def _enter(self, tag):
        above = tuple(p for _, p in self.open[-1:]) and self.open[-1][1] or ()
        k = self.counts.get(above, 0)
        self.counts[above] = k + 1
        path = (*above, k)
        self.at[path] = len(self.rows)
        self.rows.append([path, tag, []])
        return path, len(self.rows) - 1

    def _close(self, tag):
        for i in range(len(self.open) - 1, -1, -1):
            if self.open[i][0] == tag:
                del self.open[i:]
                return

    def handle_starttag(self, tag, attrs):
        if tag in BLOCK and any(t == "p" for t, _ in self.open):
            self._close("p")
        path, at = self._enter(tag)
        if tag not in VOID:
            self.open.append((tag, path))
        if tag in ("script", "style"):
            self.skip = tag

    def handle_endtag(self, tag):
        if tag == self.skip:
            self.skip = None
        if tag in BLOCK and tag != "p":
            self._close("p") if any(t == "p" for t, _ in self.open) and any(t == tag for t, _ in self.open) else None
        if tag not in VOID:
            self._close(tag)

    def handle_data(self, data):
        if self.open and self.skip is None and data.strip():
            self.rows[self.at[self.open[-1][1]]][2].append(data)


def _html_rows(html: str):
    t = _Tree()
    t.feed(html or "")
    t.close()
    return [(list(p), tag, " ".join(x) or None) for p, tag, x in t.rows]


def _mapped(df: DataFrame, id_col: str, col: str, rows_of) -> DataFrame:
    def run(frames):
        for f in frames:
            out = [(i, p, t, x) for i, h in zip(f["i"], f["h"], strict=True) for p, t, x in rows_of(h)]
            yield pd.DataFrame(out, columns=["doc_id", "path", "tag", "text"])

    return df.select(F.col(id_col).cast("long").alias("i"), F.col(col).alias("h")).mapInPandas(run, SCHEMA)


def shred_html(df: DataFrame, id_col: str = "page_id", col: str = "html", granularity: str = "document") -> Collection:
    """Whole pages as single elements (built-in expressions), or their parsed tag trees."""
    if granularity == "document":
        text = F.regexp_replace(F.regexp_replace(F.coalesce(F.col(col), F.lit("")), r"(?s)<script\b.*?</script>|<style\b.*?</style>|<!--.*?-->", " "), r"<[^>]*>", " ")
        elements = df.select(F.col(id_col).cast("long").alias("doc_id"), F.array(F.lit(0)).alias("path"), F.lit("html").alias("tag"), text.alias("text"))
    else:
        elements = _mapped(df, id_col, col, _html_rows)
    return with_occurrences(elements, no_links(df.sparkSession))


#: Attributes that are link plumbing and get no number.
ID, REFS, XLINKS = "id", ("ref", "idref"), ("href", "xlink:href")
XML_SCHEMA = "doc_id long, path array<int>, tag string, text string, xml_id string, refs array<string>, hrefs array<string>, error string"


def _xml_rows(xml: str):
    """(path, tag, text, id, references, hyperlinks) of each element, attributes numbered before the children."""
    rows, stack, counts, at = [], [], {(): 0}, {}

    def enter(tag):
        above = stack[-1] if stack else ()
        k = counts.get(above, 0)
        counts[above] = k + 1
        rows.append([(*above, k), tag, [], None, [], []])
        at[(*above, k)] = len(rows) - 1
        return (*above, k), rows[-1]

    def start(tag, attrs):
        path, row = enter(tag)
        stack.append(path)
        for name, value in attrs.items():
            if name == ID:
                row[3] = value
            elif name in REFS:
                row[4] += value.split()
            elif name in XLINKS:
                row[5].append(value)
            else:
                enter(name)[1][2].append(value)

    def words(data):
        if data.strip():
            rows[at[stack[-1]]][2].append(data)

    p = expat.ParserCreate()
    p.StartElementHandler, p.EndElementHandler, p.CharacterDataHandler = start, lambda tag: stack.pop(), words
    p.Parse(xml, True)
    return [(list(a), t, re.sub(r"\s+", " ", " ".join(x)).strip() or None, i, r, h) for a, t, x, i, r, h in rows]


def xml_elements(df: DataFrame, id_col: str, col: str) -> DataFrame:
    """Parsed rows; a text that is no XML gives one row with ``error`` and no path.  Null text: no rows."""

    def run(frames):
        for f in frames:
            out = []
            for i, xml in zip(f["i"], f["h"], strict=True):
                if xml is None:
                    continue
                try:
                    out += [(i, *r, None) for r in _xml_rows(xml)]
                except expat.ExpatError as e:
                    out.append((i, None, None, None, None, None, None, str(e)))
            yield pd.DataFrame(out, columns=["doc_id", "path", "tag", "text", "xml_id", "refs", "hrefs", "error"])

    return df.select(F.col(id_col).cast("long").alias("i"), F.col(col).alias("h")).mapInPandas(run, XML_SCHEMA)


def resolve_links(rows: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(links, dangling): references to ids of the same document, and hyperlinks ``doc#id`` or ``doc`` to others."""
    ids = rows.filter("xml_id IS NOT NULL").groupBy("doc_id", "xml_id").agg(F.min("path").alias("dst_path")).select(F.col("doc_id").alias("dst_doc"), "xml_id", "dst_path")
    roots = rows.filter(F.size("path") == 1).select(F.col("doc_id").alias("dst_doc"), F.lit("").alias("xml_id"), F.col("path").alias("dst_path")).distinct()
    src = [F.col("doc_id").alias("src_doc"), F.col("path").alias("src_path")]
    inside = rows.select(*src, F.explode("refs").alias("xml_id")).withColumn("dst_doc", F.col("src_doc"))
    parts = F.split("href", "#")
    outside = rows.select(*src, F.explode("hrefs").alias("href")).select("src_doc", "src_path", F.coalesce(F.try_element_at(parts, F.lit(2)), F.lit("")).alias("xml_id"), F.expr("try_cast(split(href, '#')[0] AS bigint)").alias("dst_doc"))
    asked = inside.select("src_doc", "src_path", "xml_id", "dst_doc").unionByName(outside)
    found = asked.join(ids.unionByName(roots), ["dst_doc", "xml_id"], "left")
    kind = F.when(F.col("src_doc") == F.col("dst_doc"), "intra").otherwise("inter").alias("kind")
    return found.filter("dst_path IS NOT NULL").select("src_doc", "src_path", "dst_doc", "dst_path", kind), found.filter("dst_path IS NULL").select("src_doc", "src_path", F.col("xml_id").alias("target"))


def shred_xml(df: DataFrame, id_col: str, col: str) -> Collection:
    """XML strings with their references; ``xml_elements`` has the rejects, ``resolve_links`` the dangling ones."""
    rows = xml_elements(df, id_col, col)
    kept = rows.filter("error IS NULL")
    return with_occurrences(kept.select("doc_id", "path", "tag", "text"), resolve_links(kept)[0].drop("kind"))
