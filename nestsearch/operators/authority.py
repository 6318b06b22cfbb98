"""Element importance by random surfing over references and containment, and its simpler variants."""

from __future__ import annotations

import gc
import math
import uuid
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from nestsearch import functions as N
from nestsearch.operators import blocks as B
from nestsearch.operators import pieces as Q
from nestsearch.sources.collection import Collection


def shared_folder(spark) -> str:
    """The folder named in spark.checkpoint.dir; an own one only where none is set and Spark runs in one process."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        named = sc.getConf().get("spark.checkpoint.dir")
        if named is None and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        sc.setCheckpointDir(named or "/tmp/nestsearch-checkpoints")
    return sc._jsc.sc().getCheckpointDir().get()


def checkpointed(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the session's shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


class Kept:
    """A table written once to the shared folder, packed; ``drop`` removes it when a later one has taken its place."""

    def __init__(self, df: DataFrame, home: str | None = None):
        self.spark = df.sparkSession
        self.path = f"{home or shared_folder(self.spark)}/kept-{uuid.uuid4().hex}"
        df.write.option("compression", "zstd").parquet(self.path)
        self.df = self.spark.read.schema(df.schema).parquet(self.path)

    def drop(self) -> None:
        self.remove(self.spark, self.path)

    @staticmethod
    def remove(spark, path: str) -> None:
        at = spark._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def tidy(spark) -> None:
    """Lets Spark remove the shuffle files of plans that nothing refers to any more; else they stay until the driver's heap fills."""
    gc.collect()
    spark._jvm.System.gc()


def graph(c: Collection) -> tuple[DataFrame, DataFrame, DataFrame]:
    """nodes(id, doc_id, kids, outs, up, doc_size), link edges (src, dst), containment edges (parent, child)."""
    e = c.elements.select("doc_id", "path", N.dewey_str(F.col("doc_id"), F.col("path")).alias("id"), F.when(F.size("path") > 1, N.dewey_str(F.col("doc_id"), N.parent(F.col("path")))).alias("above"))
    links = c.links.select(N.dewey_str(F.col("src_doc"), F.col("src_path")).alias("src"), N.dewey_str(F.col("dst_doc"), F.col("dst_path")).alias("dst")).distinct()
    tree = e.filter(F.col("above").isNotNull()).select(F.col("above").alias("parent"), F.col("id").alias("child"))
    kids = tree.groupBy(F.col("parent").alias("id")).agg(F.count(F.lit(1)).alias("kids"))
    outs = links.groupBy(F.col("src").alias("id")).agg(F.count(F.lit(1)).alias("outs"))
    size = e.groupBy("doc_id").agg(F.count(F.lit(1)).alias("doc_size"))
    zero = lambda x: F.coalesce(x, F.lit(0)).alias(x)
    nodes = e.join(kids, "id", "left").join(outs, "id", "left").join(size, "doc_id").select("id", "doc_id", zero("kids"), zero("outs"), F.col("above").isNotNull().cast("int").alias("up"), "doc_size")
    return nodes, links, tree


def plan_edges(c: Collection, variant: str, d: tuple) -> tuple[DataFrame, DataFrame]:
    """nodes(id, base, jump, dangling) and edges(src, dst, share) with all constants in the shares."""
    nodes, links, tree = graph(c)
    nodes = checkpointed(nodes)
    n, docs = nodes.agg(F.count(F.lit(1)), F.count_distinct("doc_id")).first()
    up = tree.select(F.col("child").alias("src"), F.col("parent").alias("dst"))
    down = tree.select(F.col("parent").alias("src"), F.col("child").alias("dst"))
    share = lambda edges, col: edges.join(nodes.select(F.col("id").alias("src"), col.alias("share")), "src")
    if variant in ("flat", "bidirectional"):
        total = F.col("outs") + F.col("kids") + (1 if variant == "bidirectional" else 0)
        edges = links.unionByName(down)
        edges = edges.unionByName(up) if variant == "bidirectional" else edges
        return nodes.select("id", F.lit((1 - d[0]) / n).alias("base"), F.lit(0.0).alias("jump"), F.lit(False).alias("dangling")), share(edges, F.try_divide(F.lit(d[0]), total))
    if variant == "discriminating":
        edges = share(links, F.try_divide(F.lit(d[0]), F.col("outs"))).unionByName(share(down.unionByName(up), d[1] / (F.col("kids") + 1)))
        return nodes.select("id", F.lit((1 - d[0] - d[1]) / n).alias("base"), F.lit(0.0).alias("jump"), F.lit(False).alias("dangling")), edges
    total = sum(d)
    live = F.when(F.col("outs") > 0, d[0]).otherwise(0.0) + F.when(F.col("kids") > 0, d[1]).otherwise(0.0) + F.when(F.col("up") > 0, d[2]).otherwise(0.0)
    edges = share(links, F.try_divide(F.lit(total * d[0]), live * F.col("outs"))).unionByName(share(down, F.try_divide(F.lit(total * d[1]), live * F.col("kids")))).unionByName(share(up, F.try_divide(F.lit(total * d[2]), live)))
    jump = F.lit(1.0) / (F.lit(docs) * F.col("doc_size"))
    return nodes.select("id", ((1 - total) * jump).alias("base"), (total * jump).alias("jump"), (live == 0).alias("dangling")), edges


def shares(variant: str, d: tuple, n: int, docs: int) -> dict:
    """What a row of ``core`` sends along a reference, to each child and up, and its constants; ``leaf_`` is for its plain leaves."""
    outs, kids, up = F.col("outs"), F.col("kids"), F.col("above").isNotNull()
    even = {"base": F.lit((1 - sum(d)) / n), "jump": F.lit(0.0), "first": F.lit(1.0 / n), "dangling": F.lit(False), "leaf_dangling": False}
    if variant in ("flat", "bidirectional"):
        both = variant == "bidirectional"
        each = F.try_divide(F.lit(d[0]), outs + kids + (1 if both else 0))
        return even | {"link": each, "down": each, "up": F.when(up, each) if both else F.lit(0.0), "leaf_up": d[0] if both else 0.0}
    if variant == "discriminating":
        each = d[1] / (kids + 1)
        return even | {"link": F.try_divide(F.lit(d[0]), outs), "down": each, "up": F.when(up, each), "leaf_up": float(d[1])}
    total = sum(d)
    live = F.when(outs > 0, d[0]).otherwise(0.0) + F.when(kids > 0, d[1]).otherwise(0.0) + F.when(up, d[2]).otherwise(0.0)
    jump = F.lit(1.0) / (F.lit(docs) * F.col("doc_size"))
    return {"base": (1 - total) * jump, "jump": total * jump, "first": (total * jump) / total, "dangling": live == 0, "leaf_dangling": not d[2], "link": F.try_divide(F.lit(total * d[0]), live * outs), "down": F.try_divide(F.lit(total * d[1]), live * kids), "up": F.when(up, F.try_divide(F.lit(total * d[2]), live)), "leaf_up": float(total) if d[2] else 0.0}


def core(c: Collection, whole: bool = False, of: DataFrame | None = None, seed: int = 0, met: DataFrame | None = None) -> tuple[Kept, Kept, DataFrame, int, int, int]:
    """Nodes(key, above, doc_size, kids, outs, leaves), edges(src, dst, down), (id, key, above) of all elements or of ``of``, the number of elements and of documents, the seed.

    Leaves without references either way are not nodes unless ``whole``: those of one parent always have one score, so
    that the parent's row counts and carries them.  ``met`` (dst_doc, dst_path) has what references from elsewhere lead to.  Keys are 64-bit names of elements; where two elements share one,
    another seed names all anew.
    """
    name = lambda doc, path: F.xxhash64(doc, path, F.lit(seed))
    over = lambda doc, path, k=1: F.when(F.size(path) > k, name(doc, F.slice(path, F.lit(1), F.greatest(F.size(path) - k, F.lit(1)))))
    doc, path, no, nil = F.col("doc_id"), F.col("path"), F.lit(0).cast("long"), F.lit(None).cast("long")
    row = lambda key, above, of, own, kids: F.struct(key.alias("key"), above.alias("above"), of.alias("doc_id"), F.lit(own).cast("long").alias("own"), F.lit(kids).cast("long").alias("kids"))
    # a leaf's own row tells only that it exists, all else comes by its children, its references or, at a root, itself
    told = (F.size(path) == 1) | F.lit(whole)
    own = row(name(doc, path), F.when(told, over(doc, path)), F.when(told, doc), 1, 0)
    seen = c.elements.select(F.explode(F.array(own, row(over(doc, path), over(doc, path, 2), doc, 0, 1))).alias("x")).select("x.*", no.alias("outs")).filter("key IS NOT NULL")
    ends = c.links.select(*[x for e in ("src", "dst") for x in (name(F.col(f"{e}_doc"), F.col(f"{e}_path")).alias(e), over(F.col(f"{e}_doc"), F.col(f"{e}_path")).alias(f"{e}_above"), F.col(f"{e}_doc"))])
    links = Kept(ends.groupBy("src", "dst").agg(*[F.max(f"{e}_{x}").alias(f"{e}_{x}") for e in ("src", "dst") for x in ("above", "doc")]))
    for e, n in (("src", 1), ("dst", 0)):
        seen = seen.unionByName(links.df.select(F.col(e).alias("key"), F.col(f"{e}_above").alias("above"), F.col(f"{e}_doc").alias("doc_id"), no.alias("own"), no.alias("kids"), F.lit(n).cast("long").alias("outs")))
    if met is not None:
        to, at = F.col("dst_doc"), F.col("dst_path")
        seen = seen.unionByName(met.select(name(to, at).alias("key"), over(to, at).alias("above"), to.alias("doc_id"), no.alias("own"), no.alias("kids"), no.alias("outs")))
    found = Kept(seen.groupBy("key").agg(F.max("above").alias("above"), F.max("doc_id").alias("doc_id"), *[F.sum(x).alias(x) for x in ("own", "kids", "outs")]).filter("doc_id IS NOT NULL AND own > 0"))
    if seed < 3 and not found.df.filter("own > 1").isEmpty():
        links.drop()
        found.drop()
        return core(c, whole, of, seed + 1, met)
    sizes = Kept(c.elements.groupBy("doc_id").agg(F.count(F.lit(1)).alias("doc_size")))
    n, docs = sizes.df.agg(F.sum("doc_size"), F.count(F.lit(1))).first()
    named = found.df.filter("above IS NOT NULL").groupBy(F.col("above").alias("key")).agg(F.count(F.lit(1)).alias("named"))
    nodes = Kept(found.df.join(named.hint("merge"), "key", "left").join(sizes.df.hint("merge"), "doc_id").select("key", "above", "doc_size", "kids", "outs", (F.col("kids") - F.coalesce("named", no)).alias("leaves")))
    edges = Kept(links.df.select("src", "dst", F.lit(False).alias("down")).unionByName(nodes.df.filter("above IS NOT NULL").select(F.col("above").alias("src"), F.col("key").alias("dst"), F.lit(True).alias("down"))))
    for x in (links, found, sizes):
        x.drop()
    tidy(nodes.spark)
    return nodes, edges, (c.elements if of is None else of).select(N.dewey_str(doc, path).alias("id"), name(doc, path).alias("key"), over(doc, path).alias("above")), n or 0, docs, seed


BATCH = "spark.sql.execution.arrow.maxBytesPerBatch"


class Alone:
    """The documents that no reference leads to, in blocks (see ``blocks``); the others as a collection of their own."""

    def __init__(self, c: Collection, of: DataFrame | None, home: str):
        self.spark, self.of, self.home, self.every = c.elements.sparkSession, of, home, of is None
        if self.spark.conf.get(BATCH, None) is None:
            self.spark.conf.set(BATCH, str(4 << 20))
        pack = lambda df, kind: df.mapInArrow(B.runs(kind), B.RUN)
        runs = Kept(pack(c.elements.select(F.col("doc_id").cast("long"), F.col("path").cast("array<int>").alias("path")), B.ELEMENT))
        self.sizes = Kept(runs.df.groupBy("doc_id").agg(F.sum("n").alias("n"), F.max("deep").alias("deep")))
        self.n, self.docs = self.sizes.df.agg(F.sum("n"), F.count(F.lit(1))).first()
        tidy(self.spark)
        self.links = Kept(c.links.select("src_doc", "src_path", "dst_doc", "dst_path"))
        self.large = self.sizes.df.filter((F.col("n") > B.BIG) | (F.col("deep") > B.DEEP) | F.col("doc_id").isNull()).select("doc_id")
        self.met = Kept(self.links.df.select(F.col("dst_doc").alias("doc_id")).unionByName(self.large).distinct())
        self.runs, self.pack, self.rest, self.rest_of = runs, pack, None, None
        self.others = self.met.df.count()
        beside = self.sizes.df["doc_id"].eqNullSafe(self.met.df["doc_id"])
        #: Elements of the documents that do not stand alone.
        self.inside = self.sizes.df.join(self.met.df, beside, "left_semi").agg(F.sum("n")).first()[0] or 0
        self.own = self.sizes.df.join(self.met.df, beside, "left_anti").count()
        tidy(self.spark)

    def split(self) -> None:
        if self.others:
            semi = lambda df, col: df.join(self.met.df.select(F.col("doc_id").alias(col)), col, "left_semi")
            kept = Kept(self.runs.df.join(self.met.df, self.runs.df["doc_id"].eqNullSafe(self.met.df["doc_id"]), "left_semi"), self.home)
            self.rest = Collection(kept.df.mapInArrow(B.paths, "doc_id long, path array<int>"), None, semi(self.links.df, "src_doc"))
            self.rest_of = None if self.of is None else Kept(semi(self.of.select("doc_id", "path"), "doc_id"), self.home).df

    def block(self, seed: int) -> None:
        """Writes the blocks; targets go by the names that ``core`` gives them with ``seed``."""
        if not self.own:
            return self.clear()
        none = F.lit(bytearray())
        few = F.broadcast(self.large.filter("doc_id IS NOT NULL"))
        rows = self.runs.df.unionByName(self.pack(self.links.df.select(F.col("src_doc").alias("doc_id"), F.col("src_path").cast("array<int>").alias("path"), F.xxhash64("dst_doc", "dst_path", F.lit(seed)).alias("dst")), B.LINK))
        if self.of is not None:
            rows = rows.unionByName(self.pack(self.of.select("doc_id", F.col("path").cast("array<int>").alias("path")), B.WANTED))
        rows = rows.filter("doc_id IS NOT NULL").join(few, "doc_id", "left_anti").unionByName(self.met.df.filter("doc_id IS NOT NULL").select("doc_id", F.lit(B.MET).alias("kind"), F.lit(0).alias("n"), F.lit(0).alias("deep"), *[none.alias(x) for x in ("lens", "comps", "dst")]))
        parts = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        self.blocks = Kept(rows.repartition(parts, "doc_id").sortWithinPartitions("doc_id").select("doc_id", "kind", "n", "deep", "lens", "comps", "dst").mapInArrow(B.gathered, B.BODY), self.home)
        self.clear()

    def clear(self) -> None:
        for x in (self.runs, self.links, self.sizes, self.met):
            x.drop()
        tidy(self.spark)

    def tell(self, variant: str, settings: list[tuple], steps: int) -> tuple[Kept, Kept, list[list[float]]]:
        """(dst, cls, n), (cls, vec) and the dangling elements' sums for each setting: what the documents send (see ``blocks.sent``)."""
        raw = Kept(self.blocks.df.mapInArrow(B.sent(variant, settings, self.n, self.docs, steps), B.SENT))
        parts = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        each = Kept(raw.df.filter("dst IS NOT NULL AND vec IS NOT NULL").select("cls", "vec").repartition(parts, "cls").sortWithinPartitions("cls", "vec").mapInArrow(B.summed, "cls long, vec array<double>"))
        flows = Kept(raw.df.filter("dst IS NOT NULL AND vec IS NULL").groupBy("dst", "cls").agg(F.count(F.lit(1)).alias("n")).unionByName(each.df.select(F.col("cls").alias("dst"), "cls", F.lit(1).cast("long").alias("n"))))
        classes = Kept(raw.df.filter("dst IS NULL AND cls IS NOT NULL").groupBy("cls").agg(F.first("vec").alias("vec")).unionByName(each.df))
        sums = np.zeros(len(settings) * steps)
        for r in raw.df.filter("cls IS NULL").select("vec").collect():
            sums += np.array(r["vec"])
        raw.drop()
        each.drop()
        return flows, classes, sums.reshape(len(settings), steps).tolist()

    def changed(self, variant: str, settings: list[tuple], rho: list[list[float]]) -> list[list[float]]:
        out = np.zeros(sum(map(len, rho)))
        # all tasks at once, a row each: an iterator would run them one after the other
        for r in self.blocks.df.mapInArrow(B.changes(variant, settings, self.n, self.docs, rho), "vec array<double>").collect():
            out += np.array(r["vec"])
        return out.reshape(len(rho), -1).tolist()

    def scores(self, variant: str, d: tuple, rho: list[float]) -> DataFrame:
        return self.blocks.df.mapInArrow(B.scores(variant, d, self.n, self.docs, rho, self.every), "id string, score double")


#: Numbers (nodes, edges, what comes from other documents) that the driver may hold; more are surfed by joins.
FEW = 1_000_000


class Surf:
    """The steps over nodes, edges and what the documents alone send; ``rho`` and ``changes`` grow by each step.

    ``rho[i][k]`` is what an even share is multiplied by in step k: the jumps, and what dangling elements gave.
    """

    def __init__(self, variant: str, settings: list[tuple], n: int, docs: int, spread: bool, graph: tuple | None, alone: tuple | None, steps: int, watch: bool, whole: DataFrame | None, home: str):
        self.settings, self.n, self.docs, self.spread, self.steps, self.watch, self.home = settings, n, docs, spread, steps, watch, home
        self.k = range(len(settings))
        self.how = [shares(variant, d, n, docs) for d in settings]
        self.flows, self.classes, self.idle = alone or (None, None, [[0.0] * steps for _ in settings])
        self.rho: list[list[float]] = [[] for _ in self.k]
        self.changes: list[list[float]] = [[] for _ in self.k]
        self.state = self.edges = None
        self.small = graph is None
        if graph is None:
            self.key, self.s = np.zeros(0, np.int64), [np.zeros(0)] * len(settings)
            self.l, self.lost = self.s, [0.0 for _ in self.k]
            return
        nodes, self.edges = graph
        self.small = whole is None and nodes.df.count() + self.edges.df.count() + (0 if alone is None else self.flows.df.count() + self.classes.df.count() * steps * len(settings)) <= FEW
        if self.small:
            self._load(nodes)
        else:
            first = nodes.df.select("*", *[x for i in self.k for x in (self.how[i]["first"].alias(f"s{i}"), self.how[i]["first"].alias(f"l{i}"))])
            if whole is not None:
                first = first.join(whole, "key", "left").withColumns({f"s{i}": F.coalesce("old", f"s{i}") for i in self.k}).drop("old")
            self.state = Kept(first, home)
            self.lost = [x or 0.0 for x in self.state.df.agg(*[self._given(i) for i in self.k]).first()] if spread else [0.0 for _ in self.k]

    def _given(self, i: int):
        """A node that sends nothing anywhere gives all of its score to all documents."""
        h = self.how[i]
        return F.sum(F.when(h["dangling"], F.col(f"s{i}")).otherwise(0.0) + (F.col("leaves") * F.col(f"l{i}") if h["leaf_dangling"] else F.lit(0.0)))

    def _load(self, nodes: Kept) -> None:
        cols = [F.coalesce(h[x].cast("double"), F.lit(0.0)).alias(f"{x}{i}") for i, h in enumerate(self.how) for x in ("base", "jump", "first", "dangling", "link", "down", "up")]
        t = nodes.df.select("key", "above", "leaves", *cols).orderBy("key").toArrow()
        get = lambda t, x: t.column(x).to_numpy()
        self.key, self.leaves, size = get(t, "key"), get(t, "leaves").astype(float), t.num_rows
        place = lambda x: np.minimum(np.searchsorted(self.key, x), max(size - 1, 0))
        above = t.column("above").fill_null(0).to_numpy()
        at = place(above) if size else np.zeros(0, np.int64)
        self.inner = np.flatnonzero(np.asarray(t.column("above").combine_chunks().is_valid()) & (self.key[at] == above)) if size else np.zeros(0, np.int64)
        self.over = at[self.inner]
        self.x = [{x: get(t, f"{x}{i}") for x in ("base", "jump", "first", "dangling", "link", "down", "up")} for i in self.k]
        e = self.edges.df.filter("NOT down").orderBy("src", "dst").toArrow()
        src, dst = get(e, "src"), get(e, "dst")
        a, z = place(src), place(dst)
        good = (self.key[a] == src) & (self.key[z] == dst) if size else np.zeros(0, bool)
        self.src, self.dst = a[good], z[good]
        if self.flows is not None:
            f, c = self.flows.df.orderBy("dst", "cls").toArrow(), self.classes.df.orderBy("cls").toArrow()
            names, to = get(c, "cls"), get(f, "dst")
            self.vec = np.array(c.column("vec").combine_chunks().flatten().to_numpy()).reshape(len(names), len(self.settings), self.steps)
            z = place(to)
            good = self.key[z] == to if size else np.zeros(0, bool)
            self.to, self.by, self.often = z[good], np.searchsorted(names, get(f, "cls"))[good], get(f, "n")[good].astype(float)
        self.s = [x["first"].copy() for x in self.x]
        self.l = [x["first"].copy() for x in self.x]
        self.lost = [self._lost(i) for i in self.k] if self.spread else [0.0 for _ in self.k]

    def _lost(self, i: int) -> float:
        return float((self.x[i]["dangling"] * self.s[i]).sum() + ((self.leaves * self.l[i]).sum() if self.how[i]["leaf_dangling"] else 0.0))

    def step(self) -> None:
        at = len(self.rho[0])
        lost = []
        for i in self.k:
            # the powers' sums and the earlier rho give what the documents alone hold at dangling elements
            own = self.idle[i][at] + sum(r * self.idle[i][at - 1 - j] for j, r in enumerate(self.rho[i])) if self.spread else 0.0
            lost.append(self.lost[i] + own)
        if self.small:
            self._by_hand(at, lost)
        else:
            self._by_joins(at, lost)
        for i, d in enumerate(self.settings):
            self.rho[i].append((1 - sum(d)) + sum(d) * lost[i])

    def _by_hand(self, at: int, lost: list[float]) -> None:
        size = len(self.key)
        for i in self.k:
            if not size:
                self.changes[i].append(0.0)
                continue
            x, s, l = self.x[i], self.s[i], self.l[i]
            rest = x["base"] + x["jump"] * lost[i]
            new = rest + np.bincount(self.dst, (x["link"] * s)[self.src], minlength=size) + np.bincount(self.over, (x["up"] * s)[self.inner], minlength=size) + self.leaves * self.how[i]["leaf_up"] * l
            new[self.inner] += (x["down"] * s)[self.over]
            if self.flows is not None and len(self.to):
                w = self.vec[:, i, at] + sum(r * self.vec[:, i, at - 1 - j] for j, r in enumerate(self.rho[i]))
                new += np.bincount(self.to, self.often * w[self.by], minlength=size)
            leaf = np.where(self.leaves > 0, rest + x["down"] * s, 0.0)
            self.changes[i].append(float(np.abs(new - s).sum() + (self.leaves * np.abs(leaf - l)).sum()))
            self.s[i], self.l[i] = new, leaf
        if self.spread and size:
            self.lost = [self._lost(i) for i in self.k]

    def _by_joins(self, at: int, lost: list[float]) -> None:
        state, how, k = self.state, self.how, self.k
        sent = state.df.select(F.col("key").alias("src"), *[x for i in k for x in ((how[i]["link"] * F.col(f"s{i}")).alias(f"x{i}"), (how[i]["down"] * F.col(f"s{i}")).alias(f"y{i}"))])
        along = self.edges.df.join(sent.hint("merge"), "src").select("dst", *[F.when(F.col("down"), F.col(f"y{i}")).otherwise(F.col(f"x{i}")).alias(f"x{i}") for i in k])
        up = state.df.filter("above IS NOT NULL").select(F.col("above").alias("dst"), *[(how[i]["up"] * F.col(f"s{i}")).alias(f"x{i}") for i in k])
        along = along.unionByName(up)
        if self.flows is not None:
            worth = lambda i: sum((F.lit(r) * F.col("vec")[i * self.steps + at - 1 - j] for j, r in enumerate(self.rho[i])), F.col("vec")[i * self.steps + at])
            worths = self.classes.df.select("cls", *[worth(i).alias(f"w{i}") for i in k])
            along = along.unionByName(self.flows.df.join(worths, "cls").select("dst", *[(F.col("n") * F.col(f"w{i}")).alias(f"x{i}") for i in k]))
        got = along.groupBy(F.col("dst").alias("key")).agg(*[F.sum(f"x{i}").alias(f"x{i}") for i in k])
        new, change = {}, {}
        for i in k:
            h, s, leaf = how[i], F.col(f"s{i}"), F.col(f"l{i}")
            rest = h["base"] + h["jump"] * lost[i]
            new[f"s{i}"] = rest + F.coalesce(f"x{i}", F.lit(0.0)) + F.col("leaves") * h["leaf_up"] * leaf
            new[f"l{i}"] = F.when(F.col("leaves") > 0, rest + F.coalesce(h["down"] * s, F.lit(0.0))).otherwise(0.0)
            change[f"c{i}"] = F.abs(new[f"s{i}"] - s) + F.col("leaves") * F.abs(new[f"l{i}"] - leaf)
        self.state = Kept(state.df.join(got.hint("merge"), "key", "left").select("key", "above", "doc_size", "kids", "outs", "leaves", *[x.alias(y) for y, x in (new | (change if self.watch else {})).items()]), self.home)
        state.drop()
        asked = ([self._given(i) for i in k] if self.spread else []) + ([F.sum(f"c{i}") for i in k] if self.watch else [])
        told = [x or 0.0 for x in self.state.df.agg(*asked).first()] if asked else []
        if self.spread:
            self.lost = told[: len(k)]
        tidy(state.spark)
        for i in k if self.watch else ():
            self.changes[i].append(told[len(told) - len(k) + i])

    def scored(self) -> tuple[DataFrame, DataFrame]:
        """(key, own) of the nodes and (above, leaf) of their plain leaves, by the first setting."""
        if not self.small:
            return self.state.df.select("key", F.col("s0").alias("own")), self.state.df.filter("leaves > 0").select(F.col("key").alias("above"), F.col("l0").alias("leaf"))
        spark = SparkSession.active()
        table = lambda name, keys, score, values: Kept(spark.createDataFrame(pa.table({name: pa.array(keys, pa.int64()), score: pa.array(values, pa.float64())})), self.home).df
        some = self.leaves > 0 if len(self.key) else np.zeros(0, bool)
        return table("key", self.key, "own", self.s[0]), table("above", self.key[some], "leaf", self.l[0][some])

    def drop(self) -> None:
        if self.state is not None:
            self.state.drop()


def by_pieces(alone: Alone, variant: str, d: tuple, steps: int, spread: bool) -> DataFrame | None:
    """(id, score) after ``steps`` (see ``pieces``); None where the top is too large or of too many classes, or lacks an element."""
    spark, runs, links = alone.spark, alone.runs.df, alone.links.df
    share, home, n, docs = spark.sparkContext.broadcast, alone.home, alone.n, alone.docs
    if not alone.sizes.df.filter("doc_id IS NULL").isEmpty() or not links.filter("src_doc IS NULL OR dst_doc IS NULL").isEmpty():
        return None
    met = Kept(links.select("dst_doc", "dst_path").mapInArrow(Q.tops, "name long, above long, doc_id long").groupBy("name").agg(F.max("above").alias("above"), F.max("doc_id").alias("doc_id")))
    tidy(spark)
    # a large document without any target has no top that would cut it
    whole = alone.large.join(met.df.select("doc_id").distinct(), "doc_id", "left_anti").isEmpty()
    t = met.df.join(alone.sizes.df.select("doc_id", "n").hint("merge"), "doc_id").select("name", "above", "n").toArrow() if whole and met.df.count() <= Q.TOP else None
    met.drop()
    if t is None:
        return None
    top = t.column("name").to_numpy().view(np.uint64)
    order = np.argsort(top)
    top, sizes, up_name = top[order], t.column("n").to_numpy()[order], t.column("above").to_numpy().view(np.uint64)[order]
    names, size = share(top), len(top)
    tally, own = np.zeros((3, size), np.int64), ("own", "kids", "deep")
    found = runs.mapInArrow(Q.tallied(names), "at long, own long, kids long, deep long").groupBy("at").agg(*[F.sum(x).alias(x) for x in own]).toArrow()
    for x, y in zip(tally, own, strict=True):
        x[found.column("at").to_numpy()] = found.column(y).to_numpy()
    ends = Kept(links.mapInArrow(Q.linked(names), "src long, dst long").distinct())
    few = ends.df.filter("dst >= 0").count() <= FEW and ends.df.select("src").distinct().count() <= Q.CLASSES
    e = ends.df.toArrow() if few else None
    ends.drop()
    tidy(spark)
    if e is None or (tally[0] != 1).any():
        return None
    src, dst = e.column("src").to_numpy(), e.column("dst").to_numpy()
    above = np.where(up_name == 0, -1, Q.placed(top, up_name))
    inner = np.bincount(above[above >= 0], minlength=size)
    plain = (tally[2] == 0) & (inner == 0)
    plain[src] = False
    src, dst = src[dst >= 0], dst[dst >= 0]
    lone = np.flatnonzero(~plain)
    _, first, cls_of = np.unique(np.stack((above, sizes, tally[1]))[:, plain], axis=1, return_index=True, return_inverse=True)
    classes = len(lone) + len(first)
    if classes > Q.CLASSES:
        return None
    cls = np.zeros(size, np.int32)
    cls[lone], cls[plain] = np.arange(len(lone)), len(lone) + cls_of.reshape(-1)
    rep = np.concatenate((lone, np.flatnonzero(plain)[first]))
    both = share((top, plain))
    kept = Kept(runs.mapInArrow(Q.kept(both), Q.PACKED), home)
    parts = n // Q.PART + 1
    rows = runs.mapInArrow(Q.dealt(both, parts, False), Q.PACKED).unionByName(links.mapInArrow(Q.dealt(both, parts, True), Q.PACKED))
    blocks = Kept(rows.repartition(parts, "part").sortWithinPartitions("part").mapInArrow(Q.built, Q.PACKED), home)
    alone.clear()
    even = (lambda x: 1.0 / (docs * x)) if variant == "aggregate" else (lambda x: np.full(len(x), 1.0 / n))
    some = share((cls, sizes, classes))
    flows = blocks.df.mapInArrow(Q.sent(some, variant, d, even, steps), "g long, to long, vec array<double>").collect()
    surf = Q.Top(variant, d, steps, spread, even, cls, rep, above, sizes, tally[1], inner, plain, src, dst)
    surf.run([(r["g"], r["to"], np.array(r["vec"])) for r in flows])
    shared = share((cls, sizes, classes, surf.rho, surf.fed, surf.worth))
    got = blocks.df.coalesce(2 * spark.sparkContext.defaultParallelism).mapInArrow(Q.given(shared, variant, d, even), "row long, own binary, leaf binary")
    for r in got.repartition(min(parts, size // Q.ROW + 1), "row").mapInArrow(Q.added, "row long, own binary, leaf binary").collect():
        surf.give(r["row"], np.frombuffer(r["own"]), np.frombuffer(r["leaf"]))
    tidy(spark)
    ends = share((surf.own, surf.leaf))
    return blocks.df.mapInArrow(Q.scores(shared, variant, d, even), "id string, score double").unionByName(kept.df.mapInArrow(Q.shown(ends), "id string, score double"))


def surfed(c: Collection, variant: str, settings: list[tuple], tol: float, max_iter: int, dangling: str = "teleport", start: DataFrame | None = None, of: DataFrame | None = None, wanted: bool = True) -> tuple[DataFrame | None, list[list[float]]]:
    """(id, score) by the first setting after the last step, and each setting's changes down to ``tol`` (none where it is 0).

    All settings take each step together, until the last of them is within ``tol``.  Documents that nothing refers to
    are surfed in blocks, the others together: on the driver where they are few, else by joins.
    """
    spark, spread, watch, k = c.elements.sparkSession, variant == "aggregate" and dangling == "teleport", tol > 0, range(len(settings))
    home = f"{shared_folder(spark)}/kept-{uuid.uuid4().hex}"
    alone = Alone(c, of, home) if start is None else None
    if alone is not None:
        if of is None and not watch and wanted and alone.inside > FEW and (out := by_pieces(alone, variant, settings[0], max_iter, spread)) is not None:
            return out, [[] for _ in k]
        alone.split()
    graph, whole, seed = None, None, 0
    if alone is None or alone.others:
        nodes, edges, elements, n, docs, seed = core(c if alone is None else alone.rest, start is not None, None if alone is None else alone.rest_of, met=None if alone is None else alone.links.df)
        graph = nodes, edges
        whole = None if start is None else start.join(elements.select("id", "key"), "id").select("key", F.col("score").alias("old"))
    if alone is not None:
        n, docs = alone.n, alone.docs
        alone.block(seed)
    own = alone is not None and alone.own > 0
    # a step's change falls by the settings' sum, or nearly so
    goal = min(max_iter, math.ceil(math.log(tol) / math.log(max(map(sum, settings)))) + 3) if watch and tol < 1 else max_iter
    reach, told, deltas = goal if goal == max_iter or not watch else min(max_iter, goal + 16), None, [[] for _ in k]
    told = alone.tell(variant, settings, reach) if own else None
    surf = Surf(variant, settings, n, docs, spread, graph, told, reach, watch, whole, home)
    while True:
        while len(surf.rho[0]) < goal:
            surf.step()
        if not watch:
            break
        sums = alone.changed(variant, settings, surf.rho) if own else [[0.0] * goal for _ in k]
        deltas = [[a + b for a, b in zip(x, y, strict=True)] for x, y in zip(surf.changes, sums, strict=True)]
        deltas = [x[: next((i for i, y in enumerate(x, 1) if y < tol), len(x))] for x in deltas]
        if goal == max_iter or all(x[-1] < tol for x in deltas):
            break
        goal = min(max_iter, goal + 8)
        if goal > reach:
            reach = goal = max_iter
            surf.drop()
            told = again(told, alone, variant, settings, reach)
            surf = Surf(variant, settings, n, docs, spread, graph, told, reach, watch, whole, home)
    last = max(map(len, deltas)) if watch else max_iter
    if wanted and len(surf.rho[0]) != last:
        surf.drop()
        surf = Surf(variant, settings, n, docs, spread, graph, told, reach, False, whole, home)
        for _ in range(last):
            surf.step()
    out = None
    if wanted:
        parts = []
        if graph is not None:
            by_key, by_above = surf.scored()
            parts.append(elements.join(by_key.hint("merge"), "key", "left").join(by_above.hint("merge"), "above", "left").select("id", F.coalesce("own", "leaf").alias("score")))
        if own:
            parts.append(alone.scores(variant, settings[0], surf.rho[0]))
        out = reduce(DataFrame.unionByName, parts) if parts else spark.createDataFrame([], "id string, score double")
    else:
        surf.drop()
        Kept.remove(spark, home)
    for x in (*(graph or ()), *(told or ())[:2]):
        x.drop()
    tidy(spark)
    return out, deltas


def again(told: tuple | None, alone: Alone | None, variant: str, settings: list[tuple], steps: int) -> tuple | None:
    if told is None:
        return None
    for x in told[:2]:
        x.drop()
    return alone.tell(variant, settings, steps)


def authority(c: Collection, variant: str = "aggregate", d: tuple = (0.35, 0.25, 0.25), tol: float = 2e-5, max_iter: int = 200, dangling: str = "teleport", start: DataFrame | None = None, of: DataFrame | None = None) -> tuple[DataFrame, list[float]]:
    """(id, score) and the L1 change of each step; tol = 0 runs exactly ``max_iter`` steps.

    A step by joins is a join on the source and a sum by target (map-side partial sums absorb hubs); two numbers a step
    go to the driver, and its tables take the place of the last step's.  ``start`` warm-starts from older scores;
    ``of`` (doc_id, path) names the elements whose scores are wanted, all take part.
    """
    out, deltas = surfed(c, variant, [d], tol, max_iter, dangling, start, of)
    return out, deltas[0]


def changes_to(c: Collection, settings: list[tuple], tol: float = 2e-5, max_iter: int = 200) -> list[list[float]]:
    """The changes of the aggregate variant's steps down to ``tol`` by each setting."""
    return surfed(c, "aggregate", settings, tol, max_iter, wanted=False)[1]


def steps_to(c: Collection, settings: list[tuple], tol: float = 2e-5, max_iter: int = 200) -> list[int]:
    """How many steps the aggregate variant takes to ``tol`` by each setting."""
    return [len(x) for x in changes_to(c, settings, tol, max_iter)]


def link_rank(links: DataFrame, docs: DataFrame, d: float = 0.85, steps: int = 10) -> DataFrame:
    """Document-level link rank: (doc_id, score) after a fixed number of steps, no redistribution."""
    n = docs.count()
    e = links.select("src_doc", "dst_doc").distinct()
    out = e.groupBy("src_doc").agg(F.count(F.lit(1)).alias("outs"))
    e = checkpointed(e.join(out, "src_doc").select("src_doc", "dst_doc", (F.lit(d) / F.col("outs")).alias("share")))
    state = docs.select("doc_id").distinct().withColumn("score", F.lit(1.0 / n))
    for step in range(steps):
        got = e.join(state.withColumnRenamed("doc_id", "src_doc"), "src_doc").groupBy(F.col("dst_doc").alias("doc_id")).agg(F.sum(F.col("share") * F.col("score")).alias("got"))
        state = state.join(got, "doc_id", "left").select("doc_id", (F.lit((1 - d) / n) + F.coalesce("got", F.lit(0.0))).alias("score"))
        if step % 3 == 2:
            state = checkpointed(state)
    return state


def numbered(df: DataFrame) -> DataFrame:
    """A checkpointed table's rows numbered from 0 as ``no``: by partition, behind the counts of those before."""
    part = F.spark_partition_id()
    counts = sorted((r["p"], r["count"]) for r in df.groupBy(part.alias("p")).count().collect())
    before, at = [F.lit(-1), F.lit(0).cast("long")], 0
    for p, n in counts:
        before += [F.lit(p), F.lit(at).cast("long")]
        at += n
    return df.withColumn("no", F.try_element_at(F.create_map(*before), part) + F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1)) if counts else df.withColumn("no", F.lit(0).cast("long"))


def walked(c: Collection, d: tuple = (0.35, 0.25, 0.25), walkers: int = 2, steps: int = 20, seed: int = 7) -> DataFrame:
    """(id, score): the share of visits of random surfers, an estimate of the aggregate variant.

    ``walkers`` start at each element; the draws are hashes of walker, step and seed, so that a lost task repeats
    them.  A step goes along an edge with its share or jumps: to a document, then to an element in it.
    """
    nodes, edges = plan_edges(c, "aggregate", d)
    spark, nodes, total = c.elements.sparkSession, Kept(nodes.select("id")), sum(d)
    place = nodes.df.select("id", F.regexp_extract("id", r"^(\d+)\.", 1).alias("doc"))
    per = numbered(checkpointed(place.groupBy("doc").agg(F.array_sort(F.collect_list("id")).alias("ids"))))
    docs = per.count()
    ways = Kept(edges.groupBy(F.col("src").alias("id")).agg(F.array_sort(F.collect_list(F.struct("dst", "share"))).alias("ways")))
    draw = lambda *x: F.pmod(F.xxhash64(*x, F.lit(seed)), F.lit(1 << 30)) / float(1 << 30)
    state = Kept(nodes.df.select("id", F.explode(F.sequence(F.lit(1), F.lit(walkers))).alias("k")).withColumn("walker", F.xxhash64("id", "k")).select("walker", "id"))
    visits = None
    for step in range(steps):
        u, v = draw("walker", F.lit(step)), draw("walker", F.lit(step), F.lit(1))
        x = state.df.join(ways.df.hint("merge"), "id", "left").withColumn("u", u).withColumn("no", F.least(F.floor(v * docs), F.lit(docs - 1)).cast("long"))
        chosen = F.aggregate("ways", F.struct(F.lit(0.0).alias("sum"), F.lit(None).cast("string").alias("to")), lambda s, w: F.struct((s["sum"] + w["share"]).alias("sum"), F.when(s["to"].isNull() & (F.col("u") < s["sum"] + w["share"]), w["dst"]).otherwise(s["to"]).alias("to")))["to"]
        moved = Kept(x.select("walker", "no", chosen.alias("to")))
        # only those that jump need the elements of a document
        at = F.floor(draw("walker", F.lit(step), F.lit(2)) * F.size("ids")).cast("int")
        jumped = moved.df.filter("to IS NULL").join(per.select("no", "ids").hint("merge"), "no").select("walker", F.element_at("ids", F.least(at, F.size("ids") - 1) + 1).alias("id"))
        state.drop()
        state = Kept(moved.df.filter("to IS NOT NULL").select("walker", F.col("to").alias("id")).unionByName(jumped))
        moved.drop()
        if step >= steps // 2:
            seen = state.df.groupBy("id").agg(F.count(F.lit(1)).alias("n"))
            more = Kept(seen if visits is None else visits.df.unionByName(seen).groupBy("id").agg(F.sum("n").alias("n")))
            if visits is not None:
                visits.drop()
            visits = more
        tidy(spark)
    state.drop()
    ways.drop()
    all_ = visits.df.agg(F.sum("n")).first()[0]
    return nodes.df.join(visits.df, "id", "left").select("id", (F.coalesce("n", F.lit(0)) / float(all_)).alias("score"))


def hubs_authorities(c: Collection, root_set: DataFrame, steps: int = 20) -> DataFrame:
    """Query-dependent (id, hub, authority) on the neighbourhood of ``root_set`` (id): references and containment."""
    _, links, tree = graph(c)
    every = links.unionByName(tree.select(F.col("parent").alias("src"), F.col("child").alias("dst"))).distinct()
    one = root_set.select("id").distinct()
    near = checkpointed(one.unionByName(every.join(one.select(F.col("id").alias("src")), "src").select(F.col("dst").alias("id"))).unionByName(every.join(one.select(F.col("id").alias("dst")), "dst").select(F.col("src").alias("id"))).distinct())
    e = checkpointed(every.join(near.select(F.col("id").alias("src")), "src", "left_semi").join(near.select(F.col("id").alias("dst")), "dst", "left_semi"))
    state = near.select("id", F.lit(1.0).alias("hub"), F.lit(1.0).alias("authority"))
    for _ in range(steps):
        # authorities from hubs, hubs from the new authorities, both of length 1
        for new, old, to, of in (("authority", "hub", "dst", "src"), ("hub", "authority", "src", "dst")):
            got = e.join(state.select(F.col("id").alias(of), F.col(old).alias("x")), of).groupBy(F.col(to).alias("id")).agg(F.sum("x").alias("x"))
            state = state.drop(new).join(got, "id", "left").withColumn(new, F.coalesce("x", F.lit(0.0))).drop("x")
            state = checkpointed(state)
            norm = state.agg(F.sqrt(F.sum(F.col(new) * F.col(new)))).first()[0] or 1.0
            state = state.withColumn(new, F.col(new) / norm)
    return state.select("id", "hub", "authority")
