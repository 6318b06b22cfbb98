"""Relational rows as a shallow corpus (one document per order, part, supplier, customer) or one deep document."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nestsearch.sources.collection import KIND, Collection, with_occurrences

ORDER, PART, SUPPLIER, CUSTOMER = 1, 2, 3, 4
#: Rows of keys that may go to every task; more are joined by a shuffle of the items.
MAX_KEYS = 2_000_000


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ints(*xs):
    return F.array(*[(F.lit(x) if isinstance(x, int) else x).cast("int") for x in xs])


def few(keys: DataFrame, of: DataFrame) -> DataFrame:
    """Keys of a table to join items with, sent to all tasks only below a proven size."""
    return F.broadcast(keys) if of.count() <= MAX_KEYS else keys


def numbered_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order lines with sibling ordinals; (l_orderkey, l_linenumber) is no key, so ties go on."""
    w = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice")
    li = read(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_returnflag", "l_shipdate")
    return li.withColumn("i", F.row_number().over(w) - 1)


def shred_orders(spark: SparkSession, sf_dir: str, index_names: bool = False, texts: bool = True) -> Collection:
    """Shallow layout: order > status, priority, date, item > name, brand, flag, ship.  Links go to part, supplier and customer roots.

    Without ``texts`` parts' texts at items are null, and items are joined with keys alone.
    """
    orders, part = read(spark, sf_dir, "orders"), read(spark, sf_dir, "part")
    numbered, of_part = numbered_items(spark, sf_dir), F.col("l_partkey") == F.col("p_partkey")
    keys, nil = few(part.select("p_partkey"), part), F.lit(None).cast("string")
    items = numbered.join(part.select("p_partkey", "p_name", "p_brand") if texts else keys.select("*", nil.alias("p_name"), nil.alias("p_brand")), of_part)
    day = lambda c: F.date_format(c, "yyyy-MM-dd")
    oid = lambda c: (F.lit(ORDER * KIND) + c).alias("doc_id")
    s = lambda *xs: F.struct(*[x.alias(n) for x, n in zip(xs, ("path", "tag", "text"), strict=True)])
    none = F.lit(None).cast("string")
    heads = orders.select(oid(F.col("o_orderkey")), F.explode(F.array(s(ints(0), F.lit("order"), none), s(ints(0, 0), F.lit("status"), F.col("o_orderstatus")), s(ints(0, 1), F.lit("priority"), F.col("o_orderpriority")), s(ints(0, 2), F.lit("date"), day("o_orderdate")))).alias("e")).select("doc_id", "e.*")
    n = F.col("i") + 3
    lines = items.select(oid(F.col("l_orderkey")), F.explode(F.array(s(ints(0, n), F.lit("item"), none), s(ints(0, n, 0), F.lit("name"), F.col("p_name")), s(ints(0, n, 1), F.lit("brand"), F.col("p_brand")), s(ints(0, n, 2), F.lit("flag"), F.col("l_returnflag")), s(ints(0, n, 3), F.lit("ship"), day("l_shipdate")))).alias("e")).select("doc_id", "e.*")

    def single(df, kind, key, tag, fields):
        rows = [s(ints(0), F.lit(tag), none)] + [s(ints(0, k), F.lit(t), F.col(c).cast("string")) for k, (t, c) in enumerate(fields)]
        return df.select((F.lit(kind * KIND) + F.col(key)).alias("doc_id"), F.explode(F.array(*rows)).alias("e")).select("doc_id", "e.*")

    parts = single(part, PART, "p_partkey", "part", [("name", "p_name"), ("brand", "p_brand"), ("type", "p_type")])
    sups = single(read(spark, sf_dir, "supplier"), SUPPLIER, "s_suppkey", "supplier", [("name", "s_name")])
    custs = single(read(spark, sf_dir, "customer"), CUSTOMER, "c_custkey", "customer", [("name", "c_name"), ("segment", "c_mktsegment")])
    elements = heads.unionByName(lines).unionByName(parts).unionByName(sups).unionByName(custs)
    root = ints(0)
    link = lambda src, path, dst: [src.alias("src_doc"), path.alias("src_path"), dst.alias("dst_doc"), root.alias("dst_path")]
    li = numbered.join(keys, of_part).select((F.lit(ORDER * KIND) + F.col("l_orderkey")).alias("o"), ints(0, n).alias("p"), "l_partkey", "l_suppkey")
    links = li.select(*link(F.col("o"), F.col("p"), F.lit(PART * KIND) + F.col("l_partkey"))).unionByName(li.select(*link(F.col("o"), F.col("p"), F.lit(SUPPLIER * KIND) + F.col("l_suppkey")))).unionByName(orders.select(*link(F.lit(ORDER * KIND) + F.col("o_orderkey"), root, F.lit(CUSTOMER * KIND) + F.col("o_custkey"))))
    return with_occurrences(elements, links, index_names)


def shred_deep(spark: SparkSession, sf_dir: str, texts: bool = True) -> Collection:
    """One document of depth 10: site > regions > region > nation > customers > customer > orders > order > item > name.

    Without ``texts`` items' names are null, and items are joined with keys alone.
    """
    r = lambda t: read(spark, sf_dir, t)
    rank = lambda by, *order: F.row_number().over(Window.partitionBy(by).orderBy(*order)) - 1
    one = lambda path, tag, text=None: [path.alias("path"), F.lit(tag).alias("tag"), (F.lit(None).cast("string") if text is None else text).alias("text")]
    down = lambda *xs: F.concat(F.col("path"), ints(*xs))
    spark_one = spark.range(1)
    top = [spark_one.select(*one(ints(0), "site")), spark_one.select(*one(ints(0, 0), "regions")), spark_one.select(*one(ints(0, 1), "catalog"))]
    region = r("region").select("r_regionkey", ints(0, 0, F.col("r_regionkey")).alias("path"))
    nation = r("nation").withColumn("k", rank("n_regionkey", "n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", down(F.col("k")).alias("path"))
    cust = r("customer").withColumn("k", rank("c_nationkey", "c_custkey")).join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", down(0, F.col("k")).alias("path"))
    sup = r("supplier").withColumn("k", rank("s_nationkey", "s_suppkey")).join(nation, F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "s_name", down(1, F.col("k")).alias("path"))
    order = r("orders").withColumn("k", rank("o_custkey", "o_orderkey")).join(cust, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", down(0, F.col("k")).alias("path"))
    part = r("part").select("p_partkey", "p_name", "p_brand", ints(0, 1, F.col("p_partkey")).alias("path"))
    item = numbered_items(spark, sf_dir).join(order, F.col("l_orderkey") == F.col("o_orderkey")).select("l_partkey", "l_suppkey", down(F.col("i")).alias("path"))
    part_names = part.select("p_partkey", "p_name") if texts else few(part.select("p_partkey"), part).withColumn("p_name", F.lit(None).cast("string"))
    named = item.join(part_names, F.col("l_partkey") == F.col("p_partkey"))
    part_keys, sup_keys = few(part.select("p_partkey", "path"), part).alias("p"), few(sup.select("s_suppkey", "path"), r("supplier")).alias("s")
    pieces = [*top, region.select(*one(F.col("path"), "region")), nation.select(*one(F.col("path"), "nation")), nation.select(*one(down(0), "customers")), nation.select(*one(down(1), "suppliers")), cust.select(*one(F.col("path"), "customer")), cust.select(*one(down(0), "orders")), sup.select(*one(F.col("path"), "supplier", F.col("s_name"))), order.select(*one(F.col("path"), "order")), item.select(*one(F.col("path"), "item")), named.select(*one(down(0), "name", F.col("p_name"))), part.select(*one(F.col("path"), "part")), part.select(*one(down(0), "name", F.col("p_name"))), part.select(*one(down(1), "brand", F.col("p_brand")))]
    elements = pieces[0]
    for p in pieces[1:]:
        elements = elements.unionByName(p)
    elements = elements.withColumn("doc_id", F.lit(9 * KIND)).select("doc_id", "path", "tag", "text")
    doc = F.lit(9 * KIND)
    to_part = item.alias("i").join(part_keys, F.col("l_partkey") == F.col("p_partkey")).select(doc.alias("src_doc"), F.col("i.path").alias("src_path"), doc.alias("dst_doc"), F.col("p.path").alias("dst_path"))
    to_sup = item.alias("i").join(sup_keys, F.col("l_suppkey") == F.col("s_suppkey")).select(doc.alias("src_doc"), F.col("i.path").alias("src_path"), doc.alias("dst_doc"), F.col("s.path").alias("dst_path"))
    return with_occurrences(elements, to_part.unionByName(to_sup))
