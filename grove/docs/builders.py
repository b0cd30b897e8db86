"""Trees made from the given tables: catalog tree, page DOM, word-length tree, reply chain, session tree."""

from __future__ import annotations

import re
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grove.model import ELEMENTS, SEP
from grove.sources.elements import Packed, pack, stored

# fixed values: elements of HTML without content, and with raw text
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
RAW = frozenset(("script", "style"))


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def catalog_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows for label_hierarchy: site > region > nation > supplier, customer > order > item > part.

    Sibling numbers come from keys alone: fixed places for fields, the key behind them for records, so
    no window over all siblings is needed; items of an order are ranked by their whole row.
    """
    region, nation = load(spark, sf_dir, "region"), load(spark, sf_dir, "nation")
    supplier, customer = load(spark, sf_dir, "supplier"), load(spark, sf_dir, "customer")
    orders, item, part = load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "part")
    place = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")
    item = item.withColumn("rn", F.row_number().over(place))
    L = lambda v: F.lit(v).cast("long")

    def rows(df, ord_, tags, key, fields):
        """The record's own row and one row for each field (place, name, value, condition)."""
        own = F.struct(F.array(*ord_).alias("ord"), F.array(*map(F.lit, tags)).alias("tags"), key.alias("node_key"), F.lit(None).cast("string").alias("value"), F.lit(True).alias("ok"))
        more = [F.struct(F.array(*ord_, L(p)).alias("ord"), F.array(*map(F.lit, [*tags, n])).alias("tags"), F.concat(key, F.lit(f".{n}")).alias("node_key"), v.cast("string").alias("value"), F.coalesce(ok, F.lit(False)).alias("ok")) for p, n, v, ok in fields]
        return df.select(F.explode(F.array(own, *more)).alias("x")).where("x.ok").select(L(0).alias("doc_id"), "x.ord", "x.tags", "x.node_key", "x.value")

    yes = F.lit(True)
    key = lambda letter, *c: F.concat_ws(":", F.lit(letter), *[F.col(x).cast("string") for x in c])
    r = [L(0), F.col("r_regionkey").cast("long")]
    n = [L(0), F.col("n_regionkey").cast("long"), F.col("n_nationkey").cast("long") + 1]
    c = [*n, L(2), F.col("c_custkey")]
    # record ordinals: (kind, key) as one number keeps suppliers before customers
    big = 1 << 40
    s_ord = [*n, L(big) + F.col("s_suppkey")]
    c_ord = [*n, L(2 * big) + F.col("c_custkey")]
    o_ord = [*c_ord, L(big) + F.col("o_orderkey")]
    i_ord = [*o_ord, L(big) + F.col("rn")]
    site = spark.range(1).select(L(0).alias("doc_id"), F.array(L(0)).alias("ord"), F.array(F.lit("site")).alias("tags"), F.lit("site").alias("node_key"), F.lit(None).cast("string").alias("value"))
    nat = nation.select("n_nationkey", "n_regionkey", "n_name")
    cust = customer.join(F.broadcast(nat), F.col("c_nationkey") == F.col("n_nationkey"))
    ords = orders.join(cust.select("c_custkey", "n_regionkey", "n_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    items = item.join(ords.select("o_orderkey", "c_custkey", "n_regionkey", "n_nationkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(part, F.col("l_partkey") == F.col("p_partkey"))
    t = ["site", "region", "nation"]
    del c
    out = [
        site,
        rows(region, r, t[:2], key("r", "r_regionkey"), [(0, "name", F.col("r_name"), yes)]),
        rows(nat, n, t, key("n", "n_nationkey"), [(0, "name", F.col("n_name"), yes)]),
        rows(supplier.join(F.broadcast(nat), F.col("s_nationkey") == F.col("n_nationkey")), s_ord, [*t, "supplier"], key("s", "s_suppkey"), [(0, "name", F.col("s_name"), yes), (1, "balance", F.col("s_acctbal"), yes)]),
        rows(cust, c_ord, [*t, "customer"], key("c", "c_custkey"), [(0, "name", F.col("c_name"), yes), (1, "segment", F.col("c_mktsegment"), yes), (2, "balance", F.col("c_acctbal"), yes), (3, "note", F.col("c_acctbal"), F.col("c_acctbal") < 0)]),
        rows(ords, o_ord, [*t, "customer", "order"], key("o", "o_orderkey"), [(0, "status", F.col("o_orderstatus"), yes), (1, "date", F.col("o_orderdate"), yes), (2, "note", F.col("o_orderpriority"), F.col("o_orderpriority").rlike("^[12]"))]),
        rows(items, i_ord, [*t, "customer", "order", "item"], key("l", "o_orderkey", "rn"), [(0, "quantity", F.col("l_quantity"), yes), (1, "date", F.col("l_shipdate"), yes), (2, "note", F.col("l_returnflag"), F.col("l_returnflag") == "R")]),
        rows(items, [*i_ord, L(3)], [*t, "customer", "order", "item", "part"], key("p", "o_orderkey", "rn"), [(0, "name", F.col("p_name"), yes), (1, "brand", F.col("p_brand"), yes), (2, "promo", F.col("p_type"), F.col("p_type") == "PROMO")]),
    ]
    df = out[0]
    for x in out[1:]:
        df = df.union(x)
    return df


def _before(df: DataFrame, keys: list[str], size: str) -> DataFrame:
    """Adds ``before``: the sum of ``size`` over all rows that come earlier by the keys. Ranges of rows are summed apart and their sums carried on, so no task sees all rows."""
    parts = stored(df.repartitionByRange(*keys).withColumn("part", F.spark_partition_id()), "ranges")
    ahead = Window.partitionBy(F.lit(0)).orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # over one row a range
    sums = parts.groupBy("part").agg(F.sum(size).alias("s")).select("part", F.coalesce(F.sum("s").over(ahead), F.lit(0)).alias("base"))
    inside = Window.partitionBy("part").orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)
    own = parts.withColumn("own", F.coalesce(F.sum(size).over(inside), F.lit(0)))
    return own.join(F.broadcast(sums), "part").withColumn("before", F.col("base") + F.col("own")).drop("part", "own", "base")


# ticks of an element with all that its fields can take; an optional field that is absent leaves its tick unused
ITEM_TICKS, ORDER_TICKS, CUSTOMER_TICKS, SUPPLIER_TICKS, NATION_TICKS = 10, 5, 6, 4, 3


def catalog_records(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    """The records of the catalog tree with their labels, one stored row for each region, nation, supplier, customer and order; an order holds its items in their order.

    Sizes are sums over keys (an order is its own ticks and ITEM_TICKS for each item, a customer the sum of its orders, and so on) and starts are sums
    over what comes before, so fields are never sorted or shuffled: catalog_elements makes them from their record when they are read.
    """
    region, nation = load(spark, sf_dir, "region"), load(spark, sf_dir, "nation")
    supplier, customer = load(spark, sf_dir, "supplier"), load(spark, sf_dir, "customer")
    orders, item = load(spark, sf_dir, "orders"), load(spark, sf_dir, "lineitem")
    nat = F.broadcast(nation.select("n_regionkey", "n_nationkey", "n_name"))
    long = lambda c: F.coalesce(c, F.lit(0)).cast("long")
    so_far = lambda w: w.rowsBetween(Window.unboundedPreceding, -1)
    counts = item.groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(F.count("*").alias("items"))
    sized = stored(orders.select("o_orderkey", "o_custkey", "o_orderstatus", "o_orderdate", "o_orderpriority").join(counts, "o_orderkey", "left").withColumn("ticks", ORDER_TICKS + ITEM_TICKS * long(F.col("items"))), "sized")
    spans = sized.groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.sum("ticks").alias("below"))
    cust = customer.join(nat, F.col("c_nationkey") == F.col("n_nationkey")).join(spans, "c_custkey", "left").withColumn("ticks", CUSTOMER_TICKS + long(F.col("below")))
    cust = _before(cust.select("n_regionkey", "n_nationkey", "c_custkey", "c_name", "c_mktsegment", "c_acctbal", "ticks"), ["n_regionkey", "n_nationkey", "c_custkey"], "ticks")
    cust = stored(cust, "customers")
    supp = supplier.join(nat, F.col("s_nationkey") == F.col("n_nationkey"))
    # regions and nations: tables of a few rows, whatever the input
    wide = nation.join(supp.groupBy("n_nationkey").agg(F.count("*").alias("suppliers")), "n_nationkey", "left").join(cust.groupBy("n_nationkey").agg(F.sum("ticks").alias("below"), F.min("before").alias("first")), "n_nationkey", "left")
    wide = wide.withColumn("suppliers", long(F.col("suppliers"))).withColumn("ticks", NATION_TICKS + SUPPLIER_TICKS * F.col("suppliers") + long(F.col("below")))
    wide = wide.withColumn("ahead", long(F.sum("ticks").over(so_far(Window.partitionBy("n_regionkey").orderBy("n_nationkey")))))
    top = region.join(wide.groupBy(F.col("n_regionkey").alias("r_regionkey")).agg(F.sum("ticks").alias("below")), "r_regionkey", "left").withColumn("ticks", NATION_TICKS + long(F.col("below")))
    top = top.withColumn("start_pos", 2 + long(F.sum("ticks").over(so_far(Window.partitionBy(F.lit(0)).orderBy("r_regionkey")))))
    regions = stored(top.select("r_regionkey", "r_name", "start_pos", (F.col("start_pos") + F.col("ticks") - 1).alias("end_pos")), "regions")
    nations = wide.join(F.broadcast(regions.select(F.col("r_regionkey").alias("n_regionkey"), F.col("start_pos").alias("r_start"))), "n_regionkey").withColumn("start_pos", F.col("r_start") + 2 + F.col("ahead"))
    nations = stored(nations.select("n_nationkey", "n_name", "r_start", "start_pos", (F.col("start_pos") + F.col("ticks") - 1).alias("end_pos"), "suppliers", "first"), "nations")
    up = F.broadcast(nations.select("n_nationkey", "r_start", F.col("start_pos").alias("n_start"), "suppliers", "first"))
    place = F.row_number().over(Window.partitionBy("n_nationkey").orderBy("s_suppkey")) - 1
    supp = supp.join(up, "n_nationkey").withColumn("start_pos", F.col("n_start") + 2 + SUPPLIER_TICKS * place)
    supp = supp.select("s_suppkey", "s_name", "s_acctbal", "r_start", "n_start", "start_pos", (F.col("start_pos") + SUPPLIER_TICKS - 1).alias("end_pos"))
    cust = cust.join(up, "n_nationkey").withColumn("start_pos", F.col("n_start") + 2 + SUPPLIER_TICKS * F.col("suppliers") + F.col("before") - F.col("first"))
    cust = stored(cust.select("c_custkey", "c_name", "c_mktsegment", "c_acctbal", "r_start", "n_start", "start_pos", (F.col("start_pos") + F.col("ticks") - 1).alias("end_pos")), "customers")
    ords = sized.withColumn("ahead", long(F.sum("ticks").over(so_far(Window.partitionBy("o_custkey").orderBy("o_orderkey")))))
    ords = ords.join(cust.select(F.col("c_custkey").alias("o_custkey"), "r_start", "n_start", F.col("start_pos").alias("c_start")), "o_custkey").withColumn("start_pos", F.col("c_start") + 5 + F.col("ahead"))
    ords = ords.select("o_orderkey", "o_orderstatus", "o_orderdate", "o_orderpriority", "r_start", "n_start", "c_start", "start_pos", (F.col("start_pos") + F.col("ticks") - 1).alias("end_pos"))
    # items are ranked by their whole row, and keep what elements are made of
    whole = F.sort_array(F.collect_list(F.struct("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_quantity", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")))
    kept = F.transform("whole", lambda x: F.struct(*[x[c].alias(c) for c in ("l_partkey", "l_quantity", "l_shipdate", "l_returnflag")]))
    items = item.repartition("l_orderkey").groupBy(F.col("l_orderkey").alias("o_orderkey")).agg(whole.alias("whole")).select("o_orderkey", kept.alias("items"))
    ords = stored(ords.join(items, "o_orderkey", "left"), "orders")
    return {"region": regions, "nation": nations, "supplier": stored(supp, "suppliers"), "customer": cust, "order": ords, "part": load(spark, sf_dir, "part").select("p_partkey", "p_name", "p_brand", "p_type")}


def catalog_elements(records: dict[str, DataFrame], values: bool = True) -> DataFrame:
    """ELEMENTS from catalog_records: one scan of its record's table for each tag, so a filter on tags leaves the others unread. Without values, value is null and parts are joined for ``promo`` alone."""
    line = ["site", "region", "nation", "customer", "order", "item", "part"]
    starts = {"region": "r_start", "nation": "n_start", "customer": "c_start", "order": "o_start", "item": "i_start"}
    yes, none = F.lit(True), F.lit(None).cast("string")
    site = F.lit(1).cast("long")
    key = lambda letter, *c: F.concat_ws(":", F.lit(letter), *[F.col(x).cast("string") for x in c])
    has = lambda c: F.coalesce(c, F.lit(False))

    def of(df, tags, own, end, fields):
        """The record's element and those of its fields (tick behind its start, name, value, condition)."""
        above = [site, *[F.col(starts[t]) for t in tags[1:-1]]]
        path, anc, up = SEP.join(tags), F.array(*above, F.col("start_pos")), above[-1]
        first = df.select(F.lit(0).cast("long").alias("doc_id"), "start_pos", end.alias("end_pos"), F.lit(len(tags)).alias("level"), F.lit(tags[-1]).alias("tag"), up.alias("parent_start"), F.lit(path).alias("path"), anc.alias("anc"), own.alias("node_key"), none.alias("value"))
        out = [first]
        for tick, name, value, ok in fields:
            at = F.col("start_pos") + tick
            out.append((df if ok is yes else df.where(has(ok))).select(
                F.lit(0).cast("long").alias("doc_id"), at.alias("start_pos"), at.alias("end_pos"), F.lit(len(tags) + 1).alias("level"), F.lit(name).alias("tag"), F.col("start_pos").alias("parent_start"), F.lit(path + SEP + name).alias("path"),
                F.array(*above, F.col("start_pos"), at).alias("anc"), F.concat(own, F.lit(f".{name}")).alias("node_key"), (value.cast("string") if values else none).alias("value")))
        return out

    r = records
    end = F.col("end_pos")
    last = r["region"].agg(F.coalesce(F.max("end_pos") + 1, F.lit(1)).alias("end_pos"))
    root = last.select(F.lit(0).cast("long").alias("doc_id"), site.alias("start_pos"), end, F.lit(1).alias("level"), F.lit("site").alias("tag"), F.lit(None).cast("long").alias("parent_start"), F.lit("site").alias("path"), F.array(site).alias("anc"), F.lit("site").alias("node_key"), none.alias("value"))
    c, o = r["customer"], r["order"]
    i = o.select("o_orderkey", "r_start", "n_start", "c_start", F.col("start_pos").alias("o_start"), F.explode(F.transform("items", lambda x, at: F.struct(at.alias("at"), x.alias("x")))).alias("y")).select("*", F.col("y.at").alias("at"), F.col("y.x").alias("x"))
    i = i.select("o_orderkey", (F.col("at") + 1).alias("rn"), "x.*", "r_start", "n_start", "c_start", "o_start", (F.col("o_start") + 4 + ITEM_TICKS * F.col("at")).alias("start_pos")).withColumn("end_pos", F.col("start_pos") + ITEM_TICKS - 1)
    flag = F.col("o_orderpriority").rlike("^[12]")
    part = i.withColumn("i_start", F.col("start_pos")).withColumn("start_pos", F.col("start_pos") + 4)
    known = part.join(r["part"], F.col("l_partkey") == F.col("p_partkey"), "left") if values else part.withColumn("p_name", none).withColumn("p_brand", none)
    promo = part.join(r["part"].where("p_type = 'PROMO'"), F.col("l_partkey") == F.col("p_partkey"))
    p_end, p_key = F.col("start_pos") + 4, key("p", "o_orderkey", "rn")
    parts = [
        [root],
        of(r["region"], line[:2], key("r", "r_regionkey"), end, [(1, "name", F.col("r_name"), yes)]),
        of(r["nation"], line[:3], key("n", "n_nationkey"), end, [(1, "name", F.col("n_name"), yes)]),
        of(r["supplier"], [*line[:3], "supplier"], key("s", "s_suppkey"), end, [(1, "name", F.col("s_name"), yes), (2, "balance", F.col("s_acctbal"), yes)]),
        of(c, line[:4], key("c", "c_custkey"), end, [(1, "name", F.col("c_name"), yes), (2, "segment", F.col("c_mktsegment"), yes), (3, "balance", F.col("c_acctbal"), yes), (4, "note", F.col("c_acctbal"), F.col("c_acctbal") < 0)]),
        of(o, line[:5], key("o", "o_orderkey"), end, [(1, "status", F.col("o_orderstatus"), yes), (2, "date", F.col("o_orderdate"), yes), (3, "note", F.col("o_orderpriority"), flag)]),
        of(i, line[:6], key("l", "o_orderkey", "rn"), end, [(1, "quantity", F.col("l_quantity"), yes), (2, "date", F.col("l_shipdate"), yes), (3, "note", F.col("l_returnflag"), F.col("l_returnflag") == "R")]),
        of(part, line, p_key, p_end, [])[:1],
        of(known, line, p_key, p_end, [(1, "name", F.col("p_name"), yes), (2, "brand", F.col("p_brand"), yes)])[1:],
        of(promo, line, p_key, p_end, [(3, "promo", F.col("p_type"), yes)])[1:],
    ]
    return reduce(DataFrame.union, [x for xs in parts for x in xs])


def catalog_tree(spark: SparkSession, sf_dir: str, values: bool = True) -> DataFrame:
    """One document of region-labelled elements."""
    return catalog_elements(catalog_records(spark, sf_dir), values)


catalog_tree.records, catalog_tree.elements = catalog_records, catalog_elements


def catalog_by_order(records: dict[str, DataFrame], tags, line_end: int) -> DataFrame:
    """The elements of each order's subtree with these tags, together and in document order, behind those of the line above it (which end
    at ``line_end`` less their level); grp is the start of the order. One scan of the orders, without a shuffle; no values, ancestors and promos."""
    order = "site/region/nation/customer/order"
    item, part = order + "/item", order + "/item/part"

    def row(path, start, end, level, ok=None):
        if path.rsplit(SEP, 1)[-1] not in tags:
            return []
        x = F.struct(start.cast("long").alias("start_pos"), end.cast("long").alias("end_pos"), F.lit(level).alias("level"), F.lit(path.rsplit(SEP, 1)[-1]).alias("tag"), F.lit(path).alias("path"))
        return [x if ok is None else F.when(F.coalesce(ok, F.lit(False)), x)]

    names, s = order.split(SEP), F.col("start_pos")
    head = [x for k, c in enumerate((F.lit(1), F.col("r_start"), F.col("n_start"), F.col("c_start")), 1) for x in row(SEP.join(names[:k]), c, F.lit(line_end - k), k)]
    head += row(order, s, F.col("end_pos"), 5) + row(order + "/status", s + 1, s + 1, 6) + row(order + "/date", s + 2, s + 2, 6) + row(order + "/note", s + 3, s + 3, 6, F.col("o_orderpriority").rlike("^[12]"))

    def below(x, at):
        t = s + 4 + ITEM_TICKS * at
        found = row(item, t, t + ITEM_TICKS - 1, 6) + row(item + "/quantity", t + 1, t + 1, 7) + row(item + "/date", t + 2, t + 2, 7) + row(item + "/note", t + 3, t + 3, 7, x["l_returnflag"] == "R")
        return F.array(*found, *row(part, t + 4, t + 8, 7), *row(part + "/name", t + 5, t + 5, 8), *row(part + "/brand", t + 6, t + 6, 8))

    every = F.array(*head)
    if {"item", "quantity", "date", "note", "part", "name", "brand"} & set(tags):
        every = F.concat(every, F.coalesce(F.flatten(F.transform("items", below)), F.array().cast("array<struct<start_pos:bigint,end_pos:bigint,level:int,tag:string,path:string>>")))
    out = records["order"].select(F.lit(0).cast("long").alias("doc_id"), s.alias("grp"), F.explode(F.filter(every, lambda x: x.isNotNull())).alias("x"))
    return out.select("doc_id", "x.*", "grp", F.lit(None).cast("string").alias("value"))


catalog_tree.dealt = {"order": catalog_by_order}


def _rows_of(opens):
    """Elements of one document from a list of (tag, parent index, key, value) in document order."""
    kids = [0] * len(opens)
    for _, p, _, _ in opens:
        if p >= 0:
            kids[p] += 1
    start, end, anc, path = [0] * len(opens), [0] * len(opens), [()] * len(opens), [""] * len(opens)
    clock, stack = 0, []
    for i, (tag, p, _, _) in enumerate(opens):
        while stack and stack[-1] != p:
            j = stack.pop()
            if kids[j]:
                clock += 1
                end[j] = clock
        clock += 1
        start[i] = end[i] = clock
        anc[i] = (*anc[p], clock) if p >= 0 else (clock,)
        path[i] = f"{path[p]}{SEP}{tag}" if p >= 0 else tag
        stack.append(i)
    while stack:
        j = stack.pop()
        if kids[j]:
            clock += 1
            end[j] = clock
    return [(start[i], end[i], len(anc[i]), t, start[p] if p >= 0 else None, path[i], list(anc[i]), k, v) for i, (t, p, k, v) in enumerate(opens)]


_SCHEMA = pa.schema([("doc_id", pa.int64()), ("start_pos", pa.int64()), ("end_pos", pa.int64()), ("level", pa.int32()), ("tag", pa.string()), ("parent_start", pa.int64()), ("path", pa.string()),
                     ("anc", pa.list_(pa.int64())), ("node_key", pa.string()), ("value", pa.string())])


def _trees(df: DataFrame, opens_of) -> DataFrame:
    """Labels every row (doc_id, text) as a document of its own, or several; batch by batch, no shuffle."""
    def run(batches):
        for b in batches:
            for doc, rows in ((doc if number is None else (doc or 0) * MOST_SEGMENTS + number, _rows_of(opens)) for doc, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True) for number, opens in opens_of(text)):
                cols = list(zip(*rows, strict=True)) if rows else [[]] * 9
                yield pa.RecordBatch.from_arrays([pa.array([doc] * len(rows), pa.int64()), *(pa.array(list(c), f.type) for c, f in zip(cols, list(_SCHEMA)[1:], strict=True))], schema=_SCHEMA)

    return df.mapInArrow(run, ELEMENTS)


_MARK = re.compile(r"<!--.*?-->|<!--.*\Z|<!\w[^>]*>|<(/?)([A-Za-z][\w:-]*)((?:[^<>\"']|\"[^\"]*\"|'[^']*')*)(/?)>", re.S)
_ATTR = re.compile(r"([\w:-]+)(?:\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?")


def html_events(html: str):
    """Elements of a page in document order as (tag, parent index, key, value), by a tolerant rule."""
    opens, stack, at = [], [], 0
    html = html or ""
    while m := _MARK.search(html, at):
        at = m.end()
        name = (m[2] or "").lower()
        if not name:
            continue
        if m[1]:
            if any(opens[i][0] == name for i in stack):
                while opens[stack.pop()][0] != name:
                    pass
            continue
        me = len(opens)
        opens.append((name, stack[-1] if stack else -1, f"{name}{me}", None))
        body, closed = m[3] or "", bool(m[4])
        if body.rstrip().endswith("/"):
            body, closed = body.rstrip()[:-1], True
        for a in _ATTR.finditer(body):
            opens.append((f"@{a[1].lower()}", me, f"@{len(opens)}", a[2] if a[2] is not None else a[3] if a[3] is not None else a[4]))
        if name in VOID or closed:
            continue
        if name in RAW:
            end = re.compile(rf"</{name}\s*>", re.I).search(html, at)
            at = end.end() if end else len(html)
            continue
        stack.append(me)
    return opens


def page_dom(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _trees(load(spark, sf_dir, "pages").select(F.col("page_id").alias("doc_id"), "html"), lambda html: [(None, html_events(html))])


SEGMENT_WORDS, MOST_SEGMENTS = 64, 1 << 20


def word_events(words: list[str], first: int = 0):
    """Elements of one tree of words; their keys count from ``first``."""
    opens, stack = [("doc", -1, "doc", None)], []
    for i, w in enumerate(words):
        while stack and stack[-1][0] > len(w):
            stack.pop()
        opens.append((f"w{min(len(w), 12)}", stack[-1][1] if stack else 0, f"w:{first + i}", w))
        stack.append((len(w), i + 1))
    return opens


def word_segments(size: int | None):
    def run(text):
        words = [w for w in re.split(r"[ \t\n\r\f\v]+", text or "") if w]
        if size is None:
            return [(None, word_events(words))]
        return [(k // size, word_events(words[k : k + size], k)) for k in range(0, max(1, len(words)), size)]

    return run


def word_trees(spark: SparkSession, sf_dir: str, size: int | None = SEGMENT_WORDS) -> DataFrame:
    """Parent of a word: the nearest earlier word that is not longer; tag: its length.

    A text is cut in segments of ``size`` words, each a document with number doc_id * MOST_SEGMENTS + segment, so all words
    are read and depth is bounded; with None a text is one document.
    """
    return _trees(load(spark, sf_dir, "documents").select("doc_id", "text"), word_segments(size))


def whole_word_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each text as one tree."""
    return word_trees(spark, sf_dir, None)


LONG_WORD = 24  # longer words are few and are placed one by one


def _word_spans(text: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(row, length in code points) of all words of a column of texts."""
    text = text.cast(pa.large_string())
    buffers, first = text.buffers(), text.offset
    offsets = np.frombuffer(buffers[1], np.int64, len(text) + 1, first * 8)
    raw = np.frombuffer(buffers[2], np.uint8, int(offsets[-1])) if buffers[2] is not None and offsets[-1] else np.zeros(0, np.uint8)
    lo, raw = int(offsets[0]), raw[offsets[0] :]
    word = ~((raw == 32) | ((raw >= 9) & (raw <= 13)))
    new = word.copy()
    new[1:] &= ~word[:-1]
    cuts = offsets[:-1] - lo
    cuts = cuts[cuts < len(raw)]
    new[cuts] = word[cuts]  # a text ends a word as a space does
    starts = np.flatnonzero(new)
    points = np.append(0, np.cumsum(word & ((raw & 0xC0) != 0x80)))
    at = np.append(points[starts], points[-1])
    return np.searchsorted(offsets[1:] - lo, starts, "right"), np.diff(at)


def _nearest(size: np.ndarray, base: np.ndarray, stop: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each word of trees [base, stop): the nearest earlier word that is not longer (base - 1 if none), and the next that is shorter (stop if none)."""
    n = len(size)
    row = np.arange(n)
    up, after = np.empty(n, np.int64), np.empty(n, np.int64)
    for v in np.unique(size[size <= LONG_WORD]):
        mine = np.flatnonzero(size == v)
        last = np.maximum.accumulate(np.where(size <= v, row, -1))
        up[mine] = np.where(mine > 0, last[mine - 1], -1)
        nxt = np.minimum.accumulate(np.where(size < v, row, n)[::-1])[::-1]
        after[mine] = nxt[mine]
    far = np.flatnonzero(size > LONG_WORD).tolist()
    for i in far:
        p = i - 1
        while p >= base[i] and size[p] > size[i]:
            p = int(up[p])
        up[i] = p
    for i in reversed(far):
        j = i + 1
        while j < stop[i] and size[j] >= size[i]:
            j = int(after[j])
        after[i] = j
    return np.maximum(up, base - 1), np.minimum(after, stop)


def _word_marks(b, size: int | None) -> tuple:
    """The trees of words of rows (doc_id, text). By tree: its row, its place in the row's text, its first word, how many it has, and its document's number; by word: its
    length, its place in the text, its tree, the tree's first word, the word above it (less than that if none), start, end and depth; and how many of the words before are inner."""
    row, length = _word_spans(b.column(1))
    n = len(row)
    words = np.bincount(row, minlength=b.num_rows)
    head = np.cumsum(words) - words
    inside = np.arange(n) - head[row]
    step = size or max(1, int(words.max(initial=1)))
    trees = np.maximum(1, -(-words // step))  # a text without words is a root alone
    tree_row = np.repeat(np.arange(b.num_rows), trees)
    part = np.arange(len(tree_row)) - np.repeat(np.cumsum(trees) - trees, trees)
    begin = head[tree_row] + part * step
    count = np.clip(words[tree_row] - part * step, 0, step)
    tree = np.repeat(np.arange(len(tree_row)), count)
    base, stop = begin[tree], (begin + count)[tree]
    up, after = _nearest(length, base, stop)
    # the ends of spans by place, counted within their tree: those at the end of a tree belong to no later word of it
    ended = np.cumsum(np.bincount(after[after < stop], minlength=n + 1)) if n else np.zeros(1, np.int64)
    ended_before = np.append(0, ended)
    depth = inside % step - (ended[:n] - ended_before[base])
    inner = np.append(0, np.cumsum(after > np.arange(n) + 1))
    k = np.arange(n) - base
    start = k + 2 + inner[:-1] - inner[base] - depth
    end = np.where(after > np.arange(n) + 1, 1 + (after - base) + inner[after] - inner[base] - depth, start)
    docs = b.column(0).fill_null(0).to_numpy()
    number = docs if size is None else docs[tree_row] * MOST_SEGMENTS + part
    return tree_row, part, begin, count, number, length, inside, tree, base, up, start, end, depth, inner


def _on_lines(twig, kind, base, up, depth) -> np.ndarray:
    """Whether each word has the words of the twig's line to its tag above it. kind: its length as in its tag."""
    order = np.argsort(depth, kind="stable")
    deep = np.split(order, np.flatnonzero(np.diff(depth[order])) + 1)
    inner = up >= base
    over = np.where(inner, up, 0)
    good = {twig.root.tag: kind == int(twig.root.tag[1:])}
    for p, c, axis in twig.edges():
        above = good[p][over] & inner
        if axis == "ad":
            for rows in deep[1:]:
                above[rows] |= above[over[rows]] & inner[rows]
        good[c] = (kind == int(c[1:])) & above
    return np.logical_or.reduce(list(good.values()))


def word_records(df: DataFrame, size: int, tags, twigs=()) -> DataFrame:
    """One row for each tree of words of rows (doc_id, text): els, its elements with these tags as word_trees labels them, as Packed holds them; the root is none of them.

    For each twig, line0, line1, ...: its elements that have the twig's line to their tag above them, with paths and ancestors. They have all its matches and useful prefix
    paths. Where a tree has no such element for a leaf, those of the twig's root are left out: nothing there is in a match, and no stream is above the root's.
    """
    names = pa.array([f"w{k}" for k in range(13)])
    kinds = "array<struct<start_pos: long, end_pos: long, level: int, tag: string, path: string, anc: array<long>>>"
    place = np.array([tags.index(f"w{k}") if f"w{k}" in tags else -1 for k in range(13)])

    def lines(w, kind, twig):
        _, _, _, _, number, _, _, tree, base, up, start, end, depth, _ = w
        keep = _on_lines(twig, kind, base, up, depth)
        whole = np.ones(len(number), bool)
        for leaf in twig.leaves():
            whole &= np.bincount(tree[keep & (kind == int(leaf.tag[1:]))], minlength=len(number)) > 0
        mine = np.flatnonzero(keep & (whole[tree] | (kind != int(twig.root.tag[1:]))))
        size_of = depth[mine] + 2
        ends = np.cumsum(size_of)
        anc, line = np.ones(int(ends[-1]) if len(ends) else 0, np.int64), np.zeros((len(mine), int(size_of.max(initial=1))), np.uint8)
        at, rows, k = mine, np.arange(len(mine)), 0
        while len(rows):
            anc[ends[rows] - 1 - k] = start[at]
            line[rows, size_of[rows] - 1 - k] = kind[at]
            left = up[at] >= base[at]
            at, rows, k = up[at[left]], rows[left], k + 1
        found, which = np.unique(line.view(np.dtype((np.void, line.shape[1]))).ravel(), return_inverse=True)
        paths = pa.array([SEP.join(["doc", *(f"w{x}" for x in v.tobytes() if x)]) for v in found], pa.string())
        cols = {"start_pos": pa.array(start[mine]), "end_pos": pa.array(end[mine]), "level": pa.array((depth[mine] + 2).astype(np.int32)), "tag": names.take(pa.array(kind[mine])), "path": paths.take(pa.array(which)),
                "anc": pa.ListArray.from_arrays(pa.array(np.append(0, ends), pa.int32()), pa.array(anc))}
        held = np.bincount(tree[mine], minlength=len(number))
        return pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(held)), pa.int32()), pa.StructArray.from_arrays(list(cols.values()), list(cols)))

    def label(b):
        w = _word_marks(b, size)
        _, _, _, _, number, length, _, tree, _, _, start, end, depth, _ = w
        kind = np.minimum(length, 12)
        mine = np.flatnonzero(place[kind] >= 0)
        els = pack(tree[mine], len(number), start[mine], end[mine], depth[mine] + 2, place[kind[mine]])
        return pa.RecordBatch.from_arrays([pa.array(number), els, *(lines(w, kind, t) for t in twigs)], ["doc_id", "els", *(f"line{k}" for k in range(len(twigs)))])

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 2000):
                yield label(b.slice(lo, 2000))

    return df.mapInArrow(run, "doc_id long, els binary" + "".join(f", line{k} {kinds}" for k in range(len(twigs))))


def lined_elements(records: DataFrame, k: int) -> DataFrame:
    """ELEMENTS, without keys and values, from the k-th twig's lines in word_records; those of a document come together and in order."""
    none = F.lit(None).cast("string")
    rows = records.select("doc_id", f"line{k}").where(F.size(f"line{k}") > 0).select("doc_id", F.inline(f"line{k}"))
    return rows.select("doc_id", "start_pos", "end_pos", "level", "tag", F.get("anc", F.col("level") - 2).alias("parent_start"), "path", "anc", none.alias("node_key"), none.alias("value"))


def held_words(spark: SparkSession, sf_dir: str, twigs) -> tuple[Packed, list[DataFrame]]:
    """The word trees' elements with the twigs' tags, and those on each twig's lines, from one stored row for each tree: texts are labelled once."""
    tags = sorted({t for q in twigs for t in q.tags})
    records = stored(word_records(load(spark, sf_dir, "documents").select(F.col("doc_id").cast("long"), "text"), SEGMENT_WORDS, tags, twigs), "word-records")
    return Packed(records.select("doc_id", "els"), tags), [lined_elements(records, k) for k in range(len(twigs))]


def word_labels(df: DataFrame, size: int | None, tags, matched=None) -> DataFrame:
    """The elements with these tags of the trees of words, as word_trees labels them, of rows (doc_id, text); paths, ancestors and values are null.

    Whole columns of texts are labelled as arrays: a word is an ancestor of those up to the next shorter one, so its depth is the number of
    words before it less those that have ended, and a tick count needs no more than that. A document's elements come together and in order.
    matched: called with (tree, start, end, level, place of the tag among ``tags``) of elements in order, it marks those to look for; trees without any are left out.
    """
    wanted = [t in tags for t in ("doc", *(f"w{k}" for k in range(1, 13)))]
    names = pa.array(["doc", *(f"w{k}" for k in range(1, 13))])
    place_of = np.array([tags.index(t) if t in tags else -1 for t in names.to_pylist()])
    schema = pa.schema([("doc_id", pa.int64()), ("start_pos", pa.int64()), ("end_pos", pa.int64()), ("level", pa.int32()), ("tag", pa.string()), ("parent_start", pa.int64()), ("place", pa.int64())])

    def label(b):
        w = _word_marks(b, size)
        tree_row, part, begin, count, number, length, inside, tree, base, up, start, end, depth, inner = w
        n = len(length)
        # roots stand before the words of their tree
        keep = np.array(wanted)[np.minimum(length, 12)]
        mine = np.flatnonzero(keep)
        cols = [number[tree[mine]], start[mine], end[mine], depth[mine] + 2, np.minimum(length[mine], 12), np.where(up[mine] >= base[mine], start[np.maximum(up[mine], 0)], 1), inside[mine]]
        missing = np.zeros(len(mine), bool)
        if wanted[0]:
            ends = np.where(count > 0, 2 + count + inner[begin + count] - inner[np.minimum(begin, n)], 1)
            at = np.searchsorted(tree[mine], np.arange(len(tree_row)))
            root = [number, np.ones(len(tree_row), np.int64), ends, np.ones(len(tree_row), np.int64), np.zeros(len(tree_row), np.int64), np.zeros(len(tree_row), np.int64), np.full(len(tree_row), -1)]
            cols = [np.insert(c, at, r) for c, r in zip(cols, root, strict=True)]
            missing = np.insert(missing, at, True)
        tree_of = tree[mine]
        if wanted[0]:
            tree_of = np.insert(tree_of, at, np.arange(len(tree_row)))
        if matched is not None and len(tree_of):
            have = np.zeros(len(tree_row), bool)
            have[tree_of[matched(tree_of, *cols[1:4], place_of[cols[4]])]] = True
            left = have[tree_of]
            tree_of, missing, cols = tree_of[left], missing[left], [c[left] for c in cols]
        whose = tree_row[tree_of]
        lost = b.column(0).is_null().to_numpy(zero_copy_only=False)[whose] & (size is None)  # segments of a text without number count from 0
        ids = pa.array(cols[0], mask=lost)
        return pa.RecordBatch.from_arrays([ids, pa.array(cols[1]), pa.array(cols[2]), pa.array(cols[3].astype(np.int32)), names.take(pa.array(cols[4])), pa.array(cols[5], mask=missing), pa.array(cols[6])], schema=schema)

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 2000):
                out = label(b.slice(lo, 2000))
                for k in range(0, out.num_rows, 1 << 16):
                    yield out.slice(k, 1 << 16)

    out = df.mapInArrow(run, "doc_id long, start_pos long, end_pos long, level int, tag string, parent_start long, place long")
    none = F.lit(None)
    return out.select("doc_id", "start_pos", "end_pos", "level", "tag", "parent_start", none.cast("string").alias("path"), none.cast("array<bigint>").alias("anc"),
                      F.when(F.col("place") < 0, "doc").otherwise(F.concat(F.lit("w:"), F.col("place").cast("string"))).alias("node_key"), none.cast("string").alias("value"))


word_trees.light = lambda spark, sf_dir, tags, matched=None: word_labels(load(spark, sf_dir, "documents").select(F.col("doc_id").cast("long"), "text"), SEGMENT_WORDS, tags, matched)
word_trees.held = held_words
whole_word_trees.light = lambda spark, sf_dir, tags, matched=None: word_labels(load(spark, sf_dir, "documents").select(F.col("doc_id").cast("long"), "text"), None, tags, matched)


def reply_chains(spark: SparkSession, sf_dir: str) -> DataFrame:
    """conv > turn 0 > turn 1 > ...: the tags are the roles; set-oriented, as levels are turn numbers."""
    turns = load(spark, sf_dir, "conversations")
    w = Window.partitionBy("conv_id").orderBy("turn")
    t = turns.withColumn("k", F.row_number().over(w)).withColumn("n", F.count("*").over(Window.partitionBy("conv_id")))
    t = t.withColumn("roles", F.collect_list("role").over(w.rowsBetween(Window.unboundedPreceding, 0)))
    # start of turn k is k + 1; the last turn is a leaf, all others and the root close after it
    body = t.select(F.col("conv_id").alias("doc_id"), (F.col("k") + 1).cast("long").alias("start_pos"), F.when(F.col("k") == F.col("n"), F.col("k") + 1).otherwise(2 * F.col("n") + 1 - F.col("k")).cast("long").alias("end_pos"),
                    (F.col("k") + 1).alias("level"), F.col("role").alias("tag"), F.col("k").cast("long").alias("parent_start"), F.concat(F.lit("conv/"), F.array_join("roles", SEP)).alias("path"),
                    F.sequence(F.lit(1).cast("long"), (F.col("k") + 1).cast("long")).alias("anc"), F.concat(F.lit("t:"), F.col("turn")).alias("node_key"), F.col("text").alias("value"))
    root = turns.groupBy("conv_id").agg(F.count("*").alias("n")).select(F.col("conv_id").alias("doc_id"), F.lit(1).cast("long"), (2 * F.col("n") + 1).cast("long"), F.lit(1), F.lit("conv"), F.lit(None).cast("long"), F.lit("conv"),
                                                                        F.array(F.lit(1).cast("long")), F.lit("conv"), F.lit(None).cast("string"))
    return body.union(root)


def session_trees(spark: SparkSession, sf_dir: str, gap: str = "30 minutes") -> DataFrame:
    """user > session (a gap of more than ``gap`` begins one) > event, by its type > k, the JSON value.

    Set-oriented: before event e of session s (both from 0) stand the root, s + 1 openings and s closings of sessions, and three ticks an event.
    """
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = load(spark, sf_dir, "events").withColumn("fresh", F.when(F.col("ts") - F.lag("ts").over(w) <= F.expr(f"interval {gap}"), 0).otherwise(1))
    e = e.withColumn("s", F.sum("fresh").over(w) - 1).withColumn("e", (F.row_number().over(w) - 1).cast("long"))
    root, string = F.lit(1).cast("long"), F.lit(None).cast("string")
    kind = F.col("event_type")
    at = 2 * F.col("s") + 3 * F.col("e") + 3
    first = e.groupBy("user_id", "s").agg(F.min("e").alias("first"), F.count("*").alias("n"))
    first = first.withColumn("open", 2 * F.col("s") + 3 * F.col("first") + 2)
    ev = e.join(first.select("user_id", "s", "open"), ["user_id", "s"])

    def rows(df, start, end, level, tag, up, path, anc, key, value):
        return df.select(F.col("user_id").cast("long").alias("doc_id"), start.cast("long").alias("start_pos"), end.cast("long").alias("end_pos"), F.lit(level).alias("level"), tag.alias("tag"), up.cast("long").alias("parent_start"),
                         path.alias("path"), F.array(*[a.cast("long") for a in anc]).alias("anc"), key.alias("node_key"), value.alias("value"))

    users = e.groupBy("user_id").agg(F.max("s").alias("s"), F.count("*").alias("n"))
    none = F.lit(None).cast("long")
    key = lambda letter, c: F.concat(F.lit(letter), F.col(c).cast("string"))
    parts = [
        rows(users, root, 2 * (F.col("s") + 1) + 3 * F.col("n") + 2, 1, F.lit("user"), none, F.lit("user"), [root], key("u:", "user_id"), string),
        rows(first, F.col("open"), F.col("open") + 3 * F.col("n") + 1, 2, F.lit("session"), root, F.lit("user/session"), [root, F.col("open")], key("s:", "s"), string),
        rows(ev, at, at + 2, 3, kind, F.col("open"), F.concat(F.lit("user/session/"), kind), [root, F.col("open"), at], key("e:", "event_id"), string),
        rows(ev, at + 1, at + 1, 4, F.lit("k"), at, F.concat(F.lit("user/session/"), kind, F.lit("/k")), [root, F.col("open"), at, at + 1], key("k:", "event_id"), F.get_json_object("props", "$.k")),
    ]
    return parts[0].union(parts[1]).union(parts[2]).union(parts[3])
