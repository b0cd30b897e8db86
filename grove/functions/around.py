"""Operators around the twig methods on element tables: sources, structural joins, aggregates, windows, user functions."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from grove.docs.builders import catalog_tree, html_events, load, page_dom, reply_chains, session_trees
from grove.docs.label import edge_holds, is_descendant
from grove.model import Scheme, parse_twig
from grove.operators import setjoin, structural
from grove.plans.schemes import assign_streams, build_catalog, prune_relational
from grove.sources.elements import document, read_elements, scan_useful, shared_dir, stored, write_elements
from grove.sources.reader import register as register_source

QUERIES: dict = {}
ORACLES: dict[str, str] = {}

_TURNS = "(SELECT *, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS k FROM conversations)"
_NOTED = "CASE WHEN o_orderpriority[1] IN ('1', '2') THEN 1 ELSE 0 END"


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return add


def fresh(spark: SparkSession, tag: str) -> str:
    return f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


def chains(s: SparkSession, d: str) -> DataFrame:
    return document(s, d, reply_chains)


# sources and sinks


@query(f"SELECT role AS tag, count(*) AS n, sum(k + 1)::BIGINT AS levels FROM {_TURNS} GROUP BY 1 UNION ALL SELECT 'conv', count(DISTINCT conv_id), count(DISTINCT conv_id) FROM conversations")
def roundtrip_elements(s, d):
    path = fresh(s, "roundtrip")
    write_elements(reply_chains(s, d), path)
    return read_elements(s, path).groupBy("tag").agg(F.count("*").alias("n"), F.sum("level").alias("levels"))


@query(f"SELECT 'order' AS tag, count(*) AS n FROM orders UNION ALL SELECT 'note', sum({_NOTED})::BIGINT FROM orders UNION ALL SELECT 'item', count(*) FROM lineitem UNION ALL SELECT 'part', count(*) FROM lineitem")
def scan_useful_streams(s, d):
    elements, twig = document(s, d, catalog_tree, values=False), parse_twig("//order[note]/item/part")
    catalog = stored(build_catalog(assign_streams(elements.where(F.col("tag").isin(twig.tags)), Scheme.PREFIX_PATH)), "catalog")  # read by each edge of the twig
    useful = stored(prune_relational(catalog, twig), "useful")
    return scan_useful(elements, useful, twig).groupBy("tag").agg(F.count("*").alias("n"))


@query("SELECT role AS tag, count(*) AS n FROM conversations WHERE role IN ('user', 'system') GROUP BY 1")
def source_of_streams(s, d):
    """Element streams through a data source of their own: one partition a file, only the files of the tags asked for."""
    register_source(s)
    path = fresh(s, "streams")
    write_elements(reply_chains(s, d), path)
    return s.read.format("grove_streams").option("tags", "user,system").load(path).groupBy("tag").agg(F.count("*").alias("n"))


@query("SELECT n_nationkey, n_name AS name, r_name AS region FROM nation JOIN region ON n_regionkey = r_regionkey")
def xpath_values(s, d):
    n = load(s, d, "nation").join(load(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    xml = n.select("n_nationkey", F.concat(F.lit("<nation><name>"), "n_name", F.lit("</name><in region='"), "r_name", F.lit("'/></nation>")).alias("x"))
    return xml.select("n_nationkey", F.xpath_string("x", F.lit("/nation/name")).alias("name"), F.xpath_string("x", F.lit("/nation/in/@region")).alias("region"))


@query()
def dom_elements(s, d):
    return document(s, d, page_dom).groupBy("doc_id", "tag").agg(F.count("*").alias("n"), F.max("level").alias("deepest"))


_GAPS = "(SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)"


@query(f"SELECT 'user' AS tag, count(DISTINCT user_id) AS n, 1 AS level FROM events UNION ALL SELECT 'session', sum(fresh)::BIGINT, 2 FROM {_GAPS} UNION ALL SELECT event_type, count(*), 3 FROM events GROUP BY 1 UNION ALL SELECT 'k', count(*), 4 FROM events")
def session_stats(s, d):
    return document(s, d, session_trees).groupBy("tag").agg(F.count("*").alias("n"), F.max("level").alias("level"))


@query("SELECT 'json' AS format, n_nationkey, n_name FROM nation UNION ALL SELECT 'csv', n_nationkey, n_name FROM nation UNION ALL SELECT 'orc', n_nationkey, n_name FROM nation")
def json_roundtrip(s, d):
    nation, out = load(s, d, "nation").select("n_nationkey", "n_name"), None
    for kind in ("json", "csv", "orc"):
        path = fresh(s, kind)
        nation.write.format(kind).save(path)
        back = s.read.schema(nation.schema).format(kind).load(path).select(F.lit(kind).alias("format"), "n_nationkey", "n_name")
        out = back if out is None else out.union(back)
    return out


@query("""SELECT '{"region":"r:' || n_regionkey || '","nation":"n:' || n_nationkey || '"}' AS match FROM nation""")
def matches_json(s, d):
    e = document(s, d, catalog_tree)
    found = setjoin.set_twig_join(e, parse_twig("//region/nation"))
    name = lambda tag: e.where(F.col("tag") == tag).select("doc_id", F.col("start_pos").alias(tag), F.col("node_key").alias(f"{tag}_key"))
    return found.join(name("region"), ["doc_id", "region"]).join(name("nation"), ["doc_id", "nation"]).select(F.to_json(F.struct(F.col("region_key").alias("region"), F.col("nation_key").alias("nation"))).alias("match"))


# projections, filters, predicates


@query("SELECT 'c:' || c_custkey AS root_key, count(*) AS matches FROM customer JOIN orders ON o_custkey = c_custkey WHERE c_mktsegment = 'BUILDING' AND o_orderstatus = 'F' GROUP BY 1")
def twig_value_predicate(s, d):
    e, twig = document(s, d, catalog_tree), parse_twig('//customer[segment="BUILDING"]/order/status="F"')
    keys = e.where("tag = 'customer'").select("doc_id", F.col("start_pos").alias("customer"), F.col("node_key").alias("root_key"))
    return setjoin.set_twig_join(e, twig).join(keys, ["doc_id", "customer"]).groupBy("root_key").agg(F.count("*").alias("matches"))


@query("SELECT DISTINCT role AS tag FROM conversations UNION SELECT 'conv'")
def distinct_tags(s, d):
    return chains(s, d).select("tag").distinct()


@query("SELECT 'r:' || n_regionkey AS region, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def filter_descendants(s, d):
    e = document(s, d, catalog_tree)
    a, b = F.broadcast(e.where("tag = 'region'")).alias("a"), e.where("tag = 'customer'").alias("b")  # regions are a fixed table of five rows
    return a.join(b, is_descendant("a", "b")).groupBy(F.col("a.node_key").alias("region")).agg(F.count("*").alias("customers"))


# joins


@query("SELECT 'merge' AS how, count(*) AS n, round(sum(o_totalprice + c_acctbal), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey "
       "UNION ALL SELECT 'shuffle_hash', count(*), round(sum(o_totalprice + c_acctbal), 2) FROM orders JOIN customer ON o_custkey = c_custkey")
def join_hints(s, d):
    o, c, out = load(s, d, "orders"), load(s, d, "customer"), None
    for how in ("merge", "shuffle_hash"):
        one = o.join(c.hint(how), F.col("o_custkey") == F.col("c_custkey")).agg(F.count("*").alias("n"), F.round(F.sum(F.col("o_totalprice") + F.col("c_acctbal")), 2).alias("total")).select(F.lit(how).alias("how"), "n", "total")
        out = one if out is None else out.union(one)
    return out


@query("SELECT r_regionkey, n_nationkey FROM region JOIN nation ON n_nationkey < r_regionkey * 5")
def join_theta_price(s, d):
    """A condition without an equality: a nested loop, on two fixed tables."""
    return load(s, d, "region").join(F.broadcast(load(s, d, "nation")), F.expr("n_nationkey < r_regionkey * 5")).select("r_regionkey", "n_nationkey")


_PAIRS = f"SELECT a.conv_id AS doc_id, a.k + 1 AS a, b.k + 1 AS d FROM {_TURNS} a JOIN {_TURNS} b ON a.conv_id = b.conv_id AND a.role = 'user' AND b.role = 'assistant' AND a.k < b.k"


def _pairs(s, d, axis, how):
    e = chains(s, d)
    return structural.structural_join(e.where("tag = 'user'"), e.where("tag = 'assistant'"), axis, how).select("doc_id", "a", "d")


@query(_PAIRS)
def sj_ad(s, d):
    return _pairs(s, d, "ad", "anc")


@query(_PAIRS)
def join_range_bins(s, d):
    return _pairs(s, d, "ad", "bins")


@query(f"{_PAIRS} AND b.k = a.k + 1")
def sj_pc(s, d):
    return _pairs(s, d, "pc", "anc")


@query(f"SELECT DISTINCT a.conv_id AS doc_id, a.k + 1 AS start_pos, true AS has FROM {_TURNS} a WHERE role = 'user' AND EXISTS (SELECT 1 FROM {_TURNS} b WHERE b.conv_id = a.conv_id AND b.role = 'system' AND b.k > a.k) "
       f"UNION ALL SELECT a.conv_id, a.k + 1, false FROM {_TURNS} a WHERE role = 'user' AND NOT EXISTS (SELECT 1 FROM {_TURNS} b WHERE b.conv_id = a.conv_id AND b.role = 'system' AND b.k > a.k)")
def sj_semi_anti(s, d):
    e = chains(s, d)
    a, b = e.where("tag = 'user'"), e.where("tag = 'system'")
    side = lambda anti: structural.structural_semi(a, b, "ad", anti).select("doc_id", "start_pos", F.lit(not anti).alias("has"))
    return side(False).union(side(True))


@query("SELECT p.event_id, count(*) AS clicks FROM events p JOIN events c ON p.user_id = c.user_id AND p.event_type = 'purchase' AND c.event_type = 'click' AND c.ts BETWEEN p.ts - INTERVAL 6 HOUR AND p.ts GROUP BY 1")
def interval_join_events(s, d):
    """Clicks of the six hours before a purchase: equal user and equal or next bucket of six hours, then the exact bounds."""
    e = load(s, d, "events").withColumn("bucket", F.floor(F.unix_seconds(F.col("ts").cast("timestamp")) / 21600))
    p = e.where("event_type = 'purchase'").select("event_id", "user_id", F.col("ts").alias("at"), F.explode(F.array(F.col("bucket"), F.col("bucket") - 1)).alias("bucket"))
    c = e.where("event_type = 'click'").select("user_id", "ts", "bucket")
    return p.join(c, ["user_id", "bucket"]).where("ts between at - interval 6 hours and at").groupBy("event_id").agg(F.count("*").alias("clicks"))


@query("SELECT 'n:' || a.n_nationkey AS first, 'n:' || b.n_nationkey AS second FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def self_join_siblings(s, d):
    n = document(s, d, catalog_tree).where("tag = 'nation'").select("doc_id", "parent_start", "start_pos", "node_key")
    other = n.select("doc_id", "parent_start", F.col("start_pos").alias("later"), F.col("node_key").alias("second"))
    return n.join(other, ["doc_id", "parent_start"]).where("start_pos < later").select(F.col("node_key").alias("first"), "second")


@query("SELECT word, count(*) AS n FROM (SELECT unnest(string_split(p_name, ' ')) AS word FROM part) GROUP BY 1")
def lateral_tokens(s, d):
    return s.sql("SELECT word, count(*) AS n FROM {part} AS p, LATERAL explode(split(p.p_name, ' ')) AS t(word) GROUP BY word", part=load(s, d, "part"))


# aggregates


_TAGS = f"""SELECT 'site' AS tag, 1::BIGINT AS n UNION ALL SELECT 'region', count(*) FROM region UNION ALL SELECT 'nation', count(*) FROM nation UNION ALL SELECT 'supplier', count(*) FROM supplier
UNION ALL SELECT 'customer', count(*) FROM customer UNION ALL SELECT 'order', count(*) FROM orders UNION ALL SELECT 'item', count(*) FROM lineitem UNION ALL SELECT 'part', count(*) FROM lineitem
UNION ALL SELECT 'name', (SELECT count(*) FROM region) + (SELECT count(*) FROM nation) + (SELECT count(*) FROM supplier) + (SELECT count(*) FROM customer) + (SELECT count(*) FROM lineitem)
UNION ALL SELECT 'balance', (SELECT count(*) FROM supplier) + (SELECT count(*) FROM customer) UNION ALL SELECT 'segment', count(*) FROM customer UNION ALL SELECT 'status', count(*) FROM orders
UNION ALL SELECT 'date', (SELECT count(*) FROM orders) + (SELECT count(*) FROM lineitem) UNION ALL SELECT 'quantity', count(*) FROM lineitem UNION ALL SELECT 'brand', count(*) FROM lineitem
UNION ALL SELECT 'promo', count(*) FROM lineitem JOIN part ON l_partkey = p_partkey WHERE p_type = 'PROMO'
UNION ALL SELECT 'note', (SELECT count(*) FROM customer WHERE c_acctbal < 0) + (SELECT sum({_NOTED})::BIGINT FROM orders) + (SELECT count(*) FROM lineitem WHERE l_returnflag = 'R')"""


@query(_TAGS)
def agg_by_tag(s, d):
    return document(s, d, catalog_tree, values=False).groupBy("tag").agg(F.count("*").alias("n"))


@query(f"SELECT tag, n FROM ({_TAGS}) WHERE n > 1000")
def having_tags(s, d):
    return document(s, d, catalog_tree, values=False).groupBy("tag").agg(F.count("*").alias("n")).where("n > 1000")


@query("SELECT count(DISTINCT user_id) AS exact, true AS near FROM events")
def approx_paths(s, d):
    e = load(s, d, "events").agg(F.count_distinct("user_id").alias("exact"), F.approx_count_distinct("user_id", 0.01).alias("a"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id", F.lit(14))).alias("h"))
    return e.select("exact", ((F.abs(F.col("a") - F.col("exact")) <= 0.05 * F.col("exact")) & (F.abs(F.col("h") - F.col("exact")) <= 0.05 * F.col("exact"))).alias("near"))


@query(f"SELECT level, tag, count(*) AS n FROM (SELECT (k + 1)::INT AS level, role AS tag FROM {_TURNS} "
       "UNION ALL SELECT 1, 'conv' FROM (SELECT DISTINCT conv_id FROM conversations)) GROUP BY ROLLUP (level, tag)")
def rollup_scheme_stats(s, d):
    return chains(s, d).rollup("level", "tag").agg(F.count("*").alias("n"))


@query("SELECT 'r:' || n_regionkey AS region, string_agg('n:' || n_nationkey, ',' ORDER BY n_nationkey) AS nations FROM nation GROUP BY 1")
def collect_children(s, d):
    e = document(s, d, catalog_tree)
    up = e.where("tag = 'region'").select("doc_id", F.col("start_pos").alias("parent_start"), F.col("node_key").alias("region"))
    kids = e.where("tag = 'nation'").join(up, ["doc_id", "parent_start"]).groupBy("region").agg(F.sort_array(F.collect_list(F.struct("start_pos", "node_key"))).alias("k"))
    return kids.select("region", F.array_join("k.node_key", ",").alias("nations"))


@query("SELECT o_orderstatus, round(stddev_samp(o_totalprice), 2) AS sd, round(corr(o_totalprice, o_custkey), 6) AS c, round(covar_pop(o_totalprice, o_custkey) / 1000, 2) AS cov, round(min(o_totalprice), 2) AS lo, round(max(o_totalprice), 2) AS hi FROM orders GROUP BY 1")
def stats_prices(s, d):
    return load(s, d, "orders").groupBy("o_orderstatus").agg(
        F.round(F.stddev_samp("o_totalprice"), 2).alias("sd"), F.round(F.corr("o_totalprice", "o_custkey"), 6).alias("c"), F.round(F.covar_pop("o_totalprice", "o_custkey") / 1000, 2).alias("cov"),
        F.round(F.min("o_totalprice"), 2).alias("lo"), F.round(F.max("o_totalprice"), 2).alias("hi"))


# windows


@query("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY day RANGE BETWEEN 30 PRECEDING AND CURRENT ROW) AS month FROM (SELECT *, date_diff('day', DATE '1970-01-01', o_orderdate::DATE) AS day FROM orders)")
def range_frame(s, d):
    o = load(s, d, "orders").withColumn("day", F.datediff("o_orderdate", F.lit("1970-01-01")))
    return o.select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("day").rangeBetween(-30, 0)).alias("month"))


@query("SELECT conv_id AS doc_id, (count(*) + 1)::BIGINT AS deepest, (2 * count(*) + 2)::BIGINT AS events FROM conversations GROUP BY 1")
def dom_depth(s, d):
    """Depth from open and close events alone, by a running sum."""
    marks = chains(s, d).select("doc_id", F.explode(F.array(F.struct(F.col("start_pos").alias("at"), F.lit(0).alias("closes"), F.lit(1).alias("step")), F.struct(F.col("end_pos").alias("at"), F.lit(1).alias("closes"), F.lit(-1).alias("step")))).alias("e")).select("doc_id", "e.*")
    run = F.sum("step").over(Window.partitionBy("doc_id").orderBy("at", "closes"))
    return marks.withColumn("depth", run).groupBy("doc_id").agg(F.max("depth").alias("deepest"), F.count("*").alias("events"))


@query("SELECT 'n:' || n_nationkey AS nation, row_number() OVER (PARTITION BY n_regionkey ORDER BY n_nationkey) AS place, 'n:' || lag(n_nationkey) OVER (PARTITION BY n_regionkey ORDER BY n_nationkey) AS before FROM nation")
def sibling_rank(s, d):
    w = Window.partitionBy("doc_id", "parent_start").orderBy("start_pos")
    return document(s, d, catalog_tree).where("tag = 'nation'").select(F.col("node_key").alias("nation"), F.row_number().over(w).alias("place"), F.lag("node_key").over(w).alias("before"))


# order, sets


@query("SELECT c_custkey, row_number() OVER (ORDER BY c_acctbal DESC, c_custkey) AS place FROM customer QUALIFY place <= 50")
def sort_orders(s, d):
    """The first of a global sort; the sort itself is a range partition, only the report is one task."""
    top = load(s, d, "customer").orderBy(F.desc("c_acctbal"), "c_custkey").limit(50)
    return top.select("c_custkey", F.row_number().over(Window.orderBy(F.desc("c_acctbal"), "c_custkey")).alias("place"))


@query(f"SELECT conv_id AS doc_id, k + 1 AS start_pos, role AS tag, lag(role, 1, 'conv') OVER (PARTITION BY conv_id ORDER BY k) AS before FROM {_TURNS}")
def doc_order(s, d):
    w = Window.partitionBy("doc_id").orderBy("start_pos")
    return chains(s, d).orderBy("doc_id", "start_pos").select("doc_id", "start_pos", "tag", F.lag("tag").over(w).alias("before")).where("before is not null")


@query("WITH q AS (SELECT embedding::DOUBLE[] AS e FROM embeddings WHERE vec_id = 0) SELECT vec_id, round(list_dot_product(embedding::DOUBLE[], (SELECT e FROM q)), 6) AS dot FROM embeddings WHERE vec_id <> 0 ORDER BY dot DESC, vec_id LIMIT 10")
def topk_embedding(s, d):
    v = load(s, d, "embeddings").select("vec_id", F.col("embedding").cast("array<double>").alias("e"))
    q = F.broadcast(v.where("vec_id = 0").select(F.col("e").alias("q")))  # one row
    dot = F.round(F.aggregate(F.zip_with("e", "q", lambda x, y: x * y), F.lit(0.0), lambda a, x: a + x), 6)
    return v.where("vec_id <> 0").join(q).select("vec_id", dot.alias("dot")).orderBy(F.desc("dot"), "vec_id").limit(10)


@query("SELECT 0::BIGINT AS extra, 0::BIGINT AS missing")
def except_all_matches(s, d):
    """Matches of the set plan and of the binary decomposition, each without the other's."""
    e, twig = document(s, d, page_dom), parse_twig("//body//p[//br]//b")
    a, b = setjoin.set_twig_join(e, twig), structural.binary_decomposition_join(e, twig)
    return a.exceptAll(b).agg(F.count("*").alias("extra")).join(b.exceptAll(a).agg(F.count("*").alias("missing")))


# scalar functions


@query("SELECT p_partkey, upper(regexp_extract(p_name, '^[a-z]+', 0)) AS first, length(regexp_replace(p_name, '[aeiou]', '', 'g')) AS consonants, lpad(p_brand, 12, '*') AS brand, md5(p_name) AS digest, levenshtein(p_name, p_type)::INT AS apart FROM part")
def str_tokens(s, d):
    return load(s, d, "part").select("p_partkey", F.upper(F.regexp_extract("p_name", "^[a-z]+", 0)).alias("first"), F.length(F.regexp_replace("p_name", "[aeiou]", "")).cast("long").alias("consonants"), F.lpad("p_brand", 12, "*").alias("brand"),
                                    F.md5("p_name").alias("digest"), F.levenshtein("p_name", "p_type").alias("apart"))


@query("SELECT l_orderkey, l_linenumber, floor(l_quantity / 7)::BIGINT AS f, (l_orderkey % 13)::BIGINT AS m, greatest(l_discount, l_tax) AS g, round(ln(l_extendedprice), 6) AS l, (l_orderkey & 255)::BIGINT AS low FROM lineitem")
def math_line(s, d):
    return load(s, d, "lineitem").select("l_orderkey", "l_linenumber", F.floor(F.col("l_quantity") / 7).alias("f"), F.pmod("l_orderkey", F.lit(13)).cast("long").alias("m"), F.greatest("l_discount", "l_tax").alias("g"),
                                        F.round(F.log("l_extendedprice"), 6).alias("l"), F.col("l_orderkey").bitwiseAND(255).cast("long").alias("low"))


@query(f"SELECT prefix, count(*) AS n FROM (SELECT unnest(list_transform(range(1, len(roles) + 1), lambda i: array_to_string(roles[1:i], '/'))) AS prefix FROM (SELECT conv_id, list(role ORDER BY k) AS roles FROM {_TURNS} GROUP BY 1)) GROUP BY 1")
def arr_path_prefix(s, d):
    """Every prefix of a conversation's roles, through array functions."""
    roles = load(s, d, "conversations").groupBy("conv_id").agg(F.transform(F.sort_array(F.collect_list(F.struct("turn", "role"))), lambda x: x["role"]).alias("r"))
    return roles.select(F.explode(F.transform(F.sequence(F.lit(1), F.size("r")), lambda k: F.array_join(F.slice("r", F.lit(1), k), "/"))).alias("prefix")).groupBy("prefix").agg(F.count("*").alias("n"))


@query("SELECT event_id, (props::JSON ->> '$.k')::BIGINT + 1 AS k1, 1 AS n_keys FROM events")
def map_attrs(s, d):
    m = F.transform_values(F.from_json("props", "map<string,long>"), lambda k, v: v + 1)
    return load(s, d, "events").withColumn("m", m).select("event_id", F.col("m")["k"].alias("k1"), F.size(F.map_keys("m")).alias("n_keys"))


# streams, in their batch form


@query("SELECT event_type, make_timestamp((floor(epoch(ts))::BIGINT // 900 * 900 - 900 * i) * 1000000) AS start, count(*) AS n FROM events, range(4) AS r(i) GROUP BY 1, 2")
def sliding_counts(s, d):
    e = load(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("ts", "1 hour", "15 minutes"), "event_type").agg(F.count("*").alias("n")).select("event_type", F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


@query("SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS sess FROM "
       "(SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, sess")
def session_counts(s, d):
    e = load(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").cast("timestamp_ntz").alias("start"), "n")


# user functions


def tag_class(tags: pd.Series) -> pd.Series:
    return tags.map(lambda t: "record" if t in ("customer", "order", "item", "part", "supplier") else "field")


@query(f"SELECT CASE WHEN tag IN ('customer', 'order', 'item', 'part', 'supplier') THEN 'record' ELSE 'field' END AS kind, sum(n)::BIGINT AS n FROM ({_TAGS}) GROUP BY 1")
def udf_tag_class(s, d):
    return document(s, d, catalog_tree, values=False).groupBy("tag").agg(F.count("*").alias("n")).groupBy(F.pandas_udf(tag_class, "string")("tag").alias("kind")).agg(F.sum("n").alias("n"))


def mean_depth(levels: pd.Series) -> float:
    return float(levels.mean())


@query(f"SELECT role AS tag, round(avg(k + 1), 6) AS depth FROM {_TURNS} GROUP BY 1")
def udaf_depth(s, d):
    return chains(s, d).where("tag <> 'conv'").groupBy("tag").agg(F.round(F.pandas_udf(mean_depth, "double")("level"), 6).alias("depth"))


class HtmlEvents:
    """Table function: the elements of a page in document order."""

    def eval(self, html: str):
        for tag, parent, key, value in html_events(html):
            yield tag, parent, key, value


@query()
def udtf_html(s, d):
    s.udtf.register("html_events", F.udtf(HtmlEvents, returnType="tag string, parent int, name string, value string"))
    return s.sql("SELECT p.page_id, t.tag, count(*) AS n FROM {pages} AS p, LATERAL html_events(p.html) AS t GROUP BY 1, 2", pages=load(s, d, "pages"))


@query("SELECT r_name, count(*) AS customers FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def sql_view(s, d):
    """Elements under a view: the structural join as SQL."""
    document(s, d, catalog_tree).createOrReplaceTempView("catalog_elements")
    return s.sql("SELECT n.value AS r_name, count(*) AS customers FROM catalog_elements c JOIN catalog_elements n ON n.doc_id = c.doc_id AND n.tag = 'name' AND n.level = 3 AND n.parent_start = c.anc[1] WHERE c.tag = 'customer' GROUP BY n.value")


@query(f"SELECT conv_id AS doc_id, count(*)::BIGINT AS length FROM {_TURNS} GROUP BY 1")
def recursive_chain(s, d):
    """Each chain's length by a recursive query from the root down."""
    return s.sql("WITH RECURSIVE walk(doc_id, at, depth) AS (SELECT doc_id, start_pos, 0 FROM {e} WHERE parent_start IS NULL "
                 "UNION ALL SELECT c.doc_id, c.start_pos, w.depth + 1 FROM walk w JOIN {e} c ON c.doc_id = w.doc_id AND c.parent_start = w.at) "
                 "SELECT doc_id, CAST(max(depth) AS BIGINT) AS length FROM walk GROUP BY doc_id", e=chains(s, d))


@query("SELECT a.k AS level, count(*) AS n FROM (SELECT conv_id, k FROM " + _TURNS + ") a GROUP BY 1")
def edge_predicate(s, d):
    """Parent-child pairs by the label predicate alone, counted by the parent's level."""
    e = chains(s, d)
    return e.alias("a").join(e.alias("b"), edge_holds("a", "b", "pc")).groupBy(F.col("a.level").cast("long").alias("level")).agg(F.count("*").alias("n"))
